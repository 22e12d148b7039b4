"""The driver's memory outside its heap: steps hand back what they have freed."""

from __future__ import annotations

import re
import sys
from pathlib import Path

import pytest

from icebergcube.llm.common import materialise, release


def resident(spark) -> float:
    """MB of the driver's JVM."""
    pid = spark.sparkContext._gateway.proc.pid
    return int(re.search(r"VmRSS:\s+(\d+)", Path(f"/proc/{pid}/status").read_text())[1]) / 1024


@pytest.mark.skipif(sys.platform != "linux", reason="reads /proc")
@pytest.mark.parametrize("step", [lambda spark: release(), lambda spark: materialise(spark.range(10), "step")], ids=["release", "materialise"])
def test_a_step_hands_back_what_the_driver_has_freed(spark, step):
    step(spark)
    jvm = spark.sparkContext._jvm
    taken = [jvm.java.util.zip.Deflater() for _ in range(2400)]  # outside the heap
    for t in taken:
        t.setInput(b"x" * 1000)
        t.deflate(bytearray(100))
    for t in taken[:-1]:  # the last one keeps the allocator from returning the rest by itself
        t.end()
    jvm.System.gc()  # so that the heap's own shrinking is no part of it
    full = resident(spark)
    step(spark)
    assert full - resident(spark) > 40
    taken[-1].end()
