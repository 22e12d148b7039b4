"""Sketches by brute force; cells of neighbouring ids however the ids are spread."""

import re
from collections import Counter

import pytest
import xxhash
from pyspark.sql import functions as F

from icebergcube.llm import sketches

SF = "/root/testdata/sf0.001"


def xx(words, seed=42):
    for w in words:
        seed = xxhash.xxh64(w.encode(), seed=seed).intdigest()
    return seed - (1 << 64) if seed >= 1 << 63 else seed


def brute(text):
    w = [x for x in re.split(r"[ \t\n\x0b\f\r]+", (text or "").lower()) if x]
    h = [xx(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) >= 5 else ([xx([" ".join(w)])] if w else [])
    low = sorted({x for x in h if x < -(1 << 63) + (1 << 64) // 8})
    return low or ([min(h)] if h else [])


def test_sketch_by_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r.doc_id: r.text or "" for r in docs.collect()}
    ids = sorted(rows, reverse=True)
    got = {r.doc_id: r for r in sketches.fingerprints(docs).collect()}
    text = lambda s: "".join(f"{x & (1 << 64) - 1:016x}" for x in s)
    like = lambda a, b: 1.0 if not a | b else len(a & b) / len(a | b)
    for k, i in enumerate(ids):
        t, nxt = rows[i], rows[ids[(k + 1) % len(ids)]]
        half = len(t) // 2
        own, edited, other = brute(t), brute(t[: len(t) - half] + nxt[:half]), brute(nxt)
        assert got[i].fingerprint == text(own) and got[i].edited_fingerprint == text(edited)
        assert abs(got[i].near_edited - like(set(own), set(edited))) < 1e-12 and abs(got[i].near_next - like(set(own), set(other))) < 1e-12


@pytest.mark.parametrize("spread", ["even", "one far id", "all null", "a third null", "one id for half"])
def test_cells_are_small(spark, spread):
    n = 4000
    far = {"even": lambda i: i, "one far id": lambda i: 10**15 if i == 7 else i, "all null": lambda i: None, "a third null": lambda i: None if i % 3 == 0 else i, "one id for half": lambda i: 77 if i % 2 else i}[spread]
    df = spark.createDataFrame([(far(i), f"t{i}") for i in range(n)], "doc_id long, text string").withColumn("tie", F.xxhash64("text"))
    count, filled = df.agg(F.count(F.lit(1)), F.count("doc_id")).first()
    parts = max(1, min(sketches.CUTS, filled // 64))
    low, high, cuts = df.agg(F.min("doc_id"), F.max("doc_id"), F.percentile_approx("doc_id", [k / parts for k in range(1, parts)] or [0.5])).first()
    cell = sketches.cells(F.col("doc_id"), F.col("tie"), low or 0, high or 0, (cuts or [])[: parts - 1], filled, count - filled, 64)
    rows = sorted(((r.doc_id is not None, r.doc_id or 0, r.tie), r.cell) for r in df.withColumn("cell", cell).collect())
    assert all(a[1] <= b[1] for a, b in zip(rows, rows[1:], strict=False))
    sizes = Counter(c for _, c in rows)
    assert max(sizes.values()) <= 64 * 4 and len(sizes) >= n // 64 // 4


def test_far_and_null_ids(spark):
    rows = [(10**15, "far away " * 9), *[(i, f"text number {i} with some words") for i in range(300)], *[(None, f"no id {i}") for i in range(50)]]
    got = sketches.fingerprints(spark.createDataFrame(rows, "doc_id long, text string"), cell=8).collect()
    assert len(got) == len(rows)
    by = {r.doc_id: r for r in got if r.doc_id is not None}
    assert by[10**15].edited_sha256 and all(r.edited_sha256 for r in got)
