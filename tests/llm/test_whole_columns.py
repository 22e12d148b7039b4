"""Stages that keep all columns: names that operators use inside must not touch the user's."""

import pytest
from pyspark.sql import functions as F

from icebergcube.llm import decontamination, jaccard, pii, toxicity
from icebergcube.llm.common import work_dir

NAMES = ["_own", "own", "_OWN_2", "key", "_key", "low", "bad", "_bad", "turn", "_turn", "_text", "c0", "c1", "score", "found", "_email", "_ip", "_card", "_phone", "_iban", "_ssn", "hit", "size", "fp", "h", "part", "item_id", "a.b", "tick`s"]


@pytest.fixture(scope="module")
def docs(spark):
    own = [f"w{i}" for i in range(40)]
    rows = [(1, " ".join(own)), (2, " ".join(own)), (3, "mail a@b.org " + " ".join(own[:5])), (4, None), (None, "x y"), (5, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("n_chars", F.length("text").cast("long"))
    return df.select("*", *[F.lit(f"mine {n}").alias(n) for n in NAMES])


def kept(out, docs):
    assert out.columns == docs.columns
    rows = out.collect()
    assert all(r[3 + k] == f"mine {n}" for r in rows for k, n in enumerate(NAMES))
    return sorted(str(r.doc_id) for r in rows)


def test_columns_survive(spark, docs):
    bench = spark.createDataFrame([(7, " ".join(f"w{i}" for i in range(30)))], "item_id long, text string")
    labels = spark.createDataFrame([(1, 0), (3, 1)], "doc_id long, toxic int")
    assert kept(jaccard.keep_one(docs), docs) == ["1", "3", "4", "5", "None"]
    assert kept(decontamination.drop_leaks(docs, bench), docs) == ["3", "4", "5", "None"]
    assert kept(pii.redacted(docs), docs) == ["1", "2", "3", "4", "5", "None"]
    assert {r.doc_id: r.text for r in pii.redacted(docs).collect()}[3].startswith("mail [EMAIL] w0")
    assert kept(toxicity.drop_toxic(docs, labels, 2.0), docs) == ["1", "2", "3", "4", "5", "None"]


def test_no_private_folder_on_a_cluster():
    class Conf:
        def get(self, *_):
            return None

    class Session:
        conf = Conf()

        class sparkContext:
            master = "spark://somewhere:7077"

    with pytest.raises(RuntimeError):
        work_dir(Session())
