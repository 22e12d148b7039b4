"""Windows that lack more of an item than a whole-length match may."""

from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from icebergcube.llm import decontamination

DOCS = "doc_id long, text string"


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), DOCS)


def prose(n, seed):
    return [f"v{seed}q{i * 7919 % 10007}" for i in range(n)]


def test_decontamination_cut_openings(spark):
    """Windows cut by the text's end lack up to a fifth of an item; n = 9, 18, 27, 36, 45, 54 shingles lose a ninth of it exactly."""
    items, texts = [(0, prose(20, 0))], []
    texts += [" ".join(items[0][1][2:]), " ".join(prose(30, 900) + items[0][1][2:])]
    for n in (9, 18, 27, 36, 45, 54):
        words = prose(n + 4, n)
        items.append((n, words))
        texts.append(" ".join(["changed"] * (n // 9) + words[n // 9 :] + prose(40, 700 + n)))
        texts.append(" ".join(prose(40, 800 + n) + words[n // 5 :]))
    runs = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    want = set()
    for d, t in enumerate(texts):
        s = runs(t.split())
        for i, w in items:
            c = Counter(runs(w))
            for p in (p for p in range(len(s)) if s[p] in c):
                x = Counter(s[p : p + sum(c.values())])
                both = sum((x & c).values())
                if both / (sum(x.values()) + sum(c.values()) - both) >= 0.8:
                    want.add((d, i))
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string")
    assert len(want) == len(texts)
    assert {(r.doc_id, r.item_id) for r in decontamination.leaks(docs_of(spark, texts), bench).collect()} == want


def test_decontamination_recall(spark):
    """Against all item-sized windows of all texts, wherever they begin, with words changed, dropped and moved about."""
    rng = np.random.default_rng(8)
    items = [(k, [f"i{k}w{x}" for x in rng.permutation(200)[: int(n)]]) for k, n in enumerate(rng.integers(20, 70, 40))]
    texts = []
    for _ in range(400):
        k = int(rng.integers(0, 40))
        w = list(items[k][1])
        for _ in range(int(rng.integers(0, 4))):
            at = int(rng.integers(0, len(w)))
            kind = rng.integers(0, 3)
            if kind == 0:
                w[at] = f"new{len(texts)}"
            elif kind == 1:
                del w[at]
            else:  # halves change places
                w = w[at:] + w[:at]
        texts.append(" ".join([f"a{x}" for x in rng.integers(0, 50, int(rng.integers(0, 30)))] + w + [f"b{x}" for x in rng.integers(0, 50, int(rng.integers(0, 30)))]))
    runs = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    want = set()
    for d, t in enumerate(texts):
        s = runs(t.split())
        for i, w in items:
            c = Counter(runs(w))
            n = sum(c.values())
            if c.keys() & set(s) and any(100 * (both := sum((x & c).values())) >= 80 * (sum(x.values()) + n - both) for p in range(len(s)) for x in [Counter(s[p : p + n])]):
                want.add((d, i))
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items] + [(99, "three words only"), (98, None)], "item_id long, text string")
    rows = decontamination.leaks(docs_of(spark, texts), bench).collect()
    got = {(r.doc_id, r.item_id) for r in rows}
    assert got <= want and len(want) > 150 and len(got) >= 0.98 * len(want), (len(got), len(want))
    assert {r.unsearched for r in rows} == {2}
    assert not decontamination.leaks(docs_of(spark, ["clean words only here and nowhere else"]), bench).count()


def test_decontamination_index_is_selective(spark):
    """Pairs of prints that the index joins, among unrelated texts: under 1% of all pairs."""
    rng = np.random.default_rng(9)
    texts = [" ".join(f"u{x}" for x in rng.integers(0, 100_000, int(n))) for n in rng.integers(20, 65, 600)]
    parts = decontamination.items(spark.createDataFrame(list(enumerate(texts)), "item_id long, text string")).select("item_id", "fp", F.size("item").alias("size"))
    index = parts.select("size", F.col("fp").alias("other"), F.explode(decontamination.near_blocks(F.col("fp"))).alias("block"))
    keys = F.array(*[v + (b << decontamination.BLOCK) for b, v in enumerate(decontamination.blocks(F.col("fp")))])
    joined = parts.select("size", "fp", F.explode(keys).alias("block")).join(index, ["size", "block"]).where("fp <> other").count()
    assert joined < 0.01 * 600 * 600


def test_repeated_shingles_weigh_as_often(spark):
    rows = [([1, 1, 1, 2, 3], [1, 1, 4]), ([5, 5], [5, 5, 5]), ([1], [2]), ([7, 7, 8, 8], [8, 7, 8, 7])]
    got = spark.createDataFrame(rows, "a array<long>, b array<long>").select(decontamination.weighted_similarity(F.col("a"), F.col("b")).alias("s")).collect()
    for (a, b), r in zip(rows, got, strict=True):
        x, y = Counter(a), Counter(b)
        assert abs(r.s - sum((x & y).values()) / sum((x | y).values())) < 1e-12
