"""Groups of equal texts near the size of a shard."""

import random
import struct
from collections import Counter

import pytest
import xxhash

from icebergcube.llm import sharding

DOCS = "doc_id long, text string"


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), DOCS)


@pytest.mark.parametrize("rest", ["single", "linked"])
def test_sharding_keeps_large_groups(spark, rest):
    """Groups between a quarter and a whole shard (200 of 1600 rows) stay whole, among single rows and among small groups."""
    texts = [f"large {k}" for k, n in enumerate((60, 80, 110, 150, 180, 200)) for _ in range(n)]
    texts += [f"rest {i if rest == 'single' else i // 4}" for i in range(1600 - len(texts))]
    out = sharding.shard_documents(docs_of(spark, texts), 8)
    rows = out.collect()
    per = Counter(r.shard for r in rows)
    assert len(rows) == 1600 and set(per.values()) == {200}
    where = {k: Counter() for k in range(6)}
    for r in rows:
        if texts[r.doc_id].startswith("large"):
            where[int(texts[r.doc_id].split()[1])][r.shard] += 1
    lost = sum(sum(c.values()) - max(c.values()) for c in where.values())
    assert lost <= 0.05 * sum(sum(c.values()) for c in where.values()), where
    assert sharding.cut_share(out) < 0.15


def test_sharding_homes():
    chosen, held = sharding.homes([(1, 250), (2, 90), (3, 100), (4, 10)], 5, 100)
    assert sorted(h for h, _, _ in chosen) == [1, 1, 1, 2, 3, 4] and held == [100, 100, 100, 100, 50] and sharding.homes([], 3, 1) == ([], [0.0] * 3)


def xx(*values):
    """Hash of numbers one after another: ints of four bytes as (v,), longs as plain numbers."""
    seed = 42
    for v in values:
        seed = xxhash.xxh64(struct.pack("<i", v[0]) if isinstance(v, tuple) else struct.pack("<q", v), seed=seed).intdigest()
    return seed - (1 << 64) if seed >= 1 << 63 else seed


def brute_propagation(links, count, shards, rounds):
    """The same rounds over dictionaries; no hub may be larger than a quarter of a shard."""
    hubs = {}
    for rid, hub in links:
        hubs.setdefault(hub, []).append(rid)
    hubs = {h: r for h, r in hubs.items() if len(r) > 1}
    cap = count / shards
    assert max(map(len, hubs.values())) <= cap / 4
    draw = lambda *v: (xx(*v) % (1 << 20)) / float(1 << 20)
    label = {rid: next(s for s in range(shards) if draw(rid, (3,)) < (s + 1) / shards or s == shards - 1) for rows in hubs.values() for rid in rows}
    part = {h: xx(h, (0,)) for h in hubs}
    for k in range(rounds):
        want = {}
        for h, rows in hubs.items():
            votes = Counter(label[r] for r in rows)
            weight, _, top = max((n, xx(part[h], (s,)), s) for s, n in votes.items())
            for r in rows:
                want[r] = max(want.get(r, (0, 0, 0)), (weight, part[h], top))
        flow = Counter((label[r], w[2]) for r, w in want.items())
        load = [sum(n for (i, _), n in flow.items() if i == s) for s in range(shards)]
        flow = {m: n for m, n in flow.items() if m[0] != m[1]}
        if not flow:
            break
        share = sharding.quotas(flow, load, cap * sharding.SLACK)
        label = {r: w[2] if draw(w[1], (1000 + k,)) < share[w[2]] else label[r] for r, w in want.items()}
    return label


def test_propagation_by_brute_force(spark):
    """Nodes in several hubs, so that labels travel; every label as by hand."""
    rng = random.Random(6)
    links = sorted({(r, h) for r in range(900) for h in rng.sample(range(10_000, 10_300), rng.choice((1, 1, 2)))})
    nodes = spark.createDataFrame([(r,) for r in range(1000)], "rid long")
    got = sharding.propagate(nodes, spark.createDataFrame(links, "rid long, hub long"), 8, 5).collect()
    want = brute_propagation(links, 1000, 8, 5)
    assert len(got) == 1000 and {r.rid: r.shard for r in got if r.linked} == want


def test_hot_hub_is_dealt(spark):
    """One hub of a third of all rows: every row comes back, no shard is short."""
    texts = ["copy"] * 700 + [f"own {i}" for i in range(1400)]
    rows = sharding.shard_documents(docs_of(spark, texts), 10).collect()
    assert sorted(r.doc_id for r in rows) == list(range(2100)) and set(Counter(r.shard for r in rows).values()) == {210}
    most = Counter(r.shard for r in rows if texts[r.doc_id] == "copy").most_common(4)
    assert sum(n for _, n in most) == 700
