"""Each operator against brute force, a round trip or held-out accuracy, on small fixtures with odd rows."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from icebergcube.llm import chat, decontamination, jaccard, licenses, packing, pii, registry, sharding, sketches, toxicity, warc
from icebergcube.llm.common import connected_components

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long, key string, a long"
UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
PROSE = " ".join(f"w{i * 7919 % 211}x{i}" for i in range(60))


def docs_of(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), "k", 1) for i, t in rows], DOCS)


ODD = [(1, None), (2, ""), (3, "   \n"), (4, PROSE), (4, PROSE), (5, PROSE + " tail"), (6, "one"), (7, "é ß 😀 ñ two three four five"), (None, PROSE), (8, "x" * 30_000), (9, "a b c d e " * 3000)]


@pytest.fixture(scope="module")
def odd(spark):
    return docs_of(spark, ODD)


@pytest.fixture(scope="module")
def real(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def test_sharding(spark, odd, real):
    for docs in (odd, real, odd.where("false")):
        out = sharding.shard_documents(docs).collect()
        assert len(out) == docs.count()
        per = Counter(r.shard for r in out)
        if out:
            assert max(per.get(s, 0) for s in range(40)) - min(per.get(s, 0) for s in range(40)) <= 1
        for s in per:
            assert sorted(r.slot for r in out if r.shard == s) == list(range(per[s]))
        texts = {r.doc_id: r.text for r in docs.collect()}
        for r in out:
            t = (texts[r.doc_id] or "").encode()
            assert r.size == len(t) + 16 and r.text_crc32 == zlib.crc32(t)


def test_sharding_keeps_groups_and_keys_grow_well(spark):
    docs = docs_of(spark, [(i, f"text {i // 4}") for i in range(800)])
    assert sharding.cut_share(sharding.shard_documents(docs, 8)) < 0.2
    moved = sharding.key_shards(docs, 8).where("shard <> grown_shard")
    assert moved.where("grown_shard <> 8").count() == 0 and 40 < moved.count() < 160


def luhn(s):
    total = 0
    for i, c in enumerate(reversed(s)):
        x = int(c) * (1 + i % 2)
        total += x - 9 if x > 9 else x
    return total % 10 == 0


BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(text):
    def ok(k, v):
        d = re.sub(r"\D", "", v)
        return {"email": True, "ip": all(int(p) <= 255 for p in v.split(".")) if k == "ip" else True, "card": 12 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[k]

    found = sorted((m.start(), i, m.end()) for i, (k, p) in enumerate(BASE.items()) for m in re.finditer(p, text) if ok(k, m.group()))
    return ",".join(f"{list(BASE)[i]}:{s}:{e}" for s, i, e in found)


def test_pii(spark, odd, real):
    tricky = docs_of(spark, list(enumerate([
        "a@b.c.d_x@y.z, 001.2.3.4 1.2.3.4.5.6.7.8 256.1.1.1 1.2.3", "4111 1111 1111 1111 and 4111-1111-1111-1112, 1 2 3 4", "+1 (017) 555-7713 +1+2222222222 (call +49 30 1234567.",
        "GB82 WEST 1234 5698 7654 32 and GB82WEST12345698765433 😀 mail me@x.org", "1 " * 20_000, "a" * 50_000 + "@b.cc", "...@..@a@b.c", "+" + "1(" * 5000,
    ])))
    for docs in (odd, real, tricky, odd.where("false")):
        texts = defaultdict(list)
        for r in docs.collect():
            texts[r.doc_id].append(r.text or "")
        for r in pii.digest_columns(docs).collect():
            want = {hashlib.sha256(base_spans(t).encode()).hexdigest() for t in texts[r.doc_id]}
            assert r.base_sha256 in want
    iban = {r.doc_id: r for r in pii.digest_columns(tricky).collect()}[3]
    assert iban.n_iban == 1 and "iban:0:27" in iban.spans
    out = {r.doc_id: r.text for r in pii.redacted(tricky).collect()}
    assert out[3] == "[IBAN] and GB82WEST12345698765433 😀 mail [EMAIL]" and pii.redacted(odd).columns == odd.columns


def test_licenses(spark, odd, real):
    made = docs_of(spark, [(1, "Licensed under CC BY-NC 4.0. All  rights\nreserved! GNU General Public License v3"), (2, "MIT License; Apache License, Version 2.0"), (3, "accbyx general public"), (4, "all rights reserved " * 300)])
    for docs in (odd, real, made, odd.where("false")):
        want = Counter()
        for r in docs.collect():
            w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (r.text or "").translate(UPPER))
            starts, labels = [], set()
            for p, label in licenses.BASE:
                q = p.split()
                at = [i for i in range(len(w) - len(q) + 1) if w[i : i + len(q)] == q]
                starts += at
                labels |= {label} if at else set()
            want[(r.doc_id, len(w), len(starts), min(starts, default=None), max(starts, default=None), ",".join(sorted(labels)))] += 1
        got = licenses.digest_columns(docs).collect()
        assert Counter((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) for r in got) == want
        assert all(set(r.base_labels.split(",")) - {""} <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in got)
    labels = {r.doc_id: r.labels for r in licenses.digest_columns(made).collect()}
    assert labels[2] == "apache-2.0,mit" and "cc-by-nc-4.0" in labels[1] and "gpl-3" in labels[1]
    assert len(licenses.signatures()) > 200


def test_fingerprints(spark, odd, real):
    for docs in (odd.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]), real, odd.where("false"), odd.where("doc_id = 5")):
        rows = sorted(((r.doc_id, r.text or "") for r in docs.collect()), reverse=True)
        got = {r.doc_id: r for r in sketches.fingerprints(docs, cell=4).collect()}
        assert len(got) == len(rows)
        for k, (i, t) in enumerate(rows):
            half, nxt = len(t) // 2, rows[(k + 1) % len(rows)][1]
            assert got[i].n_chars == len(t)
            assert got[i].edited_sha256 == hashlib.sha256((t[: len(t) - half] + nxt[:half]).encode()).hexdigest()
            assert 0 <= got[i].near_edited <= 1 and 0 <= got[i].near_next <= 1
        for i, t in rows:
            for j, u in rows:
                assert t != u or got[i].fingerprint == got[j].fingerprint
    assert sketches.fingerprints(odd, cell=2).count() == len(ODD)


def test_sketch_estimates(spark):
    words = [f"w{i}" for i in range(4000)]
    df = spark.createDataFrame([(" ".join(words), " ".join(words[:3000] + [f"z{i}" for i in range(1000)]))], "a string, b string")
    r = df.select(sketches.likeness(sketches.sketch(F.col("a")), sketches.sketch(F.col("b"))).alias("l"), sketches.containment(sketches.sketch(F.col("a")), sketches.sketch(F.col("b"))).alias("c")).first()
    assert abs(r.l - 2996 / 4996) < 0.08 and abs(r.c - 0.75) < 0.08


def brute_classes(rows, n, percent):
    sets = {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(UPPER))
        sets[i] = {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for x, i in enumerate(ids):
        for j in ids[:x]:
            a, b = sets[i], sets[j]
            if a and b and min(len(a), len(b)) * 100 >= percent * max(len(a), len(b)):
                both = len(a & b)
                if 100 * both >= percent * (len(a) + len(b) - both):
                    p, q = find(i), find(j)
                    up[max(p, q)] = min(p, q)
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_jaccard_join(spark, odd, real):
    rng = np.random.default_rng(3)
    rows, base = [], {n: [f"t{n}_{i}" for i in range(n)] for n in (5, 7, 12, 30, 60, 150, 400)}
    for n, w in base.items():
        for c in range(14):
            v = list(w)
            for _ in range(int(rng.integers(0, max(2, n // 25)))):
                v[int(rng.integers(0, n))] = f"e{len(rows)}"
            rows.append((len(rows), " ".join(v[: n - int(rng.integers(0, 2))])))
    made = docs_of(spark, rows)
    for docs, n, percent in ((made, 4, 85), (made, 5, 80), (real, 4, 85), (odd.where("doc_id IS NOT NULL").dropDuplicates(["doc_id"]), 4, 85)):
        want = brute_classes([(r.doc_id, r.text) for r in docs.collect()], n, percent)
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.classes(docs, n, percent).collect()}
        assert got == want
    assert jaccard.classes(odd, 4, 85).count() == len(ODD) and jaccard.classes(odd.where("false")).count() == 0
    kept = jaccard.keep_one(odd)
    assert kept.columns == odd.columns and kept.where("doc_id = 4").count() == 1 and kept.where("doc_id IN (1, 2, 3, 6, 7)").count() == 5


def test_components(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(1000, 1001), (5, 5)], "a long, b long")
    got = {r.node: r.component for r in connected_components(chain).collect()}
    assert got == {**{i: 0 for i in range(201)}, 1000: 1000, 1001: 1000}


def test_decontamination(spark, odd, real):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    own = bench.unionByName(spark.createDataFrame([(900, None), (901, "too short here"), (902, PROSE)], bench.schema))
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    runs = lambda t: [tuple(w[i : i + 5]) for w in [word.findall((t or "").lower())] for i in range(len(w) - 4)]
    items = {r.item_id: runs(r.text) for r in own.collect()}
    for docs in (real, odd, odd.where("false")):
        want = set()
        for r in docs.collect():
            s = runs(r.text)
            for i, item in items.items():
                c = Counter(item)
                for p in (p for p in range(len(s)) if s[p] in c):
                    w = Counter(s[p : p + len(item)])
                    both = sum((w & c).values())
                    if both / (sum(w.values()) + len(item) - both) >= 0.8:
                        want.add((r.doc_id, i))
                        break
        assert {(r.doc_id, r.item_id) for r in decontamination.leaks(docs, own).collect()} == want
        kept = decontamination.drop_leaks(docs, own)
        assert kept.columns == docs.columns and kept.count() == sum(r.doc_id not in {d for d, _ in want} for r in docs.collect())
    assert decontamination.leaks(odd, bench.where("false")).count() == 0


def test_simhash_blocks(spark):
    h = [(i * 0x9E3779B97F4A7C15 + 12345) % (1 << 64) - (1 << 63) for i in range(31)]
    got = spark.createDataFrame([(h,)], "h array<long>").select(decontamination.simhash(F.col("h")).alias("f")).first().f
    want = sum(1 << b for b in range(60) if sum((x >> b) & 1 for x in h) * 2 > len(h))
    assert got == want
    rng = np.random.default_rng(5)
    pairs = []
    for _ in range(400):
        x = int(rng.integers(0, 1 << 60))
        pairs.append((x, x ^ sum(1 << int(b) for b in rng.choice(60, decontamination.RADIUS, replace=False))))
    own = F.array(*[v + (b << decontamination.BLOCK) for b, v in enumerate(decontamination.blocks(F.col("x")))])
    met = spark.createDataFrame(pairs, "x long, y long").where(F.arrays_overlap(own, decontamination.near_blocks(F.col("y"))))
    assert met.count() == 400


def test_packing(spark, odd, real):
    from tokenizers import Tokenizer

    from icebergcube import _tokenizer_assets

    tok = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    for docs in (real, odd, odd.where("false")):
        out = packing.pack(docs).collect()
        texts = defaultdict(list)
        for r in docs.collect():
            ids = tok.encode(r.text or "", add_special_tokens=False).ids + [0]
            for a in range(0, len(ids), 1024):
                part = ids[a : a + 1024]
                texts[(r.doc_id, a, len(part), zlib.crc32(np.array(part, "<u4").tobytes()), len(ids))].append(1)
        assert Counter((r.doc_id, r.start, r.length, r.ids_crc32, r.doc_tokens) for r in out) == {k: len(v) for k, v in texts.items()}
        seqs = defaultdict(list)
        for r in out:
            seqs[r.sequence_id].append((r.offset, r.length))
        for parts in seqs.values():
            at = 0
            for o, n in sorted(parts):
                assert o == at
                at += n
            assert at <= 1024
        if docs is real:
            total = {r.sequence_id: r.padded_to for r in out}
            assert sum(r.length for r in out) / sum(total.values()) > 0.95


def test_packing_plan():
    rng = np.random.default_rng(1)
    for counts in (rng.integers(0, 50, 129), np.bincount([85] * 1000, minlength=129), np.zeros(129, np.int64)):
        counts[0] = 0
        used = np.zeros(129, np.int64)
        for parts, times in packing.plan(counts):
            assert sum(parts) <= 128
            for p in parts:
                used[p] += times
        assert (used == counts).all()
    a, b = rng.random((8, 20)), rng.random(8)
    x = packing.nnls(a, b)
    w = a.T @ (b - a @ x)
    assert (x >= 0).all() and (w <= 1e-6).all() and abs(w[x > 1e-9]).max(initial=0) < 1e-6


def test_warc(spark, tmp_path):
    big = "<p>" + "héllo wörld " * 200
    rows = [(i, f"http://a.example.com/{i % 7}", big) for i in range(40)] + [(100, None, None), (101, "http://x/\r\ny", "WARC/1.1\r\n\r\n\r\n" * 100), (None, "http://n", big + "n"), (102, "http://b", "short"), (103, "http://b", "short"), (104, "notaurl[", big + "é"), (5, "http://a.example.com/again", big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    out = warc.capture_history(pages, str(tmp_path / "w")).collect()
    assert len(out) == len(rows) and all(r.intact for r in out)
    want = Counter()
    last = {}
    for i, _, h in rows:
        if i is not None:
            last[h] = max(last.get(h, -1), i)
    for i, _, h in rows:
        b = (h or "").encode()
        again = len(b) >= 1000 and h in last and i != last[h]
        want[(i, len(b), hashlib.sha1(b).hexdigest(), "revisit" if again else "response", last[h] if again else None)] += 1
    assert Counter((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in out) == want
    ordered = [(r.url_key, r.captured) for r in sorted(out, key=lambda r: r.capture_order)]
    assert ordered == sorted(ordered) and len({r.capture_order for r in out}) == len(out)
    assert warc.capture_history(pages.where("false"), str(tmp_path / "e")).count() == 0


def test_loser_tree():
    rng = np.random.default_rng(2)
    for k in (0, 1, 2, 3, 7, 16):
        runs = [sorted(rng.integers(0, 50, int(rng.integers(0, 30))).tolist()) for _ in range(k)]
        got = [x[0] for x in warc.LoserTree([iter([(v,) for v in r]) for r in runs], lambda c: c[0])]
        assert got == sorted(v for r in runs for v in r)


def test_toxicity(spark, odd):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    net = toxicity.train(docs, labels)
    out = toxicity.score(docs.select("doc_id", "text"), net, ["doc_id"]).join(labels, "doc_id").where(toxicity.held_out()).collect()
    pos, neg = [r.score for r in out if r.toxic == 1], [r.score for r in out if r.toxic == 0]
    assert np.mean([p > n for p in pos for n in neg]) > 0.85
    scores = {r.doc_id: r.score for r in toxicity.score(odd.select("doc_id", "text"), net, ["doc_id"]).collect()}
    assert scores[1] == scores[2] == scores[3] and all(0 <= s <= 1 for s in scores.values())
    none = toxicity.toxicity(odd, labels.where("false"))
    assert none.count() == len(ODD) and toxicity.drop_toxic(odd, labels.where("false")).columns == odd.columns


def test_chat_blocks_equal_one_pass(spark):
    rng = np.random.default_rng(5)
    model = chat.Model(rng.integers(1, 50, 3).astype(float), rng.integers(1, 50, (3, 3)).astype(float), rng.integers(1, 50, (3, 8)).astype(float))
    heads = ["User: ", "", "AI: ", "### System:\n", "[user] ", ""]
    rows = [(str(c), t, heads[int(rng.integers(0, 6))] + "word " * int(rng.integers(0, 40)) + ["?", "\nmore", ""][int(rng.integers(0, 3))], t) for c in range(4) for t in range(40)]
    rows += [(None, 0, None, 1), ("e", 0, "", 1), ("e", 1, None, 2), ("e", 2, "User: hi", 3)]
    df = spark.createDataFrame(rows, "conv string, turn long, text string, row_key long")
    whole = sorted(map(str, chat.parse_transcripts(df, model, rows=1000).collect()))
    assert sorted(map(str, chat.parse_transcripts(df, model, rows=3).collect())) == whole and len(whole) == len(rows)
    assert chat.parse_transcripts(df.where("false"), model).count() == 0


def test_chat_viterbi_is_best():
    from itertools import product

    rng = np.random.default_rng(6)
    model = chat.Model(rng.random(3) * 9, rng.random((3, 3)) * 9, rng.random((3, 8)) * 9)
    lines = [[(None, int(rng.integers(0, 8)), bool(rng.integers(0, 2)), "") for _ in range(5)]]
    steps = model.steps(lines)

    def weight(path):
        total = model.start[path[0]] + steps[0][1][path[0]]
        return total + sum(t[a, b] + e[b] for (t, e), a, b in zip(steps[1:], path, path[1:]))

    best = max(product(range(3), repeat=5), key=weight)
    assert tuple(model.decode(lines, 3, best[-1])) == best and np.isclose(model.transfer(lines)[3].max(), weight(best))


def test_chat_markers():
    assert chat.marker("User: hello")[0] == 1 and chat.marker("<|im_start|>assistant")[0] == 2 and chat.marker("### System:")[0] == 0
    assert chat.marker("a cat sat")[0] is None and chat.marker("Question time")[0] is None


def test_queries_named():
    assert {int(n[2:].split("_")[0]) for n in registry.QUERIES if n.startswith("op")} == set(range(1, 11))
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def test_pipeline(spark):
    import corpus_pipeline

    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "ngram_jaccard_join", "benchmark_decontamination", "pii", "packing"]
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[1:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.count() <= docs.count()
    assert corpus_pipeline.run(spark, SF).count() > 0
