"""N-gram Jaccard join: size-banded tiles, bitmap bounds, exact sorted-array intersection."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import column, connected_components, materialise, release, table, unused
from .textnum import chunks, hand_back, mix, shingle_sets

#: Sets of at most so many shingles meet by pairs of their lowest hashes, larger ones by whole segments.
SMALL = 47
#: A band ends at this multiple of its first size.
BAND = 1.3
#: Bits of a signature.
BITS = 4096
#: Members of a tile that are compared in one block.
BLOCK = 256
#: (slices of all tiles, the slice, partners for each member): the first pass joins most components; the others cover
#: all tiles and leave nothing untested, each with the bitmaps of its own slice on the move.
PASSES = ((8, 0, 1), (2, 0, 1 << 30), (2, 1, 1 << 30))
#: Pairs or sets that a task remembers as sent; beyond, it forgets them and may send one again.
SEEN = 200_000
#: Signatures that a task gathers before it ties equal ones and sends them.
GATHER = 400_000
#: Words of 64 bits in the filter of documents whose sets are fetched: 8 MB at any input size.
FILTER_WORDS = 1 << 20

ROWS = "doc_id long, key long, ref long, n_shingles long"
SIGNS = "a long, b long, c long"
#: Tasks over which the tied sets of one signature are dealt.
DEALT = 64
SETS = "ref long, n int, shingles binary, bitmap binary"


class Bands:
    """Sizes that can link share a band: a set enters its own band and, if a larger partner could be there, the next.

    In band t two linked sets differ in at most `diff[t]` shingles, so of `parts[t]` segments of the hash
    range at least one that is not empty agrees, unless more than the spare ones are empty in both.
    """

    def __init__(self, percent: int, most: int = 1 << 40) -> None:
        t = percent / 100
        self.percent = percent
        self.low, self.high, self.diff, self.parts = [0], [SMALL], [0], [0]
        while self.high[-1] < most:
            lo = self.high[-1] + 1
            hi = int(lo * max(BAND, 1 / t))
            d = (2 * hi * (100 - percent)) // (100 + percent)
            m = d + 2
            while True:  # spare segments for those that stay empty in a band's smallest sets
                empty = m * math.exp(-lo * t / m)
                if m >= d + 1 + empty + 2 * math.sqrt(empty) or m > 1.4 * d + 4:
                    break
                m += 1 + m // 100
            self.low.append(lo)
            self.high.append(hi)
            self.diff.append(d)
            self.parts.append(m)
        self.edges = np.array(self.high)

    def home(self, size: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.edges, size)

    def next_too(self, size: np.ndarray, home: np.ndarray) -> np.ndarray:
        return size * 100 // self.percent > self.edges[home]


def set_ids(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A 64-bit name of each set, from its members and size."""
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(values + np.uint64(99)), dtype=np.uint64)])
    size = np.diff(bounds).astype(np.uint64)
    return mix(total[bounds[1:]] - total[bounds[:-1]] + size * np.uint64(0x2545F4914F6CDD1D)).view(np.int64)


@lru_cache(4)
def bands(percent: int) -> Bands:
    return Bands(percent)


@lru_cache(64)
def _pairs(p: int) -> tuple[np.ndarray, np.ndarray]:
    c = np.array(list(combinations(range(p), 2)), np.int64).reshape(-1, 2)
    return c[:, 0], c[:, 1]


def low_pairs(values: np.ndarray, percent: int, salt: int) -> np.ndarray:
    """Signatures of a small set: linked sets share two of their lowest n - ceil(t n) + 2 hashes (both lie in each other's).

    A set whose partners must equal it has none; equal sets are one already.
    """
    n = len(values)
    if n * 100 < percent * (n + 1):
        return np.zeros(0, np.uint64)
    p = min(n, n - -(-percent * n // 100) + 2)
    i, j = _pairs(p)
    return mix(mix(values[i] + np.uint64(salt)) * np.uint64(3) + values[j])


def low_singles(values: np.ndarray, percent: int, salt: int) -> np.ndarray:
    """Signatures of a large set with too many empty segments: linked sets share one of their lowest n - ceil(t n) + 1 hashes."""
    n = len(values)
    return mix(values[: n - -(-percent * n // 100) + 1] + np.uint64(salt * 2 + 1))


def segment_signs(values: np.ndarray, bounds: np.ndarray, rows: np.ndarray, band: np.ndarray, b: Bands) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(signature, row, sparse rows): one signature per segment of the hash range that is not empty."""
    size = bounds[rows + 1] - bounds[rows]
    at = np.repeat(bounds[rows] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
    own = np.repeat(np.arange(len(rows)), size)
    parts, diff = np.array(b.parts)[band], np.array(b.diff)[band]
    v = values[at]
    seg = ((v >> np.uint64(32)) * parts[own].astype(np.uint64)) >> np.uint64(32)
    new = np.ones(len(v), bool)
    new[1:] = (seg[1:] != seg[:-1]) | (own[1:] != own[:-1])
    first = np.flatnonzero(new)
    if not len(first):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    sums = np.add.reduceat(mix(v ^ np.uint64(0xA5A5A5A5A5A5A5A5)), first)
    whose = own[first]
    sign = mix(sums + mix(seg[first] + (band[whose].astype(np.uint64) << np.uint64(40)) + np.uint64(1)))
    sparse = np.bincount(whose, minlength=len(rows)) <= diff
    return sign, rows[whose], np.flatnonzero(sparse)


def describe(n: int):
    """Batches of (doc_id, key, text) -> (doc_id, key, set, size); no set without words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, end, data, offsets in chunks(batch.column(2)):
                values, bounds = shingle_sets(data, offsets, n)
                size = np.diff(bounds)
                yield pa.RecordBatch.from_arrays([batch.column(0)[first:end], batch.column(1)[first:end], pa.array(set_ids(values, bounds), mask=size == 0), pa.array(size)], names=["doc_id", "key", "ref", "n_shingles"])

    return run


def signatures(n: int, percent: int):
    """Batches of texts -> (signature, set, null), or (signature, set, lowest set) for a further set of those gathered at once.

    Only rows of the first kind meet by signature alone, and a task counts equal sets once, so a hot signature
    brings a row per gathering to one task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b, seen = bands(percent), set()

        def out(sign: np.ndarray, ref: np.ndarray, hub: np.ndarray | None = None) -> pa.RecordBatch:
            hubs = pa.nulls(len(sign), pa.int64()) if hub is None else pa.array(hub.view(np.int64))
            return pa.RecordBatch.from_arrays([pa.array(sign.view(np.int64)), pa.array(ref.view(np.int64)), hubs], names=["a", "b", "c"])

        def tie(signs: list[np.ndarray], refs: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
            sign, ref = np.concatenate(signs), np.concatenate(refs)
            order = np.lexsort((ref.view(np.int64), sign))
            sign, ref = sign[order], ref[order]
            head = np.ones(len(sign), bool)
            head[1:] = sign[1:] != sign[:-1]
            yield out(sign[head], ref[head])
            rest = np.flatnonzero(~head)
            if len(rest):
                lowest = np.flatnonzero(head)[np.cumsum(head)[rest] - 1]
                yield out(sign[rest], ref[rest], ref[lowest])

        signs, refs = [], []
        for batch in batches:
            for _, _, data, offsets in chunks(batch.column(0)):
                values, bounds = shingle_sets(data, offsets, n)
                size = np.diff(bounds)
                ref = set_ids(values, bounds)
                if len(seen) > SEEN:
                    seen.clear()  # a set sent twice meets itself, which links nothing
                fresh = np.array([r not in seen and not seen.add(r) for r in ref.tolist()], bool) & (size > 0)
                home = b.home(size)
                small = np.flatnonzero(fresh & (home == 0))
                for r in small:
                    s = low_pairs(values[bounds[r] : bounds[r + 1]], percent, 0)
                    signs.append(s)
                    refs.append(np.full(len(s), ref[r]))
                large = np.flatnonzero(fresh & (home > 0))
                more = np.flatnonzero(fresh & b.next_too(size, home))
                for rows, band in ((large, home[large]), (more, home[more] + 1)):
                    s, row, sparse = segment_signs(values, bounds, rows, band, b)
                    signs.append(s)
                    refs.append(ref[row])
                    for k in sparse:  # in the band's own space
                        r = rows[k]
                        s = low_singles(values[bounds[r] : bounds[r + 1]], percent, int(band[k]))
                        signs.append(s)
                        refs.append(np.full(len(s), ref[r]))
                if sum(map(len, signs)) >= GATHER:
                    yield from tie(signs, refs)
                    signs, refs = [], []
        if signs:
            yield from tie(signs, refs)
        del signs, refs, seen
        hand_back()

    return run


def bitmaps(values: np.ndarray) -> bytes:
    bits = np.zeros(BITS // 8, np.uint8)
    h = (values * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - int(math.log2(BITS)))).astype(np.int64)
    np.bitwise_or.at(bits, h >> 3, (1 << (h & 7)).astype(np.uint8))
    return bits.tobytes()


def fetch(n: int, words):
    """Batches of (key, text) -> sets of those whose key is in the filter, each set once in a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = np.frombuffer(words.value, np.uint64)
        done: set[int] = set()
        for batch in batches:
            key = batch.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            hit = (have[(key >> np.uint64(6)) & np.uint64(FILTER_WORDS - 1)] >> (key & np.uint64(63))) & np.uint64(1)
            wanted = batch.column(1).filter(pa.array(hit.astype(bool)))
            rows: list[tuple] = []
            for _, _, data, offsets in chunks(wanted):
                values, bounds = shingle_sets(data, offsets, n)
                if len(done) > SEEN:
                    done.clear()
                for r in range(len(bounds) - 1):
                    v = values[bounds[r] : bounds[r + 1]]
                    ref = set_ids(v, np.array([0, len(v)]))[0] if len(v) else 0
                    if len(v) and ref not in done:
                        done.add(ref)
                        rows.append((ref, len(v), v.tobytes(), bitmaps(v)))
            cols = list(zip(*rows, strict=True)) or [()] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["ref", "n", "shingles", "bitmap"])

    return run


def overlap_at_most(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """Upper bound of the intersection from bit counts: a bit that only one side has stands for a shingle the other lacks."""
    return np.minimum(na - np.bitwise_count(a & ~b).sum(-1, dtype=np.int64), nb - np.bitwise_count(b & ~a).sum(-1, dtype=np.int64))


def enough(common, na, nb, percent: int):
    return 100 * common >= percent * (na + nb - common)


def verify(percent: int):
    """Batches of (a, b, both bitmaps and sets) -> linked pairs: bit counts first, then the sorted arrays."""

    def some(batch: pa.RecordBatch) -> pa.RecordBatch:
        a, b, xa, xb, sa, sb = (c.to_pylist() for c in batch.columns)
        keep = []
        for k in range(len(a)):
            x, y = np.frombuffer(sa[k], np.uint64), np.frombuffer(sb[k], np.uint64)
            u, v = np.frombuffer(xa[k], np.uint64), np.frombuffer(xb[k], np.uint64)
            if enough(int(overlap_at_most(u, v, len(x), len(y))), len(x), len(y), percent):
                small, large = (x, y) if len(x) <= len(y) else (y, x)
                at = np.searchsorted(large, small)
                at[at == len(large)] = 0
                if enough(int((large[at] == small).sum()), len(x), len(y), percent):
                    keep.append(k)
        return pa.RecordBatch.from_arrays([pa.array([a[k] for k in keep], pa.int64()), pa.array([b[k] for k in keep], pa.int64())], names=["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 256):
                yield some(whole.slice(at, 256))
        hand_back()

    return run


def tile_blocks(percent: int, limit: int):
    """Rows of one (tile, block pair) after another -> for each member its `limit` most promising partners of other
    components that the bit counts allow; a pair that the task has sent already is not sent again."""

    def compare(ref, part, n, bits, side) -> np.ndarray:
        left, right = np.flatnonzero(side <= 0), np.flatnonzero(side >= 0)
        nl, nr = n[left][:, None], n[right][None, :]
        may = (part[left][:, None] != part[right][None, :]) & (100 * np.minimum(nl, nr) >= percent * np.maximum(nl, nr))
        if not may.any():
            return np.zeros((0, 2), np.int64)
        ones = np.bitwise_count(bits).sum(1, dtype=np.int64)
        both = np.bitwise_count(bits[left][:, None, :] & bits[right][None, :, :]).sum(2, dtype=np.int64)
        most = np.minimum(nl - ones[left][:, None] + both, nr - ones[right][None, :] + both)
        may &= enough(most, nl, nr, percent)
        like = np.where(may, most / (nl + nr - most), -1.0)
        pick = np.zeros_like(may)
        for axis in (0, 1):
            many = may.sum(axis)
            if many.max(initial=0) > limit:
                rank = np.argsort(np.argsort(-like, axis=axis, kind="stable"), axis=axis)
                pick |= may & (rank < limit)
            else:
                pick |= may
        i, j = np.nonzero(pick)
        return np.stack([np.minimum(ref[left[i]], ref[right[j]]), np.maximum(ref[left[i]], ref[right[j]])], 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        sent: set[tuple[int, int]] = set()
        for batch in batches:
            numbers = np.stack([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in batch.columns[:7]], 1)
            bits = np.frombuffer(b"".join(batch.column(7).to_pylist()), np.int64).reshape(len(numbers), -1)
            rows = np.concatenate([*held, np.concatenate([numbers, bits], 1)])
            new = np.flatnonzero((rows[1:, :3] != rows[:-1, :3]).any(1)) + 1
            found = [_compare(rows[i:j]) for i, j in zip([0, *new[:-1]], new, strict=True) if j - i > 1] if len(new) else []
            held = [rows[new[-1] :] if len(new) else rows]
            yield _rows(found, sent)
        if held:
            yield _rows([_compare(held[0])], sent)
        del held, sent
        hand_back()

    def _compare(rows: np.ndarray) -> np.ndarray:
        return compare(rows[:, 3], rows[:, 4], rows[:, 5], np.ascontiguousarray(rows[:, 7:]).view(np.uint64), rows[:, 6])

    def _rows(found: list[np.ndarray], sent: set[tuple[int, int]]) -> pa.RecordBatch:
        pairs = np.unique(np.concatenate(found), axis=0) if found else np.zeros((0, 2), np.int64)
        new = [p not in sent for p in map(tuple, pairs.tolist())]
        if len(sent) > SEEN:
            sent.clear()
        sent.update(map(tuple, pairs.tolist()))
        pairs = pairs[np.array(new, bool)]
        return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0].copy()), pa.array(pairs[:, 1].copy())], names=["a", "b"])

    return run


def key_filter(keys: DataFrame) -> bytearray:
    """A filter of fixed size over the longs in `key`: one bit of FILTER_WORDS * 64 each; extra hits only cost time."""
    word = F.shiftright("key", 6).bitwiseAND(FILTER_WORDS - 1).cast("int")
    bits = keys.groupBy(word.alias("w")).agg(F.expr("bit_or(shiftleft(1L, cast(key & 63 AS INT)))").alias("bits")).toArrow()
    out = np.zeros(FILTER_WORDS, np.int64)
    out[bits.column("w").to_numpy()] = bits.column("bits").to_numpy()
    return bytearray(out.tobytes())


def linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    side = lambda s: sets.select(F.col("ref").alias(f"r{s}"), F.col("n").alias(f"n{s}"), F.col("bitmap").alias(f"x{s}"), F.col("shingles").alias(f"s{s}"))
    near = pairs.join(side(1).select("r1", "n1"), F.col("a") == F.col("r1")).join(side(2).select("r2", "n2"), F.col("b") == F.col("r2"))
    near = near.where(100 * F.least("n1", "n2") >= percent * F.greatest("n1", "n2")).select("a", "b")
    full = near.join(side(1), F.col("a") == F.col("r1")).join(side(2), F.col("b") == F.col("r2"))
    return full.select("a", "b", "x1", "x2", "s1", "s2").mapInArrow(verify(percent), "a long, b long")


def joined_parts(parts: DataFrame, links: DataFrame) -> DataFrame:
    """Components after further links, worked out between components: one edge for each pair of them."""
    at = lambda s: parts.select(F.col("node").alias(f"n{s}"), F.col("component").alias(f"p{s}"))
    new = links.join(at(1), F.col("a") == F.col("n1"), "left").join(at(2), F.col("b") == F.col("n2"), "left")
    new = materialise(new.select("a", "b", F.coalesce("p1", "a").alias("u"), F.coalesce("p2", "b").alias("v")), "edges")
    merged = connected_components(new.select(F.col("u").alias("a"), F.col("v").alias("b")).distinct())
    fresh = new.select(F.col("a").alias("node"), F.col("u").alias("component")).union(new.select("b", "v"))
    every = parts.union(fresh).distinct()
    top = merged.select(F.col("node").alias("_from"), F.col("component").alias("_to"))
    return every.join(top, F.col("component") == F.col("_from"), "left").select("node", F.coalesce("_to", "component").alias("component"))


def mixed_tiles(full: DataFrame, parts: DataFrame, sets: DataFrame) -> DataFrame:
    """Members of tiles that hold several components, dealt into pairs of blocks of at most about BLOCK members."""
    placed = full.join(parts, F.col("ref") == F.col("node"), "left").select("sign", "ref", F.coalesce("component", "ref").alias("part"))
    per = placed.groupBy("sign").agg(F.min("part").alias("p0"), F.max("part").alias("p1"), F.count(F.lit(1)).alias("members")).where("p0 <> p1")
    mixed = placed.join(per.select("sign", "members"), "sign").join(sets.select("ref", "n", "bitmap"), "ref")
    blocks = F.greatest(F.lit(1), F.ceil(F.col("members") / BLOCK)).cast("int")
    mixed = mixed.withColumn("block", F.pmod(F.xxhash64("ref", F.lit(7)), blocks).cast("int"))
    spread = mixed.withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    low, high = F.least("block", "other"), F.greatest("block", "other")
    side = F.when(low == high, 0).when(F.col("block") == low, -1).otherwise(1)
    dealt = spread.select("sign", low.alias("lo"), high.alias("hi"), "ref", "part", "n", side.alias("side"), "bitmap")
    return dealt.repartition("sign", "lo", "hi").sortWithinPartitions("sign", "lo", "hi")


def classes(docs: DataFrame, n: int = 4, percent: int = 85, id_col: str = "doc_id") -> DataFrame:
    """-> doc_id, n_shingles, component_id, key: one row per row of `docs`; linked sets share the smallest doc_id.

    Every link between different sets is found: tiles come from exact counting arguments (see Bands and
    low_pairs). Each set is first compared with the one it shares most tiles with, which joins groups of
    near copies in a row per set. Tiles that still hold several components are then compared in blocks
    across them, a few partners per set at first, until a pass leaves no partner untested. Texts without words, and null texts, have no shingles and stay alone;
    rows with equal sets are one class; null doc_ids never name a class unless nothing else can. `key` is a hash of
    text and id that other steps use to address a row.
    """
    if not 70 <= percent <= 100:
        raise ValueError("percent must lie in 70..100: the counting arguments need two common shingles")
    spark = docs.sparkSession
    key = F.xxhash64("text", F.col(id_col).cast("long"), F.lit(17))
    own = docs.select(F.col(id_col).cast("long").alias("doc_id"), key.alias("key"), "text")
    rows = materialise(own.mapInArrow(describe(n), ROWS), "rows")
    reps = materialise(rows.where("ref IS NOT NULL").groupBy("ref").agg(F.min("doc_id").alias("low"), F.min("key").alias("key")), "sets")
    signs = own.select("text").mapInArrow(signatures(n, percent), SIGNS).withColumn("deal", F.when(F.col("c").isNotNull(), F.pmod("b", F.lit(DEALT))).cast("int"))
    tile = Window.partitionBy("a", "deal").orderBy("b")
    whole = tile.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    wide = signs.select("a", "b", "c", F.first("b").over(whole).alias("low"), F.last("b").over(whole).alias("high"), F.lag("b").over(tile).alias("before"))
    met = wide.where("c IS NOT NULL OR (low <> high AND (before IS NULL OR before <> b))")
    stars = materialise(met.select(F.col("a").alias("sign"), F.col("b").alias("ref"), F.coalesce("c", "low").alias("hub")), "stars")
    del signs, wide, met
    release()  # the signatures' shuffle is the largest there is
    shared = stars.where("ref <> hub").groupBy("ref", "hub").agg(F.count(F.lit(1)).alias("n"))
    best = shared.groupBy("ref").agg(F.max(F.struct("n", "hub")).alias("best")).select("ref", "best.hub")
    pairs = materialise(best.select(F.least("ref", "hub").alias("a"), F.greatest("ref", "hub").alias("b")).distinct(), "pairs")
    met = stars.select("ref").union(stars.select("hub")).distinct()
    words = spark.sparkContext.broadcast(bytes(key_filter(reps.join(met, "ref", "left_semi").select("key"))))
    sets = materialise(own.select("key", "text").mapInArrow(fetch(n, words), SETS).dropDuplicates(["ref"]), "arrays")
    release()  # from here on each step moves sets anew, and its shuffle files go before the next begins
    links = materialise(linked(pairs, sets, percent), "links")
    release()
    parts = materialise(connected_components(links), "parts")

    full = materialise(stars.select("sign", "ref").union(stars.select("sign", F.col("hub").alias("ref"))).distinct(), "members")
    release(stars)
    spare = [full, pairs, sets, links]
    for slices, turn, limit in PASSES:
        dealt = mixed_tiles(full.where(F.pmod("sign", F.lit(slices)) == turn), parts, sets)
        across = dealt.mapInArrow(tile_blocks(percent, limit), "a long, b long").distinct()
        more = materialise(across.join(pairs, ["a", "b"], "left_anti"), "across")
        del dealt, across
        release()
        pairs = pairs.unionByName(more)
        new = materialise(linked(more, sets, percent), "links")
        release()
        old, parts = parts, materialise(joined_parts(parts, new), "parts")
        spare += [more, new, old]
        release()
    del more, new, pairs, old, full, sets, links
    release(*spare)
    classed = reps.join(parts, F.col("ref") == F.col("node"), "left").select("ref", "low", F.coalesce("component", "ref").alias("root"))
    roots = classed.groupBy("root").agg(F.min("low").alias("component_id"))
    named = classed.join(roots, "root").select(F.col("ref").alias("set"), "component_id")
    out = rows.join(named, F.col("ref") == F.col("set"), "left")
    return out.select("doc_id", F.col("n_shingles").cast("long").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), "key")


def keep_one(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """One row of each class stays: of its smallest doc_id (a null one only where there is no other); all columns of `docs`.

    Rows are found again by a hash of text and id together with the id itself, so a collision would need two texts under
    one id. Rows without words, null texts among them, are classes of their own; of repeated rows one stays.
    """
    out = classes(docs, n, percent)
    own, key, low, turn = unused(docs, "own", "key", "low", "turn")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")).alias("best")
    keep = out.groupBy(F.coalesce("component_id", "key").alias("part"), F.col("component_id").isNull().alias("none")).agg(best)
    keep = keep.select(F.col("best.key").alias(key), F.col("best.doc_id").alias(low))
    keyed = docs.withColumn(own, F.xxhash64("text", F.col("doc_id").cast("long"), F.lit(17)))
    mine = F.col("doc_id").cast("long")  # no join key: whole texts then move once, by their hash, for join and window alike
    same = (mine.isNull() & F.col(low).isNull()) | ((mine >= F.col(low)) & (mine <= F.col(low)))
    one = keyed.join(keep, (F.col(own) == F.col(key)) & same, "left_semi")
    one = one.withColumn(turn, F.row_number().over(Window.partitionBy(own, "doc_id").orderBy(own)))
    return one.where(F.col(turn) == 1).select(*[column(c) for c in docs.columns])


def op8_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(table(spark, sf_dir, "documents")).drop("key")

