"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, exact check (JVM expressions only)."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import column, materialise, table, unused

WORDS = 5
SIMILARITY = 0.8
#: A fingerprint has BLOCKS blocks of BLOCK bits. Two within RADIUS differ in at most PROBE bits of some block (else they
#: would differ in PROBE + 1 bits of each), and an item is listed under all values so near to its own block.
BLOCKS, BLOCK, PROBE = 6, 10, 2
BITS, RADIUS = BLOCKS * BLOCK, BLOCKS * (PROBE + 1) - 1
LANES, WIDTH = 4, 15
#: Longer items are cut into parts of so many shingles, so that a lane's count cannot reach its neighbour.
PART = 4096
#: Words of 64 bits in the filter of the benchmark's shingles: two shingles a word, within these bounds.
FILTER = (1 << 10, 1 << 20)
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def shingles(text: Column, n: int = WORDS) -> Column:
    """Hashes of all n-word runs in order, repeats included; empty where there are fewer words."""
    def over(w: Column) -> Column:
        runs = F.transform(F.sequence(F.lit(0), F.size(w) - n), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(n)]))
        return F.when(F.size(w) >= n, runs).otherwise(F.array().cast("array<bigint>"))

    return let(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0)), over)


def simhash(hashes: Column) -> Column:
    """Bit b is set where most of the hashes have it; repeats weigh as often as they occur.

    Four counters share a long: bits k, k + 15, k + 30 and k + 45 are added at once.
    """
    mask = sum(1 << (WIDTH * j) for j in range(LANES))
    start = F.struct(*[F.lit(0).cast("bigint").alias(f"l{k}") for k in range(WIDTH)])

    def step(acc: Column, h: Column) -> Column:
        return F.struct(*[(acc[f"l{k}"] + F.shiftrightunsigned(h, k).bitwiseAND(mask)).alias(f"l{k}") for k in range(WIDTH)])

    def finish(acc: Column) -> Column:
        bias = (F.lit((1 << (WIDTH - 1)) - 1).cast("bigint") - F.floor(F.size(hashes) / 2)) * F.lit(mask)
        out = F.lit(0).cast("bigint")
        for k in range(WIDTH):
            out = out.bitwiseOR(F.shiftleft(F.shiftrightunsigned(acc[f"l{k}"] + bias, WIDTH - 1).bitwiseAND(mask), k))
        return out

    return F.aggregate(hashes, start, step, finish)


def blocks(fingerprint: Column) -> list[Column]:
    return [F.shiftrightunsigned(fingerprint, BLOCK * b).bitwiseAND((1 << BLOCK) - 1).cast("int") for b in range(BLOCKS)]


def near_blocks(fingerprint: Column) -> Column:
    """All (block, value) keys under which a fingerprint is listed: its blocks with up to PROBE bits turned."""
    turns = [sum(1 << i for i in c) for r in range(PROBE + 1) for c in combinations(range(BLOCK), r)]
    flips = F.transform(F.sequence(F.lit(0), F.lit(len(turns) - 1)), lambda i: F.get(longs(turns), i).cast("int"))

    def keyed(b: int, value: Column) -> Column:
        return F.transform(flips, lambda t: value.bitwiseXOR(t) + (b << BLOCK))

    return F.concat(*[keyed(b, v) for b, v in enumerate(blocks(fingerprint))])


def longs(values: list[int]) -> Column:
    """A constant array of longs, folded from one string: a literal each would make the plan slow to build."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def weighted_similarity(a: Column, b: Column) -> Column:
    """Sum of the smaller over sum of the larger counts of each shingle: common ones once, then those that both repeat."""
    often = lambda xs, x: F.size(F.filter(xs, lambda y: y == x))
    repeats = lambda xs: F.array_distinct(let(F.sort_array(xs), lambda s: F.filter(s, lambda x, i: (i > 0) & (x == F.get(s, i - 1)))))
    more = F.aggregate(F.array_intersect(repeats(a), repeats(b)), F.lit(0), lambda acc, x: acc + F.least(often(a, x), often(b, x)) - 1)
    return let(F.size(F.array_intersect(a, b)) + more, lambda c: c / (F.size(a) + F.size(b) - c))


def items(benchmark: DataFrame) -> DataFrame:
    """-> item_id, part, item (shingles), fp. Items under five words identify nothing and are left out, as are null texts."""
    own = benchmark.select("item_id", shingles(F.col("text")).alias("all"))
    cut = F.transform(F.sequence(F.lit(0), F.floor((F.size("all") - 1) / PART).cast("int")), lambda k: F.slice("all", k * PART + 1, F.lit(PART)))
    own = own.where(F.size("all") > 0).select("item_id", F.posexplode(cut).alias("part", "item"))
    return own.withColumn("fp", simhash(F.col("item")))


def heads(parts: DataFrame) -> DataFrame:
    """(h, size): the shingles of items of each size, where a window of that size may begin."""
    return parts.select(F.explode("item").alias("h"), F.size("item").alias("size")).distinct()


def filter_bits(h: Column, words: int) -> list[tuple[Column, Column]]:
    """Two places of a shingle in a filter: (word, bit)."""
    return [(F.shiftrightunsigned(h, s).bitwiseAND(words - 1).cast("int"), F.shiftrightunsigned(h, s + 24).bitwiseAND(63).cast("int")) for s in (0, 30)]


def shingle_filter(heads: DataFrame) -> list[int]:
    """A bit map of the benchmark's shingles, two bits each: of bounded size, so a larger benchmark costs false hits, not results."""
    count = heads.count()
    words = min(FILTER[1], max(FILTER[0], 1 << (count // 2).bit_length()))
    places = F.array(*[F.struct(w.alias("w"), F.call_function("shiftleft", F.lit(1).cast("long"), b).alias("bit")) for w, b in filter_bits(F.col("h"), words)])
    rows = heads.select(F.explode(places).alias("p")).groupBy("p.w").agg(F.bit_or("p.bit").alias("bits")).collect()  # at most `words`
    out = [0] * words
    for r in rows:
        out[r["w"]] = r["bits"]
    return out


def windows(docs: DataFrame, heads: DataFrame, longest: int, bits: list[int], keep: list[str]) -> DataFrame:
    """Item-sized windows of all texts that begin with a shingle of an item of that size: keep..., size, first, window, fp.

    No other window needs a fingerprint: moved on to the first such shingle in it, a window loses nothing
    that it has in common with the item, and is no larger, so it is at least as similar. Windows that the
    text's end cuts below the least similarity are left out.
    """
    def known(h: Column) -> Column:
        hit = [F.call_function("shiftrightunsigned", F.get(longs(bits), w), b).bitwiseAND(1) == 1 for w, b in filter_bits(h, len(bits))]
        return hit[0] & hit[1]

    def hits(every: Column) -> Column:
        at = F.filter(F.sequence(F.lit(0), F.size(every) - 1), lambda i: known(F.get(every, i)))
        return F.when(F.size(every) > 0, F.transform(at, lambda i: F.struct(i.alias("first"), F.slice(every, i + 1, F.lit(longest)).alias("run"))))

    # outer, for the planner would otherwise test the array's size by computing it a second time
    rows = docs.select(*keep, F.explode_outer(let(shingles(F.col("text")), hits)).alias("hit")).where("hit IS NOT NULL").select(*keep, "hit.first", "hit.run")
    rows = rows.join(heads, F.get("run", F.lit(0)) == F.col("h")).where(100 * F.size("run") >= round(100 * SIMILARITY) * F.col("size"))
    return rows.select(*keep, "size", "first", F.slice("run", F.lit(1), F.col("size")).alias("window")).withColumn("fp", simhash(F.col("window")))


def find_leaks(docs: DataFrame, benchmark: DataFrame, keep: list[str]) -> DataFrame:
    """-> keep..., item_id, part, first_word, words, similarity: windows that match an item with similarity 0.8 or more.

    Windows of equal size and fingerprint look into the index once, so a passage that many texts share costs one
    look. The index lists items by size and block; all pairs within RADIUS meet in it. Null texts and texts
    of under five words match nothing.
    """
    parts = materialise(items(benchmark), "items")
    begins = materialise(heads(parts), "heads")
    longest = parts.agg(F.max(F.size("item"))).first()[0]
    found = materialise(windows(docs, begins, longest or 1, shingle_filter(begins), keep), "windows")
    prints = found.select("size", "fp").distinct()
    keys = F.array(*[v + (b << BLOCK) for b, v in enumerate(blocks(F.col("fp")))])
    probe = prints.select("size", "fp", F.explode(keys).alias("block"))
    index = parts.select("item_id", "part", F.size("item").alias("size"), F.col("fp").alias("item_fp"), F.explode(near_blocks(F.col("fp"))).alias("block"))
    near = probe.join(index, ["size", "block"]).where(F.bit_count(F.col("fp").bitwiseXOR(F.col("item_fp"))) <= RADIUS).select("size", "fp", "item_id", "part").distinct()
    near = near.join(parts.select(F.col("item_id").alias("_item"), F.col("part").alias("_part"), "item"), F.col("item_id").eqNullSafe(F.col("_item")) & (F.col("part") == F.col("_part")))
    near = near.select(F.col("size").alias("_size"), F.col("fp").alias("_fp"), "item_id", "part", "item")
    match = found.join(near, (F.col("size") == F.col("_size")) & (F.col("fp") == F.col("_fp")))
    scored = match.withColumn("similarity", weighted_similarity(F.col("window"), F.col("item"))).where(F.col("similarity") >= SIMILARITY)
    return scored.select(*keep, "item_id", "part", F.col("first").cast("long").alias("first_word"), (F.size("window") + WORDS - 1).cast("long").alias("words"), "similarity")


def unsearchable(benchmark: DataFrame) -> DataFrame:
    """Items that identify nothing: null texts and those of under five words."""
    return benchmark.where(F.size(shingles(F.col("text"))) == 0)


def leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row per document and item that it holds, with its best window: doc_id, item_id, first_word, words, similarity,
    and in each row how many items could not be searched for (under five words).

    Rows that share doc_id and text are reported once; null doc_ids keep theirs null.
    """
    own = docs.select("doc_id", "text", F.xxhash64("text", "doc_id").alias("key"))
    found = find_leaks(own, benchmark, ["doc_id", "key"])
    best = found.groupBy("doc_id", "key", "item_id").agg(F.max(F.struct("similarity", (-F.col("first_word")).alias("back"), "words")).alias("best"))
    best = best.select("doc_id", "item_id", (-F.col("best.back")).alias("first_word"), "best.words", "best.similarity")
    return best.crossJoin(F.broadcast(unsearchable(benchmark).agg(F.count(F.lit(1)).alias("unsearched"))))  # one row


def drop_leaks(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """Rows of `docs` that hold no item; all columns stay. Null texts stay; repeated rows stay or go together.

    Rows are found again by a hash of text and id together with the id itself.
    """
    own, bad, low = unused(docs, "own", "bad", "low")
    key = F.xxhash64("text", F.col("doc_id"))
    found = find_leaks(docs.select("text", "doc_id", key.alias("key")), benchmark, ["doc_id", "key"])
    found = found.select(F.col("key").alias(bad), F.col("doc_id").alias(low)).distinct()
    left = docs.withColumn(own, key).join(found, (F.col(own) == F.col(bad)) & F.col("doc_id").eqNullSafe(F.col(low)), "left_anti")
    return left.select(*[column(c) for c in docs.columns])


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
