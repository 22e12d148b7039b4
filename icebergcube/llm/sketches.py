"""Document fingerprints: every shingle hash below a fixed fraction is kept (JVM expressions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import materialise, table

WORDS = 5
#: One of so many hashes is kept, whatever the length of the text.
SCALE = 8
#: Neighbouring ids are laid side by side in cells of about so many rows, cut at this many quantiles of the ids at most.
CELL = 256
CUTS = 2048


def let(value: Column, body) -> Column:
    """Evaluates `value` once and hands it to `body`."""
    return F.element_at(F.transform(F.array(value), body), 1)


def sketch(text: Column, words: int = WORDS, scale: int = SCALE) -> Column:
    """Sorted distinct shingle hashes below 1/scale of the range; the smallest alone where none is below.

    A text of fewer words than `words` is one shingle; one without words has an empty sketch. Sketches of
    the same scale merge by union, and their overlaps estimate both likeness and containment.
    """
    bound = -(1 << 63) + (1 << 64) // scale

    def hashes(w: Column) -> Column:
        many = F.transform(F.sequence(F.lit(0), F.size(w) - words), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(words)]))
        return F.when(F.size(w) >= words, many).when(F.size(w) > 0, F.array(F.xxhash64(F.concat_ws(" ", w)))).otherwise(F.array().cast("array<bigint>"))

    def keep(h: Column) -> Column:
        low = F.array_sort(F.array_distinct(F.filter(h, lambda x: x < bound)))
        return F.when((F.size(low) > 0) | (F.size(h) == 0), low).otherwise(F.array(F.array_min(h)))

    return let(F.filter(F.split(F.lower(text), r"\s+"), lambda x: x != ""), lambda w: let(hashes(w), keep))


def digest(hashes: Column) -> Column:
    return F.array_join(F.transform(hashes, lambda h: F.lpad(F.lower(F.hex(h)), 16, "0")), "")


def likeness(a: Column, b: Column) -> Column:
    """Estimated share of common shingles among all of both; 1 for two empty sketches."""
    return let(F.size(F.array_intersect(a, b)), lambda n: F.when((F.size(a) == 0) & (F.size(b) == 0), 1.0).otherwise(n / (F.size(a) + F.size(b) - n)))


def containment(a: Column, b: Column) -> Column:
    """Estimated share of a's shingles that b has too; 1 where a has none."""
    return F.when(F.size(a) == 0, 1.0).otherwise(F.size(F.array_intersect(a, b)) / F.size(a))


def merge(a: Column, b: Column) -> Column:
    return F.array_sort(F.array_union(a, b))


def previous_cells(cells: DataFrame) -> DataFrame:
    """(cell, before): the next lower cell in use, null for the lowest; two levels, so that the one task that sorts gets a row
    for each 1024 cells."""
    wide = cells.select("cell", F.floor(F.col("cell") / 1024).alias("block"))
    own = wide.withColumn("before", F.lag("cell").over(Window.partitionBy("block").orderBy("cell")))
    blocks = wide.groupBy("block").agg(F.max("cell").alias("last"))  # one row per 1024 cells of ids
    ahead = blocks.select("block", F.lag("last").over(Window.orderBy("block")).alias("last_before"))
    return own.join(ahead, "block").select("cell", F.coalesce("before", "last_before").alias("before"))


def longs(values: list[int]) -> Column:
    """A constant array of longs, folded from one string: a literal each would make the plan slow to build."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>")


def cells(doc_id: Column, tie: Column, low: int, high: int, cuts: list[int], rows: int, nulls: int, cell: int) -> Column:
    """Number of the cell of a row, rising with (doc_id, tie), nulls lowest; about `cell` rows each however ids are spread.

    Quantiles of the ids make up to CUTS buckets, each is cut again into equal ranges of ids. An id that several
    quantiles fall on, and null ids, are cut by ranges of `tie`, a hash of the text.
    """
    edges, again = [low], [0]
    for c in sorted(cuts):
        if c == edges[-1]:
            again[-1] += 1
        else:
            edges.append(c)
            again.append(0)
    part = rows / (len(cuts) + 1)
    inner = max(1, round(part / cell))
    tied = [max(1, round(n * part / cell)) for n in again]  # cells for the edge's own id
    span = [max(1, b - a) for a, b in zip(edges, [*edges[1:], high + 1], strict=True)]
    first = [0]
    for n in tied:
        first.append(first[-1] + n + inner)
    steps = [1 << k for k in range(len(edges).bit_length() - 1, -1, -1)]
    at = F.aggregate(F.array(*[F.lit(s) for s in steps]), F.lit(0), lambda b, s: b + F.when((b + s < len(edges)) & (F.get(longs(edges), b + s) <= doc_id), s).otherwise(0))
    share = (tie.cast("double") / float(1 << 64) + 0.5)

    def place(b: Column) -> Column:
        base, away = F.get(longs(first), b), doc_id - F.get(longs(edges), b)
        own = base + F.least(F.floor(share * F.get(longs(tied), b)), F.get(longs(tied), b) - 1)
        step = F.least(F.floor(away.cast("double") / F.get(longs(span), b) * inner), F.lit(inner - 1).cast("long"))
        return F.when(away == 0, own).otherwise(base + F.get(longs(tied), b) + step)

    empty = max(1, round(nulls / cell))
    low_end = F.least(F.floor(share * empty), F.lit(empty - 1).cast("long")) - empty
    return F.when(doc_id.isNull(), low_end).otherwise(let(at, place)).cast("long")


def spliced(half: Column) -> Column:
    """The text with its last `half` code points replaced by the first as many of the next text."""
    return F.concat(F.substring("text", F.lit(1), F.col("n_chars").cast("int") - half), F.substring("next_text", F.lit(1), half))


def fingerprints(docs: DataFrame, words: int = WORDS, scale: int = SCALE, cell: int = CELL) -> DataFrame:
    """-> doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next, inside_next.

    The next document is the one of the next lower doc_id (after the lowest: the highest; alone: itself).
    Rows that share a doc_id are ordered by their text's hash; null doc_ids come after all others; a null
    text is empty. Whole texts move once, into cells of neighbouring ids; what crosses a border between
    cells (one row in about `cell`) is joined afterwards. Rows equal in id and text share a cell.
    """
    count, filled = docs.agg(F.count(F.lit(1)), F.count("doc_id")).first()
    parts = max(1, min(CUTS, filled // cell))
    got = docs.agg(F.min("doc_id"), F.max("doc_id"), F.percentile_approx("doc_id", [k / parts for k in range(1, parts)] or [0.5], F.lit(20 * CUTS))).first()
    low, high, cuts = got[0] or 0, got[1] or 0, (got[2] or [])[: parts - 1]
    own = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    own = own.withColumn("n_chars", F.length("text").cast("long")).withColumn("sketch", sketch(F.col("text"), words, scale))
    own = own.withColumn("tie", F.xxhash64("text"))
    own = own.withColumn("cell", cells(F.col("doc_id").cast("long"), F.col("tie"), low, high, cuts, filled, count - filled, cell))
    side = Window.partitionBy("cell").orderBy(F.col("doc_id").asc_nulls_first(), "tie")
    laid = own.withColumn("next_text", F.lag("text").over(side)).withColumn("next_sketch", F.lag("sketch").over(side)).withColumn("last", F.lead("tie").over(side).isNull())
    half = F.floor(F.col("n_chars") / 2).cast("int")
    first = F.col("next_sketch").isNull()
    laid = laid.withColumn("first", first).withColumn("edited", F.when(~first, spliced(half)))
    laid = laid.withColumn("edited_sketch", F.when(~first, sketch(F.col("edited"), words, scale)))
    kept = ("doc_id", "n_chars", "sketch", "edited_sketch", "next_sketch")
    sha = F.sha2(F.col("edited").cast("binary"), 256).alias("edited_sha256")
    step = materialise(laid.select(*kept, sha, "cell", "first", "last", F.when(first | F.col("last"), F.col("text")).alias("text")), "sketches")
    heads = step.where("first").select("doc_id", "n_chars", "cell", "sketch", "text")
    lasts = step.where("last").select(F.col("cell").alias("from_cell"), F.col("text").alias("next_text"), F.col("sketch").alias("next_sketch"))
    order = previous_cells(heads.select("cell"))
    top = order.agg(F.max("cell").alias("top"))
    order = order.crossJoin(F.broadcast(top)).select(F.col("cell").alias("at"), F.coalesce("before", "top").alias("before"))  # one row
    joined = heads.join(order, F.col("cell") == F.col("at")).join(lasts, F.col("before") == F.col("from_cell"))
    crossed = joined.withColumn("edited", spliced(half)).withColumn("edited_sketch", sketch(F.col("edited"), words, scale)).select(*kept, sha)
    out = step.where("NOT first").select(*kept, "edited_sha256").unionByName(crossed)
    return out.select(
        "doc_id", "n_chars", "edited_sha256", digest(F.col("sketch")).alias("fingerprint"), digest(F.col("edited_sketch")).alias("edited_fingerprint"),
        likeness(F.col("sketch"), F.col("edited_sketch")).alias("near_edited"), likeness(F.col("sketch"), F.col("next_sketch")).alias("near_next"), containment(F.col("sketch"), F.col("next_sketch")).alias("inside_next"),
    )


def op9_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(table(spark, sf_dir, "documents"))
