"""Packs token sequences: non-negative least squares over shallow length combinations, then a greedy rest."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import materialise, ranked, table

WINDOW = 1024
#: Lengths are counted in units of WINDOW / UNITS ids, rounded up, so that a combination never overfills.
UNITS = 128
#: Lengths in one combination.
DEPTH = 3
END = 0
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"


def vocabulary() -> str:
    """The public byte-level vocabulary, as ranks; with the added tokens equal to byte_bpe_50k.json id for id."""
    from icebergcube import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def added_tokens() -> dict[str, int]:
    """Strings that the json's tokenizer finds in texts before any merge, with their ids; the ranks lack them."""
    import json

    from icebergcube import _tokenizer_assets

    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        return {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}


def encoder(path: str, added: dict[str, int]):
    import base64

    from icebergcube import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("byte_bpe_50k", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)


def cut(path: str, window: int, added: dict[str, int]):
    """Arrow batches of (doc_id, text) -> pieces: whole windows, then what is left of the document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, added)
        for batch in batches:
            rows: list[tuple] = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = np.append(np.array(enc.encode(text.as_py() or "", allowed_special="all"), dtype="<u4"), np.uint32(END)).astype("<u4")
                for at in range(0, len(ids), window):
                    part = ids[at : at + window]
                    rows.append((doc, at, len(part), zlib.crc32(part.tobytes()), len(ids)))
            names = ("doc_id", "start", "length", "ids_crc32", "doc_tokens")
            cols = list(zip(*rows, strict=True)) if rows else [()] * len(names)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=list(names))

    return run


def combinations(units: int, depth: int) -> list[tuple[int, ...]]:
    """Descending tuples of at most `depth` positive parts that sum to `units`."""
    found: list[tuple[int, ...]] = []

    def grow(left: int, most: int, parts: tuple[int, ...]) -> None:
        if left == 0:
            found.append(parts)
        elif len(parts) < depth:
            for p in range(min(left, most), 0, -1):
                if p * (depth - len(parts)) < left:
                    break
                grow(left - p, p, (*parts, p))

    grow(units, units, ())
    return found


def nnls(a: np.ndarray, b: np.ndarray, limit: int = 600) -> np.ndarray:
    """min |a x - b|, x >= 0, by an active set: free the variable of steepest descent, step back at the boundary."""
    n = a.shape[1]
    x, free = np.zeros(n), np.zeros(n, bool)
    tol = 1e-9 * max(1.0, float(np.abs(a.T @ b).max(initial=0)))
    for _ in range(limit):
        w = a.T @ (b - a @ x)
        w[free] = -np.inf
        k = int(w.argmax())
        if w[k] <= tol:
            break
        free[k] = True
        while True:
            z = np.zeros(n)
            z[free] = np.linalg.lstsq(a[:, free], b, rcond=None)[0]
            if z[free].min() > 0:
                x = z
                break
            bad = free & (z <= 0)
            step = min((x[bad] / np.maximum(x[bad] - z[bad], 1e-30)).min(), 1.0)
            x = np.maximum(x + step * (z - x), 0)
            x[bad & (x <= 1e-12)] = 0
            free &= x > 0
            if not free.any():
                break
    return x


def plan(counts: np.ndarray, units: int = UNITS, depth: int = DEPTH) -> list[tuple[tuple[int, ...], int]]:
    """Histogram of unit lengths (index 1..units) -> combinations and how often to use each; uses every piece once."""
    left = counts.astype(np.int64).copy()
    out: list[tuple[tuple[int, ...], int]] = []
    if left[units]:
        out.append(((units,), int(left[units])))
        left[units] = 0
    if left.sum():
        combos = [c for c in combinations(units, depth) if len(c) > 1 and all(left[p] for p in c)]
        if combos:
            a = np.zeros((units + 1, len(combos)))
            for j, c in enumerate(combos):
                for p in c:
                    a[p, j] += 1
            scale = float(left.max())
            x = nnls(a, left / scale) * scale
            for j in np.argsort(-x, kind="stable"):
                parts, need = combos[j], np.bincount(combos[j], minlength=units + 1)
                times = min(int(round(x[j])), int((left[need > 0] // need[need > 0]).min()))
                if times > 0:
                    out.append((parts, times))
                    left -= times * need
    while left.sum():  # longest first, filled with the longest that fit; each turn uses up a length
        parts, room, rest = [], units, left.copy()
        while True:
            fit = np.flatnonzero(rest[: room + 1])
            if not len(fit):
                break
            p = int(fit[-1])
            many = min(int(rest[p]), room // p)
            parts += [p] * many
            rest[p] -= many
            room -= p * many
        need = np.bincount(parts, minlength=units + 1)
        times = int((left[need > 0] // need[need > 0]).min())
        out.append((tuple(parts), times))
        left -= times * need
    return out


def slots(chosen: list[tuple[tuple[int, ...], int]]) -> list[tuple[int, int, int, int, int]]:
    """(unit length, first rank, rank after the last, first sequence, place): runs of ranks and where they go."""
    used: dict[int, int] = {}
    out, base = [], 0
    for parts, times in chosen:
        for place, p in enumerate(parts):
            first = used.get(p, 0)
            out.append((p, first, first + times, base, place))
            used[p] = first + times
        base += times
    return out


def pack(docs: DataFrame, window: int = WINDOW, path: str | None = None) -> DataFrame:
    """-> doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, sequence_tokens, padded_to.

    A null text is empty and still has its end id. Null and repeated doc_ids pack as rows of their own.
    The histogram (at most UNITS counts) is all that reaches the driver; the table of slots is bounded by
    the number of combinations used, so it is broadcast.
    """
    spark = docs.sparkSession
    pieces = docs.select("doc_id", "text").mapInArrow(cut(path or vocabulary(), window, added_tokens()), PIECES)
    grain = window // UNITS
    unit = F.ceil(F.col("length") / grain).cast("int")
    pieces = materialise(pieces.withColumn("unit", unit).withColumn("rid", F.monotonically_increasing_id()), "pieces")
    counts = np.zeros(UNITS + 1, np.int64)
    for r in pieces.groupBy("unit").count().collect():
        counts[r["unit"]] = r["count"]
    runs = slots(plan(counts))
    where = spark.createDataFrame(runs, "u int, lo long, hi long, base long, place int")
    known = ranked(pieces, "unit", "rid", int(counts.sum()), "rank")
    put = known.join(F.broadcast(where), (F.col("unit") == F.col("u")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    put = put.withColumn("sequence_id", F.col("base") + F.col("rank") - F.col("lo"))
    one = Window.partitionBy("sequence_id")
    ahead = one.orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    put = put.withColumn("offset", F.coalesce(F.sum("length").over(ahead), F.lit(0))).withColumn("sequence_tokens", F.sum("length").over(one))
    exact = F.col("sequence_tokens").bitwiseAND(F.col("sequence_tokens") - 1) == 0
    return put.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "sequence_tokens", F.when(exact, F.col("sequence_tokens")).otherwise(window).alias("padded_to"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
