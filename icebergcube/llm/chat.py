"""Transcript parsing: a hidden Markov model over speaker markers and line features finds roles, then turns are rendered."""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, table

ROLES = ("system", "user", "assistant")
#: Consecutive rows of one conversation that a task decodes at once.
ROWS = 512
#: Names that stand for a role in front of a line.
NAMES = {
    "system": ("system", "sys", "instructions", "context"),
    "user": ("user", "human", "q", "question", "me", "customer"),
    "assistant": ("assistant", "ai", "bot", "a", "answer", "model"),
}
MARKER = re.compile(r"^\s*(?:<\|(?:im_start\|>)?|\[|#+\s*|\*\*)?\s*([A-Za-z]{1,12})\s*(?:\|>|\]\s*:?|\*\*\s*:?|:(?!\S*//)|\s*$)\s*", re.A)
BARE = re.compile(r"^\s*(?:<\||\[|#+\s|\*\*)")
ROLE_OF = {n: i for i, r in enumerate(ROLES) for n in NAMES[r]}
#: Log weights of a marker: of the state's own role, of another, of none.
OWN, OTHER, NONE = np.log(0.45), np.log(0.01), np.log(0.53)
#: Log weight of keeping the role from line to line inside a paragraph.
STAY = 0.97


def marker(line: str) -> tuple[int | None, str]:
    """(role index or None, the line without its marker). A bare name counts only where a sign or colon sets it off."""
    m = MARKER.match(line)
    if not m or m[1].lower() not in ROLE_OF or not (BARE.match(line) or ":" in m[0]):
        return None, line
    return ROLE_OF[m[1].lower()], line[m.end() :]


def kind(line: str) -> int:
    """Feature of a line: four lengths, with or without a question mark at its end."""
    n = len(line)
    return 2 * ((n > 60) + (n > 160) + (n > 400)) + line.rstrip().endswith("?")


def observe(text: str) -> list[tuple[int | None, int, bool, str]]:
    """(marker, kind, first of its paragraph, content) for every line that is not blank."""
    out, fresh = [], True
    for line in text.split("\n"):
        if not line.strip():
            fresh = True
            continue
        role, rest = marker(line)
        out.append((role, kind(rest), fresh or role is not None, rest))
        fresh = False
    return out


class Model:
    """Start, paragraph-to-paragraph and line-feature log probabilities, from smoothed counts."""

    def __init__(self, start: np.ndarray, follow: np.ndarray, emit: np.ndarray) -> None:
        norm = lambda x: np.log((x + 1) / (x + 1).sum(-1, keepdims=True))
        self.start, self.turn, self.emit = norm(start), norm(follow), norm(emit)
        keep = np.full((len(ROLES), len(ROLES)), (1 - STAY) / (len(ROLES) - 1))
        np.fill_diagonal(keep, STAY)
        self.line = np.log(keep)

    def steps(self, rows: list[list[tuple]]) -> list[tuple[np.ndarray, np.ndarray]]:
        """(transition, emission) for each line."""
        out = []
        for role, k, fresh, _ in (line for r in rows for line in r):
            e = self.emit[:, k] + (NONE if role is None else np.where(np.arange(len(ROLES)) == role, OWN, OTHER))
            out.append((self.turn if fresh else self.line, e))
        return out

    def transfer(self, rows: list[list[tuple]]) -> np.ndarray:
        """Best log weight of the lines from each state before them (the last row: none) to each state after."""
        n = len(ROLES)
        m = np.full((n + 1, n), -np.inf)
        for k, (t, e) in enumerate(self.steps(rows)):
            m = np.concatenate([t, self.start[None]]) + e if k == 0 else (m[:, :, None] + t[None]).max(1) + e
        return m

    def decode(self, rows: list[list[tuple]], before: int, after: int) -> list[int]:
        """Best states of the lines between a state before (len(ROLES): none) and the last line's state."""
        steps, back = self.steps(rows), []
        if not steps:
            return []
        v = (self.start if before == len(ROLES) else steps[0][0][before]) + steps[0][1]
        for t, e in steps[1:]:
            w = v[:, None] + t
            back.append(w.argmax(0))
            v = w.max(0) + e
        path = [after]
        for b in reversed(back):
            path.append(int(b[path[-1]]))
        return path[::-1]


def fit(conversations: DataFrame) -> Model:
    """Counts over all rows: first roles, following roles, line features by role. At most a few dozen numbers reach the driver."""
    at = {r: i for i, r in enumerate(ROLES)}
    own = conversations.where(F.col("role").isin(*ROLES)).select("conv_id", "turn", "role", F.coalesce("text", F.lit("")).alias("text"))
    n = len(ROLES)
    start, follow, emit = np.zeros(n), np.zeros((n, n)), np.zeros((n, 8))
    for r in own.where("turn = 0").groupBy("role").count().collect():
        start[at[r["role"]]] = r["count"]
    after = own.select(F.col("conv_id").alias("c"), (F.col("turn") - 1).alias("t"), F.col("role").alias("next")).distinct()
    pair = own.select("conv_id", "turn", "role").distinct().join(after, (F.col("conv_id") == F.col("c")) & (F.col("turn") == F.col("t")))
    for r in pair.groupBy("role", "next").count().collect():
        follow[at[r["role"]], at[r["next"]]] = r["count"]
    lines = own.select("role", F.explode(F.split("text", "\n")).alias("line")).where(F.trim("line") != "")
    size = F.length("line")
    k = 2 * ((size > 60).cast("int") + (size > 160).cast("int") + (size > 400).cast("int")) + F.rtrim("line").endswith("?").cast("int")
    for r in lines.groupBy("role", k.alias("k")).count().collect():
        emit[at[r["role"]], r["k"]] = r["count"]
    return Model(start, follow, emit)


def _blocks(batches: Iterator[pa.RecordBatch], keys: int):
    """Runs of rows with equal first `keys` columns, across batches."""
    rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns), strict=True))
    yield from groupby(rows, key=lambda r: r[:keys])


def transfers(model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (conv, block), rows in _blocks(batches, 2):
            m = model.value.transfer([observe(r[3]) for r in rows])
            yield pa.RecordBatch.from_arrays([pa.array([conv], pa.string()), pa.array([block], pa.int64()), pa.array([m.ravel().tolist()], pa.list_(pa.float64()))], names=["conv", "block", "m"])

    return run


def borders(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blocks of a conversation in order -> the states before and after each on the best path through all of them."""
    n = len(ROLES)
    for (conv,), rows in _blocks(batches, 1):
        blocks, back, v = [], [], None
        for _, block, flat in rows:
            m = np.array(flat).reshape(n + 1, n)
            blocks.append(block)
            if np.isneginf(m).all():  # no lines: the state passes through
                back.append(np.arange(n) if v is not None else np.full(n, n))
            elif v is None:
                back.append(np.full(n, n))
                v = m[n]
            else:
                w = v[:, None] + m[:n]
                back.append(w.argmax(0))
                v = w.max(0)
        state, out = (int(v.argmax()) if v is not None else n), []
        for block, b in zip(reversed(blocks), reversed(back), strict=True):
            before = n if state == n else int(b[state])
            out.append((conv, block, before, state))
            state = before
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.string(), pa.int64(), pa.int32(), pa.int32()), strict=True)], names=["conv", "block", "before", "after"])


RENDERED = "conv string, turn long, row_key long, found_role string, n_lines int, n_markers int, n_turns int, rendered string"


def renders(model):
    """Rows of one block -> roles of their lines and canonical turns: a header where a turn begins, then its lines."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for (conv, _, before, after), rows in _blocks(batches, 4):
            rows = list(rows)
            seen = [observe(r[5]) for r in rows]
            path = iter(model.value.decode(seen, before, after))
            last, out = (None if before == len(ROLES) else before), []
            for r, lines in zip(rows, seen, strict=True):
                text, first, turns = [], None, 0
                for role, _, _, content in lines:
                    s = next(path)
                    first = s if first is None else first
                    if s != last or role is not None:
                        text.append(f"<|{ROLES[s]}|>\n")
                        turns += 1
                    last = s
                    text.append(content.strip() + "\n")
                out.append((conv, r[4], r[6], None if first is None else ROLES[first], len(lines), sum(x[0] is not None for x in lines), turns, "".join(text)))
            types = (pa.string(), pa.int64(), pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.int32(), pa.string())
            names = ["conv", "turn", "row_key", "found_role", "n_lines", "n_markers", "n_turns", "rendered"]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=names)

    return run


def parse_transcripts(pieces: DataFrame, model: Model, rows: int = ROWS) -> DataFrame:
    """`pieces(conv, turn, text, row_key)`: parts of raw transcripts in the order of turn (ties by row_key) -> RENDERED.

    Exact Viterbi over whole conversations of any length: blocks of `rows` turns become transfer matrices,
    those are chained (one row of twelve numbers per block), and each block is decoded between the states
    that the best path has at its borders. Null texts have no lines; a null conv is one of its own.
    """
    spark = pieces.sparkSession
    shared = spark.sparkContext.broadcast(model)
    own = pieces.select("conv", F.floor(F.coalesce("turn", F.lit(0)) / rows).cast("long").alias("block"), "turn", F.coalesce("text", F.lit("")).alias("text"), "row_key")
    laid = own.select("conv", "block", "turn", "text", "row_key").repartition("conv", "block").sortWithinPartitions("conv", "block", "turn", "row_key")
    matrices = laid.mapInArrow(transfers(shared), "conv string, block long, m array<double>")
    chained = matrices.repartition("conv").sortWithinPartitions("conv", "block").mapInArrow(borders, "conv string, block long, before int, after int")
    ends = materialise(chained, "borders").select(F.col("conv").alias("c"), F.col("block").alias("b"), "before", "after")
    joined = own.join(ends, F.col("conv").eqNullSafe(F.col("c")) & (F.col("block") == F.col("b"))).select("conv", "block", "before", "after", "turn", "text", "row_key")
    return joined.repartition("conv", "block").sortWithinPartitions("conv", "block", "turn", "row_key").mapInArrow(renders(shared), RENDERED)


def as_transcripts(conversations: DataFrame) -> DataFrame:
    """Raw transcripts from labelled turns: each conversation has one of six marker styles, a quarter of its markers is missing."""
    style = F.pmod(F.xxhash64("conv_id"), F.lit(6))
    name = F.coalesce("role", F.lit("user"))
    short = F.when(name == "user", "Q").when(name == "assistant", "A").otherwise("System")
    human = F.when(name == "user", "Human").when(name == "assistant", "AI").otherwise("System")
    forms = [F.concat(F.initcap(name), F.lit(": ")), F.concat(human, F.lit(": ")), F.concat(F.lit("### "), F.initcap(name), F.lit(":\n")), F.concat(F.lit("["), name, F.lit("] ")), F.concat(F.lit("<|im_start|>"), name, F.lit("\n")), F.concat(short, F.lit(": "))]
    head = forms[-1]
    for k in range(len(forms) - 1):
        head = F.when(style == k, forms[k]).otherwise(head)
    lost = F.pmod(F.xxhash64("conv_id", "turn", F.lit(9)), F.lit(4)) == 0
    text = F.concat(F.when(lost, F.lit("")).otherwise(head), F.coalesce("text", F.lit("")))
    return conversations.select(F.col("conv_id").cast("string").alias("conv"), F.col("turn").cast("long").alias("turn"), text.alias("text"), F.xxhash64("role", "text").alias("row_key"))


def op2_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The turns of `conversations`, laid out as raw transcripts with missing markers, parsed and rendered again."""
    talks = table(spark, sf_dir, "conversations")
    return parse_transcripts(as_transcripts(talks), fit(talks)).select(F.col("conv").cast("long").alias("conv_id"), "turn", "found_role", "n_lines", "n_markers", "n_turns", "rendered")
