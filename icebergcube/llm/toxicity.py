"""Toxicity: a bidirectional gated recurrent network with attention over word and character inputs, in numpy.

Both recurrences run once over a text, in blocks of BLOCK words that each begin LEAD words early (at the text's border: at
the border); attention then pools the states of every window, one beginning at every word. So the windows, which
overlap in all but one word, share their states, and a word costs about one step of each recurrence.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import column, table
from .textnum import Hasher, chunks, hand_back, words

#: Words in a window; a window begins at every word from which so many follow, and at the first word of a shorter text.
WINDOW = 32
#: Words of context that a recurrence has read before its first state counts, and words of a block.
LEAD, BLOCK = 16, 32
#: One in so many windows is drawn anew for each epoch's steps, beside the strongest of each document among all windows.
DRAW = 200
HIDDEN, EMBED = 8, 8
WORD_ROWS, CHAR_ROWS = 1 << 16, 1 << 15
#: Bytes from the start and from the end of a word that its character inputs cover.
HEADS, TAILS = (3, 4, 5, 6, 7), (3, 5)
INPUTS = 1 + len(HEADS) + len(TAILS)
#: The fit's bound: so many labelled documents at most, those of the lowest hashes, each read whole.
FIT_DOCS = 3000
THRESHOLD = 0.3
EPOCHS, RATE, BATCH = 8, 0.02, 256
PAD = 0
#: Table rows that fewer fitted documents hold (of FIT_DOCS; of fewer documents in proportion, 4 at least) stay zero: they
#: would only be learnt by heart.
LEAST_DOCS = 8

#: Bytes of words are digits, letters and whatever is not ASCII.
WORD_BYTES = np.zeros(256, bool)
WORD_BYTES[48:58] = WORD_BYTES[65:91] = WORD_BYTES[97:123] = WORD_BYTES[128:] = True


def features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(words x INPUTS table rows, row of each word): the word, its openings and its endings, hashed into tables."""
    start, end, row = words(data, offsets, WORD_BYTES)
    h = Hasher(data)
    out = np.empty((len(start), INPUTS), np.int32)
    out[:, 0] = 1 + h(start, end) % np.uint64(WORD_ROWS - 1)
    for k, n in enumerate(HEADS):
        x = h(start, np.minimum(start + n, end)) + np.uint64(n * 7919)
        out[:, 1 + k] = np.where(end - start >= n, WORD_ROWS + 1 + x % np.uint64(CHAR_ROWS - 1), PAD)
    for k, n in enumerate(TAILS):
        x = h(np.maximum(end - n, start), end) + np.uint64(n * 104729)
        out[:, 1 + len(HEADS) + k] = np.where(end - start > n, WORD_ROWS + 1 + x % np.uint64(CHAR_ROWS - 1), PAD)
    return out, row


def window_starts(count: int) -> np.ndarray:
    """Starts of all overlapping windows of `count` words."""
    return np.arange(max(1, count - WINDOW + 1))


def sigmoid(x: np.ndarray) -> np.ndarray:
    return np.float32(0.5) * np.tanh(np.float32(0.5) * x) + np.float32(0.5)


@dataclass
class Net:
    """Parameters by name; inputs are summed embeddings, the two recurrences share nothing else."""

    p: dict[str, np.ndarray]

    @staticmethod
    def fresh(seed: int, lean: np.ndarray) -> Net:
        """`lean`: per table row, how much likelier toxic texts hold it; it seeds the first coordinate."""
        r = np.random.default_rng(seed)
        g = lambda *shape, s: (r.standard_normal(shape) * s).astype(np.float32)
        table_ = g(WORD_ROWS + CHAR_ROWS, EMBED, s=0.02)
        table_[:, 0] = lean
        table_[PAD] = 0
        p = {"table": table_, "att": g(2 * HIDDEN, s=0.1), "out": g(2 * HIDDEN, s=0.3), "bias": np.full(1, -2.0, np.float32)}
        for d in "fb":
            p |= {f"w{d}": g(EMBED, 3 * HIDDEN, s=0.4), f"u{d}": g(HIDDEN, 3 * HIDDEN, s=0.3), f"c{d}": np.zeros(3 * HIDDEN, np.float32)}
        return Net(p)

    def _pass(self, x: np.ndarray, mask: np.ndarray, d: str, keep: bool):
        """One direction over (time, batch, 3 * HIDDEN) projected inputs; padded steps leave the state as it is."""
        u, H = self.p[f"u{d}"], HIDDEN
        h = np.zeros((x.shape[1], H), np.float32)
        out = np.empty((*x.shape[:2], H), np.float32)
        saved = []
        for t in range(len(x)) if d == "f" else range(len(x) - 1, -1, -1):
            zr = sigmoid(x[t, :, : 2 * H] + h @ u[:, : 2 * H])
            z, r = zr[:, :H], zr[:, H:]
            n = np.tanh(x[t, :, 2 * H :] + (r * h) @ u[:, 2 * H :])
            m = mask[t][:, None]
            new = h + m * z * (n - h)
            if keep:
                saved.append((t, h, z, r, n, m))
            h = out[t] = new
        return out, saved

    def run(self, e: np.ndarray, mask: np.ndarray, keep: bool = False):
        """Embedded clips (LEAD + WINDOW + LEAD, batch, EMBED) with their masks -> logits of the windows, what backward needs.

        One recurrence reads from the clip's start to the window's end, the other from the clip's end to the window's start.
        """
        p, far = self.p, LEAD + WINDOW
        f, sf = self._pass(e[:far] @ p["wf"] + p["cf"], mask[:far], "f", keep)
        b, sb = self._pass(e[LEAD:] @ p["wb"] + p["cb"], mask[LEAD:], "b", keep)
        s = np.concatenate([f[LEAD:], b[:WINDOW]], 2)
        a = s @ p["att"] + np.where(mask[LEAD:far] > 0, 0, np.float32(-1e9))
        a = np.exp(a - a.max(0))
        a /= a.sum(0)
        pooled = (a[:, :, None] * s).sum(0)
        return pooled @ p["out"] + p["bias"][0], (e, s, a, pooled, sf, sb)

    def backward(self, saved, dlogit) -> dict[str, np.ndarray]:
        """Gradients by name; `values` holds those of the embedded words of the windows themselves."""
        e, s, a, pooled, sf, sb = saved
        H, g, far = HIDDEN, {}, LEAD + WINDOW
        g["out"], g["bias"] = pooled.T @ dlogit, np.array([dlogit.sum()], np.float32)
        dp = dlogit[:, None] * self.p["out"]
        da = (s * dp).sum(2)
        da = a * (da - (a * da).sum(0))
        g["att"] = np.einsum("tbh,tb->h", s, da)
        ds = a[:, :, None] * dp + da[:, :, None] * self.p["att"]
        lead = np.zeros((LEAD, *ds.shape[1:2], H), np.float32)
        de = np.zeros((WINDOW, *e.shape[1:]), np.float32)
        for d, steps, part, own, inner in (
            ("f", sf, np.concatenate([lead, ds[:, :, :H]]), e[:far], slice(LEAD, None)),
            ("b", sb, np.concatenate([ds[:, :, H:], lead]), e[LEAD:], slice(None, WINDOW)),
        ):
            u, w = self.p[f"u{d}"], self.p[f"w{d}"]
            gu, gx = np.zeros_like(u), np.zeros((*own.shape[:2], 3 * H), np.float32)
            dh = np.zeros((e.shape[1], H), np.float32)
            for t, h, z, r, n, m in reversed(steps):
                dh = dh + part[t]
                dn = dh * m * z * (1 - n * n)
                dz = dh * m * (n - h) * z * (1 - z)
                drh = dn @ u[:, 2 * H :].T
                dr = drh * h * r * (1 - r)
                gu[:, 2 * H :] += (r * h).T @ dn
                zr = np.concatenate([dz, dr], 1)
                gu[:, : 2 * H] += h.T @ zr
                gx[t] = np.concatenate([zr, dn], 1)
                dh = dh * (1 - m * z) + drh * r + zr @ u[:, : 2 * H].T
            g[f"u{d}"], g[f"c{d}"] = gu, gx.sum((0, 1))
            g[f"w{d}"] = own.reshape(-1, EMBED).T @ gx.reshape(-1, 3 * H)
            de += gx[inner] @ w.T
        g["values"] = de
        return g


class Sweep:
    """Logits of the windows at all words of many texts; blocks of all texts take their steps side by side."""

    WORDS = 1 << 18

    def __init__(self, net: Net) -> None:
        H, self.net = HIDDEN, net
        half = np.concatenate([np.full(2 * H, 0.5, np.float32), np.ones(H, np.float32)])  # sigmoid(x) is 0.5 tanh(x / 2) + 0.5
        self.w = [np.ascontiguousarray(net.p[f"w{d}"] * half) for d in "fb"]
        self.c = [net.p[f"c{d}"] * half for d in "fb"]
        self.u = [np.ascontiguousarray(net.p[f"u{d}"] * half) for d in "fb"]
        self.ends = [np.stack([net.p["att"][k * H : (k + 1) * H], net.p["out"][k * H : (k + 1) * H]], 1) for k in (0, 1)]

    def embed(self, ids: np.ndarray) -> np.ndarray:
        t = self.net.p["table"]
        e = t[ids[:, 0]]
        for c in range(1, INPUTS):
            e += t[ids[:, c]]
        return e

    def direction(self, k: int, e: np.ndarray, begin: np.ndarray, size: np.ndarray, out: np.ndarray) -> None:
        """Writes attention and output shares of each word's state. A word that another block only reads as its lead is
        written by that block first (or with the same state), as a lead ends before any later block comes so far."""
        H = HIDDEN
        x = e @ self.w[k]
        x += self.c[k]
        order = np.argsort(-size, kind="stable")
        begin, size = begin[order], size[order]
        gates, news = np.ascontiguousarray(self.u[k][:, : 2 * H]), np.ascontiguousarray(self.u[k][:, 2 * H :])
        h = np.zeros((len(size), H), np.float32)
        going = np.searchsorted(-size, -np.arange(size[0]), "left")
        for t in range(size[0]):
            n = going[t]
            h = h[:n]
            at = begin[:n] + t if k == 0 else begin[:n] - t
            now = x[at]
            zr = h @ gates
            zr += now[:, : 2 * H]
            np.tanh(zr, out=zr)
            zr *= np.float32(0.5)
            zr += np.float32(0.5)
            g = (zr[:, H:] * h) @ news
            g += now[:, 2 * H :]
            np.tanh(g, out=g)
            g -= h
            g *= zr[:, :H]
            h += g
            out[at] = h @ self.ends[k]

    def shares(self, ids: np.ndarray, count: np.ndarray) -> np.ndarray:
        """(words, 2): attention logit and output share of each word's two states."""
        stop = np.cumsum(count)
        blocks = -(-count // BLOCK)
        first = np.repeat(stop - count, blocks)
        last = np.repeat(stop, blocks)
        start = first + BLOCK * (np.arange(blocks.sum()) - np.repeat(np.cumsum(blocks) - blocks, blocks))
        end = np.minimum(start + BLOCK, last)
        e = self.embed(ids)
        out = np.zeros((2, len(ids), 2), np.float32)
        early, late = np.maximum(start - LEAD, first), np.minimum(end + LEAD, last)
        self.direction(0, e, early, end - early, out[0])
        self.direction(1, e, late - 1, late - start, out[1])
        return out.sum(0)

    def some(self, ids: np.ndarray, count: np.ndarray) -> np.ndarray:
        both = self.shares(ids, count).astype(np.float64)
        e = np.exp(both[:, 0] - both[:, 0].max())
        q = e * both[:, 1]
        stop = np.cumsum(count)
        out = np.full(len(ids), -np.inf, np.float32)
        if len(ids) >= WINDOW:
            sums = [e, q]
            for k in range(WINDOW.bit_length() - 1):  # sums over 2, 4, 8 ... words
                sums = [x[: -(1 << k)] + x[1 << k :] for x in sums]
            out[: len(sums[0])] = sums[1] / sums[0]
        out[np.repeat(stop, count) - np.arange(len(ids)) < WINDOW] = -np.inf
        short = np.flatnonzero((count > 0) & (count < WINDOW))
        if len(short):
            full = np.flatnonzero(count)
            head = stop[full] - count[full]
            whole = np.add.reduceat(q, head) / np.add.reduceat(e, head)
            out[stop[short] - count[short]] = whole[np.searchsorted(full, short)]
        return out + self.net.p["bias"][0]

    def __call__(self, ids: np.ndarray, count: np.ndarray) -> np.ndarray:
        """Words of texts in order and the words of each text -> per word, the logit of the window that begins there; -inf where none does."""
        out, stop, row = [np.zeros(0, np.float32)], np.concatenate([[0], np.cumsum(count)]), 0
        while row < len(count):
            to = max(row + 1, int(np.searchsorted(stop, stop[row] + self.WORDS, "right")) - 1)
            if stop[to] > stop[row]:
                out.append(self.some(ids[stop[row] : stop[to]], count[row:to]))
            row = to
        return np.concatenate(out)


def leaning(docs: list[np.ndarray], label: np.ndarray) -> np.ndarray:
    """Smoothed log odds of each table row between toxic and other documents, scaled to small numbers."""
    has = np.zeros((2, WORD_ROWS + CHAR_ROWS), np.float32)
    for rows, y in zip(docs, label, strict=True):
        has[int(y)][np.unique(rows)] += 1
    rate = (has + 0.3) / (np.bincount(label, minlength=2)[:, None] + 0.6)
    odds = np.log(rate[1] / rate[0])
    odds[has.sum(0) < 2] = 0
    odds[PAD] = 0
    return np.clip(odds / 4, -1, 1).astype(np.float32)


def fit(texts: Iterable[bytes | pa.Buffer], count: int, label: np.ndarray, seed: int = 7) -> Net:
    """Windows inherit their document's label at first; later a toxic document vouches for its strongest windows only,
    and other documents for their strongest and a few more. Before each epoch all windows of all documents are scored to
    find the strongest; the steps take those and windows drawn anew."""
    r = np.random.default_rng(seed)
    epochs = max(EPOCHS, min(40, EPOCHS * FIT_DOCS // max(1, count)))  # few documents: as many steps
    size = max(32, min(BATCH, BATCH * count // FIT_DOCS))
    docs = []
    for t in texts:
        data = np.frombuffer(t, np.uint8)
        docs.append(features(data, np.array([0, len(data)]))[0])
    label = label.astype(np.int64)
    if not any(map(len, docs)) or label.min(initial=1) == label.max(initial=0):
        return Net.fresh(seed, np.zeros(WORD_ROWS + CHAR_ROWS, np.float32))
    # half the documents give the other half their leanings, so that none sees its own label in its inputs
    side = r.integers(0, 2, len(docs))
    lean = [leaning([d for d, s in zip(docs, side, strict=True) if s != k], label[side != k]) for k in (0, 1)]
    net = Net.fresh(seed, leaning(docs, label))
    often = np.zeros(WORD_ROWS + CHAR_ROWS, np.int32)
    for d in docs:
        often[np.unique(d)] += 1
    rare = often < min(LEAST_DOCS, max(4, LEAST_DOCS * count // FIT_DOCS))
    net.p["table"][rare] = 0
    shift = np.stack([np.where(rare, 0, v - net.p["table"][:, 0]) for v in lean]).astype(np.float32)
    # all words once, and for each window where it starts and how far its document goes
    tokens = np.concatenate([np.zeros((1, INPUTS), np.int32), *docs])
    ends = 1 + np.cumsum([len(d) for d in docs])
    starts = [window_starts(len(d)) + e - len(d) for d, e in zip(docs, ends, strict=True) if len(d)]
    owner = np.repeat([k for k, d in enumerate(docs) if len(d)], [len(x) for x in starts])
    starts, stops = np.concatenate(starts), ends[owner]
    begins = stops - np.array([len(d) for d in docs], np.int64)[owner]
    sizes = np.array([len(d) for d in docs], np.int64)
    many = len(docs)
    del docs

    def gather(pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = starts[pick][None, :] + np.arange(-LEAD, WINDOW + LEAD)[:, None]
        inside = (at >= begins[pick][None, :]) & (at < stops[pick][None, :])
        return tokens[np.where(inside, at, 0)], inside.astype(np.float32)

    per = np.bincount(owner, minlength=many)
    one = (np.cumsum(per) - per + (r.random(many) * per).astype(np.int64))[per > 0]
    weight = r.random(len(owner)) < 1 / DRAW
    weight[one] = True
    moment = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items() if k != "table"}
    square = np.full(WORD_ROWS + CHAR_ROWS, 1e-8, np.float32)
    step = 0
    for epoch in range(epochs):
        if epoch:
            logit = Sweep(net)(tokens[1:], sizes)[starts - 1]
            best = np.full(many, -np.inf)
            np.maximum.at(best, owner, logit)
            top = logit >= best[owner] - 1e-6
            drawn = r.random(len(owner))
            weight = top | np.where(label[owner] == 1, (logit > 0) & (drawn < 1 / DRAW), drawn < 0.15 / DRAW)
        chosen = r.permutation(np.flatnonzero(weight))
        for k in range(0, len(chosen), size):
            pick = chosen[k : k + size]
            step += 1
            y = label[owner[pick]].astype(np.float32)
            x, m = gather(pick)
            e = net.p["table"][x].sum(2)
            e[:, :, 0] += shift[side[owner[pick]][None, :, None], x].sum(2)
            logit, saved = net.run(e, m, True)
            g = net.backward(saved, (sigmoid(logit) - y).astype(np.float32) / len(pick))
            inner = slice(LEAD, LEAD + WINDOW)
            rows, values = x[inner].reshape(-1, INPUTS), (g.pop("values") * m[inner, :, None]).reshape(-1, EMBED)
            rate = RATE * min(1.0, 3 * (1 - epoch / epochs))
            for name, v in g.items():
                a, b = moment[name]
                a += 0.1 * (v - a)
                b += 0.01 * (v * v - b)
                net.p[name] -= np.float32(rate) * (a / (1 - 0.9**step)) / (np.sqrt(b / (1 - 0.99**step)) + 1e-8)
            live = np.abs(values).sum(1) > 0
            energy = (values[live] ** 2).mean(1)
            for c in range(INPUTS):
                at = rows[live, c]
                np.add.at(square, at, energy)
                np.add.at(net.p["table"], at, -np.float32(rate) * values[live] / np.sqrt(square[at] + 1e-6)[:, None] * 0.3)
            net.p["table"][rare] = 0
    return net


class Scorer:
    """Scores whole texts by the windows at all their words."""

    def __init__(self, net: Net) -> None:
        self.sweep, self.empty = Sweep(net), net.p["bias"][0]

    def __call__(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """A score in 0..1 per row: that of its strongest window; without words, that of an empty window."""
        ids, row = features(data, offsets)
        count = np.bincount(row, minlength=len(offsets) - 1)
        best = np.full(len(count), self.empty, np.float32)
        if len(ids):
            some = np.flatnonzero(count)
            best[some] = np.maximum.reduceat(self.sweep(ids, count), np.cumsum(count)[some] - count[some])
        return sigmoid(best)


def score_batches(model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(pickle.loads(model.value))
        for batch in batches:
            parts = [scorer(data, offsets) for _, _, data, offsets in chunks(batch.column(batch.num_columns - 1), 1 << 19)]
            score = np.concatenate(parts).astype(np.float64) if parts else np.zeros(0)
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(score)], names=[*batch.schema.names[:-1], "score"])
        hand_back()

    return run


def held_out(id_col: str = "doc_id"):
    """Rows whose labels are never read: crc32 of the id's text leaves 2 modulo 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, limit: int = FIT_DOCS) -> Net:
    """Fits on labelled rows outside the held-out part: of all there are, `limit` by lowest hash of the id (a top-k
    over ids and labels, then one over their texts), each read whole. Null labels are skipped, a document with several labels
    counts once (toxic if any is 1), and of several texts under one id one is read."""
    known = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").where(~held_out()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id").limit(limit)
    own = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(chosen), "doc_id")
    rows = own.groupBy("doc_id", "toxic").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).cast("binary").alias("text"))
    rows = rows.orderBy("doc_id").select("text", "toxic").toArrow()  # `limit` rows
    net = fit((t.as_buffer() for t in rows.column("text")), len(rows), rows.column("toxic").to_numpy().astype(np.int64))
    del rows
    hand_back()  # the driver's own Python
    return net


def score(docs: DataFrame, net: Net, keep: list[str]) -> DataFrame:
    """keep... and the score of each whole text; null and empty texts get the score of an empty window."""
    model = docs.sparkSession.sparkContext.broadcast(pickle.dumps(net))
    schema = docs.select(*keep).schema.add("score", "double")
    return docs.select(*keep, F.coalesce("text", F.lit("")).alias("_text")).mapInArrow(score_batches(model), schema)


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """-> doc_id, held_out, score, predicted: one row per row of `docs`; a null doc_id is not held out."""
    out = score(docs.select("doc_id", "text"), train(docs, labels), ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows whose text scores below `threshold`, with all their columns."""
    names = docs.columns
    plain = docs.select(*[column(c).alias(f"c{k}") for k, c in enumerate(names)], F.col("text"))
    out = score(plain, train(docs, labels), [f"c{k}" for k in range(len(names))]).where(F.col("score") < threshold)
    return out.select(*[F.col(f"c{k}").alias(c) for k, c in enumerate(names)])


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
