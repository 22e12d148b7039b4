"""In-memory recursions inside one task: numpy over coded dims, all partitions of a batch and all values of a dim at once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..functions.state import Rules
from ..plans.lattice import bit

#: Floats hold whole numbers up to this exactly; batches with larger sums are summed as integers.
EXACT = float(1 << 53)


def grouped(key: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(keys in use, each row's position among them); keys lie in 0..size-1."""
    if size <= 8 * len(key) + 4096:
        used = np.zeros(size, bool)
        used[key] = True
        return np.flatnonzero(used), (np.cumsum(used) - 1)[key]
    return np.unique(key, return_inverse=True)


def merged(x: dict[str, np.ndarray], how: dict[str, str], at: np.ndarray, count: int) -> dict[str, np.ndarray]:
    """Summaries of `count` groups; rows without a column n count one each."""
    out = {}
    for name, values in x.items():
        if how[name] in ("max", "min"):
            out[name] = np.full(count, -np.inf if how[name] == "max" else np.inf)
            (np.maximum if how[name] == "max" else np.minimum).at(out[name], at, values)
        elif values.dtype == np.float64:
            out[name] = np.bincount(at, values, count)
        else:
            order = np.argsort(at, kind="stable")
            out[name] = np.add.reduceat(values[order], np.searchsorted(at[order], np.arange(count)))
    if "n" not in x:
        out["n"] = np.bincount(at, minlength=count).astype(np.float64)
    return out


class Engine:
    """Passing cells below the partitions of one batch. `dims` are the free dims in the order in which they are taken."""

    def __init__(self, rules: Rules, codes: list[np.ndarray], cards: list[int]) -> None:
        self.rules, self.codes, self.cards = rules, codes, cards
        self.how = {f.name: f.how for f in rules.fields} | {"ok": "sum"}
        self.found: list[tuple[dict[int, np.ndarray], np.ndarray, np.ndarray]] = []

    def test(self, sums: dict[str, np.ndarray], cells: dict[int, np.ndarray]) -> np.ndarray:
        """Keeps the cells that pass; says which are live."""
        with np.errstate(invalid="ignore"):  # caps of empty bins, in cases that are not taken
            passes, alive = self.rules.output.numpy(sums), self.rules.live.numpy(sums)
        good, live = (np.broadcast_to(x, sums["n"].shape) for x in (passes, alive))
        if good.any():
            self.found.append(({d: c[good] for d, c in cells.items()}, sums["n"][good], sums["s"][good]))
        return live | (sums["ok"] > 0) if "ok" in sums else live

    def partitions(self, at: np.ndarray, count: int, x: dict[str, np.ndarray], cells: dict[int, np.ndarray], codes: list[np.ndarray], first: int = 0) -> None:
        """Rows of `count` partitions, never merged: split by each later dim, test all parts, go on with the live ones."""
        for d in range(first, len(self.cards)):
            card, code = self.cards[d], codes[d - first]
            keys, to = grouped(at * card + code, count * card)
            live = self.test(merged(x, self.how, to, len(keys)), here := {**{i: c[keys // card] for i, c in cells.items()}, d: keys % card})
            if d + 1 == len(self.cards) or not live.any():
                continue
            later = codes[d + 1 - first :]
            if live.all():
                self.partitions(to, len(keys), x, here, later, d + 1)
            else:
                rows = live[to]
                self.partitions((np.cumsum(live) - 1)[to[rows]], int(live.sum()), {k: v[rows] for k, v in x.items()}, {i: c[live] for i, c in here.items()}, [c[rows] for c in later], d + 1)

    def paths(self) -> None:
        """Prefixes of the free dims, root first, as numbers: parent and last value of each prefix of each length."""
        last = np.zeros(len(self.codes[0]) if self.codes else 0, np.int64)
        self.parent, self.value, self.width = [None], [None], [1]
        for code, card in zip(self.codes, self.cards, strict=True):
            keys, last_new = grouped(last * card + code, self.width[-1] * card)
            self.parent.append(keys // card)
            self.value.append(keys % card)
            self.width.append(len(keys))
            last = last_new
        self.leaf = last

    def tree(self, at: np.ndarray, count: int, path: np.ndarray, depth: int, x: dict[str, np.ndarray], cells: dict[int, np.ndarray], fresh: bool = True) -> None:
        """Nodes of `count` scopes: the deepest dim's header first, live values opened as scopes of their own one level
        up, then all nodes, dead values included, rolled up into their parents. `fresh`: nodes may repeat."""
        for d in range(depth, 0, -1):
            if fresh or d < depth:
                path = path if d == depth else self.parent[d + 1][path]
                keys, to = grouped(at * self.width[d] + path, count * self.width[d])
                x = merged(x, self.how, to, len(keys))
                at, path = keys // self.width[d], keys % self.width[d]
            card = self.cards[d - 1]
            keys, to = grouped(at * card + self.value[d][path], count * card)
            here = {**{i: c[keys // card] for i, c in cells.items()}, d - 1: keys % card}
            live = self.test(merged(x, self.how, to, len(keys)), here)
            if d > 1 and live.any():
                rows = live[to]
                opened = (np.cumsum(live) - 1)[to[rows]]
                self.tree(opened, int(live.sum()), self.parent[d][path[rows]], d - 1, {k: v[rows] for k, v in x.items()}, {i: c[live] for i, c in here.items()}, False)


def runs(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.Table]:
    """Whole partitions (equal gid and part), many of one gid at a time, from rows sorted by both."""
    held: list[pa.RecordBatch] = []
    size, limit = 0, most

    def cut(whole: pa.Table, end: bool) -> tuple[list[pa.Table], pa.Table | None]:
        gid, part = (whole.column(c).to_numpy() for c in ("gid", "part"))
        new = np.flatnonzero((gid[1:] != gid[:-1]) | (part[1:] != part[:-1])) + 1
        stop = len(gid) if end else (int(new[-1]) if len(new) else 0)
        edges = [0, *(np.flatnonzero(gid[1:stop] != gid[: stop - 1]) + 1).tolist(), stop] if stop else []
        return [whole.slice(a, b - a) for a, b in zip(edges, edges[1:], strict=False)], (None if stop == len(gid) else whole.slice(stop))

    for b in batches:
        held.append(b)
        size += b.num_rows
        if size >= limit:
            done, rest = cut(pa.Table.from_batches(held), False)
            yield from done
            held = rest.combine_chunks().to_batches() if rest is not None else []
            size = sum(h.num_rows for h in held)
            limit = max(most, 2 * size)
    if size:
        yield from cut(pa.Table.from_batches(held), True)[0]


def coded(column: pa.ChunkedArray) -> tuple[np.ndarray, pa.Array]:
    """(codes, values); NULL is a value like any other."""
    d = pc.dictionary_encode(column.combine_chunks(), null_encoding="encode")
    d = d.chunk(0) if isinstance(d, pa.ChunkedArray) else d
    return d.indices.to_numpy(zero_copy_only=False).astype(np.int64), d.dictionary


def measures_of(table: pa.Table, rules: Rules, tuples: bool) -> dict[str, np.ndarray]:
    """The summary columns of rows; of tuples (rows with m) without n, which is one each."""
    if tuples:
        m = table.column("m").to_numpy().astype(np.float64)
        x = {f.name: f.numpy({"m": m}) for f in rules.fields if f.name != "n"}
    else:
        x = {}
        for f in rules.fields:
            c = table.column(f.name)
            if f.how in ("max", "min"):
                none = -np.inf if f.how == "max" else np.inf
                x[f.name] = pc.fill_null(c.cast(pa.float64()), none).to_numpy()
            else:  # null where a mark stands for the bins
                x[f.name] = pc.fill_null(c, 0).to_numpy()
        if "ok" in table.column_names:
            x["ok"] = table.column("ok").to_numpy().astype(np.float64)
    for name in x:
        total = np.abs(x[name].astype(np.float64)).sum()
        if total < EXACT:
            x[name] = x[name].astype(np.float64)
        elif np.isfinite(total):
            x[name] = x[name].astype(np.int64)
    return x


def local_cells(rules: Rules, dims: tuple[str, ...], order: tuple[str, ...], how: str, target: int = 1 << 16):
    """Batches sorted by (gid, part) -> passing proper descendants of each partition: dims, gid, n, s in units.

    `order`: how partitions refine, first to last; a partition's free dims come after its last fixed one. The
    tree lays the same dims from leaf to root.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in runs(batches, target):
            gid = table.column("gid")[0].as_py()
            fixed = [d for d in order if not gid & bit(dims, d)]
            free = list(order[order.index(fixed[-1]) + 1 :] if fixed else order)
            if how == "tree":
                free.reverse()
            keys = {d: coded(table.column(d)) for d in fixed}
            at, count = np.zeros(table.num_rows, np.int64), 1
            for codes, values in keys.values():
                used, at = grouped(at * len(values) + codes, count * len(values))
                count = len(used)
            head = np.zeros(count, np.int64)
            head[at] = np.arange(table.num_rows)  # a row of each partition tells its fixed values
            own = {d: (codes[head], values) for d, (codes, values) in keys.items()}
            coding = [coded(table.column(d)) for d in free]
            engine = Engine(rules, [c for c, _ in coding], [len(v) for _, v in coding])
            x, start = measures_of(table, rules, "m" in table.column_names), {-1: np.arange(count)}
            if how == "partition":
                engine.partitions(at, count, x, start, engine.codes)
            else:
                engine.paths()
                engine.tree(at, count, engine.leaf, len(free), x, start)
            yield from written(engine.found, table, dims, fixed, free, own, [v for _, v in coding])

    return run


def written(found, table: pa.Table, dims: tuple[str, ...], fixed: list[str], free: list[str], own, values: list[pa.Array], rows: int = 1 << 16) -> Iterator[pa.RecordBatch]:
    """Cells of several group-bys as record batches, values looked up once a batch."""
    full = sum(bit(dims, d) for d in dims if d not in fixed)
    held: list = []

    def flush() -> pa.RecordBatch:
        sizes = [len(n) for _, n, _ in held]
        cols = []
        for d in dims:
            if d in fixed:
                codes, taken = own[d]
                at = np.concatenate([codes[cells[-1]] for cells, _, _ in held])
                cols.append(taken.take(pa.array(at)))
            elif d in free:
                k = free.index(d)
                at = np.concatenate([cells.get(k, np.full(len(n), -1)) for cells, n, _ in held])
                cols.append(values[k].take(pa.array(at, mask=at < 0)))
            else:
                cols.append(pa.nulls(sum(sizes), table.schema.field(d).type))
        gid = np.repeat([full - sum(bit(dims, free[k]) for k in cells if k >= 0) for cells, _, _ in held], sizes)
        n, s = (np.concatenate([h[i] for h in held]).astype(np.int64) for i in (1, 2))
        return pa.RecordBatch.from_arrays([*cols, pa.array(gid.astype(np.int64)), pa.array(n), pa.array(s)], names=[*dims, "gid", "n", "s"])

    size = 0
    for f in found:
        held.append(f)
        size += len(f[1])
        if size >= rows:
            yield flush()
            held, size = [], 0
    if held:
        yield flush()
