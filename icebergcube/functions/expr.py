"""Whole-number expressions over named columns, written once and evaluated by Spark's columns or by numpy arrays.

Tests on summaries have to mean the same to the planner and to the engines inside a task. All values are
whole: measures and thresholds in a spec's unit, counts as they are; so neither side rounds.
"""

from __future__ import annotations

import operator

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

OPS = {"+": operator.add, "-": operator.sub, "*": operator.mul, ">=": operator.ge, ">": operator.gt, "<=": operator.le, "<": operator.lt, "&": operator.and_, "|": operator.or_}


class Expr:
    """A node: `op` over `args`. Comparisons and arithmetic build further nodes."""

    def __init__(self, op: str, *args) -> None:
        self.op, self.args = op, args

    def _with(self, op: str, other) -> Expr:
        return Expr(op, self, other if isinstance(other, Expr) else num(other))

    def __add__(self, o):
        return self._with("+", o)

    def __sub__(self, o):
        return self._with("-", o)

    def __mul__(self, o):
        return self._with("*", o)

    def __ge__(self, o):
        return self._with(">=", o)

    def __gt__(self, o):
        return self._with(">", o)

    def __le__(self, o):
        return self._with("<=", o)

    def __lt__(self, o):
        return self._with("<", o)

    def __and__(self, o):
        return self._with("&", o)

    def __or__(self, o):
        return self._with("|", o)

    def column(self) -> Column:
        a = self.args
        if self.op == "col":
            return F.col(a[0])
        if self.op == "num":
            return F.lit(a[0]) if isinstance(a[0], bool) else F.lit(a[0]).cast("long")
        if self.op == "some":
            return a[0].column().isNotNull()
        if self.op == "choose":
            out = None
            for c, v in a[0]:
                out = F.when(c.column(), v.column()) if out is None else out.when(c.column(), v.column())
            return a[1].column() if out is None else out.otherwise(a[1].column())
        return OPS[self.op](a[0].column(), a[1].column())

    def numpy(self, env: dict[str, np.ndarray]):
        a = self.args
        if self.op == "col":
            return env[a[0]]
        if self.op == "num":
            return a[0]
        if self.op == "some":
            return ~np.isnan(a[0].numpy(env))
        if self.op == "choose":
            out = a[1].numpy(env)
            for c, v in reversed(a[0]):
                out = np.where(c.numpy(env), v.numpy(env), out)
            return out
        return OPS[self.op](a[0].numpy(env), a[1].numpy(env))


def col(name: str) -> Expr:
    return Expr("col", name)


def num(x: int | bool) -> Expr:
    return Expr("num", x)


def some(e: Expr) -> Expr:
    return Expr("some", e)


def choose(cases: list[tuple[Expr, Expr]], otherwise: Expr) -> Expr:
    """The value of the first case whose test holds."""
    return Expr("choose", cases, otherwise)
