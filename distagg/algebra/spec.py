"""Aggregations that say how they split.

A state is a tuple of plain values with a declared schema, so partial results
travel as typed columns.  An aggregation is told in one of two styles: the
iterator style maps a sequence of rows to a state and a sequence of states to a
state; the accumulator style has a first state, a step for a row and a merge of
two states.  ``associative`` allows levels of merging between the first and the
last; ``holistic`` aggregations have no useful partial state at all.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass, replace
from enum import Enum

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from distagg.algebra.columns import Columns, best_rows, built_in


def itself(state: tuple) -> list[tuple]:
    """The result that is the state."""
    return [state]


class NotSplittable(ValueError):
    """The aggregation has no partial form."""


class NotAssociative(ValueError):
    """Levels between the first and the last are not allowed."""


class BudgetExceeded(RuntimeError):
    """A first stage would hold more than it may."""


class Shape(Enum):
    """Plan shapes that the algebra of an aggregation allows."""

    ONE_PHASE = "holistic"
    TWO_PHASE = "decomposable"
    TREE = "associative-decomposable"


@dataclass(frozen=True)
class Spec:
    """An aggregation: schemas, functions of either style, and properties.

    ``final`` turns a state into any number of output rows.  ``whole`` is the
    plain reducer over all rows of a group, for holistic aggregations.
    ``arrow`` names built-in column aggregates (function, argument place) that
    compute the state, if there are such; ``columns`` computes the states of many
    groups at once in another way.
    """

    name: str
    state: str
    out: str
    final: Callable[[tuple], Iterable[tuple]] = itself
    initial: Callable[[list[tuple]], tuple] | None = None
    combine: Callable[[list[tuple]], tuple] | None = None
    init: Callable[[], tuple] | None = None
    step: Callable[[tuple, tuple], tuple] | None = None
    merge: Callable[[tuple, tuple], tuple] | None = None
    whole: Callable[[list[tuple]], Iterable[tuple]] | None = None
    associative: bool = True
    arrow: tuple[tuple[str, int], ...] | None = None
    columns: Columns | None = None

    @property
    def shape(self) -> Shape:
        if self.combine is None and self.merge is None:
            return Shape.ONE_PHASE
        return Shape.TREE if self.associative else Shape.TWO_PHASE

    def as_iterator(self) -> Spec:
        """The iterator style; a fold over steps and merges if need be."""
        if self.initial is not None:
            return self
        if self.step is None:
            raise NotSplittable(self.name)

        def initial(rows):
            state = self.init()
            for r in rows:
                state = self.step(state, r)
            return state

        def combine(states):
            first, *rest = states
            for s in rest:
                first = self.merge(first, s)
            return first

        return replace(self, initial=initial, combine=combine)

    def as_accumulator(self) -> Spec:
        """The accumulator style; an iterator pays a state and a merge per row."""
        if self.step is not None:
            return self
        if self.initial is None:
            raise NotSplittable(self.name)

        def step(state, row):
            one = self.initial([row])
            return one if state is None else self.combine([state, one])

        def merge(a, b):
            return b if a is None else a if b is None else self.combine([a, b])

        return replace(self, init=lambda: None, step=step, merge=merge)

    def reduce(self, rows: list[tuple]) -> list[tuple]:
        """The answer over a whole group, without any split."""
        if self.whole is not None:
            return list(self.whole(rows))
        it = self.as_iterator()
        return list(it.final(it.combine([it.initial(rows)])))


REGISTRY: dict[str, Spec] = {}


def register(spec: Spec) -> Spec:
    """Make an aggregation known by name to reducers and to SQL text."""
    REGISTRY[spec.name] = spec
    return spec


def decomposable(*, name: str, state: str, out: str, initial, combine, final=itself) -> Spec:
    """Declare a split whose merge must happen once only."""
    return register(Spec(name, state, out, final, initial=initial, combine=combine, associative=False))


def associative_decomposable(*, name: str, state: str, out: str, final=itself, **functions) -> Spec:
    """Declare a split whose merges may be nested, in either style."""
    return register(Spec(name, state, out, final, **functions))


def holistic(*, name: str, out: str, whole) -> Spec:
    """Declare a reducer that needs all rows of a group at once."""
    return register(Spec(name, "", out, whole=whole, associative=False))


def _self_combining(name: str, kind: str, fn: Callable) -> Spec:
    """One function for rows, partial and final results, nulls left out."""

    def merge(a, b):
        return b if a[0] is None else a if b[0] is None else (fn(a[0], b[0]),)

    return register(Spec(name, f"v {kind}", f"v {kind}", init=lambda: (None,), step=lambda s, r: merge(s, r[:1]), merge=merge, arrow=((name, 0),)))


def _not_null(rows):
    return [r[0] for r in rows if r[0] is not None]


SUM = _self_combining("sum", "double", lambda a, b: a + b)
MIN = _self_combining("min", "double", min)
MAX = _self_combining("max", "double", max)


def _quotient(groups: int, states: list) -> tuple:
    """sum / count of each group, null for none."""
    s, n = states
    return np.arange(groups), [pc.divide(s, pc.cast(pc.if_else(pc.equal(n, 0), None, n), pa.float64()))]


COUNT = associative_decomposable(
    name="count", state="n long", out="n long", init=lambda: (0,), step=lambda s, r: (s[0] + 1,), merge=lambda a, b: (a[0] + b[0],), arrow=(("count", -1),)
)
AVG = associative_decomposable(
    name="avg", state="s double, n long", out="v double",
    init=lambda: (0.0, 0), step=lambda s, r: s if r[0] is None else (s[0] + r[0], s[1] + 1),
    merge=lambda a, b: ((a[0] or 0.0) + (b[0] or 0.0), a[1] + b[1]), final=lambda s: [(s[0] / s[1] if s[1] else None,)], arrow=(("sum", 0), ("count", 0)),
    columns=replace(built_in((("sum", 0), ("count", 0))), finish=_quotient),
)
AVG_PAIRS = associative_decomposable(
    name="avg_pairs", state="s double, n long", out="v double",
    initial=lambda rows: (float(sum(_not_null(rows))), len(_not_null(rows))),
    combine=lambda states: (sum(s for s, _ in states), sum(n for _, n in states)),
    final=lambda s: [(s[0] / s[1] if s[1] else None,)],
)
ROUNDED_MEAN = decomposable(
    name="rounded_mean", state="s double, n long", out="v long",
    initial=lambda rows: (float(sum(_not_null(rows))), len(_not_null(rows))),
    combine=lambda states: (float(round(sum(s for s, _ in states) / max(1, sum(n for _, n in states)))), 0),
    final=lambda s: [(int(s[0]),)],
)


def _median(rows):
    v = sorted(_not_null(rows))
    return [] if not v else [((v[(len(v) - 1) // 2] + v[len(v) // 2]) / 2,)]


def _mode(rows):
    v = Counter(_not_null(rows))
    return [] if not v else [(min(v, key=lambda x: (-v[x], x)),)]


MEDIAN = holistic(name="exact_median", out="v double", whole=_median)
MODE = holistic(name="exact_mode", out="v double", whole=_mode)


def variance(ddof: int = 0) -> Spec:
    """Variance from count, mean and squared distance to it, which keep their digits for large means."""

    def step(s, r):
        if r[0] is None:
            return s
        n, d = s[0] + 1, r[0] - s[1]
        mean = s[1] + d / n
        return n, mean, s[2] + d * (r[0] - mean)

    def merge(a, b):
        n, d = a[0] + b[0], b[1] - a[1]
        return a if not b[0] else (n, a[1] + d * b[0] / n, a[2] + b[2] + d * d * a[0] * b[0] / n)

    def final(s):
        left = s[0] - ddof
        return [(s[2] / left if left > 0 else None,)]

    def added(starts, rows, n, mean, far):
        """States of groups of states."""
        group = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, rows)))
        total = np.add.reduceat(n, starts)
        base = np.maximum.reduceat(np.where(n > 0, mean, -np.inf), starts)
        base[total == 0] = 0.0
        near = np.where(n > 0, mean - base[group], 0.0)  # sums of small distances keep their digits
        apart = np.add.reduceat(n * near, starts) / np.maximum(total, 1)
        middle, away = base + apart, near - apart[group]
        return [pa.array(total), pa.array(middle), pa.array(np.add.reduceat(far + n * away * away, starts))]

    def initial(starts, rows, args):
        x = args[0].cast(pa.float64())
        here = x.is_valid().to_numpy(zero_copy_only=False).astype(np.int64)
        return added(starts, rows, here, x.fill_null(0.0).to_numpy(zero_copy_only=False), np.zeros(rows))

    def combine(starts, rows, states):
        return added(starts, rows, *(v.to_numpy(zero_copy_only=False) for v in states))

    return Spec(f"variance{ddof}", "n long, mean double, far double", "v double", final, init=lambda: (0, 0.0, 0.0), step=step, merge=merge, columns=Columns(initial, combine))


def top_k(k: int, kind: str = "n long, doc_id long") -> Spec:
    """The k rows with the largest first value; equal ones by the smaller second.

    The state never holds more than k entries; output rows carry their rank.
    """

    def best(entries):
        return (sorted(entries, key=lambda e: (-e[0], e[1]))[:k],)

    def step(state, row):
        top = state[0]
        if len(top) == k and (-row[0], row[1]) >= (-top[-1][0], top[-1][1]):
            return state
        return best([*top, row])

    return Spec(
        f"top{k}", f"top array<struct<{kind.replace(' ', ':', 1).replace(', ', ',').replace(' ', ':')}>>", f"rank int, {kind}",
        lambda s: [(i + 1, *e) for i, e in enumerate(s[0])],
        initial=best, combine=lambda states: best([e for s in states for e in s[0]]),
        init=lambda: ([],), step=step, merge=lambda a, b: best([*a[0], *b[0]]),
        columns=best_rows(k, [f.split()[0] for f in kind.split(", ")]),
    )


def top_list(k: int, name: str, kind: str = "n long, doc_id long") -> Spec:
    """As ``top_k``, with the entries as one list, so that it may stand in a record."""
    top = top_k(k, kind)
    return register(replace(top, name=name, out=top.state, final=itself, columns=replace(top.columns, finish=None)))


TOP3 = top_list(3, "top3")


def _put(state, row):
    """A value in its place in the ordered list, unless it is there."""
    values, v = state[0], row[0]
    if v is not None:
        at = bisect_left(values, v)
        if at == len(values) or values[at] != v:
            values.insert(at, v)
    return state


SETS = associative_decomposable(
    name="distinct_values", state="vs array<double>", out="n long",
    initial=lambda rows: (sorted(set(_not_null(rows))),), combine=lambda states: (sorted({v for s in states for v in s[0]}),),
    init=lambda: ([],), step=_put, merge=lambda a, b: (sorted({*a[0], *b[0]}),), final=lambda s: [(len(s[0]),)],
)
