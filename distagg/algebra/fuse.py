"""One aggregation out of several, with one pass and one buffer."""

from __future__ import annotations

from dataclasses import replace

import numpy as np

from distagg.algebra.columns import Columns, as_is, built_in
from distagg.algebra.spec import Shape, Spec, itself


def ddl_fields(ddl: str) -> list[tuple[str, str]]:
    """(name, type) of each field of a schema text, without a session."""
    out, depth, at = [], 0, 0
    for i, ch in enumerate(ddl + ","):
        depth += (ch == "<") - (ch == ">")
        if ch == "," and depth == 0:
            out.append(tuple(ddl[at:i].split(None, 1)))
            at = i + 1
    return out


def typed(name: str, kind: str) -> Spec:
    """sum, min or max over one column of a type."""
    fn = {"sum": lambda a, b: a + b, "min": min, "max": max}[name]

    def merge(a, b):
        return b if a[0] is None else a if b[0] is None else (fn(a[0], b[0]),)

    return Spec(f"{name}_{kind}", f"v {kind}", f"v {kind}", init=lambda: (None,), step=lambda s, r: merge(s, r[:1]), merge=merge, arrow=((name, 0),))


def _begun(spec: Spec) -> Spec:
    """The accumulator style; one around an iterator begins with a state of nulls."""
    acc = spec.as_accumulator()
    if spec.step is not None:
        return acc
    none = (None,) * len(ddl_fields(spec.state))
    some = lambda s: None if s == none else s
    return replace(acc, init=lambda: none, step=lambda s, r: acc.step(some(s), r), merge=lambda a, b: acc.merge(some(a), some(b)) or none)


def fuse(parts: list[tuple[str, Spec, list[int]]]) -> Spec:
    """A record of named aggregations over places of the argument row.

    Aggregations with the same specification and arguments share their state.
    Each must give one row; the record then is one row too.
    """
    distinct: list[tuple[Spec, tuple[int, ...]]] = []
    where = []
    for _, spec, places in parts:
        if spec.shape is Shape.ONE_PHASE:
            raise ValueError(f"{spec.name} has no partial state")
        call = (spec, tuple(places))
        if call not in distinct:
            distinct.append(call)
        where.append(distinct.index(call))
    accs = [(_begun(s), p) for s, p in distinct]
    widths, ddl = [], []
    for i, (s, _) in enumerate(distinct):
        fields = ddl_fields(s.state)
        widths.append(len(fields))
        ddl += [f"s{i}_{j} {kind}" for j, (_, kind) in enumerate(fields)]
    cuts = [sum(widths[:i]) for i in range(len(widths) + 1)]
    outs = [f"{name} {ddl_fields(spec.out)[0][1]}" for name, spec, _ in parts]
    parted = lambda s: [s[a:b] for a, b in zip(cuts, cuts[1:])]

    def init():
        return tuple(v for a, _ in accs for v in a.init())

    def step(s, r):
        return tuple(v for x, (a, p) in zip(parted(s), accs) for v in a.step(x, tuple(r[i] for i in p)))

    def merge(s, t):
        return tuple(v for x, y, (a, _) in zip(parted(s), parted(t), accs) for v in a.merge(x, y))

    def final(s):
        each = [next(iter(a.final(x)))[0] for x, (a, _) in zip(parted(s), accs)]
        return [tuple(each[w] for w in where)]

    return Spec("+".join(n for n, _, _ in parts), ", ".join(ddl), ", ".join(outs), final, init=init, step=step, merge=merge, columns=_side_by_side(distinct, cuts, where), associative=all(s.associative for s, _ in distinct))


def _side_by_side(distinct: list[tuple[Spec, tuple[int, ...]]], cuts: list[int], where: list[int]) -> Columns | None:
    """States of all aggregations by columns, if each has them."""
    each = [s.columns or (built_in(s.arrow) if s.arrow else None) for s, _ in distinct]
    if not all(each):
        return None
    parts = list(zip(each, distinct, cuts, cuts[1:]))

    def initial(starts, rows, args):
        return [v for c, (_, p), _, _ in parts for v in c.initial(starts, rows, [args[i] for i in p])]

    def combine(starts, rows, states):
        return [v for c, _, a, b in parts for v in c.combine(starts, rows, states[a:b])]

    finishes = [c.finish or (as_is if s.final is itself else None) for c, (s, _) in zip(each, distinct)]

    def finish(groups, states):
        made = [f(groups, states[a:b])[1][0] for f, a, b in zip(finishes, cuts, cuts[1:])]
        return np.arange(groups), [made[w] for w in where]

    return Columns(initial, combine, finish if all(finishes) else None)
