"""Reducers as expression trees, split by themselves.

A reducer is a record of expressions over the group: its key, constants,
aggregations of columns, and calls over those.  If all aggregations in the tree
split, so does the reducer: equal ones are computed once, their partial states
stand side by side in one buffer, and what is around them is finished at the
end.  Built-in aggregations stay Catalyst expressions; the rest of the tree is
a column expression over their results.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from distagg.algebra.fuse import fuse, typed
from distagg.algebra.spec import REGISTRY, NotSplittable, Shape, Spec


@dataclass(frozen=True)
class Node:
    """An expression: kind is key, const, agg, call or record."""

    kind: str
    name: str = ""
    args: tuple = ()
    fn: Callable | None = field(default=None, compare=False)

    def __add__(self, o):
        return R.call("+", lambda a, b: a + b, self, o)

    def __sub__(self, o):
        return R.call("-", lambda a, b: a - b, self, o)

    def __mul__(self, o):
        return R.call("*", lambda a, b: a * b, self, o)

    def __truediv__(self, o):
        return R.call("/", lambda a, b: a / b, self, o)


class R:
    """Builders of reducer expressions."""

    key = staticmethod(lambda name: Node("key", name))
    const = staticmethod(lambda value: Node("const", args=(value,)))
    agg = staticmethod(lambda name, *columns: Node("agg", name, columns or ("",)))

    @staticmethod
    def call(name: str, fn: Callable, *args) -> Node:
        return Node("call", name, tuple(a if isinstance(a, Node) else R.const(a) for a in args), fn)

    @staticmethod
    def record(**fields: Node) -> Node:
        return Node("record", args=tuple(fields.items()))


# For each splittable built-in: columns of the partial state, how each is merged, the result.
Native = tuple[Callable[..., list[Column]], list[Callable[[Column], Column]], Callable[[list[Column]], Column]]


def _joined(sets: Column) -> Column:
    return F.flatten(F.collect_list(sets))


def _spread(ddof: int, root: bool):
    """Variance from sum, sum of squares and count; null where too few."""

    def finish(s):
        left = s[2] - ddof
        v = F.greatest(F.lit(0.0), s[1] - s[0] * s[0] / s[2]) / F.when(left > 0, left)
        return F.sqrt(v) if root else v

    return (lambda c: [F.sum(c.cast("double")), F.sum(c.cast("double") * c), F.count(c)], [F.sum, F.sum, F.sum], finish)


NATIVE: dict[str, Native] = {
    "sum": (lambda c: [F.sum(c)], [F.sum], lambda s: s[0]),
    "count": (lambda c: [F.count(c)], [F.sum], lambda s: s[0]),
    "count_if": (lambda c: [F.count_if(c)], [F.sum], lambda s: s[0]),
    "min": (lambda c: [F.min(c)], [F.min], lambda s: s[0]),
    "max": (lambda c: [F.max(c)], [F.max], lambda s: s[0]),
    "avg": (lambda c: [F.sum(c), F.count(c)], [F.sum, F.sum], lambda s: F.try_divide(s[0], s[1])),
    "sumsq": (lambda c: [F.sum(c * c)], [F.sum], lambda s: s[0]),
    "var_pop": _spread(0, False), "var_samp": _spread(1, False), "stddev_pop": _spread(0, True), "stddev_samp": _spread(1, True),
    "bool_and": (lambda c: [F.bool_and(c)], [F.bool_and], lambda s: s[0]),
    "bool_or": (lambda c: [F.bool_or(c)], [F.bool_or], lambda s: s[0]),
    "bit_and": (lambda c: [F.bit_and(c)], [F.bit_and], lambda s: s[0]),
    "bit_or": (lambda c: [F.bit_or(c)], [F.bit_or], lambda s: s[0]),
    "bit_xor": (lambda c: [F.bit_xor(c)], [F.bit_xor], lambda s: s[0]),
    # (value, order): the value with the largest or smallest order, equal ones by the value
    "max_by": (lambda v, o: [F.max(F.when(o.isNotNull(), F.struct(o.alias("o"), v.alias("v"))))], [F.max], lambda s: s[0]["v"]),
    "min_by": (lambda v, o: [F.min(F.when(o.isNotNull(), F.struct(o.alias("o"), v.alias("v"))))], [F.min], lambda s: s[0]["v"]),
    "approx_distinct": (lambda c: [F.hll_sketch_agg(c)], [F.hll_union_agg], lambda s: F.hll_sketch_estimate(s[0])),
    "theta_distinct": (lambda c: [F.theta_sketch_agg(c)], [F.theta_union_agg], lambda s: F.theta_sketch_estimate(s[0])),
    "approx_median": (lambda c: [F.kll_sketch_agg_double(c.cast("double"))], [F.kll_merge_agg_double], lambda s: F.kll_sketch_get_quantile_double(s[0], F.lit(0.5))),
    "distinct_set": (lambda c: [F.collect_set(c)], [lambda x: F.array_distinct(_joined(x))], lambda s: F.size(s[0])),
    "collect_set": (lambda c: [F.collect_set(c)], [lambda x: F.array_distinct(_joined(x))], lambda s: F.sort_array(s[0])),
    "collect_list": (lambda c: [F.collect_list(c)], [_joined], lambda s: F.sort_array(s[0])),  # as a bag: in order of value
}
HOLISTIC = {"median": lambda c: F.percentile(c, F.lit(0.5)), "mode": lambda c: F.mode(c, True)}


def aggregations(tree: Node) -> list[Node]:
    """The distinct aggregation calls of a tree, in order of appearance."""
    found: dict[Node, None] = {}

    def walk(n):
        if n.kind == "agg":
            found[n] = None
        for a in n.args:
            child = a[1] if isinstance(a, tuple) else a
            if isinstance(child, Node):
                walk(child)

    walk(tree)
    return list(found)


def classify(tree: Node) -> Shape:
    """The least capable shape among the aggregations of a tree."""
    shapes = [Shape.TREE if a.name in NATIVE else REGISTRY[a.name].shape if a.name in REGISTRY else Shape.ONE_PHASE for a in aggregations(tree)]
    for s in (Shape.ONE_PHASE, Shape.TWO_PHASE):
        if s in shapes:
            return s
    return Shape.TREE


def _inputs(columns: tuple[str, ...]) -> list[Column]:
    return [F.col(c) if c else F.lit(1) for c in columns]


class FusedAgg:
    """Partial, merge and finish of all aggregations of a reducer together."""

    def __init__(self, tree: Node):
        self.tree, self.calls = tree, aggregations(tree)
        self.shape = classify(tree)

    def partial(self) -> list[Column]:
        return [c.alias(f"s{i}_{j}") for i, a in enumerate(self.calls) for j, c in enumerate(NATIVE[a.name][0](*_inputs(a.args)))]

    def merge(self) -> list[Column]:
        return [m(F.col(f"s{i}_{j}")).alias(f"s{i}_{j}") for i, a in enumerate(self.calls) for j, m in enumerate(NATIVE[a.name][1])]

    def whole(self) -> list[Column]:
        """For holistic reducers: every aggregation over the raw rows."""
        return [(HOLISTIC[a.name](*_inputs(a.args)) if a.name in HOLISTIC else NATIVE[a.name][2](NATIVE[a.name][0](*_inputs(a.args)))).alias(f"r{i}") for i, a in enumerate(self.calls)]

    def finish(self, *, merged: bool = True) -> list[Column]:
        results = {
            a: NATIVE[a.name][2]([F.col(f"s{i}_{j}") for j in range(len(NATIVE[a.name][1]))]) if merged else F.col(f"r{i}") for i, a in enumerate(self.calls)
        }

        def column(n: Node) -> Column:
            if n.kind == "agg":
                return results[n]
            if n.kind == "key":
                return F.col(n.name)
            if n.kind == "const":
                return F.lit(n.args[0])
            return n.fn(*map(column, n.args))

        return [column(n).alias(name) for name, n in self.tree.args]


def reduce_native(df: DataFrame, keys: list[str], tree: Node, *, levels: int = 2, racks: int = 4) -> DataFrame:
    """Run a reducer in the shape that its classification allows.

    ``levels=3`` puts a merge per rack between; it needs associativity, which
    all built-in states have.
    """
    fused = FusedAgg(tree)
    if fused.shape is Shape.ONE_PHASE:
        return df.groupBy(*keys).agg(*fused.whole()).select(*fused.finish(merged=False))
    if levels == 2:  # Catalyst's own partial and final aggregation around one exchange
        return df.groupBy(*keys).agg(*fused.partial()).select(*fused.finish())
    rack = F.pmod(F.spark_partition_id(), F.lit(racks)).alias("rack")
    first = df.withColumn("rack", rack).groupBy("rack", *keys).agg(*fused.partial())
    return first.groupBy(*keys).agg(*fused.merge()).select(*fused.finish())


def _declared(name: str, kind: str) -> Spec:
    """The declaration of an aggregation over a column of a type."""
    if name in ("sum", "min", "max"):
        return typed(name, {"int": "long", "bigint": "long"}.get(kind, kind))
    return REGISTRY[name]


def reduce_declared(df: DataFrame, keys: list[str], tree: Node, *, strategy: str = "acc_hash_full", merge_by_rack: bool = False) -> DataFrame:
    """Run a reducer that names declared aggregations of a user, by the kernels.

    All of them share one buffer and one pass; those that the library knows stand
    beside them.  Each must give one row for a group.
    """
    from distagg.plans.aggregate import aggregate_by

    calls = aggregations(tree)
    columns = sorted({c for a in calls for c in a.args if c})
    parts = [(f"r{i}", _declared(a.name, df.schema[a.args[0]].dataType.simpleString() if a.args[0] else ""), [columns.index(c) for c in a.args if c]) for i, a in enumerate(calls)]
    made = aggregate_by(df, keys, fuse(parts), columns, strategy=strategy, tree="on" if merge_by_rack else "off")
    return made.select(*FusedAgg(tree).finish(merged=False))


def reducer_from_sql(spark, text: str, keys: list[str]) -> Node:
    """A reducer from a list of SQL expressions, parsed by Catalyst.

    ``"sum(x) AS total, avg(x) / 2 AS half"``: built-in aggregations, those that
    users have registered, and arithmetic over them; other functions are refused.
    """
    parser = spark._jsparkSession.sessionState().sqlParser()
    project = parser.parsePlan(f"SELECT {text}").projectList()
    ops = {"Add": "__add__", "Subtract": "__sub__", "Multiply": "__mul__", "Divide": "__truediv__"}

    def walk(e) -> Node:
        kind = e.getClass().getSimpleName()
        kids = [e.children().apply(i) for i in range(e.children().size())]
        if kind == "UnresolvedFunction":
            name = e.nameParts().mkString(".").lower()
            if name not in NATIVE and name not in HOLISTIC and name not in REGISTRY:
                raise ValueError(f"unknown aggregation {name}")
            return R.agg(name, *("" if k.sql() in ("1", "unresolvedstar()", "*") else k.sql().strip("`") for k in kids))
        if kind == "UnresolvedAttribute":
            name = e.nameParts().mkString(".")
            if name not in keys:
                raise ValueError(f"{name} is not a key")
            return R.key(name)
        if kind == "Literal":
            return R.const(float(e.toString()) if "." in e.toString() else int(e.toString()))
        if kind in ops:
            return getattr(walk(kids[0]), ops[kind])(walk(kids[1]))
        raise ValueError(f"cannot reduce by {kind}")

    fields = {}
    for i in range(project.size()):
        e = project.apply(i)
        named = e.getClass().getSimpleName() == "Alias"
        fields[e.name()] = walk(e.child() if named else e)
    return R.record(**fields)


@dataclass(frozen=True)
class Inferred:
    """The split of a chain: steps before the aggregation, its name and arguments, steps after it."""

    before: list[tuple]
    core: str
    args: tuple
    after: list[tuple]


def infer(pipeline: list[tuple]) -> Inferred | None:
    """Find the split of a chain of operators over a group, if rules allow.

    Steps are ("map", name, SQL), ("filter", SQL), ("order", column, descending),
    ("take", k), ("distinct", column), ("concat", column), ("agg", name, column)
    and ("finish", name, SQL).  Maps and filters before the aggregation go into
    the first stage, finishes after it into the last; ordering and taking k is a
    bounded top-k; distinct values are a set union; a concatenation is a union of
    bags.  Ordering without a bound, and any step between that depends on the
    whole group, has no split.
    """
    before, after, core = [], [], None
    steps = list(pipeline)
    while steps and steps[0][0] in ("map", "filter"):
        before.append(steps.pop(0))
    if len(steps) >= 2 and steps[0][0] == "order" and steps[1][0] == "take":
        core, steps = ("top_k", (steps[1][1], steps[0][1], steps[0][2])), steps[2:]
    elif steps and steps[0][0] in ("distinct", "concat"):
        core, steps = ("collect_set" if steps[0][0] == "distinct" else "collect_list", (steps[0][1],)), steps[1:]
    elif steps and steps[0][0] == "agg" and (steps[0][1] in NATIVE or steps[0][1] in REGISTRY):
        core, steps = (steps[0][1], tuple(steps[0][2:])), steps[1:]
    while steps and steps[0][0] == "finish":
        after.append(steps.pop(0))
    return None if core is None or steps else Inferred(before, *core, after)


def run_inferred(df: DataFrame, keys: list[str], pipeline: list[tuple], *, tie: str = "doc_id", strategy: str = "acc_hash_full") -> DataFrame:
    """Run a chain by its split: key columns, then rank and entries of a top-k, or the result ``v``.

    Maps and filters become part of the plan below the first stage, finishes part
    of the projection above the last.
    """
    from distagg.algebra.spec import top_k
    from distagg.plans.aggregate import aggregate_by

    found = infer(pipeline)
    if found is None:
        raise NotSplittable("the chain has no split")
    for kind, *step in found.before:
        df = df.where(step[0]) if kind == "filter" else df.withColumn(step[0], F.expr(step[1]))
    if found.core == "top_k":
        k, column, descending = found.args
        kinds = ", ".join(f"{c} {df.schema[c].dataType.simpleString()}" for c in (column, tie))
        rows = df if descending else df.withColumn(column, -F.col(column))
        out = aggregate_by(rows, keys, top_k(k, kinds), [column, tie], strategy=strategy)
        out = out if descending else out.withColumn(column, -F.col(column))
    else:
        tree = R.record(**{k: R.key(k) for k in keys}, v=R.agg(found.core, *found.args))
        out = reduce_native(df, keys, tree) if found.core in NATIVE else reduce_declared(df, keys, tree, strategy=strategy)
    for _, name, expression in found.after:
        out = out.withColumn(name, F.expr(expression))
    return out
