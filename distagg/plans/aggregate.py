"""Grouped aggregation with a chosen plan shape and first-stage strategy.

``aggregate_by`` groups with partial states before the shuffle; ``reduce_by``
runs a plain reducer over whole groups.  Partial states cross the shuffle as
typed columns.  Between the first and the last stage a tree may put a merge per
rack, a second shuffle on (rack, key), where the rack also is a salt: a hot key
is merged on as many tasks as there are racks before its states meet.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from itertools import chain

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import MapType, StructField, StructType

from distagg.algebra.spec import NotAssociative, NotSplittable, Shape, Spec, itself
from distagg.sources.scratch import materialise
from distagg.algebra.columns import Columns, as_is
from distagg.strategies.columns import Merged, grouped, runs, whole
from distagg.strategies.kernels import BOUNDED, MONITORED, STRATEGIES, columns_of, plain, run_kernel
from distagg.strategies.meter import Meter, Options


@dataclass(frozen=True)
class StrategyOptions:
    """How a plan is laid out; ``kernel`` has the bounds of the first stage."""

    kernel: Options = field(default_factory=Options)
    reducers: int | None = None
    racks: int = 4
    levels: int = 1
    slot: Callable[[list[str], int], Column] | None = None
    pipeline_downstream: bool = True
    on_empty: str = "null"
    columnar: bool = True


def md5_slot(keys: list[str], slots: int) -> Column:
    """Slots that SQL engines with md5 reproduce."""
    text = F.concat_ws("|", *[F.coalesce(F.col(k).cast("string"), F.lit("")) for k in keys])
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(slots)).cast("int")


def hash_slot(keys: list[str], slots: int) -> Column:
    """Slots by a 64-bit hash that is the same in every worker."""
    return F.pmod(F.xxhash64(*keys), F.lit(slots)).cast("int")


def _schemas(df: DataFrame, keys: list[str], spec: Spec) -> tuple[StructType, StructType]:
    fields = [StructField(k, df.schema[k].dataType) for k in keys]
    for f in fields:
        if isinstance(f.dataType, MapType):
            raise TypeError(f"{f.name}: a map cannot be a key")
    parse = lambda ddl: list(StructType.fromDDL(ddl)) if ddl else []
    return StructType(fields + parse(spec.state)), StructType(fields + parse(spec.out))


def first_stage(df: DataFrame, keys: list[str], args: list[str], spec: Spec, strategy: str, o: StrategyOptions, *, meters: bool = False) -> DataFrame:
    """Keys and partial states, computed within the partitions as they are.

    With ``meters``, what each task's kernel read, put out and held at most
    comes instead of the states.
    """
    if strategy not in (*STRATEGIES, MONITORED):
        raise ValueError(f"unknown strategy {strategy}")
    if spec.shape is Shape.ONE_PHASE:
        raise NotSplittable(spec.name)
    state, _ = _schemas(df, keys, spec)
    slot = [(o.slot or hash_slot)(keys, o.kernel.slots).alias("_slot")] if strategy in (*BOUNDED, MONITORED) else []
    rows = df.select(*keys, *slot, *[F.col(a) for a in args])
    arrow, n = to_arrow_schema(state), len(keys)
    bare = replace(spec, final=None) if o.columnar else replace(spec, final=None, arrow=None, columns=None)
    kernel, bounds = strategy, o.kernel
    if strategy == "sort_full" and bounds.budget_rows is None and not meters:  # the JVM sorts, and spills
        rows, kernel = rows.sortWithinPartitions(*keys), "sort_streamed"

    def run(batches):
        yield from run_kernel(kernel, bare, bounds, n, arrow, batches)[0]

    def metered(batches):
        out, meter = run_kernel(kernel, bare, bounds, n, arrow, batches)
        for _ in out:
            pass
        yield pa.RecordBatch.from_pydict({"rows": [meter.rows], "partials": [meter.partials], "peak": [meter.peak]})

    return rows.mapInArrow(metered, "rows long, partials long, peak long") if meters else rows.mapInArrow(run, state)


def _finished(columns: Columns, spec: Spec, n: int, schema: pa.Schema):
    """Results of merged states: by columns if that is known, else state by state."""
    finish = columns.finish or (as_is if spec.final is itself else None)

    def results(t: pa.Table):
        if finish is not None:
            row, made = finish(t.num_rows, whole(t.select(range(n, t.num_columns))))
            keys = t.select(range(n)).take(pa.array(row)).columns
            yield from pa.table([c.cast(f.type) for c, f in zip([*keys, *made], schema)], schema=schema).to_batches(max_chunksize=65_536)
            return
        for part in t.to_batches(max_chunksize=8192):
            keys, states = zip(*(c.to_pylist() for c in part.columns[:n])), zip(*(c.to_pylist() for c in part.columns[n:]))
            made = list(zip(*[(*k, *r) for k, s in zip(keys, states) for r in spec.final(s)])) or [()] * len(schema)
            yield pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(made, schema)], schema=schema)

    return results


def _merging(spec: Spec, n: int, schema: pa.Schema, ordered: bool, last: bool):
    """Merge states of equal keys; in the last stage also finish them."""
    it = spec.as_iterator()
    columns = columns_of(spec)
    floats = any(pa.types.is_floating(f.type) for f in list(schema)[:n])

    def rows(batches):
        for b in batches:
            yield from zip(zip(*(c.to_pylist() for c in b.columns[:n])), zip(*(c.to_pylist() for c in b.columns[n:])))

    def batch(made):
        cols = list(zip(*made))
        return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(cols, schema)], schema=schema)

    def unstructured(state):
        return tuple([tuple(e.values()) if isinstance(e, dict) else e for e in v] if isinstance(v, list) else v for v in state)

    def told(key, states):
        one = it.combine([unstructured(s) for s in states]) if len(states) > 1 or not spec.associative else unstructured(states[0])
        return [(*key, *r) for r in it.final(one)] if last else [(*key, *one)]

    def by_columns(batches):
        """States merged by columns: rows in key order run by run, others in a growing table."""
        results = _finished(columns, spec, n, schema) if last else None

        def merged():
            if ordered:
                first = None
                for b in batches:
                    if b.num_rows:
                        first = b.schema if first is None else first
                        break
                else:
                    return
                again = Columns(columns.combine, columns.combine)
                for b in runs(again, Options(), n, first, Meter(), chain([b], batches), slotted=False):
                    yield pa.Table.from_batches([b])
                return
            held = Merged(columns, n)
            for b in batches:
                if b.num_rows:
                    held.add(pa.table(b.columns, names=[f"c{i}" for i in range(b.num_columns)]))
            t = held.settle()
            if t is not None:
                # one batch alone may hold a key more than once
                yield grouped(columns.combine, t, n) if len(held.held) == 1 else t

        for t in merged():
            if last:
                yield from results(t)
            else:
                yield from pa.table([c.cast(f.type) for c, f in zip(t.columns, schema)], schema=schema).to_batches(max_chunksize=65_536)

    def run(batches):
        if columns is not None and not floats:
            yield from by_columns(iter(batches))
            return
        made, table, open_key, names = [], {}, None, {}
        for key, state in rows(batches):
            k = plain(key)
            if ordered:
                if k != open_key and table:
                    made += told(names[open_key], table[open_key])
                    table, names = {}, {}
                open_key = k
            elif spec.associative and k in table:
                table[k] = [it.combine([unstructured(table[k][0]), unstructured(state)])]
                continue
            names.setdefault(k, key)
            table.setdefault(k, []).append(state)
            if len(made) >= 8192:
                yield batch(made)
                made = []
        for k, states in table.items():
            made += told(names[k], states)
            if len(made) >= 8192:
                yield batch(made)
                made = []
        if made:
            yield batch(made)

    return run


def _merge_stage(parts: DataFrame, keys: list[str], by: list[str], schema: StructType, spec: Spec, ordered: bool, last: bool, reducers: int | None) -> DataFrame:
    moved = parts.repartition(reducers, *by) if reducers else parts.repartition(*by)
    moved = moved.sortWithinPartitions(*keys) if ordered else moved
    return moved.select(*[c for c in moved.columns if c != "_rack"]).mapInArrow(_merging(spec, len(keys), to_arrow_schema(schema), ordered, last), schema)


def aggregate_by(df: DataFrame, keys: list[str], spec: Spec, args: list[str], *, strategy: str = "acc_hash_full", tree: str = "off", opts: StrategyOptions | None = None) -> DataFrame:
    """Key columns and output columns of an aggregation with partial states.

    ``tree``: ``off``, ``on`` (needs associativity) or ``auto`` (decided from
    the sizes of the first stage's output).
    """
    o = opts or StrategyOptions()
    if tree == "on" and spec.shape is not Shape.TREE:
        raise NotAssociative(spec.name)
    parts = first_stage(df, keys, args, spec, strategy, o)
    if tree == "auto" and spec.shape is Shape.TREE:
        from distagg.plans.adaptive import should_merge_by_rack

        parts = materialise(parts, "agg-partials")
        tree = "on" if should_merge_by_rack(parts, keys) else "off"
    return merged(parts, df, keys, spec, strategy, tree == "on", o)


def merged(parts: DataFrame, df: DataFrame, keys: list[str], spec: Spec, strategy: str, tree: bool, o: StrategyOptions) -> DataFrame:
    """Results of the partial states of a first stage, by levels of racks if ``tree``."""
    state, out = _schemas(df, keys, spec)
    ordered, racks = strategy.startswith("sort"), o.racks
    for _ in range(o.levels if tree else 0):
        racked = parts.withColumn("_rack", F.pmod(F.spark_partition_id(), F.lit(racks)))
        parts = _merge_stage(racked, keys, ["_rack", *keys], state, spec, ordered, False, o.reducers)
        racks = max(1, racks // 2)
    result = _merge_stage(parts, keys, keys, out, spec, ordered, True, o.reducers)
    return result if o.pipeline_downstream else materialise(result, "agg-result")


def aggregate_whole(df: DataFrame, keys: list[str], spec: Spec, args: list[str], *, strategy: str = "acc_hash_full", opts: StrategyOptions | None = None) -> DataFrame:
    """The same without partial states: rows cross the shuffle, and a full strategy groups them once."""
    o = opts or StrategyOptions()
    if strategy in BOUNDED or strategy == "sort_chunked":
        raise ValueError(f"{strategy} may tell a key twice")
    state, out = _schemas(df, keys, spec)
    moved = df.select(*keys, *args)
    moved = moved.repartition(o.reducers, *keys) if o.reducers else moved.repartition(*keys)
    states = first_stage(moved, keys, args, spec, strategy, o)
    return states.mapInArrow(_merging(spec, len(keys), to_arrow_schema(out), strategy.startswith("sort"), True), out)


def aggregate_all(df: DataFrame, spec: Spec, args: list[str], *, fan_in: int = 8, opts: StrategyOptions | None = None) -> DataFrame:
    """One group of all rows, merged in levels of ``fan_in`` states a task."""
    o = opts or StrategyOptions()
    keyed = df.select(F.lit(0).alias("_all"), *args)
    parts = first_stage(keyed, ["_all"], args, spec, "acc_hash_full", o)
    state, out = _schemas(keyed, ["_all"], spec)
    tasks = df.rdd.getNumPartitions() if spec.associative else 0
    while tasks > fan_in:
        tasks = -(-tasks // fan_in)
        parts = _merge_stage(parts.withColumn("_rack", F.pmod(F.spark_partition_id(), F.lit(tasks))), ["_all"], ["_rack"], state, spec, False, False, None)
    done = _merge_stage(parts, ["_all"], ["_all"], out, spec, False, True, 1).drop("_all")
    if o.on_empty == "null":
        return done
    zeros = df.sparkSession.range(1).select(*[F.lit(0).cast(f.dataType).alias(f.name) for f in out[1:]])
    return done.unionByName(zeros.join(done.limit(1), how="left_anti", on=F.lit(True)))


def reduce_by(df: DataFrame, keys: list[str], fn: Callable[[list[tuple]], list[tuple]], args: list[str], out: str, *, reducers: int | None = None) -> DataFrame:
    """A plain reducer: all rows of a key in one place, any number of results."""
    _, schema = _schemas(df, keys, Spec("plain", "", out))
    arrow = to_arrow_schema(schema)
    rows = df.select(*keys, *args)
    moved = rows.repartition(reducers, *keys) if reducers else rows

    def run(table: pa.Table) -> pa.Table:
        cols = [c.to_pylist() for c in table.columns]
        key = tuple(c[0] for c in cols[: len(keys)])
        made = [(*key, *r) for r in fn(list(zip(*cols[len(keys) :])))]
        return pa.table([pa.array([m[i] for m in made], f.type) for i, f in enumerate(arrow)], schema=arrow)

    return moved.groupBy(*keys).applyInArrow(run, schema)
