"""Six ways to group inside a task, as functions over Arrow batches.

A kernel reads rows whose first columns are the key (and, for bounded tables, a
slot column computed by the JVM) and emits keys with partial states.  Whatever
it holds at the end of the input is emitted.  ``Meter`` notes rows in, partials
out and the most rows or states held at once.

Sorting and iterator kernels group rows by columns and hand the rows of each
group to the aggregation; so do all kernels where the aggregation has its states
by columns.  Only accumulators with steps of their own see one row at a time.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa

from distagg.algebra.columns import Columns, built_in
from distagg.algebra.spec import Spec
from distagg.strategies.columns import run_columns
from distagg.strategies.meter import Meter, Options

BOUNDED = ("acc_hash_bounded", "iter_hash_bounded")
MONITORED = "acc_hash_monitored"
STRATEGIES = ("sort_full", "sort_chunked", "acc_hash_full", "acc_hash_bounded", "iter_hash_full", "iter_hash_bounded")


def plain(key: tuple) -> tuple:
    """NaN equal to itself and -0.0 to 0.0, as Spark groups them."""
    return tuple("NaN" if isinstance(k, float) and k != k else 0.0 if k == 0 and isinstance(k, float) else k for k in key)


def rows_of(batch: pa.RecordBatch, n_keys: int, with_slot: bool) -> Iterator[tuple[tuple, int, tuple]]:
    """(key, slot, arguments) of each row."""
    columns = [c.to_pylist() for c in batch.columns]
    floats = any(pa.types.is_floating(c.type) for c in batch.columns[:n_keys])
    keys = list(zip(*columns[:n_keys]))
    slots = columns[n_keys] if with_slot else [0] * len(keys)
    rest = columns[n_keys + with_slot :]
    args = zip(*rest) if rest else iter([()] * len(keys))
    for k, s, a in zip(keys, slots, args):
        yield (plain(k) if floats else k), s, a


class Emitter:
    """Collects (key, state) rows into batches of a schema."""

    def __init__(self, schema: pa.Schema, meter: Meter, size: int = 8192):
        self.schema, self.meter, self.size, self.rows = schema, meter, size, []

    def put(self, key: tuple, state: tuple) -> None:
        self.rows.append((*key, *state))
        self.meter.partials += 1

    def full(self) -> bool:
        return len(self.rows) >= self.size

    def batch(self) -> pa.RecordBatch:
        columns = list(zip(*self.rows)) if self.rows else [()] * len(self.schema)
        self.rows = []
        back = [[float("nan") if v == "NaN" and pa.types.is_floating(f.type) else v for v in c] if pa.types.is_floating(f.type) else list(c) for c, f in zip(columns, self.schema)]
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(back, self.schema)], schema=self.schema)


def acc_hash_full(spec: Spec, o: Options, n_keys: int, meter: Meter, batches, out: Emitter):
    """A table of states by key; a row is gone after its step."""
    acc, table = spec.as_accumulator(), {}
    for b in batches:
        for k, _, a in rows_of(b, n_keys, False):
            state = table.get(k)
            table[k] = acc.step(acc.init() if state is None else state, a)
        meter.rows += b.num_rows
        meter.hold(len(table), o.budget_rows, "acc_hash_full")
    for k, s in table.items():
        out.put(k, s)
        if out.full():
            yield out.batch()


def acc_hash_bounded(spec: Spec, o: Options, n_keys: int, meter: Meter, batches, out: Emitter):
    """A fixed number of slots; another key in a slot sends its state on."""
    acc, table = spec.as_accumulator(), {}
    for b in batches:
        for k, s, a in rows_of(b, n_keys, True):
            held = table.get(s)
            if held is not None and held[0] != k:
                out.put(*held)
                if out.full():
                    yield out.batch()
                held = None
            table[s] = (k, acc.step(acc.init() if held is None else held[1], a))
        meter.rows += b.num_rows
        meter.hold(len(table), None, "acc_hash_bounded")
    for s in sorted(table):
        out.put(*table[s])
        if out.full():
            yield out.batch()


def acc_hash_monitored(spec: Spec, o: Options, n_keys: int, meter: Meter, batches, out: Emitter):
    """A full table that is given up for a bounded one where it does not pay."""
    acc, table, rest = spec.as_accumulator(), {}, iter(batches)
    for b in rest:
        for k, _, a in rows_of(b, n_keys, True):
            state = table.get(k)
            table[k] = acc.step(acc.init() if state is None else state, a)
        meter.rows += b.num_rows
        meter.hold(len(table), None, MONITORED)
        if o.gives_up(meter.rows, len(table)):
            break
    for k, s in table.items():
        out.put(k, s)
        if out.full():
            yield out.batch()
    yield from acc_hash_bounded(spec, o, n_keys, meter, rest, out)


BY_ROW = {MONITORED: acc_hash_monitored, "acc_hash_full": acc_hash_full, "acc_hash_bounded": acc_hash_bounded}


def columns_of(spec: Spec) -> Columns | None:
    """The states of an aggregation by columns, if it has them."""
    return spec.columns or (built_in(spec.arrow) if spec.arrow else None)


def of_slices(spec: Spec, types: list[pa.DataType]) -> Columns:
    """First states by the iterator style, called with the rows of each group."""
    it = spec.as_iterator()

    def initial(starts, rows, args):
        ends, states = [*starts[1:].tolist(), rows], []
        for lo in range(0, len(starts), 4096):  # values become objects a part at a time
            part = starts[lo : lo + 4096].tolist()
            base, to = part[0], ends[min(lo + 4096, len(starts)) - 1]
            lists = [a.slice(base, to - base).to_pylist() for a in args]
            for a, b in zip(part, ends[lo : lo + 4096]):
                states.append(it.initial(list(zip(*(v[a - base : b - base] for v in lists))) if lists else [()] * (b - a)))
        return [pa.array(list(c), t) for c, t in zip(zip(*states), types)] if states else [pa.array([], t) for t in types]

    return Columns(initial, initial)


def run_kernel(strategy: str, spec: Spec, o: Options, n_keys: int, schema: pa.Schema, batches) -> tuple[Iterator[pa.RecordBatch], Meter]:
    """Batches of partial results and the meter that is filled meanwhile."""
    meter, columns = Meter(), columns_of(spec)
    floats = any(pa.types.is_floating(f.type) for f in list(schema)[:n_keys])
    if columns is not None and not floats:
        return run_columns(strategy, columns, o, n_keys, schema, batches, meter), meter
    if strategy not in BY_ROW:
        slices = of_slices(spec, [f.type for f in list(schema)[n_keys:]])
        return run_columns(strategy, slices, o, n_keys, schema, batches, meter, by_rows=True), meter
    out = Emitter(schema, meter)

    def run():
        yield from BY_ROW[strategy](spec, o, n_keys, meter, batches, out)
        if out.rows:
            yield out.batch()

    return run(), meter
