"""The grouping kernels over columns, for states that can be computed so.

They put out what the row kernels do: full tables a state for each key, chunks a
state for each key of a chunk, bounded tables a state for each run of a key in a
slot.  Accumulators hold states; iterators hold the rows themselves until a group
leaves.
"""

from __future__ import annotations

from collections.abc import Iterator
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from distagg.algebra.columns import Columns
from distagg.strategies.meter import Meter, Options


def whole(table: pa.Table) -> list[pa.Array]:
    """The columns of a table in one piece each."""
    return [pa.concat_arrays(c.chunks) if c.num_chunks else pa.array([], c.type) for c in table.columns]


def codes(columns: list) -> np.ndarray:
    """A number for each row, equal for equal keys."""
    parts = []
    for c in columns:
        c = whole(pa.table([c], names=["c"]))[0]
        if pa.types.is_floating(c.type):
            c = pc.add(c, 0.0)  # both zeros are one key
        parts.append(c.dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False).astype(np.int64))

    def joined(a, b):
        return np.unique(a * (int(b.max(initial=0)) + 1) + b, return_inverse=True)[1]

    return reduce(joined, parts)


def starts_of(sorted_codes: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.append(True, sorted_codes[1:] != sorted_codes[:-1])) if len(sorted_codes) else np.empty(0, np.int64)


def grouped(made, table: pa.Table, n_keys: int, in_order: bool = False) -> pa.Table:
    """Keys with what ``made`` makes of their rows; ``in_order`` puts keys in order first."""
    keys = table.columns[:n_keys]
    if in_order:
        order = pc.sort_indices(pa.table(keys, names=[str(i) for i in range(n_keys)]), [(str(i), "ascending") for i in range(n_keys)]).to_numpy()
        code = codes(keys)[order]
    else:
        code = codes(keys)
        order = np.argsort(code, kind="stable")
        code = code[order]
    starts = starts_of(code)
    return _heads(made, table, n_keys, order, starts)


def _heads(made, table: pa.Table, n_keys: int, order: np.ndarray, starts: np.ndarray) -> pa.Table:
    """The keys of groups and what ``made`` makes of them; rows stand in ``order``."""
    taken = pa.array(order)
    states = made(starts, len(order), [c.take(taken) for c in whole(table.select(range(n_keys, table.num_columns)))])
    keys = [k.take(pa.array(order[starts])) for k in table.columns[:n_keys]]
    return pa.table([*keys, *states], names=[f"c{i}" for i in range(n_keys + len(states))])


class Merged:
    """Tables of keys and states; what is merged so far is merged again when the rest outweighs it."""

    def __init__(self, columns: Columns, n_keys: int):
        self.columns, self.n_keys, self.held, self.rows = columns, n_keys, [], 0

    def add(self, table: pa.Table) -> None:
        self.held.append(table)
        self.rows += table.num_rows
        if len(self.held) > 1 and self.rows > 2 * self.held[0].num_rows + 65_536:
            self.settle()

    def settle(self) -> pa.Table | None:
        if len(self.held) > 1:
            t = pa.concat_tables([self.held[0], *(h.cast(self.held[0].schema) for h in self.held[1:])])
            self.held = [grouped(self.columns.combine, t, self.n_keys)]
        self.rows = self.held[0].num_rows if self.held else 0
        return self.held[0] if self.held else None


def _named(batch: pa.RecordBatch) -> pa.Table:
    return pa.table(batch.columns, names=[f"c{i}" for i in range(batch.num_columns)])


JOINED_ROWS, JOINED_BYTES = 65_536, 8 << 20


def _joined(batches) -> Iterator[pa.Table]:
    """The rows of several small batches at a time, as what is open is put together anew for each."""
    held, rows, size = [], 0, 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(_named(b))
        rows, size = rows + b.num_rows, size + b.nbytes
        if rows >= JOINED_ROWS or size >= JOINED_BYTES:
            yield pa.concat_tables(held)
            held, rows, size = [], 0, 0
    if held:
        yield pa.concat_tables(held)


def _told(table: pa.Table, schema: pa.Schema, meter: Meter) -> Iterator[pa.RecordBatch]:
    meter.partials += table.num_rows
    yield from pa.table([c.cast(f.type) for c, f in zip(table.columns, schema)], schema=schema).to_batches(max_chunksize=65_536)


def _same_keys(a: pa.Table, b: pa.Table) -> np.ndarray:
    """Which rows of two tables have equal keys, nulls equal to nulls."""
    same = np.ones(a.num_rows, bool)
    for x, y in zip(a.columns, b.columns):
        equal = pc.fill_null(pc.equal(x, y), False).to_numpy()
        same &= equal | (pc.is_null(x).to_numpy() & pc.is_null(y).to_numpy())
    return same


def acc_full(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches):
    """States by key, merged as they grow."""
    merged = Merged(columns, n_keys)
    for b in batches:
        meter.rows += b.num_rows
        if b.num_rows:
            merged.add(grouped(columns.initial, _named(b), n_keys))
            if o.budget_rows is not None and merged.rows > o.budget_rows:
                merged.settle()
            meter.hold(merged.rows, o.budget_rows, "acc_hash_full")
    t = merged.settle()
    if t is not None:
        yield from _told(t, schema, meter)


def monitored(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches):
    """A full table of states that is given up for a bounded one where it does not pay."""
    merged, rest = Merged(columns, n_keys), iter(batches)
    for b in rest:
        meter.rows += b.num_rows
        if not b.num_rows:
            continue
        plain = _named(b).remove_column(n_keys)
        merged.add(grouped(columns.initial, plain.rename_columns([f"c{i}" for i in range(plain.num_columns)]), n_keys))
        if o.gives_up(meter.rows, merged.rows):
            merged.settle()
        meter.hold(merged.rows, None, "acc_hash_monitored")
        if o.gives_up(meter.rows, merged.rows):
            break
    t = merged.settle()
    if t is not None:
        yield from _told(t, schema, meter)
    yield from runs(columns, o, n_keys, schema, meter, rest, slotted=True)


def iter_full(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches):
    """All rows, reduced by key at the end."""
    held = []
    for b in batches:
        meter.rows += b.num_rows
        meter.hold(meter.rows, o.budget_rows, "iter_hash_full")
        if b.num_rows:
            held.append(_named(b))
    if held:
        yield from _told(grouped(columns.initial, pa.concat_tables(held), n_keys), schema, meter)


def sorted_full(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches):
    """All rows, put in key order and reduced run by run."""
    held = []
    for b in batches:
        meter.rows += b.num_rows
        meter.hold(meter.rows, o.budget_rows, "sort_full")
        if b.num_rows:
            held.append(_named(b))
    if held:
        yield from _told(grouped(columns.initial, pa.concat_tables(held), n_keys, True), schema, meter)


def chunked(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches):
    """Chunks of a fixed number of rows, each put in key order and reduced, some at once."""

    def chunks():
        rest = None
        for b in batches:
            meter.rows += b.num_rows
            if not b.num_rows:
                continue
            rest = _named(b) if rest is None else pa.concat_tables([rest, _named(b)])
            while rest.num_rows >= o.chunk_rows:
                yield rest.slice(0, o.chunk_rows)
                rest = rest.slice(o.chunk_rows)
        if rest is not None and rest.num_rows:
            yield rest

    with ThreadPoolExecutor(o.parallel_chunks) as pool:
        waiting = []
        for c in chunks():
            waiting.append(pool.submit(grouped, columns.initial, c, n_keys, True))
            meter.hold(min(len(waiting), o.parallel_chunks) * c.num_rows, o.budget_rows, "sort_chunked")
            while len(waiting) >= o.parallel_chunks:
                yield from _told(waiting.pop(0).result(), schema, meter)
        for w in waiting:
            yield from _told(w.result(), schema, meter)


def runs(columns: Columns, o: Options, n_keys: int, schema: pa.Schema, meter: Meter, batches, *, slotted: bool, rows_held: bool = False):
    """States of the runs of one key among the rows of a slot, or of the stream.

    The last run of each slot stays open for the next rows: as a state, or, with
    ``rows_held``, as its rows.  Runs in a slot with held rows are cut at
    ``max_group_rows``.
    """
    most = o.max_group_rows if rows_held and slotted else None

    def cut(t: pa.Table, slot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        order = np.argsort(slot, kind="stable") if slotted else np.arange(len(slot))
        code, slot = codes(t.columns[:n_keys])[order], slot[order]
        new = np.append(True, (code[1:] != code[:-1]) | (slot[1:] != slot[:-1]))
        if most is not None:
            first = np.maximum.accumulate(np.where(new, np.arange(len(new)), 0))
            new |= (np.arange(len(new)) - first) % most == 0
        return order, np.flatnonzero(new)

    def last_of(slot: np.ndarray) -> np.ndarray:
        return np.append(slot[1:] != slot[:-1], True)

    def note(first: int, order: np.ndarray, starts: np.ndarray, size: np.ndarray, last: np.ndarray) -> None:
        """The most rows held: a run leaves when the first row of the next one in its slot comes."""
        left = np.zeros(len(order), np.int64)
        gone = np.flatnonzero(~last)
        left[order[starts[gone + 1]]] = size[gone]
        now = np.arange(1, len(order) + 1) - np.cumsum(left)
        meter.hold(int(now[first:].max()), None, "iter_hash_bounded")

    opened = open_slot = None
    for t in _joined(batches):
        meter.rows += t.num_rows
        slot = np.zeros(t.num_rows, np.int64)
        if slotted:
            slot = t.column(n_keys).to_numpy().astype(np.int64)
            t = t.remove_column(n_keys).rename_columns([f"c{i}" for i in range(t.num_columns - 1)])
        if rows_held:
            if opened is not None:
                t, slot = pa.concat_tables([opened, t]), np.concatenate([open_slot, slot])
            order, starts = cut(t, slot)
            last = last_of(slot[order[starts]])
            size = np.diff(np.append(starts, len(order)))
            note(0 if opened is None else opened.num_rows, order, starts, size, last)
            stay = np.repeat(last, size)
            back = np.sort(order[stay])  # in the order in which they came
            gone = order[~stay]
            if len(gone):
                yield from _told(_heads(columns.initial, t, n_keys, gone, np.append(0, np.cumsum(size[~last]))[:-1]), schema, meter)
            opened, open_slot = t.take(pa.array(back)), slot[back]
            continue
        order, starts = cut(t, slot)
        t, slot = _heads(columns.initial, t, n_keys, order, starts), slot[order[starts]]
        first, last = np.append(True, slot[1:] != slot[:-1]), last_of(slot)
        if opened is None:
            opened, open_slot = t.slice(0, 0), slot[:0]
        t = t.cast(opened.schema)
        # only the first run of a slot can go on with what is open there
        mine, place, there = np.intersect1d(slot[first], open_slot, assume_unique=True, return_indices=True)
        place = np.flatnonzero(first)[place]
        goes_on = _same_keys(t.select(range(n_keys)).take(pa.array(place)), opened.select(range(n_keys)).take(pa.array(there)))
        on, to = place[goes_on], there[goes_on]
        if len(on):
            both = pa.concat_tables([opened.take(pa.array(to)), t.take(pa.array(on))])
            pairs = np.arange(2 * len(on)).reshape(2, -1).T.ravel()
            joined = _heads(columns.combine, both, n_keys, pairs, np.arange(0, 2 * len(on), 2)).cast(t.schema)
            where = np.arange(t.num_rows)
            where[on] = t.num_rows + np.arange(len(on))
            t = pa.concat_tables([t, joined]).take(pa.array(where))
        left, stays = there[~goes_on], np.setdiff1d(np.arange(len(open_slot)), there)
        out = [part for part in (opened.take(pa.array(left)), t.filter(pa.array(~last))) if part.num_rows]
        opened = pa.concat_tables([opened.take(pa.array(stays)), t.filter(pa.array(last))]).combine_chunks()
        open_slot = np.concatenate([open_slot[stays], slot[last]])
        meter.hold(len(open_slot), None, "acc_hash_bounded")
        for part in out:
            yield from _told(part, schema, meter)
    if opened is not None and opened.num_rows:
        if rows_held:
            order, starts = cut(opened, open_slot)
            opened = _heads(columns.initial, opened, n_keys, order, starts)
        yield from _told(opened, schema, meter)


def run_columns(strategy: str, columns: Columns, o: Options, n_keys: int, schema: pa.Schema, batches, meter: Meter, *, by_rows: bool = False) -> Iterator[pa.RecordBatch]:
    """Batches of partial results; ``by_rows`` states cannot be merged before the last stage."""
    args = (columns, o, n_keys, schema, meter, batches)
    if strategy == "acc_hash_bounded":
        return runs(*args, slotted=True)
    if strategy == "iter_hash_bounded":
        return runs(*args, slotted=True, rows_held=True)
    if strategy == "sort_streamed":
        return runs(*args, slotted=False, rows_held=by_rows)
    return {"acc_hash_full": acc_full, "iter_hash_full": iter_full, "sort_full": sorted_full, "sort_chunked": chunked, "acc_hash_monitored": monitored}[strategy](*args)
