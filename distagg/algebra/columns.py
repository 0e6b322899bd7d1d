"""States of many groups at once, as columns.

A ``Columns`` computes the states of groups whose rows stand next to each other:
it is given where each group starts, how many rows there are, and the argument
or state columns, and gives one value a group.  Built-in aggregates have one made
of Arrow and numpy functions; other aggregations may bring their own.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

MERGED_BY = {"count": "sum", "sum": "sum", "min": "min", "max": "max"}
UFUNC = {"sum": np.add, "min": np.minimum, "max": np.maximum}


@dataclass(frozen=True)
class Columns:
    """First states, merged states, and (optionally) results of groups.

    ``finish`` gives the group each result row belongs to, and its columns.
    """

    initial: Callable[[np.ndarray, int, list[pa.Array]], list[pa.Array]]
    combine: Callable[[np.ndarray, int, list[pa.Array]], list[pa.Array]]
    finish: Callable[[int, list[pa.Array]], tuple[np.ndarray, list[pa.Array]]] | None = None


def groups_of(starts: np.ndarray, rows: int) -> np.ndarray:
    """The group of each row."""
    return np.repeat(np.arange(len(starts)), np.diff(np.append(starts, rows)))


def reduced(function: str, starts: np.ndarray, rows: int, column: pa.Array | None) -> pa.Array:
    """One built-in aggregate of a column (None: of the rows) for each group."""
    if column is None:
        return pa.array(np.diff(np.append(starts, rows)))
    plain = pa.types.is_integer(column.type) or pa.types.is_floating(column.type)
    if function == "count":
        return pa.array(np.add.reduceat(column.is_valid().to_numpy(zero_copy_only=False).astype(np.int64), starts) if rows else np.empty(0, np.int64))
    if plain and not column.null_count and rows:
        return pa.array(UFUNC[function].reduceat(column.to_numpy(zero_copy_only=False), starts))
    made = pa.table({"g": groups_of(starts, rows), "v": column}).group_by("g").aggregate([("v", function)]).sort_by("g")
    return made.column(f"v_{function}").combine_chunks()


def built_in(calls: tuple[tuple[str, int], ...]) -> Columns:
    """States of (function, place of the argument or -1 for rows) calls."""

    def initial(starts, rows, args):
        return [reduced(f, starts, rows, args[a] if a >= 0 else None) for f, a in calls]

    def combine(starts, rows, states):
        return [reduced(MERGED_BY[f], starts, rows, s) for (f, _), s in zip(calls, states)]

    return Columns(initial, combine)


def best_rows(k: int, names: list[str]) -> Columns:
    """The k rows with the largest first value, equal ones by the smaller second, as a list."""

    def initial(starts, rows, args):
        group = groups_of(starts, rows)
        n, tie = args[0], args[1]
        if pa.types.is_integer(n.type) and pa.types.is_integer(tie.type) and not n.null_count and not tie.null_count:
            order = np.lexsort((tie.to_numpy(zero_copy_only=False), -n.to_numpy(zero_copy_only=False), group))
        else:
            t = pa.table({"g": group, "n": n, "t": tie})
            order = pc.sort_indices(t, [("g", "ascending"), ("n", "descending"), ("t", "ascending")]).to_numpy()
        keep = order[np.arange(rows) - starts[group[order]] < k]
        ends = np.searchsorted(group[keep], np.arange(len(starts) + 1)).astype(np.int32)
        entries = pa.StructArray.from_arrays([a.take(pa.array(keep)) for a in args[:2]], names)
        return [pa.ListArray.from_arrays(pa.array(ends), entries)]

    def combine(starts, rows, states):
        lists = states[0]
        lens = lists.value_lengths().to_numpy(zero_copy_only=False)
        entries = lists.flatten()
        first = np.append(0, np.cumsum(lens))[starts]
        if np.any(np.diff(np.append(first, len(entries))) == 0):  # a group without any entry
            full = np.flatnonzero(np.diff(np.append(first, len(entries))) > 0)
            made = initial(first[full], len(entries), entries.flatten())[0]
            sizes = np.zeros(len(starts), np.int32)
            sizes[full] = made.value_lengths().to_numpy(zero_copy_only=False)
            return [pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(sizes)).astype(np.int32)), made.flatten())]
        return initial(first, len(entries), entries.flatten())

    def finish(groups, states):
        lens = states[0].value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(groups), lens)
        rank = np.arange(len(row)) - np.repeat(np.cumsum(lens) - lens, lens) + 1
        return row, [pa.array(rank.astype(np.int32)), *states[0].flatten().flatten()]

    return Columns(initial, combine, finish)


def as_is(groups: int, states: list[pa.Array]) -> tuple[np.ndarray, list[pa.Array]]:
    """Results that are the states."""
    return np.arange(groups), states
