"""Jaccard join of word n-gram sets by size: heavy and light sets.

Equal sets are one class.  Any two sets with the wanted similarity share at
least ``need(n)`` shingles of a set of size n, so, ordered by one global order,
their first n - need(n) + c shingles have c in common.  Small (light) sets
enumerate all subsets of c = 2 of that prefix, and meet in equal subsets; large
(heavy) sets put the prefix for c = 1 into inverted lists, which are scanned.
Light sets that a heavy one may still reach stand in both.  The size at which
light becomes heavy is where counted subsets cost as much as counted list
entries, from the sizes and list lengths of all documents, or lower: subsets of a
set grow with the square of its size, so what is moved stays within ``MORE`` times
the entries of lists alone, however long lists get as documents become more.

The order puts shingles that are frequent last, so passages that many documents
share stand outside most prefixes.  Frequencies are counted over all documents:
each task counts its own repeated shingles and the counts are added up.  The
order changes what is read, never what is found.

Lists are read twice.  First each list is chained: neighbours by size are
checked, and what is confirmed forms components.  Then only pairs of one list
in different components are left to check; lists inside a component are done.
Of those, a set's likeliest partners in two of its lists go first, and components
are formed again, before all that are left are tried.  So a large group of near copies
costs a few pairs a member, not its square, and no link that would join two
components is lost.

No task gathers a long list: entries of shingles in over ``LONG`` documents are
dealt by set into parts, each chained by itself, and what that leaves apart the
second reading joins; there, long lists are dealt into blocks of which each pair
meets once, and lists with a member in common go to one task only up to ``DEALT``
rows.  Sets are compared in pairs of blocks.

Defined cases: null or empty text has no shingles and links with nothing; fewer
words than n make one shingle of all words; repeated rows are in one class; rows
with a null id link with nothing and have a null component; rows that share an id
are compared each by its own text; an empty table gives an empty result; extra
columns are not read.  Shingles and classes are 64-bit hashes; confirmed pairs
compare whole sets of them.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.llm.components import components
from distagg.llm.streams import groups, in_blocks
from distagg.llm.textvec import finalise
from distagg.strategies.columns import starts_of
from distagg.sources.scratch import broadcast_if_small, files_for, materialise

WORDS, PERCENT = 4, 85
MORE = 1.25
FREQUENT_SHARE, BLOCK, MEMBERS = 1_000_000, 1024, 64
FREQUENT, LONG, DEALT = 2_000_000, 20_000, 512
PARTNERS, SHORT = 8, 128
CHAINED = ["list", "nth", "keys", "sizes", "a", "b"]
U = np.uint64


def shingle_sets(column: pa.Array, n: int) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    data, offsets = textvec.flat(column)
    for lo, hi in textvec.slices(offsets):
        part = textvec.lower_ascii(data[offsets[lo] : offsets[hi]])
        ends = offsets[lo : hi + 1] - offsets[lo]
        starts, stops, first = textvec.word_spans(part, ends)
        words = textvec.Ranges(part).hash(starts, stops)
        long = textvec.grams(words, n)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
            if b - a >= n:
                yield np.unique(long[a : b - n + 1])
            elif b > a:
                yield finalise(textvec.grams(words[a:b], b - a) + U(b - a))
            else:
                yield words[:0]


def set_key(s: np.ndarray) -> int:
    """One signed 64-bit key of a set."""
    mixed = int(finalise(s * U(0x9E3779B97F4A7C15) + U(1)).sum(dtype=U))
    return (((mixed + len(s) * 0xD6E8FEB86659FD93) & (2**64 - 1)) ^ 2**63) - 2**63


def set_keys(s: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """The ``set_key`` of each of the sets that begin at ``starts``, one behind the other."""
    size = np.diff(np.append(starts, len(s))).astype(U)
    return (np.add.reduceat(finalise(s * U(0x9E3779B97F4A7C15) + U(1)), starts) + size * U(0xD6E8FEB86659FD93)).view(np.int64)


def need(size: int, percent: int) -> int:
    """Shingles of a set that any partner has at least."""
    return -(-size * percent // 100)


def sketch(s: np.ndarray) -> bytes:
    """How many shingles fall in each of 64 or more parts of the hash range.

    Parts are the top bits, one for two to four shingles; a count ends at 255.
    """
    bits = max(6, (max(1, len(s)) - 1).bit_length() - 2)
    return np.minimum(np.bincount((s >> U(64 - bits)).astype(np.int64), minlength=1 << bits), 255).astype(np.uint8).tobytes()


def sketches_allow(a: bytes, b: bytes, na: int, nb: int, percent: int) -> bool:
    """False only if two sets cannot be near enough: counts of parts bound what differs."""
    x, y = (np.frombuffer(v, np.uint8).astype(np.int64) for v in (a, b))
    parts = min(len(x), len(y))
    x, y = (np.minimum(v.reshape(parts, -1).sum(axis=1), 255) for v in (x, y))
    apart = int(np.abs(x - y).sum())
    return 100 * (na + nb - apart) >= percent * (na + nb + apart)


def _sized(n: int):
    """Documents with set size and key, and the shingles repeated in this task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept, held = [], 0
        repeated: dict = {"v": np.empty(0, U), "c": np.empty(0, np.int64)}

        def fold() -> None:
            nonlocal kept, held
            if kept:
                v, c = np.unique(np.concatenate(kept), return_counts=True)
                v, c = v[c > 1], c[c > 1]
                both, at = np.unique(np.concatenate([repeated["v"], v]), return_inverse=True)
                repeated["v"], repeated["c"] = both, np.bincount(at, np.concatenate([repeated["c"], c]), len(both)).astype(np.int64)
            kept, held = [], 0

        for batch in textvec.portions(batches):
            sets = list(shingle_sets(batch.column("text"), n))
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array([set_key(s) for s in sets], pa.int64()), pa.array([sketch(s) for s in sets], pa.binary())],
                ["doc_id", "n", "key", "sketch"],
            )
            for s in sets:
                kept.append(s)
                held += len(s)
                if held > 1_000_000:
                    fold()
        fold()
        for lo in range(0, len(repeated["v"]), 100_000):
            v = repeated["v"][lo : lo + 100_000]
            yield pa.RecordBatch.from_arrays([pa.nulls(len(v), pa.int64()), pa.array(-repeated["c"][lo : lo + 100_000]), pa.array(v.view(np.int64)), pa.nulls(len(v), pa.binary())], ["doc_id", "n", "key", "sketch"])

    return textvec.lean(run)


@lru_cache(maxsize=512)
def _pairs(size: int) -> tuple[np.ndarray, np.ndarray]:
    """Both places of every pair of so many, the first ahead of the second."""
    return np.triu_indices(size, 1)


def parts_of(shingles: np.ndarray, crowded: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Into how many parts the list of each shingle is dealt."""
    names, parts = crowded
    if not len(names):
        return np.ones(len(shingles), np.int64)
    at = np.minimum(np.searchsorted(names, shingles), len(names) - 1)
    return np.where(names[at] == shingles, parts[at], 1)


def _lists(n: int, percent: int, frequent, limit: int):
    """Entries of inverted lists and of subset lists: list, part, key, n."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hot, crowded = frequent.value
        done: set[int] = set()
        for batch in textvec.portions(batches):
            for lo in range(0, batch.num_rows, 512):
                out: list[tuple] = []
                for s in shingle_sets(batch.column("text").slice(lo, 512), n):
                    size, least = len(s), need(len(s), percent)
                    if size == 0 or (least == size and size * 100 // percent == size):
                        continue  # none, or only equal sets are near enough
                    key = set_key(s)
                    if key in done:
                        continue
                    done.add(key)
                    if len(hot):
                        at = np.minimum(np.searchsorted(hot, s), len(hot) - 1)
                        late = hot[at] == s
                        s = np.concatenate([s[~late], s[late]])
                    entries, parts = [], []
                    if size <= limit:
                        p = s[: size - least + 2]
                        i, j = _pairs(len(p))
                        low, high = np.minimum(p[i], p[j]), np.maximum(p[i], p[j])
                        entries.append(finalise(low * U(3) + finalise(high)))
                        one = parts_of(p, crowded)
                        parts.append(np.minimum(one[i], one[j]))
                    if size > limit * percent // 100:
                        entries.append(s[: size - least + 1])
                        parts.append(parts_of(entries[-1], crowded))
                    entries, parts = np.concatenate(entries), np.concatenate(parts)
                    out.append((entries, np.where(parts > 1, key % parts, -1).astype(np.int32), np.full(len(entries), key), np.full(len(entries), size, np.int32)))
                if len(done) > 200_000:
                    done.clear()
                if out:
                    e, t, k, m = (np.concatenate(c) for c in zip(*out))
                    yield pa.RecordBatch.from_arrays([pa.array(e.view(np.int64)), pa.array(t), pa.array(k), pa.array(m)], ["list", "part", "key", "n"])

    return textvec.lean(run)


def _chained(percent: int):
    """Chain links of each list, and the members of lists of three or more.

    Rows with ``list`` hold members and their sizes, a long list in several
    rows; rows without it a link.  Lists with the same members have one name,
    unless they are dealt into parts.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        linked = np.empty((0, 2), np.int64)
        told: set[int] = set()
        for table, edges in groups(batches, ["list", "part"]):
            key, size, lists, part = (table.column(c).to_numpy() for c in ("key", "n", "list", "part"))
            rows = np.diff(edges)
            several = rows >= 2 - (part[edges[:-1]] >= 0)  # few lists
            of = np.flatnonzero(np.repeat(several, rows))
            if not len(of):
                continue
            group = np.repeat(np.arange(len(rows)), rows)[of]
            order = np.lexsort((key[of], group))
            of, group = of[order], group[order]
            k = key[of]
            new = np.append(True, (k[1:] != k[:-1]) | (group[1:] != group[:-1]))
            k, m, group = k[new], size[of][new].astype(np.int64), group[new]
            starts = starts_of(group)
            length = np.diff(np.append(starts, len(k)))
            at = edges[:-1][group[starts]]
            dealt = part[at] >= 0
            mark = np.where(dealt, lists[at], set_keys(k.view(U), starts))
            fresh = np.zeros(len(starts), bool)
            many = np.flatnonzero(~dealt & (length > 2))
            many = many[np.unique(mark[many], return_index=True)[1]]
            fresh[[i for i, name in zip(many.tolist(), mark[many].tolist()) if name not in told]] = True
            told.update(mark[fresh].tolist())
            if len(told) > 300_000:
                told.clear()
            shown = np.repeat(dealt | fresh, length)
            if shown.any():
                nth = np.arange(len(k)) - np.repeat(starts, length)
                head = shown & (nth % MEMBERS == 0)
                which = np.repeat(np.arange(len(starts)), length)[head]
                nth = np.where(dealt, part[at].astype(np.int64) << 12, 0)[which] + nth[head] // MEMBERS
                ends = pa.array(np.append(0, np.cumsum(shown))[np.append(np.flatnonzero(head), len(k))].astype(np.int32))
                members = [pa.ListArray.from_arrays(ends, pa.array(v[shown])) for v in (k, m)]
                none = pa.nulls(len(which), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(mark[which]), pa.array(nth.astype(np.int32)), *members, none, none], CHAINED)
            chained = np.repeat(dealt | fresh | (length == 2), length)
            k, m, group = k[chained], m[chained], group[chained]
            order = np.lexsort((k, m, group))
            k, m, group = k[order], m[order], group[order]
            near = (group[1:] == group[:-1]) & (m[:-1] * 100 >= m[1:] * percent)
            if near.any():
                linked = np.unique(np.concatenate([linked, np.stack([np.minimum(k[:-1], k[1:])[near], np.maximum(k[:-1], k[1:])[near]], axis=1)]), axis=0)
            if len(linked) > 500_000:
                yield _link_rows(linked)
                linked = linked[:0]
        if len(linked):
            yield _link_rows(linked)

    return textvec.lean(run)


def _link_rows(linked: np.ndarray) -> pa.RecordBatch:
    n = len(linked)
    longs = pa.nulls(n, pa.list_(pa.int64()))
    return pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()), longs, longs, pa.array(linked[:, 0]), pa.array(linked[:, 1])], CHAINED)


def folded(sketches: list[bytes], parts: int) -> np.ndarray:
    """Sketches of the same or twice the parts, as counts of ``parts`` parts."""
    rows = [np.frombuffer(v, np.uint8).reshape(parts, -1).sum(axis=1) for v in sketches]
    return np.minimum(np.array(rows), 255).astype(np.int16).reshape(len(sketches), parts)


def earlier(lists, name: int) -> np.ndarray | None:
    """Which lists before the one named each member stands in, as bits; None where that is not told."""
    lists = lists.combine_chunks()
    values = lists.flatten().to_numpy(zero_copy_only=False)
    row = np.repeat(np.arange(len(lists)), lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    row, values = row[values < name], values[values < name]
    if not len(values):
        return None
    names, place = np.unique(values, return_inverse=True)
    bits = np.zeros((len(lists), len(names)), bool)
    bits[row, place] = True
    return np.packbits(bits, axis=1)


def spots(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of binary values, where each begins and how many it has."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
    kind = np.int64 if pa.types.is_large_binary(column.type) else np.int32
    ends = np.frombuffer(column.buffers()[1], kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return np.frombuffer(column.buffers()[2] or b"", np.uint8), ends[:-1], np.diff(ends)


def apart_by(drawn: tuple[np.ndarray, np.ndarray, np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """By how much the sketches of each pair differ; the second has the parts of the first, or twice as many."""
    data, at, width = drawn
    out = np.empty(len(i), np.int64)
    for w in np.unique(width[i]).tolist():
        for wide in (w, 2 * w):
            which = np.flatnonzero((width[i] == w) & (width[j] == wide))
            each = max(1, (1 << 19) // wide)
            for lo in range(0, len(which), each):
                cut = which[lo : lo + each]
                x = data[at[i[cut], None] + np.arange(w)].astype(np.int16)
                y = data[at[j[cut], None] + np.arange(wide)].reshape(len(cut), w, -1).sum(axis=2, dtype=np.int16)
                out[cut] = np.abs(x - np.minimum(y, 255)).sum(axis=1, dtype=np.int64)
    return out


def _together(table: pa.Table, heads: np.ndarray, length: np.ndarray, percent: int, most: int | None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs as ``_untried`` tells them, of many short lists at a time: where lists begin and how long they are."""
    key, size, comp, block, part = (table.column(c).to_numpy() for c in ("key", "n", "component", "block", "part"))
    size, drawn = size.astype(np.int64), spots(table.column("sketch"))
    width = drawn[2]
    for n in np.unique(length).tolist():
        first, second = _pairs(n)
        same = heads[length == n]
        each = max(1, (1 << 18) // len(first))
        for lo in range(0, len(same), each):
            i, j = ((same[lo : lo + each, None] + x).ravel() for x in (first, second))
            a, b = size[i], size[j]
            fit = (comp[i] != comp[j]) & (np.minimum(a, b) * 100 >= np.maximum(a, b) * percent) & ((part[i] % 2 == 0) | (block[i] != block[j]))
            i, j = i[fit], j[fit]
            i, j = np.where(width[i] > width[j], j, i), np.where(width[i] > width[j], i, j)
            fit = (width[j] == width[i]) | (width[j] == 2 * width[i])
            i, j = i[fit], j[fit]
            apart, both = apart_by(drawn, i, j), size[i] + size[j]
            ok = np.flatnonzero(100 * (both - apart) >= percent * (both + apart))
            if most is not None and len(ok):  # by row, the least apart first
                ok = ok[np.lexsort((apart[ok] / both[ok], i[ok]))]
                nth = np.arange(len(ok)) - np.searchsorted(i[ok], i[ok])
                ok = ok[nth < most]
            if len(ok):
                yield key[i[ok]], key[j[ok]]


def _untried(percent: int, most: int | None):
    """Pairs of a list in different components that sizes and sketches allow.

    Sets near enough in size have sketches of the same or double width, so a
    narrow sketch meets its own kind and the next wider one.  Where members come
    with ``lists``, a pair is told in the first list that has both.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told = np.empty((0, 2), np.int64)
        for table, edges in groups(batches, ["list", "part"]):
            key, size, comp, block, part = (table.column(c).to_numpy() for c in ("key", "n", "component", "block", "part"))
            size, found = size.astype(np.int64), []
            length = np.diff(edges)
            mixed = np.minimum.reduceat(comp, edges[:-1]) != np.maximum.reduceat(comp, edges[:-1])
            short = (length <= SHORT) & table.column("lists").is_null().to_numpy()[edges[:-1]]
            found += _together(table, edges[:-1][mixed & short], length[mixed & short], percent, most)
            rest = mixed & ~short
            for lo, hi in zip(edges[:-1][rest].tolist(), edges[1:][rest].tolist()):
                before = earlier(table.column("lists").slice(lo, hi - lo), table.column("list")[lo].as_py())
                sketches = table.column("sketch").slice(lo, hi - lo).to_pylist()
                width = np.array([len(v) for v in sketches])
                for w in np.unique(width).tolist():
                    narrow, wide = np.flatnonzero(width == w), np.flatnonzero((width == w) | (width == 2 * w))
                    y = folded([sketches[i] for i in wide], w)
                    x = y[np.isin(wide, narrow)]
                    rows = max(1, (1 << 22) // (len(wide) * w))
                    for at in range(0, len(narrow), rows):
                        x_at, y_at = narrow[at : at + rows, None], wide[None, :]
                        fit = ((width[y_at] > w) | (x_at < y_at)) & (comp[lo + x_at] != comp[lo + y_at])
                        if part[lo] % 2:
                            fit &= block[lo + x_at] != block[lo + y_at]
                        a, b = size[lo + x_at], size[lo + y_at]
                        fit &= np.minimum(a, b) * 100 >= np.maximum(a, b) * percent
                        r, c = np.nonzero(fit)
                        for first in range(0, len(r), rows * 64):
                            rr, cc = r[first : first + rows * 64], c[first : first + rows * 64]
                            apart = np.abs(x[at + rr] - y[cc]).sum(axis=1, dtype=np.int64)
                            both = size[lo + narrow[at + rr]] + size[lo + wide[cc]]
                            ok = np.flatnonzero(100 * (both - apart) >= percent * (both + apart))
                            if most is not None and len(ok):  # by row, the least apart first
                                ok = ok[np.lexsort((apart[ok] / both[ok], rr[ok]))]
                                nth = np.arange(len(ok)) - np.searchsorted(rr[ok], rr[ok])
                                ok = ok[nth < most]
                            i, j = narrow[at + rr[ok]], wide[cc[ok]]
                            if before is not None:
                                new = np.ones(len(i), bool)
                                for q in range(0, len(i), 10_000):
                                    cut = slice(q, q + 10_000)
                                    new[cut] = ~(before[i[cut]] & before[j[cut]]).any(axis=1)
                                i, j = i[new], j[new]
                            found.append((key[lo + i], key[lo + j]))
            if found:
                a, b = (np.concatenate(v) for v in zip(*found))
                told = np.unique(np.concatenate([told, np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1)]), axis=0)
            if len(told) > 2_000_000:
                yield pa.RecordBatch.from_arrays([pa.array(told[:, 0]), pa.array(told[:, 1])], ["a", "b"])
                told = told[:0]
        if len(told):
            yield pa.RecordBatch.from_arrays([pa.array(told[:, 0]), pa.array(told[:, 1])], ["a", "b"])

    return textvec.lean(run)


def _sets(n: int):
    """Keys with their sets; rows that share the id but not the set are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches, 256):
            made = [(k, s.tobytes()) for k, s in zip(batch.column("key").to_pylist(), shingle_sets(batch.column("text"), n)) if set_key(s) == k]
            if made:
                keys, sets = zip(*made)
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(sets, pa.binary())], ["key", "shingles"])

    return textvec.lean(run)


def _allowed(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            rows = zip(*(batch.column(c).to_pylist() for c in ("sa", "sb", "na", "nb")))
            keep = [sketches_allow(*r, percent) for r in rows]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return textvec.lean(run)


def _confirm(pairs: DataFrame, docs: DataFrame, sized: DataFrame, classes: DataFrame, n: int, percent: int, files: int, *, sketched: bool = False) -> DataFrame:
    """Those of the pairs (a, b) of classes whose sets are near enough.

    Sketches rule out most pairs that only share a passage; whole sets are made
    again from the texts of the rest.
    """

    def ends(of: DataFrame) -> DataFrame:
        keys = of.select(F.col("a").alias("k")).union(of.select(F.col("b").alias("k"))).distinct()
        return classes.join(keys, F.col("key") == F.col("k"), "left_semi").select("key", "rep")

    if not sketched:
        small = materialise(_sketches(ends(pairs), sized), "jac-sketches", files)
        sa, sb = (small.select(F.col("key").alias(f"k{x}"), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}")) for x in "ab")
        met = pairs.join(sa, F.col("a") == F.col("ka")).join(sb, F.col("b") == F.col("kb"))
        pairs = materialise(met.mapInArrow(_allowed(percent), "a long, b long"), "jac-allowed", files)
    wanted = materialise(ends(pairs), "jac-ends", files)
    texts = docs.join(broadcast_if_small(wanted, 500_000), F.col("doc_id") == F.col("rep"))
    sets = texts.select("key", "text").mapInArrow(_sets(n), "key long, shingles binary")
    # a set goes once to each pair of blocks it has pairs in, however many those are
    blocks = max(4, -(-wanted.count() // BLOCK))
    block = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks))
    dealt = pairs.withColumn("g", block("a") * blocks + block("b"))
    sent = dealt.select("g", F.col("a").alias("k")).union(dealt.select("g", F.col("b").alias("k"))).distinct()
    sent = sent.join(sets, F.col("k") == F.col("key")).select(F.col("g").alias("h"), "key", "shingles")
    return dealt.groupBy("g").cogroup(sent.groupBy("h")).applyInArrow(_near(percent), "a long, b long")


def _sketches(keys: DataFrame, sized: DataFrame) -> DataFrame:
    """key, n and sketch of classes given with their representatives."""
    slim = sized.select("doc_id", F.col("key").alias("_key"), "n", "sketch")
    met = keys.join(slim, (F.col("doc_id") == F.col("rep")) & (F.col("key") == F.col("_key")))
    return met.select("key", "n", "sketch").dropDuplicates(["key"])


def _near(percent: int):
    def run(pairs: pa.Table, sets: pa.Table) -> pa.Table:
        by_key = {k: np.frombuffer(v, U) for k, v in zip(sets.column("key").to_pylist(), sets.column("shingles").to_pylist())}
        a, b = pairs.column("a").to_pylist(), pairs.column("b").to_pylist()
        keep = []
        for k, m in zip(a, b):
            x, y = by_key[k], by_key[m]
            if len(x) > len(y):
                x, y = y, x
            at = np.searchsorted(y, x)
            common = int((y[np.minimum(at, len(y) - 1)] == x).sum())
            keep.append(100 * common >= percent * (len(x) + len(y) - common))
        return pairs.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return run


def boundary(sizes: list[tuple[int, int]], length: float, percent: int) -> int:
    """Largest light size: where all subsets cost no more than scanned lists.

    ``sizes`` has documents by size; ``length`` is the mean length of a list.
    A size that makes over ``MORE`` times the entries of lists alone is not taken.
    """
    best, limit, alone = None, 0, 0.0
    for x in [0, *(2**i for i in range(3, 12))]:
        subsets = lists = 0.0
        for size, docs in sizes:
            p = size - need(size, percent) + 1
            subsets += docs * (p + 1) * p / 2 * (size <= x)
            lists += docs * p * (size > x * percent // 100)
        if x == 0:
            alone = lists
        elif subsets + lists > MORE * alone:
            break
        cost = subsets + lists * length
        if best is None or cost < best:
            best, limit = cost, x
    return limit


def _spanning(members: DataFrame, parts: DataFrame) -> DataFrame:
    """Members, with their component, of the lists that hold several components."""
    by_key = members.groupBy("key").agg(F.max("n").alias("n"), F.collect_list("list").alias("lists"))  # no more than a prefix each
    placed = by_key.join(parts.withColumnRenamed("node", "key"), "key", "left").withColumn("component", F.coalesce("component", "key"))
    placed = placed.select(F.explode("lists").alias("list"), "key", "n", "component")
    mixed = placed.groupBy("list").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("list")
    return materialise(placed.join(mixed, "list", "left_semi"), "jac-open")


def _candidates(members: DataFrame, drawn: DataFrame, percent: int, most: int | None, block: int) -> DataFrame:
    """Pairs of different components in one list that sizes and sketches allow.

    With ``most``, a member's likeliest partners only, so many for each list.
    """
    files = files_for(members.count())
    long = materialise(members.groupBy("list").count().where(F.col("count") > 2 * block), "jac-long", files)
    # lists with a member in common are read by one task, which tells a pair once; many are dealt, and a
    # pair is told in the first of them that has it
    near = materialise(members.groupBy("list").agg(F.min("key").alias("near"), F.count(F.lit(1)).alias("rows")).withColumnRenamed("list", "l"), "jac-near", files)
    crowd = near.groupBy("near").agg(F.ceil(F.sum("rows") / DEALT).alias("salts")).where("salts > 1").withColumnRenamed("near", "_near")
    crowd = broadcast_if_small(materialise(crowd, "jac-crowd", files))
    salt = F.pmod(F.xxhash64("l"), F.coalesce("salts", F.lit(1)))
    near = near.join(crowd, F.col("near") == F.col("_near"), "left").select("l", "near", salt.alias("salt"), (F.col("salts") > 1).alias("dealt"))
    placed = materialise(members.join(near, F.col("list") == F.col("l")).drop("l"), "jac-placed", files)
    own = placed.where("dealt").groupBy(F.col("near").alias("_near"), F.col("key").alias("_key")).agg(F.collect_list("list").alias("lists"))
    rows = in_blocks(placed, long, "list", "key", block).join(own, (F.col("near") == F.col("_near")) & (F.col("key") == F.col("_key")), "left")
    # sketches come last, so that they are moved once
    rows = rows.join(drawn, F.col("key") == F.col("k"))
    rows = rows.select("list", "part", "key", "n", "component", "block", "sketch", "lists", "near", "salt").repartition("near", "salt", "part").sortWithinPartitions("list", "part")
    return rows.mapInArrow(_untried(percent, most), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, *, n: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles and component_id of every row."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    seen = materialise(docs.mapInArrow(_sized(n), "doc_id long, n long, key long, sketch binary"), "jac-sized")
    sized = seen.where("n >= 0")
    classes = materialise(sized.where("n > 0 and doc_id is not null").groupBy("key").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies")), "jac-classes")
    total = classes.count()
    files = files_for(total)
    repeats = seen.where("n < 0").groupBy("key").agg(F.sum(-F.col("n")).alias("c"))
    # the order may take any shingles as frequent; a stated number bounds what is sent (16 MB), so the least
    # count is read off a histogram: counts up to 256 by themselves, larger ones by sixteenths of an octave
    step = F.when(F.col("c") <= 256, F.col("c")).otherwise(256 + F.floor(16 * F.log2(F.col("c") / 256))).cast("long").alias("step")
    bars = sorted(repeats.groupBy(step).agg(F.count(F.lit(1)).alias("count"), F.sum("c").alias("sum"), F.min("c").alias("least")).collect(), reverse=True)
    mean = sum(b["sum"] for b in bars) / max(1, sum(b["count"] for b in bars)) or 1.0
    least, taken = None, 0
    for b in bars:
        taken += b["count"]
        if taken > FREQUENT or b["least"] <= max(8, total // FREQUENT_SHARE):
            break
        least = b["least"]
    frequent = repeats.where(F.col("c") >= least).select("key", "c").toArrow() if least is not None else pa.table({"key": pa.array([], pa.int64()), "c": pa.array([], pa.int64())})
    order = np.argsort(frequent.column("key").to_numpy().view(U))
    hot, times = frequent.column("key").to_numpy().view(U)[order], frequent.column("c").to_numpy()[order]
    crowded = (hot[times > LONG], -(-times[times > LONG] // LONG))
    spread = F.when(F.col("n") < 256, F.col("n")).otherwise(F.pow(2.0, F.floor(F.log2("n"))).cast("long"))
    by_size = [(int(r[0]), int(r[1])) for r in sized.where("n > 0").groupBy(spread.alias("s")).count().collect()]
    limit = boundary(by_size, float(mean), percent)
    shared = spark.sparkContext.broadcast((hot, crowded))
    entries = docs.where("doc_id is not null").mapInArrow(_lists(n, percent, shared, limit), "list long, part int, key long, n int")
    dealt = entries.repartition("list", "part").sortWithinPartitions("list", "part")
    scanned = materialise(dealt.mapInArrow(_chained(percent), "list long, nth int, keys array<long>, sizes array<long>, a long, b long"), "jac-scanned")
    chain = materialise(scanned.where("a is not null").select("a", "b").distinct(), "jac-chain", files)
    links = materialise(_confirm(chain, docs, sized, classes, n, percent, files), "jac-links", files)
    parts = materialise(components(links), "jac-parts", files)
    # members of lists that still span components; first the likeliest partners of each, at last all
    lists = scanned.where("list is not null").select("list", "nth", "keys", "sizes").dropDuplicates(["list", "nth"])
    members = lists.select("list", F.explode(F.arrays_zip("keys", "sizes")).alias("m")).select("list", F.col("m.keys").alias("key"), F.col("m.sizes").alias("n"))
    # sets that are near share most of their lists, so two lists of each, least by hash, are tried first
    chosen = members.groupBy("key").agg(F.max("n").alias("n"), F.min("list").alias("one"), F.min(F.struct(F.xxhash64("list").alias("h"), "list"))["list"].alias("two"))
    chosen = chosen.select("key", "n", F.explode(F.array_distinct(F.array("one", "two"))).alias("list")).select("list", "key", "n")
    tried = chain
    for some, most, block in ((chosen, PARTNERS, BLOCK // 4), (members, None, BLOCK)):
        spanning = _spanning(some, parts)
        if spanning.isEmpty():
            continue
        keys = classes.join(spanning.select(F.col("key").alias("k")).distinct(), F.col("key") == F.col("k"), "left_semi").select("key", "rep")
        drawn = materialise(_sketches(keys, sized).select(F.col("key").alias("k"), "sketch"), "jac-drawn", files)
        left = materialise(_candidates(spanning, drawn, percent, most, block).join(tried, ["a", "b"], "left_anti"), "jac-left", files)
        if left.isEmpty():
            continue
        links = materialise(links.union(_confirm(left, docs, sized, classes, n, percent, files, sketched=True)), "jac-links", files)
        parts = materialise(components(links), "jac-parts", files)
        tried = tried.union(left)
    # the smallest document of a component, for each class and then each document
    placed = classes.join(parts, F.col("key") == F.col("node"), "left").withColumn("component", F.coalesce("component", "key"))
    least = placed.groupBy("component").agg(F.min("rep").alias("least"))
    placed = placed.select("key", "component").join(least, "component").select(F.col("key").alias("k"), "least")
    several = materialise(placed.join(classes.select("key", "rep", "copies"), F.col("k") == F.col("key")).where("copies > 1 or least <> rep").select("k", "least"), "jac-several", files)
    out = sized.join(several, F.col("key") == F.col("k"), "left")
    own = F.when(F.col("n") > 0, F.coalesce("least", "doc_id")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), own.alias("component_id"))


def one_of_each(docs: DataFrame, *, n: int = 5, percent: int = 80) -> DataFrame:
    """The documents without those that a smaller ``doc_id`` stands for."""
    found = near_duplicates(docs, n=n, percent=percent)
    gone = materialise(found.where("doc_id <> component_id").select(F.col("doc_id").alias("gone_id")).distinct(), "jac-gone")
    return docs.join(broadcast_if_small(gone), docs["doc_id"] == gone["gone_id"], "left_anti")


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (SELECT doc_id, ws, unnest(range(greatest(1, len(ws) - 3))) AS pos FROM w WHERE len(ws) > 0),
s AS MATERIALIZED (SELECT DISTINCT doc_id, array_to_string(ws[pos + 1 : pos + 4], ' ') AS shingle FROM g),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS common FROM s a JOIN s b ON a.shingle = b.shingle AND a.doc_id <> b.doc_id GROUP BY ALL),
e AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * common >= 85 * (x.n + y.n - common)),
r(a, b) AS (SELECT a, b FROM e UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
low AS (SELECT a, min(b) AS low FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(low, d.doc_id)) AS component_id
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN low ON low.a = d.doc_id
"""
