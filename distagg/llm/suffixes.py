"""Repeated passages by a sparse suffix array.

Only suffixes at content-selected positions are kept: a position whose hash of
the next ``seed`` words is the least of ``least - seed + 1`` in a row.  Every
passage of ``least`` words holds such a position, the same in all its copies.
Seeds are first counted by hash alone; only suffixes whose seed stands in more
than one place are sent anywhere, with the words around the seed packed as
32-bit values.

Suffixes of one seed are put in the order of what follows, word by word: the
rank of k + 1 words is refined from the rank of k.  The same is done to the left,
backwards.  For each extension to the left, and what ``least`` words then need to
the right, suffixes are sorted by both ranks and neighbours are compared; equal
neighbours of different documents are a match, told with the first place of
their group.  Matches of a document at one distance from their first places grow
together into runs.  Runs and their first places are then read again and compared
as words (a first place by many tasks if its copies are many), so no hash decides alone; runs that differ are divided into windows of
``least`` words, which are compared as words among themselves.

Seeds with over ``CROWD`` suffixes are dealt by document into several parts, each
ordered by itself.  Within a part a window that two documents have is settled;
for windows that only one document of a part has, the part tells one row, and
those are compared across parts.  So a passage that very many documents share
puts one row a part together, and no task gathers its copies.

Defined cases: null, empty and shorter texts have no passages; rows that share an
id count as one document; rows with a null id are not compared; what repeats
inside one document only is not told, unless ``within`` asks for it; an empty
table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.llm.streams import binary_rows, groups, matrix
from distagg.sources.scratch import materialise, met_in_parts

LEAST, SEED, CROWD, FEW = 50, 35, 4096, 2_000_000
SUFFIX = "seed long, part int, id long, at int, own int, words binary"
MATCH = "id long, start int, end int, first_id long, shift int, key long, several boolean"
MATCHED = ["id", "start", "end", "first_id", "shift", "key", "several"]
RUN = "id long, start int, words int, first_id long, first_start int"
U = np.uint64


def word_hashes(column: pa.Array, bits: int = 64) -> Iterator[tuple[int, np.ndarray]]:
    """Text number and the hashes of its words, as they are written."""
    data, offsets = textvec.flat(column)
    for lo, hi in textvec.slices(offsets):
        part, ends = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        starts, stops, first = textvec.word_spans(part, ends)
        words = textvec.Ranges(part).hash(starts, stops) >> U(64 - bits)
        for i, (a, b) in enumerate(zip(first[:-1].tolist(), first[1:].tolist())):
            yield lo + i, words[a:b]


def sliding(values: np.ndarray, width: int, pick) -> np.ndarray:
    """Least or largest of each ``width`` values in a row, by doubling."""
    done = 1
    while done < width:
        step = min(done, width - done)
        values = pick(values[: len(values) - step], values[step:])
        done += step
    return values


def selected(seeds: np.ndarray, width: int) -> np.ndarray:
    """Positions that are the least of some ``width`` seeds in a row."""
    if len(seeds) < width:
        return np.empty(0, np.int64)
    low = sliding(seeds, width, np.minimum)
    edge = np.zeros(width - 1, np.uint64)
    reach = sliding(np.concatenate([edge, low, edge]), width, np.maximum)
    return np.flatnonzero(reach == seeds)


def _anchors(least: int, seed: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            ids, out = batch.column("id").to_numpy(zero_copy_only=False), []
            for i, words in word_hashes(batch.column("text"), bits):
                if len(words) >= least:
                    seeds = textvec.grams(words, seed)
                    at = selected(seeds, least - seed + 1)
                    out.append((np.full(len(at), ids[i]), at.astype(np.int32), seeds[at].view(np.int64)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out)], ["id", "at", "seed"])

    return textvec.lean(run)


def _own(seeds: np.ndarray, at: np.ndarray, offsets: int) -> np.ndarray:
    """For each suffix, which windows that hold its seed are its own, as bits by the seed's offset in them.

    A window belongs to the first of its least seeds, so every window of a text
    has one suffix, and equal windows have it at the same offset.
    """
    low = sliding(seeds, offsets, np.minimum)
    start = at[:, None] - np.arange(offsets)[None, :]
    inside = (start >= 0) & (start < len(low))
    own = inside & (low[np.clip(start, 0, len(low) - 1)] == seeds[at][:, None])
    for back in range(1, offsets):  # an equal seed further left in the window goes first
        before = at - back
        equal = (before >= 0) & (seeds[np.maximum(before, 0)] == seeds[at])
        own &= ~(equal[:, None] & (start <= before[:, None]))
    return (own.astype(np.int64) << np.arange(offsets)).sum(axis=1)


def _packed(words: np.ndarray, at: np.ndarray, reach: int, seed: int) -> np.ndarray:
    """The words before and after each seed, nearest first; beyond the text they stand for nothing."""
    near = np.arange(reach)
    short = (words >> U(32)).astype(np.uint32)
    left = short[np.maximum(at[:, None] - 1 - near, 0)]
    right = short[np.minimum(at[:, None] + seed + near, len(words) - 1)]
    return np.concatenate([left, right], axis=1)


def _suffix_rows(out: list[tuple], step: int = 20_000) -> Iterator[pa.RecordBatch]:
    if out:
        seed, part, id_, at, own, words = (np.concatenate(x) for x in zip(*out))
        names = [c.split()[0] for c in SUFFIX.split(", ")]
        for lo in range(0, len(id_), step):
            cut = slice(lo, lo + step)
            whole = [seed[cut], part[cut].astype(np.int32), id_[cut], *(v[cut].astype(np.int32) for v in (at, own))]
            yield pa.RecordBatch.from_arrays([*map(pa.array, whole), binary_rows(words[cut])], names)


def _part_of(ids: np.ndarray, parts: np.ndarray) -> np.ndarray:
    """The part of a crowded seed that a document's suffixes go to; -1 for other seeds."""
    return np.where(parts > 1, textvec.finalise(ids.view(U)) % parts.astype(U), U(0)).astype(np.int32) - (parts < 2)


def _suffixes(least: int, seed: int, bits: int):
    """Suffixes that a document's list names."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            ids, wanted, out = batch.column("id").to_numpy(zero_copy_only=False), batch.column("wanted").to_pylist(), []
            for i, words in word_hashes(batch.column("text"), bits):
                at, key, parts = (np.array([w[c] for w in wanted[i]], np.int64) for c in ("at", "seed", "parts"))
                seeds = textvec.grams(words, seed)
                fits = at < len(seeds)  # rows that share an id may be shorter
                at, key, parts = at[fits], key[fits], parts[fits]
                if len(at) and len(words) >= least:
                    who = np.full(len(at), ids[i])
                    out.append((key, _part_of(who, parts), who, at, _own(seeds, at, least - seed + 1), _packed(words, at, least - seed, seed)))
            yield from _suffix_rows(out)

    return textvec.lean(run)


def _suffixes_of_shared(least: int, seed: int, bits: int, shared):
    """Suffixes with a seed in a shared, sorted array."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted, parts = shared.value
        for batch in textvec.portions(batches):
            ids, out = batch.column("id").to_numpy(zero_copy_only=False), []
            for i, words in word_hashes(batch.column("text"), bits):
                if len(words) < least:
                    continue
                seeds = textvec.grams(words, seed)
                at = selected(seeds, least - seed + 1)
                mine = seeds[at].view(np.int64)
                place = np.minimum(np.searchsorted(wanted, mine), len(wanted) - 1)
                hit = wanted[place] == mine
                if hit.any():
                    at, place = at[hit], place[hit]
                    who = np.full(len(at), ids[i])
                    out.append((mine[hit], _part_of(who, parts[place]), who, at, _own(seeds, at, least - seed + 1), _packed(words, at, least - seed, seed)))
            yield from _suffix_rows(out)

    return textvec.lean(run)


def ranks(group: np.ndarray, words: np.ndarray) -> list[np.ndarray]:
    """Rank of each suffix among all by group and its first k words, for k from 0."""
    out = [group]
    for k in range(words.shape[1]):
        out.append(np.unique((out[-1].astype(U) << U(32)) | words[:, k].astype(U), return_inverse=True)[1])
    return out


def neighbours(key: np.ndarray, ids: np.ndarray, at: np.ndarray, within: bool) -> tuple[np.ndarray, np.ndarray]:
    """For rows sorted by key, id and place: the first row of each group, and another to match it.

    ``other`` is the first row of a different document (with ``within``, of a
    different place), or -1; rows that are like the first one take that, all
    others the first.
    """
    new = np.append(True, key[1:] != key[:-1])
    first = np.maximum.accumulate(np.where(new, np.arange(len(key)), 0))
    unlike = ids != ids[first]
    if within:
        unlike |= at != at[first]
    group = np.cumsum(new) - 1
    starts = np.flatnonzero(new)
    where = np.where(unlike, np.arange(len(key)), len(key))
    least = np.minimum.reduceat(where, starts)[group] if len(key) else where
    other = np.where(least < len(key), least, -1)
    return first, np.where(unlike, first, other)


def _matched(least: int, seed: int, within: bool):
    """Matches of suffixes within their part, and the windows of crowded seeds that others may have.

    A row with a key stands for a window to be compared across parts: one that a
    single document has, or (``several``) one that is settled here.
    """
    reach = least - seed

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, edges in groups(batches, ["seed", "part"]):
            n = table.num_rows
            ids, at, own, part, seeds = (table.column(c).to_numpy().astype(np.int64) for c in ("id", "at", "own", "part", "seed"))
            words = matrix(table.column("words"), np.uint32, 2 * reach)
            group = np.repeat(np.arange(len(edges) - 1), np.diff(edges))
            left, right = ranks(group, words[:, :reach]), ranks(group, words[:, reach:])
            crowded = np.flatnonzero(part >= 0)
            found, open_ = [], []
            for o in range(reach + 1):
                live = np.flatnonzero(own >> o & 1)
                key = left[o][live] * n + right[reach - o][live]
                live = live[np.lexsort((at[live], ids[live], key))]
                key = left[o][live] * n + right[reach - o][live]
                if not len(live):
                    continue
                first, to = neighbours(key, ids[live], at[live], within)
                hit = np.flatnonzero(to >= 0)
                found.append((live[hit], live[to[hit]], np.full(len(hit), o)))
                if len(crowded):
                    ask = np.flatnonzero((part[live] >= 0) & ((to < 0) | (first == np.arange(len(live)))))
                    if len(ask):
                        rows = live[ask]
                        content = np.concatenate([words[rows, :o][:, ::-1], words[rows, reach : 2 * reach - o]], axis=1).astype(U)
                        h = textvec.finalise(seeds[rows].view(U) + U(o))
                        for k in range(reach):
                            h = h * U(0xD1342543DE82EF95) + content[:, k]
                        open_.append((ids[rows], at[rows] - o, textvec.finalise(h).view(np.int64), to[ask] >= 0))
            if found:
                row, to, o = (np.concatenate(v) for v in zip(*found))
                order = np.lexsort((o, to, row))
                row, to, o = row[order], to[order], o[order]
                cut = np.flatnonzero(np.append(True, (np.diff(row) != 0) | (np.diff(to) != 0))) if len(row) else np.empty(0, int)
                low, high = o[cut], o[np.append(cut[1:], len(row)) - 1] if len(cut) else o[cut]
                row, to = row[cut], to[cut]
                yield _match_rows(ids[row], at[row] - high, at[row] - low + least, ids[to], at[to] - at[row])
            if open_:
                who, start, key, several = (np.concatenate(v) for v in zip(*open_))
                for lo in range(0, len(who), 20_000):
                    c = slice(lo, lo + 20_000)
                    none = pa.nulls(len(who[c]), pa.int32())
                    yield pa.RecordBatch.from_arrays([pa.array(who[c]), pa.array(start[c].astype(np.int32)), none, pa.nulls(len(who[c]), pa.int64()), none, pa.array(key[c]), pa.array(several[c])], MATCHED)

    return textvec.lean(run)


def _match_rows(ids, start, end, first_id, shift) -> pa.RecordBatch:
    start, end, shift = (pa.array(v.astype(np.int32)) for v in (start, end, shift))
    n = len(ids)
    return pa.RecordBatch.from_arrays([pa.array(ids), start, end, pa.array(first_id), shift, pa.nulls(n, pa.int64()), pa.nulls(n, pa.bool_())], MATCHED)


def _across(least: int, within: bool):
    """Windows of crowded seeds that documents of different parts have."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, _ in groups(batches, ["key"]):
            key, ids, start, several = (table.column(c).to_numpy() for c in ("key", "id", "start", "several"))
            order = np.lexsort((start, ids, key))
            key, ids, start, several = (v[order] for v in (key, ids, start, several))
            _, to = neighbours(key, ids, start, within)
            hit = np.flatnonzero((to >= 0) & ~several)
            yield _match_rows(ids[hit], start[hit], start[hit] + least, ids[to[hit]], start[to[hit]] - start[hit])

    return textvec.lean(run)


def _grown(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Matches at one distance that touch or overlap, as one run; rows come sorted."""

    def told(v: np.ndarray) -> pa.RecordBatch:
        id_, first_id, shift, start, end = v
        ints = [pa.array(x.astype(np.int32)) for x in (start, end - start, start + shift)]
        return pa.RecordBatch.from_arrays([pa.array(id_), ints[0], ints[1], pa.array(first_id), ints[2]], [c.split()[0] for c in RUN.split(", ")])

    held = np.empty((5, 0), np.int64)
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("id", "first_id", "shift", "start", "end")])
        rows = np.concatenate([held, rows], axis=1)
        id_, first_id, shift, start, end = rows
        other = np.append(True, (np.diff(id_) != 0) | (np.diff(first_id) != 0) | (np.diff(shift) != 0))
        group = np.cumsum(other) << 33
        reach = np.maximum.accumulate(group + end)
        begins = np.flatnonzero(other | np.append(True, (group + start)[1:] > reach[:-1]))
        to = (reach - group)[np.append(begins[1:], rows.shape[1]) - 1]
        grown = np.stack([id_[begins], first_id[begins], shift[begins], start[begins], to])
        held = grown[:, -1:]
        if grown.shape[1] > 1:
            yield told(grown[:, :-1])
    if held.shape[1]:
        yield told(held)


def _bodies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The words of the runs wanted of each document, with one space between."""
    names = ["id", "start", "words", "first_id", "first_start", "first", "body"]
    types = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.bool_(), pa.binary()]
    for batch in textvec.portions(batches):
        for lo in range(0, batch.num_rows, 64):
            part, out = batch.slice(lo, 64), []
            data, offsets = textvec.flat(part.column("text"))
            starts, stops, first = textvec.word_spans(data, offsets)
            raw = data.tobytes()
            for i, (id_, wanted) in enumerate(zip(part.column("id").to_pylist(), part.column("wanted").to_pylist())):
                for w in wanted:
                    a, b = first[i] + w["start"], first[i] + w["start"] + w["words"]
                    if b > first[i + 1]:
                        continue  # another row of the same id
                    body = b" ".join([raw[x:y] for x, y in zip(starts[a:b].tolist(), stops[a:b].tolist())])
                    out.append((id_, w["start"], w["words"], w["first_id"], w["first_start"], w["first"], body))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], names)


def _windows_of(least: int):
    """Windows of ``least`` words of runs that differ from their first place, and of that place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            for id_, start, body in zip(*(batch.column(c).to_pylist() for c in ("id", "start", "body"))):
                words = body.split(b" ")
                wins = [b" ".join(words[i : i + least]) for i in range(len(words) - least + 1)]
                if wins:
                    yield pa.RecordBatch.from_arrays([pa.array([id_] * len(wins), pa.int64()), pa.array(range(start, start + len(wins)), pa.int32()), pa.array(wins, pa.binary())], ["id", "start", "window"])

    return textvec.lean(run)


def _confirmed(runs: DataFrame, texts: DataFrame, least: int, within: bool) -> DataFrame:
    """(id, start, end) of the runs, or their windows, that hold as words."""
    place = ["first_id", "first_start", "words"]
    firsts = runs.select(*place).distinct().select(F.col("first_id").alias("id"), F.col("first_start").alias("start"), *place, F.lit(True).alias("first"))
    both = runs.select("id", "start", *place, F.lit(False).alias("first")).union(firsts)
    wanted = both.groupBy("id").agg(F.collect_list(F.struct("start", "words", "first_id", "first_start", "first")).alias("wanted")).withColumnRenamed("id", "wid")
    # a join on the id at every size: what is wanted grows with the texts
    met = texts.join(wanted.hint("merge"), F.col("id") == F.col("wid")).select("id", "text", "wanted")
    bodies = materialise(met.mapInArrow(textvec.lean(_bodies), f"{RUN}, first boolean, body binary"), "suf-bodies")
    heads = bodies.where("first").select(*place, F.col("body").alias("head")).distinct()
    told = met_in_parts(bodies.where("not first").select("id", "start", *place, "body"), heads, place, "id")
    same = F.max(F.col("body") == F.col("head")).alias("same")
    held = materialise(told.groupBy("id", "start", *place).agg(same), "suf-held")
    spans = held.where("same").select("id", "start", (F.col("start") + F.col("words")).alias("end"))
    if held.where("not same").isEmpty():
        return spans
    # hashes met that words do not bear out: all runs that touch the documents of such a run, window by window
    bad = held.where("not same").select(F.explode(F.array("id", "first_id")).alias("bad")).distinct()
    met = bodies.join(bad, (F.col("id") == F.col("bad")) | (F.col("first_id") == F.col("bad")), "left_semi")
    windows = met.select("id", "start", "body").distinct().mapInArrow(_windows_of(least), "id long, start int, window binary").distinct()
    unlike = F.min("id") != F.max("id")
    if within:
        unlike = F.count(F.lit(1)) > 1
    shared = windows.groupBy("window").agg(unlike.alias("shared")).where("shared").select("window")
    return spans.union(windows.join(shared, "window").select("id", "start", (F.col("start") + least).cast("int").alias("end")))


def repeated_passages(docs: DataFrame, *, least: int = LEAST, seed: int = SEED, within: bool = False, bits: int = 64) -> DataFrame:
    """doc_id, start_word, n_words of each passage that another document has too.

    With ``within``, passages that stand twice in one document are told as well.
    ``bits`` of the hash of a word are used; few of them change nothing but the cost.
    """
    slim = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text")).where("id is not null and text is not null")
    anchors = slim.mapInArrow(_anchors(least, seed, bits), "id long, at int, seed long")
    counts = anchors.groupBy("seed").agg(F.count(F.lit(1)).alias("n"), F.min("id").alias("lo"), F.max("id").alias("hi")).where("n > 1" if within else "lo <> hi")
    shared = materialise(counts.select(F.col("seed").alias("s"), F.ceil(F.col("n") / CROWD).cast("int").alias("parts")), "suf-seeds")
    if shared.count() <= FEW:  # seeds fit a broadcast: suffixes are found again where the texts are read
        found = shared.orderBy("s").toArrow()
        pair = (found.column("s").to_numpy(), found.column("parts").to_numpy())
        shown = slim.sparkSession.sparkContext.broadcast(pair)
        texts = slim if len(pair[0]) else slim.where("false")
        suffixes = texts.mapInArrow(_suffixes_of_shared(least, seed, bits, shown), SUFFIX)
    else:  # beyond that, documents meet the list of their suffixes
        wanted = anchors.join(shared, F.col("seed") == F.col("s")).groupBy("id").agg(F.collect_set(F.struct("at", "seed", "parts")).alias("wanted"))
        texts = slim.join(wanted.withColumnRenamed("id", "wid"), F.col("id") == F.col("wid")).select("id", "text", "wanted")
        suffixes = texts.mapInArrow(_suffixes(least, seed, bits), SUFFIX)
    met = suffixes.repartition("seed", "part").sortWithinPartitions("seed", "part").mapInArrow(_matched(least, seed, within), MATCH)
    met = materialise(met, "suf-matched")
    across = met.where("key is not null").select("key", "id", "start", "several").repartition("key").sortWithinPartitions("key")
    across = across.mapInArrow(_across(least, within), MATCH)
    matches = met.where("key is null").union(across).select("id", "first_id", "shift", "start", "end")
    order = ["id", "first_id", "shift", "start", "end"]
    runs = materialise(matches.repartition("id").sortWithinPartitions(*order).mapInArrow(textvec.lean(_grown), RUN), "suf-runs")
    spans = _confirmed(runs, slim, least, within)
    # unite what overlaps or touches within a document
    along = Window.partitionBy("id").orderBy("start", "end")
    spans = spans.distinct().withColumn("reach", F.max("end").over(along.rowsBetween(Window.unboundedPreceding, -1)))
    spans = spans.withColumn("part", F.sum((F.col("reach").isNull() | (F.col("start") > F.col("reach"))).cast("int")).over(along))
    united = spans.groupBy("id", "part").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    return united.select(F.col("id").alias("doc_id"), F.col("start").cast("long").alias("start_word"), (F.col("end") - F.col("start")).cast("long").alias("n_words"))


ORACLE = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM documents WHERE text IS NOT NULL),
s AS (SELECT doc_id, ws, unnest(range(len(ws) - 49)) AS pos FROM w WHERE len(ws) >= 50),
win AS (SELECT doc_id, pos, array_to_string(ws[pos + 1 : pos + 50], ' ') AS body FROM s),
hit AS (SELECT doc_id, pos FROM (SELECT *, min(doc_id) OVER g AS lo, max(doc_id) OVER g AS hi FROM win WINDOW g AS (PARTITION BY body)) WHERE lo <> hi),
cut AS (SELECT *, coalesce(pos > lag(pos) OVER (PARTITION BY doc_id ORDER BY pos) + 50, true) AS new FROM hit),
run AS (SELECT *, sum(new::INTEGER) OVER (PARTITION BY doc_id ORDER BY pos) AS run FROM cut)
SELECT doc_id, min(pos)::BIGINT AS start_word, (max(pos) - min(pos) + 50)::BIGINT AS n_words FROM run GROUP BY doc_id, run
"""
