"""Removing repeated runs of lines, whatever their length and place.

A line goes when it stands in a run of at least two lines and ``least`` bytes
whose bytes stood before: in a smaller document, or further up in the same one
without overlap.  The first place of every line and of every such run is never
cut for that run.

Runs are found by their smallest chunks.  From each line, down and up, the
shortest chunk of two or more lines and ``least`` bytes is hashed (a rolling
two-line window where lines are long enough), so a chunk's boundaries depend on
its own lines alone, and every line of a repeated run lies in a repeated chunk of
that run.  Chunk hashes of all documents are counted and each later chunk is told
the first place of its hash.  Chunks of a document that lie at one distance from
their first places grow together into runs, and a run goes only after its bytes
were compared with those at its first place.  Only these runs are sent anywhere
as text; a run that stood in very many places is compared by many tasks, each with
a copy of its first place.  Documents meet their decisions by a broadcast while these
are within a bound of bytes and by a join on the id beyond that.

Defined cases: null text stays null and empty text empty; an empty line is a line;
what repeats as a single line between lines that differ, or in fewer than
``least`` bytes, stays; a document whose lines all repeat keeps its row with empty
text; rows with a null id are left as they are, and rows that share an id are
decided alike, as one document; an empty table gives an empty result; extra
columns pass through.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.sources.scratch import broadcast_if_small, fresh, materialise, met_in_parts

LEAST = 24
PLACE = ["id", "line", "lines", "first_id", "first_line"]


def line_chunks(column: pa.Array, least: int = LEAST) -> Iterator[tuple[np.ndarray, ...]]:
    """Smallest chunks of a column: text number, first line, lines, start, end (bytes), hash."""
    data, offsets = textvec.flat(column)
    for lo, hi in textvec.slices(offsets):
        part, ends = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        breaks = np.flatnonzero(part == 10)
        first = np.arange(hi - lo) + np.searchsorted(breaks, ends[:-1])  # first line of each text
        starts = np.sort(np.concatenate([ends[:-1], breaks + 1]))
        stops = np.sort(np.concatenate([ends[1:], breaks]))
        at = np.arange(len(starts))
        text = np.searchsorted(first, at, side="right") - 1
        last = np.append(first[1:], len(starts)) - 1
        down = np.maximum(at + 1, np.searchsorted(stops, starts + least))
        up = np.minimum(at - 1, np.searchsorted(starts, stops - least, side="right") - 1)
        fits = down <= last[text]
        # what goes up from a line is often what came down to it
        new = (up >= first[text]) & (down[np.maximum(up, 0)] != at)
        head, tail = np.append(at[fits], up[new]), np.append(down[fits], at[new])
        text = np.append(text[fits], text[new])
        h = textvec.Ranges(part).hash(starts[head], stops[tail])
        yield text + lo, head - first[text], tail - head + 1, starts[head] + offsets[lo], stops[tail] + offsets[lo], h


def _told(least: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            ids = batch.column(0)
            for text, line, lines, _, _, h in line_chunks(batch.column(1), least):
                cols = [ids.take(pa.array(text)), pa.array(line.astype(np.int32)), pa.array(lines.astype(np.int32)), pa.array(h.view(np.int64))]
                yield pa.RecordBatch.from_arrays(cols, ["id", "line", "lines", "hash"])

    return textvec.lean(run)


def _grown(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Chunks that touch or overlap, and so do their first places, as one run."""
    for batch in textvec.portions(batches):
        found = batch.column("found")
        row = np.repeat(np.arange(batch.num_rows), found.value_lengths().to_numpy(zero_copy_only=False))
        line, lines, first_id, first_line = (found.flatten().field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in range(4))
        if not len(row):
            continue
        shift = first_line - line
        order = np.lexsort((line, shift, first_id, row))
        row, line, lines, first_id, shift = (x[order] for x in (row, line, lines, first_id, shift))
        other = np.append(True, (np.diff(row) != 0) | (np.diff(first_id) != 0) | (np.diff(shift) != 0))
        group = np.cumsum(other) << 32
        reach = np.maximum.accumulate(group + line + lines)
        begins = np.flatnonzero(other | np.append(True, (group + line)[1:] > reach[:-1]))
        to = (reach - group)[np.append(begins[1:], len(row)) - 1]
        row, line, first_id, shift = (x[begins] for x in (row, line, first_id, shift))
        cols = [batch.column("id").take(pa.array(row)), pa.array(line.astype(np.int32)), pa.array((to - line).astype(np.int32)), pa.array(first_id), pa.array((line + shift).astype(np.int32))]
        yield pa.RecordBatch.from_arrays(cols, PLACE)


def _bodies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Text of the runs wanted of each document."""
    for batch in textvec.portions(batches):
        out: list[tuple] = []
        for id_, text, wanted in zip(*(batch.column(c).to_pylist() for c in ("id", "text", "wanted"))):
            lines = (text or "").split("\n")
            out += [(id_, w["line"], w["lines"], w["first_id"], w["first_line"], w["first"], "\n".join(lines[w["line"] : w["line"] + w["lines"]])) for w in wanted]
        if out:
            types = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int32(), pa.bool_(), pa.string()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], [*PLACE, "first", "body"])


def _without(text: str, cuts: str, out: str):
    """Texts less the lines of their cuts, and how many lines went."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            texts, gone = batch.column(text).to_pylist(), [0] * batch.num_rows
            marked = batch.column(cuts)
            for i in np.flatnonzero(marked.is_valid().to_numpy(zero_copy_only=False)).tolist():
                if texts[i] is None:
                    continue
                lines = texts[i].split("\n")
                keep = np.ones(len(lines), bool)
                for c in marked[i].as_py():
                    keep[c["line"] : c["line"] + c["lines"]] = False
                texts[i] = "\n".join(lines[k] for k in np.flatnonzero(keep).tolist())
                gone[i] = int(len(keep) - keep.sum())
            cols = {n: batch.column(n) for n in batch.schema.names if n != cuts}
            cols[text] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays([*cols.values(), pa.array(gone, pa.int64())], [*cols, out])

    return textvec.lean(run)


def dedup_lines(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", least: int = LEAST) -> tuple[DataFrame, str]:
    """The rows with repeated runs of lines gone from ``text``, and the name of a count.

    The added column holds how many lines were removed.
    """
    slim = docs.select(F.col(doc_id).cast("long").alias("id"), F.col(text).cast("string").alias("text"))
    chunks = materialise(slim.where("id is not null").mapInArrow(_told(least), "id long, line int, lines int, hash long"), "line-chunks")
    firsts = chunks.groupBy("hash").agg(F.count(F.lit(1)).alias("times"), F.min(F.struct("id", "line")).alias("at")).where("times > 1")
    firsts = materialise(firsts.select(F.col("hash").alias("h"), F.col("at.id").alias("first_id"), F.col("at.line").alias("first_line")), "line-firsts")
    repeated = chunks.join(broadcast_if_small(firsts), F.col("hash") == F.col("h"))
    later = repeated.where("id <> first_id or line >= first_line + lines").select(PLACE).distinct()
    found = later.groupBy("id").agg(F.collect_list(F.struct(PLACE[1:])).alias("found"))
    schema = "id long, line int, lines int, first_id long, first_line int"
    runs = materialise(found.mapInArrow(textvec.lean(_grown), schema), "line-runs")
    kept = runs.select("first_id", "first_line", "lines").distinct().select(F.col("first_id").alias("id"), F.col("first_line").alias("line"), "lines", "first_id", "first_line")
    places = runs.withColumn("first", F.lit(False)).union(kept.withColumn("first", F.lit(True)))
    wanted = places.groupBy("id").agg(F.collect_list(F.struct(*PLACE[1:], "first")).alias("wanted")).withColumnRenamed("id", "wid")
    bodies = slim.join(broadcast_if_small(materialise(wanted, "line-wanted")), F.col("id") == F.col("wid")).select("id", "text", "wanted")
    bodies = materialise(bodies.mapInArrow(textvec.lean(_bodies), f"{schema}, first boolean, body string"), "line-bodies")
    key = ["first_id", "first_line", "lines"]
    heads = bodies.where("first").select(*key, F.col("body").alias("head")).distinct()
    same = met_in_parts(bodies.where("not first").select("id", "line", *key, "body"), heads, key, "id").where("body = head")
    cut, out = fresh(docs, "cuts"), fresh(docs, "removed_lines")
    cuts = materialise(same.select("id", "line", "lines").distinct().groupBy("id").agg(F.collect_list(F.struct("line", "lines")).alias(cut)), "line-cuts")
    cid = fresh(docs, "cut_id")
    cuts = cuts.withColumnRenamed("id", cid)
    joined = docs.join(broadcast_if_small(cuts), F.col(doc_id) == F.col(cid), "left").drop(cid)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema) + f", `{out}` long"
    return joined.mapInArrow(_without(text, cut, out), schema), out


ORACLE = r"""
WITH t AS (SELECT doc_id, text, string_split(text, chr(10)) AS ls FROM documents WHERE text IS NOT NULL),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS i FROM t),
p AS (SELECT *, sum(strlen(line) + 1) OVER (PARTITION BY doc_id ORDER BY i) - 1 AS stop FROM l),
b AS (SELECT *, stop - strlen(line) AS start FROM p),
near AS (  -- a line is a byte at least with its end, so a smallest chunk has 25 lines at most
  SELECT a.doc_id, a.i AS head, z.i AS tail FROM b a JOIN b z ON a.doc_id = z.doc_id AND z.i > a.i AND z.i <= a.i + 25 AND z.stop - a.start >= 24),
chunk AS (
  SELECT doc_id, head, min(tail) AS tail FROM near GROUP BY doc_id, head
  UNION SELECT doc_id, max(head), tail FROM near GROUP BY doc_id, tail),
body AS (SELECT doc_id, head, tail - head + 1 AS lines, string_agg(line, chr(10) ORDER BY i) AS body
  FROM chunk JOIN l USING (doc_id) WHERE i BETWEEN head AND tail GROUP BY ALL),
met AS (SELECT *, first_value(doc_id) OVER w AS first_id, first_value(head) OVER w AS first_line FROM body WINDOW w AS (PARTITION BY body ORDER BY doc_id, head)),
gone AS (SELECT DISTINCT doc_id, unnest(range(head, head + lines)) AS i FROM met WHERE doc_id <> first_id OR head >= first_line + lines),
kept AS (SELECT doc_id, string_agg(line, chr(10) ORDER BY i) AS text FROM l ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id),
n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT d.doc_id, CASE WHEN n IS NULL THEN d.text ELSE coalesce(kept.text, '') END AS text, coalesce(n, 0)::BIGINT AS removed_lines
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN kept USING (doc_id)
"""
