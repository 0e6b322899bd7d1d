"""Near-duplicate vectors by Euclidean p-stable hashing with exact checks.

Vectors of length one are projected on Gaussian directions, shifted and cut in
cells of a fixed width; several cells make the key of a table.  For a cosine of
``threshold`` the distance of two such vectors is known, so is the chance that
they share a cell, and with it the number of tables for the wanted recall.  The
number of cells in a key follows from the size of the largest label.

Rows of one key meet in a task, where cosines are computed in double precision.
A pair is counted in the first table in which it meets and never sent anywhere; a
task finds the cells of linked vectors in the tables before its own by itself, so a
vector is sent once a table and nothing else with it.  A task returns, for a row,
how many rows it links with and the smallest row of its local component.  A key with more than ``BLOCK`` rows is cut into blocks
and each pair of blocks is a task of its own.  Equal vectors are one vector with
a number of copies.

Defined cases: null, zero, and vectors with a null or non-finite component link
with nothing, as do rows with a null label or vectors of other length; repeated
rows with one ``vec_id`` are copies of each other but not counted as others; an
empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.llm.components import components
from distagg.llm.streams import binary_rows, groups, in_blocks, matrix
from distagg.llm.textvec import finalise
from distagg.sources.scratch import materialise

BLOCK = 1024
CELL = 1.0
CROWD = 32
FINE, WAY = float(1 << 20), float(1 << 12)


def shared_cell(distance: float, width: float = CELL) -> float:
    """Chance that two points at a distance fall in one cell of a projection."""
    r = width / distance
    below = 0.5 * math.erfc(r / math.sqrt(2))
    return 1 - 2 * below - 2 / (math.sqrt(2 * math.pi) * r) * (1 - math.exp(-r * r / 2))


def shape(rows: int, threshold: float, recall: float) -> tuple[int, int]:
    """Cells in a key and number of tables for so many rows of a label."""
    cells = max(1, round(math.log2(max(2.0, rows / CROWD)) / 2.05))
    met = shared_cell(math.sqrt(2 - 2 * threshold)) ** cells
    return cells, max(1, math.ceil(math.log(1 - recall) / math.log(1 - met)))


def usable(vector):
    """Not null, not empty, all components there and finite, not all zero."""
    fine = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vector.isNotNull() & F.coalesce(fine, F.lit(False)) & F.exists(vector, lambda x: x != 0)


def _unit(values: np.ndarray) -> np.ndarray:
    values = values.astype(np.float64)
    values /= np.abs(values).max(axis=1, keepdims=True)
    return values / np.sqrt((values * values).sum(axis=1, keepdims=True))


@functools.lru_cache(maxsize=4)
def _ways(size: int, cells: int, tables: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Directions as whole numbers, and shifts, of all cells of all tables."""
    rng = np.random.default_rng(seed + size)
    return np.rint(rng.standard_normal((size, cells * tables)) * WAY), rng.random(cells * tables) * CELL


def _cuts(unit: np.ndarray, cells: int, tables: int, seed: int, upto: int) -> np.ndarray:
    """The cells of vectors in the first ``upto`` tables.

    Vectors and directions are whole numbers, so projections are exact and a
    vector has the same cells in whatever company they are computed.
    """
    ways, shift = _ways(unit.shape[1], cells, tables, seed)
    wide = np.rint(unit * FINE) @ ways[:, : cells * upto]
    return np.floor((wide / (FINE * WAY) + shift[: cells * upto]) / CELL).astype(np.int64)


def _keys(unit: np.ndarray, label: np.ndarray, cells: int, tables: int, seed: int) -> np.ndarray:
    cut = _cuts(unit, cells, tables, seed, tables)
    h = finalise(label.astype(np.uint64) + np.uint64(unit.shape[1] << 40))[:, None] + np.arange(tables, dtype=np.uint64)
    for c in range(cells):
        h = finalise(h * np.uint64(0x9E3779B97F4A7C15) + cut[:, c::cells].astype(np.uint64))
    return h.astype(np.int64)


def _met_before(unit: np.ndarray, i: np.ndarray, j: np.ndarray, cells: int, tables: int, seed: int, nth: int) -> np.ndarray:
    """Which pairs share a cell of a table before the nth."""
    met = np.zeros(len(i), bool)
    if nth and len(i):
        rows, place = np.unique(np.concatenate([i, j]), return_inverse=True)
        own = _cuts(unit[rows], cells, tables, seed, nth).reshape(len(rows), nth, cells)
        a, b = place[: len(i)], place[len(i) :]
        step = max(1, (1 << 22) // (nth * cells))
        for lo in range(0, len(i), step):
            cut = slice(lo, lo + step)
            met[cut] = (own[a[cut]] == own[b[cut]]).all(axis=2).any(axis=1)
    return met


def _hashed(cells: int, tables: int, seed: int, slim: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lengths = batch.column("vector").value_lengths().to_numpy(zero_copy_only=False)
            for size in np.unique(lengths):
                for lo in range(0, batch.num_rows, 4096):
                    part = batch.slice(lo, 4096)
                    part = part.filter(pa.array(lengths[lo : lo + 4096] == size))
                    if not part.num_rows:
                        continue
                    vector = part.column("vector").flatten().to_numpy(zero_copy_only=False).reshape(-1, size)
                    keys = _keys(_unit(vector), part.column("label").to_numpy(zero_copy_only=False), cells, tables, seed)
                    if slim:
                        yield pa.RecordBatch.from_arrays([pa.array(keys.ravel())], ["key"])
                        continue
                    every = np.repeat(np.arange(len(keys)), tables)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(keys.ravel()), pa.array(np.tile(np.arange(tables, dtype=np.int32), len(keys))), part.column("id").take(pa.array(every)), part.column("copies").take(pa.array(every)), binary_rows(vector[every])],
                        ["key", "nth", "id", "copies", "vector"],
                    )

    return textvec.lean(run)


def _linked(threshold: float, kind: str, cells: int, tables: int, seed: int):
    dtype = np.float32 if kind == "float" else np.float64

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, edges in groups(batches, ["key", "part"]):
            col = {n: table.column(n).to_numpy() for n in ("nth", "id", "copies", "block", "part")}
            found: list[list[np.ndarray]] = []
            for lo, hi in zip(edges[:-1].tolist(), edges[1:].tolist()):
                if hi - lo < 2:
                    continue
                sizes = np.array([len(v.as_py()) for v in (table.column("vector")[lo], table.column("vector")[hi - 1])])
                if sizes[0] != sizes[1]:
                    continue
                unit = _unit(matrix(table.column("vector").slice(lo, hi - lo), dtype))
                ids, block, nth = col["id"][lo:hi], col["block"][lo:hi], int(col["nth"][lo])
                n = hi - lo
                label, count = np.arange(n), np.zeros(n, np.int64)
                pairs = []
                for at in range(0, n, 512):
                    i, j = np.nonzero(unit[at : at + 512] @ unit.T >= threshold)
                    i += at
                    fit = i < j
                    if col["part"][lo] % 2:  # two blocks: only pairs across
                        fit &= block[i] != block[j]
                    i, j = i[fit], j[fit]
                    if not len(i):
                        continue
                    pairs.append((i, j))
                    new = ~_met_before(unit, i, j, cells, tables, seed, nth)
                    np.add.at(count, i[new], col["copies"][lo:hi][j[new]])
                    np.add.at(count, j[new], col["copies"][lo:hi][i[new]])
                if not pairs:
                    continue
                i, j = (np.concatenate(x) for x in zip(*pairs))
                rank = np.argsort(np.argsort(ids, kind="stable"), kind="stable")
                label = _local(rank, i, j)
                least = np.sort(ids)[label]
                hit = (count > 0) | (least != ids)
                found.append([ids[hit], count[hit], least[hit]])
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*found)], ["id", "links", "least"])

    return textvec.lean(run)


def _local(rank: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest rank reachable from each row over the given pairs."""
    label = rank.copy()
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        if (new == label).all():
            return label
        label = new


def near_duplicates(vectors: DataFrame, *, threshold: float = 0.98, recall: float = 0.9999, seed: int = 7) -> DataFrame:
    """vec_id, n_links, component_id and kept for every row."""
    kind = vectors.schema["embedding"].dataType.elementType.simpleString()
    kind = kind if kind in ("float", "double") else "double"
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("long").alias("label"), F.col("embedding").cast(f"array<{kind}>").alias("vector"))
    good = rows.where(F.col("label").isNotNull() & F.col("vec_id").isNotNull() & usable(F.col("vector")))
    classes = good.groupBy("label", "vector").agg(F.min("vec_id").alias("id"), F.count_distinct("vec_id").alias("copies"))
    classes = materialise(classes, "vec-classes")
    most = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    cells, tables = shape(most, threshold, recall)
    slim = classes.mapInArrow(_hashed(cells, tables, seed, True), "key long").groupBy("key").count()
    crowded = materialise(slim.where(F.col("count") > 2 * BLOCK), "vec-crowded")
    hashed = classes.mapInArrow(_hashed(cells, tables, seed, False), "key long, nth int, id long, copies long, vector binary")
    hashed = in_blocks(hashed, crowded, "key", "id", BLOCK)
    met = hashed.repartition("key", "part").sortWithinPartitions("key", "part").select("key", "part", "nth", "id", "copies", "block", "vector")
    found = materialise(met.mapInArrow(_linked(threshold, kind, cells, tables, seed), "id long, links long, least long"), "vec-found")
    parts = components(found.select(F.col("id").alias("a"), F.col("least").alias("b")))
    counted = found.groupBy("id").agg(F.sum("links").alias("links"))
    copied = classes.where("copies > 1")
    own = rows.select("vec_id")
    if copied.isEmpty():
        members = own.select("vec_id", F.col("vec_id").alias("rep"), F.lit(1).cast("long").alias("copies"))
    else:
        side = copied.select(F.col("label").alias("l"), F.col("vector").alias("v"), F.col("id").alias("rep"), "copies")
        joined = rows.join(side, (F.col("label") == F.col("l")) & (F.col("vector") == F.col("v")), "left")
        members = joined.select("vec_id", F.coalesce("rep", "vec_id").alias("rep"), F.coalesce("copies", F.lit(1)).alias("copies"))
    out = members.join(counted.select(F.col("id").alias("ci"), "links"), F.col("rep") == F.col("ci"), "left").join(parts, F.col("rep") == F.col("node"), "left")
    return out.select(
        "vec_id", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"),
    ).withColumn("kept", F.col("vec_id") == F.col("component_id"))


ORACLE = """
WITH v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
p AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98),
r AS (WITH RECURSIVE reach(a, b) AS (SELECT a, b FROM p UNION SELECT reach.a, p.b FROM reach JOIN p ON reach.b = p.a) SELECT a, min(b) AS low FROM reach GROUP BY a),
n AS (SELECT a, count(*) AS n FROM p GROUP BY a)
SELECT e.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, least(e.vec_id, coalesce(r.low, e.vec_id)) AS component_id,
       e.vec_id = least(e.vec_id, coalesce(r.low, e.vec_id)) AS kept
FROM embeddings e LEFT JOIN r ON r.a = e.vec_id LEFT JOIN n ON n.a = e.vec_id
"""
