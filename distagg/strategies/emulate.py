"""Which partial records a strategy emits, by windows and groupings.

Relational, so any SQL engine can check it: rows carry a partition and a
sequence number; full strategies emit one record per partition and key, chunked
sorting one per chunk and key, bounded tables one per run of a key in a slot.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distagg.plans.aggregate import md5_slot

FAMILY = {"sort_full": "full", "acc_hash_full": "full", "iter_hash_full": "full", "sort_chunked": "chunked", "acc_hash_bounded": "bounded", "iter_hash_bounded": "bounded"}


def emitted(rows: DataFrame, key: str, family: str, *, chunk: int = 4096, slots: int = 1024) -> DataFrame:
    """(pid, key, held) of each record that leaves the first stage; rows have pid, seq, key.

    ``held`` is how many rows went into the record.
    """
    held = F.count(F.lit(1)).alias("held")
    if family == "full":
        return rows.groupBy("pid", key).agg(held)
    if family == "chunked":
        return rows.groupBy("pid", F.expr(f"(seq - 1) div {chunk}").alias("c"), key).agg(held).drop("c")
    slotted = rows.select("pid", "seq", key, md5_slot([key], slots).alias("slot"))
    along = Window.partitionBy("pid", "slot").orderBy("seq")
    new = F.lag(key).over(along).isNull() | (F.lag(key).over(along) != F.col(key))
    runs = slotted.withColumn("new", new.cast("long")).withColumn("run", F.sum("new").over(along.rowsBetween(Window.unboundedPreceding, 0)))
    return runs.groupBy("pid", "slot", "run", key).agg(held).select("pid", key, "held")


def reduction_table(rows: DataFrame, key: str, *, racks: int = 2, chunk: int = 4096, slots: int = 1024, most: int = 1) -> DataFrame:
    """Entries in and out of each stage for each family, with and without the tree.

    A state counts the rows it keeps, up to ``most``; one makes that records.
    """
    entries = lambda name: F.sum(F.least("held", F.lit(most))).alias(name)
    n_in = rows.agg(F.count(F.lit(1)).alias("rows_in"))
    n_out = rows.groupBy(key).agg(F.count(F.lit(1)).alias("held")).agg(F.coalesce(entries("n"), F.lit(0)).alias("keys_out"))
    tables = []
    for family in ("full", "chunked", "bounded"):
        e = emitted(rows, key, family, chunk=chunk, slots=slots)
        first = e.agg(F.coalesce(entries("n"), F.lit(0)).alias("stage1_out"))
        merged = e.groupBy(F.pmod("pid", F.lit(racks)).alias("rack"), key).agg(F.sum("held").alias("held"))
        rack = merged.agg(F.coalesce(entries("n"), F.lit(0)).alias("rack_out"))
        tables.append(n_in.crossJoin(first).crossJoin(rack).crossJoin(n_out).select(F.lit(family).alias("family"), "*"))
    union = tables[0].union(tables[1]).union(tables[2])
    ratio = lambda a, b: F.round(F.col(a) / F.col(b), 4)
    return union.select(
        "*", ratio("rows_in", "stage1_out").alias("map_ratio"), ratio("stage1_out", "keys_out").alias("reduce_ratio"),
        ratio("stage1_out", "rack_out").alias("tree_ratio"), ratio("rack_out", "keys_out").alias("tree_reduce_ratio"),
        ratio("rows_in", "keys_out").alias("total_ratio"),
    )


def reduction_sql(rows_sql: str, key: str, *, racks: int = 2, chunk: int = 4096, slots: int = 1024) -> str:
    """The same table for a SQL engine; ``rows_sql`` yields pid, seq and the key."""
    return f"""
WITH r AS ({rows_sql}),
slotted AS (SELECT pid, seq, {key}, ('0x' || substr(md5({key}::VARCHAR), 1, 8))::BIGINT % {slots} AS slot FROM r),
marked AS (SELECT pid, {key}, lag({key}) OVER (PARTITION BY pid, slot ORDER BY seq) AS before FROM slotted),
e AS (
  SELECT 'full' AS family, pid, {key} AS k FROM (SELECT DISTINCT pid, {key} FROM r)
  UNION ALL SELECT 'chunked', pid, {key} FROM (SELECT DISTINCT pid, (seq - 1) // {chunk}, {key} FROM r)
  UNION ALL SELECT 'bounded', pid, {key} FROM marked WHERE before IS NULL OR before <> {key}),
s AS (SELECT family, count(*) AS stage1_out, count(DISTINCT (pid % {racks}, k)) AS rack_out FROM e GROUP BY family),
t AS (SELECT count(*) AS rows_in, count(DISTINCT {key}) AS keys_out FROM r)
SELECT family, rows_in, stage1_out, rack_out, keys_out,
  round(rows_in / stage1_out, 4) AS map_ratio, round(stage1_out / keys_out, 4) AS reduce_ratio,
  round(stage1_out / rack_out, 4) AS tree_ratio, round(rack_out / keys_out, 4) AS tree_reduce_ratio,
  round(rows_in / keys_out, 4) AS total_ratio
FROM s, t"""


def entries_sql(rows_sql: str, key: str, most: int, *, racks: int = 2, chunk: int = 4096, slots: int = 1024) -> str:
    """The table for a SQL engine where a state counts the rows it keeps, up to ``most``."""
    return f"""
WITH r AS ({rows_sql}),
slotted AS (SELECT pid, seq, {key}, ('0x' || substr(md5({key}::VARCHAR), 1, 8))::BIGINT % {slots} AS slot FROM r),
runs AS (
  SELECT pid, slot, {key}, row_number() OVER (PARTITION BY pid, slot ORDER BY seq) - row_number() OVER (PARTITION BY pid, slot, {key} ORDER BY seq) AS run FROM slotted),
e AS (
  SELECT 'full' AS family, pid, {key} AS k, count(*) AS held FROM r GROUP BY pid, {key}
  UNION ALL SELECT 'chunked', pid, {key}, count(*) FROM r GROUP BY pid, (seq - 1) // {chunk}, {key}
  UNION ALL SELECT 'bounded', pid, {key}, count(*) FROM runs GROUP BY pid, slot, run, {key}),
s AS (SELECT family, sum(least(held, {most}))::BIGINT AS stage1_out FROM e GROUP BY family),
m AS (
  SELECT family, sum(least(held, {most}))::BIGINT AS rack_out
  FROM (SELECT family, pid % {racks} AS rack, k, sum(held) AS held FROM e GROUP BY ALL) GROUP BY family),
t AS (SELECT sum(held)::BIGINT AS rows_in, sum(least(held, {most}))::BIGINT AS keys_out FROM (SELECT {key}, count(*) AS held FROM r GROUP BY {key}))
SELECT family, rows_in, stage1_out, rack_out, keys_out,
  round(rows_in / stage1_out, 4) AS map_ratio, round(stage1_out / keys_out, 4) AS reduce_ratio,
  round(stage1_out / rack_out, 4) AS tree_ratio, round(rack_out / keys_out, 4) AS tree_reduce_ratio,
  round(rows_in / keys_out, 4) AS total_ratio
FROM s JOIN m USING (family), t"""
