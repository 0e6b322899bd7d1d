"""Plan shapes over Catalyst's own aggregates.

``one_phase`` shuffles raw rows and aggregates above the exchange; ``two_phase``
aggregates on both sides of it; ``tree`` adds a merge per rack; ``small_splits``
makes very many tiny map tasks, with or without partial aggregation.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def one_phase(df: DataFrame, keys: list[str], aggs: list[Column], *, reducer: str = "hash", reducers: int | None = None) -> DataFrame:
    """All rows of a key move before any aggregation."""
    moved = df.repartition(reducers, *keys) if reducers else df.repartition(*keys)
    if reducer == "sort":
        moved = moved.sortWithinPartitions(*keys)
    return moved.groupBy(*keys).agg(*aggs)


def two_phase(df: DataFrame, keys: list[str], aggs: list[Column]) -> DataFrame:
    """Partial aggregation, one exchange, final aggregation."""
    return df.groupBy(*keys).agg(*aggs)


def sorted_two_phase(df: DataFrame, keys: list[str], partial: list[Column], merge: list[Column], reducers: int | None = None) -> DataFrame:
    """Both stages over rows in key order."""
    first = df.withColumn("_pid", F.spark_partition_id()).sortWithinPartitions("_pid", *keys)
    part = first.groupBy("_pid", *keys).agg(*partial).drop("_pid")
    moved = part.repartition(reducers, *keys) if reducers else part.repartition(*keys)
    return moved.sortWithinPartitions(*keys).groupBy(*keys).agg(*merge)


def tree(df: DataFrame, keys: list[str], partial: list[Column], merge: list[Column], *, racks: int = 4, levels: int = 1) -> DataFrame:
    """Partial aggregation, merges by rack, final aggregation."""
    part = df.withColumn("_rack", F.pmod(F.spark_partition_id(), F.lit(racks))).groupBy("_rack", *keys).agg(*partial)
    for _ in range(levels - 1):
        racks = max(1, racks // 2)
        part = part.withColumn("_rack", F.pmod(F.col("_rack"), F.lit(racks))).groupBy("_rack", *keys).agg(*merge)
    return part.groupBy(*keys).agg(*merge)


SPLITS_A_CORE, SPLIT_BYTES = 64, 64 << 20


def split_count(spark, size: int, per_core: int = SPLITS_A_CORE, split_bytes: int = SPLIT_BYTES) -> int:
    """Tiny splits of an input: by bytes where it is large, and so many a core at least."""
    return max(per_core * spark.sparkContext.defaultParallelism, -(-size // split_bytes))


def small_splits(df: DataFrame, source: Callable[[DataFrame], DataFrame], keys: list[str], partial: list[Column], merge: list[Column], *, splits: int, machines: int, combine: bool) -> DataFrame:
    """Very many tiny map tasks over ``source`` of a part of the input each; sorted reduce.

    The output of a map task is put in key order; with ``combine`` the task also
    aggregates its ordered rows.  Rows then meet by machine, are combined there,
    and only that goes to the reducers, in both variants.
    """
    rows = source(df.repartition(splits, *df.columns)).withColumn("_split", F.spark_partition_id()).sortWithinPartitions("_split", *keys)
    if combine:
        rows = rows.groupBy("_split", *keys).agg(*partial)
    # rows without partial aggregation move to their machine as they are, or the splits would aggregate them
    moved = rows.withColumn("_machine", F.pmod(F.col("_split"), F.lit(machines))).drop("_split").repartition(machines, "_machine")
    met = moved.sortWithinPartitions("_machine", *keys).groupBy("_machine", *keys).agg(*(merge if combine else partial))
    return met.repartition(*keys).sortWithinPartitions(*keys).groupBy(*keys).agg(*merge)
