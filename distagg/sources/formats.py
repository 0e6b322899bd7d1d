"""Other formats, partitioned folders and a source of adversarial keys."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from distagg.sources.scratch import root
from distagg.sources.tables import table

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def _trip(fmt: str):
    """Nations and regions written to a format and read again with a stated schema."""

    def run(spark, d):
        back = []
        for name in ("nation", "region"):
            rows, path = table(spark, d, name), f"{root(spark)}/{fmt}-{uuid.uuid4().hex}"
            rows.write.format(fmt).option("header", "true").save(path)
            back.append(spark.read.format(fmt).schema(rows.schema).option("header", "true").load(path))
        return back[0].join(back[1], F.col("n_regionkey") == F.col("r_regionkey"), "full_outer")

    return run


for _f in ("csv", "json", "orc"):
    QUERIES[f"roundtrip_{_f}"], ORACLE[f"roundtrip_{_f}"] = _trip(_f), "SELECT * FROM nation FULL JOIN region ON n_regionkey = r_regionkey"


def partition_pruned(spark, d):
    """Orders in folders by year, of which a filter reads one."""
    path = f"{root(spark)}/by-year-{uuid.uuid4().hex}"
    orders = table(spark, d, "orders").select("o_orderkey", "o_totalprice", F.year("o_orderdate").alias("y"))
    orders.repartition("y").write.partitionBy("y").parquet(path)
    return spark.read.parquet(path).where("y = 1995").select("o_orderkey", "o_totalprice")


QUERIES["partition_pruned"] = partition_pruned
ORACLE["partition_pruned"] = "SELECT o_orderkey, o_totalprice FROM orders WHERE extract(year FROM o_orderdate) = 1995"


class CollidingKeys(DataSource):
    """Rows whose keys take turns in one slot of a bounded table.

    Options: ``rows``, ``keys`` (comma-separated names that take turns) and
    ``partitions``.  With keys that share a slot no first stage can reduce them.
    """

    @classmethod
    def name(cls) -> str:
        return "colliding_keys"

    def schema(self) -> str:
        return "key string, v double"

    def reader(self, schema) -> DataSourceReader:
        return _Turns(int(self.options.get("rows", 1000)), self.options.get("keys", "a,b").split(","), int(self.options.get("partitions", 2)))


class _Turns(DataSourceReader):
    def __init__(self, rows: int, keys: list[str], parts: int):
        self.rows, self.keys, self.parts = rows, keys, parts

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        for i in range(partition.value, self.rows, self.parts):
            yield self.keys[(i // self.parts) % len(self.keys)], float(i)
