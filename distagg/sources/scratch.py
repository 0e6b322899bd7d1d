"""Intermediate results in the folder that driver and executors share.

``materialise`` cuts lineage by writing Parquet under ``spark.checkpoint.dir``
(columnar, compressed and re-readable after the loss of any executor); its
shuffle files go as soon as the table is written.  Where
that setting is absent the folder is a temporary one in local mode and the
warehouse otherwise; a machine-local folder is never used on a cluster.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
from contextlib import contextmanager
from functools import reduce
from operator import add

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DataType, StringType, StructType

_written: list[tuple[SparkSession, str]] = []
_saved: list[tuple[SparkSession, str]] = []
_local_root: list[str] = []


def root(spark: SparkSession) -> str:
    """The shared folder for intermediate tables of this session."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if spark.sparkContext.master.startswith("local") and not spark.sparkContext.master.startswith("local-cluster"):
        if not _local_root:
            _local_root.append(tempfile.mkdtemp(prefix="distagg-"))
        return f"file://{_local_root[0]}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_scratch"


FREED = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_freed(spark: SparkSession):
    """What an action inside has shuffled goes from the disks when it ends, not when the driver collects its garbage."""
    before = spark.conf.get(FREED, None)
    spark.conf.set(FREED, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(FREED)
        else:
            spark.conf.set(FREED, before)


FILE_ROWS = 500_000


def files_for(rows: int, least: int = 8) -> int:
    """How many files a table that grows with so many rows is worth."""
    return max(least, -(-rows // FILE_ROWS))


def materialise(df: DataFrame, label: str = "part", files: int | None = None) -> DataFrame:
    """Write ``df`` once and return a scan of what was written.

    With ``files``, tasks read several shuffle partitions each, so that a small
    table does not become as many files as there are partitions.
    """
    spark = df.sparkSession
    path = f"{root(spark)}/{label}-{uuid.uuid4().hex}"
    with shuffles_freed(spark):
        (df if files is None else df.coalesce(files)).write.parquet(path)
    _written.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def save_bucketed(df: DataFrame, name: str, buckets: int, key: str) -> DataFrame:
    """A bucketed, sorted table in the warehouse, dropped with the scratch tables."""
    spark, name = df.sparkSession, f"{name}_{uuid.uuid4().hex[:12]}"
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
    _saved.append((spark, name))
    return spark.table(name)


def release() -> None:
    """Delete every table written so far; results not yet computed need them."""
    while _saved:
        spark, name = _saved.pop()
        if spark.sparkContext._jsc is not None:
            spark.sql(f"DROP TABLE IF EXISTS {name}")
    while _written:
        spark, path = _written.pop()
        if spark.sparkContext._jsc is None:
            continue
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def _at_exit() -> None:
    try:
        release()
    except Exception:  # the session may have ended before the interpreter
        _written.clear()
        _saved.clear()


atexit.register(_at_exit)


BROADCAST_BYTES = 32 << 20


def _width(of: DataType, value: Column) -> Column:
    """Bytes of a value, nested parts by their number."""
    if isinstance(of, (StringType, BinaryType)):
        return F.coalesce(F.octet_length(value), F.lit(0)) + 16
    if isinstance(of, ArrayType):
        each = 8 * len(of.elementType) if isinstance(of.elementType, StructType) else 8
        return F.coalesce(F.size(value), F.lit(0)) * each + 16
    return F.lit(8 * len(of) if isinstance(of, StructType) else 8)


def broadcast_if_small(df: DataFrame, max_rows: int = 500_000, max_bytes: int | None = None) -> DataFrame:
    """Hint a broadcast when a materialised side is within a bound of rows and of bytes.

    Both are measured by one aggregation over the side; beyond either bound the
    side is returned as it is and the join shuffles.
    """
    most = BROADCAST_BYTES if max_bytes is None else max_bytes
    total = reduce(add, [_width(f.dataType, F.col(f"`{f.name}`")) for f in df.schema], F.lit(16))
    rows, size = df.agg(F.count(F.lit(1)), F.sum(total)).first()
    return F.broadcast(df) if rows <= max_rows and (size or 0) <= most else df


def met_in_parts(rows: DataFrame, heads: DataFrame, key: list[str], deal: str, each: int = 256) -> DataFrame:
    """Rows joined with the few heads of their key, where a key may have any number of rows.

    Rows of a key with more than ``each`` are dealt by ``deal`` into parts, and
    its heads go once to each part, so no task reads all rows of a key.
    """
    salt = fresh(rows, "salt")
    many = rows.groupBy(*key).agg(F.ceil(F.count(F.lit(1)) / each).cast("int").alias("_parts")).where("_parts > 1")
    # keys with that many rows are few: a file for some dozens of shuffle partitions
    files = max(8, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")) // 100)
    many = broadcast_if_small(materialise(many, "many", files))
    parts = F.coalesce("_parts", F.lit(1))
    dealt = rows.join(many, key, "left").withColumn(salt, F.pmod(F.xxhash64(deal), parts).cast("int")).drop("_parts")
    sent = heads.join(many, key, "left").withColumn(salt, F.explode(F.sequence(F.lit(0), parts - 1))).drop("_parts")
    return dealt.join(sent, [*key, salt]).drop(salt)


def fresh(df: DataFrame, base: str) -> str:
    """A column name that ``df`` does not have, whatever the letter case."""
    taken, name = {c.lower() for c in df.columns}, base
    while name.lower() in taken:
        name += "_"
    return name
