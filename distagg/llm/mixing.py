"""Mixing sources to target weights, in DataFrame operations only.

Every row gets a hash-random key; within a source the rows are ordered by it.
Prefix sums of sizes are taken in two levels: first over (source, key range)
totals, which are aggregated before any shuffle, then over the rows of the one
range per source in which the budget ends.  What comes out of that is a cut
point per source, a row each, so the pass that decides about the documents is
narrow: no document is shuffled, and a hot source costs no more than others.

Defined cases: null or empty text has size 0 and takes 0; a null source is a
source of its own, last in order; repeated rows with one ``doc_id`` count each,
and if the cut falls on them they share what is left evenly; an empty table
gives an empty result; columns of the input that carry the names used here do
not disturb it, as ``plan`` reads only the three it is given.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from distagg.sources.scratch import broadcast_if_small, fresh, materialise

WORD = r"[^\x20\x09-\x0D]+"
RANGE_BITS = 16


def word_count(text: Column) -> Column:
    """Number of words of a text as a long; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def random_key(doc_id: Column, seed: str = "mix") -> Column:
    """A 60-bit hash of the id that SQL engines with md5 reproduce."""
    text = F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")


def targets(sizes: DataFrame, weights=(5, 2, 1), max_epochs: int = 3) -> DataFrame:
    """Targets of sources by level filling: (source, source_size) -> + target.

    A source is full at ``max_epochs`` times its size.  Ordered by the level at
    which each one fills, the level reached after the full ones are served is
    the largest of the running levels, and every target is the smaller of its
    ceiling and level x weight.  One row per source goes through here.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    place = (F.row_number().over(by_name) - 1) % len(weights)
    weighed = sizes.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (place + 1).cast("int")))
    ceiling = F.col("source_size") * float(max_epochs)
    filling = Window.orderBy(F.col("full_at"), F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    before = F.coalesce(F.sum(ceiling).over(filling.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rest = F.sum("weight").over(filling.rowsBetween(Window.currentRow, Window.unboundedFollowing))
    level = (F.sum(F.col("source_size").cast("double")).over(whole) - before) / rest
    return (
        weighed.withColumn("full_at", ceiling / F.col("weight"))
        .withColumn("level", level)
        .withColumn("level", F.max("level").over(whole))
        .select("source", "source_size", F.least(ceiling, F.col("level") * F.col("weight")).alias("target"))
    )


def _ending(ranges: DataFrame, left: DataFrame) -> DataFrame:
    """(s, cut, left): the range in which each source's words end, and what is
    left within it.  A source has at most 256 ranges here."""
    along = Window.partitionBy("source").orderBy("at")
    found = (
        ranges.withColumn("before", F.sum("size").over(along) - F.col("size"))
        .join(broadcast_if_small(left), F.col("source").eqNullSafe(F.col("s")))
        .where((F.col("before") <= F.col("left")) & (F.col("left") < F.col("before") + F.col("size")))
        .select(F.col("source").alias("s"), F.col("at").alias("cut"), (F.col("left") - F.col("before")).alias("left"))
    )
    return materialise(found, "mix-ends")


def plan(docs: DataFrame, *, doc_id="doc_id", text="text", source="source", weights=(5, 2, 1), max_epochs=3, seed="mix") -> DataFrame:
    """One row per source: its size, target, whole epochs and cut point."""
    keyed = docs.select(F.col(source).alias("source"), F.col(doc_id).alias("id"), random_key(F.col(doc_id), seed).alias("key"), F.col(text).alias("text"))
    span = F.shiftright("key", 60 - RANGE_BITS).alias("span")
    totals = materialise(
        keyed.select("source", span, word_count(F.col("text")).alias("size")).groupBy("source", "span").agg(F.sum("size").alias("size")), "mix-totals"
    )
    wanted = targets(totals.groupBy("source").agg(F.sum("size").alias("source_size")), weights, max_epochs)
    budget = F.floor("target")
    wanted = wanted.withColumn("epochs", F.when(F.col("source_size") > 0, F.expr("floor(target) div source_size")).otherwise(0).cast("long"))
    wanted = materialise(wanted.withColumn("left", (budget - F.col("epochs") * F.col("source_size")).cast("long")), "mix-targets")
    # the range of each source in which what is left of the budget ends: first
    # among 256 wide ranges, then among the 256 in the one found
    wide = F.shiftright("span", RANGE_BITS // 2)
    left = wanted.select(F.col("source").alias("s"), "left")
    coarse = _ending(totals.groupBy("source", wide.alias("at")).agg(F.sum("size").alias("size")), left)
    near = totals.join(broadcast_if_small(coarse), F.col("source").eqNullSafe(F.col("s")) & (wide == F.col("cut")))
    ends = _ending(near.select("source", F.col("span").alias("at"), "size"), coarse.select("s", "left")).withColumnRenamed("cut", "cut_span")
    # inside that range, the row at which it ends; rows with one id are one step
    inside = (
        keyed.select("source", "id", "key", span, "text")
        .join(broadcast_if_small(ends), F.col("source").eqNullSafe(F.col("s")) & (F.col("span") == F.col("cut_span")))
        .select("source", "id", "key", "left", word_count(F.col("text")).alias("size"))
        .groupBy("source", "key", "id", "left")
        .agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("rows"))
    )
    steps = Window.partitionBy("source").orderBy("key", "id")
    cuts = (
        inside.withColumn("before", F.sum("size").over(steps) - F.col("size"))
        .where((F.col("before") <= F.col("left")) & (F.col("left") < F.col("before") + F.col("size")))
        .select(F.col("source").alias("s"), F.col("key").alias("cut_key"), F.col("id").alias("cut_id"), F.expr("(left - before) div rows").alias("cut_words"))
    )
    return materialise(wanted.join(cuts, F.col("source").eqNullSafe(F.col("s")), "left").drop("s"), "mix-plan")


def annotate(docs: DataFrame, cut: DataFrame, *, doc_id="doc_id", text="text", source="source", seed="mix") -> tuple[DataFrame, str]:
    """Every row with a struct (size, source_size, target, epochs, extra), and its name.

    ``extra`` is how many words of the row the last, partial epoch takes.
    """
    name, key = fresh(docs, "mix"), fresh(docs, "mix_key")
    side = cut.select(F.struct("source", "source_size", "target", "epochs", "left", "cut_key", "cut_id", "cut_words").alias(name))
    size = word_count(F.col(text))
    at = F.col(name)
    before = (F.col(key) < at.cut_key) | ((F.col(key) == at.cut_key) & (F.col(doc_id) < at.cut_id))
    here = (F.col(key) == at.cut_key) & F.col(doc_id).eqNullSafe(at.cut_id)
    extra = F.when(at.left == 0, F.lit(0)).when(before, size).when(here, at.cut_words).otherwise(0).cast("long")
    out = (
        docs.withColumn(key, random_key(F.col(doc_id), seed))
        .join(broadcast_if_small(side), F.col(source).eqNullSafe(at.source), "left")
        .withColumn(name, F.struct(size.alias("size"), at.source_size.alias("source_size"), at.target.alias("target"), at.epochs.alias("epochs"), extra.alias("extra")))
        .drop(key)
    )
    return out, name


def mix(docs: DataFrame, **how) -> DataFrame:
    """Sizes, targets and words taken: doc_id, size, source_size, target, taken."""
    slim = docs.select("doc_id", "text", "source")
    rows, m = annotate(slim, plan(slim, **how), seed=how.get("seed", "mix"))
    at = F.col(m)
    return rows.select("doc_id", at.size.alias("size"), at.source_size.alias("source_size"), at.target.alias("target"), (at.epochs * at.size + at.extra).alias("taken"))


def mixed_documents(docs: DataFrame, **how) -> DataFrame:
    """The documents of the mix, whole, a row for each time one is taken.

    The document on which a cut falls stays if at least half of it is due.
    """
    rows, m = annotate(docs, plan(docs, **how), seed=how.get("seed", "mix"))
    at = F.col(m)
    times = at.epochs + F.when((at.extra > 0) & (at.extra * 2 >= at.size), 1).otherwise(0)
    return rows.withColumn(m, F.explode(F.array_repeat(F.lit(0), times.cast("int")))).drop(m)


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5('mix:' || coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS k
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST)) - 1) % 3 + 1]::DOUBLE AS weight FROM s),
f AS (SELECT *, source_size * 3.0::DOUBLE / weight AS full_at FROM w),
l AS (SELECT *, ((sum(source_size) OVER ())::DOUBLE
        - coalesce(sum(source_size * 3.0::DOUBLE) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
        / sum(weight) OVER (ORDER BY full_at, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM f),
t AS (SELECT source, source_size, least(source_size * 3.0::DOUBLE, (max(level) OVER ()) * weight) AS target FROM l),
b AS (SELECT *, CASE WHEN source_size > 0 THEN floor(target)::BIGINT // source_size ELSE 0 END AS epochs FROM t),
p AS (
  SELECT d.*, b.source_size, b.target, b.epochs, floor(b.target)::BIGINT - b.epochs * b.source_size AS rest,
         sum(d.size) OVER (PARTITION BY d.source ORDER BY k, doc_id ROWS UNBOUNDED PRECEDING) - d.size AS before
  FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target,
       (epochs * size + greatest(0, least(size, rest - before)))::BIGINT AS taken
FROM p
"""
