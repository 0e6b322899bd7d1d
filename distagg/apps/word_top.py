"""The three documents in which a word is most frequent."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from distagg.algebra.reducer import reduce_declared, reducer_from_sql, run_inferred
from distagg.algebra.spec import BudgetExceeded, top_k
from distagg.apps.word_stats import DOC_WORDS, NUMBERED, numbered, per_doc
from distagg.plans.aggregate import StrategyOptions, aggregate_by
from distagg.sources.scratch import materialise
from distagg.strategies.emulate import entries_sql, reduction_table
from distagg.strategies.kernels import STRATEGIES
from distagg.strategies.meter import Options

TOP = top_k(3)


def by_strategy(strategy: str, tree: str):
    def query(spark, sf_dir):
        return aggregate_by(per_doc(spark, sf_dir), ["word"], TOP, ["n", "doc_id"], strategy=strategy, tree=tree)

    return query


def word_top3_window(spark, sf_dir):
    """Ranks by a window; Catalyst limits groups before and after the exchange."""
    best = Window.partitionBy("word").orderBy(F.col("n").desc(), "doc_id")
    return per_doc(spark, sf_dir).withColumn("rank", F.row_number().over(best)).where("rank <= 3").select("word", "rank", "n", "doc_id")


def word_top3_inferred(spark, sf_dir):
    """order-then-take, recognised as a bounded top-k by the inference rules."""
    return run_inferred(per_doc(spark, sf_dir), ["word"], [("order", "n", True), ("take", 3)])


def word_chain_inferred(spark, sf_dir):
    """A filter and a map before a sum, and a step after it: all of it splits."""
    chain = [("filter", "n > 1"), ("map", "more", "n - 1"), ("agg", "sum", "more"), ("finish", "repeats", "v * 10")]
    return run_inferred(per_doc(spark, sf_dir), ["word"], chain).drop("v")


def word_documents_inferred(spark, sf_dir):
    """Distinct values as a union of sets: how often a word occurs in documents, each number once."""
    chain = [("distinct", "n"), ("finish", "several", "size(v)"), ("finish", "largest", "v[size(v) - 1]")]
    return run_inferred(per_doc(spark, sf_dir), ["word"], chain).drop("v")


def word_best_from_sql(spark, sf_dir):
    """SQL text with a registered aggregation beside a built-in one."""
    tree = reducer_from_sql(spark, "word, sum(n) AS total, top3(n, doc_id) AS best", ["word"])
    found = reduce_declared(per_doc(spark, sf_dir), ["word"], tree)
    return found.select("word", "total", F.posexplode("best").alias("rank", "b")).select("word", "total", (F.col("rank") + 1).alias("rank"), "b.n", "b.doc_id")


def top3_reduction_table(spark, sf_dir):
    """Entries in and out of each stage over all words; a partial state counts its entries, up to three."""
    return reduction_table(materialise(numbered(spark, sf_dir).select("pid", "seq", "word"), "numbered"), "word", most=3)


def _partition_keys(spark, parts: int) -> list[int]:
    """Values that hash partitioning sends to one task each."""
    rows = spark.range(64 * parts).select("id", F.pmod(F.hash("id"), F.lit(parts)).alias("task")).groupBy("task").agg(F.min("id").alias("id"))
    found = {r["task"]: r["id"] for r in rows.collect()}
    return [found[i] for i in range(parts)]


def top3_feasibility(spark, sf_dir):
    """Which strategies finish when a task may hold fewer rows than it reads.

    The budget lies between the most distinct words and the most rows of a
    partition, so that only strategies that hold whole partitions refuse.
    """
    words = per_doc(spark, sf_dir).withColumn("pid", F.pmod("doc_id", F.lit(8)))
    # each partition number goes to a task of its own
    parts = words.groupBy("pid").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("word").alias("d"))
    sizes = parts.agg(F.max("n"), F.max("d")).first()
    budget = (sizes[0] + sizes[1]) // 2
    own = _partition_keys(spark, 8)
    placed = words.withColumn("place", F.get(F.array(*[F.lit(v).cast("long") for v in own]), F.col("pid").cast("int"))).repartition(8, "place")
    told = []
    for s in STRATEGIES:
        o = StrategyOptions(kernel=Options(budget_rows=budget))
        try:
            n = aggregate_by(placed, ["word"], TOP, ["n", "doc_id"], strategy=s, opts=o).count()
            told.append((s, True, n))
        except Exception as e:  # the worker's refusal arrives as a Spark error
            if BudgetExceeded.__name__ not in str(e):
                raise
            told.append((s, False, 0))
    return spark.createDataFrame(told, "strategy string, completed boolean, rows_out long")


SQL = f"""SELECT word, rank::INTEGER AS rank, n, doc_id FROM (
  SELECT *, row_number() OVER (PARTITION BY word ORDER BY n DESC, doc_id) AS rank FROM ({DOC_WORDS})) WHERE rank <= 3"""

QUERIES = {f"word_top3_{s}{'_tree' * (t == 'on')}": by_strategy(s, t) for s in STRATEGIES for t in ("off", "on")}
QUERIES |= {f.__name__: f for f in (word_top3_window, word_top3_inferred)}
ORACLE = dict.fromkeys(QUERIES, SQL)
QUERIES |= {f.__name__: f for f in (word_chain_inferred, word_documents_inferred, word_best_from_sql)}
ORACLE["word_chain_inferred"] = f"SELECT word, sum(n - 1)::BIGINT * 10 AS repeats FROM ({DOC_WORDS}) WHERE n > 1 GROUP BY word"
ORACLE["word_documents_inferred"] = f"SELECT word, count(DISTINCT n)::INTEGER AS several, max(n) AS largest FROM ({DOC_WORDS}) GROUP BY word"
ORACLE["word_best_from_sql"] = f"SELECT t.*, total FROM ({SQL}) t JOIN (SELECT word, sum(n)::BIGINT AS total FROM ({DOC_WORDS}) GROUP BY word) USING (word)"
QUERIES |= {"top3_reduction_table": top3_reduction_table, "top3_feasibility": top3_feasibility}
ORACLE["top3_reduction_table"] = entries_sql(NUMBERED, "word", 3)
ORACLE["top3_feasibility"] = f"""
WITH w AS (SELECT doc_id % 8 AS pid, word FROM ({DOC_WORDS})),
p AS (SELECT pid, count(*) AS n, count(DISTINCT word) AS d FROM w GROUP BY pid),
b AS (SELECT (max(n) + max(d)) // 2 AS budget, max(n) AS most_rows, max(d) AS most_words FROM p),
h AS (  -- what a strategy holds at most
  SELECT unnest(['sort_full', 'sort_chunked', 'acc_hash_full', 'acc_hash_bounded', 'iter_hash_full', 'iter_hash_bounded']) AS strategy,
         unnest([most_rows, 4096, most_words, 0, most_rows, 0]) <= budget AS completed FROM b)
SELECT strategy, completed, CASE WHEN completed THEN (SELECT count(*) FROM ({SQL})) ELSE 0 END AS rows_out FROM h"""
