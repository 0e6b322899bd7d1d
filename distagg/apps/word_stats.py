"""Statistics of words over a corpus: documents, most in one document, total.

Every first-stage strategy, with and without the tree, gives the same table;
so do the plans without partial aggregation and with tiny splits.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from distagg.algebra.fuse import fuse, typed
from distagg.algebra.reducer import R, reduce_native
from distagg.algebra.spec import COUNT
from distagg.plans import shapes
from distagg.plans.aggregate import StrategyOptions, aggregate_by, aggregate_whole
from distagg.sources.scratch import materialise
from distagg.sources.tables import table
from distagg.sources.text import doc_words
from distagg.strategies.emulate import reduction_sql, reduction_table
from distagg.strategies.kernels import STRATEGIES

STATS = fuse([("docs", COUNT, []), ("most", typed("max", "long"), [0]), ("total", typed("sum", "long"), [0])])


def partial():
    return [F.count(F.lit(1)).alias("docs"), F.max("n").alias("most"), F.sum("n").alias("total")]


def merge():
    return [F.sum("docs").alias("docs"), F.max("most").alias("most"), F.sum("total").alias("total")]


PARTITION_DOCS = 1000


def per_doc(spark, sf_dir):
    """The one source of every plan: words of documents with their counts, without a shuffle."""
    return doc_words(table(spark, sf_dir, "documents").select("doc_id", "text"))


def word_stats(spark, sf_dir):
    """The reducer record(key, count, max, sum), split by itself."""
    tree = R.record(word=R.key("word"), docs=R.agg("count"), most=R.agg("max", "n"), total=R.agg("sum", "n"))
    return reduce_native(per_doc(spark, sf_dir), ["word"], tree)


def word_stats_tree_native(spark, sf_dir):
    """The same with a merge per rack between."""
    return shapes.tree(per_doc(spark, sf_dir), ["word"], partial(), merge())


def by_strategy(strategy: str, tree: str):
    def query(spark, sf_dir):
        return aggregate_by(per_doc(spark, sf_dir), ["word"], STATS, ["n"], strategy=strategy, tree=tree)

    return query


def word_stats_noagg_sort(spark, sf_dir):
    """No partial aggregation, rows sorted at twice the reducers."""
    reducers = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    return shapes.one_phase(per_doc(spark, sf_dir), ["word"], partial(), reducer="sort", reducers=reducers)


def word_stats_noagg_hash(spark, sf_dir):
    """No partial aggregation, a hash table at the reducers."""
    return shapes.one_phase(per_doc(spark, sf_dir), ["word"], partial())


def word_stats_whole(strategy: str):
    """No partial aggregation, and the kernel of a strategy at the reducers."""

    def query(spark, sf_dir):
        reducers = 2 * int(spark.conf.get("spark.sql.shuffle.partitions"))
        return aggregate_whole(per_doc(spark, sf_dir), ["word"], STATS, ["n"], strategy=strategy, opts=StrategyOptions(reducers=reducers))

    return query


def _split(combine: bool):
    def query(spark, sf_dir):
        docs = table(spark, sf_dir, "documents").select("doc_id", "text")
        size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        how = {"splits": shapes.split_count(spark, size), "machines": spark.sparkContext.defaultParallelism, "combine": combine}
        return shapes.small_splits(docs, doc_words, ["word"], partial(), merge(), **how)

    return query


word_stats_split_i = _split(False)  # tiny splits, sorted output, no aggregation in the map stage
word_stats_split_ii = _split(True)  # tiny splits that aggregate their sorted rows


def word_stats_sorted(spark, sf_dir):
    """Sort aggregation in both stages inside the JVM."""
    return shapes.sorted_two_phase(per_doc(spark, sf_dir), ["word"], partial(), merge())


def numbered(spark, sf_dir):
    """Word counts dealt to partitions by document, in document order; eight, or one for each thousand documents."""
    from pyspark.sql import Window

    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    parts = max(8, docs.count() // PARTITION_DOCS)
    rows = doc_words(docs).withColumn("pid", F.pmod("doc_id", F.lit(parts)))
    return rows.withColumn("seq", F.row_number().over(Window.partitionBy("pid").orderBy("doc_id", "word")))


def word_reduction_table(spark, sf_dir):
    """Records in and out of each stage, by family of strategies."""
    return reduction_table(materialise(numbered(spark, sf_dir).select("pid", "seq", "word"), "numbered"), "word")


DOC_WORDS = """SELECT doc_id, word, count(*) AS n FROM (
  SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+', 0)) AS word FROM documents) GROUP BY ALL"""
SQL = f"SELECT word, count(*) AS docs, max(n) AS most, sum(n)::BIGINT AS total FROM ({DOC_WORDS}) GROUP BY word"
NUMBERED = f"""SELECT *, row_number() OVER (PARTITION BY pid ORDER BY doc_id, word) AS seq FROM (
  SELECT *, doc_id % (SELECT greatest(8, count(*) // {PARTITION_DOCS}) FROM documents) AS pid FROM ({DOC_WORDS}))"""

QUERIES = {f.__name__: f for f in (word_stats, word_stats_tree_native, word_stats_noagg_sort, word_stats_noagg_hash, word_stats_sorted)}
QUERIES |= {"word_stats_split_i": word_stats_split_i, "word_stats_split_ii": word_stats_split_ii}
QUERIES |= {f"word_stats_whole_{s}": word_stats_whole(s) for s in ("sort_full", "acc_hash_full", "iter_hash_full")}
QUERIES |= {f"word_stats_{s}{'_tree' * (t == 'on')}": by_strategy(s, t) for s in STRATEGIES for t in ("off", "on")}
QUERIES["word_stats_tree_auto"] = by_strategy("acc_hash_bounded", "auto")
ORACLE = dict.fromkeys(QUERIES, SQL)
QUERIES["word_reduction_table"] = word_reduction_table
ORACLE["word_reduction_table"] = reduction_sql(NUMBERED, "word")
