"""Ranks of linked pages by repeated join and grouped sum.

Pages are stored once, bucketed and sorted by name.  Ranks come out of a
grouped sum by name with as many partitions as there are buckets, so the join
moves nothing: an iteration has the one exchange of its sum, and final sum,
join, spreading and the next partial sum are one stage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.algebra.fuse import typed
from distagg.plans.aggregate import StrategyOptions, _merge_stage, _schemas, first_stage
from distagg.sources.scratch import materialise, save_bucketed
from distagg.sources.tables import table
from distagg.strategies.emulate import reduction_sql, reduction_table
from distagg.strategies.kernels import STRATEGIES

SUM = typed("sum", "double")
PARTITION_LINKS = 100_000


def part_supplier_edges(spark, sf_dir) -> DataFrame:
    """Parts and suppliers that meet in a line item, linked both ways."""
    pairs = table(spark, sf_dir, "lineitem").select(
        F.concat(F.lit("p"), F.col("l_partkey").cast("string")).alias("src"), F.concat(F.lit("s"), F.col("l_suppkey").cast("string")).alias("dst")
    )
    pairs = pairs.distinct()
    return pairs.union(pairs.select("dst", "src"))


def page_edges(spark, sf_dir) -> DataFrame:
    """Links of the web pages; a link stands for the page its digest names."""
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    n = pages.agg(F.count(F.lit(1)).alias("n"))
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    number = F.conv(F.substring(F.md5("href"), 1, 8), 16, 10).cast("long")
    return links.join(F.broadcast(n)).select(F.col("page_id").cast("string").alias("src"), F.pmod(number, F.col("n")).cast("string").alias("dst"))


def linked_pages(edges: DataFrame) -> DataFrame:
    """name, links: the out-links of a page collected in its row."""
    return edges.groupBy("src").agg(F.collect_list("dst").alias("links")).select(F.col("src").alias("name"), "links")


def stored(pages: DataFrame, buckets: int) -> DataFrame:
    """The pages as a bucketed, sorted table."""
    return save_bucketed(pages, "distagg_pages", buckets, "name")


def spread(pages: DataFrame, ranks: DataFrame) -> DataFrame:
    """Each page's rank divided over its links: dst, share."""
    met = pages.join(ranks.hint("merge"), "name")
    return met.select(F.explode("links").alias("dst"), (F.col("rank") / F.size("links")).alias("share"))


def page_rank(pages: DataFrame, iterations: int, *, strategy: str | None = None, tree: str = "off", forget: bool = False, damping: float | None = None, keep_unlinked: bool = False, cut_every: int = 10) -> DataFrame:
    """name, rank after some iterations from rank 1.

    Undamped, pages without in-links drop out and mass to unknown pages is
    lost, unless asked otherwise.  With a strategy the first stage of the sum
    is a kernel and the rest Catalyst's.  ``forget`` lets every iteration
    shuffle both sides, as a system does that does not know its partitioning.
    Every ``cut_every`` iterations ranks are stored as the pages are, so plans do
    not grow with the iterations and a lost executor costs no more than those.
    """
    buckets = int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranks = pages.select("name", F.lit(1.0).alias("rank"))
    for i in range(iterations):
        if i and i % cut_every == 0:
            ranks = save_bucketed(ranks, "distagg_ranks", buckets, "name")
        updates = spread(pages, ranks)
        if strategy is not None:
            parts = first_stage(updates, ["dst"], ["share"], SUM, strategy, StrategyOptions())
            if tree == "on":
                state, _ = _schemas(updates, ["dst"], SUM)
                racked = parts.withColumn("_rack", F.pmod(F.spark_partition_id(), F.lit(4)))
                parts = _merge_stage(racked, ["dst"], ["_rack", "dst"], state, SUM, False, False, None)
            updates = parts.select("dst", F.col("v").alias("share"))
        ranks = updates.groupBy("dst").agg(F.sum("share").alias("rank")).select(F.col("dst").alias("name"), "rank")
        if damping is not None:
            ranks = ranks.select("name", (F.lit(1 - damping) + F.lit(damping) * F.col("rank")).alias("rank"))
        if keep_unlinked:
            ranks = pages.select("name").join(ranks, "name", "left").select("name", F.coalesce("rank", F.lit(0.0 if damping is None else 1 - damping)).alias("rank"))
        if forget:
            ranks = ranks.repartition(buckets)
    return ranks


def _run(iterations: int, *, graph=part_supplier_edges, bucketed: bool = True, **how):
    def query(spark, sf_dir):
        pages = linked_pages(graph(spark, sf_dir))
        if bucketed:
            pages = stored(pages, int(spark.conf.get("spark.sql.shuffle.partitions")))
        return page_rank(pages, iterations, **how).select("name", F.round("rank", 6).alias("rank"))

    return query


def pagerank_reduction_table(spark, sf_dir):
    """Records in and out of each stage of one iteration's sum."""
    from pyspark.sql import Window

    number = F.conv(F.substring(F.md5("src"), 1, 8), 16, 10).cast("long")
    edges = materialise(part_supplier_edges(spark, sf_dir), "edges")
    parts = max(8, edges.count() // PARTITION_LINKS)
    edges = edges.withColumn("pid", F.pmod(number, F.lit(parts)))
    rows = edges.withColumn("seq", F.row_number().over(Window.partitionBy("pid").orderBy("src", "dst")))
    return reduction_table(materialise(rows.select("pid", "seq", "dst"), "numbered"), "dst")


G1 = """SELECT 'p' || l_partkey AS src, 's' || l_suppkey AS dst FROM lineitem UNION SELECT 's' || l_suppkey, 'p' || l_partkey FROM lineitem"""
G2 = """SELECT page_id::VARCHAR AS src, ((('0x' || substr(md5(href), 1, 8))::BIGINT) % (SELECT count(*) FROM pages))::VARCHAR AS dst
  FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)"""


def rank_sql(edges: str, iterations: int) -> str:
    """The iterations as a chain of common table expressions."""
    parts = [f"e AS ({edges})", "o AS (SELECT src, count(*) AS links FROM e GROUP BY src)", "r0 AS (SELECT src AS name, 1.0::DOUBLE AS rank FROM o)"]
    for i in range(iterations):
        parts.append(f"r{i + 1} AS (SELECT e.dst AS name, sum(r.rank / o.links) AS rank FROM e JOIN o USING (src) JOIN r{i} r ON r.name = e.src GROUP BY e.dst)")
    return f"WITH {', '.join(parts)} SELECT name, round(rank, 6) AS rank FROM r{iterations}"


QUERIES = {f"pagerank1_{s}{'_tree' * (t == 'on')}": _run(1, strategy=s, tree=t) for s in STRATEGIES for t in ("off", "on")}
QUERIES["pagerank1_native"] = _run(1)
ORACLE = dict.fromkeys(QUERIES, rank_sql(G1, 1))
THREE = {f"pagerank3_{s}": _run(3, strategy=s) for s in STRATEGIES}
THREE |= {"pagerank3_native": _run(3), "pagerank3_repartitioned": _run(3, bucketed=False, forget=True)}
QUERIES |= THREE | {"pagerank1_pages": _run(1, graph=page_edges), "pagerank_reduction_table": pagerank_reduction_table}
ORACLE |= dict.fromkeys(THREE, rank_sql(G1, 3)) | {"pagerank1_pages": rank_sql(G2, 1)}
ORACLE["pagerank_reduction_table"] = reduction_sql(
    f"""SELECT *, row_number() OVER (PARTITION BY pid ORDER BY src, dst) AS seq FROM (
      SELECT *, ('0x' || substr(md5(src), 1, 8))::BIGINT % (SELECT greatest(8, count(*) // {PARTITION_LINKS}) FROM ({G1})) AS pid FROM ({G1}))""",
    "dst",
)
