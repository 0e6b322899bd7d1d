"""Joins, aggregates, windows, sorts and set operations around the methods.

Each query is a Catalyst plan of built-in operators with its SQL beside it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distagg.plans.shapes import sorted_two_phase
from distagg.sources.scratch import broadcast_if_small, save_bucketed
from distagg.sources.tables import table

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str):
    """Register a query under its name with the SQL that says the same."""

    def keep(fn):
        QUERIES[fn.__name__] = fn
        ORACLE[fn.__name__] = sql
        return fn

    return keep


# ---------------------------------------------------------------- scans, projections, filters


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01' AND l_quantity > 30")
def scan_pruned(spark, d):
    lines = table(spark, d, "lineitem").where((F.col("l_shipdate") < F.lit("1996-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") > 30))
    return lines.select("l_orderkey", "l_quantity")


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 6) AS revenue FROM lineitem")
def project_revenue(spark, d):
    net = F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax"))
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(net, 6).alias("revenue"))


@query("""SELECT p_partkey, p_brand FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN (SELECT DISTINCT p_brand FROM part ORDER BY 1 LIMIT 10)
  AND p_type LIKE '%E%' AND p_name IS NOT NULL AND regexp_matches(p_name, '[aeiou]')""")
def filter_mixed(spark, d):
    part = table(spark, d, "part")
    brands = part.select(F.col("p_brand").alias("b")).distinct().orderBy("b").limit(10)
    rows = part.where(F.col("p_size").between(5, 20) & F.col("p_type").like("%E%") & F.col("p_name").isNotNull() & F.col("p_name").rlike("[aeiou]"))
    return rows.join(F.broadcast(brands), F.col("p_brand") == F.col("b"), "left_semi").select("p_partkey", "p_brand")


@query("""SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)
  AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)""")
def filter_subquery(spark, d):
    for t in ("orders", "lineitem"):
        table(spark, d, t).createOrReplaceTempView(f"distagg_{t}")
    return spark.sql(
        "SELECT o_orderkey FROM distagg_orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM distagg_orders) "
        "AND EXISTS (SELECT 1 FROM distagg_lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)"
    )


# ---------------------------------------------------------------- joins


@query("SELECT o_orderkey, o_custkey, l_linenumber, l_quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey")
def join_merge(spark, d):
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey").hint("merge")
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")
    return orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).drop("l_orderkey")


@query("SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
def join_shuffle_hash(spark, d):
    customers = table(spark, d, "customer").select("c_custkey", "c_name").hint("shuffle_hash")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name")


@query("SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def join_broadcast(spark, d):
    nation = table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(spark, d, "customer").select("c_custkey", "c_nationkey").join(broadcast_if_small(nation), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")


@query("SELECT d.doc_id, lang, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def join_left_outer(spark, d):
    """All documents, most of which have no label."""
    docs, labels = table(spark, d, "documents").select("doc_id", "lang"), table(spark, d, "labels").select("doc_id", "toxic")
    return docs.join(labels, "doc_id", "left_outer")


@query("SELECT p_partkey, p_brand, n FROM (SELECT l_partkey, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 45 GROUP BY 1) l RIGHT JOIN part ON l_partkey = p_partkey")
def join_right_outer(spark, d):
    """All parts, with the number of their large returned lines if there are any."""
    lines = table(spark, d, "lineitem").where("l_returnflag = 'R' AND l_quantity > 45").groupBy("l_partkey").agg(F.count(F.lit(1)).alias("n"))
    return lines.join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"), "right_outer").select("p_partkey", "p_brand", "n")


@query("SELECT c_custkey, c_mktsegment, p_partkey, p_brand FROM customer FULL JOIN part ON c_custkey = p_partkey")
def join_full_outer(spark, d):
    """Two tables whose keys run differently far."""
    customers, parts = table(spark, d, "customer").select("c_custkey", "c_mktsegment"), table(spark, d, "part").select("p_partkey", "p_brand")
    return customers.join(parts, F.col("c_custkey") == F.col("p_partkey"), "full_outer")


@query("SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels").select("doc_id"), "doc_id", "left_semi")


@query("SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def join_anti(spark, d):
    return table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels").select("doc_id"), "doc_id", "left_anti")


@query("SELECT n_name, r_name FROM nation, region WHERE n_regionkey > r_regionkey")
def join_theta(spark, d):
    """Both sides have a fixed size, so one is broadcast to a nested loop."""
    region = F.broadcast(table(spark, d, "region").select("r_regionkey", "r_name"))
    return table(spark, d, "nation").join(region, F.col("n_regionkey") > F.col("r_regionkey")).select("n_name", "r_name")


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points in half-open spans: both sides meet in bins of a width, then are compared."""
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width)))
    cut = spans.withColumn("_bin", bins)
    return points.withColumn("_bin", F.floor(F.col(at) / width)).join(cut, "_bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_bin")


@query("""SELECT p_partkey, band FROM part JOIN (SELECT unnest(range(20)) AS band) ON p_retailprice >= 900 + band * 60 AND p_retailprice < 900 + band * 60 + 60""")
def join_range(spark, d):
    bands = spark.range(20).select(F.col("id").alias("band"), (900.0 + F.col("id") * 60).alias("low"), (960.0 + F.col("id") * 60).alias("high"))
    return range_join(table(spark, d, "part").select("p_partkey", "p_retailprice"), bands, "p_retailprice", "low", "high", 100.0).select("p_partkey", "band")


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """Each left row with the last earlier or equal right value of its key.

    One union, one sort per key: the last value seen is carried forward.
    """
    both = left.withColumn("_v", F.lit(None)).withColumn("_side", F.lit(1)).unionByName(
        right.select(*[F.col(c) if c in (by, ts) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.col(value).alias("_v"), F.lit(0).alias("_side"))
    )
    along = Window.partitionBy(by).orderBy(ts, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("_last", F.last("_v", ignorenulls=True).over(along)).where("_side = 1").drop("_v", "_side").withColumnRenamed("_last", f"last_{value}")


@query("""SELECT p.event_id, p.user_id, p.ts, (SELECT max(c.event_id) FROM events c WHERE c.event_type = 'click' AND c.user_id = p.user_id AND c.ts <= p.ts) AS last_click
  FROM events p WHERE p.event_type = 'purchase'""")
def join_asof(spark, d):
    events = table(spark, d, "events")
    bought = events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    clicks = events.where("event_type = 'click'").select("user_id", "ts", F.col("event_id").alias("click"))
    return asof_join(bought, clicks, "user_id", "ts", "click")


@query("""SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase'
  AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR""")
def join_interval(spark, d):
    """Equal key and bounded distance: time is cut in bins as wide as the bound."""
    events = table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    hours = F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 21600)
    a = events.where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("ts").alias("ta"), F.explode(F.array(hours, hours + 1)).alias("h"))
    b = events.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("tb"), hours.alias("k"))
    met = a.join(b, (F.col("u") == F.col("v")) & (F.col("h") == F.col("k")))
    return met.where("tb > ta AND tb <= ta + INTERVAL 6 HOURS").select("a", "b")


def salted_join(big: DataFrame, small: DataFrame, on: str, salts: int) -> DataFrame:
    """Rows of the big side get a salt, rows of the small side every salt."""
    spread = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    return spread.join(small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))), [on, "_salt"]).drop("_salt")


@query("SELECT l_suppkey, s_name, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL")
def join_salted(spark, d):
    lines = table(spark, d, "lineitem").select("l_suppkey", "l_orderkey", "l_quantity")
    suppliers = table(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_name")
    return salted_join(lines, suppliers, "l_suppkey", 8).groupBy("l_suppkey", "s_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"))


@query("SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_copartitioned(spark, d):
    """Two tables bucketed alike meet and aggregate without an exchange."""
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    left = save_bucketed(table(spark, d, "orders").select("o_orderkey"), "distagg_orders", n, "o_orderkey").hint("merge")
    right = save_bucketed(table(spark, d, "lineitem").select("l_orderkey"), "distagg_lineitem", n, "l_orderkey")
    return left.join(right, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1")
def bucketed_scan(spark, d):
    """A bucketed table aggregates by its bucket column without an exchange."""
    return save_bucketed(table(spark, d, "orders").select("o_custkey"), "distagg_bucketed", 8, "o_custkey").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


# ---------------------------------------------------------------- aggregates


@query("""SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS price FROM lineitem GROUP BY ALL""")
def agg_hash(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_extendedprice"), 4).alias("price"))


@query("SELECT l_partkey, count(*) AS n, max(l_quantity) AS most FROM lineitem GROUP BY 1")
def agg_sort(spark, d):
    rows = table(spark, d, "lineitem").select("l_partkey", "l_quantity")
    return sorted_two_phase(rows, ["l_partkey"], [F.count(F.lit(1)).alias("n"), F.max("l_quantity").alias("most")], [F.sum("n").alias("n"), F.max("most").alias("most")])


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, sum(DISTINCT l_linenumber)::BIGINT AS lines FROM lineitem GROUP BY 1")
def agg_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.sum_distinct("l_linenumber").alias("lines"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, round(sum(value) FILTER (WHERE event_type = 'purchase'), 4) AS spent FROM events GROUP BY 1")
def agg_filter(spark, d):
    table(spark, d, "events").createOrReplaceTempView("distagg_events")
    return spark.sql("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, round(sum(value) FILTER (WHERE event_type = 'purchase'), 4) AS spent FROM distagg_events GROUP BY user_id")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def agg_grouping_sets(spark, d):
    rows = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus")
    return rows.groupingSets([["l_returnflag"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_linestatus)::TINYINT AS g FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(spark, d):
    return table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping("l_linestatus").alias("g"))


@query("SELECT l_returnflag, l_linestatus, max(l_tax) AS tax FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, d):
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.max("l_tax").alias("tax"))


TYPES = ("click", "error", "purchase", "signup", "view")


@query(f"SELECT user_id, {', '.join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}" for t in TYPES)} FROM events GROUP BY 1")
def agg_pivot(spark, d):
    return table(spark, d, "events").groupBy("user_id").pivot("event_type", list(TYPES)).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT n_nationkey, 'n_regionkey' AS name, n_regionkey AS v FROM nation UNION ALL SELECT n_nationkey, 'n_nationkey2', n_nationkey FROM nation")
def agg_unpivot(spark, d):
    rows = table(spark, d, "nation").select("n_nationkey", "n_regionkey", F.col("n_nationkey").alias("n_nationkey2"))
    return rows.unpivot(["n_nationkey"], ["n_regionkey", "n_nationkey2"], "name", "v")


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def agg_having(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).where("n > 12")


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS exact, true AS rough_near, true AS sketch_near, true AS median_near FROM lineitem GROUP BY 1")
def agg_approx(spark, d):
    """Sketches beside exact answers: whether each lies within five of its stated standard errors, and the median between the twentieths around it."""
    rows = table(spark, d, "lineitem").select("l_suppkey", "l_partkey", "l_extendedprice")
    out = rows.groupBy("l_suppkey").agg(
        F.approx_count_distinct("l_partkey", 0.02).alias("rough"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketch"),
        F.count_distinct("l_partkey").alias("exact"), F.percentile_approx("l_extendedprice", 0.5, 1000).alias("rough_median"),
        F.percentile("l_extendedprice", F.array(F.lit(0.45), F.lit(0.55))).alias("middle"),
    )
    near = lambda c, error: F.abs(F.col(c) - F.col("exact")) <= 5 * error * F.col("exact") + 1
    median = F.col("rough_median").between(F.col("middle")[0], F.col("middle")[1])
    return out.select("l_suppkey", "exact", near("rough", 0.02).alias("rough_near"), near("sketch", 0.02).alias("sketch_near"), median.alias("median_near"))


@query("SELECT l_returnflag, median(l_quantity) AS middle, quantile_cont(l_quantity, 0.9) AS high, mode(l_linenumber) AS usual FROM (SELECT * FROM lineitem ORDER BY l_linenumber) GROUP BY 1")
def agg_holistic(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", F.lit(0.5)).alias("middle"), F.percentile("l_quantity", F.lit(0.9)).alias("high"), F.mode("l_linenumber", True).alias("usual"))


@query("SELECT l_suppkey, sum(CAST(round(l_quantity) AS BIGINT))::BIGINT AS q FROM lineitem GROUP BY 1")
def agg_collect_fold(spark, d):
    """Collect a group to an array, then fold it; for groups of bounded size."""
    rows = table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.collect_list(F.round("l_quantity").cast("long")).alias("qs"))
    return rows.select("l_suppkey", F.aggregate("qs", F.lit(0).cast("long"), lambda s, x: s + x).alias("q"))


@query("""SELECT l_returnflag, round(var_samp(l_quantity), 4) AS v, round(corr(l_quantity, l_extendedprice), 6) AS r, round(covar_pop(l_quantity, l_tax), 6) AS c,
  round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY 1""")
def agg_stats(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 4).alias("v"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_pop("l_quantity", "l_tax"), 6).alias("c"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 4).alias("slope"))


@query("""SELECT l_suppkey, bool_and(l_quantity > 0) AS every, bool_or(l_tax > 0.07) AS any_tax, bit_or(l_linenumber) AS bits,
  max(l_extendedprice) AS price FROM lineitem GROUP BY 1""")
def agg_bool_bit_arg(spark, d):
    out = table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.bool_and(F.col("l_quantity") > 0).alias("every"), F.bool_or(F.col("l_tax") > 0.07).alias("any_tax"), F.bit_or("l_linenumber").alias("bits"), F.max_by("l_extendedprice", "l_extendedprice").alias("price"))
    return out


# ---------------------------------------------------------------- windows, sorts, sets


@query("""SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quart,
  round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM orders
  WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey), v AS (PARTITION BY o_custkey ORDER BY o_orderpriority)""")
def win_ranking(spark, d):
    w, v = Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("quart"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@query("""SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_id) OVER w AS first,
  nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second
  FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def win_offset(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(whole).alias("second"))


@query("""SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS total,
  count(*) OVER (PARTITION BY user_id ORDER BY epoch_ms(ts) // 1000 RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events""")
def win_frames(spark, d):
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
    run = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    day = Window.partitionBy("user_id").orderBy(seconds).rangeBetween(-86400, 0)
    return table(spark, d, "events").select("event_id", F.round(F.sum("value").over(run), 4).alias("total"), F.count(F.lit(1)).over(day).alias("day"))


@query("""SELECT l_suppkey, flag, count(*) AS n FROM (SELECT l_suppkey, l_returnflag AS flag, sum(new) OVER (PARTITION BY l_suppkey ORDER BY k) AS run FROM (
    SELECT l_suppkey, l_returnflag, k, CASE WHEN lag(l_returnflag) OVER (PARTITION BY l_suppkey ORDER BY k) = l_returnflag THEN 0 ELSE 1 END AS new
    FROM (SELECT l_suppkey, l_returnflag, (l_orderkey, l_linenumber, l_partkey, l_quantity, l_extendedprice, l_returnflag) AS k FROM lineitem)))
  GROUP BY l_suppkey, flag, run""")
def win_runs(spark, d):
    """Runs of one flag along the line items of a supplier."""
    order = ["l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice", "l_returnflag"]
    w = Window.partitionBy("l_suppkey").orderBy(*order)
    rows = table(spark, d, "lineitem").select("l_suppkey", *order)
    new = F.coalesce((F.lag("l_returnflag").over(w) != F.col("l_returnflag")).cast("int"), F.lit(1))
    return rows.withColumn("new", new).withColumn("run", F.sum("new").over(w)).groupBy("l_suppkey", F.col("l_returnflag").alias("flag"), "run").agg(F.count(F.lit(1)).alias("n")).drop("run")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC NULLS LAST, o_orderkey")
def sort_global(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc_nulls_last(), "o_orderkey")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def topk_global(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(5).limit(10)


@query("""SELECT l_partkey, rank, l_orderkey, l_extendedprice FROM (SELECT l_partkey, l_orderkey, l_extendedprice,
  row_number() OVER (PARTITION BY l_partkey ORDER BY l_extendedprice DESC, l_orderkey)::INTEGER AS rank FROM lineitem) WHERE rank <= 3""")
def topk_group(spark, d):
    w = Window.partitionBy("l_partkey").orderBy(F.col("l_extendedprice").desc(), "l_orderkey")
    return table(spark, d, "lineitem").select("l_partkey", "l_orderkey", "l_extendedprice", F.row_number().over(w).alias("rank")).where("rank <= 3").select("l_partkey", "rank", "l_orderkey", "l_extendedprice")


@query("SELECT c_nationkey AS k, c_acctbal AS b FROM customer UNION ALL SELECT s_nationkey, s_acctbal FROM supplier")
def set_union(spark, d):
    a = table(spark, d, "customer").select(F.col("c_nationkey").alias("k"), F.col("c_acctbal").alias("b"))
    return a.unionByName(table(spark, d, "supplier").select(F.col("s_acctbal").alias("b"), F.col("s_nationkey").alias("k")))


@query("SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 INTERSECT SELECT l_partkey FROM lineitem WHERE l_quantity < 5")
def set_intersect(spark, d):
    rows = table(spark, d, "lineitem")
    return rows.where("l_quantity > 40").select(F.col("l_partkey").alias("k")).intersect(rows.where("l_quantity < 5").select("l_partkey"))


@query("SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 EXCEPT ALL SELECT l_partkey FROM lineitem WHERE l_quantity < 20")
def set_except(spark, d):
    rows = table(spark, d, "lineitem")
    return rows.where("l_quantity > 40").select(F.col("l_partkey").alias("k")).exceptAll(rows.where("l_quantity < 20").select("l_partkey"))


@query("SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")
def set_distinct(spark, d):
    return table(spark, d, "lineitem").select("l_partkey", "l_suppkey").dropDuplicates()
