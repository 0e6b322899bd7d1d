"""Averages in every programming style, spreads, and other grouped summaries."""

from __future__ import annotations

from datetime import timedelta

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.algebra.columns import Columns, reduced
from distagg.algebra.fuse import fuse
from distagg.algebra.reducer import R, reduce_native, reducer_from_sql
from distagg.algebra.spec import AVG, AVG_PAIRS, COUNT, MEDIAN, MODE, ROUNDED_MEAN, SUM, associative_decomposable, variance
from distagg.plans.aggregate import aggregate_all, aggregate_by, reduce_by
from distagg.plans.shapes import one_phase
from distagg.sources.scratch import materialise
from distagg.sources.tables import table


def _lines(spark, sf_dir, *columns):
    return table(spark, sf_dir, "lineitem").select(*columns)


def _supplier_lines(spark, sf_dir):
    return _lines(spark, sf_dir, "l_suppkey", F.col("l_linenumber").cast("double").alias("x"))


def _rounded(df):
    return df.select("l_suppkey", F.round("v", 10).alias("v"))


def avg_untyped(spark, sf_dir):
    """The plain way: values come as an untyped list and the function casts."""

    def mean(rows):
        values = [float(str(r[0])) for r in rows if r[0] is not None]
        return [(sum(values) / len(values),)] if values else []

    return _rounded(reduce_by(_supplier_lines(spark, sf_dir), ["l_suppkey"], mean, ["x"], "v double"))


def avg_iterator_pair(spark, sf_dir):
    """Iterator style: a sequence of rows to a (sum, count) pair."""
    return _rounded(aggregate_by(_supplier_lines(spark, sf_dir), ["l_suppkey"], AVG_PAIRS, ["x"], strategy="sort_full"))


def avg_accumulator_pair(spark, sf_dir):
    """Accumulator style: a state, a step and a merge."""
    return _rounded(aggregate_by(_supplier_lines(spark, sf_dir), ["l_suppkey"], AVG, ["x"], strategy="acc_hash_full"))


def avg_wrapped_iterator(spark, sf_dir):
    """An iterator behind an accumulator: one state and one merge for each row."""
    return _rounded(aggregate_by(_supplier_lines(spark, sf_dir), ["l_suppkey"], AVG_PAIRS.as_accumulator(), ["x"], strategy="acc_hash_full"))


def avg_automatic(spark, sf_dir):
    """sum / count, split from the expression alone."""
    tree = R.record(l_suppkey=R.key("l_suppkey"), v=R.agg("sum", "x") / R.agg("count", "x"))
    return _rounded(reduce_native(_supplier_lines(spark, sf_dir), ["l_suppkey"], tree))


def avg_from_sql(spark, sf_dir):
    """The same reducer given as SQL text."""
    tree = reducer_from_sql(spark, "l_suppkey, sum(x) / count(x) AS v", ["l_suppkey"])
    return _rounded(reduce_native(_supplier_lines(spark, sf_dir), ["l_suppkey"], tree, levels=3))


DAY, MICRO = timedelta(days=1), timedelta(microseconds=1)


def _carried(days, rest, n):
    """A (days, rest, count) state whose rest is less than a day; a total alone overflows an interval."""
    more = rest // DAY
    return days + more, rest - more * DAY, n


def _more(state, row):
    """One more interval in a state."""
    return state if row[0] is None else _carried(state[0], state[1] + row[0], state[2] + 1)


def _mean_interval(state):
    """Total over count, to the nearest microsecond (ties to even)."""
    days, rest, n = state
    if not n:
        return [(None,)]
    micros, left = divmod(days * (DAY // MICRO) + rest // MICRO, n)
    return [((micros + (2 * left + micros % 2 > n)) * MICRO,)]


def _interval_sums(starts, rows, days, rest, n):
    """States of groups from days, microseconds and counts of their rows or states."""
    days, rest, n = (reduced("sum", starts, rows, pa.array(c)).to_numpy() for c in (days, rest, n))
    more, rest = np.divmod(rest, DAY // MICRO)
    return [pa.array(days + more), pa.array(rest).cast(pa.duration("us")), pa.array(n)]


def _interval_rows(starts, rows, args):
    micros = pc.fill_null(args[0].cast(pa.int64()), 0).to_numpy()
    return _interval_sums(starts, rows, *np.divmod(micros, DAY // MICRO), args[0].is_valid().to_numpy(zero_copy_only=False).astype(np.int64))


def _interval_states(starts, rows, states):
    return _interval_sums(starts, rows, *(c.cast(pa.int64()).to_numpy() for c in states))


AVG_INTERVAL = associative_decomposable(
    name="avg_interval", state="days long, rest interval day to second, n long", out="delay interval day to second",
    init=lambda: (0, timedelta(0), 0), step=_more, merge=lambda a, b: _carried(a[0] + b[0], a[1] + b[1], a[2] + b[2]),
    final=_mean_interval, columns=Columns(_interval_rows, _interval_states),
)
SECONDS = "CAST(CAST(delay AS INTERVAL SECOND) AS DECIMAL(19, 6))"  # whole numbers of days times 86400 overflow


def _delays(spark, sf_dir):
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_orderpriority")
    lines = _lines(spark, sf_dir, "l_orderkey", "l_shipdate").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return lines.select("o_orderpriority", (F.col("l_shipdate") - F.col("o_orderdate")).alias("delay"))


def avg_ship_delay(spark, sf_dir):
    """Mean time from order to shipping by priority: an accumulator over an interval type."""
    mean = aggregate_by(_delays(spark, sf_dir), ["o_orderpriority"], AVG_INTERVAL, ["delay"], strategy="acc_hash_full", tree="on")
    return mean.select("o_orderpriority", F.round(F.expr(SECONDS).cast("double"), 2).alias("seconds"))


def avg_ship_delay_native(spark, sf_dir):
    """The same by Catalyst's average, of exact seconds: its sum of intervals overflows at some million rows a group."""
    mean = _delays(spark, sf_dir).groupBy("o_orderpriority").agg(F.avg(F.expr(SECONDS)).alias("seconds"))
    return mean.select("o_orderpriority", F.round(F.col("seconds").cast("double"), 2).alias("seconds"))


def stddev_synth(spark, sf_dir):
    """Deviation from sums of values and of squares, split by itself."""
    tree = R.record(
        l_returnflag=R.key("l_returnflag"), l_linestatus=R.key("l_linestatus"),
        v=R.call("sqrt", lambda s, q, n: F.sqrt(q / n - (s / n) * (s / n)), R.agg("sum", "l_extendedprice"), R.agg("sumsq", "l_extendedprice"), R.agg("count", "l_extendedprice")),
    )
    rows = _lines(spark, sf_dir, "l_returnflag", "l_linestatus", "l_extendedprice")
    return reduce_native(rows, ["l_returnflag", "l_linestatus"], tree).withColumn("v", F.round("v", 4))


def stddev_sample_kernel(spark, sf_dir):
    """The sample form by a kernel with an accumulator."""
    rows = _lines(spark, sf_dir, "l_returnflag", "l_quantity")
    out = aggregate_by(rows, ["l_returnflag"], variance(1), ["l_quantity"], strategy="acc_hash_bounded")
    return out.select("l_returnflag", F.round(F.sqrt("v"), 6).alias("v"))


def synth_sum_count(spark, sf_dir):
    """record(key, sum, count) from two aggregations and one buffer."""
    both = fuse([("total", SUM, [0]), ("n", COUNT, [])])
    out = aggregate_by(_lines(spark, sf_dir, "l_partkey", "l_quantity"), ["l_partkey"], both, ["l_quantity"], strategy="sort_chunked")
    return out.withColumn("total", F.round("total", 2))


def avg_balance_by_nation(spark, sf_dir):
    """Mean balance of the customers of each nation."""
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    customers = table(spark, sf_dir, "customer").select("c_nationkey", "c_acctbal")
    each = customers.groupBy("c_nationkey").agg(F.avg("c_acctbal").alias("v"))
    return each.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("n_name", F.round("v", 4).alias("v"))


def agg_after_join(spark, sf_dir):
    """Aggregation over what a join has put out."""
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    met = _lines(spark, sf_dir, "l_partkey", "l_quantity").join(part, F.col("l_partkey") == F.col("p_partkey"))
    return met.groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.max("l_quantity").alias("most"))


def agg_of_agg(spark, sf_dir):
    """Totals of orders, then statistics of customers over them."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    total = _lines(spark, sf_dir, "l_orderkey", "l_quantity").groupBy("l_orderkey").agg(F.sum("l_quantity").alias("t"))
    met = total.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return met.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("orders"), F.max("t").alias("most"), F.round(F.avg("t"), 4).alias("mean"))


def sparse_matmul(spark, sf_dir):
    """Part x supplier quantities times supplier x nation indicators."""
    a = _lines(spark, sf_dir, F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("k"), F.col("l_quantity").alias("v"))
    a = a.groupBy("i", "k").agg(F.sum("v").alias("v"))
    b = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("k"), F.col("s_nationkey").alias("j"), F.lit(1.0).alias("w"))
    return a.join(b, "k").groupBy("i", "j").agg(F.round(F.sum(F.col("v") * F.col("w")), 2).alias("v"))


def reached(edges: DataFrame, start: DataFrame, hops: int) -> DataFrame:
    """(node, dist) of what lies within some links of the start nodes.

    A hop groups the links of the frontier by their target; what was reached
    before leaves the frontier, and an empty one ends it.
    """
    found = front = materialise(start.select("node", F.lit(0).alias("dist")).distinct(), "reached")
    for hop in range(1, hops + 1):
        met = edges.join(front.select(F.col("node").alias("src")), "src").groupBy(F.col("dst").alias("node")).agg(F.lit(hop).alias("dist"))
        front = materialise(met.join(found.select("node"), "node", "left_anti"), "frontier")
        if front.isEmpty():
            break
        found = found.unionByName(front)
    return found


def _hops(hops: int):
    def query(spark, sf_dir):
        from distagg.apps.page_rank import part_supplier_edges

        edges = materialise(part_supplier_edges(spark, sf_dir), "edges") if hops > 1 else part_supplier_edges(spark, sf_dir)
        return reached(edges, spark.createDataFrame([("p1",)], "node string"), hops)

    return query


bfs_2hop = _hops(2)  # nodes within two links of part 1, with their distance
bfs_4hop = _hops(4)


def holistic_median(spark, sf_dir):
    """A reducer without partial states: raw rows cross the shuffle."""
    out = reduce_by(_lines(spark, sf_dir, "l_suppkey", "l_quantity"), ["l_suppkey"], lambda rows: MEDIAN.reduce(rows), ["l_quantity"], "v double")
    return out


def holistic_mode(spark, sf_dir):
    """The most frequent value, the smallest of equal ones, by a plain reducer."""
    rows = _lines(spark, sf_dir, "l_suppkey", "l_quantity")
    return reduce_by(rows, ["l_suppkey"], lambda rows: MODE.reduce(rows), ["l_quantity"], "v double")


def holistic_native(spark, sf_dir):
    """Exact median and mode by Catalyst, in one phase."""
    both = [F.percentile("l_quantity", F.lit(0.5)).alias("middle"), F.mode("l_quantity", True).alias("usual")]
    return one_phase(_lines(spark, sf_dir, "l_suppkey", "l_quantity"), ["l_suppkey"], both)


def two_level_only(spark, sf_dir):
    """An aggregation that splits but whose merge may happen once only."""
    out = aggregate_by(_lines(spark, sf_dir, "l_suppkey", "l_quantity"), ["l_suppkey"], ROUNDED_MEAN, ["l_quantity"], strategy="iter_hash_full")
    return out


def ungrouped_average(spark, sf_dir):
    """The whole table as one group, merged level by level."""
    return aggregate_all(_lines(spark, sf_dir, "l_quantity"), AVG, ["l_quantity"]).select(F.round("v", 6).alias("v"))


def sql_grouped_map(spark, sf_dir):
    """The SQL form: a registered user aggregate over a registered user function, grouped by key."""

    @F.pandas_udf("double")
    def net(price: pd.Series, discount: pd.Series) -> pd.Series:
        return price * (1 - discount)

    @F.pandas_udf("double")
    def total(v: pd.Series) -> float:
        return float(v.sum())

    spark.udf.register("distagg_net", net)
    spark.udf.register("distagg_total", total)
    _lines(spark, sf_dir, "l_partkey", "l_extendedprice", "l_discount").createOrReplaceTempView("distagg_lines")
    mapped = "SELECT l_partkey % 100 AS k, distagg_net(l_extendedprice, l_discount) AS v FROM distagg_lines"
    return spark.sql(f"SELECT k, round(distagg_total(v), 4) AS v FROM ({mapped}) GROUP BY k")


AVERAGE = "SELECT l_suppkey, round(avg(l_linenumber), 10) AS v FROM lineitem GROUP BY l_suppkey"
G1 = "SELECT 'p' || l_partkey AS src, 's' || l_suppkey AS dst FROM lineitem UNION SELECT 's' || l_suppkey, 'p' || l_partkey FROM lineitem"
MODES = "SELECT l_suppkey, l_quantity, row_number() OVER (PARTITION BY l_suppkey ORDER BY count(*) DESC, l_quantity) AS nth FROM lineitem GROUP BY 1, 2"
DELAYS = "SELECT o_orderpriority, round(avg(epoch(l_shipdate) - epoch(o_orderdate)), 2) AS seconds FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1"


def hops_sql(hops: int) -> str:
    """The nodes within some links of part 1, by a chain of common table expressions."""
    steps = [f"e AS MATERIALIZED ({G1})", "h0 AS (SELECT 'p1' AS node)"]
    steps += [f"h{i} AS MATERIALIZED (SELECT DISTINCT dst AS node FROM e JOIN h{i - 1} ON src = node)" for i in range(1, hops + 1)]
    every = " UNION ALL ".join(f"SELECT node, {i} AS dist FROM h{i}" for i in range(hops + 1))
    return f"WITH {', '.join(steps)} SELECT node, min(dist)::INTEGER AS dist FROM ({every}) GROUP BY node"


ORACLE = dict.fromkeys(("avg_untyped", "avg_iterator_pair", "avg_accumulator_pair", "avg_wrapped_iterator", "avg_automatic", "avg_from_sql"), AVERAGE) | {
    "holistic_mode": f"SELECT l_suppkey, l_quantity AS v FROM ({MODES}) WHERE nth = 1",
    "avg_ship_delay_native": DELAYS, "avg_ship_delay": DELAYS,
    "stddev_synth": "SELECT l_returnflag, l_linestatus, round(stddev_pop(l_extendedprice), 4) AS v FROM lineitem GROUP BY ALL",
    "stddev_sample_kernel": "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS v FROM lineitem GROUP BY ALL",
    "synth_sum_count": "SELECT l_partkey, round(sum(l_quantity), 2) AS total, count(*) AS n FROM lineitem GROUP BY ALL",
    "avg_balance_by_nation": "SELECT n_name, round(avg(c_acctbal), 4) AS v FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "agg_after_join": "SELECT p_brand, p_type, count(*) AS n, round(sum(l_quantity), 2) AS q, max(l_quantity) AS most FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL",
    "agg_of_agg": """SELECT o_custkey, count(*) AS orders, max(t) AS most, round(avg(t), 4) AS mean FROM (
        SELECT l_orderkey, sum(l_quantity) AS t FROM lineitem GROUP BY 1) JOIN orders ON l_orderkey = o_orderkey GROUP BY 1""",
    "sparse_matmul": "SELECT l_partkey AS i, s_nationkey AS j, round(sum(l_quantity), 2) AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL",
    "bfs_2hop": hops_sql(2), "bfs_4hop": hops_sql(4),
    "holistic_median": "SELECT l_suppkey, median(l_quantity) AS v FROM lineitem GROUP BY 1",
    "holistic_native": f"SELECT a.l_suppkey, median(a.l_quantity) AS middle, any_value(m.l_quantity) AS usual FROM lineitem a JOIN (SELECT * FROM ({MODES}) WHERE nth = 1) m ON a.l_suppkey = m.l_suppkey GROUP BY 1",
    "two_level_only": "SELECT l_suppkey, round_even(avg(l_quantity), 0)::BIGINT AS v FROM lineitem GROUP BY 1",
    "ungrouped_average": "SELECT round(avg(l_quantity), 6) AS v FROM lineitem",
    "sql_grouped_map": "SELECT l_partkey % 100 AS k, round(sum(l_extendedprice * (1 - l_discount)), 4) AS v FROM lineitem GROUP BY 1",
}
QUERIES = {name: globals()[name] for name in ORACLE}
