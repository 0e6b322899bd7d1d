"""Functions over values: strings, dates, numbers, arrays, maps, JSON, links, UDFs."""

from __future__ import annotations

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import functions as F

from distagg.sources.tables import table
from distagg.sources.text import tokens

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str):
    def keep(fn):
        QUERIES[fn.__name__], ORACLE[fn.__name__] = fn, sql
        return fn

    return keep


@query("""SELECT doc_id, lower(substr(text, 1, 20)) AS head, len(string_split(text, ' ')) AS pieces, md5(text) AS digest, trim(lang) || '-' || source AS tag, levenshtein(lang, source) AS apart FROM documents""")
def fn_string(spark, d):
    return table(spark, d, "documents").select("doc_id", F.lower(F.substring("text", 1, 20)).alias("head"), F.size(F.split("text", " ")).cast("long").alias("pieces"), F.md5("text").alias("digest"), F.concat_ws("-", F.trim("lang"), "source").alias("tag"), F.levenshtein("lang", "source").cast("long").alias("apart"))


@query("""SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days,
  (o_orderdate + INTERVAL 3 MONTH)::DATE AS later, extract(year FROM o_orderdate) AS y, extract(quarter FROM o_orderdate) AS q FROM orders""")
def fn_date(spark, d):
    day = F.col("o_orderdate").cast("date")
    return table(spark, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("month"), F.datediff(day, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.add_months(day, 3).alias("later"), F.year(day).cast("long").alias("y"), F.quarter(day).cast("long").alias("q"))


@query("""SELECT p_partkey, round(sqrt(p_retailprice), 6) AS r, p_partkey % 7 AS m, round(ln(p_retailprice), 6) AS l, least(10, floor((p_retailprice - 900) / 120) + 1)::BIGINT AS bucket FROM part""")
def fn_math(spark, d):
    return table(spark, d, "part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 6).alias("r"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.round(F.log("p_retailprice"), 6).alias("l"), F.least(F.lit(10), F.floor((F.col("p_retailprice") - 900) / 120) + 1).cast("long").alias("bucket"))


@query("""SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm,
  round(list_max(embedding)::DOUBLE, 6) AS top, len(embedding[1:8]) AS part FROM embeddings""")
def fn_array(spark, d):
    x = F.col("embedding").cast("array<double>")
    return table(spark, d, "embeddings").select("vec_id", F.size(F.filter(x, lambda v: v > 0)).cast("long").alias("positive"), F.round(F.aggregate(x, F.lit(0.0), lambda s, v: s + v * v), 6).alias("norm"), F.round(F.array_max(x), 6).alias("top"), F.size(F.slice(x, 1, 8)).cast("long").alias("part"))


@query("""SELECT user_id, event_type AS k, count(*) * 2 AS v FROM events GROUP BY ALL""")
def fn_map(spark, d):
    """Counts of a user as a map, its values changed, flattened again."""
    each = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    maps = each.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.explode(F.transform_values("m", lambda _, v: v * 2)).alias("k", "v"))


@query("SELECT event_id, (props->>'k')::BIGINT AS k FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k long").k.alias("k"))


@query("""SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS class, coalesce(nullif(c_mktsegment, 'BUILDING'), '-') AS seg,
  CASE WHEN c_nationkey = 0 THEN NULL ELSE round(c_acctbal / c_nationkey, 8) END AS share FROM customer""")
def fn_conditional(spark, d):
    grade = F.when(F.col("c_acctbal") < 0, "debt").when(F.col("c_acctbal") < 5000, "some").otherwise("much")
    return table(spark, d, "customer").select("c_custkey", grade.alias("class"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("-")).alias("seg"), F.round(F.try_divide("c_acctbal", "c_nationkey"), 8).alias("share"))


@query("""SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, len(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS links FROM pages""")
def fn_links(spark, d):
    return table(spark, d, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"))


TOKENS = "SELECT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+', 0)) AS word FROM documents"


@query(TOKENS)
def tokens_exploded(spark, d):
    return tokens(table(spark, d, "documents"))


@query(TOKENS)
def tokens_udtf(spark, d):
    """The same as a table function beside each row."""
    import re

    from pyspark.sql.functions import udtf

    @udtf(returnType="word string")
    class Words:
        def eval(self, text: str):
            for w in re.findall("[a-z]+", (text or "").lower()):
                yield (w,)

    spark.udtf.register("distagg_words", Words)
    table(spark, d, "documents").select("doc_id", "text").createOrReplaceTempView("distagg_docs")
    return spark.sql("SELECT doc_id, word FROM distagg_docs, LATERAL distagg_words(text)")


@query("SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 6) AS v FROM lineitem")
def udf_scalar(spark, d):
    """A vectorised function over Arrow arrays."""
    @F.arrow_udf("double")
    def net(price: pa.Array, discount: pa.Array) -> pa.Array:
        return pc.multiply(price, pc.subtract(1.0, discount))

    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(net("l_extendedprice", "l_discount"), 6).alias("v"))


@query("SELECT l_suppkey, round(sum(l_quantity * l_quantity), 4) AS v FROM lineitem GROUP BY 1")
def udaf_grouped(spark, d):
    """A grouped aggregate in Python has no partials: all rows are moved."""
    @F.pandas_udf("double")
    def squares(q: pd.Series) -> float:
        return float((q * q).sum())

    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.round(squares("l_quantity"), 4).alias("v"))


@query("SELECT l_suppkey, round(sum(l_quantity * l_quantity), 4) AS v FROM lineitem GROUP BY 1")
def udaf_partial(spark, d):
    """The same function with a declared split: only partial states are moved."""
    from distagg.algebra.spec import Spec
    from distagg.plans.aggregate import aggregate_by

    squares = Spec("squares", "v double", "v double", init=lambda: (0.0,), step=lambda s, r: (s[0] + r[0] * r[0],), merge=lambda a, b: (a[0] + b[0],))
    return aggregate_by(table(spark, d, "lineitem"), ["l_suppkey"], squares, ["l_quantity"]).select("l_suppkey", F.round("v", 4).alias("v"))


@query("SELECT o_custkey, o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def udaf_flatmap(spark, d):
    """Any number of rows per group: orders above their customer's mean."""
    from distagg.plans.aggregate import reduce_by

    def above(rows):
        mean = sum(p for _, p in rows) / len(rows)
        return [(k,) for k, p in rows if p > mean]

    return reduce_by(table(spark, d, "orders"), ["o_custkey"], above, ["o_orderkey", "o_totalprice"], "o_orderkey long")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def udf_cogroup(spark, d):
    """Two inputs grouped alike and handed over together."""
    def both(left: pa.Table, right: pa.Table) -> pa.Table:
        return pa.table({"c_custkey": left.column("c_custkey"), "n": pa.array([right.num_rows] * left.num_rows, pa.int64())})

    c = table(spark, d, "customer").select("c_custkey")
    o = table(spark, d, "orders").select("o_custkey")
    return c.groupBy("c_custkey").cogroup(o.groupBy("o_custkey")).applyInArrow(both, "c_custkey long, n long")
