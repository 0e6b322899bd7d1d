"""Laws, classification, synthesis, inference, plan shapes and choices."""

from dataclasses import replace
from datetime import timedelta

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from distagg.algebra.fuse import ddl_fields, fuse, typed
from distagg.algebra.laws import check_laws
from distagg.algebra.reducer import NATIVE, FusedAgg, R, classify, infer, reduce_native, reducer_from_sql, run_inferred
from distagg.algebra.spec import AVG, COUNT, MEDIAN, ROUNDED_MEAN, SUM, BudgetExceeded, NotAssociative, NotSplittable, Shape, Spec, top_k
from distagg.apps.page_rank import linked_pages, page_rank, part_supplier_edges, stored
from distagg.apps import summaries
from distagg.apps.summaries import reached
from distagg.apps.word_stats import STATS, numbered, word_reduction_table
from distagg.measure.measures import Reduction, assert_exchanges, exact, exchanges, job_stages, noop, operators, ratios
from distagg.optimizer.chooser import Cluster, History, Stats, adaptive_run, choose_strategy, gather, plan_partitions, should_insert_tree, signature, with_fallback
from distagg.plans import shapes
from distagg.plans.aggregate import Options, StrategyOptions, aggregate_all, aggregate_by, aggregate_whole, first_stage, reduce_by
from distagg.strategies.kernels import STRATEGIES


def test_one_word_in_three_documents():
    assert STATS.reduce([(1,), (2,), (2,)]) == [(3, 2, 5)]


@settings(max_examples=30, deadline=None)
@given(st.lists(st.integers(-50, 50), min_size=3, max_size=30))
def test_laws_hold_for_any_values(values):
    rows = [(float(v), i) for i, v in enumerate(values)]
    for spec in (SUM, COUNT, AVG, top_k(3)):
        assert check_laws(spec, rows, trials=5).ok


def test_broken_laws_are_found():
    rows = [(float(i), i) for i in range(10)]
    nested = Spec("n", ROUNDED_MEAN.state, ROUNDED_MEAN.out, ROUNDED_MEAN.final, initial=ROUNDED_MEAN.initial, combine=ROUNDED_MEAN.combine)
    assert not check_laws(nested, rows).holds["associative"]
    first = Spec("first", "v double", "v double", initial=lambda r: r[0][:1], combine=lambda s: s[0])
    assert not check_laws(first, rows).holds["initial order"]


def test_classification_and_sharing():
    mean = R.record(k=R.key("k"), m=R.agg("sum", "x") / R.agg("count", "x"), s=R.agg("sum", "x"))
    assert classify(mean) is Shape.TREE and len(FusedAgg(mean).calls) == 2
    assert classify(R.record(m=R.agg("median", "x"))) is Shape.ONE_PHASE
    assert classify(R.record(m=R.agg("rounded_mean", "x"))) is Shape.TWO_PHASE
    assert MEDIAN.shape is Shape.ONE_PHASE


def test_fused_states_are_shared():
    spec = fuse([("a", typed("sum", "long"), [0]), ("b", typed("max", "long"), [0]), ("n", COUNT, [])])
    assert spec.reduce([(1,), (4,)]) == [(5, 4, 2)]
    twice = fuse([("a", SUM, [0]), ("b", SUM, [0])])
    assert len(ddl_fields(twice.state)) == 1 and twice.reduce([(1.0,), (2.0,)]) == [(3.0, 3.0)]


def test_inference_rules():
    found = infer([("map", "m", "n"), ("order", "n", True), ("take", 3)])
    assert (found.core, found.args, found.before) == ("top_k", (3, "n", True), [("map", "m", "n")])
    assert infer([("distinct", "x"), ("finish", "k", "size(v)")]).core == "collect_set" and infer([("concat", "x")]).core == "collect_list"
    assert infer([("filter", "x > 1"), ("agg", "sum", "x")]).core == "sum"
    assert infer([("order", "n", True)]) is None and infer([("order", "n", True), ("map", "m", "n"), ("take", 3)]) is None


def test_inferred_chains_run(spark):
    df = spark.createDataFrame([("a", 3, 1), ("a", 5, 2), ("a", 5, 3), ("b", 1, 4)], "k string, n long, doc_id long")
    got = lambda chain, **how: sorted(tuple(r) for r in run_inferred(df, ["k"], chain, **how).collect())
    for s in STRATEGIES:
        assert got([("order", "n", False), ("take", 2)], strategy=s) == [("a", 1, 3, 1), ("a", 2, 5, 2), ("b", 1, 1, 4)]
    assert got([("filter", "n > 1"), ("map", "m", "n * 2"), ("agg", "sum", "m"), ("finish", "w", "v + 1")]) == [("a", 26, 27)]
    assert got([("concat", "n")]) == [("a", [3, 5, 5]), ("b", [1])] and got([("distinct", "n")]) == [("a", [3, 5]), ("b", [1])]
    assert got([("map", "m", "double(n)"), ("agg", "avg_pairs", "m")]) == [("a", 13 / 3), ("b", 1.0)]
    with pytest.raises(NotSplittable):
        run_inferred(df, ["k"], [("order", "n", True)])


def test_all_built_in_states_merge_by_racks(spark):
    df = spark.range(0, 500, 1, 5).select((F.col("id") % 3).alias("k"), (F.col("id") % 17).alias("x"), (F.col("id") * 7 % 23).alias("o"), (F.col("id") % 2 == 0).alias("b"))
    args = {"count_if": ("b",), "bool_and": ("b",), "bool_or": ("b",), "max_by": ("x", "o"), "min_by": ("x", "o")}
    tree = R.record(k=R.key("k"), **{n: R.agg(n, *args.get(n, ("x",))) for n in NATIVE})
    two, three = ([r.asDict() for r in reduce_native(df, ["k"], tree, levels=n).orderBy("k").collect()] for n in (2, 3))
    same = lambda a, b: a == pytest.approx(b) if isinstance(a, float) else a == b
    for a, b in zip(two, three):
        assert all(same(a[n], b[n]) for n in a if n != "approx_median"), (a, b)
    plain = df.groupBy("k").agg(F.stddev_samp("x").alias("s"), F.var_pop("x").alias("v"), F.max("x").alias("m"), F.count_distinct("x").alias("d"), F.bit_xor("x").alias("xor")).orderBy("k").collect()
    for a, p in zip(two, plain):
        assert a["stddev_samp"] == pytest.approx(p["s"]) and a["var_pop"] == pytest.approx(p["v"]) and a["max"] == p["m"] and a["bit_xor"] == p["xor"]
        assert a["theta_distinct"] == a["approx_distinct"] == a["distinct_set"] == p["d"] == 17 and abs(a["approx_median"] - 8) <= 1


def test_traversal_leaves_what_was_reached(spark):
    edges = spark.createDataFrame([("a", "b"), ("b", "a"), ("b", "c"), ("c", "d"), ("x", "y")], "src string, dst string")
    start = spark.createDataFrame([("a",)], "node string")
    found = lambda hops: {tuple(r) for r in reached(edges, start, hops).collect()}
    assert found(1) == {("a", 0), ("b", 1)} and found(9) == {("a", 0), ("b", 1), ("c", 2), ("d", 3)}


def test_long_rank_runs_are_cut(spark, sf):
    pages = stored(linked_pages(part_supplier_edges(spark, sf)), int(spark.conf.get("spark.sql.shuffle.partitions")))
    plain, cut = page_rank(pages, 5), page_rank(pages, 5, cut_every=2)
    assert exchanges(cut) < exchanges(plain)
    rounded = lambda df: df.select("name", F.round("rank", 6))
    assert exact(rounded(plain), rounded(cut))


def test_sql_reducer(spark):
    tree = reducer_from_sql(spark, "k, sum(x) / count(x) AS m", ["k"])
    assert classify(tree) is Shape.TREE
    with pytest.raises(ValueError):
        reducer_from_sql(spark, "frobnicate(x) AS y", ["k"])


def rows_of(spark):
    return spark.range(0, 2000, 1, 8).select((F.col("id") % 7).alias("k"), F.col("id").cast("double").alias("v"))


@pytest.mark.parametrize("tree", ["off", "on", "auto"])
@pytest.mark.parametrize("strategy", STRATEGIES)
def test_all_plans_give_one_answer(spark, strategy, tree):
    df = rows_of(spark)
    plain = df.groupBy("k").agg(F.avg("v").alias("v"))
    for columnar in (True, False):
        o = StrategyOptions(kernel=Options(chunk_rows=100, slots=4), columnar=columnar)
        assert exact(aggregate_by(df, ["k"], AVG, ["v"], strategy=strategy, tree=tree, opts=o), plain)


def test_shapes_in_plans(spark):
    df = rows_of(spark)
    total, n = [F.sum("v").alias("v")], [F.sum("v").alias("v")]
    assert exchanges(shapes.two_phase(df, ["k"], total)) == 1
    assert exchanges(shapes.tree(df, ["k"], total, n)) == 2
    one = shapes.one_phase(df, ["k"], total)
    assert exchanges(one) == 1 and operators(one).index("HashAggregate") < operators(one).index("Exchange")
    assert "SortAggregate" in operators(shapes.one_phase(df, ["k"], [F.max(F.col("v").cast("string")).alias("v")], reducer="sort"))
    assert exchanges(aggregate_by(df, ["k"], AVG, ["v"])) == 1 and exchanges(aggregate_by(df, ["k"], AVG, ["v"], tree="on")) == 2


def test_trees_need_associativity(spark):
    with pytest.raises(NotAssociative):
        aggregate_by(rows_of(spark), ["k"], ROUNDED_MEAN, ["v"], tree="on")
    with pytest.raises(NotSplittable):
        aggregate_by(rows_of(spark), ["k"], MEDIAN, ["v"])
    with pytest.raises(TypeError):
        aggregate_by(spark.sql("SELECT map('a', 1) AS k, 1.0D AS v"), ["k"], AVG, ["v"])


def test_empty_tables(spark):
    none = rows_of(spark).where("k < 0")
    for s in STRATEGIES:
        assert aggregate_by(none, ["k"], AVG, ["v"], strategy=s).count() == 0
    assert reduce_by(none, ["k"], lambda r: [(len(r),)], ["v"], "n long").count() == 0
    assert aggregate_all(none, AVG, ["v"]).count() == 0
    assert aggregate_all(none, AVG, ["v"], opts=StrategyOptions(on_empty="zero")).first()["v"] == 0
    assert aggregate_all(rows_of(spark), AVG, ["v"], fan_in=2).first()["v"] == 999.5


def test_reductions_multiply_to_one_total(spark, sf):
    for r in word_reduction_table(spark, sf).collect():
        sizes = Reduction((r["rows_in"], r["stage1_out"], r["keys_out"]))
        assert abs(sizes.total - sizes.ratios[0] * sizes.ratios[1]) < 1e-6
        assert r["rack_out"] <= r["stage1_out"]


def test_emulation_on_the_known_corpus(spark):
    got = {r["family"]: (r["stage1_out"], r["rack_out"], r["keys_out"]) for r in word_reduction_table(spark, "/root/testdata/sf0.01").collect()}
    assert got == {"full": (114777, 72028, 53962), "chunked": (177036, 72028, 53962), "bounded": (196543, 72028, 53962)}


def test_tiny_splits_combine_by_machine_in_both_variants(spark):
    from distagg.apps.word_stats import merge, partial
    from distagg.plans.shapes import small_splits, split_count

    rows = spark.range(400).selectExpr("concat('w', id % 7) AS word", "id AS n")
    want = sorted(map(tuple, rows.groupBy("word").agg(*partial()).collect()))
    for combine in (False, True):
        got = small_splits(rows, lambda d: d, ["word"], partial(), merge(), splits=32, machines=4, combine=combine)
        assert sorted(map(tuple, got.collect())) == want
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert "Aggregate [_machine" in plan and ("Aggregate [_split" in plan) == combine
    assert split_count(spark, 10 << 40) == 10 << 14 and split_count(spark, 5) == 64 * spark.sparkContext.defaultParallelism


def test_entries_of_top_three_states(spark):
    """Words a b b b b a and a a a a a c in two partitions; states of up to three."""
    from distagg.strategies.emulate import reduction_table

    rows = [(p, i + 1, w) for p, words in enumerate(("abbbba", "aaaaac")) for i, w in enumerate(words)]
    found = reduction_table(spark.createDataFrame(rows, "pid long, seq long, word string"), "word", racks=2, chunk=3, slots=1, most=3).collect()
    got = {r["family"]: (r["rows_in"], r["stage1_out"], r["rack_out"], r["keys_out"]) for r in found}
    # full: a2 b3 | a3 c1; chunks of three: a1 b2 b2 a1 | a3 a2 c1; runs: a1 b3 a1 | a3 c1
    assert got == {"full": (12, 9, 9, 7), "chunked": (12, 12, 9, 7), "bounded": (12, 9, 9, 7)}


def test_top_three_entries_are_of_all_words(spark, sf):
    from distagg.apps.word_top import top3_reduction_table, word_top3_window

    whole, kept = numbered(spark, sf).count(), word_top3_window(spark, sf).count()
    for r in top3_reduction_table(spark, sf).collect():
        assert r["rows_in"] == whole and r["keys_out"] == kept <= r["rack_out"] <= r["stage1_out"]


def test_kernels_put_out_what_the_emulation_says(spark, sf):
    from distagg.measure.queries import kernel_partials

    got = kernel_partials(spark, sf).collect()
    assert len(got) == 6 and {r["family"] for r in got} == {"full", "chunked", "bounded"}
    for r in got:
        assert r["rows"] == r["expected"] > 0


def test_rank_iterations_share_one_exchange_each(spark, sf):
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    was = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        edges = part_supplier_edges(spark, sf)
        pages = stored(linked_pages(edges), n)
        assert exchanges(page_rank(pages, 3)) == 3
        assert_exchanges(page_rank(pages, 3), 3)
        with pytest.raises(AssertionError):
            assert_exchanges(page_rank(pages, 3), 2)
        assert exchanges(page_rank(linked_pages(edges), 3, forget=True)) > 3
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", was)
    total = page_rank(pages, 2).agg(F.sum("rank")).first()[0]
    assert abs(total - pages.count()) < 1e-6
    damped = page_rank(pages, 1, damping=0.85, keep_unlinked=True)
    assert damped.count() == pages.count()


def test_choices():
    s = Stats(rows=1_000_000, keys=1000, partitions=10, largest_rows=100_000, largest_keys=1000, run_share=0.5)
    assert choose_strategy(None, AVG).strategy == "acc_hash_full"
    assert choose_strategy(s, AVG, Cluster(budget_rows=50_000)).strategy == "acc_hash_full"
    assert choose_strategy(s, AVG, Cluster(budget_rows=500)).strategy in ("acc_hash_bounded", "sort_chunked")
    assert choose_strategy(s, MEDIAN).strategy is None
    assert should_insert_tree(s, Cluster(racks=8, rack_uplink=0.1), "acc_hash_full") and not should_insert_tree(s, Cluster(), "acc_hash_full")
    assert plan_partitions(10 << 30, 256 << 20) == 40


def test_fallback_and_history(spark, tmp_path):
    df = rows_of(spark)
    o = StrategyOptions(kernel=Options(budget_rows=50))
    used, n = with_fallback(df, ["k"], AVG, ["v"], ["sort_full", "acc_hash_full"], lambda d: d.count(), o)
    assert (used, n) == ("acc_hash_full", 7)
    with pytest.raises(BudgetExceeded):
        with_fallback(df, ["k"], AVG, ["v"], ["sort_full"], lambda d: d.count(), o)
    h = History(spark, f"file://{tmp_path}/history")
    h.record("w", "sort_full", False, 9.0)
    h.record("w", "acc_hash_full", False, 3.0)
    assert h.advise("w") == ("acc_hash_full", False) and h.advise("other") is None


def test_whole_groups_need_no_partials(spark):
    df = rows_of(spark)
    plain = df.groupBy("k").agg(F.avg("v").alias("v"))
    for s in ("sort_full", "acc_hash_full", "iter_hash_full"):
        whole = aggregate_whole(df, ["k"], AVG, ["v"], strategy=s)
        assert exact(whole, plain) and exchanges(whole) == 1
    with pytest.raises(ValueError):
        aggregate_whole(df, ["k"], AVG, ["v"], strategy="sort_chunked")


def test_results_may_be_cut_off_from_what_follows(spark):
    df = rows_of(spark)
    o = StrategyOptions(pipeline_downstream=False)
    cut = aggregate_by(df, ["k"], AVG, ["v"], opts=o)
    assert exchanges(cut) == 0 and exact(cut, aggregate_by(df, ["k"], AVG, ["v"]))


def test_adaptive_runs_watch_the_first_stage_and_learn(spark, tmp_path):
    df = rows_of(spark)
    plain = df.groupBy("k").agg(F.avg("v").alias("v"))
    found, choice = adaptive_run(df, ["k"], AVG, ["v"])
    assert exact(found, plain) and choice.strategy == "acc_hash_monitored" and "2000 rows became 56 states" in choice.reason
    # a budget of states, or little reduction, ends the full table inside the task
    for kernel in (Options(budget_rows=3, slots=2), Options(watch_rows=10, worth=1e9, slots=2)):
        o = StrategyOptions(kernel=kernel)
        for columnar in (True, False):
            assert exact(adaptive_run(df, ["k"], AVG, ["v"], opts=replace(o, columnar=columnar))[0], plain)
        many = spark.range(0, 100_000, 1, 2).select((F.col("id") % 7).alias("k"), F.lit(1.0).alias("v"))
        meters = first_stage(many, ["k"], ["v"], AVG, "acc_hash_monitored", o, meters=True).agg(F.sum("partials"), F.max("peak")).first()
        assert meters[0] > 14 and meters[1] == 7
    h = History(spark, f"file://{tmp_path}/runs")
    name = signature(AVG, df, ["k"])
    h.record(name, "sort_chunked", True, 0.001)
    h.record(name, "acc_hash_full", False, 9.0)
    found, choice = adaptive_run(df, ["k"], AVG, ["v"], history=h)
    assert exact(found, plain) and (choice.strategy, choice.tree) == ("sort_chunked", True)
    assert h.advise(name) == ("sort_chunked", True)


def test_statistics_are_of_all_rows(spark):
    df = spark.range(0, 30_000, 1, 6).select((F.col("id") % 5000).alias("k"))
    s = gather(df, ["k"])
    assert (s.rows, s.partitions, s.largest_rows, s.largest_keys) == (30_000, 6, 5000, 5000)
    assert 4000 < s.keys < 6500 and s.run_share > 0.9
    one = gather(spark.range(100).select(F.lit(1).alias("k")), ["k"])
    assert one.run_share <= one.partitions / 100 and gather(df.where("k < 0"), ["k"]).rows == 0


def test_stage_costs_come_from_the_status_store(spark):
    total, *stages = job_stages(spark, lambda: noop(rows_of(spark).groupBy("k").agg(F.sum("v"))))
    assert total["tasks"] == sum(s["tasks"] for s in stages) >= 9 and total["shuffle_bytes"] > 0 and 0 < total["map_share"] < 1
    assert ratios({"a": 3.0, "b": 2.0}, {"a": "b", "x": "b"}) == {"a": 1.5}


def test_adversarial_source(spark):
    from distagg.sources.formats import CollidingKeys

    spark.dataSource.register(CollidingKeys)
    df = spark.read.format("colliding_keys").option("rows", 100).option("partitions", 2).load()
    o = StrategyOptions(slot=lambda keys, slots: F.lit(0))
    out = aggregate_by(df, ["key"], COUNT, [], strategy="acc_hash_bounded", opts=o)
    assert {r["key"]: r["n"] for r in out.collect()} == {"a": 50, "b": 50}


@pytest.mark.parametrize("name", ["avg_ship_delay", "avg_ship_delay_native"])
def test_mean_delays_whose_sum_is_no_interval(spark, tmp_path, name):
    spark.sql("SELECT 1L AS o_orderkey, TIMESTAMP_NTZ '0001-01-01' AS o_orderdate, 'x' AS o_orderpriority").write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(60).selectExpr("1L AS l_orderkey", "TIMESTAMP_NTZ '9999-12-31 00:00:01' AS l_shipdate").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert [tuple(r) for r in summaries.QUERIES[name](spark, str(tmp_path)).collect()] == [("x", 3652058 * 86400 + 1.0)]


@pytest.mark.parametrize("columnar", [True, False])
@pytest.mark.parametrize("strategy", STRATEGIES)
def test_mean_intervals_by_all_kernels(spark, strategy, columnar):
    """Negative intervals, nulls and a key of nulls only; far ends of the type add up past it."""
    rows = spark.sql("SELECT k, make_dt_interval(d, 0, 0, s) AS v FROM VALUES (1, 106000000, 0.5), (1, 106000000, 0.5), (1, NULL, 0.0), (2, -3, 0.000001), (2, 0, 0.0), (3, NULL, 0.0) t(k, d, s)").repartition(3)
    got = aggregate_by(rows, ["k"], summaries.AVG_INTERVAL, ["v"], strategy=strategy, tree="on", opts=StrategyOptions(columnar=columnar))
    found = {r["k"]: r["delay"] for r in got.collect()}
    assert found == {1: timedelta(days=106000000, seconds=0.5), 2: timedelta(days=-1.5), 3: None}
