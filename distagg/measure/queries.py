"""Measures and choices as queries."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType

from distagg.algebra.laws import check_laws
from distagg.algebra.spec import AVG, AVG_PAIRS, COUNT, MAX, MIN, ROUNDED_MEAN, SETS, SUM, Spec, top_k, variance
from distagg.apps import page_rank, word_stats
from distagg.apps.word_stats import NUMBERED, SQL, STATS, numbered, per_doc
from distagg.measure.measures import exchanges, iteration_scaling, job_stages, noop
from distagg.optimizer.chooser import Cluster, adaptive_run, choose_strategy, gather
from distagg.plans.aggregate import md5_slot
from distagg.sources.scratch import materialise
from distagg.sources.tables import table
from distagg.strategies.emulate import FAMILY, emitted
from distagg.strategies.kernels import BOUNDED, STRATEGIES, run_kernel
from distagg.strategies.meter import Options

LAWS = (
    ("sum", "associative-decomposable", True), ("min", "associative-decomposable", True), ("max", "associative-decomposable", True),
    ("count", "associative-decomposable", True), ("avg", "associative-decomposable", True), ("avg_pairs", "associative-decomposable", True),
    ("distinct_values", "associative-decomposable", True), ("variance0", "associative-decomposable", True), ("top3", "associative-decomposable", True),
    ("subtract", "associative-decomposable", False), ("rounded_nested", "associative-decomposable", False),
)


def law_table(spark, d):
    """Which laws each declared aggregation keeps on a sample of rows, one of each of 64 hash ranges of the table."""
    lines = table(spark, d, "lineitem").select("l_quantity", "l_orderkey", F.xxhash64("l_orderkey", "l_linenumber").alias("h"))
    sample = lines.groupBy(F.pmod("h", F.lit(64)).alias("range")).agg(F.min(F.struct("h", "l_quantity", "l_orderkey")).alias("r"))
    rows = [(r["q"], r["k"]) for r in sample.select("range", F.col("r.l_quantity").alias("q"), F.col("r.l_orderkey").alias("k")).orderBy("range").collect()]
    subtract = Spec("subtract", "v double", "v double", initial=lambda r: (float(sum(x[0] for x in r)),), combine=lambda s: (s[0][0] - sum(v[0] for v in s[1:]),))
    told = []
    for spec in (SUM, MIN, MAX, COUNT, AVG, AVG_PAIRS, SETS, variance(0), top_k(3), subtract):
        told.append((spec.name, spec.shape.value, check_laws(spec, rows).ok))
    nested = Spec("rounded_nested", ROUNDED_MEAN.state, ROUNDED_MEAN.out, ROUNDED_MEAN.final, initial=ROUNDED_MEAN.initial, combine=ROUNDED_MEAN.combine)
    told.append((nested.name, nested.shape.value, check_laws(nested, rows).ok))
    return spark.createDataFrame(told, "name string, declared string, holds boolean")


def metered(rows, strategy: str, spec: Spec, o: Options):
    """What the kernel reads, puts out and holds at most in each partition number of the rows.

    Rows have pid, word and n and come in the order of their sequence; a task
    runs the kernel once for each partition number it has.
    """
    schema = to_arrow_schema(StructType.fromDDL(f"word string, {spec.state}"))
    bare = Spec(spec.name, spec.state, spec.out, None, init=spec.init, step=spec.step, merge=spec.merge)
    slot = [md5_slot(["word"], o.slots).alias("_slot")] if strategy in BOUNDED else []
    names = ["word", *(["_slot"] if slot else []), "n"]

    def run(batches):
        held: dict[int, list[pa.RecordBatch]] = {}
        for b in batches:
            pid = b.column("pid").to_numpy(zero_copy_only=False)
            for p in sorted(set(pid.tolist())):
                held.setdefault(p, []).append(b.select(names).filter(pa.array(pid == p)))
            for p in sorted(held)[:-1]:
                yield told(p, held.pop(p))
        for p in sorted(held):
            yield told(p, held[p])

    def told(p, batches):
        out, meter = run_kernel(strategy, bare, o, 1, schema, batches)
        for _ in out:
            pass
        return pa.RecordBatch.from_pydict({"pid": [p], "rows": [meter.rows], "partials": [meter.partials], "peak": [meter.peak]})

    placed = rows.select("pid", "seq", "word", *slot, "n").repartition("pid").sortWithinPartitions("pid", "seq")
    return placed.mapInArrow(run, "pid long, rows long, partials long, peak long")


def kernel_partials(spark, d):
    """Records that each kernel puts out and the most it holds, beside what the emulation says it puts out."""
    rows = materialise(numbered(spark, d).select("pid", "seq", "word", "n"), "numbered")
    out = None
    for s in STRATEGIES:
        made = metered(rows, s, STATS, Options(chunk_rows=4096, slots=1024)).agg(F.sum("partials").alias("rows"), F.max("peak").alias("peak"))
        made = made.select(F.lit(s).alias("strategy"), F.lit(FAMILY[s]).alias("family"), "rows", "peak")
        out = made if out is None else out.unionByName(made)
    expected = None
    for f in ("full", "chunked", "bounded"):
        e = emitted(rows, "word", f).agg(F.count(F.lit(1)).alias("expected")).select(F.lit(f).alias("f"), "expected")
        expected = e if expected is None else expected.unionByName(e)
    return out.join(F.broadcast(expected), F.col("family") == F.col("f"), "left").drop("f")


KERNEL_PARTIALS = f"""
WITH r AS ({NUMBERED}),
slotted AS (SELECT pid, seq, word, ('0x' || substr(md5(word), 1, 8))::BIGINT % 1024 AS slot FROM r),
marked AS (SELECT *, lag(word) OVER w AS before, coalesce(lag(word) OVER w <> word, true) AS new FROM slotted WINDOW w AS (PARTITION BY pid, slot ORDER BY seq)),
numbered_runs AS (SELECT *, sum(new::INTEGER) OVER (PARTITION BY pid, slot ORDER BY seq) AS run FROM marked),
runs AS (SELECT pid, slot, run, min(seq) AS first, count(*) AS n FROM numbered_runs GROUP BY ALL),
gone AS (SELECT pid, slot, lead(first) OVER (PARTITION BY pid, slot ORDER BY run) AS seq, n FROM runs),
held AS (  -- rows in the table after each row: those so far, less the runs that have left
  SELECT r.pid, r.seq - sum(coalesce(g.n, 0)) OVER (PARTITION BY r.pid ORDER BY r.seq) AS rows_held
  FROM r LEFT JOIN (SELECT pid, seq, sum(n) AS n FROM gone WHERE seq IS NOT NULL GROUP BY ALL) g USING (pid, seq)),
p AS (SELECT pid, count(*) AS n, count(DISTINCT word) AS d, count(DISTINCT slot) AS s FROM slotted GROUP BY pid),
size AS (SELECT max(n) AS n, max(d) AS d, max(s) AS s FROM p),
made AS (
  SELECT 'full' AS family, count(*) AS rows FROM (SELECT DISTINCT pid, word FROM r)
  UNION ALL SELECT 'chunked', count(*) FROM (SELECT DISTINCT pid, (seq - 1) // 4096, word FROM r)
  UNION ALL SELECT 'bounded', count(*) FROM runs),
k AS (
  SELECT 'sort_full' AS strategy, 'full' AS family, n AS peak FROM size
  UNION ALL SELECT 'sort_chunked', 'chunked', least(n, 4096) FROM size
  UNION ALL SELECT 'acc_hash_full', 'full', d FROM size
  UNION ALL SELECT 'acc_hash_bounded', 'bounded', s FROM size
  UNION ALL SELECT 'iter_hash_full', 'full', n FROM size
  UNION ALL SELECT 'iter_hash_bounded', 'bounded', (SELECT max(rows_held) FROM held)::BIGINT)
SELECT strategy, family, rows, peak, rows AS expected FROM k JOIN made USING (family)"""


def choice_table(spark, d):
    """What the chooser takes for workloads and budgets."""
    s = gather(per_doc(spark, d), ["word"])
    between = (s.largest_rows + s.largest_keys) // 2
    told = []
    for spec in (STATS, top_k(3), AVG_PAIRS):
        for name, budget in (("none", None), ("between", between), ("tiny", 10)):
            c = choose_strategy(s, spec, Cluster(budget_rows=budget))
            told.append((spec.name, name, c.strategy, c.tree, c.shape.value))
    return spark.createDataFrame(told, "aggregation string, budget string, strategy string, tree boolean, shape string")


def adaptive_word_stats(spark, d):
    """Word statistics with strategy and tree decided while they run."""
    return adaptive_run(per_doc(spark, d), ["word"], STATS, ["n"])[0]


def reduction_bytes(spark, d):
    """Uncompressed bytes of records into and out of each stage, and those that cross between two racks."""
    rows = materialise(numbered(spark, d).select("pid", "seq", "word"), "numbered")
    width = F.sum(F.octet_length("word") + 12)
    size_in = rows.agg(width.alias("bytes_in"))
    size_out = rows.select("word").distinct().agg(width.alias("bytes_out"))
    out = None
    for f in ("full", "chunked", "bounded"):
        e = emitted(rows, "word", f)
        first = e.agg(width.alias("stage1_bytes"))
        rack = e.select(F.pmod("pid", F.lit(2)).alias("rack"), "word").distinct().agg(width.alias("rack_bytes"))
        one = size_in.crossJoin(first).crossJoin(rack).crossJoin(size_out).select(F.lit(f).alias("family"), "*")
        out = one if out is None else out.unionByName(one)
    half = lambda c: F.round(F.col(c) / 2, 1)  # noqa: E731  of two racks, half of what moves leaves its rack
    return out.select("*", half("stage1_bytes").alias("crossing"), half("rack_bytes").alias("crossing_with_tree"))


REDUCTION_BYTES = f"""
WITH r AS ({NUMBERED}),
slotted AS (SELECT pid, seq, word, ('0x' || substr(md5(word), 1, 8))::BIGINT % 1024 AS slot FROM r),
marked AS (SELECT pid, word, lag(word) OVER (PARTITION BY pid, slot ORDER BY seq) AS before FROM slotted),
e AS (
  SELECT 'full' AS family, pid, word FROM (SELECT DISTINCT pid, word FROM r)
  UNION ALL SELECT 'chunked', pid, word FROM (SELECT DISTINCT pid, (seq - 1) // 4096, word FROM r)
  UNION ALL SELECT 'bounded', pid, word FROM marked WHERE before IS NULL OR before <> word),
s AS (SELECT family, sum(strlen(word) + 12)::BIGINT AS stage1_bytes FROM e GROUP BY family),
k AS (SELECT family, sum(strlen(word) + 12)::BIGINT AS rack_bytes FROM (SELECT DISTINCT family, pid % 2, word FROM e) GROUP BY family)
SELECT family, (SELECT sum(strlen(word) + 12)::BIGINT FROM r) AS bytes_in, stage1_bytes, rack_bytes,
  (SELECT sum(strlen(word) + 12)::BIGINT FROM (SELECT DISTINCT word FROM r)) AS bytes_out,
  round(stage1_bytes / 2, 1) AS crossing, round(rack_bytes / 2, 1) AS crossing_with_tree
FROM s JOIN k USING (family)"""


def stage_costs(spark, d):
    """Tasks, exchanges, shuffled bytes and the share of the map stage in the run time of each W1 plan."""
    names = ["word_stats", "word_stats_noagg_hash", "word_stats_split_i", "word_stats_split_ii", "word_stats_whole_sort_full", "word_stats_whole_acc_hash_full"]
    names += [f"word_stats_{s}{t}" for s in STRATEGIES for t in ("", "_tree")]
    told = []
    for name in names:
        plan = word_stats.QUERIES[name](spark, d)
        total = job_stages(spark, lambda plan=plan: noop(plan))[0]
        told.append((name, exchanges(plan), total["tasks"], total["shuffle_bytes"], round(total["map_share"], 3)))
    return spark.createDataFrame(told, "plan string, exchanges int, tasks int, shuffle_bytes long, map_share double")


def iteration_costs(spark, d):
    """Shuffled bytes and tasks of three iterations against one, over pages stored beforehand, for each strategy."""
    pages = page_rank.stored(page_rank.linked_pages(page_rank.part_supplier_edges(spark, d)), int(spark.conf.get("spark.sql.shuffle.partitions")))
    told = []
    for s in (None, *STRATEGIES):
        one, three = (job_stages(spark, lambda n=n, s=s: noop(page_rank.page_rank(pages, n, strategy=s)))[0] for n in (1, 3))
        told.append((s or "native", one["tasks"], three["tasks"], one["shuffle_bytes"], three["shuffle_bytes"], round(iteration_scaling(one["seconds"], three["seconds"], 3), 3)))
    return spark.createDataFrame(told, "strategy string, tasks_one int, tasks_three int, bytes_one long, bytes_three long, time_ratio double")


QUERIES = {f.__name__: f for f in (law_table, kernel_partials, choice_table, adaptive_word_stats, reduction_bytes, stage_costs, iteration_costs)}
ORACLE = {
    "adaptive_word_stats": SQL, "kernel_partials": KERNEL_PARTIALS, "reduction_bytes": REDUCTION_BYTES,
    "law_table": "SELECT * FROM (VALUES " + ", ".join(f"('{n}', '{s}', {str(ok).lower()})" for n, s, ok in LAWS) + ") t(name, declared, holds)",
}
