"""Kernels on a worked trace, on odd keys and under adversarial order."""

import random
import re
from collections import Counter
from dataclasses import replace

import pyarrow as pa
import pytest

from distagg.algebra.fuse import typed
from distagg.algebra.spec import AVG, AVG_PAIRS, BudgetExceeded, top_k, variance
from distagg.sources import text
from distagg.strategies import columns
from distagg.strategies.kernels import BOUNDED, STRATEGIES, run_kernel
from distagg.strategies.meter import Options

SUM = typed("sum", "long")
SCHEMA = pa.schema([("k", pa.string()), ("v", pa.int64())])
KEYS, SLOT = "abacbaac", {"a": 0, "c": 0, "b": 1}
O = Options(chunk_rows=4, slots=2)


def batches(keys, values, slots=None, size=3):
    cols = {"k": pa.array(keys, pa.string())}
    if slots is not None:
        cols["slot"] = pa.array(slots, pa.int32())
    cols["v"] = pa.array(values, pa.int64())
    table = pa.table(cols)
    return table.to_batches(max_chunksize=size)


def run(strategy, keys=KEYS, values=range(1, 9), slot=SLOT, o=O, size=3, spec=SUM):
    slots = [slot[k] for k in keys] if strategy in BOUNDED else None
    out, meter = run_kernel(strategy, replace(spec, arrow=None), o, 1, SCHEMA, batches(list(keys), list(values), slots, size))
    rows = [tuple(r.values()) for b in out for r in b.to_pylist()]
    return rows, meter


TRACE = {
    "sort_full": ([("a", 17), ("b", 7), ("c", 12)], 8),
    "acc_hash_full": ([("a", 17), ("b", 7), ("c", 12)], 3),
    "iter_hash_full": ([("a", 17), ("b", 7), ("c", 12)], 8),
    "sort_chunked": ([("a", 4), ("b", 2), ("c", 4), ("a", 13), ("b", 5), ("c", 8)], 4),
    "acc_hash_bounded": ([("a", 4), ("c", 4), ("a", 13), ("c", 8), ("b", 7)], 2),
    "iter_hash_bounded": ([("a", 4), ("c", 4), ("a", 13), ("c", 8), ("b", 7)], 4),
}


@pytest.mark.parametrize("size", [1, 2, 3, 8])
@pytest.mark.parametrize("strategy", STRATEGIES)
def test_trace(strategy, size):
    rows, meter = run(strategy, size=size)
    expected, peak = TRACE[strategy]
    assert sorted(rows) == sorted(expected) and meter.rows == 8 and meter.partials == len(expected)
    assert meter.peak == peak
    total = {}
    for k, v in rows:
        total[k] = total.get(k, 0) + v
    assert total == {"a": 17, "b": 7, "c": 12}


def test_turns_in_one_slot_are_not_reduced():
    for s in BOUNDED:
        assert run(s, "ab" * 50, [1] * 100, {"a": 0, "b": 0})[1].partials == 100


def test_distinct_keys_and_empty_input():
    for s in STRATEGIES:
        keys = "abcdefgh"
        assert run(s, keys, [1] * 8, {k: i for i, k in enumerate(keys)})[1].partials == 8
        assert run(s, "", [])[0] == []


def test_long_lists_are_cut():
    rows, meter = run("iter_hash_bounded", "a" * 10, [1] * 10, {"a": 0}, replace(O, max_group_rows=4))
    assert [v for _, v in rows] == [4, 4, 2] and meter.peak == 4


def test_budget_between_keys_and_rows():
    o = replace(O, budget_rows=5)
    for s in STRATEGIES:
        if s in ("sort_full", "iter_hash_full"):
            with pytest.raises(BudgetExceeded):
                run(s, o=o)
        else:
            run(s, o=o)


def test_nan_zero_and_null_keys():
    schema = pa.schema([("k", pa.float64()), ("v", pa.int64())])
    nan = float("nan")
    table = pa.table({"k": pa.array([nan, nan, 0.0, -0.0, None, None]), "v": pa.array([1] * 6)})
    for s in ("sort_full", "sort_chunked", "acc_hash_full", "iter_hash_full"):
        out, meter = run_kernel(s, replace(SUM, arrow=None), Options(), 1, schema, table.to_batches())
        assert [r["v"] for b in out for r in b.to_pylist()] == [2, 2, 2] and meter.partials == 3


def test_threads_change_nothing():
    rows, _ = run("sort_chunked", KEYS * 20, range(160), o=replace(O, parallel_chunks=3))
    assert sum(v for _, v in rows) == sum(range(160))


def test_styles_agree():
    rows = [(float(i % 7),) for i in range(50)]
    assert AVG.reduce(rows) == AVG_PAIRS.reduce(rows)
    wrapped = AVG_PAIRS.as_accumulator()
    state = wrapped.init()
    for r in rows:
        state = wrapped.step(state, r)
    assert list(wrapped.final(state)) == AVG.reduce(rows)


def test_top_k_ties_go_to_the_smaller_document():
    assert top_k(3).reduce([(5, 9), (5, 2), (7, 4), (5, 1)]) == [(1, 7, 4), (2, 5, 1), (3, 5, 2)]


@pytest.mark.parametrize("size", [1, 2, 3, 7, 50])
def test_columns_put_out_what_rows_do(size):
    rng = random.Random(size)
    keys = [rng.choice("abcdefg") for _ in range(200)]
    values, slot = [rng.randint(0, 9) for _ in keys], {k: ord(k) % 3 for k in "abcdefg"}
    for s in STRATEGIES:
        o = replace(O, slots=3, max_group_rows=3)
        rows, meter = run(s, keys, values, slot, o, size)
        slots = [slot[k] for k in keys] if s in BOUNDED else None
        out, seen = run_kernel(s, SUM, o, 1, SCHEMA, batches(keys, values, slots, size))
        assert sorted(tuple(r.values()) for b in out for r in b.to_pylist()) == sorted(rows)
        assert (seen.rows, seen.partials) == (meter.rows, meter.partials)


@pytest.mark.parametrize("strategy", STRATEGIES)
@pytest.mark.parametrize("spec,kind", [(top_k(3), "top"), (variance(1), "variance"), (AVG, "avg")])
def test_own_states_by_columns_are_those_by_rows(strategy, spec, kind):
    rng = random.Random(3)
    keys = [rng.choice("abcdefg") for _ in range(300)]
    cols = {"k": pa.array(keys), "slot": pa.array([ord(k) % 3 for k in keys], pa.int32()), "n": pa.array([rng.randint(0, 6) for _ in keys]), "d": pa.array([rng.randint(0, 99) for _ in keys])}
    if kind != "top":
        cols["n"] = pa.array([None if i % 11 == 0 else 1e5 + i % 7 for i in range(300)], pa.float64())
    if strategy not in BOUNDED:
        del cols["slot"]
    state = {"top": [("top", pa.list_(pa.struct([("n", pa.int64()), ("doc_id", pa.int64())])))], "variance": [("n", pa.int64()), ("mean", pa.float64()), ("far", pa.float64())], "avg": [("s", pa.float64()), ("n", pa.int64())]}[kind]
    schema = pa.schema([("k", pa.string()), *state])

    def answer(s):
        merged = {}
        for b in run_kernel(strategy, s, O, 1, schema, pa.table(cols).to_batches(max_chunksize=17))[0]:
            for r in b.to_pylist():
                k, *v = r.values()
                v = tuple([tuple(e.values()) for e in x] if isinstance(x, list) else x for x in v)
                merged[k] = v if k not in merged else spec.as_iterator().combine([merged[k], v])
        return {k: list(spec.final(v)) for k, v in merged.items()}

    by_columns, by_rows = answer(spec), answer(replace(spec, arrow=None, columns=None))
    assert by_columns.keys() == by_rows.keys()
    for k in by_rows:
        assert by_columns[k] == (by_rows[k] if kind == "top" else [pytest.approx(by_rows[k][0], rel=1e-9)])


def test_full_accumulator_tables_grow_in_proportion():
    import time

    def took(n):
        many = [pa.record_batch({"k": pa.array(range(i * 5000, (i + 1) * 5000)), "v": pa.array([1] * 5000)}) for i in range(n)]
        began = time.perf_counter()
        schema = pa.schema([("k", pa.int64()), ("v", pa.int64())])
        assert sum(b.num_rows for b in run_kernel("acc_hash_full", SUM, O, 1, schema, many)[0]) == 5000 * n
        return time.perf_counter() - began

    took(10)
    assert took(160) < 16 * took(40)


@pytest.mark.parametrize("joined", [1, 3, 1000])
@pytest.mark.parametrize("strategy", [*BOUNDED, "sort_streamed"])
def test_small_batches_are_joined(strategy, joined, monkeypatch):
    calls, heads = [], columns._heads
    monkeypatch.setattr(columns, "JOINED_ROWS", joined)
    monkeypatch.setattr(columns, "_heads", lambda *a: calls.append(1) or heads(*a))
    keys = sorted("abcde" * 40) if strategy == "sort_streamed" else "abcde" * 40
    slots = [ord(k) % 2 for k in keys] if strategy in BOUNDED else None
    out, meter = run_kernel(strategy, SUM, O, 1, SCHEMA, batches(list(keys), [1] * 200, slots, 1))
    total = Counter()
    for b in out:
        for r in b.to_pylist():
            total[r["k"]] += r["v"]
    assert total == dict.fromkeys("abcde", 40) and meter.rows == 200
    assert joined < 1000 or len(calls) <= 2  # all 200 batches at once, not one by one


TEXTS = [None, "", "abc", "def abc abc", "1 2", "kKx", "été a", "z", "z", "z zz-z\n", "`a{", "ab" * 30 + " " + "ab" * 30, "\u0307i"]


@pytest.mark.parametrize("piece", [1, 16, 1 << 20])
@pytest.mark.parametrize("kind", [pa.string(), pa.large_string()])
def test_words_are_counted_by_columns(piece, kind, monkeypatch):
    monkeypatch.setattr(text, "PIECE_BYTES", piece)
    batch = pa.record_batch({"doc_id": pa.array([9, *range(len(TEXTS) - 1), None]), "text": pa.array(["cut off", *TEXTS[1:], "y x"], kind)}).slice(1)
    nulls = pa.record_batch({"doc_id": pa.array([50, None, 51]), "text": pa.array([None, None, "b a b"], kind)})
    found = [tuple(r.values()) for b in text._count([batch, batch.slice(0, 0), nulls]) for r in b.to_pylist()]
    docs = [*zip([*range(len(TEXTS) - 1), None], [*TEXTS[1:], "y x"]), (51, "b a b")]
    assert found == [(d, w, n) for d, t in docs for w, n in sorted(Counter(re.findall("[a-z]+", t)).items())]


def test_words_are_counted_without_lambdas(spark):
    docs = spark.createDataFrame([("d", "K\u212a \u0130x A a"), ("e", None), (None, "Ab")], "doc_id string, text string")
    counted = text.doc_words(docs)
    assert "lambda" not in counted._jdf.queryExecution().executedPlan().toString()
    assert sorted(map(str, counted.collect())) == sorted(f"Row(doc_id={d!r}, word={w!r}, n={n})" for d, w, n in [("d", "a", 2), ("d", "i", 1), ("d", "kk", 1), ("d", "x", 1), (None, "ab", 1)])
