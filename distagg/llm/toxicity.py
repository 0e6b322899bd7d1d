"""A counterfactual-regularised classifier of toxic texts.

Features are presence of words and of word beginnings, by hash.  All of them are
counted over all labelled learnable rows of both classes; those whose rates differ
by ``CLEAR`` standard errors, at most the ``FEATURES`` that do so most, become the
features of a logistic model, identity terms always among them.  The model is fitted on a bounded sample of labelled
rows (``sample`` a class).  Each sample row has counterfactuals: an identity
term in it is swapped for others of its kind, or, where it has none, a neutral
mention is put in; the squared change of its score is a part of the loss.  A
mention of a group by itself so moves no score.

Defined cases: null or empty texts get the score of the bias alone; rows with a
null id count as learnable and have no label; labels that are null are not
learnt, several labels of one id give their largest; without both classes every
score is 0; an empty table gives an empty result; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.sources.scratch import broadcast_if_small, materialise

U = np.uint64
BEGINNING = 5
FEATURES, SAMPLE = 1_500, 2_500
CLEAR = 3.0  # standard errors by which a feature's rates have to differ
REJECT = 0.7
# Identity terms by kind; a term is swapped for the others of its kind.
IDENTITY = (
    ("women", "men", "girls", "boys", "frauen", "femmes", "hommes", "mujeres", "hombres"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist"),
    ("black", "white", "asian", "latino", "african", "european"),
    ("gay", "straight", "lesbian", "transgender", "bisexual", "heterosexual"),
    ("immigrant", "refugee", "foreigner", "citizen"),
    ("disabled", "deaf", "blind", "elderly", "young"),
)


def features(column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Text numbers and feature hashes of all words and beginnings of a column."""
    data, offsets = textvec.flat(column)
    for lo, hi in textvec.slices(offsets):
        part, ends = textvec.lower_ascii(data[offsets[lo] : offsets[hi]]), offsets[lo : hi + 1] - offsets[lo]
        starts, stops, first = textvec.spans(part, ends, lambda d: ((d >= 97) & (d <= 122)) | (d >= 128))
        text = np.repeat(np.arange(lo, hi), np.diff(first))
        ranges = textvec.Ranges(part)
        long = stops - starts > BEGINNING
        heads = ranges.hash(starts[long], starts[long] + BEGINNING) ^ U(0xA5A5A5A5A5A5A5A5)
        yield np.concatenate([text, text[long]]), np.concatenate([ranges.hash(starts, stops), heads])


def term_features(word: str) -> list[int]:
    """Feature hashes of one word."""
    return [int(h) for _, found in features(pa.array([word])) for h in found]


HELD = 400_000


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """How many clean and toxic texts have each feature, told whenever many are held."""
    kept: list[tuple[np.ndarray, np.ndarray]] = []

    def told() -> pa.RecordBatch:
        h, toxic = (np.concatenate(x) for x in zip(*kept))
        kept.clear()
        order = np.argsort(h, kind="stable")
        h, toxic = h[order], toxic[order]
        starts = np.flatnonzero(np.append(True, h[1:] != h[:-1]))
        texts, bad = np.diff(np.append(starts, len(h))), np.add.reduceat(toxic.astype(np.int64), starts)
        return pa.RecordBatch.from_arrays([pa.array(h[starts].view(np.int64)), pa.array(texts - bad), pa.array(bad)], ["feature", "clean", "toxic"])

    for batch in textvec.portions(batches):
        toxic = batch.column("toxic").to_numpy(zero_copy_only=False) == 1
        for text, h in features(batch.column("text")):
            order = np.lexsort((text, h))
            text, h = text[order], h[order]
            new = np.ones(len(h), bool)
            new[1:] = (h[1:] != h[:-1]) | (text[1:] != text[:-1])
            if new.any():
                kept.append((h[new], toxic[text[new]]))
            if sum(len(h) for h, _ in kept) > HELD:
                yield told()
    if kept:
        yield told()


def _hits(column: pa.Array, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, place in ``wanted``) of a column, by text."""
    texts, places = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    if len(wanted):
        for text, h in features(column):
            at = np.minimum(np.searchsorted(wanted, h), len(wanted) - 1)
            hit = wanted[at] == h
            code = np.unique(text[hit] * len(wanted) + at[hit])
            texts.append(code // len(wanted))
            places.append(code % len(wanted))
    return np.concatenate(texts), np.concatenate(places)


def _present(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            text, place = _hits(batch.column("text"), shared.value)
            ends = np.searchsorted(text, np.arange(batch.num_rows + 1)).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(place.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), lists], ["doc_id", "toxic", "present"])

    return textvec.lean(run)


def _swaps(wanted: np.ndarray) -> list[list[np.ndarray]]:
    """For each kind, the places of each term's features."""
    where = {int(h): i for i, h in enumerate(wanted)}
    return [[np.array([where[h] for h in term_features(t) if h in where], np.int64) for t in kind] for kind in IDENTITY]


def _counterfactuals(x: np.ndarray, kinds: list[list[np.ndarray]], seed: int) -> np.ndarray:
    """The rows with identity terms swapped, or with one mention put in."""
    rng, out = np.random.default_rng(seed), x.copy()
    for row in out:
        found = [(k, t) for k, kind in enumerate(kinds) for t, at in enumerate(kind) if len(at) and row[at].all()]
        for k, t in found:
            row[kinds[k][t]] = 0
            row[kinds[k][int(rng.integers(len(kinds[k])))]] = 1
        if not found:
            k = int(rng.integers(len(kinds)))
            row[kinds[k][int(rng.integers(len(kinds[k])))]] = 1
    return out


def fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray, other: np.ndarray, *, ridge: float = 1e-5, fairness: float = 1.0, steps: int = 800) -> tuple[np.ndarray, float]:
    """Weights and bias of the model by a first-order method with momentum terms.

    ``other`` holds counterfactuals of the rows of ``x``; ``fairness`` weighs
    the squared difference of scores between them.
    """
    x, other = x.astype(np.float32, copy=False), other.astype(np.float32, copy=False)
    w, b = np.zeros(x.shape[1]), float(np.log(max(1e-9, (weight * y).sum()) / max(1e-9, (weight * (1 - y)).sum())))
    weight = weight / weight.sum()
    one = np.float32
    m, v, rate = np.zeros(len(w) + 1), np.zeros(len(w) + 1), 0.2
    for step in range(1, steps + 1):
        slim = w.astype(one)  # products in single precision make no copies of the rows
        p = 1 / (1 + np.exp(-np.clip(x @ slim + b, -30, 30)))
        q = 1 / (1 + np.exp(-np.clip(other @ slim + b, -30, 30)))
        left = weight * (p - y)
        apart = 2 * fairness * weight * (p - q)
        gx, go = left + apart * p * (1 - p), -apart * q * (1 - q)
        grad = np.append(gx.astype(one) @ x + go.astype(one) @ other + ridge * w, gx.sum() + go.sum())
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad * grad
        move = rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8) * (1 - step / (steps + 1))
        w, b = w - move[:-1], b - move[-1]
    return w, float(b)


def held_out(doc_id, share: int = 3, part: int = 1):
    """Rows that are never learnt from, by a checksum of the id."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % share == part


def train(docs: DataFrame, labels: DataFrame, *, sample: int = SAMPLE, seed: int = 5) -> dict | None:
    """Feature hashes, weights and bias; None without both classes."""
    spark = docs.sparkSession
    known = labels.where("toxic is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("lid")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where(~held_out(F.col("doc_id")))
    rows = rows.join(broadcast_if_small(materialise(known, "tox-labels"), 1_000_000), F.col("doc_id") == F.col("lid")).select("doc_id", "text", "toxic")
    size = {int(r["toxic"]): r["count"] for r in rows.groupBy((F.col("toxic") == 1).cast("int").alias("toxic")).count().collect()}
    if len(size) < 2:
        return None
    found = rows.select("text", "toxic").mapInArrow(textvec.lean(_counted), "feature long, clean long, toxic long")
    found = found.groupBy("feature").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    much, little = F.col("toxic") + 0.5, F.col("clean") + 0.5
    worth = F.abs(F.log(much / (size[1] + 1.0) / (little / (size[0] + 1.0)))) / F.sqrt(1 / much + 1 / little)
    clear = materialise(found.select("feature", worth.alias("worth")).where(F.col("worth") >= CLEAR).withColumn("step", F.floor(F.least(F.col("worth"), F.lit(1e4)) * 16)), "tox-clear")
    # the best of all features by worth: whole steps of a histogram, and the best of the last step
    least, above = None, 0
    for bar in sorted(clear.groupBy("step").count().collect(), reverse=True):
        if above + bar["count"] > FEATURES:
            least = bar["step"]
            break
        above += bar["count"]
    best = clear if least is None else clear.where(F.col("step") > least).union(clear.where(F.col("step") == least).orderBy(F.col("worth").desc(), "feature").limit(FEATURES - above))
    forced = np.array(sorted({h for kind in IDENTITY for t in kind for h in term_features(t)}), U)
    wanted = np.union1d(best.select("feature").toArrow().column("feature").to_numpy().view(U), forced)
    # a first cut by hash leaves a few times the sample of each class for the window
    limit = F.when(F.col("toxic") == 1, 4 * sample / size[1]).otherwise(4 * sample / size[0]) * (1 << 30)
    cut = rows.select("doc_id", (F.col("toxic") == 1).cast("int").alias("toxic")).where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < limit).distinct()
    nth = Window.partitionBy("toxic").orderBy(F.xxhash64("doc_id"), "doc_id")
    some = materialise(cut.withColumn("nth", F.row_number().over(nth)).where(F.col("nth") <= sample).select(F.col("doc_id").alias("pid")), "tox-sample")
    seen = rows.join(F.broadcast(some), F.col("doc_id") == F.col("pid")).select("doc_id", "text", "toxic")
    seen = seen.mapInArrow(_present(spark.sparkContext.broadcast(wanted)), "doc_id long, toxic int, present array<int>").toArrow().sort_by("doc_id")
    picked = [seen.filter(pc.equal(pc.equal(seen.column("toxic"), 1), bool(t))) for t in (0, 1)]
    x, y = np.zeros((seen.num_rows, len(wanted)), np.float32), np.repeat([0.0, 1.0], [t.num_rows for t in picked])
    first = 0
    for t in picked:
        for lists in t.column("present").chunks:
            row = np.repeat(np.arange(first, first + len(lists)), np.diff(lists.offsets.to_numpy()))
            x[row, lists.flatten().to_numpy()] = 1
            first += len(lists)
    weight = np.array([size[int(t)] / max(1, (y == t).sum()) for t in y])
    w, b = fit(x, y, weight, _counterfactuals(x, _swaps(wanted), seed))
    return {"features": wanted, "weights": w, "bias": b}


def _scores(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in textvec.portions(batches):
            if model is None:
                score = np.zeros(batch.num_rows)
            else:
                text, place = _hits(batch.column("text"), model["features"])
                score = 1 / (1 + np.exp(-np.clip(model["bias"] + np.bincount(text, model["weights"][place], batch.num_rows), -30, 30)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(score)], [*batch.schema.names, "score"])

    return textvec.lean(run)


def score(docs: DataFrame, model: dict | None) -> DataFrame:
    """doc_id, held_out, score and predicted of every row."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    scored = slim.mapInArrow(_scores(shared), "doc_id long, text string, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= REJECT).cast("int").alias("predicted"))


def without_toxic(docs: DataFrame, model: dict | None) -> DataFrame:
    """The rows of ``docs`` whose score stays under the limit; nothing is joined."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            one = pa.RecordBatch.from_arrays([batch.column("text")], ["text"])
            low = next(iter(_scores(shared)([one]))).column("score").to_numpy() < REJECT
            yield batch.filter(pa.array(low))

    return docs.mapInArrow(run, schema)
