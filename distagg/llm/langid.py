"""Language of texts by nearest centroid over byte n-grams.

A text becomes counts of hashed three-byte grams, damped by a logarithm,
weighed by inverse document frequency over all learnable documents and brought
to length one.  Each language has several centroids, found by spherical
clustering of a bounded sample (``sample`` texts a language).  A text takes the
language of the centroid with the largest cosine; ``rejected`` tells that it is
further away than nearly all texts its centroid was made of.

Defined cases: null texts and texts without a letter are ``und`` with score 0;
a null language is not learnt; without anything to learn all are ``und``; repeated
rows and an empty table are no special cases; extra columns are not read.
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

BITS, CENTROIDS, SAMPLE = 12, 3, 300
SIZE = 1 << BITS
REJECT_SHARE = 0.005


def _grams(part: np.ndarray) -> np.ndarray:
    """Codes of the three-byte grams that begin at each byte; ``SIZE`` for those between words."""
    # digits and marks count as space
    part = np.where(((part >= 97) & (part <= 122)) | (part >= 128), part, 32).astype(np.uint32)
    code = np.zeros(len(part), np.uint32)
    if len(part) > 2:
        code[:-2] = (part[:-2] * 65536 + part[1:-1] * 256 + part[2:]) * np.uint32(2654435761) >> np.uint32(32 - BITS)
        code[:-2][(part[1:-1] == 32) & (part[:-2] == 32)] = SIZE
    return code


def gram_counts(column: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """First text number and count matrix of some texts at a time; a long text is counted piece by piece."""
    data, offsets = textvec.flat(column)
    for lo, hi in textvec.slices(offsets, 1 << 19):
        for at in range(lo, hi, 128):
            to = min(hi, at + 128)
            part, ends = data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
            if len(part) > textvec.SLICE and to - at == 1:
                counts = np.zeros(SIZE, np.int64)
                for first in range(0, len(part) - 2, textvec.SLICE):  # pieces share two bytes
                    code = _grams(textvec.lower_ascii(part[first : first + textvec.SLICE + 2]))[:-2]
                    counts += np.bincount(code[code < SIZE], minlength=SIZE)
                yield at, counts[None, :]
                continue
            code = _grams(textvec.lower_ascii(part))
            text = np.repeat(np.arange(to - at), np.diff(ends))
            live = np.arange(len(part)) + 2 < ends[1:][text]
            live &= code < SIZE
            counts = np.bincount(text[live] * SIZE + code[live], minlength=(to - at) * SIZE)
            yield at, counts.reshape(to - at, SIZE)


def _frequency(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(SIZE, np.int64)
    for batch in textvec.portions(batches):
        for _, counts in gram_counts(batch.column("text")):
            total += (counts > 0).sum(axis=0)
    yield pa.RecordBatch.from_arrays([pa.array(np.arange(SIZE, dtype=np.int32)), pa.array(total)], ["gram", "docs"])


def _vectors(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    v = np.log1p(counts).astype(np.float32) * idf
    return v / np.maximum(np.sqrt((v * v).sum(axis=1, keepdims=True)), 1e-12)


def _sampled(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textvec.portions(batches):
            for at, counts in gram_counts(batch.column("text")):
                rows = [v.tobytes() for v in _vectors(counts, shared.value)]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(at, len(rows)), batch.column("lang").slice(at, len(rows)), pa.array(rows, pa.binary())], ["doc_id", "lang", "v"])

    return textvec.lean(run)


def clusters(v: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical clustering from far-apart first centres; fewer if texts are few."""
    centres = [v.mean(axis=0)]
    for _ in range(1, min(k, len(v))):
        centres.append(v[int(np.argmin(np.max(v @ np.array(centres).T, axis=1)))])
    c = np.array(centres)
    for _ in range(rounds):
        c = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
        own = np.argmax(v @ c.T, axis=1)
        c = np.array([v[own == i].mean(axis=0) if (own == i).any() else c[i] for i in range(len(c))])
    return c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)


def _clustered(k: int):
    """Centroids of the texts of one language, and how far the outermost of each are."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("doc_id")
        v = np.array([np.frombuffer(x, np.float32) for x in table.column("v").to_pylist()])
        c = clusters(v, k).astype(np.float32)
        near = v @ c.T
        best = np.argmax(near, axis=1)
        limits = [float(np.quantile(near[best == i, i], REJECT_SHARE)) if (best == i).any() else 0.0 for i in range(len(c))]
        lang = table.column("lang")[0].as_py()
        return pa.table({"lang": pa.array([lang] * len(c)), "nth": pa.array(range(len(c)), pa.int32()), "centre": pa.array([x.tobytes() for x in c], pa.binary()), "limit": pa.array(limits, pa.float64())})

    return run


def held_out(doc_id):
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 5 == 0


def train(docs: DataFrame, *, sample: int = SAMPLE, centroids: int = CENTROIDS) -> dict | None:
    """Weights, centroids, their languages and rejection limits."""
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    rows = rows.where(F.col("text").isNotNull() & F.col("lang").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = materialise(rows.groupBy("lang").count(), "lang-sizes")
    langs = sizes.collect()
    if not langs:
        return None
    found = rows.select("text").mapInArrow(_frequency, "gram int, docs long").groupBy("gram").agg(F.sum("docs").alias("docs")).collect()
    df = np.zeros(SIZE)
    for r in found:
        df[r["gram"]] = r["docs"]
    idf = np.log((1 + sum(r["count"] for r in langs)) / (1 + df)).astype(np.float32) + 1
    # a first cut by hash leaves a few times the sample of each language for the window
    few = sizes.select(F.col("lang").alias("l"), (F.lit(float(4 * sample)) / F.col("count") * (1 << 30)).alias("limit"))
    nth = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    cut = rows.select("doc_id", "lang").join(broadcast_if_small(few), F.col("lang") == F.col("l")).where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < F.col("limit"))
    picked = cut.withColumn("nth", F.row_number().over(nth)).where(F.col("nth") <= sample).select(F.col("doc_id").alias("pid")).distinct()
    some = rows.join(broadcast_if_small(materialise(picked, "lang-sample")), F.col("doc_id") == F.col("pid")).select("doc_id", "lang", "text")
    vectors = some.mapInArrow(_sampled(spark.sparkContext.broadcast(idf)), "doc_id long, lang string, v binary")
    # each language is clustered by itself where its sample is; only centroids come back
    found = vectors.groupBy("lang").applyInArrow(_clustered(centroids), "lang string, nth int, centre binary, limit double")
    got = sorted(found.collect(), key=lambda r: (r["lang"], r["nth"]))
    names, limits = [r["lang"] for r in got], [r["limit"] for r in got]
    centres = [np.frombuffer(r["centre"], np.float32) for r in got]
    return {"idf": idf, "names": names, "centres": np.array(centres, np.float32), "limits": np.array(limits)}


def _predicted(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in textvec.portions(batches):
            n, text = batch.num_rows, batch.column("text")
            lettered = pc.fill_null(pc.match_substring_regex(text, r"\p{L}"), False).to_numpy(zero_copy_only=False)
            best, near = np.zeros(n, np.int64), np.zeros(n)
            if model is not None:
                for at, counts in gram_counts(text):
                    cos = _vectors(counts, model["idf"]) @ model["centres"].T
                    best[at : at + len(cos)] = np.argmax(cos, axis=1)
                    near[at : at + len(cos)] = cos.max(axis=1)
            else:
                lettered[:] = False
            names = [model["names"][b] if x else "und" for b, x in zip(best.tolist(), lettered.tolist())]
            score = np.where(lettered, np.clip(near, 0.0, 1.0), 0.0)
            rejected = lettered & (near < model["limits"][best]) if model is not None else lettered
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(score), pa.array(rejected)], ["doc_id", "lang_pred", "score", "rejected"])

    return textvec.lean(run)


def identify(docs: DataFrame, model: dict | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score and rejected of every row."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = slim.mapInArrow(_predicted(docs.sparkSession.sparkContext.broadcast(model)), "doc_id long, lang_pred string, score double, rejected boolean")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")
