"""Words of documents."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType


def words(text: Column) -> Column:
    """Array of the runs of a-z in a lower-cased text."""
    return F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0))


def tokens(docs: DataFrame) -> DataFrame:
    """One row per word occurrence: doc_id, word."""
    return docs.select("doc_id", F.explode(words(F.col("text"))).alias("word"))


PIECE_BYTES = 4 << 20


def _pieces(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[pa.Array, pa.Array]]:
    """Ids and texts, so many whole texts at a time as fill a piece, one at least; null texts are left out."""
    for b in batches:
        ids, text = b.columns
        if text.null_count:
            ids, text = ids.filter(text.is_valid()), text.drop_null()
        ends = np.cumsum(pc.binary_length(text).to_numpy(zero_copy_only=False).astype(np.int64))
        lo = 0
        while lo < len(text):
            before = ends[lo - 1] if lo else 0
            hi = max(lo + 1, int(np.searchsorted(ends, before + PIECE_BYTES, side="right")))
            yield ids.slice(lo, hi - lo), text.slice(lo, hi - lo)
            lo = hi


def _runs_of_letters(text: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All runs of a-z in order, and how many of them each text has; no run goes over the end of a text."""
    text = text.cast(pa.large_string())
    edges = np.frombuffer(text.buffers()[1], np.int64)[text.offset : text.offset + len(text) + 1]
    data = np.frombuffer(text.buffers()[2] or b"", np.uint8)[edges[0] : edges[-1]]
    edges = edges - edges[0]
    letter = data - np.uint8(97) < 26
    heads = edges[:-1][edges[:-1] < len(data)]
    first, last = letter.copy(), letter.copy()
    first[1:] &= ~letter[:-1]
    first[heads] = letter[heads]
    last[:-1] &= ~letter[1:]
    last[heads[heads > 0] - 1] = letter[heads[heads > 0] - 1]
    first, last = np.flatnonzero(first), np.flatnonzero(last)
    offsets = np.zeros(len(first) + 1, np.int64)
    np.cumsum(last + 1 - first, out=offsets[1:])
    found = pa.LargeStringArray.from_buffers(len(first), pa.py_buffer(offsets), pa.py_buffer(data[letter]))
    return found, np.diff(np.searchsorted(first, edges))


def _counted(ids: pa.Array, text: pa.Array) -> list[pa.Array]:
    """doc_id, word and n of texts in lower case: documents as they come, the words of each in order."""
    found, each = _runs_of_letters(text)
    coded = found.dictionary_encode()
    order = pc.sort_indices(coded.dictionary).to_numpy()
    rank, size = np.empty(len(order), np.int64), max(1, len(order))
    rank[order] = np.arange(len(order))
    both = np.repeat(np.arange(len(text)), each) * size + rank[coded.indices.to_numpy()]
    both.sort()
    starts = np.flatnonzero(np.diff(both, prepend=-1))
    doc, word = np.divmod(both[starts], size)
    n = np.diff(starts, append=len(both))
    return [ids.take(pa.array(doc)), coded.dictionary.cast(pa.string()).take(pa.array(order[word])), pa.array(n, pa.int64())]


def _count(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for ids, text in _pieces(batches):
        yield from pa.table(_counted(ids, text), names=["doc_id", "word", "n"]).to_batches(max_chunksize=65_536)


def doc_words(docs: DataFrame) -> DataFrame:
    """How often each word occurs in each document: doc_id, word, n.

    A document is one row, so its words are counted where it is read, by columns
    of some megabytes of text at a time; nothing is shuffled.  Spark puts the
    text in lower case.
    """
    schema = StructType([docs.schema["doc_id"], StructField("word", StringType()), StructField("n", LongType())])
    return docs.select("doc_id", F.lower("text").alias("text")).mapInArrow(_count, schema)
