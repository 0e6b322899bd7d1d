"""Hierarchical best-fit packing of tokenised documents into sequences.

Partitions tokenise their documents, cut only those that exceed a sequence, and
pack their own pieces by best fit in falling order of length.  Nearly full bins
are done.  The others become items themselves: groups of bins are packed again
by best fit, groups merge level by level as a tree, and a level that no longer
helps ends it.  A group never holds more bins than a stated number, so no task
gathers all that is left.  A bin's place in its final sequence is the sum of
its offsets on the way up.

Defined cases: null or empty text gives the one end id; repeated rows are packed
as rows of their own; an empty table gives an empty result; columns other than
``doc_id`` and ``text`` are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from distagg.llm import textvec
from distagg.sources.scratch import materialise

LENGTH = 2048
NEARLY_FULL = 16
LEAF, MOST, FAN_IN = 20_000, 200_000, 8
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, bin_offset long, bin_fill long"
ODD_SPACE = "\x1c\x1d\x1e\x1f"
CACHED = 150_000

_tokenizer: list = []


class _Numbers(dict):
    """Word to number; a new word gets the next one and is noted."""

    def __init__(self):
        super().__init__()
        self.new: list[str] = []

    def __missing__(self, word: str) -> int:
        at = self[word] = len(self)
        self.new.append(word)
        return at


class WordIds:
    """Token ids of texts; words are numbered and only new ones encoded.

    The vocabulary drops white space and never joins words across it, so the
    ids of a text are those of its words in a row, gathered from one array.  A
    text with a special token's mark or an odd separator is encoded whole.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path)
        self.ends = np.zeros(self.model.get_vocab_size() + 1, bool)
        for token, at in self.model.get_vocab().items():
            self.ends[at] = token.endswith("</w>")
        self._forget()

    def _forget(self) -> None:
        self.words, self.stems = _Numbers(), _Numbers()
        self.pair = np.empty((1 << 16, 2), np.int64)
        self.starts, self.sizes = np.empty(0, np.int64), np.empty(0, np.int64)
        self.flat = np.empty(0, np.uint32)

    def encode(self, text: str) -> np.ndarray:
        return np.array(self.model.encode(text, add_special_tokens=False).ids, np.uint32)

    def _learn(self) -> None:
        """Stems of new words, and ids of new stems; words of letters share a call."""
        new, self.words.new = self.words.new, []
        if not new:
            return
        first, last = len(self.words) - len(new), len(self.words)
        while last > len(self.pair):
            self.pair = np.concatenate([self.pair, np.empty_like(self.pair)])
        number, mark = self.stems.__getitem__, (".", ",")
        a, b = [], []
        for w in new:
            low = w.lower() if w.isascii() and not w.islower() else w  # lower words are shared
            if low.endswith(mark) and low[:-1].isalpha():
                a.append(number(low[:-1]))
                b.append(number(low[-1]))
            else:
                a.append(number(low))
                b.append(-1)
        self.pair[first:last, 0], self.pair[first:last, 1] = a, b
        new, self.stems.new = self.stems.new, []
        letters = np.fromiter(map(str.isalpha, new), bool, len(new))
        sizes = np.zeros(len(new), np.int64)
        plain = [w for w, x in zip(new, letters) if x]
        joined = [" ".join(plain[i : i + 64]) for i in range(0, len(plain), 64)]
        together = np.array([i for e in self.model.encode_batch_fast(joined, add_special_tokens=False) for i in e.ids], np.uint32)
        cut = np.flatnonzero(self.ends[together]) + 1
        if len(cut) != letters.sum():  # a word of letters that is not one word here
            letters[:], together, cut = False, together[:0], cut[:0]
        sizes[letters] = np.diff(cut, prepend=0)
        single = [np.array(e.ids, np.uint32) for e in self.model.encode_batch_fast([w for w, x in zip(new, letters) if not x], add_special_tokens=False)]
        sizes[~letters] = [len(x) for x in single]
        order = np.concatenate([np.flatnonzero(letters), np.flatnonzero(~letters)])
        starts = np.empty(len(new), np.int64)
        starts[order] = len(self.flat) + np.cumsum(sizes[order]) - sizes[order]
        self.flat = np.concatenate([self.flat, together, *single])
        self.starts, self.sizes = np.concatenate([self.starts, starts]), np.concatenate([self.sizes, sizes])

    def ids(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text, with the end id behind."""
        if len(self.words) > CACHED:
            self._forget()
        whole = {i: self.encode(t) for i, t in enumerate(texts) if "<|" in t or any(c in t for c in ODD_SPACE)}
        words, counts = [], np.zeros(len(texts) + 1, np.int64)
        for i, t in enumerate(texts):
            if i not in whole:
                split = t.split()
                words += split
                counts[i + 1] = len(split)
        numbers = np.fromiter(map(self.words.__getitem__, words), np.int64, len(words))
        self._learn()
        stems = self.pair[numbers].ravel()
        per_word = np.cumsum(np.bincount(np.arange(len(stems)) >> 1, stems >= 0, len(numbers))).astype(np.int64)
        stems = stems[stems >= 0]
        sizes = self.sizes[stems]
        ends = np.concatenate([[0], np.cumsum(sizes)])
        flat = self.flat[np.repeat(self.starts[stems] - ends[:-1], sizes) + np.arange(ends[-1])]
        bounds = ends[np.concatenate([[0], per_word])[np.cumsum(counts)]]
        end = np.zeros(1, np.uint32)
        return [np.concatenate([whole[i] if i in whole else flat[bounds[i] : bounds[i + 1]], end]) for i in range(len(texts))]


def best_fit(sizes: np.ndarray, capacity: int = LENGTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best fit in falling order: bin and offset of each item, fill of each bin.

    Open bins are kept by what is left in them; a bit set of the kinds in use
    gives the tightest one that an item fits.
    """
    bins, at = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]
    used, fill = 0, []
    for i in np.argsort(-sizes, kind="stable").tolist():
        size = int(sizes[i])
        fits = used >> size
        if fits:
            left = size + (fits & -fits).bit_length() - 1
            b = open_bins[left].pop()
            if not open_bins[left]:
                used ^= 1 << left
        else:
            left, b = capacity, len(fill)
            fill.append(0)
        bins[i], at[i] = b, fill[b]
        fill[b] += size
        if left > size:
            open_bins[left - size].append(b)
            used |= 1 << (left - size)
    return bins, at, np.array(fill, np.int64)


def _pieces(path: str, capacity: int, chunk: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if not _tokenizer:
            import os

            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            _tokenizer.append(WordIds(path))
        model, base = _tokenizer[0], TaskContext.get().partitionId() << 33
        held: list[tuple] = []
        made = 0

        def pack() -> pa.RecordBatch:
            nonlocal made
            cols = [np.array(c, np.int64) for c in zip(*((r[0] or 0, *r[1:]) for r in held))]
            bins, at, fill = best_fit(cols[3], capacity)
            ids = pa.array([r[0] for r in held], pa.int64())
            out = [ids, pa.array(cols[1].astype(np.int32)), *map(pa.array, (cols[2], cols[3], cols[4], bins + (base + made), at, fill[bins]))]
            made += len(fill)
            held.clear()
            return pa.RecordBatch.from_arrays(out, ["doc_id", "piece", "start", "length", "ids_crc32", "bin", "bin_offset", "bin_fill"])

        for part in textvec.portions(batches, 256):
            texts = [t or "" for t in part.column(1).to_pylist()]
            for doc, ids in zip(part.column(0).to_pylist(), model.ids(texts)):
                raw = ids.astype("<u4").tobytes()
                for k, start in enumerate(range(0, len(ids), capacity)):
                    size = min(capacity, len(ids) - start)
                    held.append((doc, k, start, size, zlib.crc32(raw[4 * start : 4 * (start + size)])))
            if len(held) >= chunk:
                yield pack()
        if held:
            yield pack()

    return textvec.lean(run)


def _merge(capacity: int):
    def run(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("bin").to_numpy())
        names, sizes = table.column("bin").to_numpy()[order], table.column("fill").to_numpy()[order]
        bins, at, fill = best_fit(sizes, capacity)
        first = np.empty(len(fill), np.int64)
        first[bins[::-1]] = names[::-1]
        return pa.table({"bin": names, "to": first[bins], "shift": at, "fill": fill[bins]})

    return run


def pack(docs: DataFrame, tokenizer: str, *, capacity: int = LENGTH, slack: int = NEARLY_FULL, chunk: int = 20_000) -> DataFrame:
    """Pieces of all documents with their sequence and offset there."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    pieces = materialise(slim.mapInArrow(_pieces(tokenizer, capacity, chunk), PIECES), "pack-pieces")
    left = pieces.where(F.col("bin_offset") == 0).where(F.col("bin_fill") < capacity - slack).select("bin", F.col("bin_fill").alias("fill"))
    moved = left.select("bin", F.col("bin").alias("to"), F.lit(0).cast("long").alias("shift"))
    items = left.count()
    groups = -(-items // LEAF)
    while groups:
        dealt = left.withColumn("g", F.pmod(F.xxhash64("bin", F.lit(groups)), F.lit(groups)))
        step = materialise(dealt.groupBy("g").applyInArrow(_merge(capacity), "bin long, to long, shift long, fill long"), "pack-merge")
        up = step.select(F.col("bin").alias("b"), F.col("to").alias("t"), F.col("shift").alias("s"))
        moved = materialise(moved.join(up, F.col("to") == F.col("b"), "left").select("bin", F.coalesce("t", "to").alias("to"), (F.col("shift") + F.coalesce("s", F.lit(0))).alias("shift")), "pack-moved")
        left = step.where((F.col("shift") == 0) & (F.col("bin") == F.col("to")) & (F.col("fill") < capacity - slack)).select("bin", "fill")
        now = left.count()
        fewer = max(-(-groups // FAN_IN), -(-now // MOST))
        if groups == 1 or fewer >= groups or now == items:
            break
        groups, items = fewer, now
    ups = moved.select(F.col("bin").alias("b"), "to", "shift")
    return pieces.join(ups, F.col("bin") == F.col("b"), "left").select(
        "doc_id", "piece", "start", "length", "ids_crc32",
        F.coalesce("to", "bin").alias("sequence_id"), (F.col("bin_offset") + F.coalesce("shift", F.lit(0))).alias("offset"),
    )
