"""Best-fit packing of documents into fixed-length sequences by large-item matching.

Pieces above a third of the capacity pair at most twice per sequence: the largest takes the largest partner that fits.
Smaller pieces then fill the gaps best-fit, largest first.  Whole lengths up to the capacity are the only sizes, so the
histogram of lengths (at most ``capacity`` numbers) decides the packing of the whole corpus: it is planned once on the
driver as groups of equal sequences, and each piece finds its slot from its rank among pieces of its length.  The plan is
the one a sequential run over all pieces would make, and its size is bounded by the capacity, not by the data.

Ranks are counted inside (length, salt) groups and shifted by the totals of the salts before, so that one length may
hold any share of the rows.

Defined cases: null or empty text is a document with the end token only; rows that repeat are packed as often as they
occur; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import os
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterable, Iterator
from functools import lru_cache

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import documents, shard_count, stage

CAPACITY = 4096
END_ID = 1
#: Words whose ids a worker keeps; the store starts again beyond it.
WORD_CACHE = 1_500_000
#: Stands between words that are encoded in one call.
MARK = "\u0001"


class WordTokenizer:
    """Token ids of whole batches.  The tokenizer cuts at ASCII white space, so each distinct word is encoded once.

    The ids of known words stay in flat arrays, sorted by word hash, for all tasks of a worker.
    """

    def __init__(self, path: str, end_id: int = END_ID):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.end_id = Tokenizer.from_file(path), end_id
        self.mark = self.tokenizer.encode(MARK, add_special_tokens=False).ids
        self.reset()

    def reset(self) -> None:
        self.known, self.slot = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.ids, self.begin = np.array([self.end_id], np.uint32), np.array([0, 1])

    def _encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, number of ids of each word).  One call with a mark between words; word by word if a word has the mark's id."""
        flat = np.array(self.tokenizer.encode_batch_fast([f" {MARK} ".join(words)], add_special_tokens=False)[0].ids, np.uint32)
        marks = np.flatnonzero(flat == self.mark[0])
        if len(self.mark) == 1 and len(marks) == len(words) - 1:
            sides = np.concatenate(([-1], marks, [len(flat)]))
            return np.delete(flat, marks), np.diff(sides) - 1
        made = [x.ids for x in self.tokenizer.encode_batch_fast(words, add_special_tokens=False)]
        return np.fromiter((i for ids in made for i in ids), np.uint32), np.fromiter(map(len, made), np.int64, len(made))

    def learn(self, hashes: np.ndarray, words: list[str]) -> None:
        order = np.argsort(hashes)
        ids, counts = self._encode([words[i] for i in order])
        at = np.searchsorted(self.known, hashes[order])
        self.slot = np.insert(self.slot, at, len(self.begin) - 1 + np.arange(len(order)))
        self.known = np.insert(self.known, at, hashes[order])
        self.begin = np.concatenate((self.begin, self.begin[-1] + np.cumsum(counts)))
        self.ids = np.concatenate((self.ids, ids))

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(all ids with the end id after each text, offsets of the texts)."""
        raw, off = T.buffers(column)
        starts, ends, hashes, first = T.words(raw, off)
        distinct, at, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        if len(self.known) > WORD_CACHE:
            self.reset()
        place = np.searchsorted(self.known, distinct)
        new = np.flatnonzero(self.known[np.minimum(place, len(self.known) - 1)] != distinct) if len(self.known) else np.arange(len(distinct))
        if len(new):
            data = raw.tobytes()
            begin, end = starts[at[new]].tolist(), ends[at[new]].tolist()
            self.learn(distinct[new], [data[i:j].decode("utf-8", "replace") for i, j in zip(begin, end, strict=True)])
        slot = self.slot[np.searchsorted(self.known, distinct)] if len(distinct) else np.zeros(0, np.int64)
        word = np.insert(slot[inverse], first[1:], 0)
        size = (self.begin[1:] - self.begin[:-1])[word]
        ends_at = np.concatenate(([0], np.cumsum(size)))
        flat = self.ids[np.repeat(self.begin[word] - ends_at[:-1], size) + np.arange(ends_at[-1])]
        return flat, ends_at[first + np.arange(len(first))]


@lru_cache(maxsize=2)
def word_tokenizer(path: str, end_id: int = END_ID) -> WordTokenizer:
    return WordTokenizer(path, end_id)


def token_pieces(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: each document's tokens cut at the capacity."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = word_tokenizer(tokenizer_path, end_id)
        for batch in T.slices(batches, "text"):
            flat, off = tokenizer.encode(batch.column(1))
            sizes = np.diff(off)
            n = -(-sizes // capacity)
            row = np.repeat(np.arange(len(sizes)), n)
            piece = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)
            start = piece * capacity
            length = np.minimum(sizes[row] - start, capacity)
            data, at = flat.astype("<u4").tobytes(), (off[row] + start) * 4
            crc = [zlib.crc32(data[a : a + 4 * k]) for a, k in zip(at.tolist(), length.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crc, pa.int64())], ["doc_id", "piece", "start", "length", "ids_crc32"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(kernel, f"doc_id {kind}, piece int, start long, length long, ids_crc32 long")


def plan_slots(histogram: dict[int, int], capacity: int = CAPACITY) -> np.ndarray:
    """Rows (length, first rank, sequence base, pieces per sequence, offset), sorted by length and rank."""
    left = {s: n for s, n in histogram.items() if n > 0}
    groups: dict[int, list[tuple[int, tuple]]] = {}  # gap -> (sequences, slots filled so far)
    gaps: list[int] = []

    def add(n: int, gap: int, slots: tuple) -> None:
        if n:
            if gap not in groups:
                groups[gap] = []
                insort(gaps, gap)
            groups[gap].append((n, slots))

    large = sorted(s for s in left if 3 * s > capacity)
    while large:
        a = large[-1]
        fit = bisect_left(large, capacity - a + 1) - 1
        b = large[fit] if fit >= 0 else None
        if b == a and left[a] == 1:
            b = large[fit - 1] if fit else None
        if b is None:
            m = left[a]
            add(m, capacity - a, ((a, 1, 0),))
        elif b == a:
            m = left[a] // 2
            add(m, capacity - 2 * a, ((a, 2, 0),))
            m *= 2
        else:
            m = min(left[a], left[b])
            add(m, capacity - a - b, ((a, 1, 0), (b, 1, a)))
            left[b] -= m
            if not left[b]:
                large.remove(b)
        left[a] -= m
        if not left[a]:
            large.remove(a)
    for s in sorted((s for s in left if 3 * s <= capacity), reverse=True):
        n = left[s]
        while n:
            at = bisect_left(gaps, s)
            if at == len(gaps):
                k = capacity // s
                add(n // k, capacity - k * s, ((s, k, 0),))
                if n % k:
                    add(1, capacity - n % k * s, ((s, n % k, 0),))
                break
            gap = gaps[at]
            bins, slots = groups[gap].pop()
            if not groups[gap]:
                del groups[gap]
                gaps.pop(at)
            k = gap // s
            full = min(bins, n // k)
            add(full, gap - k * s, (*slots, (s, k, capacity - gap)))
            n -= full * k
            if full < bins and n:
                add(1, gap - n * s, (*slots, (s, n, capacity - gap)))
                full, n = full + 1, 0
            add(bins - full, gap, slots)
    rows, base = [], 0
    for gap in gaps:
        for bins, slots in groups[gap]:
            rows += [(s, bins * k, base, k, offset) for s, k, offset in slots]
            base += bins
    rows.sort()
    table = np.array(rows, np.int64).reshape(-1, 5)
    ranks = np.cumsum(table[:, 1]) - table[:, 1]
    lengths, start = np.unique(table[:, 0], return_index=True)
    table[:, 1] = ranks - ranks[start][np.searchsorted(lengths, table[:, 0])]
    return table


def pack(pieces: DataFrame, order_by: list[str], length_col: str = "length", capacity: int = CAPACITY) -> DataFrame:
    """The pieces with sequence_id and offset; ``order_by`` names the columns that tell pieces apart."""
    names = pieces.columns
    salts = shard_count(pieces.sparkSession)
    counts = {r[0]: r[1] for r in pieces.groupBy(length_col).count().toLocalIterator()}  # at most ``capacity`` rows
    table = plan_slots(counts, capacity)
    salted = pieces.withColumn("__pack_salt", F.pmod(F.xxhash64(*order_by), F.lit(salts)))
    sizes = salted.groupBy(F.col(length_col).alias("__pack_len"), F.col("__pack_salt").alias("__pack_of")).agg(F.count(F.lit(1)).alias("__pack_n"))
    earlier = Window.partitionBy("__pack_len").orderBy("__pack_of").rowsBetween(Window.unboundedPreceding, -1)
    shifts = sizes.withColumn("__pack_shift", F.coalesce(F.sum("__pack_n").over(earlier), F.lit(0))).drop("__pack_n")
    within = Window.partitionBy(length_col, "__pack_salt").orderBy(*order_by)
    ranked = salted.withColumn("__pack_row", F.row_number().over(within) - 1)
    ranked = ranked.join(shifts, (F.col(length_col) == F.col("__pack_len")) & (F.col("__pack_salt") == F.col("__pack_of")))
    ranked = ranked.withColumn("__pack_rank", F.col("__pack_row") + F.col("__pack_shift"))
    big = np.int64(1) << 44
    key = table[:, 0] * big + table[:, 1]

    def place(frames: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
        for frame in frames:
            rank = frame["__pack_rank"].to_numpy(np.int64)
            slot = table[np.searchsorted(key, frame[length_col].to_numpy(np.int64) * big + rank, "right") - 1]
            j = rank - slot[:, 1]
            yield frame.drop(columns="__pack_rank").assign(sequence_id=slot[:, 2] + j // slot[:, 3], offset=slot[:, 4] + j % slot[:, 3] * slot[:, 0])

    kinds = ", ".join(f"`{c}` {pieces.schema[c].dataType.simpleString()}" for c in names)
    return ranked.select(*[F.col(f"`{c}`") for c in names], "__pack_rank").mapInPandas(place, f"{kinds}, sequence_id long, offset long")


def op7_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from mvcube import _tokenizer_assets

    pieces = stage(token_pieces(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json")), "pieces")
    return pack(pieces, ["doc_id", "piece", "ids_crc32"])
