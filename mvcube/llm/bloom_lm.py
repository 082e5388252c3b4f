"""Language-model scoring with a log-frequency Bloom filter.

Counts of one- and two-token n-grams are quantised on a log scale; level j of an n-gram's count puts the pair
(n-gram, j) into a Bloom filter.  The filter is broadcast, and a count is read back by probing level after level until
one is missing.  A token's probability is (c(before token) + PRIOR * p(token)) / (c(before) + PRIOR) with the smoothed unigram
p(token) = (c(token) + 1) / (N + V + 1); with exact counts it sums to 1 over the vocabulary and one unknown token.

The hash space is cut into a fixed number of cells, and each cell's filter gets BITS bits for each of its entries, so the
filter follows the corpus alone: neither partitions nor shards move a score.  Filters of neighbouring cells are broadcast
together in slices of SLICE_BYTES, and a task sweeps over the slices one by one, so a worker holds a bounded part at a time.

Counting is sharded by hash range: tasks send sorted distinct n-grams with counts, packed; a shard writes its slice of the
filter and its exact unigram counts.  Base scores are exact: counts of the HEAVY most frequent words are broadcast, those of the
other words are asked for, once per chunk of documents, in the shard that has them.

Defined cases: null text is the empty text (one end token); rows that repeat get the same score; a null id is an id of its own;
without training rows every count is 0; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import documents, shard_count, stage, text_of

U64 = np.uint64
END = U64(0x5DEECE66D1234567)
START = U64(0x2545F4914F6CDD1D)
#: The upper bits of a hash name its cell.
CELL_BITS = 16
#: Bits of filter for an entry, and bits that an entry sets: 0.4 % false answers.
BITS = 12
PROBES = 6
LEVEL_BASE = 1.5
MAX_LEVEL = 64
PRIOR = 5.0
#: Words whose exact counts are broadcast (16 bytes each).
HEAVY = 1 << 18
#: Bytes of filter in one broadcast, and how many of them a worker keeps from chunk to chunk.
SLICE_BYTES = 16 << 20
KEEP_SLICES = 4
#: Tokens counted before a task sends them on; bytes of text scored together.
FLUSH_TOKENS = 3 << 20
CHUNK_BYTES = 8 << 20


def _tokens(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes with an end token after each text, and the first token of each text."""
    raw, off = T.buffers(column)
    _, _, hashes, first = T.words(raw, off, lower=True)
    return np.insert(hashes, first[1:], END), first + np.arange(len(first))


def _bigrams(tokens: np.ndarray, first: np.ndarray) -> np.ndarray:
    before = np.roll(tokens, 1)
    before[first[:-1]] = START
    return T.mix(T.mix(before) * U64(3) + tokens)


def _counted(hashes: np.ndarray, times: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashes in order, and how often each came."""
    if times is None:
        hashes = np.sort(hashes)
    else:
        order = np.argsort(hashes)
        hashes, times = hashes[order], times[order]
    at = np.flatnonzero(np.concatenate(([True], hashes[1:] != hashes[:-1]))) if len(hashes) else np.zeros(0, np.int64)
    return hashes[at], np.diff(np.append(at, len(hashes))) if times is None else np.add.reduceat(times, at) if len(at) else np.zeros(0, np.int64)


def _cells(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> U64(64 - CELL_BITS)).astype(np.int64)


def shard_sides(hashes: np.ndarray, shards: int) -> np.ndarray:
    """Where the shards begin and end in sorted hashes; a shard is a range of cells."""
    first_cell = -(-np.arange(shards + 1) * (1 << CELL_BITS) // shards)
    return np.searchsorted(_cells(hashes), first_cell)


def pack_counts(hashes: np.ndarray, counts: np.ndarray) -> bytes:
    """Sorted hashes as steps, byte plane by byte plane, and the counts above 1."""
    import zstandard

    many = np.flatnonzero(counts > 1)
    steps = np.diff(hashes, prepend=U64(0)).view(np.uint8).reshape(-1, 8).T
    head = np.array([len(hashes), len(many)], np.int64)
    return zstandard.ZstdCompressor(level=1).compress(b"".join(x.tobytes() for x in (head, np.ascontiguousarray(steps), np.diff(many, prepend=0).astype(np.uint32), counts[many].astype(np.int64))))


def unpack_counts(blob: Any) -> tuple[np.ndarray, np.ndarray]:
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(blob, max_output_size=1 << 31)
    n, m = np.frombuffer(data, np.int64, 2).tolist()
    hashes = np.cumsum(np.ascontiguousarray(np.frombuffer(data, np.uint8, 8 * n, 16).reshape(8, n).T).view(U64).ravel(), dtype=U64)
    counts = np.ones(n, np.int64)
    counts[np.cumsum(np.frombuffer(data, np.uint32, m, 16 + 8 * n))] = np.frombuffer(data, np.int64, m, 16 + 8 * n + 4 * m)
    return hashes, counts


def count_ngrams(texts: DataFrame, shards: int) -> DataFrame:
    """(text) -> rows (shard, ones, twos) of packed counts."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def flush() -> pa.RecordBatch:
            one, two = (_counted(np.concatenate([h[k] for h in held])) for k in (0, 1))
            held.clear()
            a, b = shard_sides(one[0], shards), shard_sides(two[0], shards)
            used = np.flatnonzero((np.diff(a) > 0) | (np.diff(b) > 0))
            packed = [pa.array([pack_counts(x[0][s[i] : s[i + 1]], x[1][s[i] : s[i + 1]]) for i in used], pa.binary()) for x, s in ((one, a), (two, b))]
            return pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), *packed], ["shard", "ones", "twos"])

        for batch in T.slices(batches, "text"):
            tokens, first = _tokens(batch.column(0))
            held.append((tokens, _bigrams(tokens, first)))
            if sum(len(t) for t, _ in held) >= FLUSH_TOKENS:
                yield flush()
        if held:
            yield flush()

    return texts.select("text").mapInArrow(kernel, "shard int, ones binary, twos binary")


def levels_of(counts: np.ndarray, base: float = LEVEL_BASE) -> np.ndarray:
    """Quantised log count: 1 for one occurrence, one more for each factor of ``base``."""
    return np.minimum(1 + np.floor(np.log(np.maximum(counts, 1)) / np.log(base) + 1e-9), MAX_LEVEL).astype(np.int64)


def count_of(levels: np.ndarray, base: float = LEVEL_BASE) -> np.ndarray:
    """A level's representative count: the middle of the whole numbers in its range; 0 for level 0."""
    table = np.zeros(MAX_LEVEL + 1)
    for j in range(1, MAX_LEVEL + 1):
        low, high = np.ceil(base ** (j - 1) - 1e-6), np.ceil(base**j - 1e-6) - 1
        table[j] = (low + max(low, high)) / 2
    return table[levels]


def _places(hashes: np.ndarray, level: int, bits: np.ndarray) -> Iterator[np.ndarray]:
    """The bits, in its cell, that an entry sets."""
    h = T.mix(hashes + U64(level * 0x9E3779B97F4A7C15 % (1 << 64)))
    low, step = h & U64(0xFFFFFFFF), (h >> U64(32)) | U64(1)
    for i in range(PROBES):
        yield ((low + U64(i) * step) & U64(0xFFFFFFFF)) * bits >> U64(32)


def build_filter(hashes: np.ndarray, counts: np.ndarray, first_cell: int, cells: int) -> tuple[np.ndarray, np.ndarray]:
    """(bits of each cell, the cells' filters one after another) of a range of cells."""
    cell, level = _cells(hashes) - first_cell, levels_of(counts)
    entries = np.bincount(cell, level, cells).astype(np.int64)
    bits = -(-entries * BITS // 64) * 64
    begin = np.cumsum(bits) - bits
    flags = np.zeros(int(bits.sum()), np.uint8)
    for j in range(1, int(level.max(initial=0)) + 1):
        here = np.flatnonzero(level >= j)
        for place in _places(hashes[here], j, bits[cell[here]].astype(U64)):
            flags[begin[cell[here]] + place.astype(np.int64)] = 1
    return bits, np.packbits(flags, bitorder="little")


def merge_shards(packed: DataFrame, shards: int) -> DataFrame:
    """One row per shard: totals, its most frequent words, all its words with counts, its cells' bits and filters."""
    most = max(1, HEAVY // shards)

    def merge(key: tuple, rows: pa.Table) -> pa.Table:
        T.keep_memory()
        shard = key[0].as_py()
        first_cell, last_cell = (-(-s * (1 << CELL_BITS) // shards) for s in (shard, shard + 1))
        one, two = (_counted(*(np.concatenate(x) for x in zip(*(unpack_counts(b.as_buffer()) for b in rows.column(c)), strict=True))) for c in ("ones", "twos"))
        del rows
        hashes, counts = np.concatenate((one[0], two[0])), np.concatenate((one[1], two[1]))
        order = np.argsort(hashes)
        bits, table = build_filter(hashes[order], counts[order], first_cell, last_cell - first_cell)
        top = np.sort(np.argsort(one[1], kind="stable")[-most:])
        out = [shard, int(one[1].sum()), len(one[0]), int(one[1][one[0] == END].sum()), one[0][top].tobytes(), one[1][top].astype(np.int64).tobytes(), pack_counts(*one), bits.tobytes(), table.tobytes()]
        del hashes, counts, order, two
        T.trim_memory()
        kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), *[pa.binary()] * 5]
        return pa.table([pa.array([x], t) for x, t in zip(out, kinds, strict=True)], ["shard", "tokens", "types", "ends", "heavy", "heavy_counts", "words", "bits", "filter"])

    return packed.groupBy("shard").applyInArrow(merge, "shard int, tokens long, types long, ends long, heavy binary, heavy_counts binary, words binary, bits binary, filter binary")


class BloomCounts:
    """The broadcast filter: slices of cells, swept one after another."""

    def __init__(self, spark: SparkSession, merged: DataFrame, shards: int):
        bits = np.zeros(1 << CELL_BITS, np.int64)
        self.tokens = self.types = self.ends = 0
        heavy: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, U64), np.zeros(0, np.int64))]
        self.slices: list[tuple[int, int, Any]] = []  # first and last cell, broadcast bytes
        edge = -(-np.arange(shards + 1) * (1 << CELL_BITS) // shards)
        for r in merged.select("shard", "tokens", "types", "ends", "heavy", "heavy_counts", "bits").collect():  # HEAVY words and 2**CELL_BITS cells at most
            own = np.frombuffer(r["bits"], np.int64)
            bits[edge[r["shard"]] : edge[r["shard"]] + len(own)] = own
            self.tokens, self.types, self.ends = self.tokens + r["tokens"], self.types + r["types"], self.ends + r["ends"]
            heavy.append((np.frombuffer(r["heavy"], U64), np.frombuffer(r["heavy_counts"], np.int64)))
        filled = np.concatenate(([0], np.cumsum(bits)))[edge] // 8
        a = 0
        while a < shards:
            b = max(a + 1, int(np.searchsorted(filled, filled[a] + SLICE_BYTES, "right")) - 1)
            rows = merged.where(F.col("shard").between(a, b - 1)).select("shard", "filter").collect()
            self.slices.append((int(edge[a]), int(edge[b]), spark.sparkContext.broadcast(b"".join(bytes(r["filter"]) for r in sorted(rows, key=lambda r: r["shard"])))))
            a = b
        words, counts = (np.concatenate(x) for x in zip(*heavy, strict=True))
        order = np.argsort(words)
        self.tables = spark.sparkContext.broadcast((bits, words[order], counts[order]))

    def counts(self, *keys: np.ndarray) -> list[np.ndarray]:
        """Counts of sorted hashes, read back level by level."""
        bits = self.tables.value[0]
        begin = np.cumsum(bits) - bits
        found = [np.zeros(len(k), np.int64) for k in keys]
        for first, last, blob in self.slices:
            table = np.frombuffer(blob.value, np.uint8)
            if not len(table):
                continue
            for key, out in zip(keys, found, strict=True):
                a, b = np.searchsorted(key, U64(first << (64 - CELL_BITS))), np.searchsorted(key, U64(last << (64 - CELL_BITS))) if last < 1 << CELL_BITS else len(key)
                self._probe(key[a:b], out[a:b], table, bits, begin, begin[first] if first < len(begin) else 0)
            if len(self.slices) > KEEP_SLICES:
                del table
                blob.__dict__.pop("_value", None)  # the worker reads it again from its disk for the next chunk
        return [count_of(x) for x in found]

    @staticmethod
    def _probe(key: np.ndarray, out: np.ndarray, table: np.ndarray, bits: np.ndarray, begin: np.ndarray, shift: int) -> None:
        cell = _cells(key)
        size, base = bits[cell], begin[cell] - shift
        alive = np.flatnonzero(size > 0)
        for j in range(1, MAX_LEVEL + 1):
            h = T.mix(key[alive] + U64(j * 0x9E3779B97F4A7C15 % (1 << 64)))
            low, step = h & U64(0xFFFFFFFF), (h >> U64(32)) | U64(1)
            for _ in range(PROBES):
                place = base[alive] + ((low * size[alive].astype(U64)) >> U64(32)).astype(np.int64)
                there = np.flatnonzero((table[place >> 3] >> (place & 7).astype(np.uint8)) & 1)
                alive, low, step = alive[there], low[there], step[there]
                low = (low + step) & U64(0xFFFFFFFF)
            if not len(alive):
                return
            out[alive] = j


def _spread(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashes in order, and the place of each hash among them."""
    order = np.argsort(hashes)
    ranked = hashes[order]
    new = np.concatenate(([True], ranked[1:] != ranked[:-1])) if len(ranked) else np.zeros(0, bool)
    place = np.empty(len(hashes), np.int64)
    place[order] = np.cumsum(new) - 1
    return ranked[new], place


def score_chunks(docs: DataFrame, model: BloomCounts, shards: int, prior: float = PRIOR) -> DataFrame:
    """docs (doc_id, text, train) -> for each chunk a row with its documents' lists and, for each shard, a row that asks for counts."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    n, v = model.tokens, model.types

    def scored(batches: list[pa.RecordBatch], number: int) -> pa.RecordBatch:
        import zstandard

        whole = pa.Table.from_batches(batches).combine_chunks()
        tokens, first = _tokens(whole.column("text").combine_chunks())
        doc = T.segment_ids(first)
        pairs, pair_of = _spread(_bigrams(tokens, first))
        vocab, word_of = _spread(tokens)
        one, two = model.counts(vocab, pairs)
        own, both = one[word_of], two[pair_of]
        before = np.roll(own, 1)
        before[first[:-1]] = model.ends
        p = (both + prior * ((own + 1) / (n + v + 1))) / (np.maximum(before, both) + prior)
        score = np.add.reduceat(np.log10(np.minimum(p, 1.0)), first[:-1])
        del pairs, pair_of, one, two, own, both, before, p
        _, heavy, heavy_counts = model.tables.value
        spot = np.minimum(np.searchsorted(heavy, vocab), max(0, len(heavy) - 1))
        known = heavy[spot] == vocab if len(heavy) else np.zeros(len(vocab), bool)
        exact = np.where(known, heavy_counts[spot], 0) if len(heavy) else np.zeros(len(vocab), np.int64)
        log_sum = np.add.reduceat(np.log10(exact + 1.0)[word_of], first[:-1])
        hits = np.add.reduceat(known[word_of].astype(np.int64), first[:-1])
        rare = np.flatnonzero(~known)
        name = np.cumsum(~known) - 1
        open_tokens = ~known[word_of]
        uses, times = np.unique(name[word_of[open_tokens]] * np.int64(len(first)) + doc[open_tokens], return_counts=True)
        word, who = uses // len(first), uses % len(first)
        columns = (np.diff(word, prepend=0).astype(np.uint32), who.astype(np.uint32), times.astype(np.uint32))
        mine = zstandard.ZstdCompressor(level=1).compress(b"".join(x.tobytes() for x in columns))
        asked = vocab[rare]
        sides = shard_sides(asked, shards)
        used = np.flatnonzero(np.diff(sides))
        m, rows = len(used), len(first) - 1
        lists = [whole.column("doc_id").combine_chunks(), whole.column("train").combine_chunks(), pa.array(np.diff(first)), pa.array(score), pa.array(log_sum), pa.array(hits)]
        one_list = pa.array([0, rows, *[rows] * m], pa.int32())
        nested = [pa.ListArray.from_arrays(one_list, x) for x in lists]
        blobs = [mine, *[pack_counts(asked[sides[s] : sides[s + 1]], np.ones(sides[s + 1] - sides[s], np.int64)) for s in used]]
        arrays = [pa.array([number] * (m + 1), pa.int64()), pa.array([None, *used.tolist()], pa.int32()), pa.array(blobs, pa.binary()), *nested]
        return pa.RecordBatch.from_arrays(arrays, ["chunk", "shard", "blob", "ids", "train", "n_tokens", "score", "log_sum", "known"])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number, held, size = TaskContext.get().partitionId() << 32, [], 0
        for batch in T.slices(batches, "text"):
            held.append(batch)
            size += batch.column(1).nbytes
            if size >= CHUNK_BYTES:
                yield scored(held, number)
                number, held, size = number + 1, [], 0
        if held:
            yield scored(held, number)

    return docs.select("doc_id", "text", "train").mapInArrow(kernel, f"chunk long, shard int, blob binary, ids array<{kind}>, train array<boolean>, n_tokens array<long>, score array<double>, log_sum array<double>, known array<long>")


def answer_counts(asked: DataFrame, words: DataFrame) -> DataFrame:
    """Rows (chunk, shard, blob) that ask a shard, answered with the exact counts of the words, in their order."""

    def answer(key: tuple, rows: pa.Table) -> pa.Table:
        import zstandard

        T.keep_memory()
        hashes, counts = np.zeros(0, U64), np.zeros(0, np.int64)
        chunks, blobs = rows.column("chunk").to_pylist(), rows.column("blob")
        for c, b in zip(chunks, blobs, strict=True):
            if c is None:
                hashes, counts = unpack_counts(b.as_buffer())
        out, squeeze = [], zstandard.ZstdCompressor(level=1)
        for c, b in zip(chunks, blobs, strict=True):
            if c is not None:
                wanted, _ = unpack_counts(b.as_buffer())
                spot = np.minimum(np.searchsorted(hashes, wanted), max(0, len(hashes) - 1))
                out.append(squeeze.compress(np.where(hashes[spot] == wanted, counts[spot], 0).astype(np.int64).tobytes() if len(hashes) else bytes(8 * len(wanted))))
        T.trim_memory()
        return pa.table([pa.array([c for c in chunks if c is not None], pa.int64()), pa.array([key[0].as_py()] * len(out), pa.int32()), pa.array(out, pa.binary())], ["chunk", "shard", "blob"])

    both = asked.select("chunk", "shard", "blob").unionByName(words.select(F.lit(None).cast("long").alias("chunk"), "shard", F.col("words").alias("blob")))
    return both.groupBy("shard").applyInArrow(answer, "chunk long, shard int, blob binary")


def fold_chunks(chunks: DataFrame, answers: DataFrame) -> DataFrame:
    """(doc_id, train, n_tokens, score, log_sum, known): each chunk's documents with the counts that the shards answered."""
    kind = chunks.schema["ids"].dataType.elementType.simpleString()
    names = ["ids", "train", "n_tokens", "score", "log_sum", "known"]

    def fold(_: tuple, rows: pa.Table) -> pa.Table:
        import zstandard

        shards = rows.column("shard").to_pylist()
        main = shards.index(None)
        opened = [zstandard.ZstdDecompressor().decompress(b.as_buffer(), max_output_size=1 << 31) for b in rows.column("blob")]
        counts = np.concatenate([np.zeros(0, np.int64), *[np.frombuffer(opened[i], np.int64) for i in sorted((i for i in range(len(shards)) if i != main), key=lambda i: shards[i])]])
        word, who, times = np.frombuffer(opened[main], np.uint32).reshape(3, -1)
        word = np.cumsum(word.astype(np.int64))
        ids, train, n_tokens, score, log_sum, known = (rows.column(c)[main].values for c in names)
        log_sum = log_sum.to_numpy() + np.bincount(who, times * np.log10(counts[word] + 1.0), len(ids))
        known = known.to_numpy() + np.bincount(who, times * (counts[word] > 0), len(ids)).astype(np.int64)
        return pa.table([ids, train, n_tokens, score, pa.array(log_sum), pa.array(known)], ["doc_id", *names[1:]])

    empty = [F.lit(None).cast(chunks.schema[c].dataType).alias(c) for c in names]
    both = chunks.select("chunk", "shard", "blob", *names).unionByName(answers.select("chunk", "shard", "blob", *empty))
    return both.groupBy("chunk").applyInArrow(fold, f"doc_id {kind}, train boolean, n_tokens long, score double, log_sum double, known long")


def score_documents(docs: DataFrame, train: F.Column, id_col: str = "doc_id", text_col: str = "text", prior: float = PRIOR) -> DataFrame:
    """Fits on the rows where ``train`` holds and scores every row."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("doc_id"), text_of(text_col).alias("text"), F.coalesce(train, F.lit(False)).alias("train"))
    shards = min(1 << CELL_BITS, shard_count(spark))
    merged = stage(merge_shards(count_ngrams(rows.where("train").select("text"), shards), shards), "ngrams")
    model = BloomCounts(spark, merged, shards)
    chunks = stage(score_chunks(rows, model, shards, prior), "chunks")
    answers = answer_counts(chunks.where("shard IS NOT NULL"), merged)
    folded = fold_chunks(chunks.where("shard IS NULL"), answers)
    n, v = model.tokens, model.types
    base = F.col("log_sum") - F.col("n_tokens") * F.log10(F.lit(float(n + v + 1)))
    return folded.select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", F.col("known").alias("n_known"), F.lit(int(n)).cast("long").alias("train_tokens"), base.alias("base_score"), "score")


def op9_bloom_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2, F.lit(False))
    return score_documents(docs, ~held)
