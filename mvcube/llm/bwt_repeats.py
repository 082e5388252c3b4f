"""Removal of repeated 200-byte strings by merging Burrows-Wheeler transforms.

Two equal 200-byte strings have equal smallest 48-byte hashes, so the corpus is cut into runs: maximal ranges of string
starts whose strings share that smallest hash.  Only runs whose hash occurs again can hold a repeat; a bit table of fixed
size passes those on (a false bit costs work only), and all runs of a hash meet in one shard.

There each distinct run text is kept once with its number of occurrences.  Run texts that differ within a hash are indexed:
each part of a shard is suffix-sorted alone, and the Burrows-Wheeler transforms of the parts are merged by refining their
interleave one symbol at a time, without sorting the suffixes of all parts again.  A boundary that first appears in round
h marks a common prefix of h - 1 bytes; suffixes that no boundary parts after 200 rounds share a repeated string.

Defined cases: null text is the empty text; texts below 200 bytes lose nothing; rows that repeat an id and a text count as
two occurrences and lose the same bytes; periodic texts repeat inside themselves; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import bit_set, documents, has_bits, shard_count, stage, text_of

LENGTH = 200
ANCHOR = 48
ANCHOR_BITS = 26
PARTS = 4
#: Run texts that are indexed together; one hash's texts always are.
INDEX_BYTES = 1 << 16
#: Bytes of text that are cut into runs at a time: the kernel holds a dozen numbers for each.
SLICE_BYTES = 1 << 20
U64 = np.uint64


def _windowed(pick: np.ufunc, x: np.ndarray, w: int) -> np.ndarray:
    """Least or greatest of each w consecutive values, by doubling."""
    out, span = x, 1
    while span * 2 <= w:
        out = pick(out[:-span], out[span:])
        span *= 2
    return pick(out[: len(out) - (w - span)], out[w - span :]) if span < w else out


def _close_twins(hashes: np.ndarray, least: np.ndarray, w: int) -> np.ndarray:
    """Sorted anchor hashes that occur twice within one window's reach, so that a run can repeat inside itself."""
    edge = np.zeros(w - 1, U64)
    used = np.flatnonzero(_windowed(np.maximum, np.concatenate((edge, least, edge)), w) == hashes)
    order = np.lexsort((used, hashes[used]))
    value, at = hashes[used][order], used[order]
    return np.unique(value[1:][(value[1:] == value[:-1]) & (np.diff(at) < w)])


def runs_of(raw: np.ndarray, off: np.ndarray, length: int = LENGTH, anchor: int = ANCHOR) -> tuple[np.ndarray, ...]:
    """(text, first start, last start, anchor hash, whether it may repeat inside) of each run of string starts."""
    n = len(raw) - length + 1
    if n <= 0:
        none = np.zeros(0, np.int64)
        return none, none, none, np.zeros(0, U64), np.zeros(0, bool)
    begin = np.arange(len(raw) - anchor + 1)
    hashes = T.span_hashes(raw, begin, begin + anchor)
    least = _windowed(np.minimum, hashes, length - anchor + 1)
    twins = _close_twins(hashes, least, length - anchor + 1)
    valid = np.zeros(n + 1, np.int64)
    ends = off[1:] - length + 1
    has = ends > off[:-1]
    np.add.at(valid, off[:-1][has], 1)
    np.add.at(valid, ends[has], -1)
    inside = np.cumsum(valid[:n]) > 0
    new = np.ones(n, bool)
    new[1:] = (least[1:] != least[:-1]) | ~inside[:-1]
    new[off[:-1][has]] = True
    first = np.flatnonzero(new & inside)
    stop = np.ones(n, bool)
    stop[:-1] = new[1:] | ~inside[1:]
    last = np.flatnonzero(stop & inside)
    value = least[first]
    inner = twins[np.minimum(np.searchsorted(twins, value), len(twins) - 1)] == value if len(twins) else np.zeros(len(value), bool)
    return np.searchsorted(off, first, "right") - 1, first, last, value, inner


def repeated_anchors(docs: DataFrame, length: int, shards: int) -> DataFrame:
    """(hash) of the anchors that occur in two runs, or twice in one run."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in T.slices(batches, "text", SLICE_BYTES):
            *_, least, inner = runs_of(*T.buffers(batch.column(0)), length)
            many = np.where(inner, 2, 1)
            distinct, inverse = np.unique(least, return_inverse=True)
            count = np.bincount(inverse, many, len(distinct)) > 1
            shard = (distinct % U64(shards)).astype(np.int32)
            order = np.lexsort((distinct, shard))
            distinct, count, shard = distinct[order], count[order], shard[order]
            sides = np.searchsorted(shard, np.arange(shards + 1))
            used = np.flatnonzero(np.diff(sides))
            yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array([distinct[sides[s] : sides[s + 1]].tobytes() for s in used], pa.binary()), pa.array([np.packbits(count[sides[s] : sides[s + 1]]).tobytes() for s in used], pa.binary())], ["shard", "hashes", "many"])

    def merge(_: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        parts = [np.frombuffer(h, U64) for h in rows["hashes"]]
        more = np.concatenate([np.unpackbits(np.frombuffer(m, np.uint8), count=len(p)) for m, p in zip(rows["many"], parts, strict=True)])
        distinct, inverse = np.unique(np.concatenate(parts), return_inverse=True)
        return pd.DataFrame({"hash": distinct[np.bincount(inverse, more + 1.0, len(distinct)) > 1].view(np.int64)})

    packed = docs.select("text").mapInArrow(emit, "shard int, hashes binary, many binary")
    return packed.groupBy("shard").applyInPandas(merge, "hash long")


def suffix_order(symbols: np.ndarray, left: np.ndarray, depth: int = LENGTH) -> np.ndarray:
    """Positions sorted by their next ``depth`` symbols (0 ends a text, earlier end first); left: symbols to the text's end."""
    n = len(symbols)
    padded = np.concatenate((symbols.astype(U64), np.zeros(4, U64)))
    key = np.zeros(n, U64)
    for k in range(4):
        key = key << U64(16) | np.where(left > k, padded[k : n + k], 0).astype(U64)
    span = 4
    order = np.argsort(key, kind="stable")
    while True:
        ranked = key[order]
        step = np.zeros(n, np.int64)
        step[1:] = ranked[1:] != ranked[:-1]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(step) + 1
        if span >= depth or rank.max(initial=0) == n:
            return order
        ahead = np.concatenate((rank, np.zeros(span, np.int64)))[span : n + span]
        key = rank * np.int64(n + 2) + np.where(left > span, ahead, 0)
        order = np.argsort(key, kind="stable")
        span *= 2


def transform(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(suffix order, Burrows-Wheeler transform) of texts that each end in a symbol 0; the transform of a text's first suffix is 0."""
    sizes = np.array([len(t) + 1 for t in texts])
    symbols = np.zeros(int(sizes.sum()), np.uint16)
    body = np.ones(len(symbols), bool)
    ends = np.cumsum(sizes)
    body[ends - 1] = False
    symbols[body] = np.frombuffer(b"".join(texts), np.uint8).astype(np.uint16) + 1
    left = np.repeat(ends, sizes) - np.arange(len(symbols))
    order = suffix_order(symbols, left)
    before = np.roll(symbols, 1)
    return order, before[order]


def _steps(first: np.ndarray, shorter: np.ndarray, depth: int) -> tuple[int, np.ndarray, np.ndarray, np.ndarray]:
    """(symbols of a round, code of each suffix's leading symbols, the suffix that many symbols shorter, symbols of each code).

    As many symbols as divide ``depth``, up to 8, and leave codes of 16 bits; codes keep the order of the symbols.
    """
    _, at, code = np.unique(first, return_index=True, return_inverse=True)
    k, symbols = 1, first[at][:, None]
    while k < 8 and depth % (2 * k) == 0:
        both = code * np.int64(len(symbols)) + code[shorter]
        pairs, longer_code = np.unique(both, return_inverse=True)
        if len(pairs) > 1 << 16:
            break
        symbols = np.concatenate((symbols[pairs // len(symbols)], symbols[pairs % len(symbols)]), axis=1)
        k, code, shorter = 2 * k, longer_code, shorter[shorter]
    return k, code.astype(np.uint8 if len(symbols) <= 256 else np.uint16), shorter, symbols


def merge_transforms(bwts: list[np.ndarray], depth: int = LENGTH) -> tuple[np.ndarray, np.ndarray]:
    """(suffixes in merged order, as places in the parts' sorted suffixes one after another; common prefix with the one before).

    Prefixes count up to ``depth``.  Each round orders all suffixes by a step of k symbols more: read in the order so far, the k
    symbols that precede a suffix lead to the suffix k symbols longer, whose place in its own part is known.  A boundary that
    first appears in round r lies in the r-th step, and the two codes there tell the common prefix.
    """
    n, flat = sum(map(len, bwts)), np.concatenate(bwts)
    begin = np.concatenate(([0], np.cumsum([len(b) for b in bwts])))
    shorter, ends = np.empty(n, np.int32), []  # the suffix one symbol shorter; an empty suffix is its own
    for p, b in enumerate(bwts):
        texts = np.count_nonzero(b == 0)
        led = np.argsort(b, kind="stable")[texts:]  # the j-th suffix that has a symbol comes from the j-th place by preceding symbol
        shorter[begin[p] : begin[p] + texts] = np.arange(begin[p], begin[p] + texts)
        shorter[begin[p] + texts : begin[p + 1]] = led + begin[p]
        ends.append(np.arange(begin[p], begin[p] + texts, dtype=np.int32))
    stops = np.concatenate(ends)
    first = flat[shorter]
    first[stops] = 0
    k, code, back, symbols = _steps(first, shorter, depth)
    short = np.flatnonzero((symbols == 0).any(axis=1)[code]).astype(np.int32)  # these end within a step: parts and places order them
    longer = np.full(n, -1, np.int32)
    whole = np.ones(n, bool)
    whole[short] = False
    longer[back[whole]] = np.flatnonzero(whole)
    merged = np.arange(n, dtype=np.int32)
    found = np.zeros(n, np.int32)  # the round in which a boundary came up
    block = np.zeros(n, np.int32)
    edge = np.ones(n, bool)
    for r in range(1, depth // k + 1):
        there = longer[merged]
        grown = there >= 0
        listed = np.concatenate((short, there[grown]))
        blocks = np.concatenate((np.arange(-len(short), 0, dtype=np.int32), block[grown]))
        codes = code[listed]
        order = np.argsort(codes, kind="stable")
        merged, codes, blocks = listed[order], codes[order], blocks[order]
        edge[1:] = (codes[1:] != codes[:-1]) | (blocks[1:] != blocks[:-1])
        found[edge & (found == 0)] = r
        block = np.cumsum(edge, dtype=np.int32)
    prefix = np.full(n, depth, np.int32)
    # follow both sides of each boundary to the step that parts them
    at = np.arange(n, dtype=np.int32)
    for r in range(1, depth // k + 1):
        here = np.flatnonzero(found == r)
        here = here[here > 0]
        a, b = symbols[code[at[merged[here - 1]]]], symbols[code[at[merged[here]]]]
        same = np.cumprod((a == b) & (a > 0), axis=1, dtype=np.int8).sum(axis=1, dtype=np.int32)
        prefix[here] = (r - 1) * k + same
        at = back[at]
    prefix[:1] = 0
    return merged, prefix


def _worth_indexing(texts: list[bytes], times: np.ndarray, length: int) -> np.ndarray:
    """Texts with a string of three quarters of ``length`` whose hash comes up again: the others can't hold a repeat."""
    part = 3 * length // 4
    raw = np.frombuffer(b"".join(texts), np.uint8)
    sizes = np.array([len(t) for t in texts])
    owner = np.repeat(np.arange(len(texts)), np.maximum(0, sizes - part + 1))
    begin = np.cumsum(sizes) - sizes
    at = np.arange(len(owner)) - np.repeat(np.cumsum(np.maximum(0, sizes - part + 1)) - np.maximum(0, sizes - part + 1), np.maximum(0, sizes - part + 1)) + begin[owner]
    _, inverse = np.unique(T.span_hashes(raw, at, at + part), return_inverse=True)
    again = np.bincount(inverse, times[owner]) > 1
    return np.flatnonzero(np.bincount(owner, again[inverse], len(texts)) > 0)


def repeated_by_group(texts: list[bytes], times: np.ndarray, group: np.ndarray, length: int = LENGTH) -> list[np.ndarray]:
    """``repeated_starts`` for texts whose repeats stay within their group (groups ascend), INDEX_BYTES at a time."""
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(texts)
    sizes = np.cumsum([len(t) for t in texts])
    edges = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1], [True])))
    at = 0
    while at < len(edges) - 1:
        done = sizes[edges[at]] - len(texts[edges[at]])
        stop = max(at + 1, int(np.searchsorted(sizes[edges[1:] - 1], done + INDEX_BYTES, "right")))
        here = np.arange(edges[at], edges[stop])
        here = here[_worth_indexing([texts[i] for i in here], times[here], length)]
        if len(here):
            for i, starts in zip(here.tolist(), repeated_starts([texts[i] for i in here], times[here], length), strict=True):
                out[i] = starts
        at = stop
    return out


def repeated_starts(texts: list[bytes], times: np.ndarray, length: int = LENGTH, parts: int = PARTS) -> list[np.ndarray]:
    """For each text the starts of its strings of ``length`` bytes that occur twice in all (a text counts ``times``)."""
    parts = max(1, min(parts, len(texts)))
    groups = [list(range(p, len(texts), parts)) for p in range(parts)]
    orders, bwts = zip(*(transform([texts[i] for i in g]) for g in groups), strict=True)
    merged, prefix = merge_transforms(list(bwts), length)
    sizes = [np.array([len(texts[i]) + 1 for i in g]) for g in groups]
    begin = np.cumsum(np.concatenate(sizes)) - np.concatenate(sizes)
    name = np.concatenate(groups)
    shift = np.repeat(np.cumsum([0, *map(len, orders[:-1])]), [len(o) for o in orders])
    at = (np.concatenate(orders) + shift)[merged]  # places in the texts of all parts, one after another
    weight = np.repeat(times[name], np.concatenate(sizes))[at]
    block = np.cumsum(prefix < length) - 1
    again = (np.bincount(block, weight) >= 2)[block]
    hit = np.sort(at[again])
    owner = np.searchsorted(begin, hit, "right") - 1
    start = hit - begin[owner]
    fits = start + length <= np.concatenate(sizes)[owner] - 1
    start, cut = start[fits], np.searchsorted(owner[fits], np.arange(len(name) + 1))
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(texts)
    for k, i in enumerate(name.tolist()):
        out[i] = start[cut[k] : cut[k + 1]].copy()
    return out


def _ranges(starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last of each stretch of consecutive numbers."""
    gap = np.flatnonzero(np.diff(starts) != 1)
    return starts[np.concatenate(([0], gap + 1))], starts[np.concatenate((gap, [len(starts) - 1]))]


def repeat_spans(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """docs (doc_id, text_key, text) -> doc_id, text_key, start, stop of repeated ranges (they may overlap)."""
    spark = docs.sparkSession
    shards = shard_count(spark)
    marks = spark.sparkContext.broadcast(bit_set(repeated_anchors(docs, length, shards), "hash", ANCHOR_BITS))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=1)
        for batch in T.slices(batches, "text", SLICE_BYTES):
            raw, off = T.buffers(batch.column(2))
            text, first, last, least, inner = runs_of(raw, off, length)
            alive = has_bits(marks.value, least)
            text, first, last, least, inner = (x[alive] for x in (text, first, last, least, inner))
            whole = T.span_hashes(raw, first, last + length)
            shard = (least % U64(shards)).astype(np.int64)
            order = np.lexsort((whole, least, shard))
            text, first, last, least, inner, whole, shard = (x[order] for x in (text, first, last, least, inner, whole, shard))
            sides = np.searchsorted(shard, np.arange(shards + 1))
            data, blobs, who, used = raw.tobytes(), [], [], np.flatnonzero(np.diff(sides))
            lead = np.ones(len(first), bool)  # a run text travels once per batch and shard
            lead[1:] = (whole[1:] != whole[:-1]) | (least[1:] != least[:-1])
            heads = np.maximum.accumulate(np.where(lead, np.arange(len(lead)), 0)) if len(lead) else np.zeros(0, np.int64)
            for i in np.flatnonzero(~lead).tolist():  # equal hashes bring texts together, equal bytes make them one
                h = heads[i]
                lead[i] = data[first[i] : last[i] + length] != data[first[h] : last[h] + length]
            slot = np.where(lead, np.cumsum(lead) - 1, (np.cumsum(lead) - 1)[heads])
            for s in used:
                at = slice(sides[s], sides[s + 1])
                f, e, here = first[at], last[at] + length, lead[at]
                body = b"".join(data[i:j] for i, j in zip(f[here].tolist(), e[here].tolist(), strict=True))
                docs_here, local = np.unique(text[at], return_inverse=True)
                who.append(docs_here)
                arrays = (least[at], (slot[at] - slot[at.start]).astype(np.uint32), local.astype(np.uint32), (f - off[text[at]]).astype(np.int64), (e - f).astype(np.int64), here.astype(np.uint8), inner[at].astype(np.uint8))
                blobs.append(squeeze.compress(np.int64(len(f)).tobytes() + b"".join(a.tobytes() for a in arrays) + body))
            offsets = pa.array(np.concatenate(([0], np.cumsum([len(w) for w in who]))).astype(np.int32))
            flat = pa.array(np.concatenate(who) if who else np.zeros(0, np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.ListArray.from_arrays(offsets, batch.column(0).take(flat)), pa.ListArray.from_arrays(offsets, batch.column(1).take(flat)), pa.array(blobs, pa.binary())], ["shard", "ids", "keys", "blob"])

    def merge(_: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        import zstandard

        T.keep_memory()
        columns: list[list[np.ndarray]] = [[] for _ in range(7)]
        names: dict[tuple[int, bytes], int] = {}  # (anchor, run text)
        shift = 0
        for blob, ids in zip(rows["blob"], rows["ids"], strict=True):
            data = zstandard.ZstdDecompressor().decompress(blob, max_output_size=1 << 31)
            n, at = int(np.frombuffer(data, np.int64, 1)[0]), 8
            for c, t in enumerate((U64, np.uint32, np.uint32, np.int64, np.int64, np.uint8, np.uint8)):
                x = np.frombuffer(data, t, n, at)
                at += x.nbytes
                columns[c].append(x.astype(np.int64) + shift if c == 2 else x)
            sent, here = [], columns[5][-1] == 1
            for anchor, size in zip(columns[0][-1][here].tolist(), columns[4][-1][here].tolist(), strict=True):
                sent.append(names.setdefault((anchor, data[at : at + size]), len(names)))
                at += size
            columns[1][-1] = np.array(sent, np.int64)[columns[1][-1]]
            shift += len(ids)
        least, name, doc, start, size, _, inner = (np.concatenate(c) for c in columns)
        bodies = [b for _, b in names]
        times = np.bincount(name)
        _, lead_run = np.unique(name, return_index=True)
        anchor = least[lead_run]
        _, group, members = np.unique(anchor, return_inverse=True, return_counts=True)
        mixed = np.flatnonzero((members[group] > 1) | (times == 1) & (inner[lead_run] > 0))
        plain = (members[group] == 1) & (times > 1)
        pieces = [(np.flatnonzero(plain[name]), None, None)]
        if len(mixed):
            mixed = mixed[np.argsort(group[mixed], kind="stable")]
            starts = repeated_by_group([bodies[i] for i in mixed.tolist()], times[mixed], group[mixed], length)
            by_name = np.argsort(name, kind="stable")
            sides = np.searchsorted(name[by_name], np.arange(len(times) + 1))
            for i, got in zip(mixed.tolist(), starts, strict=True):
                if len(got):
                    a, b = _ranges(got)
                    pieces.append((by_name[sides[i] : sides[i + 1]], a, b))
        runs, begin, stop = [], [], []
        for which, a, b in pieces:
            if a is None:
                runs.append(which)
                begin.append(start[which])
                stop.append(start[which] + size[which])
            else:
                runs.append(np.repeat(which, len(a)))
                begin.append((start[which][:, None] + a).ravel())
                stop.append((start[which][:, None] + b + length).ravel())
        runs, begin, stop = np.concatenate(runs), np.concatenate(begin), np.concatenate(stop)
        # one row per document and shard, with its ranges joined
        owner = doc[runs]
        order = np.lexsort((begin, owner))
        owner, begin, stop = owner[order], begin[order], stop[order]
        lifted = stop + owner * (1 << 40)
        reach = np.maximum.accumulate(lifted)
        fresh = np.ones(len(owner), bool)
        fresh[1:] = (owner[1:] != owner[:-1]) | (begin[1:] + owner[1:] * (1 << 40) > reach[:-1])
        cut = np.flatnonzero(fresh)
        ends = np.append(cut[1:], len(owner)) - 1 if len(cut) else cut
        ids = [x for part in rows["ids"] for x in part]
        keys = np.concatenate([np.asarray(k, np.int64) for k in rows["keys"]])
        who = owner[cut]
        return pd.DataFrame({"doc_id": pd.Series([ids[i] for i in who.tolist()], dtype=object), "text_key": keys[who], "start": begin[cut], "stop": reach[ends] - who * (1 << 40) if len(cut) else begin[cut]})

    packed = docs.select("doc_id", "text_key", "text").mapInArrow(emit, f"shard int, ids array<{kind}>, keys array<long>, blob binary")
    return packed.groupBy("shard").applyInPandas(merge, f"doc_id {kind}, text_key long, start long, stop long")


def union_of(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, keep_bytes: bool = False) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans; ``keep_bytes`` adds what is left."""
    rows = docs.select(F.col(id_col).alias("doc_id"), text_of(text_col).alias("text")).select("doc_id", F.xxhash64("text").alias("text_key"), "text")
    kind = docs.schema[id_col].dataType.simpleString()
    spans = stage(repeat_spans(rows, length).groupBy(F.col("doc_id").alias("s_id"), F.col("text_key").alias("s_key")).agg(F.collect_list(F.struct("start", "stop")).alias("spans")), "spans")
    shared = docs.sparkSession.sparkContext.broadcast(bit_set(spans, "s_key", 24))

    def flag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(has_bits(shared.value, batch.column(1).to_numpy().view(U64)))], [*batch.schema.names, "hit"])

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])), pa.binary()]
        for batch in batches:
            out = []
            for text, given in zip(batch.column(1), batch.column(2).to_pylist(), strict=True):
                body = text.as_buffer().to_pybytes()
                gone = union_of([(s["start"], s["stop"]) for s in given or ()])
                kept, at = [], 0
                for a, b in gone:
                    kept.append(body[at:a])
                    at = b
                left = b"".join(kept) + body[at:]
                out.append((len(body), len(body) - len(left), len(gone), hashlib.sha256(left).hexdigest(), [{"start": a, "stop": b} for a, b in gone], left))
            columns = list(zip(*out, strict=True))[: 5 + keep_bytes] if out else [[]] * (5 + keep_bytes)
            names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept"]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, t) for c, t in zip(columns, types, strict=False)]], names[: 6 + keep_bytes])

    flagged = rows.mapInArrow(flag, f"doc_id {kind}, text_key long, text string, hit boolean")
    touched = flagged.where("hit").join(spans, F.col("doc_id").eqNullSafe(F.col("s_id")) & (F.col("text_key") == F.col("s_key")), "left").select("doc_id", F.col("text").cast("binary").alias("text"), "spans")
    clean = flagged.where("NOT hit").select("doc_id", F.col("text").cast("binary").alias("text"), F.lit(None).cast(spans.schema["spans"].dataType).alias("spans"))
    out = f"doc_id {kind}, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<struct<start: long, stop: long>>" + ", kept binary" * keep_bytes
    return touched.mapInArrow(finish, out).unionByName(clean.mapInArrow(finish, out))


def op1_bwt_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(documents(spark, sf_dir)).drop("spans")
