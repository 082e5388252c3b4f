"""Exact set-similarity self-join for Jaccard thresholds, over sets of 64-bit token hashes.

Tokens are ordered by rarity.  Rarity comes from a table of log counts by hash bucket, taken over all sets: its size is fixed
(16 MiB), and since any order that all sets share gives the same matches, bucket collisions cost speed only.  Each set publishes
its prefix (the tokens of which two matching sets must share one) with its size and a parity signature; every flipped
token flips one bit, so the signatures of two sets never differ in more bits than the sets differ in tokens.

Published entries are packed by token shard.  A shard sees the whole list of each of its tokens and compares members
of like size under length, positional and signature bounds.  A set first meets its earliest possible partners; lists that hold
more are written down whole, and the sets that those partners do not settle meet the rest of them later, exactly.
A token that is frequent by the bucket table is published jointly with each later token of the extended prefix, where
matching sets must share a second one, so no list follows a frequent token.  Candidates are verified on whole sets.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from typing import Any

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import bit_set, has_bits, shard_count, stage

BUCKET_BITS = 24
#: Buckets of the rarity table that travel together.
SEGMENT = 1 << 16
#: Steps of the rarity code for a doubling of the count.
STEPS = 8
HOT = 4096
KEY_BITS = (20, 27)
PAIR_BLOCK = 1 << 20
#: Entries of packed lists in a row.
PIECE = 1 << 14
FIRST = 1

#: Sets of a batch: text of each set, number in its text, set of each token, tokens (distinct in a set).
Sets = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]
SetMaker = Callable[[pa.Array], Sets]


@dataclass(frozen=True)
class Rule:
    """J >= num / den, signature words, and the smallest set that can match a different one."""

    num: int
    den: int
    words: int
    least: int

    def overlap(self, nx: np.ndarray, ny: np.ndarray) -> np.ndarray:
        """Common tokens that J >= num / den asks for."""
        return -(-self.num * (nx + ny) // (self.num + self.den))

    def own(self, n: np.ndarray) -> np.ndarray:
        """Common tokens with any partner at least."""
        return -(-self.num * n // self.den)

    def dtype(self) -> np.dtype:
        return np.dtype([("tok", "<u4"), ("n", "<u4"), ("line", "<u4"), ("pos", "<u4"), ("doc", "<i8"), ("key", "<u8"), ("sig", "<u8", (self.words,))])


def _bucket(tokens: np.ndarray) -> np.ndarray:
    return (tokens >> np.uint64(64 - BUCKET_BITS)).astype(np.uint32)


def code_of(counts: np.ndarray) -> np.ndarray:
    """Counts on a log scale, in a byte."""
    return np.minimum(255, np.rint(STEPS * np.log2(counts + 1.0))).astype(np.uint8)


def scan_sets(docs: DataFrame, sets_of: SetMaker, sketch: bool = False) -> DataFrame:
    """One pass over docs (doc_id long, text): (doc_id, text_key, line, key, n, sketch if asked for, last) for each set that has
    tokens and for each text's last one, which ``last`` marks, and the slices (segment, table) of each task's rarity counts.
    """

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        table = np.zeros(1 << BUCKET_BITS, np.uint32)
        names = ["doc_id", "text_key", "line", "key", "n", "sketch", "last", "segment", "table"]
        for batch in T.slices(batches, "text"):
            text, line, owner, tokens = sets_of(batch.column(2))
            bucket = np.sort(_bucket(tokens))
            at = np.flatnonzero(np.concatenate(([True], bucket[1:] != bucket[:-1]))) if len(bucket) else np.zeros(0, np.int64)
            table[bucket[at]] += np.diff(np.append(at, len(bucket))).astype(np.uint32)
            sizes, keys = set_keys(len(text), owner, tokens)
            last = np.append(text[1:] != text[:-1], True)
            full = np.flatnonzero((sizes > 0) | last)
            where, n = pa.array(text[full]), len(full)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(where), batch.column(1).take(where), pa.array(line[full].astype(np.int32)), pa.array(keys[full].view(np.int64)), pa.array(sizes[full].astype(np.int64)), sketches(len(text), owner, tokens, sizes).take(pa.array(full)) if sketch else pa.nulls(n, pa.binary()), pa.array(last[full]), pa.nulls(n, pa.int32()), pa.nulls(n, pa.binary())], names)
        parts = table.reshape(-1, SEGMENT)
        used = np.flatnonzero(parts.any(axis=1))
        squeeze, n = zstandard.ZstdCompressor(level=1), len(used)
        blobs = [squeeze.compress(np.minimum(parts[i], 65535).astype(np.uint16).tobytes()) for i in used]
        del table, parts
        yield pa.RecordBatch.from_arrays([*(pa.nulls(n, t) for t in (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.bool_())), pa.array(used, pa.int32()), pa.array(blobs, pa.binary())], names)

    return docs.select("doc_id", F.xxhash64("text").alias("text_key"), "text").mapInArrow(kernel, "doc_id long, text_key long, line int, key long, n long, sketch binary, last boolean, segment int, table binary")


def rarity_table(scanned: DataFrame) -> np.ndarray:
    """Log counts by hash bucket over the sets of all texts, from the rows of ``scan_sets``."""

    def merge(key: tuple, rows: pa.Table) -> pa.Table:
        import zstandard

        total = np.zeros(SEGMENT, np.int64)
        for blob in rows.column("table"):
            total += np.frombuffer(zstandard.ZstdDecompressor().decompress(blob.as_buffer(), max_output_size=2 * SEGMENT), np.uint16)
        return pa.table([pa.array([key[0].as_py()], pa.int32()), pa.array([code_of(total).tobytes()], pa.binary())], ["segment", "table"])

    out = np.zeros(1 << BUCKET_BITS, np.uint8)
    for row in scanned.where("segment IS NOT NULL").select("segment", "table").groupBy("segment").applyInArrow(merge, "segment int, table binary").collect():  # the table, whatever the input
        out[row["segment"] * SEGMENT : (row["segment"] + 1) * SEGMENT] = np.frombuffer(row["table"], np.uint8)
    return out


def set_keys(n: int, owner: np.ndarray, tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(size, content hash) of each set; owners ascend and tokens are distinct hashes, so sums of them and of their squares do
    not depend on order.
    """
    sizes = np.bincount(owner, minlength=n)
    sums, squares = T.segment_sums(n, owner, tokens), T.segment_sums(n, owner, tokens * (tokens | np.uint64(1)))
    return sizes, T.mix(T.mix(sums) ^ (squares * np.uint64(3)) ^ sizes.astype(np.uint64))


def signatures(n: int, owner: np.ndarray, tokens: np.ndarray, words: int) -> np.ndarray:
    bits = 64 * words
    odd = np.bincount(owner * bits + (tokens & np.uint64(bits - 1)).astype(np.int64), minlength=n * bits) & 1
    return np.packbits(odd.astype(np.uint8).reshape(n, bits), axis=1, bitorder="little").view("<u8").reshape(n, words)


def published(rule: Rule, table: np.ndarray, hot_from: int, doc: np.ndarray, line: np.ndarray, owner: np.ndarray, tokens: np.ndarray) -> np.ndarray:
    """Prefix entries of a batch's sets; ``doc`` holds the id of each set's document."""
    n = len(doc)
    sizes, keys = set_keys(n, owner, tokens)
    _, once = np.unique(keys, return_index=True)  # sets come in document order within a batch
    wanted = np.zeros(n, bool)
    wanted[once] = True
    wanted &= sizes >= rule.least
    # the smallest (doc, line) of a key in this batch stands for it
    order = np.lexsort((line, doc, keys))
    lead = order[np.concatenate(([True], keys[order][1:] != keys[order][:-1]))] if n else order
    best = dict(zip(keys[lead].tolist(), lead.tolist(), strict=True))
    keep = wanted[owner]
    owner, tokens = owner[keep], tokens[keep]
    rank = table[_bucket(tokens)]
    # rarity, then the hash: one order that all sets share
    order = T.order_in_segments(owner, (rank.astype(np.uint64) << np.uint64(56)) | (tokens >> np.uint64(8)))
    owner, tokens, rank = owner[order], tokens[order], rank[order]
    begin = np.searchsorted(owner, np.arange(n))
    pos = np.arange(len(owner)) - begin[owner]
    reach = sizes - rule.own(sizes)  # last place of the prefix
    inside = pos <= reach[owner]
    hot = rank > hot_from
    plain = np.flatnonzero(inside & ~hot)
    first_hot = np.flatnonzero(inside & hot)
    low = tokens[plain].astype(np.uint64)
    at, places = plain, pos[plain]
    if len(first_hot):
        last = np.minimum(reach + 1, sizes - 1)[owner[first_hot]]
        more = np.maximum(0, last - pos[first_hot])
        i = np.repeat(first_hot, more)
        j = i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(more) - more, more)
        low = np.concatenate((low, T.mix(T.mix(tokens[i]) * np.uint64(3) + tokens[j])))
        at, places = np.concatenate((at, i)), np.concatenate((places, pos[i]))
    out = np.zeros(len(at), rule.dtype())
    whose = owner[at]
    lead_of = np.array([best[k] for k in keys[np.flatnonzero(wanted)].tolist()], np.int64)
    stand = np.zeros(n, np.int64)
    stand[np.flatnonzero(wanted)] = lead_of
    out["tok"] = (low >> np.uint64(8)).astype(np.uint32)
    out["n"], out["pos"], out["key"] = sizes[whose], places, keys[whose]
    out["doc"], out["line"] = doc[stand[whose]], line[stand[whose]]
    out["sig"] = signatures(n, owner, tokens, rule.words)[whose]
    return out


def hot_limit(table: np.ndarray) -> int:
    """Code from which a token counts as frequent: well above what rare tokens add up to in a bucket."""
    return int(code_of(np.array([max(HOT, 8 * float(np.mean(2.0 ** (table[:: 1 << 6] / STEPS) - 1)))]))[0])


def entry_rows(docs: DataFrame, sets_of: SetMaker, rule: Rule, table: np.ndarray, shards: int) -> DataFrame:
    """docs (doc_id long, text) -> rows (shard, blob) of packed entries."""
    shared, hot_from = docs.sparkSession.sparkContext.broadcast(table), hot_limit(table)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        squeeze = zstandard.ZstdCompressor(level=1)
        ranks = shared.value
        for batch in T.slices(batches, "text"):
            text, line, owner, tokens = sets_of(batch.column(1))
            ids = batch.column(0).fill_null(np.iinfo(np.int64).max).to_numpy()
            entries = published(rule, ranks, hot_from, ids[text], line, owner, tokens)
            shard = entries["tok"] % np.uint32(shards)
            order = np.argsort((shard.astype(np.uint64) << np.uint64(32)) | entries["tok"])
            entries, shard = entries[order], shard[order]
            sides = np.searchsorted(shard, np.arange(shards + 1))
            used = np.flatnonzero(np.diff(sides))
            columns = [np.ascontiguousarray(entries[c]) for c in rule.dtype().names]
            blobs = [_pack(squeeze, [c[sides[s] : sides[s + 1]] for c in columns]) for s in used]
            yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(blobs, pa.binary())], ["shard", "blob"])

    return docs.select("doc_id", "text").mapInArrow(kernel, "shard int, blob binary")


def _pack(squeeze: Any, columns: list[np.ndarray]) -> bytes:
    """Entries, column by column: columns compress better apart."""
    return squeeze.compress(np.int64(len(columns[0])).tobytes() + b"".join(c.tobytes() for c in columns))


def _unpack(rule: Rule, blob: bytes) -> dict[str, np.ndarray]:
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(blob, max_output_size=1 << 31)
    n = int(np.frombuffer(data, np.int64, 1)[0])
    out, at = {}, 8
    for c in rule.dtype().names:
        kind = rule.dtype()[c]
        out[c] = np.frombuffer(data, kind.base, n * (kind.shape[0] if kind.shape else 1), at).reshape(n, *kind.shape)
        at += n * kind.itemsize
    return out


def _size_class(rule: Rule, n: np.ndarray) -> np.ndarray:
    """Sets whose sizes can match are in one class or in neighbouring ones."""
    return np.floor(np.log(np.maximum(n, 1)) / (np.log(rule.den / rule.num) * 1.0001)).astype(np.int64)


def _places(e: dict[str, np.ndarray]) -> np.ndarray:
    """Rank of each entry's set by document, line and key; entries of one set share it."""
    _, doc = np.unique(e["doc"], return_inverse=True)
    at = doc.astype(np.uint64) << np.uint64(32) | e["line"]
    order = np.argsort(at)
    new, other = at[order][1:] != at[order][:-1], e["key"][order][1:] != e["key"][order][:-1]
    if (other & ~new).any():  # rows of one id with other texts
        order = np.lexsort((e["key"], at))
        new, other = at[order][1:] != at[order][:-1], e["key"][order][1:] != e["key"][order][:-1]
    place = np.zeros(len(at), np.int64)
    place[order[1:]] = np.cumsum(new | other)
    return place


def _meetings(rule: Rule, e: dict[str, np.ndarray], here: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(entry, from, to): which entries each of ``here`` meets: those of its list in its size class or a neighbouring one that
    come before it.  Entries are sorted by token, size class and place.
    """
    if not len(here):
        none = np.zeros(0, np.int64)
        return none, none, none
    size, place = _size_class(rule, e["n"]), _places(e)
    part = e["tok"].astype(np.int64) * 4096 + size  # fewer than 4096 classes: sizes below 2**32
    _, at, number = np.unique(part, return_index=True, return_inverse=True)
    parts, ordered, out = part[at], number * np.int64(len(place)) + place, []
    for step in (-1, 0, 1):
        wanted = part[here] + step
        which = np.minimum(np.searchsorted(parts, wanted), len(parts) - 1)
        there = parts[which] == wanted
        left = at[which]
        stop = np.searchsorted(ordered, which * np.int64(len(place)) + place[here])
        some = np.flatnonzero(there & (stop > left))
        out.append((here[some], left[some], stop[some]))
    later, left, stop = (np.concatenate(x) for x in zip(*out, strict=True))
    order = np.argsort(later, kind="stable")
    return later[order], left[order], stop[order]


def _lists(rule: Rule, blobs: Iterable[bytes]) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """A shard's entries, one per (token, set) with the set's first place, sorted by token, size class and place; list starts."""
    parts = [_unpack(rule, b) for b in blobs]
    tok = np.concatenate([p["tok"] for p in parts])
    ordered = np.sort(tok)
    again = ordered[1:][ordered[1:] == ordered[:-1]]
    # most rare tokens come once: only the others are worth a sort by all fields
    again = again[np.concatenate(([True], again[1:] != again[:-1]))] if len(again) else again
    spot = np.minimum(np.searchsorted(again, tok), max(0, len(again) - 1))
    pick = np.flatnonzero(again[spot] == tok) if len(again) else np.zeros(0, np.int64)
    sides = np.searchsorted(pick, np.cumsum([0, *[len(p["tok"]) for p in parts]]))
    shift = np.cumsum([0, *[len(p["tok"]) for p in parts]])
    e = {c: np.concatenate([p[c][pick[sides[k] : sides[k + 1]] - shift[k]] for k, p in enumerate(parts)]) for c in rule.dtype().names}
    del parts, tok, ordered
    place, part = _places(e), e["tok"].astype(np.uint64) << np.uint64(12) | _size_class(rule, e["n"]).astype(np.uint64)
    order = np.argsort(part << np.uint64(20) | place.astype(np.uint64)) if place.max(initial=0) < 1 << 20 else np.lexsort((place, part))
    named = T.mix(e["key"][order] + T.mix(e["tok"][order].astype(np.uint64)))
    _, first = np.unique(named, return_index=True)
    order = order[np.sort(first)]
    _, count = np.unique(e["tok"][order], return_counts=True)
    order = order[np.repeat(count > 1, count)]
    e = {c: x[order] for c, x in e.items()}
    _, at = np.unique(e["tok"], return_index=True)
    return e, np.append(at, len(order))


def _possible(rule: Rule, e: dict[str, np.ndarray], i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Which pairs (i, j) of entries pass the length, positional and signature bounds."""
    nx, ny = e["n"][i], e["n"][j]
    ok = np.flatnonzero((rule.den * nx >= rule.num * ny) & (rule.den * ny >= rule.num * nx))
    i, j, nx, ny = i[ok], j[ok], nx[ok], ny[ok]
    need = rule.overlap(nx, ny)
    px, py = e["pos"][i], e["pos"][j]
    fits = np.minimum(px, py) + 1 + np.minimum(nx - px - 1, ny - py - 1) >= need
    ok, i, j, most = ok[fits], i[fits], j[fits], (nx + ny - 2 * need)[fits]
    for w in range(rule.words):
        most = most - np.bitwise_count(e["sig"][w][i] ^ e["sig"][w][j])
        fits = most >= 0
        ok, i, j, most = ok[fits], i[fits], j[fits], most[fits]
    return ok


def columns_of(rule: Rule, e: dict[str, np.ndarray] | np.ndarray) -> dict[str, Any]:
    """The entries' fields as arrays of their own."""
    return {"n": e["n"].astype(np.int64), "pos": e["pos"].astype(np.int64), "key": np.ascontiguousarray(e["key"]), "sig": [np.ascontiguousarray(e["sig"][:, w]) for w in range(rule.words)]}


def _pairs(rule: Rule, e: dict[str, np.ndarray], later: np.ndarray, left: np.ndarray, stop: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Possible pairs: number i of a meeting, and the place of one of the entries left[i] to stop[i] that entry later[i] meets."""
    count = stop - left
    ends = np.cumsum(count)
    total = int(ends[-1]) if len(ends) else 0
    for a in range(0, total, PAIR_BLOCK):
        flat = np.arange(a, min(a + PAIR_BLOCK, total))
        i = np.searchsorted(ends, flat, "right")
        y = left[i] + flat - (ends[i] - count[i])
        ok = _possible(rule, e, later[i], y)
        yield i[ok], y[ok]


def earliest(rule: Rule, e: dict[str, np.ndarray], later: np.ndarray, left: np.ndarray, stop: np.ndarray, skip: int, take: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(later, earlier, held): of each meeting the possible partners number skip to skip + take, and the entries that have more.

    Windows widen only for meetings that are still short, so a group of near copies costs as many comparisons as it has members.
    """
    got = np.zeros(len(later), np.int64)
    seen = left.copy()
    todo, width, most = np.arange(len(later)), 2 * (skip + take), skip + take
    xs, ys, held = [], [], np.zeros(len(later), bool)
    while len(todo):
        until = np.minimum(seen[todo] + width, stop[todo])
        for i, y in _pairs(rule, e, later[todo], seen[todo], until):
            if len(i):
                number = todo[i]
                rank = np.arange(len(i)) - np.searchsorted(i, i) + got[number]
                got += np.bincount(number, minlength=len(got))
                keep = (rank >= skip) & (rank < most)
                held[number[rank >= most]] = True
                xs.append(later[number[keep]])
                ys.append(y[keep])
        seen[todo] = until
        todo, width = todo[(got[todo] <= most) & (until < stop[todo])], 4 * width
    none = np.zeros(0, np.int64)
    return np.concatenate(xs) if xs else none, np.concatenate(ys) if ys else none, np.unique(later[held])


def _long(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).astype(np.uint64).view(np.int64)


def _pair_arrays(key: np.ndarray, later: np.ndarray, earlier: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs of keys."""
    if not len(later):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.lexsort((key[earlier], key[later]))
    x, y = key[later][order], key[earlier][order]
    new = np.flatnonzero(np.concatenate(([True], (x[1:] != x[:-1]) | (y[1:] != y[:-1]))))
    return _long(x[new]), _long(y[new])


def candidates(entries: DataFrame, rule: Rule) -> DataFrame:
    """Rows (later, earlier) of possible pairs, each set with its earliest possible partner of each list, rows (later)
    of sets that have more, and rows (members, first, last): the lists those are in, packed in pieces of PIECE entries.
    A longer list is a row for each PIECE of its entries as later sets, so that several tasks share it.
    """

    def merge(_: tuple, rows: pa.Table) -> pa.Table:
        import zstandard

        T.keep_memory()
        e, at = _lists(rule, [b.as_buffer() for b in rows.column("blob")])
        del rows
        cols = columns_of(rule, e)
        start = np.repeat(at[:-1], np.diff(at))
        x, y, held = earliest(rule, cols, *_meetings(rule, e, np.arange(len(start))), 0, FIRST)
        later, earlier = _pair_arrays(cols["key"], x, y)
        more = _long(np.unique(cols["key"][held]))
        kept = np.flatnonzero(np.isin(start, start[held]))
        squeeze, pieces = zstandard.ZstdCompressor(level=1), []
        edges = np.flatnonzero(np.concatenate(([True], start[kept][1:] != start[kept][:-1], [True]))) if len(kept) else np.zeros(1, np.int64)
        k = 0
        while k < len(edges) - 1:
            j = max(k + 1, int(np.searchsorted(edges, edges[k] + PIECE, "right")) - 1)
            part = kept[edges[k] : edges[j]]
            blob = _pack(squeeze, [e[c][part] for c in rule.dtype().names])
            pieces += [(blob, f, min(f + PIECE, len(part))) for f in range(0, len(part), PIECE)]
            k = j
        n, m, p = len(later), len(more), len(pieces)
        columns = [
            pa.concat_arrays([pa.array(later), pa.array(more), pa.nulls(p, pa.int64())]),
            pa.concat_arrays([pa.array(earlier), pa.nulls(m + p, pa.int64())]),
            pa.concat_arrays([pa.nulls(n + m, pa.binary()), pa.array([x[0] for x in pieces], pa.binary())]),
            pa.concat_arrays([pa.nulls(n + m, pa.int64()), pa.array([x[1] for x in pieces], pa.int64())]),
            pa.concat_arrays([pa.nulls(n + m, pa.int64()), pa.array([x[2] for x in pieces], pa.int64())]),
        ]
        del e, cols, kept, start
        T.trim_memory()
        return pa.table(columns, ["later", "earlier", "members", "first", "last"])

    return entries.groupBy("shard").applyInArrow(merge, "later long, earlier long, members binary, first long, last long")


def next_pairs(pieces: DataFrame, rule: Rule, open_bits: np.ndarray, skip: int, take: int) -> DataFrame:
    """(later, earlier): the next ``take`` possible partners, in each list, of the sets that a bit table calls open; (later)
    alone for sets that have more.
    """
    shared = pieces.sparkSession.sparkContext.broadcast(open_bits)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        T.keep_memory()
        for batch in batches:
            for blob, first, last in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                e = _unpack(rule, blob.as_buffer())
                cols = columns_of(rule, e)
                here = np.arange(first, last)
                here = here[has_bits(shared.value, cols["key"][here])]
                x, y, held = earliest(rule, cols, *_meetings(rule, e, here), skip, take)
                later, earlier = _pair_arrays(cols["key"], x, y)
                more = _long(np.unique(cols["key"][held]))
                yield pa.RecordBatch.from_arrays([pa.concat_arrays([pa.array(later), pa.array(more)]), pa.concat_arrays([pa.array(earlier), pa.nulls(len(more), pa.int64())])], ["later", "earlier"])
        T.trim_memory()

    return pieces.select("members", "first", "last").mapInArrow(kernel, "later long, earlier long")


def list_members(pieces: DataFrame, rule: Rule) -> DataFrame:
    """(list, key, entry): the members of the packed lists."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob, first, last in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                part = _unpack(rule, blob.as_buffer())
                e = np.zeros(last - first, rule.dtype())
                for c in rule.dtype().names:
                    e[c] = part[c][first:last]
                yield pa.RecordBatch.from_arrays([pa.array(e["tok"].astype(np.int64)), pa.array(_long(e["key"])), pa.array([x.tobytes() for x in e], pa.binary())], ["list", "key", "entry"])

    return pieces.select("members", "first", "last").mapInArrow(kernel, "list long, key long, entry binary")


def partner_keys(pieces: DataFrame, rule: Rule, open_bits: np.ndarray) -> DataFrame:
    """(key) of the sets that a bit table calls open and of all their possible partners; a piece names each of them once."""
    shared = pieces.sparkSession.sparkContext.broadcast(open_bits)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        T.keep_memory()
        for batch in batches:
            for blob, first, last in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                e = _unpack(rule, blob.as_buffer())
                cols = columns_of(rule, e)
                here = np.arange(first, last)
                here = here[has_bits(shared.value, cols["key"][here])]
                met = np.zeros(len(cols["key"]), bool)
                later, left, stop = _meetings(rule, e, here)
                for i, y in _pairs(rule, cols, later, left, stop):
                    met[later[i]] = met[y] = True
                yield pa.RecordBatch.from_arrays([pa.array(_long(np.unique(cols["key"][met])))], ["key"])
        T.trim_memory()

    return pieces.select("members", "first", "last").mapInArrow(kernel, "key long")


def sketches(n: int, owner: np.ndarray, tokens: np.ndarray, sizes: np.ndarray) -> pa.Array:
    """Parity signatures with at least a bit for each token: a power of two of bits, so that a longer one folds onto a shorter."""
    bits = 64 << np.maximum(0, np.ceil(np.log2(np.maximum(sizes, 1) / 64))).astype(np.int64)
    end = np.cumsum(bits)
    place = (end - bits)[owner] + (T.mix(tokens) & (bits - 1).astype(np.uint64)[owner]).astype(np.int64)
    odd = np.bincount(place, minlength=int(end[-1]) if n else 0) & 1
    data = np.packbits(odd.astype(np.uint8), bitorder="little")
    return pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.concatenate(([0], end // 8)).astype(np.int32)), pa.py_buffer(data)])


def sketched(pairs: DataFrame, sketch: DataFrame, rule: Rule) -> DataFrame:
    """The pairs (later, earlier, ...) that the sketches (key, n, sketch) of their sets do not rule out: folded to one length,
    two sketches never differ in more bits than the sets differ in tokens.
    """
    a, b = (sketch.select(F.col("key").alias(c), F.col("n").alias(f"{c}_n"), F.col("sketch").alias(f"{c}_sketch")) for c in ("later", "earlier"))
    joined = pairs.join(a, "later").join(b, "earlier").select(*pairs.columns, "later_n", "later_sketch", "earlier_n", "earlier_sketch")
    width = len(pairs.columns)

    def folded(x: np.ndarray, size: int) -> np.ndarray:
        return np.bitwise_xor.reduce(x.reshape(-1, size), axis=0) if len(x) > size else x

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nx, ny = (batch.column(width + k).to_numpy() for k in (0, 2))
            most = nx + ny - 2 * rule.overlap(nx, ny)
            ok = np.zeros(batch.num_rows, bool)
            for i, (x, y) in enumerate(zip(batch.column(width + 1), batch.column(width + 3), strict=True)):
                p, q = np.frombuffer(x.as_buffer(), "<u8"), np.frombuffer(y.as_buffer(), "<u8")
                size = min(len(p), len(q))
                ok[i] = int(np.bitwise_count(folded(p, size) ^ folded(q, size)).sum()) <= most[i]
            kept = batch.filter(pa.array(ok))
            yield pa.RecordBatch.from_arrays(kept.columns[:width], kept.schema.names[:width])

    return joined.mapInArrow(kernel, pairs.schema)


def sets_of_keys(docs: DataFrame, sets_of: SetMaker, keys: DataFrame, holders: DataFrame) -> DataFrame:
    """(key, tokens binary) of the sets named by ``keys`` (key), one row per key.

    holders (key, text_key) name a text for each key; bit tables of fixed size tell which texts to take apart and which of their
    sets to hand on, each from that text alone.  A false bit hands on a set that no pair asks for.
    """
    chosen = stage(marked(holders, key_bits(keys)), "holders")
    marks = key_bits(chosen.select(F.col("key").bitwiseXOR(F.col("text_key")).alias("key")))
    texts = key_bits(chosen.select("text_key").distinct(), "text_key")
    shared = docs.sparkSession.sparkContext.broadcast((marks, texts))

    def open_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hit = has_bits(shared.value[1], batch.column(1).to_numpy().view(np.uint64))
            yield batch.filter(pa.array(hit))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: set[int] = set()
        for batch in T.slices(open_texts(batches), "text"):
            text, _, owner, tokens = sets_of(batch.column(0))
            n = len(text)
            _, hashes = set_keys(n, owner, tokens)
            wanted = has_bits(shared.value[0], hashes ^ batch.column(1).to_numpy().view(np.uint64)[text])
            inside = wanted[owner]
            owner, tokens = owner[inside], tokens[inside]
            order = np.lexsort((tokens, owner))
            tokens, owner = tokens[order], owner[order]
            sides = np.searchsorted(owner, np.arange(n + 1))
            if len(done) > 1 << 20:
                done.clear()
            picked = []
            for i in np.flatnonzero(wanted & (np.diff(sides) > 0)).tolist():
                if (h := int(hashes[i])) not in done:
                    done.add(h)
                    picked.append(i)
            yield pa.RecordBatch.from_arrays([pa.array(hashes[picked].view(np.int64)), pa.array([tokens[sides[i] : sides[i + 1]].tobytes() for i in picked], pa.binary())], ["key", "tokens"])

    return docs.select("text", F.xxhash64("text").alias("text_key")).mapInArrow(kernel, "key long, tokens binary").dropDuplicates(["key"])


def marked(rows: DataFrame, bits: np.ndarray, column: str = "key") -> DataFrame:
    """The rows whose hash may be in a bit table."""
    shared, at = rows.sparkSession.sparkContext.broadcast(bits), rows.columns.index(column)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(has_bits(shared.value, batch.column(at).to_numpy().view(np.uint64))))

    return rows.mapInArrow(kernel, rows.schema)


def key_bits(keys: DataFrame, column: str = "key") -> np.ndarray:
    """A bit table for a frame of hashes, with 128 bits for each up to 16 MiB."""
    n = keys.count()
    low, high = KEY_BITS
    return bit_set(keys.repartition(max(1, shard_count(keys.sparkSession) // 8)), column, min(high, max(low, (128 * n).bit_length())))


def pair_keys(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("later").alias("key")).union(pairs.select("earlier"))


def verify(pairs: DataFrame, sets: DataFrame, rule: Rule) -> DataFrame:
    """The pairs (later, earlier) that reach the threshold, with the sizes of intersection and union; sets: (key, tokens)."""
    # one exchange by key, which both joins use
    a = sets.select(F.col("key").alias("later"), F.col("tokens").alias("a"))
    b = sets.select(F.col("key").alias("earlier"), F.col("tokens").alias("b"))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            inter, union = [], []
            for x, y in zip(batch.column(2), batch.column(3), strict=True):
                p, q = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = np.sort(np.concatenate((p, q)), kind="stable")
                inter.append(int(np.count_nonzero(both[1:] == both[:-1])))
                union.append(len(both) - inter[-1])
            i, u = np.array(inter, np.int64), np.array(union, np.int64)
            ok = rule.den * i >= rule.num * u
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok)), batch.column(1).filter(pa.array(ok)), pa.array(i[ok]), pa.array(u[ok])], ["later", "earlier", "common", "total"])

    joined = pairs.join(a, "later").join(b, "earlier").select("later", "earlier", "a", "b")
    return joined.mapInArrow(kernel, "later long, earlier long, common long, total long")


def components(links: DataFrame) -> DataFrame:
    """(key, label): the smallest key that links lead to, for the keys of ``links`` (a, b).  Labels double their reach each round."""
    edges = stage(links.select("a", "b").union(links.select(F.col("b"), F.col("a"))).distinct(), "edges")
    labels = stage(edges.groupBy(F.col("a").alias("key")).agg(F.least(F.min("a"), F.min("b")).alias("label")), "labels")
    while True:
        seen = edges.join(labels.select(F.col("key").alias("b"), "label"), "b").groupBy(F.col("a").alias("key")).agg(F.min("label").alias("near"))
        jump = labels.select(F.col("key").alias("label"), F.col("label").alias("far"))
        step = labels.join(seen, "key").join(jump, "label").select("key", F.least("label", "near", "far").alias("new"), "label")
        step = stage(step, "labels")
        moved = step.where("new <> label").limit(1).count()
        labels = step.select("key", F.col("new").alias("label"))
        if not moved:
            return labels
