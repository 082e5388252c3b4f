"""Encodings of record-id sets: sorted array, chunked bitmap, gap code, word-aligned runs, hybrid, sketches."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHUNK = 32768
GROUP = 31


def as_bitmaps(rows: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, bucket, bm): one fixed-size bitmap per cell and range of 32,768 ids."""
    placed = rows.withColumn("bucket", F.bitmap_bucket_number("rid")).withColumn("at", F.bitmap_bit_position("rid"))
    return placed.groupBy(*keys, "bucket").agg(F.bitmap_construct_agg("at").alias("bm"))


def or_bitmaps(chunks: DataFrame, keys: list[str]) -> DataFrame:
    return chunks.groupBy(*keys, "bucket").agg(F.bitmap_or_agg("bm").alias("bm"))


def and_bitmaps(chunks: DataFrame, keys: list[str], cells: int) -> DataFrame:
    """Intersection of ``cells`` cells; a range that one of them lacks has no common ids."""
    met = chunks.groupBy(*keys, "bucket").agg(F.bitmap_and_agg("bm").alias("bm"), F.count(F.lit(1)).alias("have"))
    return met.where(F.col("have") == cells).drop("have")


def count_bitmaps(chunks: DataFrame, keys: list[str]) -> DataFrame:
    return chunks.groupBy(*keys).agg(F.sum(F.bitmap_count("bm")).cast("long").alias("n"))


def gap_bytes(sets: DataFrame, keys: list[str]) -> DataFrame:
    """Bytes of a variable-byte gap code of each cell's sorted ids (first gap from -1)."""
    gaps = F.expr("transform(rids, (x, i) -> x - if(i = 0, -1L, element_at(rids, i)))")
    sizes = F.aggregate(gaps, F.lit(0).cast("long"), lambda a, g: a + F.when(g < 128, 1).when(g < 16384, 2).when(g < 2097152, 3).otherwise(4 + (g >= 268435456).cast("int")))
    return sets.select(*keys, F.size("rids").cast("long").alias("n"), sizes.alias("gap_bytes"))


def delta_encode(ids: np.ndarray) -> bytes:
    """Variable-byte code of the gaps of sorted ids."""
    out = bytearray()
    for gap in np.diff(ids, prepend=-1).tolist():
        while gap >= 128:
            out.append(gap & 127 | 128)
            gap >>= 7
        out.append(gap)
    return bytes(out)


def delta_decode(data: bytes) -> np.ndarray:
    b = np.frombuffer(data, np.uint8)
    ends = np.flatnonzero(b < 128)
    first = np.concatenate(([0], ends[:-1] + 1)) if len(ends) else ends
    shift = (np.arange(len(b)) - np.repeat(first, ends - first + 1)) * 7
    gaps = np.add.reduceat((b.astype(np.int64) & 127) << shift, first) if len(ends) else np.zeros(0, np.int64)
    return np.cumsum(gaps) - 1


def wah_encode(ids: np.ndarray) -> np.ndarray:
    """Words of 32 bits: literals of 31 bits, or fills (top bit, fill bit, number of groups)."""
    if not len(ids):
        return np.zeros(0, np.uint32)
    groups = np.zeros(int(ids[-1]) // GROUP + 1, np.uint32)
    np.bitwise_or.at(groups, ids // GROUP, np.left_shift(np.uint32(1), (ids % GROUP).astype(np.uint32)))
    full = np.uint32((1 << GROUP) - 1)
    kind = np.where(groups == 0, 0, np.where(groups == full, 1, 2))
    edge = np.flatnonzero(np.concatenate(([True], (kind[1:] != kind[:-1]) | (kind[1:] == 2))))
    run = np.diff(np.append(edge, len(groups)))
    return np.where(kind[edge] == 2, groups[edge], np.uint32(1 << 31) | kind[edge].astype(np.uint32) << np.uint32(30) | run.astype(np.uint32)).astype(np.uint32)


def _wah_groups(words: np.ndarray) -> np.ndarray:
    fill = words >> np.uint32(31) == 1
    times = np.where(fill, words & np.uint32((1 << 30) - 1), 1)
    value = np.where(fill, np.where(words >> np.uint32(30) & 1 == 1, np.uint32((1 << GROUP) - 1), np.uint32(0)), words)
    return np.repeat(value.astype(np.uint32), times)


def wah_decode(words: np.ndarray) -> np.ndarray:
    groups = _wah_groups(words)
    bits = np.unpackbits(groups.astype("<u4").view(np.uint8).reshape(-1, 4), axis=1, bitorder="little")[:, :GROUP]
    return np.flatnonzero(bits.ravel()).astype(np.int64)


def _wah_runs(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(end of each run in groups, its group): a fill is one run whatever its length."""
    fill = words >> np.uint32(31) == 1
    value = np.where(fill, np.where(words >> np.uint32(30) & 1 == 1, np.uint32((1 << GROUP) - 1), np.uint32(0)), words)
    return np.cumsum(np.where(fill, words & np.uint32((1 << 30) - 1), 1).astype(np.int64)), value.astype(np.uint32)


def wah_combine(a: np.ndarray, b: np.ndarray, op: str) -> np.ndarray:
    """AND or OR of two coded sets, run by run: the work follows the words, not the ids between them."""
    (end_a, x), (end_b, y) = _wah_runs(a), _wah_runs(b)
    stops = np.union1d(end_a, end_b)
    if not len(stops):
        return np.zeros(0, np.uint32)
    at = lambda ends, value: np.append(value, np.uint32(0))[np.searchsorted(ends, stops)]  # noqa: E731  past its end a set is empty
    z = at(end_a, x) & at(end_b, y) if op == "and" else at(end_a, x) | at(end_b, y)
    run, full = np.diff(stops, prepend=0), np.uint32((1 << GROUP) - 1)
    kind = np.where(z == 0, 0, np.where(z == full, 1, 2))
    edge = np.flatnonzero(np.concatenate(([True], (kind[1:] != kind[:-1]) | (kind[1:] == 2))))
    run, kind, z = np.add.reduceat(run, edge), kind[edge], z[edge]
    if kind[-1] == 0:  # a set ends with its last id
        run, kind, z = run[:-1], kind[:-1], z[:-1]
    return np.where(kind == 2, z, np.uint32(1 << 31) | kind.astype(np.uint32) << np.uint32(30) | run.astype(np.uint32)).astype(np.uint32)


def hybrid(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Id sets in chunks of CHUNK ids, each in its shorter form: keys, bucket, positions (below 2048 ids) or bm (a bitmap)."""
    placed = rows.select(*keys, "rid").distinct().withColumn("bucket", F.bitmap_bucket_number("rid")).withColumn("at", F.bitmap_bit_position("rid"))
    packed = placed.groupBy(*keys, "bucket").agg(F.bitmap_construct_agg("at").alias("bm"), F.sort_array(F.collect_list(F.col("at").cast("int"))).alias("positions"))  # at most CHUNK ids
    sparse = F.size("positions") < 2048
    return packed.select(*keys, "bucket", F.when(sparse, F.col("positions")).alias("positions"), F.when(~sparse, F.col("bm")).alias("bm"))


def hybrid_count(sets: DataFrame, keys: list[str]) -> DataFrame:
    return sets.groupBy(*keys).agg(F.sum(F.coalesce(F.size("positions"), F.bitmap_count("bm"))).cast("long").alias("n"))


def hybrid_and(sets: DataFrame, dim: str, members: list[str], keep: list[str]) -> DataFrame:
    """(keep, n): ids that every member's set holds, chunk by chunk, as bits whatever form a chunk has."""
    found = sets.where(F.col(dim).isin(members)).select(*keep, dim, "bucket", F.explode(F.coalesce("positions", _positions("bm"))).alias("at"))
    met = found.groupBy(*keep, "bucket", "at").agg(F.count(F.lit(1)).alias("have")).where(F.col("have") == len(set(members)))
    return met.groupBy(*keep).agg(F.count(F.lit(1)).alias("n"))


def _positions(column: str) -> F.Column:
    """Set bits of a bitmap chunk."""
    byte = lambda i: F.conv(F.hex(F.substr(F.col(column), (i / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("long")
    return F.filter(F.sequence(F.lit(0), F.lit(CHUNK - 1)), lambda i: F.getbit(byte(i), (i % 8).cast("int")) == 1)


def encoding_sizes(sets: DataFrame, keys: list[str]) -> DataFrame:
    """Bytes of each cell's set by encoding, and whether the codes give the ids back."""

    def measure(frames):  # noqa: ANN001, ANN202
        for frame in frames:
            rows = []
            for ids in frame["rids"]:
                x = np.asarray(ids, np.int64)
                gaps, words = delta_encode(x), wah_encode(x)
                per_chunk = np.unique(x // CHUNK, return_counts=True)[1]
                hybrid = int(np.where(per_chunk < 2048, per_chunk * 2, 4096).sum())
                same = bool(np.array_equal(delta_decode(gaps), x) and np.array_equal(wah_decode(words), x))
                rows.append((len(x), 8 * len(x), 4096 * len(per_chunk), len(gaps), 4 * len(words), hybrid, same))
            out = pd.DataFrame(rows, columns=["n", "array_bytes", "bitmap_bytes", "gap_bytes", "wah_bytes", "hybrid_bytes", "roundtrip"])
            yield pd.concat([frame[keys].reset_index(drop=True), out], axis=1)

    kinds = ", ".join(f"`{k}` {sets.schema[k].dataType.simpleString()}" for k in keys)
    return sets.select(*keys, "rids").mapInPandas(measure, f"{kinds}, n long, array_bytes long, bitmap_bytes long, gap_bytes long, wah_bytes long, hybrid_bytes long, roundtrip boolean")


def theta_counts(rows: DataFrame, keys: list[str], dim: str) -> DataFrame:
    """Approximate distinct counts of roll-ups over ``dim`` from bounded sketches."""
    child = rows.groupBy(*keys, dim).agg(F.expr("theta_sketch_agg(rid)").alias("sk"))
    return child.groupBy(*keys).agg(F.expr("theta_sketch_estimate(theta_union_agg(sk))").alias("n"))


def sketch_counts(rows: DataFrame, keys: list[str], error: float = 0.05) -> DataFrame:
    """Approximate distinct counts per cell by HyperLogLog, of bounded size whatever the cell.

    The sketch has so many registers that ``error`` is six standard errors (1.04 by the root of the registers), at most 2**21.
    """
    registers = min(21, max(4, math.ceil(2 * math.log2(6 * 1.04 / error))))
    return rows.groupBy(*keys).agg(F.hll_sketch_estimate(F.hll_sketch_agg("rid", registers)).alias("n"))


def sketch_and(rows: DataFrame, dim: str, members: list[str], keep: list[str]) -> DataFrame:
    """Approximate count of records that hold every member, from one theta sketch for each cell."""
    per = rows.where(F.col(dim).isin(members)).groupBy(*keep, dim).agg(F.expr("theta_sketch_agg(rid)").alias("sk"))
    met = per.groupBy(*keep).agg(F.expr("theta_sketch_estimate(theta_intersection_agg(sk))").alias("n"), F.count(F.lit(1)).alias("__have"))
    return met.where(F.col("__have") == len(set(members))).select(*keep, "n")
