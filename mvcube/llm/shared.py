"""Shared storage and bounded sketches used by the text operators.

``stage`` writes a frame once under the folder that ``spark.checkpoint.dir`` names and reads it back, which cuts the
lineage and survives lost executors.  ``segment_sum`` and ``segment_or`` add up fixed-size tables (bucket counts, bit sets):
their size is a parameter and never follows the data, which is what makes broadcasting them safe.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Used only on one machine (a local master) when the session names no shared folder.
FALLBACK_DIR = "/tmp/checkpoints/mvcube"
SEGMENT = 4096


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; on a cluster it has to be set."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    if not spark.conf.get("spark.master", "local").startswith("local") or spark.conf.get("spark.master", "local").startswith("local-cluster"):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that all executors share")
    return FALLBACK_DIR


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/mvcube/{name}-{uuid.uuid4().hex}"


def stage(df: DataFrame, name: str) -> DataFrame:
    """The frame written as Parquet into the shared folder and read again."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def shard_count(spark: SparkSession, factor: int = 2) -> int:
    """Shards follow the shuffle width, which is set for the size of the data."""
    return max(8, factor * int(spark.conf.get("spark.sql.shuffle.partitions")))


def _fold(df: DataFrame, how: Callable[[np.ndarray], np.ndarray], dtype: type, segments: int) -> np.ndarray:
    """Rows (segment int, table binary) folded per segment; segments * SEGMENT items reach the driver."""

    def merge(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        total = None
        for blob in rows["table"]:
            part = np.frombuffer(blob, dtype)
            total = part.copy() if total is None else how(total, part)
        return pd.DataFrame({"segment": [key[0]], "table": [total.tobytes()]})

    out = np.zeros(segments * SEGMENT, dtype)
    for row in df.groupBy("segment").applyInPandas(merge, "segment int, table binary").collect():
        out[row["segment"] * SEGMENT : (row["segment"] + 1) * SEGMENT] = np.frombuffer(row["table"], dtype)
    return out


def segment_sum(df: DataFrame, segments: int) -> np.ndarray:
    return _fold(df, np.add, np.int64, segments)


def segment_or(df: DataFrame, segments: int) -> np.ndarray:
    return _fold(df, np.bitwise_or, np.uint8, segments)


def table_rows(table: np.ndarray) -> pd.DataFrame:
    """The non-empty segments of a table, as rows for ``segment_sum`` and ``segment_or``."""
    parts = table.reshape(-1, SEGMENT)
    used = np.flatnonzero(parts.any(axis=1))
    return pd.DataFrame({"segment": used.astype(np.int32), "table": [parts[i].tobytes() for i in used]})


def bit_set(df: DataFrame, column: str, log2_bits: int) -> np.ndarray:
    """A bit for every value of a long column of hashes; the size is fixed by log2_bits alone."""
    size = max(SEGMENT, (1 << log2_bits) // 8)

    def build(frames: Iterable[pd.DataFrame]) -> Iterable[pd.DataFrame]:
        table, empty = np.zeros(size, np.uint8), True
        for frame in frames:
            if len(frame):
                empty = False
                set_bits(table, frame[column].to_numpy(np.int64).view(np.uint64))
        if not empty:
            yield table_rows(table)

    return segment_or(df.select(column).mapInPandas(build, "segment int, table binary"), size // SEGMENT)


def set_bits(table: np.ndarray, hashes: np.ndarray) -> None:
    bit = hashes & np.uint64(8 * len(table) - 1)
    np.bitwise_or.at(table, (bit >> np.uint64(3)).astype(np.int64), np.left_shift(1, (bit & np.uint64(7)).astype(np.uint8)).astype(np.uint8))


def has_bits(table: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    bit = hashes & np.uint64(8 * len(table) - 1)
    return (table[(bit >> np.uint64(3)).astype(np.int64)] >> (bit & np.uint64(7)).astype(np.uint8)) & 1 == 1


def text_of(column: str = "text") -> F.Column:
    """Null texts count as empty ones."""
    return F.coalesce(F.col(column), F.lit(""))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
