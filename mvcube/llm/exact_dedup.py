"""Exact de-duplication by progressive refinement: length, then prefix hash, then full hash.

The refinement keeps text out of every shuffle.  Only (id, length, prefix hash) travel at first; the groups that still
have more than one row after both steps are marked in a bit table of fixed size, and a second scan hashes the full
content of rows whose bit is set.  The bit only saves work: rows are grouped by length, prefix hash and SHA-256, so a
false bit costs one hash and changes nothing.

Defined cases: null text equals the empty text; a row with a null id takes part and loses against any id; repeated rows
are members of one group, and all rows that carry its largest id have ``kept`` true; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm.shared import documents, text_of

#: Bits of the table that marks surviving groups (16 KiB); its size does not follow the data.
MARK_BITS = 1 << 17
PREFIX_CHARS = 256


def surviving_marks(keys: DataFrame) -> str:
    """Hex of the bit table of (length, prefix) groups that have more than one row."""
    lengths = keys.groupBy("len").agg(F.count(F.lit(1)).alias("same_len")).where("same_len > 1")
    prefixes = keys.groupBy("len", "prefix").agg(F.count(F.lit(1)).alias("same_prefix")).where("same_prefix > 1")
    alive = prefixes.join(lengths, "len", "left_semi")
    bits = alive.select(F.pmod(F.xxhash64("len", "prefix"), F.lit(MARK_BITS)).alias("bit")).distinct()
    bytes_ = bits.groupBy((F.col("bit") / 8).cast("int").alias("at")).agg(F.bit_or(F.expr("shiftleft(1, int(bit % 8))")).alias("v"))
    table = bytearray(MARK_BITS // 8)
    for row in bytes_.toLocalIterator():  # at most MARK_BITS / 8 rows
        table[row["at"]] = row["v"]
    return bytes(table).hex()


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", prefix_chars: int = PREFIX_CHARS, digest: bool = False) -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256.

    ``text_sha256`` is null for rows that fell out before the full hash, unless ``digest`` asks for it on every row.
    """
    base = docs.select(F.col(id_col).alias("doc_id"), text_of(text_col).alias("body"))
    base = base.select("doc_id", "body", F.octet_length("body").alias("len"), F.xxhash64(F.substring("body", 1, prefix_chars)).alias("prefix"))
    table = F.lit(bytearray.fromhex(surviving_marks(base.select("len", "prefix"))))
    bit = F.pmod(F.xxhash64("len", "prefix"), F.lit(MARK_BITS)).cast("int")
    byte = F.conv(F.hex(F.substr(table, (bit / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    alive = F.getbit(byte.cast("long"), bit % 8) == 1
    full = F.sha2("body", 256)
    rows = base.select("doc_id", "len", "prefix", alive.alias("alive"), (full if digest else F.when(alive, full)).alias("text_sha256"))
    refined = rows.where("alive")
    groups = refined.groupBy("len", "prefix", "text_sha256").agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    groups = groups.select(F.col("text_sha256").alias("g_hash"), "keep_id", "group_size")
    joined = refined.join(groups, F.col("text_sha256") == F.col("g_hash"))
    columns = ["doc_id", "keep_id", "group_size", F.coalesce(F.col("doc_id") == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"), "text_sha256"]
    alone = rows.where("not alive").select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "text_sha256")
    return joined.select(*columns).unionByName(alone)


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir), digest=True)


OP10_SQL = """
SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
       doc_id = max(doc_id) OVER g AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW g AS (PARTITION BY coalesce(text, ''))
"""
