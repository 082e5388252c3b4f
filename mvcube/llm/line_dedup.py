"""Line de-duplication by an exact set-similarity join.

A line is the set of its words.  Lines come in the order of (doc_id, number); a line goes when an earlier line anywhere in
the input has a Jaccard similarity of at least 0.8 with it.  Matches are judged on the input: an earlier line counts even
if it goes itself, so the result does not depend on the order of work.

Defined cases: lines without words always stay; null text is one empty line; a null id comes last; rows with the same id and
text are one document; rows with the same id but other text tie on place and are ordered by content hash; text of any
length is read whole; an empty table gives no rows; lines of up to three words match only lines of the same words.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import setjoin as S
from mvcube.llm import textops as T
from mvcube.llm.shared import documents, has_bits, shard_count, stage, text_of

RULE = S.Rule(num=4, den=5, words=2, least=4)
NO_ID = np.iinfo(np.int64).max
#: Each further round meets so many times the partners of the one before.
ROUND = 8


def line_sets(column: pa.Array) -> S.Sets:
    """The word sets of all lines of a batch."""
    raw, off = T.buffers(column)
    starts, _, hashes, _ = T.words(raw, off)
    feeds = np.flatnonzero(raw == 10)
    n_before = np.searchsorted(feeds, off[:-1])  # line ends before each text
    lines_before = n_before + np.arange(len(off) - 1)
    total = len(feeds) + len(off) - 1
    counts = np.diff(np.append(lines_before, total))
    # a line begins with its text or behind a line end; words lie in the order of lines
    begins = np.sort(np.concatenate((off[:-1], feeds + 1)), kind="stable") if total else off[:0]
    line_of_word = np.repeat(np.arange(total), np.diff(np.append(np.searchsorted(starts, begins), len(starts))))
    text = np.repeat(np.arange(len(off) - 1), counts)
    number = (np.arange(total) - lines_before[text]).astype(np.int64)
    owner, tokens = T.unique_in_segments(line_of_word, hashes)
    return text, number, owner, tokens


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), text_of(text_col).alias("text"))


def matched_keys(docs: DataFrame, table: np.ndarray, holders: DataFrame) -> DataFrame:
    """Keys of word sets with a different, earlier set of similarity 0.8 or more; docs (doc_id, text), holders (key, text_key).

    A set first meets its earliest possible partner of each list.  Sets still open meet their further partners in rounds,
    ROUND times as many in each, and leave with their first match.
    """
    met = stage(S.candidates(S.entry_rows(docs, line_sets, RULE, table, shard_count(docs.sparkSession, 1)), RULE), "met")
    pairs = stage(met.where("earlier IS NOT NULL").select("later", "earlier").distinct(), "pairs")
    pieces = met.where("members IS NOT NULL")
    found = [stage(S.verify(pairs, S.sets_of_keys(docs, line_sets, S.pair_keys(pairs), holders), RULE).select("later").distinct(), "found")]
    still, sets = met.where("earlier IS NULL AND later IS NOT NULL").select("later").distinct(), None
    skip, take = S.FIRST, ROUND
    while True:
        still = stage(still.join(found[-1], "later", "left_anti"), "open")
        if not still.limit(1).count():
            break
        open_bits = S.key_bits(still, "later")
        if sets is None:
            sets = stage(S.sets_of_keys(docs, line_sets, S.partner_keys(pieces, RULE, open_bits).distinct(), holders), "sets")
        again = stage(S.next_pairs(pieces, RULE, open_bits, skip, take).distinct().join(still, "later", "left_semi"), "pairs")
        found.append(stage(S.verify(again.where("earlier IS NOT NULL"), sets, RULE).select("later").distinct(), "found"))
        still = again.where("earlier IS NULL").select("later")
        skip, take = skip + take, take * ROUND
    keys = found[0]
    for more in found[1:]:
        keys = keys.union(more)
    return keys.select(F.col("later").alias("key"))


def removed_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(doc_id, text_key, line) of the lines to remove, rows that repeat name theirs again; and the rows of ``scan_sets``."""
    rows = _keyed(docs, id_col, text_col)
    scanned = stage(S.scan_sets(rows, line_sets), "lines")
    lines = scanned.where("n > 0").select("doc_id", "text_key", "line", "key")
    table = S.rarity_table(scanned)
    place = F.struct(F.coalesce("doc_id", F.lit(NO_ID)).alias("d"), F.col("line").alias("l"), F.col("text_key").alias("t"))
    firsts = stage(lines.groupBy("key").agg(F.min(place).alias("first"), F.max(place).alias("last")), "firsts")
    near = stage(matched_keys(rows, table, firsts.select("key", F.col("first.t").alias("text_key"))), "near")
    # only keys that may have an earlier match are shuffled; a key may come from both sides
    matched = S.marked(firsts, S.key_bits(near)).join(near, "key").select("key", "first", F.lit(True).alias("near"))
    copied = firsts.where("first <> last").select("key", "first", F.lit(False).alias("near"))
    touched = stage(matched.unionByName(copied), "touched")
    some = S.marked(lines, S.key_bits(touched))  # only lines whose key may be touched are shuffled
    return some.join(touched, "key").where(F.col("near") | (place != F.col("first"))).select("doc_id", "text_key", "line"), scanned


def line_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_lines, n_removed, removed (sorted line numbers)."""
    lines, scanned = removed_lines(docs, id_col, text_col)
    removed = lines.groupBy(F.col("doc_id").alias("r_id"), F.col("text_key").alias("r_key")).agg(F.sort_array(F.collect_set("line")).alias("gone"))
    rows = scanned.where("last").select("doc_id", "text_key", (F.col("line") + 1).cast("long").alias("n_lines"))
    joined = rows.join(removed, F.col("doc_id").eqNullSafe(F.col("r_id")) & (F.col("text_key") == F.col("r_key")), "left")
    gone = F.coalesce("gone", F.array().cast("array<int>"))
    return joined.select("doc_id", "n_lines", F.size(gone).cast("long").alias("n_removed"), gone.alias("removed"))


def drop_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_empty: bool = False) -> DataFrame:
    """The table with matched lines cut out of its texts, with all its columns.

    Only documents that lose lines (by a bit table of fixed size) are shuffled.  A document none of whose words are left
    goes, unless ``keep_empty``.
    """
    names = docs.columns
    removed = stage(removed_lines(docs, id_col, text_col)[0].groupBy(F.col("doc_id").alias("__ld_rid"), F.col("text_key").alias("__ld_rkey")).agg(F.collect_set("line").alias("__ld_gone")), "removed")
    bits = S.key_bits(removed, "__ld_rkey")
    shared = docs.sparkSession.sparkContext.broadcast(bits)

    def flag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            key = batch.column(batch.num_columns - 1).to_numpy()
            hit = has_bits(shared.value, key.view(np.uint64))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hit)], [*batch.schema.names, "__ld_hit"])

    keyed = docs.withColumn("__ld_key", F.xxhash64(text_of(text_col)))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in keyed.schema)
    flagged = keyed.mapInArrow(flag, f"{kinds}, `__ld_hit` boolean")
    joined = flagged.where("__ld_hit").join(removed, F.col(id_col).cast("long").eqNullSafe(F.col("__ld_rid")) & (F.col("__ld_key") == F.col("__ld_rkey")), "left")
    pieces = F.split(text_of(text_col), "\n", -1)
    left = F.filter(pieces, lambda _, i: ~F.array_contains(F.col("__ld_gone"), i))
    text = F.when(F.col("__ld_gone").isNull(), F.col(text_col)).otherwise(F.array_join(left, "\n"))
    cut = joined.withColumn(text_col, text)
    if not keep_empty:
        cut = cut.where(F.col("__ld_gone").isNull() | F.col(text_col).rlike(r"[^\x20\x09-\x0D]"))
    pick = [F.col(f"`{c}`") for c in names]
    return cut.select(*pick).unionByName(flagged.where("NOT __ld_hit").select(*pick))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_report(documents(spark, sf_dir))
