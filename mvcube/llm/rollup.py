"""Delta-maintained token rollups.

A batch of changes (inserts, deletes, revised counts) is reduced to signed sums by source, language and tokenizer version
and written as one delta.  A batch counts once its commit marker exists; committing the same batch id again changes
nothing, and a batch that died before its marker is overwritten by the next try.  Totals are the sums of the latest
snapshot and of the committed deltas after it, so no change ever reads the documents again.

Defined cases: null source, language or tokenizer are groups of their own; null counts are 0; within a batch each row is
one change (``dedupe_on`` names columns on which repeated deliveries are dropped first); groups whose documents and
tokens both come to 0 leave the totals; an empty batch commits and adds nothing; other columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm.mixing import word_count
from mvcube.llm.shared import documents, fresh_path, stage, text_of

KEYS = ["source", "lang", "tokenizer"]
DELTA_SCHEMA = "source string, lang string, tokenizer string, n_docs long, n_tokens long, batch string"


class TokenRollup:
    """Additive totals under one folder of the shared store."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self, path: str):  # noqa: ANN202
        jvm = self.spark._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _listed(self, folder: str) -> list[str]:
        fs, p = self._fs(f"{self.path}/{folder}")
        return sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []

    def _mark(self, path: str) -> None:
        fs, p = self._fs(path)
        fs.create(p, True).close()

    def committed(self) -> list[str]:
        return self._listed("commits")

    def commit(self, batch: str, changes: DataFrame, dedupe_on: list[str] | None = None) -> bool:
        """Applies the changes (op, source, lang, tokenizer, tokens, old_tokens) once; False if the batch is known."""
        if batch in self.committed() or batch in self._folded()[1]:
            return False
        rows = changes.dropDuplicates(dedupe_on) if dedupe_on else changes
        new, old = F.coalesce(F.col("tokens"), F.lit(0)), F.coalesce(F.col("old_tokens"), F.lit(0))
        docs = F.when(F.col("op") == "insert", 1).when(F.col("op") == "delete", -1).when(F.col("op") == "revise", 0)
        tokens = F.when(F.col("op") == "insert", new).when(F.col("op") == "delete", -old).when(F.col("op") == "revise", new - old)
        known = F.when(docs.isNull(), F.raise_error(F.concat(F.lit("unknown op: "), F.coalesce(F.col("op"), F.lit("null"))))).otherwise(docs)
        signed = rows.groupBy(*KEYS).agg(F.sum(known).cast("long").alias("n_docs"), F.sum(tokens).cast("long").alias("n_tokens"))
        signed.withColumn("batch", F.lit(batch)).write.mode("overwrite").parquet(f"{self.path}/deltas/{batch}")
        self._mark(f"{self.path}/commits/{batch}")
        return True

    def _folded(self) -> tuple[str | None, list[str]]:
        """The latest finished snapshot and the batches in it."""
        done = self._listed("snapshot_marks")
        if not done:
            return None, []
        return done[-1], [r[0] for r in self.spark.read.parquet(f"{self.path}/snapshots/{done[-1]}/batches").toLocalIterator()]

    def _state(self) -> tuple[str | None, list[str], list[str]]:
        """One look at the store: the latest snapshot, the batches in it, the committed batches after it."""
        committed = self.committed()
        snapshot, folded = self._folded()
        return snapshot, folded, [b for b in committed if b not in set(folded)]

    def _signed(self, snapshot: str | None, after: list[str]) -> DataFrame:
        deltas = [f"{self.path}/deltas/{b}" for b in after]
        if snapshot:
            deltas.append(f"{self.path}/snapshots/{snapshot}/totals")
        return self.spark.read.schema(DELTA_SCHEMA).parquet(*deltas) if deltas else self.spark.createDataFrame([], DELTA_SCHEMA)

    def totals(self) -> DataFrame:
        snapshot, _, after = self._state()
        return self._totals(snapshot, after)

    def _totals(self, snapshot: str | None, after: list[str]) -> DataFrame:
        summed = self._signed(snapshot, after).groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        return summed.where("n_docs <> 0 OR n_tokens <> 0")

    def compact(self) -> None:
        """Folds the committed deltas into a new snapshot; readers see the old state until its marker exists.

        Totals and batch list come from one look at the store, so a batch that commits meanwhile is in neither and stays a delta.
        Compactors at the same time write snapshots of different names, each complete; the last name counts.
        """
        snapshot, folded, after = self._state()
        name = f"{len(self._listed('snapshot_marks')):08d}-{uuid.uuid4().hex}"
        self._totals(snapshot, after).withColumn("batch", F.lit(f"snapshot-{name}")).write.mode("overwrite").parquet(f"{self.path}/snapshots/{name}/totals")
        self.spark.createDataFrame([(b,) for b in sorted({*folded, *after})], "batch string").write.mode("overwrite").parquet(f"{self.path}/snapshots/{name}/batches")
        self._mark(f"{self.path}/snapshot_marks/{name}")


TOKENIZERS: dict[str, Callable[[F.Column], F.Column]] = {
    "words": word_count,
    "bytes4": lambda text: F.floor((F.octet_length(text) + 3) / 4).cast("long"),
}
JUNK = "[!#$%&*]"


def counted(docs: DataFrame) -> DataFrame:
    """A narrow row per document and tokenizer version: doc_id, keys, tokens, and revised (tokens without junk marks)."""
    clean = F.regexp_replace(text_of(), JUNK, "")
    each = F.array(*[F.struct(F.lit(k).alias("tokenizer"), count(text_of()).alias("tokens"), count(clean).alias("revised")) for k, count in TOKENIZERS.items()])
    return docs.select("doc_id", "source", "lang", F.inline(each))


def op3_token_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Load all documents, take down toxic ones, revise those of low quality after removal of junk marks, replay the load.

    Texts are counted before any join, so that none is shuffled.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    toxic = labels.where("toxic = 1").select("doc_id").distinct()
    poor = labels.where("quality = 0").select("doc_id").distinct().join(toxic, "doc_id", "left_anti")
    counts = stage(counted(documents(spark, sf_dir)), "counts")
    none = F.lit(None).cast("long")
    load = counts.select(F.lit("insert").alias("op"), *KEYS, "tokens", none.alias("old_tokens"))
    gone = counts.join(toxic, "doc_id", "left_semi").select(F.lit("delete").alias("op"), *KEYS, none.alias("tokens"), F.col("tokens").alias("old_tokens"))
    revised = counts.join(poor, "doc_id", "left_semi").select(F.lit("revise").alias("op"), *KEYS, F.col("revised").alias("tokens"), F.col("tokens").alias("old_tokens"))
    rollup = TokenRollup(spark, fresh_path(spark, "rollup"))
    rollup.commit("0001-load", load)
    rollup.commit("0002-takedown", gone)
    rollup.compact()
    rollup.commit("0003-clean", revised)
    rollup.commit("0001-load", load)  # delivered again: no effect
    return rollup.totals()


_COUNTS = {"words": r"len(regexp_extract_all({t}, '[^\x20\x09-\x0D]+'))", "bytes4": "(strlen({t}) + 3) // 4"}
OP3_SQL = (
    "WITH d AS (SELECT doc_id, source, lang, CASE WHEN doc_id IN (SELECT doc_id FROM labels WHERE quality = 0) "
    "THEN regexp_replace(coalesce(text, ''), '[!#$%&*]', '', 'g') ELSE coalesce(text, '') END AS t FROM documents "
    "WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)), e AS ("
    + " UNION ALL ".join(f"SELECT source, lang, '{k}' AS tokenizer, {v.format(t='t')} AS n FROM d" for k, v in _COUNTS.items())
    + ") SELECT source, lang, tokenizer, count(*) AS n_docs, CAST(sum(n) AS BIGINT) AS n_tokens FROM e GROUP BY ALL"
)
