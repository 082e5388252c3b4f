"""Mixing sources to target weights: expressed in DataFrame functions throughout.

Targets share ``budget`` times all words by weight.  A source's target stops at ``max_rate`` times its size; what is cut
off is shared again by weight until no target is above its limit.  That fixed point needs no loop: sorted by limit per
weight, the sources that reach their limit come first, so running sums give the level at which the rest meet the budget.

A document is emitted floor(rate) times plus one more time with probability equal to the fraction; the draw is a hash of
seed, source and id, so reruns agree whatever the partitioning.

Defined cases: null text has size 0; null source is a source of its own, ordered last; an empty table gives no rows;
size-0 sources get target 0; rows that share an id and source share one draw.
The single-task window runs over one row per *source* (a dimension), never over documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mvcube.llm.shared import documents, stage, text_of

WEIGHTS = (5, 2, 1)
BUDGET = 1.5
MAX_RATE = 2.0
SEED = 42
#: Up to so many sources the table of targets (a few numbers for each) is broadcast; beyond, Spark picks the join.
BROADCAST_SOURCES = 50_000
WORD_RUN = r"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*"


def word_count(text: F.Column) -> F.Column:
    """Words outside 0x20 and 0x09-0x0D: each word with the white space behind it becomes one character."""
    body = F.regexp_replace(text, r"^[\x20\x09-\x0D]+", "")
    return F.length(F.regexp_replace(body, WORD_RUN, "x")).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, max_rate: float = MAX_RATE) -> DataFrame:
    """(source, source_size) -> source, source_size, weight, target, rate."""
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    pick = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int"))
    listed = sizes.select("source", "source_size", pick.alias("weight")).withColumn("limit", F.col("source_size") * F.lit(float(max_rate)))
    by_level = Window.orderBy((F.col("limit") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before, after = by_level.rowsBetween(Window.unboundedPreceding, -1), by_level.rowsBetween(0, Window.unboundedFollowing)
    all_rows = Window.partitionBy(F.lit(1))
    level = (F.sum("source_size").over(all_rows) * F.lit(float(budget)) - F.coalesce(F.sum("limit").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    levelled = listed.withColumn("level", level).withColumn("open_level", F.when(F.col("limit") / F.col("weight") > F.col("level"), F.col("level")))
    stop = F.max("open_level").over(all_rows)
    stopped = levelled.withColumn("stop", stop)
    target = F.least(F.col("limit"), F.coalesce(F.col("stop") * F.col("weight"), F.col("limit")))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    return stopped.withColumn("target", target).withColumn("rate", rate).select("source", "source_size", "weight", "target", "rate")


def copies(rate: F.Column, key: list[F.Column], seed: int = SEED) -> F.Column:
    """floor(rate) plus a Bernoulli draw on the fraction; the 53 upper bits of a hash make the uniform number."""
    draw = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *key), 11).cast("double") / F.lit(float(1 << 53))
    return (F.floor(rate) + F.when(draw < rate - F.floor(rate), 1).otherwise(0)).cast("int")


def _targets_for_join(docs: DataFrame, text_col: str, source_col: str, weights: tuple[float, ...], budget: float, max_rate: float) -> DataFrame:
    """(__mix_source, __mix_source_size, __mix_target, __mix_rate) of docs: written down, counted, and broadcast if it is small."""
    sizes = docs.select(F.col(f"`{source_col}`").alias("source"), word_count(text_of(text_col)).alias("size")).groupBy("source").agg(F.sum("size").alias("source_size"))
    named = source_targets(sizes, weights, budget, max_rate).select(*[F.col(c).alias(f"__mix_{c}") for c in ("source", "source_size", "target", "rate")])
    targets = stage(named, "targets")
    return F.broadcast(targets) if targets.count() <= BROADCAST_SOURCES else targets


def mix_plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, max_rate: float = MAX_RATE, seed: int = SEED) -> DataFrame:
    """One row per input row: doc_id, source, size, source_size, target, rate, copies."""
    targets = _targets_for_join(docs, text_col, source_col, weights, budget, max_rate)
    sized = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(text_of(text_col)).alias("size"))
    joined = sized.join(targets, F.col("source").eqNullSafe(F.col("__mix_source")))
    drawn = copies(F.col("__mix_rate"), [F.col("source"), F.col("doc_id")], seed).alias("copies")
    return joined.select("doc_id", "source", "size", F.col("__mix_source_size").alias("source_size"), F.col("__mix_target").alias("target"), F.col("__mix_rate").alias("rate"), drawn)


def mix_documents(docs: DataFrame, text_col: str = "text", source_col: str = "source", id_col: str = "doc_id", weights: tuple[float, ...] = WEIGHTS, budget: float = BUDGET, max_rate: float = MAX_RATE, seed: int = SEED) -> DataFrame:
    """The mixed table itself: the columns of ``docs``, each row as often as its copies say.  No text is shuffled."""
    targets = _targets_for_join(docs, text_col, source_col, weights, budget, max_rate).select("__mix_source", "__mix_rate")
    joined = docs.join(targets, docs[source_col].eqNullSafe(F.col("__mix_source")))
    counted = joined.withColumn("__mix_times", copies(F.col("__mix_rate"), [docs[source_col], docs[id_col]], seed)).where("__mix_times > 0")
    return counted.withColumn("__mix_copy", F.explode(F.sequence(F.lit(1), F.col("__mix_times")))).select(*[F.col(f"`{c}`") for c in docs.columns])


def op8_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mix_plan(documents(spark, sf_dir))
    return plan.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "source", "copies")
