"""Accuracy and cost measures of clustering structures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators.kmeans import distance2, width_of
from mvcube.plans.store import persist, shared_path


def cell_quality(members: DataFrame, clusters: DataFrame, feats: DataFrame, keys: list[str], width: int | None = None) -> DataFrame:
    """keys, n, q_stored (mean distance to the stored centre) and q_mean (to the mean of the cluster's members)."""
    width = width_of(feats) if width is None else width
    rows = persist(members.select(*keys, "cid", "rid").join(feats, "rid"), shared_path(feats.sparkSession, "rows"))
    middle = rows.groupBy(*keys, "cid").agg(F.array(*[F.avg(F.col("f")[i]) for i in range(width)]).alias("middle"))
    placed = rows.join(clusters.select(*keys, "cid", "centre").join(middle, [*keys, "cid"]), [*keys, "cid"])
    to_mean = F.expr("sqrt(aggregate(zip_with(f, middle, (x, y) -> (x - y) * (x - y)), 0d, (s, x) -> s + x))")
    return placed.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.avg(F.sqrt(distance2("f", "centre").cast("double"))).alias("q_stored"), F.avg(to_mean).alias("q_mean"))


def cube_quality(cells: DataFrame, exponent: float = 0.5) -> DataFrame:
    """Weighted mean of the cells' qualities; a cell's weight is its size to the power ``exponent``."""
    w = F.pow(F.col("n").cast("double"), F.lit(exponent))
    return cells.agg(F.count(F.lit(1)).alias("cells"), (F.sum(F.col("q_stored") * w) / F.sum(w)).alias("q_stored"), (F.sum(F.col("q_mean") * w) / F.sum(w)).alias("q_mean"))


def ratio(q_base: float, q: float) -> float:
    """Quality ratio against a baseline: above 1, the method is better than the baseline."""
    return q_base / q if q else float("nan")


def speedup(seconds_base: float, seconds: float) -> float:
    return seconds_base / seconds if seconds else float("nan")


def agreement(a: DataFrame, b: DataFrame, keys: list[str]) -> DataFrame:
    """Rand index, plain and adjusted for chance, of two assignments (keys, rid, cid) per cell, from their contingency table."""
    both = a.select(*keys, "rid", F.col("cid").alias("a")).join(b.select(*keys, "rid", F.col("cid").alias("b")), [*keys, "rid"])
    cells = both.groupBy(*keys, "a", "b").agg(F.count(F.lit(1)).alias("m"))
    pairs = lambda c: F.col(c) * (F.col(c) - 1) / 2
    rows = cells.groupBy(*keys, "a").agg(F.sum("m").alias("m")).groupBy(*keys).agg(F.sum(pairs("m")).alias("pa"))
    cols = cells.groupBy(*keys, "b").agg(F.sum("m").alias("m")).groupBy(*keys).agg(F.sum(pairs("m")).alias("pb"))
    both_in = cells.groupBy(*keys).agg(F.sum(pairs("m")).alias("pab"), F.sum("m").alias("n"))
    joined = both_in.join(rows, keys).join(cols, keys).where("n > 1")
    rand = (pairs("n") + 2 * F.col("pab") - F.col("pa") - F.col("pb")) / pairs("n")
    chance, most = F.col("pa") * F.col("pb") / pairs("n"), (F.col("pa") + F.col("pb")) / 2
    return joined.select(*keys, "n", rand.alias("rand"), F.when(most == chance, 1.0).otherwise((F.col("pab") - chance) / F.nullif(most - chance, F.lit(0.0))).alias("adjusted"))
