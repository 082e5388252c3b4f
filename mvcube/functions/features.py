"""Feature vectors: reduction, grid quantisation, normalisation, distances, families."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.ml.feature import PCA
from pyspark.ml.functions import array_to_vector
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCALE, CLIP = 4096, 32.0
FAMILIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def register(name: str, make: Callable[[SparkSession, str], DataFrame]) -> None:
    FAMILIES[name] = make


def families(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """(rid, feature_type, f) of several families."""
    out = None
    for n in names:
        part = FAMILIES[n](spark, sf_dir).select("rid", F.lit(n).alias("feature_type"), "f")
        out = part if out is None else out.unionByName(part)
    return out


def quantise(column: str, scale: int = SCALE, clip: float = CLIP) -> F.Column:
    return F.transform(column, lambda v: F.round(F.greatest(F.lit(-clip), F.least(F.lit(clip), v)) * scale).cast("long"))


def standardise(df: DataFrame, column: str = "x") -> DataFrame:
    """z-scores; the moments are one row of as many numbers as the vector has."""
    long = df.select(F.posexplode(column).alias("i", "v")).groupBy("i").agg(F.avg("v").alias("m"), F.stddev_pop("v").alias("s"))
    packed = long.agg(F.sort_array(F.collect_list(F.struct("i", "m", "s"))).alias("z"))
    return df.crossJoin(F.broadcast(packed)).withColumn(column, F.expr(f"transform({column}, (v, i) -> if(z[i].s > 0, (v - z[i].m) / z[i].s, 0D))")).drop("z")


def pca_loadings(df: DataFrame, dims: int, column: str = "x") -> np.ndarray:
    """Loadings (p x dims), each with its largest entry positive, rounded so that they can be stored and reused."""
    model = PCA(k=dims, inputCol="v", outputCol="o").fit(df.select(array_to_vector(column).alias("v")))
    loads = model.pc.toArray()
    flip = np.sign(loads[np.abs(loads).argmax(axis=0), np.arange(loads.shape[1])])
    return np.round(loads * flip, 6)


def project(df: DataFrame, loadings: np.ndarray, column: str = "x") -> DataFrame:
    """The vectors in the loadings' space, as DataFrame functions."""
    rows = [F.array(*[F.lit(float(v)) for v in col]) for col in loadings.T]
    reduced = [F.aggregate(F.zip_with(column, r, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v) for r in rows]
    return df.withColumn(column, F.array(*reduced))


def distance(a: str, b: str, kind: str = "euclidean") -> F.Column:
    if kind == "l1":
        return F.expr(f"aggregate(zip_with({a}, {b}, (x, y) -> abs(x - y)), 0D, (s, x) -> s + x)")
    if kind == "cosine":
        dot = lambda p, q: f"aggregate(zip_with({p}, {q}, (x, y) -> x * y), 0D, (s, x) -> s + x)"
        return F.expr(f"1 - {dot(a, b)} / sqrt({dot(a, a)} * {dot(b, b)})")
    return F.expr(f"sqrt(aggregate(zip_with({a}, {b}, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))")


def l2_normalise(column: str) -> F.Column:
    norm = F.sqrt(F.aggregate(column, F.lit(0.0), lambda s, v: s + v * v))
    return F.transform(column, lambda v: F.when(norm > 0, v / norm).otherwise(0.0))


def major_bins(column: str, top: int) -> F.Column:
    """Positions of the ``top`` largest entries, the lower position first among equals."""
    return F.expr(f"transform(slice(array_sort(transform({column}, (v, i) -> struct(-v as n, i as i))), 1, {top}), s -> s.i)")


def band(column: str, cuts: list[float]) -> F.Column:
    """Number of cuts at or below the value."""
    return sum(((F.col(column) >= c).cast("int") for c in cuts), F.lit(0))
