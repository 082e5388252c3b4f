"""Measures of cells under overlap: holistic, semi-holistic and (deliberately) naive forms.

A roll-up takes child cells and drops dimensions.  Holistic forms read the raw value of every record of the union of the
children; semi-holistic forms add up the children and correct by the records that occur in several of them, so only those
raw values are read.  Only an aggregated dimension that is overlapping can repeat records.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mvcube.functions.ridset import as_bitmaps, count_bitmaps, or_bitmaps
from mvcube.operators.kmeans import width_of
from mvcube.plans.store import persist, shared_path

#: Class of each measure without and with overlap.
REGISTRY = [
    ("count", "distributive", "algebraic"), ("max", "distributive", "distributive"), ("mean", "algebraic", "semi-holistic"), ("median", "holistic", "holistic"),
    ("min", "distributive", "distributive"), ("mode", "holistic", "holistic"), ("ridset", "distributive", "distributive"), ("std", "algebraic", "semi-holistic"),
    ("structure", "not discussed", "(semi-)holistic"), ("sum", "distributive", "semi-holistic"),
]


def registry(expanded: DataFrame, dims: dict[str, str], keep: list[str]) -> DataFrame:
    """Class of each measure and, by kind of the dimension dropped (``dims``: disjoint, overlapping), the number of targets in which
    child cells combined without a look at records give the exact measure; null for measures that child results cannot give."""
    expanded = persist(expanded.select(*keep, *dims.values(), "rid", "value"), shared_path(expanded.sparkSession, "expanded"))  # read five times
    once = exact(expanded, keep)
    out = expanded.sparkSession.createDataFrame(REGISTRY, "measure string, disjoint string, overlapping string")
    near = lambda a, b: F.abs(a - b) <= F.lit(1e-6) * F.abs(b)
    for kind, dim in dims.items():
        up = child_cells(expanded, [*keep, dim]).groupBy(*keep).agg(F.sum("n").alias("c_n"), F.sum("s1").alias("s1"), F.sum("s2").alias("s2"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
        sets = count_bitmaps(or_bitmaps(as_bitmaps(expanded, [*keep, dim]), keep), keep).withColumnRenamed("n", "ids")
        both = once.join(up, keep).join(sets, keep)
        mean = F.col("s1") / F.col("c_n")
        std = F.sqrt(F.greatest(F.col("s2") / F.col("c_n") - mean * mean, F.lit(0.0)))
        same = {
            "count": F.col("c_n") == F.col("n"), "max": F.col("hi") == F.col("value_max"), "mean": near(mean, F.col("value_mean")), "min": F.col("lo") == F.col("value_min"),
            "ridset": F.col("ids") == F.col("n"), "std": near(std, F.col("value_std")), "sum": near(F.col("s1"), F.col("value_sum")),
        }
        counted = both.agg(*[F.count_if(c).alias(m) for m, c in same.items()]).select(F.explode(F.map_from_arrays(F.array(*map(F.lit, same)), F.array(*same))).alias("measure", f"same_{kind}"))
        out = out.join(counted, "measure", "left")
    return out


def child_cells(expanded: DataFrame, dims: list[str], value: str = "value") -> DataFrame:
    """Child cells with the sums that roll-ups start from; a record counts once per cell."""
    once = expanded.dropDuplicates([*dims, "rid"])
    return once.groupBy(*dims).agg(F.count(F.lit(1)).alias("n"), F.sum(value).alias("s1"), F.sum(F.col(value) * F.col(value)).alias("s2"), F.min(value).alias("lo"), F.max(value).alias("hi"))


def naive(expanded: DataFrame, dims: list[str], keep: list[str], value: str = "value") -> DataFrame:
    """Adds up child counts and sums; wrong wherever a record is in several children."""
    return child_cells(expanded, dims, value).groupBy(*keep).agg(F.sum("n").alias("naive_n"), F.sum("s1").alias("naive_sum"))


def exact(expanded: DataFrame, keep: list[str], value: str = "value") -> DataFrame:
    """Count and, from raw values of the union, sum, mean, deviation, min, max, median, mode."""
    once = expanded.select(*keep, "rid", value).dropDuplicates([*keep, "rid"])
    return once.groupBy(*keep).agg(
        F.count(F.lit(1)).alias("n"), F.sum(value).alias("value_sum"), F.avg(value).alias("value_mean"), F.stddev_pop(value).alias("value_std"), F.min(value).alias("value_min"), F.max(value).alias("value_max"),
        F.median(value).alias("value_median"), F.count(F.lit(1)).alias("accessed"),
    )


def repeats(expanded: DataFrame, dims: list[str], keep: list[str]) -> DataFrame:
    """(keep, rid, times) of records that occur in two or more children of a target."""
    once = expanded.select(*dims, "rid").dropDuplicates([*dims, "rid"])
    return once.groupBy(*keep, "rid").agg(F.count(F.lit(1)).alias("times")).where("times > 1")


def semi(expanded: DataFrame, records: DataFrame, dims: list[str], keep: list[str], value: str = "value") -> DataFrame:
    """Count, sum, mean and deviation of targets from child sums and the raw values of repeated records only."""
    raw = records.select(F.col("rid").alias("r_rid"), F.col(value).alias("x"))
    twice = repeats(expanded, dims, keep).join(raw, F.col("rid") == F.col("r_rid"))
    over = twice.groupBy(*[F.col(k).alias(f"o_{k}") for k in keep]).agg(F.sum(F.col("times") - 1).alias("dn"), F.sum(F.col("x") * (F.col("times") - 1)).alias("d1"), F.sum(F.col("x") * F.col("x") * (F.col("times") - 1)).alias("d2"), F.count(F.lit(1)).alias("accessed"))
    total = child_cells(expanded, dims, value).groupBy(*keep).agg(F.sum("n").alias("n"), F.sum("s1").alias("s1"), F.sum("s2").alias("s2"), F.min("lo").alias("value_min"), F.max("hi").alias("value_max"))
    on = [F.col(k) == F.col(f"o_{k}") for k in keep]
    both = total.join(over, on, "left") if keep else total.crossJoin(over)
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    n, s1, s2 = F.col("n") - zero("dn"), F.col("s1") - zero("d1"), F.col("s2") - zero("d2")
    return both.select(*keep, n.cast("long").alias("n"), s1.alias("value_sum"), (s1 / n).alias("value_mean"), F.sqrt(F.greatest(s2 / n - (s1 / n) * (s1 / n), F.lit(0.0))).alias("value_std"), "value_min", "value_max", zero("accessed").cast("long").alias("accessed"))


def mode(expanded: DataFrame, keep: list[str], column: str) -> DataFrame:
    """Most frequent value per cell, the smallest among ties."""
    once = expanded.select(*keep, "rid", column).dropDuplicates([*keep, "rid"])
    counted = once.groupBy(*keep, column).agg(F.count(F.lit(1)).alias("times"))
    return counted.groupBy(*keep).agg(F.min_by(F.col(column), F.struct(-F.col("times"), F.col(column))).alias("mode"), F.max("times").alias("times"))


def mean_feature(expanded: DataFrame, feats: DataFrame, keep: list[str], width: int | None = None) -> DataFrame:
    """Element-wise sums and means of the features of each cell's records: keep, bin, total, mean.

    One sum for each of the ``width`` elements (taken from a row if not given), so that rows are never multiplied by the width.
    """
    width = width_of(feats) if width is None else width
    once = expanded.select(*keep, "rid").dropDuplicates([*keep, "rid"])
    sums = once.join(feats, "rid").groupBy(*keep).agg(F.array(*[F.sum(F.col("f")[i]) for i in range(width)]).alias("totals"), F.count(F.lit(1)).alias("__n"))
    return sums.select(*keep, F.posexplode("totals").alias("bin", "total"), "__n").select(*keep, "bin", "total", (F.col("total") / F.col("__n")).alias("mean"))


def major_bins(expanded: DataFrame, feats: DataFrame, keep: list[str], top: int, width: int | None = None) -> DataFrame:
    """The ``top`` largest bins of each cell's mean feature."""
    order = Window.partitionBy(*keep).orderBy(F.col("total").desc(), "bin")
    return mean_feature(expanded, feats, keep, width).withColumn("place", F.row_number().over(order)).where(F.col("place") <= top).select(*keep, "place", "bin", "total")


def ranked(expanded: DataFrame, keep: list[str], value: str = "value") -> DataFrame:
    """All records of each cell in order of value."""
    once = expanded.select(*keep, "rid", value).dropDuplicates([*keep, "rid"])
    return once.withColumn("place", F.row_number().over(Window.partitionBy(*keep).orderBy(F.col(value).desc(), "rid")))


def overlap_profile(expanded: DataFrame, dims: list[str], dim: str) -> DataFrame:
    """Naive and exact count per member combination of the other dimensions, and the overlap factor."""
    keep = [d for d in dims if d != dim]
    both = naive(expanded, dims, keep).join(exact(expanded, keep).select(*keep, "n"), keep)
    return both.select(*keep, F.col("naive_n").cast("long").alias("naive_n"), "n", (F.col("naive_n") / F.col("n")).alias("factor"))
