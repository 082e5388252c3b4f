"""The cuboid lattice: parents, levels, sizes, supporting cells."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators.base import ALL


def parents(mask: int, d: int) -> list[int]:
    """Masks with exactly one more dimension: the candidate supporting cuboids."""
    return [mask | 1 << i for i in range(d) if not mask >> i & 1]


def by_level(d: int) -> list[list[int]]:
    """Masks by number of kept dimensions, from the base down to the apex."""
    return [[m for m in range(1 << d) if m.bit_count() == level] for level in range(d, -1, -1)]


def count_cuboids(plain: int, tags: int, scheme: str, overlapping: int = 1) -> int:
    """Cuboids of a cube with ``plain`` other dimensions and ``tags`` tag values."""
    return 1 << plain + (tags if scheme == "mds" else overlapping)


def count_levels(levels: list[int]) -> int:
    """Cuboids when each dimension is taken at one of its levels or aggregated."""
    out = 1
    for n in levels:
        out *= n + 1
    return out


def cuboid_table(tags: DataFrame, plains: list[int]) -> DataFrame:
    """Cuboids for each number of tag values in ``tags`` (a column of that name), of plain dimensions, and scheme."""
    every = tags.select(F.explode(F.array(*[F.lit(p).cast("long") for p in plains])).alias("plain"), F.col("tags").cast("long").alias("tags"))
    every = every.withColumn("scheme", F.explode(F.array(F.lit("mds"), F.lit("sds"))))
    return every.withColumn("cuboids", F.pow(F.lit(2.0), F.col("plain") + F.when(F.col("scheme") == "mds", F.col("tags")).otherwise(1)).cast("long"))


def candidate_supports(cells: DataFrame, dims: list[str], targets: list[int]) -> DataFrame:
    """Supporting cells of every target: target_mask, target members, support_mask, and the support's own columns.

    cells: mask, dims, ...; the supports of a target are the cells of a mask with one more bit that project on it.
    """
    d = len(dims)
    pairs = [(p, t) for t in targets for p in parents(t, d)]
    if not pairs:
        return cells.limit(0).select(F.lit(0).cast("long").alias("target_mask"), *[F.col(x).alias(f"t_{x}") for x in dims], F.col("mask").alias("support_mask"), *[c for c in cells.columns if c != "mask"])
    todo = F.broadcast(cells.sparkSession.createDataFrame(pairs, "support_mask long, target_mask long"))  # d * 2^d rows at most
    joined = cells.join(todo, cells.mask == F.col("support_mask")).drop("mask")
    keep = [F.when(F.col("target_mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(x)).otherwise(F.lit(ALL)).alias(f"t_{x}") for i, x in enumerate(dims)]
    return joined.select("target_mask", *keep, "support_mask", *[c for c in cells.columns if c != "mask"])


def stats(cells: DataFrame) -> DataFrame:
    """Cells and records per cuboid."""
    return cells.groupBy("mask").agg(F.count(F.lit(1)).alias("cells"), F.sum("n").alias("memberships"), F.max("n").alias("largest"))
