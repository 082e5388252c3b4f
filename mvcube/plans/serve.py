"""Answers from a built cube: routing to materialised cuboids, roll-up, drill-down, slices, structures on demand.

Nothing here reads the raw records.  A question about a cuboid goes to that cuboid if it is materialised, else to the
materialised ancestor (a cuboid with further dimensions) that has the fewest cells.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.plans.build import Cube, CubeSpec
from mvcube.plans.store import persist, shared_path

METHODS = ("metapoint", "partial", "full", "full_reassign")


def open_cube(spark: SparkSession, spec: CubeSpec, path: str) -> Cube:
    """The cube that ``build.full`` wrote under ``path`` with a level-wise aggregator."""
    read = lambda part: spark.read.parquet(f"{path}/{part}").drop("level")
    return Cube(spec, read("cells"), read("level=*/clusters"), read("level=*/members"), read("feats"))


def mask_of(cube: Cube, keep: list[str]) -> int:
    unknown = set(keep) - set(cube.spec.names)
    if unknown:
        raise ValueError(f"unknown dimensions {sorted(unknown)}")
    return B.mask_of(cube.spec.names, keep)


def route(cube: Cube, keep: list[str]) -> int:
    """The materialised cuboid that answers for ``keep``: itself, or its ancestor with the fewest cells."""
    target = mask_of(cube, keep)
    sizes = {r["mask"]: r["cells"] for r in cube.cells.groupBy("mask").agg(F.count(F.lit(1)).alias("cells")).collect()}  # one row per cuboid
    options = [m for m in sizes if m & target == target]
    if not options:
        raise ValueError(f"no materialised cuboid holds {keep}")
    return min(options, key=lambda m: (m != target, sizes[m], m))


def _loses_overlap(cube: Cube, mask: int, keep: list[str]) -> bool:
    return any(d.overlapping and mask >> i & 1 and d.name not in keep for i, d in enumerate(cube.spec.dims))


def cell_rids(cube: Cube, keep: list[str]) -> DataFrame:
    """(keep, rid) of the cells of a cuboid, each record once per cell."""
    mask = route(cube, keep)
    rows = cube.members.where(F.col("mask") == mask).select(*keep, "rid")
    return rows.distinct() if _loses_overlap(cube, mask, keep) else rows


def rollup(cube: Cube, keep: list[str]) -> DataFrame:
    """(keep, n): read from the cells if the cuboid is materialised."""
    mask = route(cube, keep)
    if mask == mask_of(cube, keep):
        return cube.cells.where(F.col("mask") == mask).select(*keep, "n")
    return cell_rids(cube, keep).groupBy(*keep).agg(F.count(F.lit(1)).alias("n"))


def drilldown(cube: Cube, fixed: dict[str, str], into: str) -> DataFrame:
    """From the cell ``fixed`` down to the members of one more dimension."""
    rows = rollup(cube, [*fixed, into])
    for dim, member in fixed.items():
        rows = rows.where(F.col(dim) == member)
    return rows


def slice_rids(cube: Cube, dim: str, members: list[str], keep: list[str], how: str = "or") -> DataFrame:
    """(keep, rid) of records with any (``or``) or all (``and``) of the members."""
    rows = cell_rids(cube, [*keep, dim]).where(F.col(dim).isin(members))
    if how == "or":
        return rows.select(*keep, "rid").distinct()
    if how != "and":
        raise ValueError(f"unknown slice {how}")
    return rows.groupBy(*keep, "rid").agg(F.count(F.lit(1)).alias("have")).where(F.col("have") == len(set(members))).select(*keep, "rid")


def slice_counts(cube: Cube, dim: str, members: list[str], keep: list[str], how: str = "or") -> DataFrame:
    return slice_rids(cube, dim, members, keep, how).groupBy(*keep).agg(F.count(F.lit(1)).alias("n"))


def structure(cube: Cube, keep: list[str], method: str = "metapoint", where: tuple[str, list[str]] | None = None) -> A.Structure:
    """The clustering of a cuboid's cells on demand, by any aggregation method, from the clusters of the nearest materialised
    cuboid; ``where`` (dimension, members) makes it an OR slice: only the selected members' clusters take part.

    Several levels may be skipped at once.  Records that come from several supporting cells are kept once.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method}")
    spec, dims = cube.spec, [*keep, *([where[0]] if where and where[0] not in keep else [])]
    mask = route(cube, dims)
    clusters, members = cube.clusters.where(F.col("mask") == mask), cube.members.where(F.col("mask") == mask)
    if where:
        clusters, members = (x.where(F.col(where[0]).isin(where[1])) for x in (clusters, members))
    if not where and mask == mask_of(cube, keep):
        return A.Structure(clusters.select(*keep, "cid", "centre"), members.select(*keep, "cid", "rid"))
    path, names = shared_path(clusters.sparkSession, "on-demand"), cube.spec.names
    named = clusters.withColumn("s_id", F.concat_ws("|", *names, F.lpad(F.col("cid").cast("string"), 6, "0")))
    supports = persist(named.select(*keep, "s_id", "centre", "n", "radius", "m", "ls", "ss", "q", F.when(F.col("loose"), F.col("one")).alias("rid")), f"{path}/supports")
    s_members = members.join(named.select(*names, "cid", "s_id"), [*names, "cid"]).select("s_id", "rid", "d")
    k = spec.k_of(mask_of(cube, keep))
    meta = persist(A.metapoints(supports, keep, k, spec.max_iter, spec.init, spec.weight, spec.seed), f"{path}/meta")
    if method == "metapoint":
        made = A.metapoint(supports, s_members, keep, k, meta=meta)
    elif method == "partial":
        made = A.partial(supports, s_members, cube.feats, keep, k, spec.lam, spec.criterion, meta=meta, limit=spec.cell_limit)
    else:
        centres = meta.select(*keep, "cid", "centre").dropDuplicates([*keep, "cid"])
        return A.full(members.select(*keep, "rid"), cube.feats, centres, keep, spec.rounds if method == "full_reassign" else 0, spec.cell_limit)
    return A.remove_overlap(made, keep, cube.feats if spec.dedupe == "feature" else None) if _loses_overlap(cube, mask, keep) else made
