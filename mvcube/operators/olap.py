"""OLAP operations over expanded records (rid, dims) and over built cubes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.operators import kmeans as K


def rollup(expanded: DataFrame, keep: list[str]) -> DataFrame:
    return expanded.groupBy(*keep).agg(F.count_distinct("rid").alias("n"))


def drilldown(expanded: DataFrame, fixed: dict[str, str], into: str) -> DataFrame:
    """From the cell ``fixed`` down to the members of one more dimension."""
    rows = expanded
    for dim, member in fixed.items():
        rows = rows.where(F.col(dim) == member)
    return rollup(rows, [*fixed, into])


def slice_or(expanded: DataFrame, dim: str, members: list[str], keep: list[str]) -> DataFrame:
    """Union of the selected members' cells."""
    return rollup(expanded.where(F.col(dim).isin(members)), keep)


def and_rids(expanded: DataFrame, dim: str, members: list[str], keep: list[str]) -> DataFrame:
    """(keep, rid) of records that hold every selected member within a cell of ``keep``."""
    met = expanded.where(F.col(dim).isin(members)).groupBy(*keep, "rid").agg(F.count_distinct(dim).alias("have"))
    return met.where(F.col("have") == len(set(members))).select(*keep, "rid")


def slice_and(expanded: DataFrame, dim: B.DimensionSpec, members: list[str], keep: list[str]) -> DataFrame:
    """Intersection of cells of one cuboid, from the rows also where a single-valued dimension should leave nothing."""
    return and_rids(expanded, dim.name, members, keep).groupBy(*keep).agg(F.count(F.lit(1)).alias("n"))


def slice_not(expanded: DataFrame, dim: str, have: str, lack: str, keep: list[str]) -> DataFrame:
    a = expanded.where(F.col(dim) == have).select(*keep, "rid")
    b = expanded.where(F.col(dim) == lack).select(*keep, "rid")
    return a.distinct().join(b.distinct(), [*keep, "rid"], "left_anti").groupBy(*keep).agg(F.count(F.lit(1)).alias("n"))


def dice(expanded: DataFrame, allowed: dict[str, list[str]], keep: list[str]) -> DataFrame:
    rows = expanded
    for dim, members in allowed.items():
        rows = rows.where(F.col(dim).isin(members))
    return rollup(rows, keep)


def pivot(expanded: DataFrame, row: str, column: str, members: list[str]) -> DataFrame:
    return expanded.groupBy(row).pivot(column, members).agg(F.count_distinct("rid"))


def drillthrough(expanded: DataFrame, records: DataFrame, cell: dict[str, str]) -> DataFrame:
    """Raw records of a cell."""
    rows = expanded
    for dim, member in cell.items():
        rows = rows.where(F.col(dim) == member)
    return records.join(rows.select("rid").distinct(), "rid", "left_semi")


@dataclass(frozen=True)
class Where:
    """Predicates over overlapping members as set algebra on record ids: any, all, and, or, and-not."""

    kind: str
    dim: str = ""
    members: tuple[str, ...] = ()
    parts: tuple[Where, ...] = ()

    def __and__(self, other: Where) -> Where:
        return Where("and", parts=(self, other))

    def __or__(self, other: Where) -> Where:
        return Where("or", parts=(self, other))

    def __sub__(self, other: Where) -> Where:
        return Where("not", parts=(self, other))

    def rids(self, expanded: DataFrame) -> DataFrame:
        if self.kind == "any":
            return expanded.where(F.col(self.dim).isin(*self.members)).select("rid").distinct()
        if self.kind == "all":
            return and_rids(expanded, self.dim, list(self.members), [])
        left, right = (p.rids(expanded) for p in self.parts)
        return {"and": left.intersect, "or": lambda r: left.union(r).distinct(), "not": left.subtract}[self.kind](right)


def any_of(dim: str, *members: str) -> Where:
    return Where("any", dim, members)


def all_of(dim: str, *members: str) -> Where:
    return Where("all", dim, members)


def intersect_basic(expanded: DataFrame, feats: DataFrame, dim: str, members: list[str], keep: list[str], k: int, **how: object) -> A.Structure:
    """AND slice with structure, from scratch: intersect, fetch features, cluster."""
    return A.independent(and_rids(expanded, dim, members, keep), feats, keep, k, **how)


def intersect_reuse(expanded: DataFrame, source: A.Structure, dim: str, members: list[str], keep: list[str], k: int, mode: str = "all", **how: object) -> A.Structure:
    """AND slice with structure from the selected cells' clusters, restricted to the common records; no features are read.

    ``source`` has clusters (keep, dim, cid, centre) and members (keep, dim, cid, rid).  ``all`` uses the clusters of every
    selected cell, ``smallest`` those of the one with fewest records, ``refine`` the non-empty meetings of clusters.
    """
    common = and_rids(expanded, dim, members, keep)
    inside = source.members.where(F.col(dim).isin(members)).join(common, [*keep, "rid"])
    if mode == "smallest":
        sizes = source.members.where(F.col(dim).isin(members)).groupBy(*keep, dim).agg(F.count(F.lit(1)).alias("m"))
        least = sizes.groupBy(*keep).agg(F.min(F.struct("m", F.col(dim))).alias("b")).select(*keep, F.col("b")[dim].alias(dim))
        inside = inside.join(least, [*keep, dim])
    named = source.clusters.withColumn("s_id", F.concat_ws("|", F.col(dim), F.lpad(F.col("cid").cast("string"), 6, "0")))
    tagged = inside.join(named.select(*keep, dim, "cid", "s_id", "centre"), [*keep, dim, "cid"])
    if mode == "refine":
        per = tagged.groupBy(*keep, "rid").agg(F.sort_array(F.collect_list(F.struct("s_id", "centre"))).alias("cs"))
        tagged = per.select(*keep, "rid", F.array_join(F.transform("cs", lambda c: c["s_id"]), "+").alias("s_id"), F.expr("transform(sequence(0, size(cs[0].centre) - 1), i -> cast(round(aggregate(cs, 0D, (s, c) -> s + c.centre[i]) / size(cs)) as bigint))").alias("centre"))
    unique = F.concat_ws("#", *[F.col(c).cast("string") for c in keep], F.col("s_id"))
    tagged = tagged.withColumn("s_id", unique)
    supports = tagged.groupBy(*keep, "s_id").agg(F.first("centre").alias("centre"), F.count(F.lit(1)).alias("n")).withColumn("radius", F.lit(0.0)).withColumn("rid", F.lit(None).cast("long"))
    made = A.metapoint(supports, tagged.select("s_id", "rid"), keep, k, **how)
    return A.remove_overlap(made, keep)


def representatives(s: A.Structure, feats: DataFrame, keys: list[str]) -> DataFrame:
    """Per cluster the record nearest to its centre, largest clusters first."""
    rows = s.members.select(*keys, "cid", "rid").join(feats, "rid").join(s.clusters, [*keys, "cid"]).withColumn("d2", K.distance2("f", "centre"))
    best = rows.groupBy(*keys, "cid").agg(F.min(F.struct("d2", "rid")).alias("b"), F.count(F.lit(1)).alias("n"))
    order = Window.partitionBy(*keys).orderBy(F.col("n").desc(), "cid")
    return best.select(*keys, "cid", F.col("b.rid").alias("rid"), F.col("b.d2").alias("dist2"), "n").withColumn("place", F.row_number().over(order))


def explore(s: A.Structure, feats: DataFrame, keys: list[str], cell: dict[str, str], cid: int) -> DataFrame:
    """All records of a representative's cluster, nearest first."""
    rows = s.members.where(F.col("cid") == cid)
    for dim, member in cell.items():
        rows = rows.where(F.col(dim) == member)
    placed = rows.select(*keys, "cid", "rid").join(feats, "rid").join(s.clusters, [*keys, "cid"])
    return placed.select("rid", K.distance2("f", "centre").alias("dist2")).orderBy("dist2", "rid")
