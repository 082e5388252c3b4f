"""Dimension schemes and the base cuboid.

``DimensionSpec`` names a dimension, the column behind it and whether a record may hold several of its members.  A cell is
a row of member strings with ``*`` for aggregated dimensions and a ``mask`` whose bit i tells that dimension i is kept.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NONE = "(none)"
ALL = "*"


@dataclass(frozen=True)
class DimensionSpec:
    name: str
    column: str
    overlapping: bool = False
    levels: tuple[str, ...] = field(default=())  # columns from coarse to fine


def expand_sds(records: DataFrame, dims: list[DimensionSpec], keep: list[str] = ()) -> DataFrame:
    """One row per record and combination of members; a record without members of a dimension gets ``(none)``."""
    out = records
    for d in dims:
        if d.overlapping:
            out = out.withColumn(f"__{d.name}", F.explode_outer(F.array_distinct(F.col(d.column))))
        else:
            out = out.withColumn(f"__{d.name}", F.col(d.column))
    return out.select("rid", *[F.coalesce(F.col(f"__{d.name}").cast("string"), F.lit(NONE)).alias(d.name) for d in dims], *keep)


def expand_mds(records: DataFrame, single: list[str], column: str, members: list[str]) -> DataFrame:
    """One row per record with a 0/1 column per member."""
    has = [F.coalesce(F.array_contains(column, m), F.lit(False)).cast("int").alias(f"has_{i}") for i, m in enumerate(members)]
    return records.select("rid", *[F.coalesce(F.col(c).cast("string"), F.lit(NONE)).alias(c) for c in single], *has)


def base_cuboid(expanded: DataFrame, dims: list[str], value: str | None = "value") -> DataFrame:
    """Cells with their record ids, count and, over the distinct records of a cell, sum, min and max."""
    measures = [F.sum(value).alias("value_sum"), F.min(value).alias("value_min"), F.max(value).alias("value_max")] if value else []
    once = expanded.dropDuplicates([*dims, "rid"])
    return once.groupBy(*dims).agg(F.sort_array(F.collect_list("rid")).alias("rids"), F.count(F.lit(1)).alias("n"), *measures)


def mask_of(dims: list[str], kept: list[str]) -> int:
    return sum(1 << i for i, d in enumerate(dims) if d in kept)


def project(df: DataFrame, dims: list[str], mask: int) -> DataFrame:
    """The rows with the dimensions outside ``mask`` aggregated to ``*``."""
    cells = [F.col(d) if mask >> i & 1 else F.lit(ALL).alias(d) for i, d in enumerate(dims)]
    return df.select(F.lit(mask).cast("long").alias("mask"), *[c.alias(d) for c, d in zip(cells, dims, strict=True)], *[c for c in df.columns if c not in (*dims, "mask")])


def multi_base(records: DataFrame, dims: list[DimensionSpec], keep: list[str] = ()) -> dict[tuple[str, ...], DataFrame]:
    """A base per subset of the overlapping dimensions, straight from the records, so that none is ever rolled up."""
    single, multi = [d for d in dims if not d.overlapping], [d for d in dims if d.overlapping]
    out = {}
    for bits in range(1 << len(multi)):
        chosen = [d for i, d in enumerate(multi) if bits >> i & 1]
        out[tuple(d.name for d in chosen)] = expand_sds(records, [*single, *chosen], list(keep))
    return out


def distinct_cube(expanded: DataFrame, dims: list[str], masks: list[int] | None = None, min_count: int = 1) -> DataFrame:
    """Exact record counts of the cuboids (all by default) from grouping sets; ``min_count`` keeps frequent cells only."""
    n = len(dims)
    masks = list(range(1 << n)) if masks is None else masks
    sets = [[F.col(d) for i, d in enumerate(dims) if m >> i & 1] for m in masks]
    counted = expanded.groupingSets(sets, *[F.col(d) for d in dims]).agg(F.count_distinct("rid").alias("n"), F.grouping_id(*dims).alias("gid"))
    bits = sum(((F.lit(1) - F.shiftright("gid", n - 1 - i).bitwiseAND(F.lit(1))) * (1 << i)).cast("long") for i in range(n))
    cells = [F.coalesce(F.col(d), F.lit(ALL)).alias(d) for d in dims]
    return counted.select(bits.alias("mask"), *cells, "n").where(F.col("n") >= min_count)


def level_cube(records: DataFrame, dims: list[DimensionSpec]) -> DataFrame:
    """Counts of every choice of one level (or ``*``) per dimension: coarser levels come along with a finer one.

    The lattice has the product of (levels + 1) cuboids; all come from one pass over grouping sets.
    """
    import itertools

    columns = [list(d.levels) or [d.column] for d in dims]
    named = records.select("rid", *[F.coalesce(F.col(c).cast("string"), F.lit(NONE)).alias(c) for cs in columns for c in cs])
    prefixes = [[cs[:n] for n in range(len(cs) + 1)] for cs in columns]
    flat = [c for cs in columns for c in cs]
    sets = [[F.col(c) for part in choice for c in part] for choice in itertools.product(*prefixes)]
    return named.groupingSets(sets, *[F.col(c) for c in flat]).agg(F.count_distinct("rid").alias("n")).select(*[F.coalesce(F.col(c), F.lit(ALL)).alias(c) for c in flat], "n")


def climb(expanded: DataFrame, dim: str, mapping: DataFrame) -> DataFrame:
    """Expanded rows one level up a manual hierarchy: mapping (member, parent); members without a parent stand for themselves.

    Several members of a record may meet in one parent, so rows are made distinct.
    """
    up = expanded.join(mapping.select(F.col("member").alias("__m"), F.col("parent").alias("__p")), F.col(dim) == F.col("__m"), "left")
    rest = [c for c in expanded.columns if c != dim]
    return up.select(*rest, F.coalesce("__p", F.col(dim)).alias(dim)).distinct().select(*expanded.columns)


def auto_levels(expanded: DataFrame, dim: str, groups: int, anchors: int = 64) -> DataFrame:
    """(member, parent): an automatic hierarchy from co-occurrence.

    A member's vector holds, in thousandths of its records, how often it comes with each of the ``anchors`` most frequent members;
    the vectors are clustered into ``groups``.
    """
    from mvcube.operators import kmeans as K

    rows = expanded.where(F.col(dim) != NONE).select("rid", F.col(dim).alias("member")).distinct()
    sizes = rows.groupBy("member").agg(F.count(F.lit(1)).alias("size"))
    top = sizes.orderBy(F.col("size").desc(), "member").limit(anchors)
    ranked = F.broadcast(top.select(F.col("member").alias("anchor")))  # at most ``anchors`` rows
    with_anchor = rows.join(ranked, rows.member == F.col("anchor")).select("rid", "anchor")
    both = rows.join(with_anchor, "rid").groupBy("member", "anchor").agg(F.count(F.lit(1)).alias("m")).join(sizes, "member")
    names = [r[0] for r in top.orderBy("member").select("member").collect()]
    share = [F.coalesce(F.max(F.when(F.col("anchor") == a, F.round(F.col("m") * 1000 / F.col("size")).cast("long"))), F.lit(0).cast("long")) for a in names]
    vectors = both.groupBy("member").agg(F.array(*share).alias("f")).select("member", F.xxhash64("member").alias("pid"), "f", F.lit("all").alias("cell"))
    packed = K.grouped(vectors, ["cell"], groups, init="spread")
    return K.members_of(packed, ["cell"]).join(vectors.select("member", "pid"), "pid").select("member", F.concat(F.lit("group-"), F.col("cid").cast("string")).alias("parent"))
