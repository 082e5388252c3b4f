"""Uses of a cube beyond navigation: similar cells, retrieval through centres, patterns of members."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators import measures as M
from mvcube.operators.kmeans import distance2
from mvcube.plans.store import persist, shared_path


def similar_cells(expanded: DataFrame, feats: DataFrame, keep: list[str], cell: dict[str, str], top: int) -> DataFrame:
    """Cells whose summed features, per record, are nearest to those of ``cell``."""
    means = M.mean_feature(expanded, feats, keep)
    own = means
    for dim, member in cell.items():
        own = own.where(F.col(dim) == member)
    both = means.join(F.broadcast(own.select("bin", F.col("mean").alias("m0"))), "bin")  # as many rows as a vector has bins
    return both.groupBy(*keep).agg(F.round(F.sqrt(F.sum((F.col("mean") - F.col("m0")) ** 2)), 6).alias("dist")).orderBy("dist", *keep).limit(top)


def nearest_exact(feats: DataFrame, query: list[int], top: int) -> DataFrame:
    """The ``top`` records nearest to a query vector, by a scan."""
    q = F.array(*[F.lit(int(v)).cast("long") for v in query])
    return feats.withColumn("q", q).select("rid", distance2("f", "q").alias("dist2")).orderBy("dist2", "rid").limit(top)


def nearest_probed(members: DataFrame, clusters: DataFrame, feats: DataFrame, keys: list[str], query: list[int], top: int, probes: int) -> DataFrame:
    """Ranks only the members of the ``probes`` clusters whose centres are nearest to the query."""
    q = F.array(*[F.lit(int(v)).cast("long") for v in query])
    chosen = clusters.withColumn("q", q).select(*keys, "cid", distance2("centre", "q").alias("cd")).orderBy("cd", *keys, "cid").limit(probes)
    rows = members.join(F.broadcast(chosen), [*keys, "cid"]).select("rid").distinct().join(feats, "rid")
    return nearest_exact(rows, query, top)


def pair_patterns(records: DataFrame, column: str, keep: list[str], min_support: int) -> DataFrame:
    """Pairs of members that at least ``min_support`` records of a cell hold together."""
    sets = records.select("rid", *keep, F.array_sort(F.array_distinct(column)).alias("s"))
    pairs = sets.select(*keep, F.explode(F.expr("flatten(transform(s, (a, i) -> transform(slice(s, i + 2, size(s)), b -> struct(a as a, b as b))))")).alias("p"))
    counted = pairs.groupBy(*keep, F.col("p.a").alias("a"), F.col("p.b").alias("b")).agg(F.count(F.lit(1)).alias("support"))
    return counted.where(F.col("support") >= min_support)


def frequent_sets(records: DataFrame, column: str, min_support: float) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    return FPGrowth(itemsCol=column, minSupport=min_support).fit(records.select(F.array_distinct(column).alias(column))).freqItemsets


def cell_patterns(records: DataFrame, column: str, keep: list[str], min_share: float, longest: int = 4) -> DataFrame:
    """Sets of up to ``longest`` members that at least ``min_share`` of a cell's records hold: keep, items, support.

    Level by level: only sets that grew from a frequent one, by a frequent member, are counted; all cells at once.
    """
    sets = records.select(*keep, "rid", F.array_distinct(column).alias("s"))
    least = sets.groupBy(*keep).agg(F.ceil(F.count(F.lit(1)) * F.lit(min_share)).alias("least"))
    single = sets.select(*keep, "rid", F.explode("s").alias("item"))

    def frequent(rows: DataFrame) -> DataFrame:
        return rows.groupBy(*keep, "items").agg(F.count(F.lit(1)).alias("support")).join(least, keep).where(F.col("support") >= F.col("least")).drop("least")

    held = single.select(*keep, "rid", F.array("item").alias("items"))
    found = persist(frequent(held), shared_path(records.sparkSession, "patterns"))
    single = single.join(found.select(*keep, F.col("items")[0].alias("item")), [*keep, "item"])
    out = found
    for _ in range(longest - 1):
        kept = held.join(found.select(*keep, "items"), [*keep, "items"], "left_semi")
        held = persist(kept.join(single, [*keep, "rid"]).where(F.col("item") > F.element_at("items", -1)).select(*keep, "rid", F.concat("items", F.array("item")).alias("items")), shared_path(records.sparkSession, "held"))
        found = persist(frequent(held), shared_path(records.sparkSession, "patterns"))
        if not found.limit(1).count():
            break
        out = out.unionByName(found)
    return out
