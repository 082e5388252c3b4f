"""Structure aggregation: the clustering of a target cell from the clusterings of its supporting cells.

All functions work on whole levels: a frame holds the rows of every target cell at once.  A target cell is named by
``keys``.  Inputs:

* supports - meta-points of the targets: keys, s_id (name of the supporting cluster), centre, n, radius, rid (set where a
  supporting cell is too small for clusters and the point itself stands in its place), and, to measure the result without
  features, m (memberships counted in the sums), ls and ss (linear and square sum) and q (mean distance, or a bound of it);
* s_members - members of the supporting clusters: s_id, rid.

A structure is a pair of frames: clusters (keys, cid, centre, and m, ls, ss where the supports carry sums) and members
(keys, cid, rid, d, own, reach), where d is the distance that decided the assignment, own tells whether it was measured from
the record itself, and reach is that distance or else, by the triangle inequality, a bound: meta-point to centre plus the
meta-point's radius.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators import kmeans as K
from mvcube.plans.store import persist, shared_path

LAMBDA = 0.25


@dataclass
class Structure:
    clusters: DataFrame
    members: DataFrame
    counts: dict[str, DataFrame] = field(default_factory=dict)


def independent(cell_rids: DataFrame, feats: DataFrame, keys: list[str], k: int, max_iter: int = K.MAX_ITER, init: str = "first", clusterer: str = "kmeans", seed: int = 0, limit: int | None = None) -> Structure:
    """Clusters the records of each target from scratch; cell_rids (keys, rid).

    A cell with more than ``limit`` records is clustered by several tasks (k-means from the first records).  Features of several
    types (a column ``feature_type``, which is then one of ``keys`` and of the columns of cell_rids) give a structure for each type.
    """
    spark = cell_rids.sparkSession
    points = cell_rids.dropDuplicates([*keys, "rid"]).join(feats, ["rid", "feature_type"] if "feature_type" in feats.columns else "rid").withColumnRenamed("rid", "pid")
    large = K.large_cells(cell_rids, keys, limit)
    small = points if large is None else points.join(large.select(*keys), keys, "left_anti")
    packed = persist(K.grouped(small, keys, k, max_iter, init, clusterer=clusterer, seed=seed), shared_path(spark, "packed"))
    clusters = packed.select(*keys, "cid", "centre", F.size("pids").cast("long").alias("m"), "ls", "ss")
    members = K.members_of(packed, keys).select(*keys, "cid", F.col("pid").alias("rid"), F.col("d1").alias("d"))
    if large is not None:
        salts = _salts(large, limit)
        more, rows = K.grouped_large(points.join(large.select(*keys), keys, "left_semi"), keys, k, max_iter, salts)
        clusters = clusters.unionByName(more.select(*keys, "cid", "centre", F.col("n").alias("m"), "ls", "ss"))
        members = members.unionByName(rows.select(*keys, "cid", F.col("pid").alias("rid"), F.col("d1").alias("d")))
    return Structure(clusters, members.withColumn("own", F.lit(True)).withColumn("reach", F.col("d")), {"evals": packed.select("evals"), "features": members})


def _salts(large: DataFrame, limit: int | None) -> int:
    return -(-int(large.agg(F.max("__size")).first()[0]) // (limit or K.CELL_LIMIT))


def random_partition(cell_rids: DataFrame, feats: DataFrame, keys: list[str], k: int, seed: int | None = 0, width: int | None = None) -> Structure:
    """Each record to one of k groups at random (``seed`` None: by id modulo k), centres are the means."""
    part = F.pmod(F.col("rid") if seed is None else F.xxhash64("rid", F.lit(seed)), F.lit(k)).cast("int")
    rows = cell_rids.dropDuplicates([*keys, "rid"]).withColumn("cid", part)
    width = K.width_of(feats) if width is None else width
    clusters = rows.join(feats, "rid").groupBy(*keys, "cid").agg(F.array(*[F.round(F.avg(F.col("f")[i])).cast("long") for i in range(width)]).alias("centre"))
    return Structure(clusters, rows.select(*keys, "cid", "rid", F.lit(None).cast("double").alias("d"), F.lit(False).alias("own"), F.lit(None).cast("double").alias("reach")))


def metapoints(supports: DataFrame, keys: list[str], k: int, max_iter: int = K.MAX_ITER, init: str = "first", weight: str = "unit", seed: int = 0) -> DataFrame:
    """Clusters the meta-points of each target: keys, cid, centre, s_id, d1, d2, gap (between those two centres),
    radius, n, rid, evals (distances computed, once a target).

    A point that stands for itself in several supports enters once.  Meta-points are taken in the order of s_id.
    """
    kinds = ", ".join(f"`{c}` {supports.schema[c].dataType.simpleString()}" for c in keys)

    def kernel(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for key, at in K.cells_in(frame, keys):
            cell = frame.iloc[at].sort_values("s_id", kind="stable")
            loose = cell["rid"].notna()
            cell = cell[~(loose & cell["rid"].duplicated())]
            x = np.array(cell["centre"].tolist(), np.float64)
            n = cell["n"].to_numpy(np.float64)
            ids = np.arange(len(x), dtype=np.int64)
            c, label, rounds = (x, ids, -1) if len(x) <= k else K.lloyd(x, ids, k, max_iter, init, n if weight == "count" else None, seed)
            near, second, gap = K.two_nearest_at(x, c, label)
            evals = np.zeros(len(x), np.int64)
            evals[0] = (rounds + 1) * len(x) * len(c)
            out.append(pd.DataFrame({**dict(zip(keys, key, strict=True)), "cid": label.astype(np.int32), "centre": [v.astype(np.int64) for v in c[label]], "s_id": cell["s_id"].to_numpy(), "d1": near, "d2": second, "gap": gap, "radius": cell["radius"].to_numpy(np.float64), "n": n, "rid": cell["rid"].to_numpy(), "evals": evals}))
        return pd.concat(out, ignore_index=True) if out else pd.DataFrame(columns=[*keys, "cid", "centre", "s_id", "d1", "d2", "gap", "radius", "n", "rid", "evals"])

    got = K._bucketed(supports.select(*keys, "s_id", "centre", "n", "radius", F.col("rid").cast("double").alias("rid")), keys, K.buckets_of(supports)).groupBy("__bucket")
    out = got.applyInPandas(kernel, f"{kinds}, cid int, centre array<long>, s_id string, d1 double, d2 double, gap double, radius double, n double, rid double, evals long")
    return out.withColumn("rid", F.col("rid").cast("long"))


def release(meta: DataFrame, lam: float = LAMBDA, criterion: str = "paper") -> F.Column:
    """Whether a meta-point is opened: the share of its members expected beyond the middle between its two nearest centres exceeds ``lam``.

    A meta-point without extent or without a second centre stays closed, unless ``lam`` is minus infinity.
    """
    if lam == float("-inf"):
        return F.lit(True)
    beyond = F.col("d1") + F.col("radius") - (F.col("d1") + F.col("d2")) / 2
    if criterion == "projected":  # from the meta-point's place along the centres' connecting line to the middle of that line
        along = (F.col("d1") * F.col("d1") - F.col("d2") * F.col("d2") + F.col("gap") * F.col("gap")) / (2 * F.greatest(F.col("gap"), F.lit(1e-9)))
        beyond = along + F.col("radius") - F.col("gap") / 2
    return F.when((F.col("radius") > 0) & F.col("d2").isNotNull() & (F.col("d2") < float("inf")), beyond / (2 * F.col("radius")) > lam).otherwise(False)


def _follow(meta: DataFrame, s_members: DataFrame, keys: list[str]) -> DataFrame:
    """Members of closed meta-points: every record goes where its meta-point went."""
    loose = meta.where("rid IS NOT NULL").select(*keys, "cid", "rid", F.col("d1").alias("d"), F.lit(True).alias("own"), F.col("d1").alias("reach"))
    groups = meta.where("rid IS NULL").select(*keys, "cid", "s_id", "d1", "radius")
    moved = groups.join(s_members.select("s_id", "rid"), "s_id").select(*keys, "cid", "rid", F.col("d1").alias("d"), F.lit(False).alias("own"), (F.col("d1") + F.col("radius")).alias("reach"))
    return moved.unionByName(loose)


def _with_sums(clusters: DataFrame, meta: DataFrame, supports: DataFrame, keys: list[str], more: DataFrame | None = None) -> DataFrame:
    """Clusters with the sums of the closed meta-points ``meta`` and of the records ``more`` (keys, cid, n, ls, ss) added up."""
    if "ls" not in supports.columns:
        return clusters
    width = len(supports.select("ls").first()["ls"])
    parts = meta.select(*keys, "cid", "s_id").join(supports.select(*keys, "s_id", F.col("m").alias("n"), "ls", "ss"), [*keys, "s_id"]).select(*keys, "cid", "n", "ls", "ss")
    sums = K.add_up(parts if more is None else parts.unionByName(more.select(*keys, "cid", "n", "ls", "ss")), [*keys, "cid"], width)
    return clusters.join(sums.withColumnRenamed("n", "m"), [*keys, "cid"])


def nearest(points: DataFrame, clusters: DataFrame, keys: list[str], rounds: int = 0, limit: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(members, centres, sums): points (keys, rid, f) each to its true nearest centre, then ``rounds`` times re-centred and
    re-assigned.  A cell with more than ``limit`` points is dealt over several tasks.
    """
    spark = points.sparkSession
    kinds = ", ".join(f"`{c}` {points.schema[c].dataType.simpleString()}" for c in keys)
    names = [*keys, "cid", "rid", "d", "centre", "n", "ls", "ss"]
    n = K.buckets_of(points)
    # both sides may come from one frame; points are read twice
    centres = clusters.select(*[F.col(c).alias(c) for c in (*keys, "cid", "centre")])
    points = persist(points.select(*keys, "rid", "f"), shared_path(spark, "points"))
    large = K.large_cells(points, keys, limit)

    def kernel(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        cells = dict(K.cells_in(right, keys)) if len(right) else {}
        out = []
        for key, at in K.cells_in(left, keys) if len(left) else ():
            own = right.iloc[cells[key]].sort_values("cid")
            c, cids = np.array(own["centre"].tolist(), np.float64), own["cid"].to_numpy()
            x = np.array([left["f"].iat[i] for i in at], np.float64)
            d2 = K.squared(x, c)
            label = d2.argmin(axis=1)
            for _ in range(rounds):
                c = K.means(x, label, c)
                d2 = K.squared(x, c)
                label = d2.argmin(axis=1)
            cell = dict(zip(keys, key, strict=True))
            out.append(pd.DataFrame({**cell, "cid": cids[label].astype(np.int32), "rid": left["rid"].to_numpy()[at], "d": np.sqrt(d2[np.arange(len(x)), label]), "centre": None, "n": None, "ls": None, "ss": None}))
            sizes = np.bincount(label, minlength=len(c))
            sums = np.zeros_like(c)
            np.add.at(sums, label, x)
            squares = np.bincount(label, (x * x).sum(axis=1), len(c))
            out.append(pd.DataFrame({**cell, "cid": cids.astype(np.int32), "rid": None, "d": None, "centre": list(c.astype(np.int64)), "n": sizes, "ls": list(sums.astype(np.int64)), "ss": squares.astype(np.int64)}))
        return pd.concat([o.astype({"rid": "Int64", "d": "float64", "n": "Int64", "ss": "Int64"}) for o in out], ignore_index=True)[names] if out else pd.DataFrame(columns=names)

    small = points if large is None else points.join(large.select(*keys), keys, "left_anti")
    got = K._bucketed(small, keys, n).groupBy("__bucket").cogroup(K._bucketed(centres, keys, n).groupBy("__bucket"))
    out = persist(got.applyInPandas(kernel, f"{kinds}, cid int, rid long, d double, centre array<long>, n long, ls array<long>, ss long"), shared_path(spark, "nearest"))
    members = out.where("rid IS NOT NULL").select(*keys, "cid", "rid", "d")
    moved, sums = out.where("rid IS NULL").select(*keys, "cid", "centre"), out.where("rid IS NULL AND n > 0").select(*keys, "cid", "n", "ls", "ss")
    if large is not None:
        salts, width = _salts(large, limit), len(points.first()["f"])
        rest = points.join(large.select(*keys), keys, "left_semi").withColumnRenamed("rid", "pid")
        far = persist(centres.join(large.select(*keys), keys, "left_semi"), shared_path(spark, "centres"))
        for _ in range(rounds):
            step = K.add_up(K.dealt(rest, far, keys, salts, with_members=False), [*keys, "cid"], width)
            far = persist(K.recentred(step, far, keys, width), shared_path(spark, "centres"))
        last = persist(K.dealt(rest, far, keys, salts), shared_path(spark, "dealt"))
        members = members.unionByName(last.where("pid IS NOT NULL").select(*keys, "cid", F.col("pid").alias("rid"), F.col("d1").alias("d")))
        moved = moved.unionByName(far)
        sums = sums.unionByName(K.add_up(last.where("pid IS NULL"), [*keys, "cid"], width))
    members = members.select(*keys, "cid", "rid", "d", F.lit(True).alias("own"), F.col("d").alias("reach"))
    return members, moved if rounds else clusters, sums


def metapoint(supports: DataFrame, s_members: DataFrame, keys: list[str], k: int, meta: DataFrame | None = None, **how: object) -> Structure:
    """Meta-points only: no record's features are read."""
    if meta is None:
        meta = persist(metapoints(supports, keys, k, **how), shared_path(supports.sparkSession, "meta"))
    clusters = meta.select(*keys, "cid", "centre").dropDuplicates([*keys, "cid"])
    return Structure(_with_sums(clusters, meta, supports, keys), _follow(meta, s_members, keys))


def partial(supports: DataFrame, s_members: DataFrame, feats: DataFrame, keys: list[str], k: int, lam: float = LAMBDA, criterion: str = "paper", meta: DataFrame | None = None, limit: int | None = None, **how: object) -> Structure:
    """Opens boundary meta-points only: their records go to their true nearest centres."""
    spark = supports.sparkSession
    if meta is None:
        meta = persist(metapoints(supports, keys, k, **how), shared_path(spark, "meta"))
    meta = meta.withColumn("open", release(meta, lam, criterion) & F.col("rid").isNull())
    clusters = meta.select(*keys, "cid", "centre").dropDuplicates([*keys, "cid"])
    opened = meta.where("open").select(*keys, "s_id").join(s_members.select("s_id", "rid"), "s_id").select(*keys, "rid").distinct()
    freed, _, sums = nearest(opened.join(feats, "rid"), clusters, keys, limit=limit)
    closed = meta.where("NOT open")
    return Structure(_with_sums(clusters, closed, supports, keys, sums), _follow(closed, s_members, keys).unionByName(freed), {"released": freed})


def full(cell_rids: DataFrame, feats: DataFrame, meta_clusters: DataFrame, keys: list[str], rounds: int = 0, limit: int | None = None) -> Structure:
    """Opens all meta-points; ``rounds`` more rounds of re-centring and re-assignment."""
    points = cell_rids.dropDuplicates([*keys, "rid"]).join(feats, "rid")
    members, clusters, sums = nearest(points, meta_clusters, keys, rounds, limit)
    return Structure(clusters.select(*keys, "cid", "centre").join(sums.withColumnRenamed("n", "m"), [*keys, "cid"]), members)


def remove_overlap(s: Structure, keys: list[str], feats: DataFrame | None = None) -> Structure:
    """One cluster per record: candidates are gathered in one pass; only records with several are decided.

    Without ``feats`` the already known distance decides; with them the nearest of the record's own candidates does.
    """
    kept = [c for c in s.members.columns if c not in (*keys, "rid", "d", "cid")]
    shown = lambda c: F.col(f"best.{c}").alias(c)
    if feats is None:
        one = s.members.groupBy(*keys, "rid").agg(F.min(F.struct("d", "cid", *kept)).alias("best"))
        return Structure(s.clusters, one.select(*keys, shown("cid"), "rid", shown("d"), *map(shown, kept)), s.counts)
    found = s.members.groupBy(*keys, "rid").agg(F.collect_set("cid").alias("cids"), F.min(F.struct("d", "cid", *kept)).alias("best"))
    single = found.where("size(cids) = 1").select(*keys, shown("cid"), "rid", shown("d"), *map(shown, kept))
    twice = found.where("size(cids) > 1").select(*keys, "rid", F.explode("cids").alias("cid"))
    measured = twice.join(s.clusters.select(*keys, "cid", "centre"), [*keys, "cid"]).join(feats, "rid").withColumn("d", F.sqrt(K.distance2("f", "centre").cast("double")))
    best = measured.groupBy(*keys, "rid").agg(F.min(F.struct("d", "cid")).alias("best"))
    own = {"own": F.lit(True), "reach": F.col("best.d")}
    decided = best.select(*keys, shown("cid"), "rid", shown("d"), *[own[c].alias(c) for c in kept])
    return Structure(s.clusters, single.unionByName(decided), {**s.counts, "measured": best})


def overlap_pairs(s: Structure, keys: list[str]) -> DataFrame:
    """The rejected way to find duplicates, kept as a baseline: intersects each pair of clusters of a cell."""
    a, b = s.members.select(*keys, "rid", F.col("cid").alias("a")), s.members.select(*keys, "rid", F.col("cid").alias("b"))
    return a.join(b, [*keys, "rid"]).where("a < b").select(*keys, "a", "b", "rid").distinct()


def centred(members: DataFrame, feats: DataFrame, keys: list[str]) -> tuple[DataFrame, DataFrame]:
    """(clusters with grid-rounded means and sums, members with their own distances) of a given partition (keys, rid, cid)."""
    width = K.width_of(feats)
    rows = persist(members.select(*keys, "cid", "rid").join(feats, "rid"), shared_path(feats.sparkSession, "rows"))
    square = F.expr("aggregate(f, 0L, (s, x) -> s + x * x)")
    sums = rows.groupBy(*keys, "cid").agg(F.count(F.lit(1)).alias("m"), F.array(*[F.sum(F.col("f")[i]) for i in range(width)]).alias("ls"), F.sum(square).alias("ss"))
    clusters = persist(sums.withColumn("centre", F.transform("ls", lambda x: F.round(x / F.col("m")).cast("long"))), shared_path(feats.sparkSession, "clusters"))
    d = F.sqrt(K.distance2("f", "centre").cast("double"))
    placed = rows.join(clusters.select(*keys, "cid", "centre"), [*keys, "cid"]).select(*keys, "cid", "rid", d.alias("d"), F.lit(True).alias("own"))
    return clusters.select(*keys, "cid", "centre", "m", "ls", "ss"), placed.withColumn("reach", F.col("d"))


RADII = {"mean": F.avg, "max": F.max, "rms": lambda c: F.sqrt(F.avg(F.col(c) * F.col(c)))}


def describe(s: Structure, feats: DataFrame | None, keys: list[str], radius: str = "mean") -> DataFrame:
    """clusters with n, radius and one member; clusters without members are left out.

    With features the distances are measured; without, those in the members are taken, which are exact where all are own.
    """
    how = RADII[radius]
    if feats is None:
        got = s.members.groupBy(*keys, "cid").agg(F.count(F.lit(1)).alias("n"), F.coalesce(how("d"), F.lit(0.0)).alias("radius"), F.min("rid").alias("one"))
        return s.clusters.join(got, [*keys, "cid"])
    rows = s.members.select(*keys, "cid", "rid").join(feats, "rid").join(s.clusters, [*keys, "cid"]).withColumn("d", F.sqrt(K.distance2("f", "centre").cast("double")))
    got = rows.groupBy(*keys, "cid").agg(F.count(F.lit(1)).alias("n"), how("d").alias("radius"), F.min("rid").alias("one"))
    return s.clusters.join(got, [*keys, "cid"])


def spread_of(s: Structure, keys: list[str], radius: str = "mean") -> DataFrame:
    """Clusters that kept members, measured without features: n, m, ls, ss, one, rms, q (mean distance) and radius.

    ``rms`` comes from the sums and the stored centre.  It is exact where a cluster's sums count each member once (m = n);
    after duplicates went it bounds the true value from above, since the sums still hold them.  ``q`` is exact where all distances
    are the records' own; otherwise the smaller of rms and mean reach, both of which bound it.  ``max`` is the largest reach.
    """
    inner = F.expr("aggregate(zip_with(ls, centre, (x, y) -> x * y), 0L, (s, x) -> s + x)")
    square = F.expr("aggregate(transform(centre, x -> x * x), 0L, (s, x) -> s + x)")
    got = s.members.groupBy(*keys, "cid").agg(F.count(F.lit(1)).alias("n"), F.avg("reach").alias("__mean"), F.max("reach").alias("__max"), F.bool_and("own").alias("__own"), F.min("rid").alias("one"))
    rms = F.sqrt(F.greatest(F.lit(0.0), (F.col("ss") - 2 * inner + F.col("m") * square).cast("double")) / F.col("n"))
    shaped = s.clusters.join(got, [*keys, "cid"]).withColumn("rms", rms).withColumn("q", F.when(F.col("__own"), F.col("__mean")).otherwise(F.least("__mean", "rms")))
    return shaped.withColumn("radius", F.col({"mean": "q", "max": "__max", "rms": "rms"}[radius])).drop("__mean", "__max", "__own")
