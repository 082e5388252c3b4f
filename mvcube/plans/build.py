"""Bottom-up construction of a cube whose measure is a clustering structure.

One job per lattice level: all cells of all cuboids of a level are rows of one frame.  Each level is written to the shared
folder before the next one starts.  Duplicate removal is planned only where an overlapping dimension is aggregated, since
supporting cells cannot share records otherwise.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.operators import kmeans as K
from mvcube.operators import ensemble, lattice, quality, select
from mvcube.plans.store import persist, shared_path

AGGREGATORS = ("independent", "metapoint", "partial", "full", "full_reassign", "random", "ensemble")
SELECTIONS = ("static", "fewest", "quality", "scored")


@dataclass
class CubeSpec:
    dims: list[B.DimensionSpec]
    k: int | Callable[[int], int] = 20
    selection: str = "fewest"
    aggregator: str = "metapoint"
    weight: str = "unit"
    lam: float = A.LAMBDA
    criterion: str = "paper"
    radius: str = "mean"
    rounds: int = 5
    dedupe: str = "meta"
    init: str = "first"
    max_iter: int = K.MAX_ITER
    min_count: int = 1
    seed: int = 0
    clusterer: str = "kmeans"
    cell_limit: int = K.CELL_LIMIT
    score_weights: dict[str, float] = field(default_factory=lambda: {"S": 1.0})

    def __post_init__(self) -> None:
        if self.aggregator not in AGGREGATORS:
            raise ValueError(f"unknown aggregator {self.aggregator}")
        if self.selection not in SELECTIONS:
            raise ValueError(f"unknown selection {self.selection}")
        if not callable(self.k) and self.k < 1:
            raise ValueError("k must be at least 1")
        if self.dedupe not in ("meta", "feature") or self.radius not in ("mean", "max", "rms") or self.weight not in ("unit", "count"):
            raise ValueError("unknown dedupe, radius or weight")

    @property
    def names(self) -> list[str]:
        return [d.name for d in self.dims]

    def k_of(self, mask: int) -> int:
        return self.k(mask) if callable(self.k) else self.k


@dataclass
class Cube:
    """Cells (mask, dims, n), clusters and members of every materialised cuboid."""

    spec: CubeSpec
    cells: DataFrame
    clusters: DataFrame
    members: DataFrame
    feats: DataFrame
    selections: list[DataFrame] = field(default_factory=list)
    counts: dict[str, int] = field(default_factory=dict)
    seconds: dict[str, float] = field(default_factory=dict)

    @property
    def keys(self) -> list[str]:
        return ["mask", *self.spec.names]

    def cell_quality(self) -> DataFrame:
        return quality.cell_quality(self.members, self.clusters, self.feats, self.keys)

    def quality(self, exponent: float = 0.5) -> DataFrame:
        return quality.cube_quality(self.cell_quality(), exponent)


def cell_members(expanded: DataFrame, dims: list[B.DimensionSpec], masks: list[int], keep: list[str] = ()) -> DataFrame:
    """(mask, dims, rid, keep) of the cuboids, each record once per cell, from one scan for each of two kinds of cuboids.

    Rows of ``expanded`` are distinct, so cuboids that keep all overlapping dimensions need no duplicate elimination.
    """
    names = [d.name for d in dims]
    overlapping = sum(1 << i for i, d in enumerate(dims) if d.overlapping)
    keeping = [m for m in masks if m & overlapping == overlapping]
    parts = []
    for chosen, repeats in ((keeping, False), ([m for m in masks if m not in keeping], True)):
        if chosen:
            every = expanded.select("rid", *names, *keep, F.explode(F.array(*[F.lit(m).cast("long") for m in chosen])).alias("mask"))
            cells = [F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.col(n)).otherwise(F.lit(B.ALL)).alias(n) for i, n in enumerate(names)]
            rows = every.select("mask", *cells, "rid", *keep)
            parts.append(rows.distinct() if repeats else rows)
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def full(records: DataFrame, feats: DataFrame, spec: CubeSpec, path: str | None = None, masks: list[int] | None = None) -> Cube:
    """The cube over all cuboids, or over ``masks`` (each must have a materialised parent unless it is the base)."""
    spark = records.sparkSession
    path = path or shared_path(spark, "cube")
    names, d = spec.names, len(spec.dims)
    keys = ["mask", *names]
    expanded = persist(B.expand_sds(records, spec.dims).distinct(), f"{path}/base")
    feats = persist(feats.select("rid", "f"), f"{path}/feats")
    wanted = [[m for m in level if masks is None or m in masks or m == (1 << d) - 1] for level in lattice.by_level(d)]
    levels = [lv for lv in wanted if lv]
    every = [m for lv in levels for m in lv]
    missing = [m for m in every if m != (1 << d) - 1 and not any(p in every for p in lattice.parents(m, d))]
    if missing and spec.aggregator not in ("independent", "random"):
        raise ValueError(f"cuboids without a materialised parent: {missing}")
    cells = cell_members(expanded, spec.dims, every).groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= spec.min_count)
    cells = persist(cells, f"{path}/cells")
    if spec.aggregator in ("independent", "random"):
        return _one_pass(expanded, feats, spec, cells, every, path)
    sizes = expanded.agg(*[F.count_distinct(n).alias(n) for n in names]).first()
    cards = [sizes[n] for n in names]
    overlapping = sum(1 << i for i, x in enumerate(spec.dims) if x.overlapping)
    began = time.perf_counter()
    base = A.independent(B.project(expanded, names, every[0]).select(*keys, "rid"), feats, keys, spec.k_of(every[0]), spec.max_iter, spec.init, spec.clusterer, spec.seed, spec.cell_limit)
    done = _write_level(base, keys, spec, f"{path}/level={d}")
    seconds = {"base": time.perf_counter() - began, "select": 0.0, "aggregate": 0.0}
    clusters, members, selections = [done.clusters], [done.members], []
    counts = {"feature_rows": base.counts["features"].count(), "released": 0, "metapoints": 0, "distance_evals": base.counts["evals"].agg(F.coalesce(F.sum("evals"), F.lit(0))).first()[0]}
    for level in levels[1:]:
        number = level[0].bit_count()
        above = done
        began = time.perf_counter()
        stats = above.clusters.groupBy(*keys).agg(F.sum("n").alias("n"), (F.sum(F.col("q") * F.col("n")) / F.sum("n")).alias("q"))
        if spec.selection == "static":
            chosen = select.static(stats, names, cards, level)
        else:
            weights = {"fewest": {"S": 1.0}, "quality": {"Q": 1.0}}.get(spec.selection, spec.score_weights)
            chosen = select.scored(stats, names, cards, level, weights)
        if masks is not None:  # a cuboid that is not materialised supports nothing
            chosen = chosen.where(F.col("support_mask").isin(every))
        chosen = persist(chosen, f"{path}/selection/level={number}")
        selections.append(chosen)
        seconds["select"] += time.perf_counter() - began
        began = time.perf_counter()
        structure, more = _level(above, chosen, expanded, feats, keys, spec, level, overlapping, f"{path}/level={number}")
        done = _write_level(structure, keys, spec, f"{path}/level={number}")
        seconds["aggregate"] += time.perf_counter() - began
        for name, n in more.items():
            counts[name] += n
        if spec.min_count > 1:
            done = A.Structure(done.clusters.join(cells.select(*keys), keys, "left_semi"), done.members.join(cells.select(*keys), keys, "left_semi"))
        clusters.append(done.clusters)
        members.append(done.members)
    union = lambda frames: frames[0] if len(frames) == 1 else union([frames[0].unionByName(frames[1]), *frames[2:]])
    return Cube(spec, cells, union(clusters), union(members), feats, selections, counts, seconds)


def _one_pass(expanded: DataFrame, feats: DataFrame, spec: CubeSpec, cells: DataFrame, masks: list[int], path: str) -> Cube:
    """Baselines that read the records of every cell: no level depends on another."""
    keys = ["mask", *spec.names]
    began = time.perf_counter()
    rows = cell_members(expanded, spec.dims, masks)
    if spec.min_count > 1:
        rows = rows.join(cells.select(*keys), keys, "left_semi")
    evals = 0
    if spec.aggregator == "random":
        made = A.random_partition(rows, feats, keys, spec.k_of(masks[0]), spec.seed)
    else:
        rows = persist(rows, f"{path}/rows")
        made = A.independent(rows, feats, keys, spec.k_of(masks[0]), spec.max_iter, spec.init, spec.clusterer, spec.seed, spec.cell_limit)
        evals = made.counts["evals"].agg(F.coalesce(F.sum("evals"), F.lit(0))).first()[0]
    done = A.Structure(persist(made.clusters, f"{path}/clusters"), persist(made.members.select(*keys, "cid", "rid"), f"{path}/members"))
    seconds = {"base": 0.0, "select": 0.0, "aggregate": time.perf_counter() - began}
    return Cube(spec, cells, done.clusters, done.members, feats, [], {"feature_rows": done.members.count(), "released": 0, "metapoints": 0, "distance_evals": evals}, seconds)


def supports_of(above: A.Structure, chosen: DataFrame, keys: list[str]) -> tuple[DataFrame, DataFrame]:
    """(supports, s_members) of the chosen supporting cells, in the form that the aggregators take, with their cuboid as ``parent``.

    Cells that were too small for clusters hand their points up, named by record id.
    """
    names = keys[1:]
    cells = above.clusters.select(*keys).distinct()
    targets = [r[0] for r in chosen.select("target_mask").distinct().collect()]  # cuboids of one level
    linked = lattice.candidate_supports(cells, names, targets)
    picked = linked.join(chosen.select("target_mask", *[f"t_{n}" for n in names], "support_mask"), ["target_mask", *[f"t_{n}" for n in names], "support_mask"])
    picked = picked.select(F.col("target_mask").alias("g_mask"), *[F.col(f"t_{n}").alias(f"g_{n}") for n in names], F.col("support_mask").alias("mask"), *names)
    named = above.clusters.withColumn("s_id", F.concat_ws("|", *[F.col(k).cast("string") for k in keys], F.lpad(F.col("cid").cast("string"), 6, "0")))
    joined = picked.join(named, keys)
    sums = [c for c in ("m", "ls", "ss", "q") if c in above.clusters.columns]
    supports = joined.select(F.col("mask").alias("parent"), F.col("g_mask").alias("mask"), *[F.col(f"g_{n}").alias(n) for n in names], "s_id", "centre", "n", "radius", *sums, F.when(F.col("loose"), F.col("one")).alias("rid"))
    s_members = above.members.join(named.select(*keys, "cid", "s_id"), [*keys, "cid"]).select("s_id", "rid", "d")
    return supports, s_members


def _level(above: A.Structure, chosen: DataFrame, expanded: DataFrame, feats: DataFrame, keys: list[str], spec: CubeSpec, level: list[int], overlapping: int, path: str) -> tuple[A.Structure, dict[str, int]]:
    """(structure, operation counts) of one lattice level."""
    k = spec.k_of(level[0])
    if spec.aggregator == "ensemble":
        return _ensemble_level(above, feats, keys, spec, level, k, path)
    supports, s_members = supports_of(above, chosen, keys)
    supports = persist(supports, f"{path}/supports")
    meta = persist(A.metapoints(supports, keys, k, spec.max_iter, spec.init, spec.weight, spec.seed), f"{path}/meta")
    seen = meta.agg(F.count(F.lit(1)).alias("metapoints"), F.coalesce(F.sum("evals"), F.lit(0)).alias("distance_evals")).first().asDict()
    seen |= {"feature_rows": 0, "released": 0}
    if spec.aggregator == "metapoint":
        made = A.metapoint(supports, s_members, keys, k, meta=meta)
    elif spec.aggregator == "partial":
        made = A.partial(supports, s_members, feats, keys, k, spec.lam, spec.criterion, meta=meta, limit=spec.cell_limit)
        seen["released"] = seen["feature_rows"] = made.counts["released"].count()
        seen["distance_evals"] += seen["released"] * k
    else:
        centres = meta.select(*keys, "cid", "centre").dropDuplicates([*keys, "cid"])
        rows = cell_members(expanded, spec.dims, level).join(centres.select(*keys).distinct(), keys, "left_semi")
        rounds = spec.rounds if spec.aggregator == "full_reassign" else 0
        made = A.full(rows, feats, centres, keys, rounds, spec.cell_limit)
        seen["released"] = seen["feature_rows"] = made.members.count()
        seen["distance_evals"] += seen["released"] * k * (1 + rounds)
        return made, seen
    drops = chosen.where((F.col("support_mask") - F.col("target_mask")).bitwiseAND(F.lit(overlapping)) != 0) if overlapping else None
    if drops is not None and drops.limit(1).count():
        made = A.remove_overlap(made, keys, feats if spec.dedupe == "feature" else None)
        if spec.dedupe == "feature":
            seen["feature_rows"] += made.counts["measured"].count()
    return made, seen


def _ensemble_level(above: A.Structure, feats: DataFrame, keys: list[str], spec: CubeSpec, level: list[int], k: int, path: str) -> tuple[A.Structure, dict[str, int]]:
    """Every candidate cuboid is aggregated by meta-points on its own; a consensus over their labels makes the clusters."""
    names, each = keys[1:], [*keys, "parent"]
    cells = above.clusters.select(*keys).distinct()
    every = lattice.candidate_supports(cells, names, level).select("target_mask", *[f"t_{n}" for n in names], "support_mask").distinct()
    supports, s_members = supports_of(above, persist(every, f"{path}/candidates"), keys)
    supports = persist(supports, f"{path}/supports")
    meta = persist(A.metapoints(supports, each, k, spec.max_iter, spec.init, spec.weight, spec.seed), f"{path}/meta")
    voted = A.remove_overlap(A.metapoint(supports, s_members, each, k, meta=meta), each)
    members = persist(ensemble.consensus(voted.members, keys, k), f"{path}/consensus")
    clusters, rows = A.centred(members, feats, keys)
    seen = meta.agg(F.count(F.lit(1)).alias("metapoints"), F.coalesce(F.sum("evals"), F.lit(0)).alias("distance_evals")).first().asDict()
    return A.Structure(clusters, rows), seen | {"feature_rows": members.count(), "released": 0}


def _write_level(s: A.Structure, keys: list[str], spec: CubeSpec, path: str) -> A.Structure:
    """Clusters that kept members, with size, sums, quality, radius and, for cells of single points, the point's id."""
    members = persist(s.members.select(*keys, "cid", "rid", "d", "own", "reach"), f"{path}/members")
    shaped = A.spread_of(A.Structure(s.clusters, members), keys, spec.radius)
    sizes = shaped.groupBy(*keys).agg(F.max("n").alias("widest"), F.count(F.lit(1)).alias("parts"))
    marked = shaped.join(sizes, keys).withColumn("loose", (F.col("widest") == 1) & (F.col("rms") == 0) & (F.col("parts") <= spec.k_of(0))).drop("widest", "parts")
    return A.Structure(persist(marked, f"{path}/clusters"), members)
