"""Experiment workloads: construction time, quality and operation counts of the methods over n, d, k, r and lambda.

    python -m mvcube.experiments W2 [--sf DIR] [--table orders|documents] [--n N] [--seeds 1]

Every row: workload, x, algorithm, seed, seconds (construction), base_s, select_s, aggregate_s (its parts; supports are written down
before, so aggregation is timed alone), q_stored, q_mean, clustered_share, distance_evals, feature_rows, released, metapoints and,
against the workload's baseline at the same x and seed: speedup (whole construction), speedup_aggregate (everything above the
base cuboid), speedup_evals (distance computations), qr_stored, qr_mean.
"""

from __future__ import annotations

import argparse
import json
import time
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.operators import measures as M
from mvcube.operators import olap, quality
from mvcube.functions import features as FE
from mvcube.functions import ridset as R
from mvcube.plans import build
from mvcube.plans.store import persist, shared_path
from mvcube.sources import records as S

CHAIN = {
    "independent": {"aggregator": "independent"}, "metapoint": {"aggregator": "metapoint"}, "partial": {"aggregator": "partial"}, "full": {"aggregator": "full"},
    "full_reassign": {"aggregator": "full_reassign"}, "random": {"aggregator": "random"},
}
COMPARED = ("seconds", "aggregate_s", "distance_evals")
DOC_DIMS = ["lang", "parity", "length_band", "quality", "toxic", "tag"]


def record_set(spark: SparkSession, sf: str, name: str, n: int | None) -> tuple[DataFrame, DataFrame, list[B.DimensionSpec]]:
    """(records, features, dimensions); ``n`` records of smallest hash, the swept size of the workloads."""
    if name == "documents":
        records = S.doc_records(spark, sf).withColumn("parity", F.pmod(F.hash("source"), F.lit(2)).cast("string")).withColumn("length_band", (F.col("value") > 800).cast("int").cast("string"))
        feats, dims = S.doc_chars(spark, sf), [B.DimensionSpec(d, {"tag": "tags"}.get(d, d), d == "tag") for d in DOC_DIMS]
    else:
        records = S.lean_order_records(spark, sf)
        x = FE.standardise(S.order_brand75(spark, sf))
        feats = FE.project(x, FE.pca_loadings(x, 30)).select("rid", FE.quantise("x").alias("f"))
        dims = [B.DimensionSpec(d, {"tag": "tags", "colour": "colours"}.get(d, d), d in ("tag", "colour")) for d in S.LEAN_DIMS]
    if n:
        records = records.orderBy(F.xxhash64("rid"), "rid").limit(n)
    records = persist(records, shared_path(spark, "records"))
    return records, persist(feats.join(records.select("rid"), "rid", "left_semi"), shared_path(spark, "features")), dims


def run(records: DataFrame, feats: DataFrame, dims: list[B.DimensionSpec], **how: object) -> dict:
    """Builds one cube and measures it; the time is that of construction alone."""
    began = time.perf_counter()
    cube = build.full(records, feats, build.CubeSpec(dims, **how))
    seconds = time.perf_counter() - began
    q = cube.quality().first()
    k = cube.spec.k_of(0)
    share = cube.cells.agg(F.avg((F.col("n") > k).cast("double"))).first()[0]
    return {"seconds": seconds, **{f"{name}_s": s for name, s in cube.seconds.items()}, "cells": q["cells"], "q_stored": q["q_stored"], "q_mean": q["q_mean"], "clustered_share": share, **cube.counts}


def sweep(workload: str, points: Iterator[tuple[float, tuple, dict]], methods: dict[str, dict], seeds: list[int]) -> Iterator[dict]:
    for x, (records, feats, dims), common in points:
        for seed in seeds:
            base = None
            for name, how in methods.items():
                got = run(records, feats, dims, seed=seed, init="first" if not seed else "kmeans++", **common, **how)
                base = base or got
                speed = [quality.speedup(base[c], got[c]) for c in COMPARED]
                yield {"workload": workload, "x": x, "algorithm": name, "seed": seed, **got, "speedup": speed[0], "speedup_aggregate": speed[1], "speedup_evals": speed[2], "qr_stored": quality.ratio(base["q_stored"], got["q_stored"]), "qr_mean": quality.ratio(base["q_mean"], got["q_mean"])}


def workload(spark: SparkSession, name: str, sf: str, table: str, n: int | None, seeds: list[int], xs: list[int] | None = None, methods: tuple[str, ...] = tuple(CHAIN)) -> Iterator[dict]:
    sets: dict[int | None, tuple] = {}

    def data(size: int | None, d: int) -> tuple:
        if size not in sets:
            sets[size] = record_set(spark, sf, table, size)
        records, feats, dims = sets[size]
        return records, feats, dims[:d]

    if name == "W1":
        yield from sweep(name, iter([(9, data(n or 20000, 9), {"k": 30})]), {s: {"selection": s} for s in ("static", "fewest", "quality")}, seeds)
    elif name == "W2":
        rounds = {f"full_reassign_{r}": {"aggregator": "full_reassign", "rounds": r} for r in range(1, 6)}
        yield from sweep(name, iter([(6, data(n or 10000, 6), {"k": 40})]), {**{k: v for k, v in CHAIN.items() if k != "full_reassign"}, **rounds}, seeds)
    elif name == "W3":
        sizes = xs or ([n] if n else [1000, 5000, 10000, 20000, 40000, 80000, 110000])
        yield from sweep(name, ((s, data(s, 6), {"k": 20}) for s in sizes), {x: how for x, how in CHAIN.items() if x in methods}, seeds)
    elif name == "W4":
        yield from sweep(name, ((d, data(n or 10000, d), {"k": 20}) for d in (xs or range(3, 10))), {x: how for x, how in CHAIN.items() if x in methods}, seeds)
    elif name == "W5":
        yield from sweep(name, ((k, data(n or 10000, 6), {"k": k}) for k in (xs or range(10, 101, 10))), {x: how for x, how in CHAIN.items() if x in methods}, seeds)
    elif name == "W7":
        lams = [float("-inf"), 0.0, 0.1, 0.2, 0.25, 0.3, 0.4, 0.5]
        yield from sweep(name, iter([(6, data(n or 10000, 6), {"k": 20})]), {"independent": CHAIN["independent"], **{f"partial_{v}": {"aggregator": "partial", "lam": v} for v in lams}}, seeds)
    elif name == "W13":
        for d in (8, 9):
            yield from sweep(name, iter([(d, data(n or 10000, d), {"k": 20})]), {"meta": {"dedupe": "meta"}, "feature": {"dedupe": "feature"}}, seeds)
    elif name == "W10":
        ex = B.expand_sds(S.order_records(spark, sf), [B.DimensionSpec("year", "year"), B.DimensionSpec("tag", "tags", True)], ["value"])
        for how, df in (("holistic", M.exact(ex, ["year"])), ("semi", M.semi(ex, S.order_records(spark, sf), ["year", "tag"], ["year"]))):
            began = time.perf_counter()
            accessed = df.agg(F.sum("accessed")).first()[0]
            yield {"workload": name, "algorithm": how, "seconds": time.perf_counter() - began, "accessed": accessed}
    elif name == "W11":
        sets_ = B.base_cuboid(B.expand_sds(S.order_records(spark, sf), [B.DimensionSpec("year", "year"), B.DimensionSpec("tag", "tags", True)]), ["year", "tag"], None)
        row = R.encoding_sizes(sets_, ["year", "tag"]).agg(*[F.sum(c).alias(c) for c in ("array_bytes", "bitmap_bytes", "gap_bytes", "wah_bytes", "hybrid_bytes")]).first()
        yield {"workload": name, **row.asDict()}
    elif name == "W12":
        records, feats, _ = data(n, 9)
        ex = B.expand_sds(records, [B.DimensionSpec("year", "year"), B.DimensionSpec("tag", "tags", True)])
        source = A.independent(ex, feats, ["year", "tag"], 20)
        source = A.Structure(persist(source.clusters, shared_path(spark, "clusters")), persist(source.members, shared_path(spark, "members")))
        for how in ("basic", "all", "smallest", "refine"):
            began = time.perf_counter()
            s = olap.intersect_basic(ex, feats, "tag", ["PROMO", "SMALL"], ["year"], 20) if how == "basic" else olap.intersect_reuse(ex, source, "tag", ["PROMO", "SMALL"], ["year"], 20, how)
            q = quality.cube_quality(quality.cell_quality(s.members, s.clusters, feats, ["year"])).first()
            yield {"workload": name, "algorithm": how, "seconds": time.perf_counter() - began, "q_stored": q["q_stored"], "q_mean": q["q_mean"]}
    elif name == "W15":
        yield from sweep(name, iter([(4, data(n or 10000, 4), {"k": 20})]), {**{x: CHAIN[x] for x in ("independent", "metapoint")}, "ensemble": {"aggregator": "ensemble"}}, seeds)
    else:
        raise SystemExit(f"unknown workload {name}")


def main() -> None:
    p = argparse.ArgumentParser()
    p.add_argument("workload")
    p.add_argument("--sf", default="/root/testdata/sf0.1")
    p.add_argument("--table", default="orders", choices=["orders", "documents"])
    p.add_argument("--n", type=int)
    p.add_argument("--seeds", type=int, default=1)
    p.add_argument("--xs", type=int, nargs="*", help="points of the swept parameter")
    p.add_argument("--methods", nargs="*", default=list(CHAIN))
    a = p.parse_args()
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for row in workload(spark, a.workload, a.sf, a.table, a.n, list(range(a.seeds)), a.xs, tuple(a.methods)):
        print(json.dumps(row), flush=True)


if __name__ == "__main__":
    main()
