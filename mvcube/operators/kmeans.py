"""Deterministic k-means on an integer grid.

Features are integers, centres are rounded to the grid (halves away from zero), squared distances are exact below 2**53,
ties go to the lowest cluster: any partitioning, the NumPy kernel and the DataFrame form give the same clusters.  The last
step is always an assignment to the stored centres; clusters left empty are dropped.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from mvcube.plans.store import persist, shared_path

MAX_ITER = 10
#: Records of a cell that one task clusters; those of larger cells are dealt over several tasks.
CELL_LIMIT = 200_000


def to_grid(x: np.ndarray) -> np.ndarray:
    return np.sign(x) * np.floor(np.abs(x) + 0.5)


def squared(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Exact squared distances of grid points to grid centres, as whole doubles."""
    return np.maximum(0.0, (x * x).sum(axis=1)[:, None] - 2 * (x @ c.T) + (c * c).sum(axis=1)[None])


def initial(x: np.ndarray, ids: np.ndarray, k: int, how: str, seed: int = 0) -> np.ndarray:
    """Starting centres: ``first`` ids, ``spread`` (farthest first), ``hash`` (smallest hash of id), ``kmeans++``."""
    k = min(k, len(x))
    if how == "first":
        return x[:k].copy()
    if how == "hash":
        h = (ids.astype(np.uint64) + np.uint64(seed + 1)) * np.uint64(0x9E3779B97F4A7C15)
        return x[np.argsort(h ^ (h >> np.uint64(29)), kind="stable")[:k]].copy()
    rng = np.random.default_rng(seed)
    chosen = [0 if how == "spread" else int(rng.integers(len(x)))]
    near = squared(x, x[chosen])[:, 0]
    while len(chosen) < k:
        if how == "spread":
            nxt = int(near.argmax())
        else:
            nxt = int(rng.choice(len(x), p=near / near.sum())) if near.sum() else int(rng.integers(len(x)))
        chosen.append(nxt)
        near = np.minimum(near, squared(x, x[[nxt]])[:, 0])
    return x[chosen].copy()


def means(x: np.ndarray, label: np.ndarray, old: np.ndarray, weight: np.ndarray | None = None) -> np.ndarray:
    """Grid-rounded means; an empty cluster keeps its centre."""
    w = np.ones(len(x)) if weight is None else weight
    total = np.bincount(label, w, len(old))
    sums = np.zeros_like(old)
    np.add.at(sums, label, x * w[:, None])
    return np.where(total[:, None] > 0, to_grid(sums / np.maximum(total, 1)[:, None]), old)


def lloyd(x: np.ndarray, ids: np.ndarray, k: int, max_iter: int = MAX_ITER, init: str = "first", weight: np.ndarray | None = None, seed: int = 0) -> tuple[np.ndarray, np.ndarray, int]:
    """(centres, label of each point, rounds).  ids sort the points and decide the start."""
    x = x.astype(np.float64)
    c = initial(x, ids, k, init, seed)
    label, rounds = squared(x, c).argmin(axis=1), 0
    for rounds in range(1, max_iter + 1):
        c = means(x, label, c, weight)
        new = squared(x, c).argmin(axis=1)
        if np.array_equal(new, label):
            break
        label = new
    return c, label, rounds


def bisecting(x: np.ndarray, ids: np.ndarray, k: int, max_iter: int = MAX_ITER, init: str = "first", weight: np.ndarray | None = None, seed: int = 0) -> tuple[np.ndarray, np.ndarray, int]:
    """Splits the cluster with the largest squared error in two until there are k."""
    x = x.astype(np.float64)
    label = np.zeros(len(x), np.int64)
    while label.max() + 1 < min(k, len(x)):
        c = means(x, label, np.zeros((label.max() + 1, x.shape[1])), weight)
        error = np.bincount(label, ((x - c[label]) ** 2).sum(axis=1), len(c))
        mine = np.flatnonzero(label == error.argmax())
        part = lloyd(x[mine], ids[mine], 2, max_iter, "spread", None if weight is None else weight[mine])[1]
        if error.max() == 0 or part.max() == 0:
            break
        label[mine[part == 1]] = label.max() + 1
    return means(x, label, np.zeros((label.max() + 1, x.shape[1])), weight), label, 1


CLUSTERERS: dict[str, Callable] = {"kmeans": lloyd, "bisecting": bisecting}

PACKED = "cid int, centre array<long>, pids array<long>, d1 array<double>, d2 array<double>, w array<double>, ls array<long>, ss long, evals long"


def _bucketed(df: DataFrame, keys: list[str], buckets: int) -> DataFrame:
    return df.withColumn("__bucket", F.pmod(F.xxhash64(*keys), F.lit(buckets)).cast("int"))


def buckets_of(df: DataFrame) -> int:
    return 4 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def cells_in(frame: pd.DataFrame, keys: list[str]) -> Iterator[tuple[tuple, np.ndarray]]:
    """Row positions of each cell of a frame."""
    for key, at in frame.groupby(keys, sort=False, dropna=False).indices.items():
        yield (key if isinstance(key, tuple) else (key,)), at


def two_nearest(x: np.ndarray, c: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distances to the own centre and to the nearest other one, infinite if there is none."""
    return two_nearest_at(x, c, label)[:2]


def two_nearest_at(x: np.ndarray, c: np.ndarray, label: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``two_nearest`` and the distance between those two centres."""
    d, at = np.sqrt(squared(x, c)), np.arange(len(x))
    near = d[at, label]
    d[at, label] = np.inf
    other = d.argmin(axis=1)
    second = d[at, other]
    return near, second, np.where(np.isfinite(second), np.sqrt(((c[label] - c[other]) ** 2).sum(axis=1)), np.inf)


def grouped(points: DataFrame, keys: list[str], k: int, max_iter: int = MAX_ITER, init: str = "first", weighted: bool = False, clusterer: str = "kmeans", seed: int = 0) -> DataFrame:
    """points (keys, pid, f[, w]) -> a row per cell and cluster: centre, points with their distances to the two nearest centres
    (infinite without a second one), linear and square sum of the points, and on a cell's first row the distances computed.

    A cell of at most k points keeps each point as a cluster of its own.
    """
    kinds = ", ".join(f"`{n}` {points.schema[n].dataType.simpleString()}" for n in keys)
    run = CLUSTERERS[clusterer]

    def kernel(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for key, at in cells_in(frame, keys):
            cell = frame.iloc[at].sort_values("pid", kind="stable")
            x, ids = np.array(cell["f"].tolist(), np.float64).reshape(len(cell), -1), cell["pid"].to_numpy(np.int64)
            w = cell["w"].to_numpy(np.float64) if weighted else None
            c, label, rounds = (x, np.arange(len(x)), -1) if len(x) <= k else run(x, ids, k, max_iter, init, w, seed)
            near, second = two_nearest(x, c, label)
            ones = np.ones(len(x)) if w is None else w
            evals = (rounds + 1) * len(x) * len(c)
            for j in range(len(c)):
                mine = label == j
                if mine.any():
                    out.append((*key, j, c[j].astype(np.int64), ids[mine], near[mine], second[mine], ones[mine], x[mine].sum(axis=0).astype(np.int64), int((x[mine] ** 2).sum()), evals))
                    evals = 0
        return pd.DataFrame(out, columns=[*keys, "cid", "centre", "pids", "d1", "d2", "w", "ls", "ss", "evals"])

    return _bucketed(points, keys, buckets_of(points)).groupBy("__bucket").applyInPandas(kernel, f"{kinds}, {PACKED}")


def clusters_of(packed: DataFrame, keys: list[str]) -> DataFrame:
    return packed.select(*keys, "cid", "centre", F.size("pids").cast("long").alias("n"))


def members_of(packed: DataFrame, keys: list[str]) -> DataFrame:
    return packed.select(*keys, "cid", F.inline(F.arrays_zip(F.col("pids").alias("pid"), F.col("d1"), F.col("d2"))))


def large_cells(rows: DataFrame, keys: list[str], limit: int | None = None) -> DataFrame | None:
    """(keys, __size) of the cells with more than ``limit`` rows; None if there is no such cell."""
    sizes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("__size")).where(F.col("__size") > (limit or CELL_LIMIT))
    found = persist(sizes, shared_path(rows.sparkSession, "large"))
    return found if found.limit(1).count() else None


def width_of(feats: DataFrame) -> int:
    """Elements of a feature vector, from one row."""
    row = feats.select("f").first()
    return len(row["f"]) if row else 0


def add_up(rows: DataFrame, keys: list[str], width: int) -> DataFrame:
    """Cluster sums (keys, n, ls, ss) added by key: they need no features and no second look at a record."""
    return rows.groupBy(*keys).agg(F.sum("n").alias("n"), F.array(*[F.sum(F.col("ls")[i]) for i in range(width)]).alias("ls"), F.sum("ss").alias("ss"))


def dealt(points: DataFrame, centres: DataFrame, keys: list[str], salts: int, with_members: bool = True) -> DataFrame:
    """points (keys, pid, f) to their nearest centres (keys, cid, centre), a cell's points dealt over ``salts`` tasks.

    Rows (keys, cid, pid, d1, d2) for points, if asked for, and rows (keys, cid, n, ls, ss) for what a task gives a cluster.
    """
    kinds = ", ".join(f"`{c}` {points.schema[c].dataType.simpleString()}" for c in keys)
    names = [*keys, "cid", "pid", "d1", "d2", "n", "ls", "ss"]

    def kernel(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = []
        cells = dict(cells_in(right, [*keys, "__salt"])) if len(right) else {}
        for key, at in cells_in(left, [*keys, "__salt"]) if len(left) else ():
            own = right.iloc[cells[key]].sort_values("cid")
            c, cids = np.array(own["centre"].tolist(), np.float64), own["cid"].to_numpy()
            x = np.array([left["f"].iat[i] for i in at], np.float64)
            label = squared(x, c).argmin(axis=1)
            cell = dict(zip(keys, key, strict=False))
            if with_members:
                near, second = two_nearest(x, c, label)
                out.append(pd.DataFrame({**cell, "cid": cids[label].astype(np.int32), "pid": left["pid"].to_numpy()[at], "d1": near, "d2": second, "n": None, "ls": None, "ss": None}))
            used = np.flatnonzero(np.bincount(label, minlength=len(c)))
            sums = [(x[label == j].sum(axis=0).astype(np.int64), int((x[label == j] ** 2).sum()), int((label == j).sum())) for j in used]
            out.append(pd.DataFrame({**cell, "cid": cids[used].astype(np.int32), "pid": None, "d1": None, "d2": None, "n": [v[2] for v in sums], "ls": [v[0] for v in sums], "ss": [v[1] for v in sums]}))
        return pd.concat([o.astype({"pid": "Int64", "d1": "float64", "d2": "float64", "n": "Int64", "ss": "Int64"}) for o in out], ignore_index=True)[names] if out else pd.DataFrame(columns=names)

    spread = F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))
    left = points.withColumn("__salt", F.pmod(F.xxhash64("pid"), F.lit(salts)).cast("int"))
    right = centres.select(*[F.col(c).alias(c) for c in (*keys, "cid", "centre")]).withColumn("__salt", spread)
    n = max(buckets_of(points), salts)
    both = _bucketed(left, [*keys, "__salt"], n).groupBy("__bucket").cogroup(_bucketed(right, [*keys, "__salt"], n).groupBy("__bucket"))
    return both.applyInPandas(kernel, f"{kinds}, cid int, pid long, d1 double, d2 double, n long, ls array<long>, ss long")


def recentred(sums: DataFrame, centres: DataFrame, keys: list[str], width: int) -> DataFrame:
    """Centres moved to the grid-rounded means of ``sums``; those without points stay."""
    fresh = sums.select(*keys, "cid", F.array(*[F.round(F.col("ls")[i] / F.col("n")).cast("long") for i in range(width)]).alias("fresh"))
    return centres.select(*keys, "cid", "centre").join(fresh, [*keys, "cid"], "left").select(*keys, "cid", F.coalesce("fresh", "centre").alias("centre"))


def grouped_large(points: DataFrame, keys: list[str], k: int, max_iter: int, salts: int) -> tuple[DataFrame, DataFrame]:
    """(clusters with sums, members with d1 and d2) of cells too large for one task: the maths of ``lloyd`` from the k smallest ids."""
    spark = points.sparkSession
    points = persist(points.select(*keys, "pid", "f"), shared_path(spark, "points"))
    width = len(points.first()["f"])
    centres = _smallest(points, keys, k).select(*keys, F.posexplode("s").alias("cid", "p")).select(*keys, F.col("cid").cast("int").alias("cid"), F.col("p.f").alias("centre"))
    centres = persist(centres, shared_path(spark, "centres"))
    for _ in range(max_iter):
        sums = add_up(dealt(points, centres, keys, salts, with_members=False), [*keys, "cid"], width)
        fresh = persist(recentred(sums, centres, keys, width), shared_path(spark, "centres"))
        moved = fresh.join(centres.withColumnRenamed("centre", "old"), [*keys, "cid"]).where(F.col("centre") != F.col("old")).limit(1).count()
        centres = fresh
        if not moved:
            break
    last = persist(dealt(points, centres, keys, salts), shared_path(spark, "dealt"))
    sums = add_up(last.where("pid IS NULL"), [*keys, "cid"], width)
    return centres.join(sums, [*keys, "cid"]), last.where("pid IS NOT NULL").select(*keys, "cid", "pid", "d1", "d2")


def distance2(a: str, b: str) -> F.Column:
    return F.expr(f"aggregate(zip_with({a}, {b}, (x, y) -> (x - y) * (x - y)), 0L, (s, x) -> s + x)")


def assign_df(points: DataFrame, centres: DataFrame, keys: list[str]) -> DataFrame:
    """points (keys, pid, f), centres (keys, cid, centre) -> keys, pid, cid, dist2, by DataFrame functions alone."""
    packed = centres.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("cid", "centre"))).alias("cs"))
    scored = points.join(packed, keys).withColumn("best", F.expr("array_min(transform(cs, c -> struct(aggregate(zip_with(f, c.centre, (x, y) -> (x - y) * (x - y)), 0L, (s, x) -> s + x) as dist2, c.cid as cid)))"))
    return scored.select(*keys, "pid", "f", F.col("best.cid").alias("cid"), F.col("best.dist2").alias("dist2"))


def means_df(assigned: DataFrame, centres: DataFrame, keys: list[str]) -> DataFrame:
    sums = assigned.select(*keys, "cid", F.posexplode("f").alias("i", "x")).groupBy(*keys, "cid", "i").agg(F.round(F.sum("x") / F.count("x")).cast("long").alias("m"))
    packed = sums.groupBy(*keys, "cid").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "m"))), lambda s: s["m"]).alias("fresh"))
    return centres.join(packed, [*keys, "cid"], "left").select(*keys, "cid", F.coalesce("fresh", "centre").alias("centre"))


def lloyd_df(points: DataFrame, keys: list[str], k: int, max_iter: int) -> tuple[DataFrame, DataFrame]:
    """(centres, assignment) for cells too large for one task: the same maths as ``lloyd`` from the k smallest ids, all cells at once."""
    first = _smallest(points, keys, k)
    centres = first.select(*keys, F.posexplode("s").alias("cid", "p")).select(*keys, "cid", F.col("p.f").alias("centre"))
    assigned = assign_df(points, centres, keys)
    for _ in range(max_iter):
        centres = means_df(assigned, centres, keys)
        assigned = assign_df(points, centres, keys)
    return centres, assigned


def _smallest(points: DataFrame, keys: list[str], k: int) -> DataFrame:
    """The k points of smallest id per cell; partial results hold at most k points each."""
    salted = points.withColumn("__salt", F.pmod(F.xxhash64("pid"), F.lit(16)))
    near = salted.withColumn("__r", F.row_number().over(Window.partitionBy(*keys, "__salt").orderBy("pid"))).where(F.col("__r") <= k)
    top = near.withColumn("__r", F.row_number().over(Window.partitionBy(*keys).orderBy("pid"))).where(F.col("__r") <= k)
    return top.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct("pid", "f"))).alias("s"))


def em(points: DataFrame, keys: list[str], k: int, rounds: int = 15, tau: float = 0.8, seed: int = 0) -> DataFrame:
    """Soft partition by diagonal Gaussians: keys, pid, cid (likeliest), p, sure (p >= tau, a hint for cells above)."""
    kinds = ", ".join(f"`{n}` {points.schema[n].dataType.simpleString()}" for n in keys)

    def kernel(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for key, at in cells_in(frame, keys):
            cell = frame.iloc[at].sort_values("pid", kind="stable")
            x, ids = np.array(cell["f"].tolist(), np.float64), cell["pid"].to_numpy(np.int64)
            c, label, _ = lloyd(x, ids, k, 3, "spread", None, seed)
            share, var = np.bincount(label, minlength=len(c)) / len(x), np.full(c.shape, x.var(axis=0) + 1.0)
            for _ in range(rounds):
                logp = np.log(np.maximum(share, 1e-12)) - 0.5 * (np.log(var).sum(axis=1) + (((x[:, None] - c) ** 2) / var).sum(axis=2))
                r = np.exp(logp - logp.max(axis=1, keepdims=True))
                r /= r.sum(axis=1, keepdims=True)
                n = r.sum(axis=0) + 1e-9
                share, c = n / len(x), (r.T @ x) / n[:, None]
                var = (r.T @ (x * x)) / n[:, None] - c * c
                var = np.maximum(var, 1.0)
            for i, j in enumerate(r.argmax(axis=1)):
                out.append((*key, ids[i], int(j), float(r[i, j]), bool(r[i, j] >= tau)))
        return pd.DataFrame(out, columns=[*keys, "pid", "cid", "p", "sure"])

    return _bucketed(points, keys, buckets_of(points)).groupBy("__bucket").applyInPandas(kernel, f"{kinds}, pid long, cid int, p double, sure boolean")
