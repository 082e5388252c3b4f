"""Registered queries of the cube engine, each next to the SQL that states the same result where SQL can."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mvcube.functions import features as FE
from mvcube.functions import ridset as R
from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.operators import ensemble, lattice, olap, quality, search, select
from mvcube.operators import kmeans as K
from mvcube.operators import measures as M
from mvcube.plans import build, compare, serve
from mvcube.plans.store import persist, shared_path
from mvcube.sources import records as S
from mvcube.streaming import incremental as I

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

YEAR = B.DimensionSpec("year", "year")
STATUS = B.DimensionSpec("status", "status")
REGION = B.DimensionSpec("region", "region", levels=("region", "nation"))
TAG = B.DimensionSpec("tag", "tags", overlapping=True)
COLOUR = B.DimensionSpec("colour", "colours", overlapping=True)
YST = [YEAR, STATUS, TAG]
DIMS = ["year", "status", "tag"]
TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]

REC = (
    "rec AS (SELECT o_orderkey AS rid, CAST(year(o_orderdate) AS INTEGER) AS year, CAST(month(o_orderdate) AS INTEGER) AS month, n_regionkey AS region, n_nationkey AS nation, o_orderstatus AS status, "
    "o_orderpriority AS priority, c_mktsegment AS segment, CAST(least(4, floor(o_totalprice / 100000)) AS INTEGER) AS band, o_totalprice AS value, o_orderdate AS odate FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey), "
    "tg AS (SELECT DISTINCT l_orderkey AS rid, p_type AS tag FROM lineitem JOIN part ON l_partkey = p_partkey), "
    "cl AS (SELECT DISTINCT l_orderkey AS rid, split_part(p_name, ' ', 1) AS colour FROM lineitem JOIN part ON l_partkey = p_partkey), "
    "ex AS (SELECT rid, CAST(year AS VARCHAR) AS year, status, coalesce(tag, '(none)') AS tag, value FROM rec LEFT JOIN tg USING (rid)) "
)
FEAT = (
    "brands AS (SELECT DISTINCT p_brand AS b FROM part), bq AS (SELECT l_orderkey AS rid, p_brand AS b, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL), "
    "ft AS (SELECT o_orderkey AS rid, list(coalesce(q, 0) ORDER BY brands.b) AS f FROM orders CROSS JOIN brands LEFT JOIN bq ON bq.rid = o_orderkey AND bq.b = brands.b GROUP BY o_orderkey) "
)


def query(name: str, sql: str | None = None) -> Callable:
    def add(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def orders(spark: SparkSession, sf: str, dims: list[B.DimensionSpec] = YST) -> DataFrame:
    return B.expand_sds(S.order_records(spark, sf), dims, ["value"])


def r(c: str | F.Column, digits: int) -> F.Column:
    return F.round(F.col(c) if isinstance(c, str) else c, digits)


# ---- dimension schemes and base cuboid


@query("base_sds", f"WITH {REC} SELECT year, status, tag, count(*) AS n, round(sum(value), 2) AS value_sum, min(value) AS value_min, max(value) AS value_max FROM ex GROUP BY ALL")
def base_sds(spark: SparkSession, sf: str) -> DataFrame:
    return B.base_cuboid(orders(spark, sf), DIMS).select(*DIMS, "n", r("value_sum", 2).alias("value_sum"), "value_min", "value_max")


_MDS = ", ".join(f"CAST(count(*) FILTER (tag = '{t}') > 0 AS INTEGER) AS has_{i}" for i, t in enumerate(TYPES))
_HAS = ", ".join(f"has_{i}" for i in range(6))


@query("base_mds", f"WITH {REC}, m AS (SELECT rid, year, {_MDS} FROM ex GROUP BY rid, year) SELECT year, {_HAS}, count(*) AS n FROM m GROUP BY ALL")
def base_mds(spark: SparkSession, sf: str) -> DataFrame:
    wide = B.expand_mds(S.order_records(spark, sf), ["year"], "tags", TYPES)
    return wide.groupBy("year", *[f"has_{i}" for i in range(6)]).agg(F.count(F.lit(1)).alias("n"))


@query("scheme_equiv", f"WITH {REC} SELECT CAST(year AS VARCHAR) AS year, status, count(*) AS n_sds, count(*) AS n_mds FROM rec GROUP BY ALL")
def scheme_equiv(spark: SparkSession, sf: str) -> DataFrame:
    keep = ["year", "status"]
    sds = olap.rollup(orders(spark, sf), keep).withColumnRenamed("n", "n_sds")
    wide = B.expand_mds(S.order_records(spark, sf), keep, "tags", TYPES)
    mds = wide.groupBy(*keep, *[f"has_{i}" for i in range(6)]).agg(F.count(F.lit(1)).alias("n")).groupBy(*keep).agg(F.sum("n").alias("n_mds"))
    return sds.join(mds, keep, "full")


@query("cuboid_counts", "SELECT CAST(plain AS BIGINT) AS plain, tags, scheme, CAST(pow(2, plain + CASE scheme WHEN 'mds' THEN tags ELSE 1 END) AS BIGINT) AS cuboids FROM (SELECT unnest([1, 2, 7]) AS plain), (SELECT unnest([count(DISTINCT p_type), count(DISTINCT split_part(p_name, ' ', 1)), count(DISTINCT p_brand)]) AS tags FROM lineitem JOIN part ON l_partkey = p_partkey), (SELECT unnest(['mds', 'sds']) AS scheme)")
def cuboid_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Cuboids by scheme, where the tag values are the types, colours or brands that the order lines hold."""
    held = S.order_parts(spark, sf).select("p_type", "colour", "p_brand").distinct()
    sizes = held.agg(*[F.count_distinct(c).alias(c) for c in ("p_type", "colour", "p_brand")])
    return lattice.cuboid_table(sizes.select(F.explode(F.array("p_type", "colour", "p_brand")).alias("tags")), [1, 2, 7])


@query("untagged_member", f"WITH {REC} SELECT status, count(*) AS n FROM ex WHERE tag = '(none)' GROUP BY ALL")
def untagged_member(spark: SparkSession, sf: str) -> DataFrame:
    return orders(spark, sf).where(F.col("tag") == B.NONE).groupBy("status").agg(F.count(F.lit(1)).alias("n"))


@query("multi_base", f"WITH {REC} SELECT bases, count(*) AS cells, CAST(sum(n) AS BIGINT) AS n FROM (SELECT '' AS bases, count(*) AS n FROM rec GROUP BY year UNION ALL SELECT 'tag', count(*) FROM ex GROUP BY year, tag UNION ALL SELECT 'colour', count(*) FROM rec LEFT JOIN cl USING (rid) GROUP BY year, colour UNION ALL SELECT 'tag,colour', count(*) FROM rec LEFT JOIN tg USING (rid) LEFT JOIN cl USING (rid) GROUP BY year, tag, colour) GROUP BY bases")
def multi_base(spark: SparkSession, sf: str) -> DataFrame:
    out = None
    for chosen, base in B.multi_base(S.order_records(spark, sf), [YEAR, TAG, COLOUR]).items():
        cells = base.groupBy("year", *chosen).agg(F.count_distinct("rid").alias("n"))
        part = cells.agg(F.lit(",".join(chosen)).alias("bases"), F.count(F.lit(1)).alias("cells"), F.sum("n").alias("n"))
        out = part if out is None else out.unionByName(part)
    return out


# ---- overlap and measures


@query("count_overlap_cube", f"WITH {REC} SELECT CAST((1 - grouping(year)) + 2 * (1 - grouping(status)) + 4 * (1 - grouping(tag)) AS BIGINT) AS mask, coalesce(year, '*') AS year, coalesce(status, '*') AS status, coalesce(tag, '*') AS tag, count(DISTINCT rid) AS n FROM ex GROUP BY CUBE (year, status, tag)")
def count_overlap_cube(spark: SparkSession, sf: str) -> DataFrame:
    return B.distinct_cube(orders(spark, sf), DIMS)


@query("iceberg_cube", f"WITH {REC} SELECT CAST((1 - grouping(year)) + 2 * (1 - grouping(status)) + 4 * (1 - grouping(tag)) AS BIGINT) AS mask, coalesce(year, '*') AS year, coalesce(status, '*') AS status, coalesce(tag, '*') AS tag, count(DISTINCT rid) AS n FROM ex GROUP BY CUBE (year, status, tag) HAVING count(DISTINCT rid) >= 500")
def iceberg_cube(spark: SparkSession, sf: str) -> DataFrame:
    return B.distinct_cube(orders(spark, sf), DIMS, min_count=500)


@query("count_naive_vs_exact", f"WITH {REC} SELECT year, CAST(count(*) AS BIGINT) AS naive_n, count(DISTINCT rid) AS n, round(sum(value), 2) AS naive_sum FROM ex GROUP BY year")
def count_naive_vs_exact(spark: SparkSession, sf: str) -> DataFrame:
    ex = orders(spark, sf)
    both = M.naive(ex, DIMS, ["year"]).join(olap.rollup(ex, ["year"]), "year")
    return both.select("year", F.col("naive_n").cast("long").alias("naive_n"), "n", r("naive_sum", 2).alias("naive_sum"))


@query("overlap_profile", f"WITH {REC} SELECT year, status, count(*) AS naive_n, count(DISTINCT rid) AS n, round(count(*) / count(DISTINCT rid), 6) AS factor FROM ex GROUP BY ALL")
def overlap_profile(spark: SparkSession, sf: str) -> DataFrame:
    return M.overlap_profile(orders(spark, sf), DIMS, "tag").withColumn("factor", r("factor", 6))


@query("overlap_error", f"WITH {REC}, c AS (SELECT year, count(*) AS a, count(DISTINCT rid) AS b FROM ex GROUP BY year) SELECT year, a - b AS extra, round((a - b) / b, 6) AS relative FROM c")
def overlap_error(spark: SparkSession, sf: str) -> DataFrame:
    p = M.overlap_profile(orders(spark, sf), DIMS, "tag").groupBy("year").agg(F.sum("naive_n").alias("a"), F.sum("n").alias("b"))
    return p.select("year", (F.col("a") - F.col("b")).alias("extra"), r((F.col("a") - F.col("b")) / F.col("b"), 6).alias("relative"))


@query("max_min_rollup", f"WITH {REC} SELECT tag, max(value) AS value_max, min(value) AS value_min FROM ex GROUP BY tag")
def max_min_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return M.child_cells(orders(spark, sf), DIMS).groupBy("tag").agg(F.max("hi").alias("value_max"), F.min("lo").alias("value_min"))


_ONCE = "once AS (SELECT DISTINCT year, rid, value FROM ex)"


@query("sum_holistic", f"WITH {REC}, {_ONCE} SELECT year, count(*) AS n, round(sum(value), 2) AS value_sum FROM once GROUP BY year")
def sum_holistic(spark: SparkSession, sf: str) -> DataFrame:
    return M.exact(orders(spark, sf), ["year"]).select("year", "n", r("value_sum", 2).alias("value_sum"))


@query("sum_semi", ORACLES["sum_holistic"])
def sum_semi(spark: SparkSession, sf: str) -> DataFrame:
    return M.semi(orders(spark, sf), S.order_records(spark, sf), ["year", "tag"], ["year"]).select("year", "n", r("value_sum", 2).alias("value_sum"))


@query("mean_holistic", f"WITH {REC}, {_ONCE} SELECT year, count(*) AS n, round(avg(value), 4) AS value_mean FROM once GROUP BY year")
def mean_holistic(spark: SparkSession, sf: str) -> DataFrame:
    return M.exact(orders(spark, sf), ["year"]).select("year", "n", r("value_mean", 4).alias("value_mean"))


@query("mean_semi", ORACLES["mean_holistic"])
def mean_semi(spark: SparkSession, sf: str) -> DataFrame:
    return M.semi(orders(spark, sf), S.order_records(spark, sf), ["year", "tag"], ["year"]).select("year", "n", r("value_mean", 4).alias("value_mean"))


@query("std_semi", f"WITH {REC}, {_ONCE} SELECT year, round(stddev_pop(value), 3) AS value_std FROM once GROUP BY year")
def std_semi(spark: SparkSession, sf: str) -> DataFrame:
    return M.semi(orders(spark, sf), S.order_records(spark, sf), ["year", "tag"], ["year"]).select("year", r("value_std", 3).alias("value_std"))


@query("semi_access_counts", f"WITH {REC}, t AS (SELECT year, rid, count(*) AS times FROM ex GROUP BY ALL) SELECT year, count(*) AS holistic, count(*) FILTER (times > 1) AS semi FROM t GROUP BY year")
def semi_access_counts(spark: SparkSession, sf: str) -> DataFrame:
    ex, raw = orders(spark, sf), S.order_records(spark, sf)
    a = M.exact(ex, ["year"]).select("year", F.col("accessed").alias("holistic"))
    return a.join(M.semi(ex, raw, ["year", "tag"], ["year"]).select("year", F.col("accessed").alias("semi")), "year")


@query("median_mode", f"WITH {REC}, b AS (SELECT DISTINCT year, tag, ex.rid, band, ex.value FROM ex JOIN (SELECT rid, band FROM rec) USING (rid)), m AS (SELECT year, tag, band, count(*) AS c FROM b GROUP BY ALL) SELECT b.year, b.tag, round(median(value), 4) AS value_median, any_value(mo) AS mode FROM b JOIN (SELECT year, tag, arg_min(band, (-c, band)) AS mo FROM m GROUP BY ALL) x ON b.year = x.year AND b.tag = x.tag GROUP BY ALL".replace("arg_min(band, (-c, band))", "first(band ORDER BY c DESC, band)"))
def median_mode(spark: SparkSession, sf: str) -> DataFrame:
    ex = B.expand_sds(S.order_records(spark, sf), [YEAR, TAG], ["value", "band"])
    keep = ["year", "tag"]
    return M.exact(ex, keep).select(*keep, r("value_median", 4).alias("value_median")).join(M.mode(ex, keep, "band").select(*keep, "mode"), keep)


@query("mean_feature", f"WITH {REC}, {FEAT}, u AS (SELECT DISTINCT year, rid FROM ex), l AS (SELECT year, unnest(f) AS x, unnest(range(25)) AS bin FROM u JOIN ft USING (rid)) SELECT year, CAST(bin AS INTEGER) AS bin, CAST(sum(x) AS BIGINT) AS total, round(avg(x), 6) AS mean FROM l GROUP BY ALL")
def mean_feature(spark: SparkSession, sf: str) -> DataFrame:
    return M.mean_feature(orders(spark, sf), S.order_brand_qty(spark, sf), ["year"], S.brand_count(spark, sf)).withColumn("mean", r("mean", 6))


@query("major_bins", f"WITH {REC}, {FEAT}, u AS (SELECT DISTINCT tag, rid FROM ex), l AS (SELECT tag, unnest(f) AS x, unnest(range(25)) AS bin FROM u JOIN ft USING (rid)), t AS (SELECT tag, bin, sum(x) AS s FROM l GROUP BY ALL), k AS (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY s DESC, bin) AS place FROM t) SELECT tag, CAST(place AS INTEGER) AS place, CAST(bin AS INTEGER) AS bin, CAST(s AS BIGINT) AS total FROM k WHERE place <= 3")
def major_bins(spark: SparkSession, sf: str) -> DataFrame:
    return M.major_bins(orders(spark, sf), S.order_brand_qty(spark, sf), ["tag"], 3, S.brand_count(spark, sf))


@query("ranked_list", f"WITH {REC} SELECT status, tag, rid, value, CAST(row_number() OVER (PARTITION BY status, tag ORDER BY value DESC, rid) AS INTEGER) AS place FROM ex")
def ranked_list(spark: SparkSession, sf: str) -> DataFrame:
    return M.ranked(orders(spark, sf), ["status", "tag"])


def _same_sql(dim: str) -> str:
    """Years in which the children by ``dim`` give each measure, in one row."""
    near = lambda a, b: f"count(*) FILTER (abs({a} - {b}) <= 1e-6 * abs({b}))"
    up = f"SELECT year, sum(n) AS c, sum(s1) AS s1, sum(s2) AS s2, min(lo) AS lo, max(hi) AS hi FROM (SELECT year, count(*) AS n, sum(value) AS s1, sum(value * value) AS s2, min(value) AS lo, max(value) AS hi FROM (SELECT DISTINCT year, {dim}, rid, value FROM ex) GROUP BY year, {dim}) GROUP BY year"
    same = {
        "count": "count(*) FILTER (c = n)", "max": "count(*) FILTER (hi = x.vmax)", "mean": near("s1 / c", "x.mean"), "min": "count(*) FILTER (lo = x.vmin)", "ridset": "count(*)",
        "std": near("sqrt(greatest(s2 / c - (s1 / c) * (s1 / c), 0))", "x.std"), "sum": near("s1", "x.total"),
    }
    names, counts = ", ".join(f"'{m}'" for m in same), ", ".join(same.values())
    return f"SELECT unnest([{names}]) AS measure, unnest([{counts}]) AS same FROM ({up}) u JOIN x USING (year)"


@query("measure_registry", f"WITH {REC}, x AS (SELECT year, count(*) AS n, sum(value) AS total, avg(value) AS mean, stddev_pop(value) AS std, min(value) AS vmin, max(value) AS vmax FROM (SELECT DISTINCT year, rid, value FROM ex) GROUP BY year), a AS ({_same_sql('status')}), b AS ({_same_sql('tag')}) SELECT t.measure, disjoint, overlapping, a.same AS same_disjoint, b.same AS same_overlapping FROM (VALUES " + ", ".join(f"('{a}', '{b}', '{c}')" for a, b, c in M.REGISTRY) + ") t(measure, disjoint, overlapping) LEFT JOIN a ON a.measure = t.measure LEFT JOIN b ON b.measure = t.measure")
def measure_registry(spark: SparkSession, sf: str) -> DataFrame:
    """Classes of the measures, and in how many years of the orders child cells alone give them."""
    rows = B.expand_sds(S.order_type_rows(spark, sf), [YEAR, STATUS, B.DimensionSpec("tag", "tag")], ["value"])
    return M.registry(rows, {"disjoint": "status", "overlapping": "tag"}, ["year"])


# ---- record-id sets


@query("ridset_union", f"WITH {REC} SELECT year, status, string_agg(CAST(rid AS VARCHAR), ',' ORDER BY rid) AS rids FROM rec GROUP BY ALL".replace("SELECT year, status, string_agg", "SELECT CAST(year AS VARCHAR) AS year, status, string_agg"))
def ridset_union(spark: SparkSession, sf: str) -> DataFrame:
    child = B.base_cuboid(orders(spark, sf), DIMS, None)
    union = child.groupBy("year", "status").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("rids")))).alias("u"))
    return union.select("year", "status", F.array_join(F.col("u").cast("array<string>"), ",").alias("rids"))


@query("ridset_bitmap_count", f"WITH {REC} SELECT year, count(DISTINCT rid) AS n FROM ex GROUP BY year")
def ridset_bitmap_count(spark: SparkSession, sf: str) -> DataFrame:
    return R.count_bitmaps(R.or_bitmaps(R.as_bitmaps(orders(spark, sf), ["year", "tag"]), ["year"]), ["year"])


@query("ridset_bitmap_and", f"WITH {REC} SELECT year, count(*) AS n FROM (SELECT year, rid FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY ALL HAVING count(*) = 2) GROUP BY year")
def ridset_bitmap_and(spark: SparkSession, sf: str) -> DataFrame:
    chunks = R.as_bitmaps(orders(spark, sf).where(F.col("tag").isin("PROMO", "SMALL")), ["year", "tag"])
    return R.count_bitmaps(R.and_bitmaps(chunks, ["year"], 2), ["year"]).where("n > 0")


_GAP = "sum(CASE WHEN g < 128 THEN 1 WHEN g < 16384 THEN 2 WHEN g < 2097152 THEN 3 ELSE 4 END)"


@query("ridset_delta", f"WITH {REC}, g AS (SELECT tag, rid - lag(rid, 1, -1) OVER (PARTITION BY tag ORDER BY rid) AS g FROM ex) SELECT tag, count(*) AS n, CAST({_GAP} AS BIGINT) AS gap_bytes FROM g GROUP BY tag")
def ridset_delta(spark: SparkSession, sf: str) -> DataFrame:
    return R.gap_bytes(B.base_cuboid(orders(spark, sf, [TAG]), ["tag"], None), ["tag"])


@query("ridset_encodings", f"WITH {REC}, g AS (SELECT tag, rid, rid - lag(rid, 1, -1) OVER (PARTITION BY tag ORDER BY rid) AS g FROM ex) SELECT tag, count(*) AS n, count(*) * 8 AS array_bytes, count(DISTINCT rid // 32768) * 4096 AS bitmap_bytes, CAST({_GAP} AS BIGINT) AS gap_bytes, true AS roundtrip FROM g GROUP BY tag")
def ridset_encodings(spark: SparkSession, sf: str) -> DataFrame:
    got = R.encoding_sizes(B.base_cuboid(orders(spark, sf, [TAG]), ["tag"], None), ["tag"])
    return got.select("tag", "n", "array_bytes", "bitmap_bytes", "gap_bytes", "roundtrip")


@query("ridset_wah")
def ridset_wah(spark: SparkSession, sf: str) -> DataFrame:
    return R.encoding_sizes(B.base_cuboid(orders(spark, sf), DIMS, None), DIMS)


@query("theta_counts")
def theta_counts(spark: SparkSession, sf: str) -> DataFrame:
    return R.theta_counts(orders(spark, sf), ["year"], "tag")


# ---- selection


def _cells(spark: SparkSession, sf: str) -> tuple[DataFrame, list[int]]:
    ex = orders(spark, sf)
    rows = build.cell_members(ex, YST, list(range(8)), ["value"])
    cells = persist(rows.groupBy("mask", *DIMS).agg(F.count(F.lit(1)).alias("n"), F.min("value").alias("q")), shared_path(spark, "cells"))
    full = cells.where(F.col("mask") == 7).agg(*[F.count_distinct(d).alias(d) for d in DIMS]).first()
    return cells, [full[d] for d in DIMS]


_ALLCELLS = f"{REC}, cells AS (SELECT CAST((1 - grouping(year)) + 2 * (1 - grouping(status)) + 4 * (1 - grouping(tag)) AS BIGINT) AS mask, coalesce(year, '*') AS year, coalesce(status, '*') AS status, coalesce(tag, '*') AS tag, count(*) AS n, min(value) AS q FROM ex GROUP BY GROUPING SETS ((year, status, tag), (status, tag), (year, tag), (tag)) UNION ALL SELECT CAST((1 - grouping(year)) + 2 * (1 - grouping(status)) AS BIGINT), coalesce(year, '*'), coalesce(status, '*'), '*', count(*), min(value) FROM (SELECT DISTINCT rid, year, status, value FROM ex) GROUP BY CUBE (year, status))"


def _cand_sql() -> str:
    parts = []
    for t in range(7):
        for p in lattice.parents(t, 3):
            cols = ", ".join(f"{d if t >> i & 1 else repr('*')} AS t_{d}" for i, d in enumerate(DIMS))
            card = DIMS[(p ^ t).bit_length() - 1]
            parts.append(f"SELECT CAST({t} AS BIGINT) AS target_mask, {cols}, CAST({p} AS BIGINT) AS support_mask, (SELECT count(DISTINCT {card}) FROM ex) AS card, n, q FROM cells WHERE mask = {p}")
    return f"{_ALLCELLS}, cand AS ({' UNION ALL '.join(parts)}), sc AS (SELECT target_mask, t_year, t_status, t_tag, support_mask, card, CAST(count(*) AS DOUBLE) AS s, sum(q * sqrt(n)) / sum(sqrt(n)) AS q FROM cand GROUP BY ALL)"


def _pick_sql(order: str, score: str) -> str:
    return f"WITH {_cand_sql()} SELECT target_mask, t_year, t_status, t_tag, support_mask, {score} AS score FROM sc QUALIFY row_number() OVER (PARTITION BY target_mask, t_year, t_status, t_tag ORDER BY {order}, card, support_mask) = 1"


@query("select_static", _pick_sql("card", "CAST(-card AS DOUBLE)"))
def select_static(spark: SparkSession, sf: str) -> DataFrame:
    cells, cards = _cells(spark, sf)
    return select.static(cells, DIMS, cards, list(range(7)))


@query("select_fewest", _pick_sql("s", "-s"))
def select_fewest(spark: SparkSession, sf: str) -> DataFrame:
    cells, cards = _cells(spark, sf)
    return select.fewest_supports(cells, DIMS, cards, list(range(7)))


@query("select_best_quality", _pick_sql("q", "round(-q, 4)"))
def select_best_quality(spark: SparkSession, sf: str) -> DataFrame:
    cells, cards = _cells(spark, sf)
    return select.best_quality(cells, DIMS, cards, list(range(7))).withColumn("score", r("score", 4))


_SCORED = f"WITH {_cand_sql()}, sm AS (SELECT target_mask, t_year, t_status, t_tag, support_mask, card, count(*) AS s, sum(n) AS total FROM cand GROUP BY ALL), sd AS (SELECT sm.*, s + 0.5 * card + 0.001 * (total - c.n) AS cost FROM sm JOIN cells c ON c.mask = target_mask AND c.year = t_year AND c.status = t_status AND c.tag = t_tag) SELECT target_mask, t_year, t_status, t_tag, support_mask, CAST(round(-cost, 4) AS DOUBLE) AS score FROM sd QUALIFY row_number() OVER (PARTITION BY target_mask, t_year, t_status, t_tag ORDER BY cost, card, support_mask) = 1"


@query("select_scored", _SCORED)
def select_scored(spark: SparkSession, sf: str) -> DataFrame:
    cells, cards = _cells(spark, sf)
    return select.scored(cells, DIMS, cards, list(range(7)), {"S": 1.0, "C": 0.5, "O": 0.001}).withColumn("score", r("score", 4))


@query("support_cells", f"WITH {_cand_sql()} SELECT target_mask, t_year, t_status, t_tag, support_mask, CAST(s AS BIGINT) AS supports FROM sc")
def support_cells(spark: SparkSession, sf: str) -> DataFrame:
    cells, _ = _cells(spark, sf)
    keys = ["target_mask", "t_year", "t_status", "t_tag", "support_mask"]
    return lattice.candidate_supports(cells, DIMS, list(range(7))).groupBy(*keys).agg(F.count(F.lit(1)).alias("supports"))


@query("lattice_stats", f"WITH {_ALLCELLS} SELECT mask, count(*) AS cells, CAST(sum(n) AS BIGINT) AS memberships, max(n) AS largest FROM cells GROUP BY mask")
def lattice_stats(spark: SparkSession, sf: str) -> DataFrame:
    return lattice.stats(_cells(spark, sf)[0])


_LEAN_BITS = "CAST(CAST(year >= 1998 AS INTEGER) AS VARCHAR) AS a, CAST(CAST(region >= 2 AS INTEGER) AS VARCHAR) AS b, status AS c, CAST(CAST(priority <= '2-HIGH' AS INTEGER) AS VARCHAR) AS d"


@query("lean_cells_by_level", f"WITH {REC}, l AS (SELECT rid, {_LEAN_BITS} FROM rec), g AS (SELECT 4 - (grouping(a) + grouping(b) + grouping(c) + grouping(d)) AS level, count(*) AS n FROM l GROUP BY CUBE (a, b, c, d)) SELECT CAST(level AS BIGINT) AS level, count(*) AS cells, count(*) FILTER (n > 20) AS clustered FROM g GROUP BY level")
def lean_cells_by_level(spark: SparkSession, sf: str) -> DataFrame:
    names = ["year", "region", "status", "priority"]
    ex = B.expand_sds(S.lean_order_records(spark, sf), [B.DimensionSpec(n, n) for n in names])
    cells = B.distinct_cube(ex, names)
    return cells.groupBy(F.bit_count("mask").cast("long").alias("level")).agg(F.count(F.lit(1)).alias("cells"), F.count_if(F.col("n") > 20).alias("clustered"))


# ---- clustering structures on exact integer features

KC, ITER = 3, 3


def lloyd_sql(points: str, tag: str, k: int = KC, rounds: int = ITER, weight: str = "1") -> str:
    """CTEs of an unrolled integer k-means over ``points`` (g, pid, f[, w]): {tag}_c (g, cid, c) and {tag}_a (g, pid, f, cid, d)."""
    dist = "list_sum(list_transform(range(1, len(p.f) + 1), lambda i: (p.f[i] - q.c[i]) * (p.f[i] - q.c[i])))"
    out = [f"{tag}_c0 AS (SELECT g, row_number() OVER (PARTITION BY g ORDER BY pid) - 1 AS cid, f AS c FROM {points} QUALIFY row_number() OVER (PARTITION BY g ORDER BY pid) <= {k})"]
    for i in range(rounds + 1):
        out.append(f"{tag}_a{i} AS (SELECT p.*, q.cid, {dist} AS d FROM {points} p JOIN {tag}_c{i} q USING (g) QUALIFY row_number() OVER (PARTITION BY p.g, p.pid ORDER BY {dist}, q.cid) = 1)")
        if i < rounds:
            w = weight
            out.append(f"{tag}_m{i} AS (SELECT g, cid, list(m ORDER BY i) AS c FROM (SELECT g, cid, i, CAST(round(sum(x * {w}) / sum({w})) AS BIGINT) AS m FROM (SELECT *, unnest(f) AS x, unnest(range(len(f))) AS i FROM {tag}_a{i}) GROUP BY ALL) GROUP BY ALL)")
            out.append(f"{tag}_c{i + 1} AS (SELECT o.g, o.cid, coalesce(n.c, o.c) AS c FROM {tag}_c{i} o LEFT JOIN {tag}_m{i} n ON o.g = n.g AND o.cid = n.cid)")
    return ", ".join([*out, f"{tag}_c AS (SELECT * FROM {tag}_c{rounds})", f"{tag}_a AS (SELECT * FROM {tag}_a{rounds})"])


def nearest_sql(points: str, centres: str, name: str) -> str:
    dist = "list_sum(list_transform(range(1, len(p.f) + 1), lambda i: (p.f[i] - q.c[i]) * (p.f[i] - q.c[i])))"
    return f"{name} AS (SELECT p.*, q.cid, {dist} AS d FROM {points} p JOIN {centres} q USING (g) QUALIFY row_number() OVER (PARTITION BY p.g, p.pid ORDER BY {dist}, q.cid) = 1)"


_BASE = f"{REC}, {FEAT}, bp AS (SELECT CAST(year AS VARCHAR) || '|' || status AS g, rid AS pid, f FROM rec JOIN ft USING (rid)), {lloyd_sql('bp', 'b')}"
_META = (
    f"{_BASE}, bn AS (SELECT g, cid, count(*) AS n, avg(sqrt(d)) AS radius FROM b_a GROUP BY ALL), mp AS (SELECT split_part(b_c.g, '|', 1) AS g, row_number() OVER (ORDER BY b_c.g, b_c.cid) AS pid, c AS f, n AS w, radius, b_c.g AS sg, b_c.cid AS scid FROM b_c JOIN bn ON b_c.g = bn.g AND b_c.cid = bn.cid), "
    "yp AS (SELECT CAST(year AS VARCHAR) AS g, rid AS pid, f FROM rec JOIN ft USING (rid)) "
)
_SHOW = "SELECT g AS year, CAST(cid AS INTEGER) AS cid, count(*) AS n, CAST(sum(rid) AS BIGINT) AS rid_sum FROM {t} GROUP BY ALL"
_FOLLOW = "fl AS (SELECT m_a.g, m_a.cid, b_a.pid AS rid FROM m_a JOIN b_a ON b_a.g = m_a.sg AND b_a.cid = m_a.scid)"


def _rids(spark: SparkSession, sf: str, keys: list[str]) -> DataFrame:
    return orders(spark, sf, [{"year": YEAR, "status": STATUS, "tag": TAG}[k] for k in keys]).select(*keys, "rid")


def _base(spark: SparkSession, sf: str, keys: list[str] = ("year", "status")) -> A.Structure:
    return A.independent(_rids(spark, sf, list(keys)), S.order_brand_qty(spark, sf), list(keys), KC, ITER)


def _ups(spark: SparkSession, sf: str, keys: list[str] = ("year", "status")) -> tuple[DataFrame, DataFrame]:
    """Supports and members handed up from ``keys`` to the year."""
    base = _base(spark, sf, keys)
    shaped = A.describe(base, None, list(keys)).withColumn("s_id", F.concat_ws("|", *keys, F.lpad(F.col("cid").cast("string"), 4, "0")))
    s_members = base.members.join(shaped.select(*keys, "cid", "s_id"), [*keys, "cid"]).select("s_id", "rid", "d")
    return shaped.select("year", "s_id", "centre", "n", "radius", F.lit(None).cast("long").alias("rid")), s_members


def _shown(members: DataFrame) -> DataFrame:
    return members.groupBy("year", "cid").agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum"))


@query("cluster_base", f"WITH {_BASE} SELECT split_part(b_a.g, '|', 1) AS year, split_part(b_a.g, '|', 2) AS status, CAST(b_a.cid AS INTEGER) AS cid, count(*) AS n, CAST(sum(pid) AS BIGINT) AS rid_sum, array_to_string(any_value(c), ',') AS centre FROM b_a JOIN b_c ON b_a.g = b_c.g AND b_a.cid = b_c.cid GROUP BY ALL")
def cluster_base(spark: SparkSession, sf: str) -> DataFrame:
    s = _base(spark, sf)
    keys = ["year", "status", "cid"]
    sizes = s.members.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum"))
    return sizes.join(s.clusters.select(*keys, F.array_join(F.col("centre").cast("array<string>"), ",").alias("centre")), keys)


@query("cluster_base_df", f"WITH {_BASE} SELECT split_part(g, '|', 1) AS year, split_part(g, '|', 2) AS status, CAST(cid AS INTEGER) AS cid, count(*) AS n, CAST(sum(pid) AS BIGINT) AS rid_sum FROM b_a GROUP BY ALL")
def cluster_base_df(spark: SparkSession, sf: str) -> DataFrame:
    keys = ["year", "status"]
    points = _rids(spark, sf, keys).join(S.order_brand_qty(spark, sf), "rid").withColumnRenamed("rid", "pid")
    _, assigned = K.lloyd_df(points, keys, KC, ITER)
    return assigned.groupBy(*keys, F.col("cid").cast("int").alias("cid")).agg(F.count(F.lit(1)).alias("n"), F.sum("pid").alias("rid_sum"))


@query("agg_independent", f"WITH {REC}, {FEAT}, yp AS (SELECT CAST(year AS VARCHAR) AS g, rid AS pid, rid, f FROM rec JOIN ft USING (rid)), {lloyd_sql('yp', 'y')} " + _SHOW.format(t="y_a"))
def agg_independent(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.independent(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), ["year"], KC, ITER).members)


@query("agg_metapoint", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_FOLLOW} " + _SHOW.format(t="fl"))
def agg_metapoint(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.metapoint(*_ups(spark, sf), ["year"], KC, max_iter=ITER).members)


@query("agg_metapoint_weighted", f"WITH {_META}, {lloyd_sql('mp', 'm', weight='w')}, {_FOLLOW} " + _SHOW.format(t="fl"))
def agg_metapoint_weighted(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.metapoint(*_ups(spark, sf), ["year"], KC, max_iter=ITER, weight="count").members)


_TWO = "m2 AS (SELECT m_a.*, sqrt(m_a.d) AS d1, (SELECT min(sqrt(list_sum(list_transform(range(1, len(m_a.f) + 1), lambda i: (m_a.f[i] - q.c[i]) * (m_a.f[i] - q.c[i]))))) FROM m_c q WHERE q.g = m_a.g AND q.cid <> m_a.cid) AS d2 FROM m_a)"


@query("agg_partial", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_TWO}, op AS (SELECT *, radius > 0 AND (d1 + radius - (d1 + d2) / 2) / (2 * radius) > 0.25 AS opened FROM m2), rl AS (SELECT op.g, b_a.pid, b_a.f FROM op JOIN b_a ON b_a.g = op.sg AND b_a.cid = op.scid WHERE opened), {nearest_sql('rl', 'm_c', 'rn')}, fl AS (SELECT g, cid, pid AS rid FROM rn UNION ALL SELECT op.g, op.cid, b_a.pid FROM op JOIN b_a ON b_a.g = op.sg AND b_a.cid = op.scid WHERE NOT opened) " + _SHOW.format(t="fl"))
def agg_partial(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.partial(*_ups(spark, sf), S.order_brand_qty(spark, sf), ["year"], KC, max_iter=ITER).members)


@query("agg_partial_released", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_TWO} SELECT CAST(l AS DOUBLE) AS lam, count(*) FILTER (radius > 0 AND (d1 + radius - (d1 + d2) / 2) / (2 * radius) > l) AS opened, count(*) AS metapoints FROM m2, (SELECT unnest([0.0, 0.1, 0.25, 0.4, 0.5]) AS l) GROUP BY l")
def agg_partial_released(spark: SparkSession, sf: str) -> DataFrame:
    meta = A.metapoints(_ups(spark, sf)[0], ["year"], KC, max_iter=ITER)
    lams = [0.0, 0.1, 0.25, 0.4, 0.5]
    flags = F.array(*[F.struct(F.lit(x).alias("lam"), A.release(meta, x).alias("open")) for x in lams])
    return meta.select(F.inline(flags)).groupBy("lam").agg(F.count_if("open").alias("opened"), F.count(F.lit(1)).alias("metapoints"))


_GAP = "m3 AS (SELECT m_a.*, sqrt(m_a.d) AS d1, sqrt(list_sum(list_transform(range(1, len(m_a.f) + 1), lambda i: (m_a.f[i] - q.c[i]) * (m_a.f[i] - q.c[i])))) AS d2, sqrt(list_sum(list_transform(range(1, len(m_a.f) + 1), lambda i: (o.c[i] - q.c[i]) * (o.c[i] - q.c[i])))) AS gap FROM m_a JOIN m_c o ON o.g = m_a.g AND o.cid = m_a.cid JOIN m_c q ON q.g = m_a.g AND q.cid <> m_a.cid QUALIFY row_number() OVER (PARTITION BY m_a.g, m_a.pid ORDER BY d2, q.cid) = 1)"


@query("agg_partial_projected", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_GAP}, op AS (SELECT *, radius > 0 AND ((d1 * d1 - d2 * d2 + gap * gap) / (2 * greatest(gap, 1e-9)) + radius - gap / 2) / (2 * radius) > 0.25 AS opened FROM m3), rl AS (SELECT op.g, b_a.pid, b_a.f FROM op JOIN b_a ON b_a.g = op.sg AND b_a.cid = op.scid WHERE opened), {nearest_sql('rl', 'm_c', 'rn')}, fl AS (SELECT g, cid, pid AS rid FROM rn UNION ALL SELECT op.g, op.cid, b_a.pid FROM op JOIN b_a ON b_a.g = op.sg AND b_a.cid = op.scid WHERE NOT opened) " + _SHOW.format(t="fl"))
def agg_partial_projected(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.partial(*_ups(spark, sf), S.order_brand_qty(spark, sf), ["year"], KC, criterion="projected", max_iter=ITER).members)


def _full(spark: SparkSession, sf: str, rounds: int) -> DataFrame:
    meta = A.metapoints(_ups(spark, sf)[0], ["year"], KC, max_iter=ITER)
    centres = meta.select("year", "cid", "centre").dropDuplicates(["year", "cid"])
    return _shown(A.full(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), centres, ["year"], rounds).members)


_LIVE = "ml AS (SELECT m_c.* FROM m_c SEMI JOIN m_a ON m_c.g = m_a.g AND m_c.cid = m_a.cid)"


@query("agg_full", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_LIVE}, {nearest_sql('yp', 'ml', 'fa')}, fl AS (SELECT g, cid, pid AS rid FROM fa) " + _SHOW.format(t="fl"))
def agg_full(spark: SparkSession, sf: str) -> DataFrame:
    return _full(spark, sf, 0)


def _reassign_sql(rounds: int) -> str:
    out, centres = [nearest_sql("yp", "ml", "r0")], "ml"
    for i in range(rounds):
        out.append(f"rm{i} AS (SELECT g, cid, list(m ORDER BY i) AS c FROM (SELECT g, cid, i, CAST(round(sum(x) / count(*)) AS BIGINT) AS m FROM (SELECT *, unnest(f) AS x, unnest(range(len(f))) AS i FROM r{i}) GROUP BY ALL) GROUP BY ALL)")
        out.append(f"rc{i} AS (SELECT o.g, o.cid, coalesce(n.c, o.c) AS c FROM {centres} o LEFT JOIN rm{i} n ON o.g = n.g AND o.cid = n.cid)")
        centres = f"rc{i}"
        out.append(nearest_sql("yp", centres, f"r{i + 1}"))
    return ", ".join([*out, f"fl AS (SELECT g, cid, pid AS rid FROM r{rounds})"])


@query("agg_full_reassign", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_LIVE}, {_reassign_sql(2)} " + _SHOW.format(t="fl"))
def agg_full_reassign(spark: SparkSession, sf: str) -> DataFrame:
    return _full(spark, sf, 2)


@query("agg_full_reassign_five", f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_LIVE}, {_reassign_sql(5)} " + _SHOW.format(t="fl"))
def agg_full_reassign_five(spark: SparkSession, sf: str) -> DataFrame:
    return _full(spark, sf, 5)


@query("agg_random", f"WITH {REC} SELECT CAST(year AS VARCHAR) AS year, CAST(rid % {KC} AS INTEGER) AS cid, count(*) AS n, CAST(sum(rid) AS BIGINT) AS rid_sum FROM rec GROUP BY ALL")
def agg_random(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.random_partition(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), ["year"], KC, None, S.brand_count(spark, sf)).members)


_TBASE = f"{REC}, {FEAT}, bp AS (SELECT year || '|' || tag AS g, rid AS pid, f FROM ex JOIN ft USING (rid) WHERE tag <> '(none)'), {lloyd_sql('bp', 'b')}, bn AS (SELECT g, cid, count(*) AS n FROM b_a GROUP BY ALL), mp AS (SELECT split_part(b_c.g, '|', 1) AS g, row_number() OVER (ORDER BY b_c.g, b_c.cid) AS pid, c AS f, n AS w, b_c.g AS sg, b_c.cid AS scid FROM b_c JOIN bn ON b_c.g = bn.g AND b_c.cid = bn.cid), {lloyd_sql('mp', 'm')}, cd AS (SELECT m_a.g, m_a.cid, b_a.pid AS rid, sqrt(m_a.d) AS d1, b_a.f FROM m_a JOIN b_a ON b_a.g = m_a.sg AND b_a.cid = m_a.scid)"


def _tagged(spark: SparkSession, sf: str) -> A.Structure:
    keys = ["year", "tag"]
    base = A.independent(_rids(spark, sf, keys).where(F.col("tag") != B.NONE), S.order_brand_qty(spark, sf), keys, KC, ITER)
    shaped = A.describe(base, None, keys).withColumn("s_id", F.concat_ws("|", *keys, F.lpad(F.col("cid").cast("string"), 4, "0")))
    s_members = base.members.join(shaped.select(*keys, "cid", "s_id"), [*keys, "cid"]).select("s_id", "rid", "d")
    return A.metapoint(shaped.select("year", "s_id", "centre", "n", "radius", F.lit(None).cast("long").alias("rid")), s_members, ["year"], KC, max_iter=ITER)


@query("overlap_remove_meta", f"WITH {_TBASE}, fl AS (SELECT g, rid, cid FROM cd QUALIFY row_number() OVER (PARTITION BY g, rid ORDER BY d1, cid) = 1) " + _SHOW.format(t="fl"))
def overlap_remove_meta(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.remove_overlap(_tagged(spark, sf), ["year"]).members)


@query("overlap_remove_feature", f"WITH {_TBASE}, fl AS (SELECT cd.g, cd.rid, cd.cid FROM cd JOIN m_c q ON q.g = cd.g AND q.cid = cd.cid QUALIFY row_number() OVER (PARTITION BY cd.g, cd.rid ORDER BY list_sum(list_transform(range(1, len(cd.f) + 1), lambda i: (cd.f[i] - q.c[i]) * (cd.f[i] - q.c[i]))), cd.cid) = 1) " + _SHOW.format(t="fl"))
def overlap_remove_feature(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.remove_overlap(_tagged(spark, sf), ["year"], S.order_brand_qty(spark, sf)).members)


@query("overlap_pairwise", f"WITH {_TBASE}, u AS (SELECT DISTINCT g, cid, rid FROM cd) SELECT x.g AS year, CAST(x.cid AS INTEGER) AS a, CAST(y.cid AS INTEGER) AS b, count(*) AS n FROM u x JOIN u y ON x.g = y.g AND x.rid = y.rid AND x.cid < y.cid GROUP BY ALL")
def overlap_pairwise(spark: SparkSession, sf: str) -> DataFrame:
    return A.overlap_pairs(_tagged(spark, sf), ["year"]).groupBy("year", "a", "b").agg(F.count(F.lit(1)).alias("n"))


_QCELL = f"{_BASE}, mm AS (SELECT g, cid, list(m ORDER BY i) AS mid FROM (SELECT g, cid, i, avg(x) AS m FROM (SELECT g, cid, unnest(f) AS x, unnest(range(len(f))) AS i FROM b_a) GROUP BY ALL) GROUP BY ALL), qc AS (SELECT b_a.g, count(*) AS n, avg(sqrt(d)) AS q_stored, avg(sqrt(list_sum(list_transform(range(1, len(f) + 1), lambda i: (f[i] - mid[i]) * (f[i] - mid[i]))))) AS q_mean FROM b_a JOIN mm ON mm.g = b_a.g AND mm.cid = b_a.cid GROUP BY b_a.g)"


def _quality(spark: SparkSession, sf: str) -> DataFrame:
    s = _base(spark, sf)
    return quality.cell_quality(s.members, s.clusters, S.order_brand_qty(spark, sf), ["year", "status"], S.brand_count(spark, sf))


@query("quality_cell", f"WITH {_QCELL} SELECT split_part(g, '|', 1) AS year, split_part(g, '|', 2) AS status, n, round(q_stored, 4) AS q_stored, round(q_mean, 4) AS q_mean FROM qc")
def quality_cell(spark: SparkSession, sf: str) -> DataFrame:
    return _quality(spark, sf).select("year", "status", "n", r("q_stored", 4).alias("q_stored"), r("q_mean", 4).alias("q_mean"))


@query("quality_cube", f"WITH {_QCELL} SELECT CAST(e AS DOUBLE) AS exponent, count(*) AS cells, round(sum(q_stored * pow(n, e)) / sum(pow(n, e)), 4) AS q_stored, round(sum(q_mean * pow(n, e)) / sum(pow(n, e)), 4) AS q_mean FROM qc, (SELECT unnest([0.0, 0.5, 1.0]) AS e) GROUP BY e")
def quality_cube(spark: SparkSession, sf: str) -> DataFrame:
    cells, out = _quality(spark, sf), None
    for e in (0.0, 0.5, 1.0):
        part = quality.cube_quality(cells, e).select(F.lit(e).alias("exponent"), "cells", r("q_stored", 4).alias("q_stored"), r("q_mean", 4).alias("q_mean"))
        out = part if out is None else out.unionByName(part)
    return out


@query("quality_ratio", f"WITH {_QCELL}, rp AS (SELECT g, pid, pid % {KC} AS cid, f FROM bp), rm AS (SELECT g, cid, list(m ORDER BY i) AS c FROM (SELECT g, cid, i, CAST(round(sum(x) / count(*)) AS BIGINT) AS m FROM (SELECT g, cid, unnest(f) AS x, unnest(range(len(f))) AS i FROM rp) GROUP BY ALL) GROUP BY ALL), rq AS (SELECT rp.g, count(*) AS n, avg(sqrt(list_sum(list_transform(range(1, len(f) + 1), lambda i: (f[i] - c[i]) * (f[i] - c[i]))))) AS q FROM rp JOIN rm ON rm.g = rp.g AND rm.cid = rp.cid GROUP BY rp.g) SELECT round((SELECT sum(q_stored * sqrt(n)) / sum(sqrt(n)) FROM qc) / (SELECT sum(q * sqrt(n)) / sum(sqrt(n)) FROM rq), 4) AS qr_random")
def quality_ratio(spark: SparkSession, sf: str) -> DataFrame:
    keys, feats = ["year", "status"], S.order_brand_qty(spark, sf)
    rp = A.random_partition(_rids(spark, sf, keys), feats, keys, KC, None)
    a = quality.cube_quality(_quality(spark, sf)).select(F.col("q_stored").alias("a"))
    b = quality.cube_quality(quality.cell_quality(rp.members, rp.clusters, feats, keys)).select(F.col("q_stored").alias("b"))
    return a.join(b, F.lit(True)).select(r(F.col("a") / F.col("b"), 4).alias("qr_random"))


_RAND = (
    f"WITH {_META}, {lloyd_sql('mp', 'm')}, {_FOLLOW}, {lloyd_sql('yp', 'y')}, ct AS (SELECT y_a.g, y_a.cid AS a, fl.cid AS b, count(*) AS m FROM y_a JOIN fl ON fl.g = y_a.g AND fl.rid = y_a.pid GROUP BY ALL), "
    "pa AS (SELECT g, sum(m * (m - 1) / 2) AS p FROM (SELECT g, a, sum(m) AS m FROM ct GROUP BY ALL) GROUP BY g), pb AS (SELECT g, sum(m * (m - 1) / 2) AS p FROM (SELECT g, b, sum(m) AS m FROM ct GROUP BY ALL) GROUP BY g), pc AS (SELECT g, sum(m * (m - 1) / 2) AS p, CAST(sum(m) AS BIGINT) AS n FROM ct GROUP BY g) "
)
_PAIRS = "(n * (n - 1) / 2)"


@query("agreement_rand", _RAND + f"SELECT pc.g AS year, n, round(({_PAIRS} + 2 * pc.p - pa.p - pb.p) / {_PAIRS}, 9) AS rand FROM pc JOIN pa USING (g) JOIN pb USING (g)")
def agreement_rand(spark: SparkSession, sf: str) -> DataFrame:
    ia = A.independent(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), ["year"], KC, ITER).members
    return quality.agreement(ia, A.metapoint(*_ups(spark, sf), ["year"], KC, max_iter=ITER).members, ["year"]).select("year", "n", r("rand", 9).alias("rand"))


@query("agreement_adjusted", _RAND + f"SELECT pc.g AS year, n, round((pc.p - pa.p * pb.p / {_PAIRS}) / ((pa.p + pb.p) / 2 - pa.p * pb.p / {_PAIRS}), 9) AS adjusted FROM pc JOIN pa USING (g) JOIN pb USING (g)")
def agreement_adjusted(spark: SparkSession, sf: str) -> DataFrame:
    ia = A.independent(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), ["year"], KC, ITER).members
    return quality.agreement(ia, A.metapoint(*_ups(spark, sf), ["year"], KC, max_iter=ITER).members, ["year"]).select("year", "n", r("adjusted", 9).alias("adjusted"))


@query("representatives", f"WITH {_BASE}, rp AS (SELECT g, cid, count(*) AS n, first(pid ORDER BY d, pid) AS rid, CAST(min(d) AS BIGINT) AS dist2 FROM b_a GROUP BY ALL) SELECT split_part(g, '|', 1) AS year, split_part(g, '|', 2) AS status, CAST(cid AS INTEGER) AS cid, rid, dist2, n, CAST(row_number() OVER (PARTITION BY g ORDER BY n DESC, cid) AS INTEGER) AS place FROM rp")
def representatives(spark: SparkSession, sf: str) -> DataFrame:
    return olap.representatives(_base(spark, sf), S.order_brand_qty(spark, sf), ["year", "status"])


@query("explore_cluster", f"WITH {_BASE} SELECT pid AS rid, CAST(d AS BIGINT) AS dist2 FROM b_a WHERE g = '1997|O' AND cid = 0")
def explore_cluster(spark: SparkSession, sf: str) -> DataFrame:
    return olap.explore(_base(spark, sf), S.order_brand_qty(spark, sf), ["year", "status"], {"year": "1997", "status": "O"}, 0)


# ---- cubes with structures (no SQL form: invariants are tested)


def lean_spec(d: int, **how: object) -> build.CubeSpec:
    dims = [B.DimensionSpec(n, {"tag": "tags", "colour": "colours"}.get(n, n), n in ("tag", "colour")) for n in S.LEAN_DIMS[:d]]
    return build.CubeSpec(dims, **how)


def methods_table(spark: SparkSession, sf: str, records: DataFrame, feats: DataFrame, make: Callable[..., build.CubeSpec], methods: dict[str, dict]) -> DataFrame:
    """One row per method: cells, quality by both centre conventions and the ratios against independent aggregation."""
    found = compare.compared(records, feats, [make(**how) for how in methods.values()])
    base, rows = found[0], []
    for name, q in zip(methods, found, strict=True):
        rows.append((name, q["cells"], q["q_stored"], q["q_mean"], quality.ratio(base["q_stored"], q["q_stored"]), quality.ratio(base["q_mean"], q["q_mean"])))
    names = ["method", "cells", "q_stored", "q_mean", "qr_stored", "qr_mean"]
    return spark.createDataFrame(pa.table({n: list(v) for n, v in zip(names, zip(*rows, strict=True), strict=True)}))


METHODS = {
    "independent": {"aggregator": "independent"}, "metapoint": {"aggregator": "metapoint"}, "metapoint_count": {"aggregator": "metapoint", "weight": "count"},
    "partial": {"aggregator": "partial"}, "full": {"aggregator": "full"}, "full_reassign": {"aggregator": "full_reassign"}, "random": {"aggregator": "random"},
}


@query("cube_methods_orders")
def cube_methods_orders(spark: SparkSession, sf: str) -> DataFrame:
    return methods_table(spark, sf, S.lean_order_records(spark, sf), S.order_brand_qty(spark, sf), lambda **h: lean_spec(2, k=5, **h), METHODS)


@query("cube_methods_documents")
def cube_methods_documents(spark: SparkSession, sf: str) -> DataFrame:
    dims = [B.DimensionSpec("lang", "lang"), B.DimensionSpec("length_band", "length_band")]
    return methods_table(spark, sf, S.doc_records(spark, sf), S.doc_chars(spark, sf), lambda **h: build.CubeSpec(dims, k=5, **h), METHODS)


@query("cube_overlapping")
def cube_overlapping(spark: SparkSession, sf: str) -> DataFrame:
    cube = build.full(S.lean_order_records(spark, sf), S.order_brand_qty(spark, sf), build.CubeSpec([YEAR, TAG], k=5, dedupe="feature"))
    return cube.members.groupBy(*cube.keys).agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("rid").alias("records"), F.count_distinct("cid").alias("clusters"))


@query("cube_static_vs_dynamic")
def cube_static_vs_dynamic(spark: SparkSession, sf: str) -> DataFrame:
    return methods_table(spark, sf, S.lean_order_records(spark, sf), S.order_brand_qty(spark, sf), lambda **h: lean_spec(3, k=5, **h), {s: {"selection": s} for s in ("static", "fewest", "quality")})


def _served(spark: SparkSession, sf: str, dims: list[B.DimensionSpec], masks: list[int] | None, **how: object) -> build.Cube:
    return build.full(S.order_records(spark, sf), S.order_brand_qty(spark, sf), build.CubeSpec(dims, k=KC, max_iter=ITER, **how), masks=masks)


@query("cube_rollup", f"WITH {REC} SELECT status, count(DISTINCT rid) AS n FROM ex GROUP BY status")
def cube_rollup(spark: SparkSession, sf: str) -> DataFrame:
    """A cuboid that is not materialised, answered from its nearest materialised ancestor."""
    return serve.rollup(_served(spark, sf, YST, [3]), ["status"])


@query("cube_drilldown", f"WITH {REC} SELECT year, status, count(DISTINCT rid) AS n FROM ex WHERE year = '1997' GROUP BY ALL")
def cube_drilldown(spark: SparkSession, sf: str) -> DataFrame:
    return serve.drilldown(_served(spark, sf, YST, [3]), {"year": "1997"}, "status")


@query("cube_slice_and", f"WITH {REC} SELECT year, count(*) AS n FROM (SELECT year, rid FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY ALL HAVING count(DISTINCT tag) = 2) GROUP BY year")
def cube_slice_and(spark: SparkSession, sf: str) -> DataFrame:
    return serve.slice_counts(_served(spark, sf, [YEAR, TAG], []), "tag", ["PROMO", "SMALL"], ["year"], "and")


@query("slice_or_structure", f"WITH {_TBASE.replace(chr(60) + chr(62) + ' ' + repr('(none)'), 'IN (' + repr('PROMO') + ', ' + repr('SMALL') + ')')}, fl AS (SELECT g, rid, cid FROM cd QUALIFY row_number() OVER (PARTITION BY g, rid ORDER BY d1, cid) = 1) " + _SHOW.format(t="fl"))
def slice_or_structure(spark: SparkSession, sf: str) -> DataFrame:
    """Clusters of an OR slice by meta-points, from the clusters of the selected members' cells."""
    return _shown(serve.structure(_served(spark, sf, [YEAR, TAG], []), ["year"], "metapoint", ("tag", ["PROMO", "SMALL"])).members)


SEGMENT = B.DimensionSpec("segment", "segment")
_DIST = "list_sum(list_transform(range(1, len(f) + 1), lambda i: (f[i] - c[i]) * (f[i] - c[i])))"
_TWO_LEVELS = (
    f"WITH {REC}, {FEAT}, bp AS (SELECT CAST(year AS VARCHAR) || '|' || status || '|' || segment AS g, rid AS pid, f FROM rec JOIN ft USING (rid)), {lloyd_sql('bp', 'b')}, "
    "p2 AS (SELECT split_part(b_c.g, '|', 1) || '|' || split_part(b_c.g, '|', 2) AS g, row_number() OVER (ORDER BY b_c.g, b_c.cid) AS pid, c AS f, b_c.g AS sg, b_c.cid AS scid FROM b_c SEMI JOIN b_a ON b_a.g = b_c.g AND b_a.cid = b_c.cid), "
    f"{lloyd_sql('p2', 'm')}, a2 AS (SELECT m_a.g, m_a.cid, b_a.pid, b_a.f FROM m_a JOIN b_a ON b_a.g = m_a.sg AND b_a.cid = m_a.scid), "
    "p1 AS (SELECT split_part(m_c.g, '|', 1) AS g, row_number() OVER (ORDER BY m_c.g, m_c.cid) AS pid, c AS f, m_c.g AS sg, m_c.cid AS scid FROM m_c SEMI JOIN m_a ON m_a.g = m_c.g AND m_a.cid = m_c.cid), "
    f"{lloyd_sql('p1', 't')}, a1 AS (SELECT t_a.g, t_a.cid, a2.pid, a2.f FROM t_a JOIN a2 ON a2.g = t_a.sg AND a2.cid = t_a.scid) "
    f"SELECT CAST(3 AS BIGINT) AS mask, split_part(a2.g, '|', 1) AS year, split_part(a2.g, '|', 2) AS status, CAST(a2.cid AS INTEGER) AS cid, count(*) AS n, CAST(sum(pid) AS BIGINT) AS rid_sum, round(sqrt(avg({_DIST})), 4) AS rms FROM a2 JOIN m_c ON m_c.g = a2.g AND m_c.cid = a2.cid GROUP BY ALL "
    f"UNION ALL SELECT CAST(1 AS BIGINT), a1.g, '*', CAST(a1.cid AS INTEGER), count(*), CAST(sum(pid) AS BIGINT), round(sqrt(avg({_DIST})), 4) FROM a1 JOIN t_c ON t_c.g = a1.g AND t_c.cid = a1.cid GROUP BY ALL"
)


@query("cube_two_levels", _TWO_LEVELS)
def cube_two_levels(spark: SparkSession, sf: str) -> DataFrame:
    """Meta-point aggregation over two levels, with the radius that additive sums give against the one measured on the records."""
    cube = _served(spark, sf, [YEAR, STATUS, SEGMENT], [3, 1], radius="rms")
    keys = ["mask", "year", "status", "cid"]
    sums = cube.members.where("mask IN (1, 3)").groupBy(*keys).agg(F.sum("rid").alias("rid_sum"))
    return cube.clusters.where("mask IN (1, 3)").join(sums, keys).select(*keys, "n", "rid_sum", r("rms", 4).alias("rms"))


@query("cube_overlapping_members", f"WITH {REC} SELECT CAST((1 - grouping(year)) + 2 * (1 - grouping(tag)) AS BIGINT) AS mask, coalesce(year, '*') AS year, coalesce(tag, '*') AS tag, count(DISTINCT rid) AS rows, count(DISTINCT rid) AS records FROM ex GROUP BY CUBE (year, tag)")
def cube_overlapping_members(spark: SparkSession, sf: str) -> DataFrame:
    """Each record is in one cluster of each of its cells, whatever levels its cells were aggregated over."""
    cube = _served(spark, sf, [YEAR, TAG], None, dedupe="feature")
    return cube.members.groupBy(*cube.keys).agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("rid").alias("records"))


@query("ensemble")
def ensemble_query(spark: SparkSession, sf: str) -> DataFrame:
    feats, parts = S.order_brand_qty(spark, sf), None
    for p, keys in enumerate((["year", "status"], ["year", "tag"])):
        base = A.independent(_rids(spark, sf, keys), feats, keys, KC, ITER)
        shaped = A.describe(base, None, keys).withColumn("s_id", F.concat_ws("|", *keys, F.lpad(F.col("cid").cast("string"), 4, "0")))
        s_members = base.members.join(shaped.select(*keys, "cid", "s_id"), [*keys, "cid"]).select("s_id", "rid", "d")
        made = A.remove_overlap(A.metapoint(shaped.select("year", "s_id", "centre", "n", "radius", F.lit(None).cast("long").alias("rid")), s_members, ["year"], KC, max_iter=ITER), ["year"])
        part = made.members.select("year", F.lit(p).alias("parent"), "rid", "cid")
        parts = part if parts is None else parts.unionByName(part)
    return _shown(ensemble.consensus(parts, ["year"], KC))


@query("em_soft")
def em_soft(spark: SparkSession, sf: str) -> DataFrame:
    points = _rids(spark, sf, ["year"]).join(S.order_brand_qty(spark, sf), "rid").withColumnRenamed("rid", "pid")
    return K.em(points, ["year"], KC).groupBy("year", "cid").agg(F.count(F.lit(1)).alias("n"), F.count_if("sure").alias("sure"))


@query("cluster_bisecting")
def cluster_bisecting(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(A.independent(_rids(spark, sf, ["year"]), S.order_brand_qty(spark, sf), ["year"], KC, ITER, clusterer="bisecting").members)


# ---- OLAP operations


@query("slice_one", f"WITH {REC} SELECT year, count(DISTINCT rid) AS n FROM ex WHERE tag = 'PROMO' GROUP BY year")
def slice_one(spark: SparkSession, sf: str) -> DataFrame:
    return olap.slice_or(orders(spark, sf), "tag", ["PROMO"], ["year"])


@query("slice_or", f"WITH {REC} SELECT year, count(DISTINCT rid) AS n FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY year")
def slice_or(spark: SparkSession, sf: str) -> DataFrame:
    return olap.slice_or(orders(spark, sf), "tag", ["PROMO", "SMALL"], ["year"])


@query("slice_and", f"WITH {REC} SELECT year, count(*) AS n FROM (SELECT year, rid FROM ex WHERE tag IN ('PROMO', 'SMALL', 'LARGE') GROUP BY ALL HAVING count(DISTINCT tag) = 3) GROUP BY year")
def slice_and(spark: SparkSession, sf: str) -> DataFrame:
    return olap.slice_and(orders(spark, sf), TAG, ["PROMO", "SMALL", "LARGE"], ["year"])


@query("slice_and_nonoverlap", "SELECT CAST(0 AS BIGINT) AS cells")
def slice_and_nonoverlap(spark: SparkSession, sf: str) -> DataFrame:
    return olap.slice_and(orders(spark, sf), YEAR, ["1996", "1997"], ["status"]).agg(F.count(F.lit(1)).alias("cells"))


@query("slice_not", f"WITH {REC} SELECT year, count(*) AS n FROM (SELECT year, rid FROM ex WHERE tag = 'PROMO' EXCEPT SELECT year, rid FROM ex WHERE tag = 'SMALL') GROUP BY year")
def slice_not(spark: SparkSession, sf: str) -> DataFrame:
    return olap.slice_not(orders(spark, sf), "tag", "PROMO", "SMALL", ["year"])


@query("where_combined", f"WITH {REC} SELECT count(*) AS n, CAST(sum(rid) AS BIGINT) AS rid_sum FROM (SELECT rid FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY rid HAVING count(DISTINCT tag) = 2 EXCEPT SELECT rid FROM ex WHERE tag = 'LARGE')")
def where_combined(spark: SparkSession, sf: str) -> DataFrame:
    rule = olap.all_of("tag", "PROMO", "SMALL") - olap.any_of("tag", "LARGE")
    return rule.rids(orders(spark, sf)).agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum"))


@query("dice", f"WITH {REC} SELECT year, tag, count(DISTINCT rid) AS n FROM ex WHERE year IN ('1996', '1997') AND status IN ('O', 'F') GROUP BY ALL")
def dice(spark: SparkSession, sf: str) -> DataFrame:
    return olap.dice(orders(spark, sf), {"year": ["1996", "1997"], "status": ["O", "F"]}, ["year", "tag"])


@query("pivot", f"WITH {REC} SELECT year, " + ", ".join(f"nullif(count(DISTINCT rid) FILTER (tag = '{t}'), 0) AS {t}" for t in TYPES) + " FROM ex GROUP BY year")
def pivot(spark: SparkSession, sf: str) -> DataFrame:
    return olap.pivot(orders(spark, sf), "year", "tag", TYPES)


@query("rollup_level", f"WITH {REC} SELECT CAST(region AS VARCHAR) AS region, count(*) AS n FROM rec GROUP BY region")
def rollup_level(spark: SparkSession, sf: str) -> DataFrame:
    return olap.rollup(orders(spark, sf, [REGION, TAG]), ["region"])


@query("drilldown_level", f"WITH {REC} SELECT CAST(region AS VARCHAR) AS region, CAST(nation AS VARCHAR) AS nation, count(*) AS n FROM rec WHERE region = 1 GROUP BY ALL")
def drilldown_level(spark: SparkSession, sf: str) -> DataFrame:
    return olap.drilldown(orders(spark, sf, [REGION, B.DimensionSpec("nation", "nation")]), {"region": "1"}, "nation")


@query("hierarchy_geo", f"WITH {REC} SELECT CAST(region AS VARCHAR) AS region, CASE WHEN grouping(nation) = 1 THEN '*' ELSE CAST(nation AS VARCHAR) END AS nation, count(*) AS n FROM rec GROUP BY GROUPING SETS ((region), (region, nation))")
def hierarchy_geo(spark: SparkSession, sf: str) -> DataFrame:
    names = ["region", "nation"]
    ex = orders(spark, sf, [B.DimensionSpec(n, n) for n in names])
    return B.distinct_cube(ex, names, [1, 3]).select(*names, "n")


@query("hierarchy_time", "SELECT CAST(year(o_orderdate) AS VARCHAR) AS year, coalesce(CAST(month(o_orderdate) AS VARCHAR), '*') AS month, count(*) AS n FROM orders GROUP BY GROUPING SETS ((year(o_orderdate)), (year(o_orderdate), month(o_orderdate)))")
def hierarchy_time(spark: SparkSession, sf: str) -> DataFrame:
    names = ["year", "month"]
    return B.distinct_cube(orders(spark, sf, [B.DimensionSpec(n, n) for n in names]), names, [1, 3]).select(*names, "n")


@query("drillthrough", f"WITH {REC} SELECT rid, value FROM rec SEMI JOIN (SELECT rid FROM ex WHERE year = '1997' AND tag = 'PROMO') s USING (rid)")
def drillthrough(spark: SparkSession, sf: str) -> DataFrame:
    return olap.drillthrough(orders(spark, sf), S.order_records(spark, sf).select("rid", "value"), {"year": "1997", "tag": "PROMO"})


_ANDR = "ar AS (SELECT year, rid FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY ALL HAVING count(DISTINCT tag) = 2)"


@query("intersect_basic", f"WITH {REC}, {FEAT}, {_ANDR}, yp AS (SELECT year AS g, rid AS pid, rid, f FROM ar JOIN ft USING (rid)), {lloyd_sql('yp', 'y')} " + _SHOW.format(t="y_a"))
def intersect_basic(spark: SparkSession, sf: str) -> DataFrame:
    return _shown(olap.intersect_basic(orders(spark, sf, [YEAR, TAG]), S.order_brand_qty(spark, sf), "tag", ["PROMO", "SMALL"], ["year"], KC, max_iter=ITER).members)


@query("intersect_reuse", f"WITH {REC}, {_ANDR} SELECT m AS mode, year, count(*) AS n, CAST(sum(rid) AS BIGINT) AS rid_sum FROM ar, (SELECT unnest(['all', 'smallest', 'refine']) AS m) GROUP BY ALL")
def intersect_reuse(spark: SparkSession, sf: str) -> DataFrame:
    """The three ways to reuse clusters; all cover exactly the common records."""
    ex, source, out = orders(spark, sf, [YEAR, TAG]), _base(spark, sf, ("year", "tag")), None
    for mode in ("all", "smallest", "refine"):
        made = olap.intersect_reuse(ex, source, "tag", ["PROMO", "SMALL"], ["year"], KC, mode, max_iter=ITER)
        part = made.members.groupBy("year").agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum")).withColumn("mode", F.lit(mode))
        out = part if out is None else out.unionByName(part)
    return out


# ---- search, patterns


_MF = f"{REC}, {FEAT}, l AS (SELECT tag, unnest(f) AS x, unnest(range(25)) AS bin FROM (SELECT DISTINCT tag, rid FROM ex) JOIN ft USING (rid)), mf AS (SELECT tag, bin, avg(x) AS m FROM l GROUP BY ALL)"


@query("similar_cells", f"WITH {_MF} SELECT a.tag, round(sqrt(sum((a.m - b.m) ** 2)), 6) AS dist FROM mf a JOIN mf b ON a.bin = b.bin AND b.tag = 'PROMO' GROUP BY a.tag ORDER BY dist, a.tag LIMIT 4")
def similar_cells(spark: SparkSession, sf: str) -> DataFrame:
    return search.similar_cells(orders(spark, sf, [TAG]), S.order_brand_qty(spark, sf), ["tag"], {"tag": "PROMO"}, 4)


@query("nearest_exact", f"WITH {FEAT} SELECT rid, CAST(list_sum(list_transform(f, lambda x: (x - 5) * (x - 5))) AS BIGINT) AS dist2 FROM ft ORDER BY dist2, rid LIMIT 10")
def nearest_exact(spark: SparkSession, sf: str) -> DataFrame:
    return search.nearest_exact(S.order_brand_qty(spark, sf), [5] * 25, 10)


@query("nearest_probed")
def nearest_probed(spark: SparkSession, sf: str) -> DataFrame:
    s = _base(spark, sf)
    return search.nearest_probed(s.members, s.clusters, S.order_brand_qty(spark, sf), ["year", "status"], [5] * 25, 10, 12)


@query("pair_patterns", f"WITH {REC}, n AS (SELECT * FROM ex WHERE tag <> '(none)') SELECT x.status, x.tag AS a, y.tag AS b, count(*) AS support FROM n x JOIN n y ON x.rid = y.rid AND x.tag < y.tag GROUP BY ALL HAVING count(*) >= 50")
def pair_patterns(spark: SparkSession, sf: str) -> DataFrame:
    return search.pair_patterns(S.order_records(spark, sf), "tags", ["status"], 50)


@query("frequent_sets", f"WITH {REC}, b AS (SELECT rid, sum(CAST(1 AS BIGINT) << (list_position({TYPES}, tag) - 1)) AS m FROM tg GROUP BY rid), s AS (SELECT unnest(range(1, 64)) AS s) SELECT array_to_string(list_filter({TYPES}, lambda x: (s >> (list_position({TYPES}, x) - 1)) & 1 = 1), ',') AS items, count(*) AS freq FROM b JOIN s ON CAST(m AS BIGINT) & s = s GROUP BY s HAVING count(*) >= ceil(0.2 * (SELECT count(*) FROM b))")
def frequent_sets(spark: SparkSession, sf: str) -> DataFrame:
    got = search.frequent_sets(S.order_records(spark, sf).where("tags IS NOT NULL"), "tags", 0.2)
    return got.select(F.array_join(F.array_sort("items"), ",").alias("items"), "freq")


# ---- other record sets


@query("doc_tags_cube", "WITH w AS (SELECT unnest(['the', 'of', 'de', 'la', 'und', 'der', 'que', 'les']) AS tag), t AS (SELECT doc_id, lang, tag FROM documents LEFT JOIN w ON regexp_matches(lower(text), '(^|[^a-z])' || tag || '([^a-z]|$)')) SELECT coalesce(lang, '*') AS lang, CASE WHEN grouping(tag) = 1 THEN '*' ELSE coalesce(tag, '(none)') END AS tag, count(DISTINCT doc_id) AS n FROM t GROUP BY GROUPING SETS ((lang, tag), (lang))")
def doc_tags_cube(spark: SparkSession, sf: str) -> DataFrame:
    names = ["lang", "tag"]
    return B.distinct_cube(B.expand_sds(S.doc_records(spark, sf), [B.DimensionSpec("lang", "lang"), TAG]), names, [1, 3]).select(*names, "n")


@query("doc_labels_cube", "WITH l AS (SELECT doc_id, max(quality) AS q, max(toxic) AS t FROM labels GROUP BY doc_id) SELECT lang, coalesce(CAST(q AS VARCHAR), '(none)') AS quality, coalesce(CAST(t AS VARCHAR), '(none)') AS toxic, count(*) AS n FROM documents LEFT JOIN l USING (doc_id) GROUP BY ALL")
def doc_labels_cube(spark: SparkSession, sf: str) -> DataFrame:
    return olap.rollup(B.expand_sds(S.doc_records(spark, sf), [B.DimensionSpec(n, n) for n in ("lang", "quality", "toxic")]), ["lang", "quality", "toxic"])


@query("doc_major_letters", "WITH c AS (SELECT doc_id, lang, chr(CAST(x AS INTEGER)) AS letter, length(text) - length(replace(lower(text), chr(CAST(x AS INTEGER)), '')) AS n FROM documents, range(97, 123) t(x)), m AS (SELECT * FROM c QUALIFY row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, letter) <= 3) SELECT CAST((1 - grouping(lang)) + 2 * (1 - grouping(letter)) AS BIGINT) AS mask, CASE WHEN grouping(lang) = 1 THEN '*' ELSE coalesce(lang, '(none)') END AS lang, coalesce(letter, '*') AS major, count(DISTINCT doc_id) AS n FROM m GROUP BY CUBE (lang, letter)")
def doc_major_letters(spark: SparkSession, sf: str) -> DataFrame:
    ex = B.expand_sds(S.doc_records(spark, sf), [B.DimensionSpec("lang", "lang"), B.DimensionSpec("major", "major", True)])
    return B.distinct_cube(ex, ["lang", "major"])


@query("userday_tags_cube", "SELECT coalesce(event_type, '*') AS tag, count(DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE))) AS n FROM events GROUP BY GROUPING SETS ((event_type), ())")
def userday_tags_cube(spark: SparkSession, sf: str) -> DataFrame:
    return B.distinct_cube(B.expand_sds(S.userday_records(spark, sf), [TAG]), ["tag"]).select("tag", "n")


@query("page_host_cube", r"WITH h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages) SELECT regexp_extract(host, '([^.]+)$', 1) AS suffix, CASE WHEN grouping(host) = 1 THEN '*' ELSE host END AS host, count(*) AS n FROM h GROUP BY GROUPING SETS ((regexp_extract(host, '([^.]+)$', 1)), (regexp_extract(host, '([^.]+)$', 1), host))")
def page_host_cube(spark: SparkSession, sf: str) -> DataFrame:
    names = ["suffix", "host"]
    return B.distinct_cube(B.expand_sds(S.page_records(spark, sf), [B.DimensionSpec(n, n) for n in names]), names, [1, 3]).select(*names, "n")


@query("page_elements", r"SELECT t AS tag, count(*) AS n FROM (SELECT page_id, unnest(list_distinct(regexp_extract_all(lower(html), '<([a-z0-9]+)', 1))) AS t FROM pages) GROUP BY t")
def page_elements(spark: SparkSession, sf: str) -> DataFrame:
    return olap.rollup(B.expand_sds(S.page_records(spark, sf), [TAG]).where(F.col("tag") != B.NONE), ["tag"])


@query("conv_roles_cube", "SELECT coalesce(role, '*') AS tag, count(DISTINCT conv_id) AS n FROM conversations GROUP BY GROUPING SETS ((role), ())")
def conv_roles_cube(spark: SparkSession, sf: str) -> DataFrame:
    return B.distinct_cube(B.expand_sds(S.conversation_records(spark, sf), [TAG]), ["tag"]).select("tag", "n")


@query("feature_band", f"WITH {REC} SELECT CAST(CAST(value >= 50000 AS INTEGER) + CAST(value >= 150000 AS INTEGER) + CAST(value >= 300000 AS INTEGER) AS INTEGER) AS band, count(*) AS n FROM rec GROUP BY ALL")
def feature_band(spark: SparkSession, sf: str) -> DataFrame:
    return S.order_records(spark, sf).groupBy(FE.band("value", [50000, 150000, 300000]).alias("band")).agg(F.count(F.lit(1)).alias("n"))


@query("feature_top_bins", f"WITH {FEAT}, u AS (SELECT rid, unnest(f) AS x, unnest(range(25)) AS i FROM ft), k AS (SELECT *, row_number() OVER (PARTITION BY rid ORDER BY x DESC, i) AS p FROM u) SELECT rid, string_agg(CAST(i AS VARCHAR), ',' ORDER BY p) AS bins FROM k WHERE p <= 3 GROUP BY rid")
def feature_top_bins(spark: SparkSession, sf: str) -> DataFrame:
    return S.order_brand_qty(spark, sf).select("rid", F.array_join(FE.major_bins("f", 3).cast("array<string>"), ",").alias("bins"))


@query("feature_quantise", "SELECT vec_id, array_to_string(list_transform(embedding, lambda v: CAST(round(CAST(v AS DOUBLE) * 4096) AS BIGINT)), ',') AS f FROM embeddings")
def feature_quantise(spark: SparkSession, sf: str) -> DataFrame:
    e = S.table(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return e.select("vec_id", F.array_join(FE.quantise("x").cast("array<string>"), ",").alias("f"))


@query("feature_pca")
def feature_pca(spark: SparkSession, sf: str) -> DataFrame:
    x = FE.standardise(S.order_brand75(spark, sf))
    return FE.project(x, FE.pca_loadings(x, 30)).select("rid", FE.quantise("x").alias("f"))


@query("feature_families", "SELECT 'brand_qty' AS feature_type, count(*) AS rows, (SELECT CAST(count(DISTINCT p_brand) AS INTEGER) FROM part) AS width FROM orders UNION ALL SELECT 'chars', count(*), 52 FROM documents")
def feature_families(spark: SparkSession, sf: str) -> DataFrame:
    FE.register("brand_qty", S.order_brand_qty)
    FE.register("chars", S.doc_chars)
    return FE.families(spark, sf, ["brand_qty", "chars"]).groupBy("feature_type").agg(F.count(F.lit(1)).alias("rows"), F.max(F.size("f")).alias("width"))


# ---- joins, windows and grouping that users of cubes need


@query("join_semi", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)")
def join_semi(spark: SparkSession, sf: str) -> DataFrame:
    big = S.table(spark, sf, "lineitem").where("l_quantity > 45")
    o = S.table(spark, sf, "orders")
    return o.join(big, o.o_orderkey == big.l_orderkey, "left_semi").select("o_orderkey")


@query("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def join_anti(spark: SparkSession, sf: str) -> DataFrame:
    o, li = S.table(spark, sf, "orders"), S.table(spark, sf, "lineitem")
    return o.join(li, o.o_orderkey == li.l_orderkey, "left_anti").select("o_orderkey")


@query("join_asof", "SELECT e.event_id, p.event_id AS purchase_id FROM events e ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts WHERE e.event_type <> 'purchase'")
def join_asof(spark: SparkSession, sf: str) -> DataFrame:
    """The user's last purchase before each other event: one sorted pass per user instead of a range join."""
    e = S.table(spark, sf, "events")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "purchase", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("purchase_id", last).where("event_type <> 'purchase'").select("event_id", "purchase_id")


@query("join_range", "WITH b AS (SELECT * FROM (VALUES ('low', 0, 100000), ('mid', 100000, 300000), ('high', 300000, 1000000)) t(name, lo, hi)) SELECT name, count(*) AS n FROM orders JOIN b ON o_totalprice >= lo AND o_totalprice < hi GROUP BY name")
def join_range(spark: SparkSession, sf: str) -> DataFrame:
    bands = F.broadcast(spark.createDataFrame([("low", 0, 100000), ("mid", 100000, 300000), ("high", 300000, 1000000)], "name string, lo long, hi long"))
    o = S.table(spark, sf, "orders")
    return o.join(bands, (o.o_totalprice >= bands.lo) & (o.o_totalprice < bands.hi)).groupBy("name").agg(F.count(F.lit(1)).alias("n"))


@query("join_interval", "SELECT a.event_id, count(b.event_id) AS near FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 DAY GROUP BY a.event_id")
def join_interval(spark: SparkSession, sf: str) -> DataFrame:
    """Events of the same user within the next day, by a range frame."""
    e = S.table(spark, sf, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(1, 86_400_000_000)
    return e.select("event_id", F.count("event_id").over(w).alias("near"))


@query("win_rank", "SELECT o_orderkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, round(percent_rank() OVER w, 6) AS pr, CAST(ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey) AS INTEGER) AS q FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_totalprice)")
def win_rank(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_orderstatus").orderBy("o_totalprice")
    return S.table(spark, sf, "orders").select("o_orderkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), r(F.percent_rank().over(w), 6).alias("pr"), F.ntile(4).over(Window.partitionBy("o_orderstatus").orderBy("o_totalprice", "o_orderkey")).alias("q"))


@query("win_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS total FROM orders")
def win_running(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return S.table(spark, sf, "orders").select("o_orderkey", r(F.sum("o_totalprice").over(w), 2).alias("total"))


@query("win_gaps", "SELECT o_orderkey, o_orderkey - lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS gap FROM orders")
def win_gaps(spark: SparkSession, sf: str) -> DataFrame:
    return S.table(spark, sf, "orders").select("o_orderkey", (F.col("o_orderkey") - F.lag("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderkey"))).alias("gap"))


@query("json_key", "SELECT CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k, count(*) AS n FROM events GROUP BY ALL")
def json_key(spark: SparkSession, sf: str) -> DataFrame:
    return S.table(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("grouping_sets", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def grouping_sets(spark: SparkSession, sf: str) -> DataFrame:
    o = S.table(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.groupingSets([[F.col("status")], [F.col("priority")]], "status", "priority").agg(F.count(F.lit(1)).alias("n"))


@query("rollup", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def rollup_query(spark: SparkSession, sf: str) -> DataFrame:
    return S.table(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).rollup("status", "priority").agg(F.count(F.lit(1)).alias("n"))


@query("cube", "SELECT o_orderstatus AS status, o_orderpriority AS priority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube_query(spark: SparkSession, sf: str) -> DataFrame:
    return S.table(spark, sf, "orders").select(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority")).cube("status", "priority").agg(F.count(F.lit(1)).alias("n"))


# ---- streaming and incremental


def _stream(spark: SparkSession, sf: str) -> DataFrame:
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf).withColumn("ts", F.col("ts").cast("timestamp"))


def _drained(spark: SparkSession, df: DataFrame, name: str) -> DataFrame:
    q = df.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


@query("stream_windows", "SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, event_type, count(*) AS events, count(DISTINCT user_id) AS users FROM events GROUP BY ALL")
def stream_windows(spark: SparkSession, sf: str) -> DataFrame:
    got = _drained(spark, I.windowed_ridsets(_stream(spark, sf)), "stream_windows")
    return got.groupBy(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type").agg(F.sum("events").alias("events"), F.sum(F.bitmap_count("bm")).cast("long").alias("users"))


@query("stream_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, sum(n) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM g) SELECT user_id, sessions, CAST(longest AS BIGINT) AS longest FROM (SELECT user_id, count(*) AS sessions, max(c) AS longest FROM (SELECT user_id, s, count(*) AS c FROM s GROUP BY ALL) GROUP BY user_id)")
def stream_session(spark: SparkSession, sf: str) -> DataFrame:
    store = I.SessionStore(spark, "6 hours")
    store.attach(_stream(spark, sf)).awaitTermination()
    return store.read().groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("events").alias("longest"))


@query("incremental_cube", "SELECT event_type, count(DISTINCT user_id) AS n, count(*) AS rows FROM events GROUP BY event_type")
def incremental_cube(spark: SparkSession, sf: str) -> DataFrame:
    e = S.table(spark, sf, "events").select("event_type", F.to_date("ts").cast("string").alias("day"), F.col("user_id").alias("rid"), F.col("event_id").alias("fact"), "value")
    cube = I.IncrementalCube(spark, ["event_type", "day"], overlapping=[])
    early = F.col("day") < "2024-01-16"
    cube.update(e.where(early), 1)
    cube.update(e.where(~early), 2)
    cube.update(e.where(early), 1)  # delivered again: no effect
    return cube.cuboid(["event_type"]).select("event_type", "n", "rows")


@query("incremental_overlap", f"WITH {REC} SELECT year, count(*) AS n, round(sum(value), 2) AS value_sum FROM (SELECT DISTINCT year, rid, value FROM ex) GROUP BY year")
def incremental_overlap(spark: SparkSession, sf: str) -> DataFrame:
    """Sums of a target whose records sit in several base cells, from batches that split those records' cells."""
    cube, rows = I.IncrementalCube(spark, ["year", "tag"], overlapping=["tag"]), orders(spark, sf, [YEAR, TAG])
    for i in range(2):
        cube.update(rows.where(F.pmod(F.xxhash64("tag"), F.lit(2)) == i), i)
    cube.compact()
    return cube.cuboid(["year"]).select("year", "n", r("value_sum", 2).alias("value_sum"))


# ---- hierarchies, hybrid sets, sketches, patterns by cell, several features, other formats


MONTH = B.DimensionSpec("year", "year", levels=("year", "month"))
_LEVELS = ", ".join(f"coalesce(CAST({c} AS VARCHAR), '*') AS {c}" for c in ("region", "nation", "year", "month"))


@query("level_cube", f"WITH {REC} SELECT {_LEVELS}, count(DISTINCT rid) AS n FROM rec GROUP BY ROLLUP (region, nation), ROLLUP (year, month)")
def level_cube(spark: SparkSession, sf: str) -> DataFrame:
    return B.level_cube(S.order_records(spark, sf), [REGION, MONTH])


@query("tag_hierarchy", f"WITH {REC} SELECT year, CASE WHEN tag IN ('ECONOMY', 'STANDARD') THEN 'basic' WHEN tag IN ('SMALL', 'MEDIUM', 'LARGE') THEN 'sized' ELSE tag END AS tag, count(DISTINCT rid) AS n FROM ex GROUP BY ALL")
def tag_hierarchy(spark: SparkSession, sf: str) -> DataFrame:
    """Counts one level up a manual hierarchy of an overlapping dimension."""
    up = {"ECONOMY": "basic", "STANDARD": "basic", "SMALL": "sized", "MEDIUM": "sized", "LARGE": "sized"}
    mapping = F.broadcast(spark.createDataFrame(sorted(up.items()), "member string, parent string"))
    return olap.rollup(B.climb(orders(spark, sf, [YEAR, TAG]), "tag", mapping), ["year", "tag"])


@query("tag_hierarchy_auto")
def tag_hierarchy_auto(spark: SparkSession, sf: str) -> DataFrame:
    return B.auto_levels(orders(spark, sf, [COLOUR]), "colour", 4)


@query("ridset_hybrid_count", f"WITH {REC} SELECT year, tag, count(DISTINCT rid) AS n FROM ex GROUP BY ALL")
def ridset_hybrid_count(spark: SparkSession, sf: str) -> DataFrame:
    return R.hybrid_count(R.hybrid(orders(spark, sf, [YEAR, TAG]), ["year", "tag"]), ["year", "tag"])


@query("ridset_hybrid_and", f"WITH {REC} SELECT year, count(*) AS n FROM (SELECT year, rid FROM ex WHERE tag IN ('PROMO', 'SMALL') GROUP BY ALL HAVING count(DISTINCT tag) = 2) GROUP BY year")
def ridset_hybrid_and(spark: SparkSession, sf: str) -> DataFrame:
    return R.hybrid_and(R.hybrid(orders(spark, sf, [YEAR, TAG]), ["year", "tag"]), "tag", ["PROMO", "SMALL"], ["year"])


_NEAR = "SELECT year, TRUE AS near FROM (SELECT DISTINCT year FROM ex)"


@query("sketch_counts", f"WITH {REC} {_NEAR}")
def sketch_counts(spark: SparkSession, sf: str) -> DataFrame:
    """Whether HyperLogLog counts of roll-ups are within 5 % of the exact ones."""
    ex = orders(spark, sf, [YEAR, TAG])
    both = R.sketch_counts(ex, ["year"]).withColumnRenamed("n", "about").join(olap.rollup(ex, ["year"]), "year")
    return both.select("year", (F.abs(F.col("about") - F.col("n")) <= 0.05 * F.col("n")).alias("near"))


@query("sketch_and", f"WITH {REC} {_NEAR}")
def sketch_and(spark: SparkSession, sf: str) -> DataFrame:
    """Whether AND counts from theta sketches are within 10 % of the exact ones."""
    ex = orders(spark, sf, [YEAR, TAG])
    both = R.sketch_and(ex, "tag", ["PROMO", "SMALL"], ["year"]).withColumnRenamed("n", "about").join(olap.slice_and(ex, TAG, ["PROMO", "SMALL"], ["year"]), "year")
    return both.select("year", (F.abs(F.col("about") - F.col("n")) <= 0.1 * F.col("n")).alias("near"))


@query("cell_patterns", f"WITH {REC}, b AS (SELECT status, rid, CAST(sum(CAST(1 AS BIGINT) << (list_position({TYPES}, tag) - 1)) AS BIGINT) AS m FROM tg JOIN rec USING (rid) GROUP BY ALL), z AS (SELECT status, ceil(0.3 * count(*)) AS least FROM b GROUP BY status), s AS (SELECT unnest(range(1, 64)) AS s) SELECT status, array_to_string(list_filter({TYPES}, lambda x: (s >> (list_position({TYPES}, x) - 1)) & 1 = 1), ',') AS items, count(*) AS support FROM b JOIN s ON m & s = s JOIN z USING (status) WHERE bit_count(s) <= 4 GROUP BY status, s, least HAVING count(*) >= least")
def cell_patterns(spark: SparkSession, sf: str) -> DataFrame:
    got = search.cell_patterns(S.order_records(spark, sf).where("tags IS NOT NULL"), "tags", ["status"], 0.3)
    return got.select("status", F.array_join("items", ",").alias("items"), "support")


@query("structure_by_feature", f"WITH {REC}, {FEAT}, bp AS (SELECT 'qty|' || year AS g, rid AS pid, f FROM rec JOIN ft USING (rid) UNION ALL SELECT 'squares|' || year, rid, list_transform(f, lambda x: x * x) FROM rec JOIN ft USING (rid)), {lloyd_sql('bp', 'b')} SELECT split_part(g, '|', 1) AS feature_type, split_part(g, '|', 2) AS year, CAST(cid AS INTEGER) AS cid, count(*) AS n, CAST(sum(pid) AS BIGINT) AS rid_sum FROM b_a GROUP BY ALL")
def structure_by_feature(spark: SparkSession, sf: str) -> DataFrame:
    """One structure for each feature type, in one job."""
    FE.register("qty", S.order_brand_qty)
    FE.register("squares", lambda spark, sf: S.order_brand_qty(spark, sf).select("rid", F.transform("f", lambda x: x * x).alias("f")))
    feats = FE.families(spark, sf, ["qty", "squares"])
    cells = _rids(spark, sf, ["year"]).withColumn("feature_type", F.explode(F.array(F.lit("qty"), F.lit("squares"))))
    keys = ["feature_type", "year"]
    return A.independent(cells, feats, keys, KC, ITER).members.groupBy(*keys, "cid").agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum"))


@query("formats_round_trip", "SELECT status, 3 * count(*) AS n, 3 * CAST(sum(o_orderkey) AS BIGINT) AS rid_sum FROM (SELECT o_orderstatus AS status, o_orderkey FROM orders) GROUP BY status")
def formats_round_trip(spark: SparkSession, sf: str) -> DataFrame:
    """Records written as ORC, JSON and CSV and read back under a schema."""
    rows, out = S.table(spark, sf, "orders").select(F.col("o_orderkey").alias("rid"), F.col("o_orderstatus").alias("status")), None
    for kind in ("orc", "json", "csv"):
        path = shared_path(spark, kind)
        S.write_records(rows, path, kind)
        part = S.read_records(spark, path, "rid long, status string", kind)
        out = part if out is None else out.unionByName(part)
    return out.groupBy("status").agg(F.count(F.lit(1)).alias("n"), F.sum("rid").alias("rid_sum"))
