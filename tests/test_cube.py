"""Worked examples, identities and edge cases of the overlapping cube."""

from __future__ import annotations

import numpy as np
import pytest
from pyspark.sql import functions as F

from mvcube import queries as Q
from mvcube.functions import ridset as R
from mvcube.operators import aggregate as A
from mvcube.operators import base as B
from mvcube.operators import kmeans as K
from mvcube.operators import lattice, olap, quality, select
from mvcube.operators import measures as M
from mvcube.plans import build, compare
from mvcube.sources import records as S

YEAR, TAG = B.DimensionSpec("year", "year"), B.DimensionSpec("tag", "tags", True)


@pytest.fixture(scope="module")
def example(spark):
    return S.example_records(spark).cache()


@pytest.fixture(scope="module")
def expanded(example):
    return B.expand_sds(example, [YEAR, TAG], ["value"]).cache()


def rows(df, *cols):
    return {tuple(r[c] for c in cols) if len(cols) > 1 else r[cols[0]] for r in df.collect()}


# ---- schemes and counts


def test_both_schemes_of_the_worked_example(example, expanded):
    sds = {(r["year"], r["tag"]): r["rids"] for r in B.base_cuboid(expanded, ["year", "tag"]).collect()}
    assert sds == {("2007", "sunset"): [1, 3], ("2007", "girl"): [2, 3], ("2008", "sunset"): [4, 5]}
    wide = B.expand_mds(example, ["year"], "tags", ["sunset", "girl"])
    mds = {(r["year"], r["has_0"], r["has_1"]): r["n"] for r in wide.groupBy("year", "has_0", "has_1").agg(F.count("*").alias("n")).collect()}
    assert mds == {("2007", 1, 0): 1, ("2007", 0, 1): 1, ("2007", 1, 1): 1, ("2008", 1, 0): 2}
    assert rows(olap.rollup(expanded, ["year"]), "year", "n") == {("2007", 3), ("2008", 2)}
    naive = {r["year"]: r["naive_n"] for r in M.naive(expanded, ["year", "tag"], ["year"]).collect()}
    assert naive == {"2007": 4, "2008": 2}


def test_missing_and_repeated_members(spark):
    records = spark.createDataFrame([(1, "2008", ["a", "a"]), (2, "2008", []), (3, None, None), (4, "2008", ["a", "b"])], "rid long, year string, tags array<string>")
    cells = B.base_cuboid(B.expand_sds(records, [YEAR, TAG]), ["year", "tag"], None)
    assert {(r["year"], r["tag"]): r["rids"] for r in cells.collect()} == {("2008", "a"): [1, 4], ("2008", "b"): [4], ("2008", "(none)"): [2], ("(none)", "(none)"): [3]}


def test_semi_holistic_reads_only_repeated_records(example, expanded):
    semi = {r["year"]: r for r in M.semi(expanded, example, ["year", "tag"], ["year"]).collect()}
    full = {r["year"]: r for r in M.exact(expanded, ["year"]).collect()}
    assert semi["2007"]["value_mean"] == full["2007"]["value_mean"] == 20 and semi["2007"]["value_sum"] == 60
    assert (semi["2007"]["accessed"], full["2007"]["accessed"]) == (1, 3)
    assert all(abs(semi[y]["value_std"] - full[y]["value_std"]) < 1e-9 for y in full)


def test_three_supports_and_a_record_in_all(spark):
    raw = spark.createDataFrame([(1, 10.0, ["a"]), (2, 20.0, ["a", "b"]), (3, 30.0, ["b", "c"]), (4, 40.0, ["c"]), (5, 50.0, ["a", "b", "c"])], "rid long, value double, tags array<string>").withColumn("year", F.lit("x"))
    ex = B.expand_sds(raw, [YEAR, TAG], ["value"])
    got = M.semi(ex, raw, ["year", "tag"], ["year"]).first()
    assert (got["n"], got["value_sum"], got["accessed"]) == (5, 150, 3)
    assert rows(M.repeats(ex, ["year", "tag"], ["year"]), "rid", "times") == {(2, 2), (3, 2), (5, 3)}


def test_cuboid_counts():
    assert lattice.count_cuboids(3, 10, "mds") == 1 << 13 and lattice.count_cuboids(3, 10, "sds") == 16
    assert sorted(lattice.parents(0b001, 3)) == [0b011, 0b101]
    assert [len(x) for x in lattice.by_level(3)] == [1, 3, 3, 1] and lattice.count_levels([3, 2]) == 12


def test_cuboid_table_counts_the_tags_it_is_given(spark):
    got = rows(lattice.cuboid_table(spark.createDataFrame([(3,)], "tags long"), [2]), "tags", "scheme", "cuboids")
    assert got == {(3, "mds", 32), (3, "sds", 8)}


def test_registry_tells_which_measures_child_cells_give(expanded):
    got = {r["measure"]: r["same_overlapping"] for r in M.registry(expanded, {"overlapping": "tag"}, ["year"]).collect()}
    assert got["count"] == got["sum"] == got["std"] == 1 and got["max"] == got["min"] == got["ridset"] == 2 and got["median"] is None


def test_order_type_rows_are_the_expanded_orders(spark, sf):
    dims = [YEAR, B.DimensionSpec("status", "status"), TAG]
    want = B.expand_sds(S.order_records(spark, sf), dims, ["value"])
    got = B.expand_sds(S.order_type_rows(spark, sf), [*dims[:2], B.DimensionSpec("tag", "tag")], ["value"])
    assert want.count() == got.count() and not want.exceptAll(got).count()


# ---- record-id sets


def test_encodings_at_chunk_borders(spark):
    ids = np.array([0, 1, 32767, 32768, 32769, 65536, 65537, 1_000_000])
    for x in (ids, np.arange(1, 40001), np.zeros(0, np.int64)):
        assert np.array_equal(R.delta_decode(R.delta_encode(x)), x)
        assert np.array_equal(R.wah_decode(R.wah_encode(x)), x)
    a, b = R.wah_encode(ids), R.wah_encode(np.array([1, 5, 32768, 2_000_000]))
    assert R.wah_decode(R.wah_combine(a, b, "and")).tolist() == [1, 32768]
    assert len(R.wah_decode(R.wah_combine(a, b, "or"))) == 10
    sets = spark.createDataFrame([("A", 1), ("A", 40000), ("B", 1)], "cell string, rid long")
    chunks = R.as_bitmaps(sets, ["cell"])
    assert R.and_bitmaps(chunks, [], 2).agg(F.sum(F.bitmap_count("bm"))).first()[0] == 1
    assert R.count_bitmaps(R.or_bitmaps(chunks, []), []).first()[0] == 2


def test_sketch_counts_stay_within_their_error_in_many_cells(spark):
    cells = spark.range(600 * 10_000).select((F.col("id") % 600).alias("cell"), F.col("id").alias("rid"))
    worst = R.sketch_counts(cells, ["cell"]).agg(F.max(F.abs(F.col("n") - 10_000))).first()[0]
    assert 0 < worst <= 250  # half of the 5 % that six standard errors may take


# ---- k-means


def test_kernel_edges():
    x = np.array([[0, 0], [1, 0], [0, 1], [1, 1], [100, 100], [101, 100], [100, 101], [101, 101], [50, 51]], float)
    c, label, _ = K.lloyd(x, np.arange(9), 2, init="spread")
    assert len(set(label[:4])) == 1 and len(set(label[4:8])) == 1 and label[0] != label[4]
    assert K.lloyd(x, np.arange(9), 1)[1].max() == 0
    same, label, _ = K.lloyd(np.ones((5, 2)), np.arange(5), 3)
    assert set(label) == {0}
    assert K.to_grid(np.array([0.5, -0.5, 1.5, 2.4])).tolist() == [1, -1, 2, 2]
    for how in ("first", "hash", "spread", "kmeans++"):
        assert len(K.lloyd(x, np.arange(9), 3, init=how)[0]) == 3


def test_kernel_equals_dataframe_form_for_any_partitioning(spark, sf):
    points = Q._rids(spark, sf, ["status"]).join(S.order_brand_qty(spark, sf), "rid").withColumnRenamed("rid", "pid").cache()
    want = None
    for parts in (1, 7):
        packed = K.grouped(points.repartition(parts), ["status"], 3, 3)
        got = rows(K.members_of(packed, ["status"]), "status", "pid", "cid")
        want = want or got
        assert got == want
    _, assigned = K.lloyd_df(points, ["status"], 3, 3)
    assert rows(assigned, "status", "pid", "cid") == want


# ---- structure aggregation


def supports(spark, groups):
    """groups: {s_id: (centre, members {rid: x})} on a line, one target."""
    sup = [("t", s, [int(c)], len(m), float(np.mean([abs(x - c) for x in m.values()])), None) for s, (c, m) in groups.items()]
    members = [(s, r) for s, (_, m) in groups.items() for r in m]
    feats = [(r, [int(x)]) for _, m in groups.values() for r, x in m.items()]
    return (
        spark.createDataFrame(sup, "g string, s_id string, centre array<long>, n long, radius double, rid long"),
        spark.createDataFrame(members, "s_id string, rid long"),
        spark.createDataFrame(sorted({(r, tuple(f)) for r, f in feats}), "rid long, f array<long>"),
    )


MERGE = {"a0": (1, {1: 0, 2: 2}), "a1": (21, {3: 20, 4: 22}), "b0": (2, {5: 1, 6: 3}), "b1": (22, {7: 21, 8: 23})}


def test_metapoints_follow_their_centres(spark):
    sup, mem, _ = supports(spark, MERGE)
    loose = spark.createDataFrame([("t", "c0", [4], 1, 0.0, 9), ("t", "c1", [24], 1, 0.0, 10), ("t", "d1", [24], 1, 0.0, 10)], sup.schema)
    made = A.metapoint(sup.union(loose), mem, ["g"], 2, init="spread")
    got = {}
    for r in made.members.collect():
        got.setdefault(r["cid"], set()).add(r["rid"])
    assert sorted(map(sorted, got.values())) == [[1, 2, 5, 6, 9], [3, 4, 7, 8, 10]]
    assert made.members.count() == 10  # the point in two supports enters once
    assert sorted(r["centre"][0] for r in made.clusters.collect()) == [2, 22]


CONFLICT = {"m": (6, {1: 3, 2: 9}), "p": (0, {3: 0, 4: 0}), "q": (10, {5: 10, 6: 10})}


def test_partial_release_between_meta_and_full(spark):
    sup, mem, feats = supports(spark, CONFLICT)
    meta = spark.createDataFrame(
        [("t", 1, [10], "m", 4.0, 6.0, 3.0, 2.0, None), ("t", 0, [0], "p", 0.0, 10.0, 0.0, 2.0, None), ("t", 1, [10], "q", 0.0, 10.0, 0.0, 2.0, None)],
        "g string, cid int, centre array<long>, s_id string, d1 double, d2 double, radius double, n double, rid long",
    )
    label = lambda s: {r["rid"]: r["cid"] for r in s.members.collect()}
    mp = label(A.metapoint(sup, mem, ["g"], 2, meta=meta))
    assert mp[1] == 1
    assert label(A.partial(sup, mem, feats, ["g"], 2, lam=0.25, meta=meta))[1] == 0
    assert label(A.partial(sup, mem, feats, ["g"], 2, lam=0.4, meta=meta)) == mp
    assert label(A.partial(sup, mem, feats, ["g"], 2, lam=0.5, meta=meta)) == mp
    everything = label(A.partial(sup, mem, feats, ["g"], 2, lam=float("-inf"), meta=meta))
    full = A.full(mem.select(F.lit("t").alias("g"), "rid"), feats, meta.select("g", "cid", "centre").distinct(), ["g"])
    assert everything == label(full)


def test_release_criterion(spark):
    cases = [(1.0, 2.0, 1.0), (2.0, 2.0, 5.0), (1.0, 2.0, 0.0), (1.0, 9.0, 1.0), (1.0, float("inf"), 1.0)]
    df = spark.createDataFrame(cases, "d1 double, d2 double, radius double")
    at = lambda lam: [r[0] for r in df.select(A.release(df, lam)).collect()]
    assert at(0.2) == [True, True, False, False, False]
    assert at(0.25) == [False, True, False, False, False]
    assert at(0.5) == [False] * 5 and at(float("-inf")) == [True] * 5


def test_overlap_removal_by_both_matchers(spark):
    clusters = spark.createDataFrame([("t", 0, [0]), ("t", 1, [20])], "g string, cid int, centre array<long>")
    members = spark.createDataFrame([("t", 0, 9, 5.0, False), ("t", 1, 9, 1.0, False), ("t", 0, 1, 7.0, False)], "g string, cid int, rid long, d double, own boolean")
    feats = spark.createDataFrame([(9, [8]), (1, [30])], "rid long, f array<long>")
    s = A.Structure(clusters, members)
    assert rows(A.remove_overlap(s, ["g"]).members, "rid", "cid") == {(9, 1), (1, 0)}
    assert rows(A.remove_overlap(s, ["g"], feats).members, "rid", "cid") == {(9, 0), (1, 0)}
    assert rows(A.overlap_pairs(s, ["g"]), "a", "b", "rid") == {(0, 1, 9)}


# ---- whole cubes


@pytest.fixture(scope="module")
def lean(spark, sf):
    return S.lean_order_records(spark, sf).cache(), S.order_brand_qty(spark, sf).cache()


def spec(names, **how):
    return build.CubeSpec([B.DimensionSpec(n, {"tag": "tags"}.get(n, n), n == "tag") for n in names], k=4, max_iter=5, **how)


@pytest.mark.parametrize("aggregator", build.AGGREGATORS)
@pytest.mark.parametrize("names", [["year", "status"], ["year", "tag"]])
def test_members_partition_every_cell(lean, names, aggregator):
    cube = build.full(*lean, spec(names, aggregator=aggregator))
    held = {tuple(r)[:-2]: (r["a"], r["b"]) for r in cube.members.groupBy(*cube.keys).agg(F.count("*").alias("a"), F.count_distinct("rid").alias("b")).collect()}
    cells = {tuple(r)[:-1]: r["n"] for r in cube.cells.collect()}
    assert held == {c: (n, n) for c, n in cells.items()}
    assert cube.quality().first()["cells"] == len(cells)


@pytest.mark.parametrize("aggregator", ["metapoint", "partial", "full", "ensemble"])
@pytest.mark.parametrize("names", [["year", "status", "segment"], ["year", "tag"]])
def test_radius_and_quality_at_every_level(lean, names, aggregator):
    cube = build.full(*lean, spec(names, aggregator=aggregator, radius="rms"))
    keys = [*cube.keys, "cid"]
    far = cube.members.join(lean[1], "rid").join(cube.clusters.select(*keys, "centre"), keys).withColumn("x", K.distance2("f", "centre").cast("double"))
    true = far.groupBy(*keys).agg(F.sqrt(F.avg("x")).alias("true_rms"), F.avg(F.sqrt("x")).alias("true_mean"), F.count("*").alias("true_n"))
    got = cube.clusters.join(true, keys).collect()
    assert len(got) == cube.clusters.count()
    overlap = "tag" in names
    for r in got:
        assert r["n"] == r["true_n"] and r["radius"] == r["rms"]
        assert r["rms"] >= r["true_rms"] - 1e-6 and r["q"] >= r["true_mean"] - 1e-6  # bounds, always
        if not overlap or r["m"] == r["n"]:
            assert r["rms"] == pytest.approx(r["true_rms"], abs=1e-6)
    above = [r for r in got if r["mask"] != (1 << len(names)) - 1 and r["n"] > 1 and r["true_rms"] > 0]
    assert above and all(r["radius"] > 0 for r in above)


def test_methods_are_compared_without_a_row_for_each_record_and_cell(spark, lean, monkeypatch):
    """Few records and copies leave cells of at most k records; the general form has to agree, and must not be needed."""
    records, feats = lean[0].where("rid % 40 < 2"), lean[1].withColumn("f", F.when(F.col("rid") % 3 == 0, F.transform("f", lambda x: x * 0)).otherwise(F.col("f")))
    specs = [spec(["year", "status"], aggregator=a) for a in ("independent", "metapoint", "partial", "full_reassign", "random")] + [spec(["year", "status", "region"], selection="quality", aggregator="partial")]
    want = [build.full(records, feats, s).quality().first() for s in specs]
    monkeypatch.setattr(build, "full", None)
    for got, row in zip([*compare.compared(records, feats, specs[:5]), *compare.compared(records, feats, specs[5:])], want, strict=True):
        assert got["cells"] == row["cells"] and got["q_stored"] == pytest.approx(row["q_stored"]) and got["q_mean"] == pytest.approx(row["q_mean"])


def test_compared_methods_get_their_sums_from_the_same_passes(lean, monkeypatch):
    """Methods that wait for sums at the same time need no pass of their own."""
    scan, passes = compare.Comparison.scan, []
    monkeypatch.setattr(compare.Comparison, "scan", lambda self, todo, every=False: passes.append(len(todo)) or scan(self, todo, every))
    few, cubes = lean[0].where("rid % 40 < 2"), []
    for aggregators in (["full_reassign"], ["full_reassign", "partial", "full", "random"]):
        before = len(passes)
        compare.compared(few, lean[1], [spec(["year"], aggregator=a) for a in aggregators])
        cubes.append(len(passes) - before)
    assert cubes[0] == cubes[1] > 2


def test_blocks_hold_every_record_and_whole_number(spark):
    values = [0, 127, 128, -128, -129, 2**15, -(2**31), 2**52]
    rows = spark.createDataFrame([(i, "ab"[i % 2], i % 3, [v, -v]) for i, v in enumerate(values)], "rid long, c string, part int, f array<long>").repartition(3)
    batches = compare._packed(rows, ["c"]).toArrow().to_batches()
    got = [(r, b.base, p, x.tolist()) for b in compare._blocks(iter(batches), ["c"], {("a",): 0, ("b",): 1}) for r, p, x in zip(b.rid, b.part, b.x, strict=True)]
    assert sorted(got) == [(i, i % 2, i % 3, [v, -v]) for i, v in enumerate(values)]


def test_brand_quantities_of_lines_without_a_brand_and_orders_without_lines(spark, tmp_path):
    put = lambda rows, schema, name: spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/{name}.parquet")
    put([(1, "A", "x", "p q"), (2, "B", "y", "p q"), (3, None, "z", "p q")], "p_partkey long, p_brand string, p_type string, p_name string", "part")
    put([(1,), (2,), (3,)], "o_orderkey long", "orders")
    lines = [(1, 1, 2.0), (1, 2, 3.0), (1, 1, 4.0), (1, 3, 9.0), (3, 2, None)]
    put([(*x, 0.0, 0.0) for x in lines], "l_orderkey long, l_partkey long, l_quantity double, l_extendedprice double, l_discount double", "lineitem")
    assert {r["rid"]: r["f"] for r in S.order_brand_qty(spark, str(tmp_path)).collect()} == {1: [6, 3], 2: [0, 0], 3: [0, 0]}


def test_cells_above_the_limit_are_dealt_over_tasks(lean):
    for aggregator in ("metapoint", "partial", "full", "full_reassign", "independent"):
        small, whole = (build.full(*lean, spec(["year", "status"], aggregator=aggregator, cell_limit=n)) for n in (40, 10**6))
        for part in ("members", "clusters"):
            cols = [*whole.keys, "cid", *(["rid"] if part == "members" else ["centre"])]
            got, want = ({tuple(map(str, r)) for r in getattr(c, part).select(*cols).collect()} for c in (small, whole))
            assert got == want


def test_operation_counts(lean):
    counts = {a: build.full(*lean, spec(["year", "status"], aggregator=a)).counts for a in ("independent", "metapoint", "partial", "full")}
    n = lean[0].count()
    assert counts["independent"]["feature_rows"] == 4 * n and counts["metapoint"]["feature_rows"] == n
    assert counts["metapoint"]["released"] == 0 < counts["metapoint"]["metapoints"]
    assert n <= counts["partial"]["feature_rows"] <= counts["full"]["feature_rows"] == 4 * n
    assert counts["metapoint"]["distance_evals"] < counts["full"]["distance_evals"]


def test_answers_from_the_cube(lean, spark, sf):
    from mvcube.plans import serve

    path = f"file:///tmp/checkpoints/mvcube/serve-{id(lean)}"
    cube = build.full(*lean, spec(["year", "status", "tag"]), path=path, masks=[3])
    ex = B.expand_sds(lean[0], cube.spec.dims)
    assert serve.route(cube, ["year"]) == 3 and serve.route(cube, ["tag"]) == 7
    for keep in (["year"], ["tag"], ["year", "status"], []):
        assert rows(serve.rollup(cube, keep), *keep, "n") == rows(olap.rollup(ex, keep) if keep else ex.agg(F.count_distinct("rid").alias("n")), *keep, "n")
    for method in serve.METHODS:
        made = serve.structure(cube, ["year"], method, ("tag", ["PROMO", "SMALL"]))
        got = [(r["year"], r["rid"]) for r in made.members.collect()]
        assert len(got) == len(set(got)) and set(got) == rows(serve.slice_rids(cube, "tag", ["PROMO", "SMALL"], ["year"]), "year", "rid")
    assert rows(serve.slice_rids(cube, "tag", ["PROMO", "SMALL"], ["year"], "and"), "year", "rid") == rows(olap.and_rids(ex, "tag", ["PROMO", "SMALL"], ["year"]), "year", "rid")
    again = serve.open_cube(spark, cube.spec, path)
    assert rows(serve.rollup(again, ["tag"]), "tag", "n") == rows(serve.rollup(cube, ["tag"]), "tag", "n")
    with pytest.raises(ValueError):
        serve.rollup(cube, ["nothing"])
    with pytest.raises(ValueError):
        build.full(*lean, spec(["year", "status", "tag"]), masks=[1])


def test_probed_search_recall(spark, sf):
    from mvcube.operators import search

    s, feats = Q._base(spark, sf), S.order_brand_qty(spark, sf).cache()
    total = 0
    for r in feats.where("rid % 100 = 0").limit(8).collect():
        near = rows(search.nearest_exact(feats, r["f"], 10), "rid")
        total += len(near & rows(search.nearest_probed(s.members, s.clusters, feats, ["year", "status"], r["f"], 10, 40), "rid"))
    assert total >= 0.9 * 80


def test_quality_order_without_overlap(lean):
    q = {}
    for name, how in {"mp": {"aggregator": "metapoint"}, "pd": {"aggregator": "partial"}, "fd": {"aggregator": "full"}, "ia": {"aggregator": "independent"}, "rp": {"aggregator": "random"}}.items():
        q[name] = build.full(*lean, spec(["year", "status"], selection="static", **how)).quality().first()["q_stored"]
    # with shared stored centres each point is at most as far under full as under partial and meta-point aggregation
    assert q["fd"] <= q["mp"] + 1e-9 and q["ia"] < q["rp"]


def test_fewest_supports_never_needs_more(spark, sf):
    cells, cards = Q._cells(spark, sf)
    cells = cells.cache()
    cand = lattice.candidate_supports(cells, Q.DIMS, list(range(7))).groupBy("target_mask", "t_year", "t_status", "t_tag", "support_mask").agg(F.count("*").alias("s"))
    total = lambda chosen: chosen.join(cand, ["target_mask", "t_year", "t_status", "t_tag", "support_mask"]).agg(F.sum("s")).first()[0]
    assert total(select.fewest_supports(cells, Q.DIMS, cards, list(range(7)))) <= total(select.static(cells, Q.DIMS, cards, list(range(7))))


def test_quality_weights_and_agreement(spark):
    cells = spark.createDataFrame([(1, 1.0, 1.0), (100, 3.0, 2.0)], "n long, q_stored double, q_mean double")
    assert quality.cube_quality(cells).first()["q_stored"] == pytest.approx((1 + 30) / 11)
    a = spark.createDataFrame([("t", i, i // 2) for i in range(4)], "g string, rid long, cid int")
    assert quality.agreement(a, a, ["g"]).first()["rand"] == 1
    b = spark.createDataFrame([("t", i, 0) for i in range(4)], "g string, rid long, cid int")
    assert quality.agreement(a, b, ["g"]).first()["rand"] == pytest.approx(2 / 6)


def test_bad_specs_are_refused():
    for how in ({"aggregator": "x"}, {"selection": "x"}, {"radius": "x"}):
        with pytest.raises(ValueError):
            spec(["year"], **how)
    with pytest.raises(ValueError):
        build.CubeSpec([YEAR], k=0)


# ---- slices


def test_or_and_not(example, expanded):
    assert rows(olap.slice_or(expanded, "tag", ["sunset", "girl"], ["year"]), "year", "n") == {("2007", 3), ("2008", 2)}
    assert rows(olap.slice_and(expanded, TAG, ["sunset", "girl"], ["year"]), "year", "n") == {("2007", 1)}
    assert olap.slice_and(expanded, YEAR, ["2007", "2008"], ["tag"]).count() == 0
    assert rows(olap.slice_not(expanded, "tag", "girl", "sunset", ["year"]), "year", "n") == {("2007", 1)}
    rule = (olap.any_of("tag", "girl") | olap.any_of("tag", "sunset")) & olap.all_of("year", "2008")
    assert rows(rule.rids(expanded), "rid") == {4, 5}
    assert rows(olap.drillthrough(expanded, example, {"tag": "girl"}), "rid") == {2, 3}


@pytest.mark.parametrize("mode", ["all", "smallest", "refine"])
def test_intersection_with_reused_clusters_covers_the_same_records(spark, sf, mode):
    ex, source = Q.orders(spark, sf, [YEAR, TAG]), Q._base(spark, sf, ("year", "tag"))
    made = olap.intersect_reuse(ex, source, "tag", ["PROMO", "SMALL"], ["year"], 3, mode, max_iter=3)
    want = rows(olap.and_rids(ex, "tag", ["PROMO", "SMALL"], ["year"]), "year", "rid")
    got = [(r["year"], r["rid"]) for r in made.members.select("year", "rid").collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_and_slice_of_a_plain_dimension_looks_at_the_rows(spark):
    ex = spark.createDataFrame([(1, "1996", "O"), (1, "1997", "O"), (2, "1996", "F")], "rid long, year string, status string")
    assert rows(olap.slice_and(ex, YEAR, ["1996", "1997"], ["status"]), "status", "n") == {("O", 1)}


# ---- plans and streams


def test_plans_push_filters_and_avoid_products(spark, sf):
    plan = Q.QUERIES["slice_and"](spark, sf)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan and "ReadSchema" in plan


def test_late_and_repeated_events(spark, tmp_path):
    from mvcube.streaming import incremental as I

    stamp = "2024-01-0{} 1{}:00:00"
    first = [(i, stamp.format(3, i), i, "view", 1.0) for i in range(4)]
    second = [(10, "2024-01-03 13:10:00", 10, "view", 1.0), (11, "2024-01-01 00:00:00", 11, "view", 1.0), (3, stamp.format(3, 3), 3, "view", 1.0), (12, "2024-01-05 00:00:00", 12, "view", 1.0)]
    schema = "event_id long, ts timestamp, user_id long, event_type string, value double"
    src = str(tmp_path / "in")
    out = str(tmp_path / "out")
    make = lambda data: spark.createDataFrame([(a, b, c, d, e) for a, b, c, d, e in data], "event_id long, ts string, user_id long, event_type string, value double").withColumn("ts", F.to_timestamp("ts"))
    make(first).coalesce(1).write.mode("append").parquet(src)
    got = I.windowed_ridsets(I.deduplicated(spark.readStream.schema(schema).parquet(src)), "1 day", None)
    for data in (second, [(13, "2024-01-09 00:00:00", 13, "view", 1.0)], [(14, "2024-01-10 00:00:00", 14, "view", 1.0)]):
        q = got.writeStream.outputMode("append").format("parquet").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start(out)
        q.awaitTermination()
        make(data).coalesce(1).write.mode("append").parquet(src)
    q = got.writeStream.outputMode("append").format("parquet").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start(out)
    q.awaitTermination()
    days = {str(r["start"])[:10]: r["events"] for r in spark.read.parquet(out).groupBy("start").agg(F.sum("events").alias("events")).collect()}
    assert days["2024-01-03"] == 5 and "2024-01-01" not in days


def test_incremental_equals_rebuild(spark, sf):
    from mvcube.streaming.incremental import IncrementalCube

    e = S.table(spark, sf, "events").select("event_type", F.to_date("ts").cast("string").alias("day"), F.col("user_id").alias("rid"), F.col("event_id").alias("fact"), "value")
    steps, whole = IncrementalCube(spark, ["event_type", "day"], overlapping=[]), IncrementalCube(spark, ["event_type", "day"])
    for i in range(3):
        IncrementalCube(spark, ["event_type", "day"], steps.path, []).update(e.where(F.col("rid") % 3 == i), i)  # a new object each time, as after a restart
        steps.update(e.where(F.col("rid") % 3 == i), i)
        if i == 1:
            steps.compact()
            steps.update(e.where(F.col("rid") % 3 == 0), 0)
    whole.update(e, 0)
    show = lambda c: {(r["event_type"], r["n"], r["rows"], round(r["value_sum"], 4)) for r in c.cuboid(["event_type"]).collect()}
    assert show(steps) == show(whole)


def test_incremental_sums_count_a_record_once_per_cell(spark):
    from mvcube.streaming.incremental import IncrementalCube

    cube = IncrementalCube(spark, ["year", "tag"], overlapping=["tag"])
    cube.update(spark.createDataFrame([("2007", "a", 1, 10.0), ("2007", "b", 2, 20.0), ("2007", "a", 3, 30.0)], "year string, tag string, rid long, value double"), 0)
    cube.update(spark.createDataFrame([("2007", "b", 3, 30.0), ("2008", "b", 4, 5.0)], "year string, tag string, rid long, value double"), 1)
    want = {("2007", 3, 3, 60.0), ("2008", 1, 1, 5.0)}
    assert {tuple(r) for r in cube.cuboid(["year"]).collect()} == want
    cube.compact()
    assert {tuple(r) for r in cube.cuboid(["year"]).collect()} == want and len(cube.committed()) == 1
    assert {tuple(r) for r in cube.cuboid([]).collect()} == {(4, 4, 65.0)}
    assert ("2007", "a", 2, 2, 40.0) in {tuple(r) for r in cube.cuboid(["year", "tag"]).collect()}


def test_sessions_a_gap_apart_and_late_events_that_join_sessions(spark):
    from datetime import datetime

    from mvcube.streaming import incremental as I

    at = lambda h: datetime(2024, 1, 1, h)
    batches = [[(1, at(0)), (1, at(6)), (1, at(11)), (2, at(3))], [(1, at(3)), (2, at(3)), (2, at(20))], [(2, at(9))]]
    store, seen = I.SessionStore(spark, "6 hours"), []
    for n, batch in enumerate(batches):
        for _ in range(2):  # delivered again: no effect
            I.SessionStore(spark, "6 hours", store.path).update(spark.createDataFrame(batch, "user_id long, ts timestamp"), n)  # as after a restart
        seen.append({(r["user_id"], r["start"].hour, r["last"].hour, r["events"]) for r in store.read().collect()})
    assert seen == [{(1, 0, 0, 1), (1, 6, 11, 2), (2, 3, 3, 1)}, {(1, 0, 11, 4), (2, 3, 3, 2), (2, 20, 20, 1)}, {(1, 0, 11, 4), (2, 3, 3, 2), (2, 9, 9, 1), (2, 20, 20, 1)}]
