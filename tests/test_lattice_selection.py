"""Worked examples, invariants and brute force on small lattices."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from cubeshelf.operators import measures as M
from cubeshelf.operators import sizing as Z
from cubeshelf.plans import advisor, structure
from cubeshelf.plans import selection as P
from cubeshelf.plans.lattice import ancestors, build_lattice, children, derivation_pairs, descendants, edges, normalise_probabilities, parents, with_uniform
from cubeshelf.plans.spec import CubeSpec, Dimension, flat
from cubeshelf.sources import profiles

SALES = [1, 2000, 100, 51731, 2499, 59657, 53307, 60000]
CH = {3: 16, 5: 16, 6: 16, 1: 4, 2: 4, 4: 4, 0: 1}


@pytest.fixture(scope="module")
def sales(spark):
    spec = CubeSpec(flat("P", "S", "T"))
    return with_uniform(Z.size_declared(build_lattice(spark, spec), dict(enumerate(SALES))), spec).persist(), spec


def ids(df):
    return [r["view_id"] for r in df.orderBy("pick_no").collect()]


def test_prefix_costs_match_the_known_table(sales):
    lat, spec = sales
    p = P.pick_smallest(lat, 1e9).persist()
    assert ids(p) == [0, 2, 1, 4, 3, 6, 5]
    want = [60000, 52500.125, 45012.625, 37762.625, 30575, 29541.375, 28704.75, 28661.875]
    got = [M.average_query_cost(lat, spec, p.where(F.col("pick_no") <= k)).first()[0] for k in (0, 2, 7)]
    assert got == pytest.approx([want[0], want[2], want[7]])
    assert [r["aqc"] for r in advisor.prefix_costs(lat).orderBy("picks").collect()] == pytest.approx(want[1:])


def test_filled_pick(sales):
    lat, spec = sales
    p, aqc = P.pick_smallest_chunked(lat, spec, 30_000.0, CH)
    assert aqc == pytest.approx(30122.7890625)
    assert [r["chunks"] for r in p.orderBy("pick_no").collect()] == [None] * 4 + [7]
    assert P.pick_density_chunked(lat, spec, 30_000.0, CH, rank="chunk")[1] == pytest.approx(aqc)
    assert M.average_query_cost(lat, spec, P.pick_smallest(lat, 30_000.0), partial=(3, 7 / 16)).first()[0] == pytest.approx(aqc)


def test_weighted_pick(sales):
    lat, spec = sales
    lat = lat.withColumn("p", F.when(F.col("view_id") == 4, 0.5).otherwise(0.5 / 7))
    p = P.pick_smallest_weighted(lat, 1e9)
    assert ids(p) == [0, 2, 4, 1, 3, 6, 5]
    assert M.average_query_cost(lat, spec, p.where("pick_no <= 3")).first()[0] == pytest.approx(22685.285714, abs=1e-4)


def test_engines_agree_and_constant_weights_change_nothing(sales):
    lat, spec = sales
    orders = [ids(P.pick_density(lat, spec, 150_000.0, engine=e)) for e in ("lazy", "arrays", "frames")]
    assert orders[0] == orders[1] == orders[2] == ids(P.pick_density(lat, spec, 150_000.0, weighted=True))
    assert ids(P.pick_smallest_weighted(lat, 9e4)) == ids(P.pick_smallest(lat, 9e4))


def test_fit_and_misfit_rules(sales):
    lat, _ = sales
    assert ids(P.pick_smallest(lat, 101.0)) == [0] and ids(P.pick_smallest(lat, 101.0, fit="inclusive")) == [0, 2]
    assert ids(P.pick_smallest(lat, 1.0)) == []
    assert ids(P.pick_smallest(lat, 2_200.0, on_misfit="skip")) == [0, 2, 1]
    assert P.pick_none(lat).count() == 0 and P.pick_all(lat).count() == 7


def brute(spec, size, p, space, fit):
    lv = [spec.levels_of(v) for v in range(spec.n_views)]
    below = lambda v, u: all(a >= b for a, b in zip(lv[v], lv[u]))
    best = None
    for k in range(spec.n_views):
        for s in itertools.combinations(range(spec.n_views - 1), k):
            if sum(size[v] for v in s) <= space:
                aqc = sum(p * min([size[-1], *(size[u] for u in s if below(v, u))]) for v in range(spec.n_views))
                best = aqc if best is None else min(best, aqc)
    return best


def test_exhaustive_against_brute_force(sales):
    lat, spec = sales
    for space in (0.5, 3_000.0, 57_000.0, 1e6):
        assert P.pick_exhaustive(lat, spec, space).first()["aqc"] == pytest.approx(brute(spec, SALES, 1 / 8, space, "inclusive"))


def test_random_lattices_keep_the_invariants(spark):
    r = np.random.default_rng(4)
    spec = CubeSpec((Dimension("a", ("a1", "a2")), Dimension("b", ("b",)), Dimension("c", ("c",))))
    pairs = derivation_pairs(spark, spec).toPandas()
    for _ in range(2):
        size = np.maximum.accumulate(np.sort(r.integers(1, 10_000, spec.n_views)).astype(float))
        size[0], size[-1] = 1, 20_000
        for d, a in sorted(pairs[["desc_id", "anc_id"]].itertuples(index=False), key=lambda x: x[1]):
            size[a] = max(size[a], size[d])
        lat = with_uniform(Z.size_declared(build_lattice(spark, spec), dict(enumerate(size))), spec).persist()
        g = P.Grid.of(lat, spec)
        space = float(size[:-1].sum() * 0.4)
        order = P.density_order(g, space)
        assert [x[0] for x in order] == [x[0] for x in P.density_order(g, space, lazy=False)]
        picks = [x[0] for x in order]
        cost = g.costs(picks)
        assert sum(x[1] for x in order) == pytest.approx(float((g.base - cost).sum()))  # telescopes
        frame = P.pick_density(lat, spec, space)
        aqc = M.average_query_cost(lat, spec, frame).first()[0]
        assert aqc == pytest.approx(g.aqc(cost)) and M.benefit_from_aqc(g.base, aqc) == pytest.approx(sum(x[1] for x in order) / spec.n_views)
        best = P.pick_exhaustive(lat, spec, space).first()
        assert best["aqc"] <= aqc + 1e-9
        f = max(s for s in size[:-1] if s < space) / space
        assert g.base - aqc >= (M.guarantee(f)) * best["benefit"] - 1e-6
        for rank in ("view", "chunk"):
            for fill in (P.pick_density_chunked, P.pick_smallest_chunked):
                assert fill(lat, spec, space, {v: 8 for v in range(spec.n_views)}, rank)[1] <= max(aqc, g.aqc(g.costs(P._take(g, g.smallest(), space, "strict")[0]))) + 1e-9
        lat.unpersist()


def test_restricted_profiles_pick_alike(spark):
    for name, tol in (("R1", 1e-3), ("R2", 1e-2), ("R3", 0.1)):
        lat, spec = profiles.catalog_profile(spark, name)
        assert structure.check_size_restricted(lat, spec, saturation_tol=tol).first()["is_sr"]
        assert not structure.check_size_restricted(lat, spec).first()["is_sr"]
        g = P.Grid.of(lat, spec)
        for b in advisor.log_budgets(lat, 30):
            whole, _ = P._take(g, g.smallest(), b, "strict")
            assert {x[0] for x in P.density_order(g, b)} == set(whole)


def test_r4_error_is_small_and_fill_helps(spark):
    lat, spec = profiles.catalog_profile(spark, "R4")
    assert not structure.check_size_restricted(lat, spec, saturation_tol=0.5).first()["is_sr"]
    b = advisor.log_budgets(lat, 40)
    dense = advisor.space_curve(lat, spec, "density", b).toPandas().set_index("space").aqc
    small = advisor.space_curve(lat, spec, "smallest", b).toPandas().set_index("space").aqc
    filled = advisor.space_curve(lat, spec, "smallest_chunked", b, {v: 4 ** bin(v).count("1") for v in range(64)}).toPandas().set_index("space").aqc
    assert ((small - dense) / dense).max() <= 0.0008 and (filled <= small + 1e-9).all() and (filled < dense).any()


def test_timing_lattice(spark):
    lat, spec, space = profiles.timing_lattice(spark)
    assert spec.n_views == 46_656
    n = P.pick_smallest(lat, space).count()
    assert 18_000 < n < 19_000
    g = P.Grid.of(lat, spec)
    assert g.size[:-1].sum() == pytest.approx(1.674e11, rel=1e-2)
    assert P.density_order(g, space, most=1)[0][0] == 0


def test_chunk_example_totals(spark):
    lat, spec = profiles.chunk_example(spark)
    g = P.Grid.of(lat, spec)
    whole, left = P._take(g, g.smallest(), 501.0, "inclusive")
    assert 4 * (g.base - g.aqc(g.costs(whole))) == pytest.approx(1999)
    f = P.fill(g, whole, left, {1: 40, 2: 60, 3: 80})
    assert f.parts[0][:2] == (1, 20) and 4 * (g.base - f.aqc) == pytest.approx(2499)


def test_bounds_and_frontier(sales):
    lat, spec = sales
    assert [round(M.guarantee(f), 5) for f in (0.5, 0.25, 4 / 204800, 0.9)] == [0.13, 0.38, 0.62998, 0.0]
    assert M.frontier_bound(1, 3, 10.0) == (7.0, 120.0)
    picks = lat.where("view_id in (0, 1, 2)").select("view_id", "size")
    assert {r[0] for r in structure.frontier(lat, spec, picks).collect()} == {3, 4}
    assert structure.self_or_base(lat, spec, picks).count() == 0
    largest = lat.where("not is_base").agg({"size": "max"}).first()[0]
    for space, bound in ((largest, None), (4 * largest, 0.38)):
        for chunks in (False, True):
            rec = advisor.recommend_algorithm(lat, spec, chunks, False, True, space=space)
            assert rec["size_restricted"] and rec["algorithm"] == ("smallest_chunked" if chunks else "smallest")
            assert rec["bound"] == (bound if bound is None else pytest.approx(bound))
    assert advisor.recommend_algorithm(lat, spec, True, False, True, space=largest, chunk=largest / 10)["bound"] == pytest.approx(0.53)
    rep = structure.guarantee_report(lat, spec, largest, chunk=largest / 1000)
    assert rep["f"] == 1 and rep["f_chunk"] == pytest.approx(0.001) and rep["smallest_floor"] is None and rep["filled_floor"] == pytest.approx(0.629)


def test_pruned_lattice_keeps_probabilities(sales):
    lat, spec = sales
    from pyspark.sql import functions as F

    p = lat.withColumn("p", F.when(F.col("view_id") == 4, 0.5).otherwise(0.5 / 7))
    whole, pruned = P.Grid.of(p, spec), P.Grid.of(structure.prune_saturated(p, 0.05), spec)
    assert len(np.flatnonzero(np.isinf(pruned.size))) and np.allclose(whole.p, pruned.p)


def test_chunks_never_beat_their_view(sales):
    lat, spec = sales
    picks = lat.where("view_id in (0, 2)").select("view_id", "size")
    x = M.benefit_density(lat, spec, picks).join(M.chunk_density(lat, spec, picks), "view_id").collect()
    assert x and all(r["chunk_density"] <= r["density"] + 1e-9 for r in x)


def test_lattice_relations(spark):
    spec = CubeSpec((Dimension("t", ("day", "month")), Dimension("s", ("s",))))
    lat = build_lattice(spark, spec)
    pairs = {tuple(r) for r in derivation_pairs(spark, spec).collect()}
    for v in range(6):
        assert {r["view_id"] for r in descendants(lat, spec, v).collect()} == {d for d, a in pairs if a == v}
        assert {r["view_id"] for r in ancestors(lat, spec, v).collect()} == {a for d, a in pairs if d == v}
    e = {(r["child_id"], r["parent_id"]) for r in edges(lat, spec).collect()}
    assert {r[0] for r in children(lat, spec, 5).collect()} == {c for c, p in e if p == 5} == {4, 2}
    assert {r[0] for r in parents(lat, spec, 0).collect()} == {1, 3}
    assert spec.columns_of(4) == ["month", "s"] and spec.id_of(["month", "s"]) == 4
    p = normalise_probabilities(lat.withColumn("p", F.col("view_id").cast("double")))
    assert p.agg(F.sum("p")).first()[0] == pytest.approx(1.0)


def test_estimates_and_repairs(spark):
    n = spark.createDataFrame([(1.0,), (1000.0,), (1e30,)], "n double")
    got = [r[0] for r in n.select(Z.group_estimate(F.col("n"), 500.0)).collect()]
    assert got == pytest.approx([1.0, 1000 * (1 - (1 - 1e-3) ** 500), 500.0])
    spec = CubeSpec(flat("a", "b"))
    lat = with_uniform(Z.size_declared(build_lattice(spark, spec), {0: 1, 1: 50, 2: 60, 3: 55}), spec)
    assert {r["view_id"]: r["size"] for r in Z.monotone_sizes(lat, spec).collect()} == {0: 1, 1: 50, 2: 60, 3: 60}
    flat_lat = with_uniform(Z.size_declared(build_lattice(spark, spec), {0: 1, 1: 60, 2: 30, 3: 60}), spec)
    assert {r["view_id"] for r in structure.collapse_equal(flat_lat, spec).collect()} == {0, 2, 3}
    assert {r["view_id"] for r in structure.prune_saturated(flat_lat).collect()} == {0, 2, 3}


def test_ablation_shape(spark):
    for offset in (0.0, 0.3):
        lat, spec = profiles.synthetic_lattice(spark, offset)
        b = advisor.log_budgets(lat, 12)
        best = {r["space"]: r["aqc"] for r in P.optimum_curve(lat, spec, b).collect()}
        for r in advisor.space_curve(lat, spec, "smallest", b).collect():
            assert r["aqc"] >= best[r["space"]] - 1e-6


def test_fill_goes_on_to_further_views(sales):
    lat, spec = sales
    for space in (700.0, 30_000.0, 70_000.0, 130_000.0):
        one, many = (P.pick_smallest_chunked(lat, spec, space, CH, max_partial_views=k) for k in (1, 7))
        rows = many[0].collect()
        assert sum(r["size"] for r in rows) <= space and min(r["space_left"] for r in rows) >= 0
        assert len({r["view_id"] for r in rows}) == len(rows) and many[1] <= one[1] + 1e-9
