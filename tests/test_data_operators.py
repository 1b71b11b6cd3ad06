"""Sizing, chunks, storage, answers and streams on the given tables."""

import re
from pathlib import Path

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cubeshelf import experiments  # noqa: F401
from cubeshelf import queries as Q
from cubeshelf.operators import answer as A
from cubeshelf.operators import blocks
from cubeshelf.operators import sizing as Z
from cubeshelf.operators.blocks import Joined
from cubeshelf.operators.chunks import ChunkGrid, choose_chunks, chunk_helps, chunk_sizes, dense_chunks, split_hits
from cubeshelf.plans.spec import CubeSpec, Measure, flat
from cubeshelf.sources.tables import SALES, cube, read_any


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_sizings_agree(spark, sf):
    df, spec = cube(spark, sf, "sales")
    exact = dict(rows(Z.exact_sizes(df, spec)))
    assert exact == dict(rows(Z.cube_sizes(df, spec).select("view_id", "size")))
    for v, s in rows(Z.sketch_sizes(df, spec)):
        assert abs(s - exact[v]) <= 0.1 * exact[v] + 1
    for v, s in rows(Z.sampled_sizes(df, spec, 0.5)):
        assert abs(s - exact[v]) <= 0.35 * exact[v] + 2
    merged = dict(rows(Z.merge_states(Z.sketch_states(df, spec, ["l_returnflag"]), spec)))
    assert abs(merged[1] - exact[1]) <= 0.1 * exact[1] + 1


def test_null_dimension_values_count(spark):
    df = spark.createDataFrame([(None, 1), (None, 2), (3, 1)], "a int, b int")
    spec = CubeSpec(flat("a", "b"))
    assert dict(rows(Z.exact_sizes(df, spec))) == {0: 1, 1: 2, 2: 2, 3: 3} == dict(rows(Z.cube_sizes(df, spec).select("view_id", "size")))
    assert Z.dimension_ndv(df, ["a", "b"]) == {"a": 2, "b": 2}


def test_exact_sizes_hold_nothing(spark, monkeypatch):
    """Views are counted where their rows were dealt: no frame is persisted on the way."""
    data = [(v % 7 or None, v % 5 / 5 * (-1) ** v, f"x{v % 3}", v % 11) for v in range(300)]
    df = spark.createDataFrame(data, "a long, b double, c string, d int")
    spec = CubeSpec(flat("a", "b", "c", "d"))

    def refuse(*_):
        raise AssertionError("persisted")

    monkeypatch.setattr(type(df), "persist", refuse)
    got = dict(rows(Z.exact_sizes(df, spec)))
    assert got == {v: 300 if v == 15 else len({tuple(x for k, x in enumerate(r) if v >> k & 1) for r in data}) for v in range(16)}
    assert set(dict(rows(Z.exact_sizes(df.where("false"), spec))).values()) == {0}


def _shuffled(spark) -> int:
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(30_000)
    return sc.statusStore().executorList(False).apply(0).totalShuffleWrite()


def test_sizing_joins_once_and_sends_blocks(spark):
    """The star's joins are done once, and its rows travel in few bytes."""
    data = "/root/testdata/sf0.01"
    for k, v in (("spark.sql.autoBroadcastJoinThreshold", "-1"), ("spark.sql.adaptive.autoBroadcastJoinThreshold", "-1")):
        spark.conf.set(k, v)
    try:
        for name in ("star_hier_sizes", "sr_check_r4"):
            n, before = spark.read.parquet(f"{data}/lineitem.parquet").count(), _shuffled(spark)
            Q.QUERIES[name](spark, data).collect()
            assert (_shuffled(spark) - before) / n < 140, name
    finally:
        for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"):
            spark.conf.unset(k)


@pytest.mark.parametrize("name", ["curve_density_r4", "curve_filled_r4", "curve_smallest_r4", "curves_star_hier", "pick_density_r4", "pick_smallest_r4"])
def test_sizing_joins_by_blocks(spark, name):
    """Rows travel as blocks to the joins too."""
    data = "/root/testdata/sf0.01"
    for k, v in (("spark.sql.autoBroadcastJoinThreshold", "-1"), ("spark.sql.adaptive.autoBroadcastJoinThreshold", "-1")):
        spark.conf.set(k, v)
    try:
        n, before = spark.read.parquet(f"{data}/lineitem.parquet").count(), _shuffled(spark)
        Q.QUERIES[name](spark, data).collect()
        assert (_shuffled(spark) - before) / n < 40
    finally:
        for k in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"):
            spark.conf.unset(k)


def test_sizes_of_joined_tables(spark, monkeypatch):
    """Keys that are null, missing, repeated or of another width; a table with a table of its own;
    the first count at the last join and elsewhere; rows of a key that come in many cuts."""
    facts = [(v % 17 if v % 9 else None, v % 5, v % 7 / 7 * (-1) ** v, "ab"[v % 2]) for v in range(800)]
    mids = [(v % 13, v % 3 if v % 4 else None, f"m{v}" if v % 6 else None) for v in range(20)]
    fars = [(v, v // 2) for v in range(2)] + [(1, 9)]
    tags = [(v % 4 if v else None, "t" * v) for v in range(6)]
    f = spark.createDataFrame(facts, "f_mid long, f_tag int, x double, flag string")
    m, z, t = spark.createDataFrame(mids, "m_key int, m_far long, m_name string"), spark.createDataFrame(fars, "z_key long, z_band int"), spark.createDataFrame(tags, "t_key long, t_name string")
    joined = Joined(f, (("f_mid", Joined(m, (("m_far", z, "z_key"),)), "m_key"), ("f_tag", t, "t_key")))
    plain = f.join(m, f.f_mid == m.m_key).join(z, F.col("m_far") == z.z_key).join(t, F.col("f_tag") == t.t_key)
    spec = CubeSpec(flat("f_mid", "f_tag", "x", "m_name", "z_band", "t_name"))
    want = dict(rows(Z.cube_sizes(plain.withColumn("x", F.col("x") + 0.0), spec).select("view_id", "size")))
    names = [d.name for d in spec.dims]
    for k in range(2):
        near = plain.count(), {c: 9 + (c in (("f_tag",), ("m_name",))[k]) for c in names}
        assert dict(rows(Z.exact_sizes(joined, spec, near))) == want
    monkeypatch.setattr(blocks, "ROWS_A_CUT", 10)
    cut = list(blocks.arrived(iter([blocks.blocks(pa.table({"a": list(range(50)), "b": [1] * 50}), "b", 3), blocks.blocks(pa.table({"c": [1, 1, 2]}), "c", 3, blocks.TABLE)]), ("b", "c"), ["a"]))
    assert sorted(x for c in cut for x in c["a"].to_pylist()) == sorted([*range(50)] * 2)
    assert set(dict(rows(Z.exact_sizes(Joined(f, (("f_tag", t.where("false"), "t_key"),)), CubeSpec(flat("x", "t_name")), (0, {"x": 1, "t_name": 1})))).values()) == {0}


def test_exact_sizes_of_every_kind(spark):
    """Counts do not hang on the order of columns, on their types, or on what is said about the table."""
    from datetime import date, datetime
    from decimal import Decimal

    data = [(date(2020, 1, 1 + v % 9) if v % 10 else None, datetime(2020, 1, 1, v % 5), Decimal(v % 7) / 4, [float("nan"), -0.0, 0.0, None][v % 4], v % 3 == 0, b"ab"[: v % 3], f"\u00e9{v % 6}") for v in range(500)]
    names = ("day", "at", "money", "x", "flag", "raw", "text")
    df = spark.createDataFrame(data, "day date, at timestamp, money decimal(9,2), x double, flag boolean, raw binary, text string")
    spec = CubeSpec(flat(*names))
    near = (500, dict(zip(names, (1, 2, 3, 4, 5, 6, 7), strict=True)))
    plain = {v: len({tuple(str(x + 0.0 if isinstance(x, float) else x) for k, x in enumerate(r) if v >> k & 1) for r in data}) for v in range(127)} | {127: 500}
    assert dict(rows(Z.exact_sizes(df, spec))) == plain == dict(rows(Z.exact_sizes(df.repartition(5), spec, near)))
    assert dict(rows(Z.exact_sizes(df, CubeSpec(flat("day"))))) == {0: 1, 1: 500}


def _one_row(spark, sf, tmp_path) -> str:
    spark.read.parquet(f"{sf}/lineitem.parquet").limit(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    return str(tmp_path)


def test_chunk_examples_are_of_lineitem(spark, sf, tmp_path):
    """Benefits of whole views and of chunks come from the parts and suppliers of the rows given."""
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    n, p, s = df.count(), df.select("l_partkey").distinct().count(), df.select("l_suppkey").distinct().count()
    curve = {r["space"]: (r["whole"], r["filled"]) for r in Q.QUERIES["chunk_curve_example"](spark, sf).collect()}
    assert curve[3000.0] == (3 * n - p - s - 1,) * 2
    got = dict(rows(Q.QUERIES["chunk_example"](spark, sf)))
    assert got["filled"] > got["whole"] == 2 * n - s - 1
    one = _one_row(spark, sf, tmp_path)
    assert {r[1:] for r in rows(Q.QUERIES["chunk_curve_example"](spark, one))} == {(0.0, 0.0)}
    assert dict(rows(Q.QUERIES["chunk_example"](spark, one))) == {"whole": 0.0, "filled": 0.0}


def test_chunk_pairs_save_tuples_of_lineitem(spark, sf, tmp_path):
    df = spark.read.parquet(f"{sf}/lineitem.parquet")
    got = {r[:3]: r[3] for r in rows(Q.QUERIES["chunk_helps_pairs"](spark, sf))}
    assert len(got) == 37 and got[1, 0, 7] == df.count() - df.select("l_partkey").distinct().count()
    assert {r[3] for r in rows(Q.QUERIES["chunk_helps_pairs"](spark, _one_row(spark, sf, tmp_path)))} == {0.0}


def test_chunk_savings_are_of_lineitem(spark, sf, tmp_path):
    p = spark.read.parquet(f"{sf}/lineitem.parquet").select("l_partkey").distinct().count()
    got = {r[:2]: r[2:] for r in rows(Q.QUERIES["chunk_savings"](spark, sf))}
    assert sorted(got) == [(1, 0), (2, 0), (3, 0), (3, 1), (3, 2)] and got[1, 0] == (4.0, 1.0, 1.0, p - 1.0)
    one = _one_row(spark, sf, tmp_path)
    assert {r[2:] for r in rows(Q.QUERIES["chunk_savings"](spark, one))} == {(1.0, 1.0, 1.0, 0.0)}
    spark.read.parquet(f"{one}/lineitem.parquet").where("false").write.parquet(f"{tmp_path}/none/lineitem.parquet")
    assert rows(Q.QUERIES["chunk_savings"](spark, f"{tmp_path}/none")) == []


def test_examples_follow_their_tables(spark, sf, tmp_path):
    """Estimates, chunk maps, hits, probabilities and bounds come from the rows given."""
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert {r["view_id"]: r["size"] for r in Q.QUERIES["analytic_sizes_r1"](spark, sf).collect()}[15] == n
    spark.read.parquet(f"{sf}/lineitem.parquet").limit(1).write.parquet(f"{tmp_path}/lineitem.parquet")
    one = str(tmp_path)
    assert rows(Q.QUERIES["chunk_map_4x4"](spark, one)) == [(0, 0, "ALL"), (0, 0, "P"), (0, 0, "S")]
    assert rows(Q.QUERIES["chunk_hits_misses"](spark, one)) == []
    assert rows(Q.QUERIES["chunk_probabilities_sales"](spark, one)) == [(v, 1, 0.125) for v in range(8)]
    assert {r["f"] for r in Q.QUERIES["bound_examples"](spark, one).collect()} == {round(1 / 7, 6)}


def test_store_answers_every_view(spark, sf, tmp_path):
    df, spec = cube(spark, sf, "tiny")
    store = A.ViewStore(spark, str(tmp_path), spec, df)
    store.materialise_all([3, 1, 12])
    store.save_manifest()
    again = A.ViewStore(spark, str(tmp_path), spec, df)
    again.load_manifest()
    assert again.source_of(["l_returnflag"]) == 1 and again.source_of(["c_mktsegment"]) == 12 and again.source_of(["l_returnflag", "c_mktsegment"]) is None
    for v in (0, 1, 2, 3, 4, 12, 15):
        cols = spec.columns_of(v)
        want = A.finish(A.aggregate(df, cols, spec.measures), cols, spec.measures)
        assert rows(store.answer(cols)) == rows(want)
    w = F.col("l_linestatus") == "O"
    want = A.aggregate(df.where(w), ["l_returnflag"], spec.measures)
    assert rows(store.answer(["l_returnflag"], w, ("l_linestatus",))) == rows(A.finish(want, ["l_returnflag"], spec.measures))
    got = store.sql(["l_returnflag"], "select l_returnflag, n_rows from {view} where n_rows > 0")
    assert got.count() == df.select("l_returnflag").distinct().count()
    store.refresh(df.limit(100))
    assert rows(store.answer([]))[0][1] == df.count() + 100


def test_chunked_store(spark, sf, tmp_path):
    df, spec = cube(spark, sf, "sales")
    old, new = df.where("l_orderkey % 3 <> 0"), df.where("l_orderkey % 3 = 0")
    grid = ChunkGrid.fit(df, spec, {"l_partkey": 4, "l_suppkey": 2})
    store = A.ViewStore(spark, str(tmp_path), spec, old, grid)
    store.write_chunks(3, [1, 4, 7])
    store.materialise_all([0])
    first = store.manifest[3]["path"]
    store.refresh(new)
    assert store.manifest[3]["chunks"] == [1, 4, 7] and store.manifest[3]["path"] != first and not Path(first).exists()
    assert store.source_of([]) == 0  # a view in part never answers for the whole
    whole = grid.with_chunks(A.aggregate(df, ["l_partkey", "l_suppkey"], spec.measures), ["l_partkey", "l_suppkey"])
    assert rows(store.read(3).select("chunk_no", "l_partkey", "l_suppkey", "n_rows")) == rows(whole.where("chunk_no in (1, 4, 7)").select("chunk_no", "l_partkey", "l_suppkey", "n_rows"))
    want = A.finish(A.aggregate(df, ["l_suppkey"], spec.measures), ["l_suppkey"], spec.measures)
    assert rows(store.answer_chunked(3, ["l_suppkey"])) == rows(want)
    scan = store.read_chunks(3, [4])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in scan and "chunk_no" in scan.split("PushedFilters")[1].split("]")[0]
    assert sorted(r[0] for r in store.read_chunks(3, [4, 5]).select("chunk_no").distinct().collect()) == [4]


def test_missing_chunks_prune_the_base(spark, sf):
    df, spec = cube(spark, sf, "sales")
    view = ["l_partkey", "l_suppkey"]
    for grid in (ChunkGrid.fit(df, spec, {"l_partkey": 4, "l_suppkey": 4}), ChunkGrid.explicit(spec, {"l_partkey": [50, 100, 150], "l_suppkey": [3, 5, 8]})):
        for chunks in ([6, 10], [0, 5], [15], []):
            want = spark.createDataFrame([(c,) for c in chunks], "chunk_no long")
            cut = grid.prune(df, view, want)
            inside = grid.with_chunks(df, view).where(F.col("chunk_no").isin(chunks or [-1])).count()
            assert grid.with_chunks(cut, view).where(F.col("chunk_no").isin(chunks or [-1])).count() == inside
            assert (cut.count() < df.count()) == (chunks != [0, 5])
        plan = grid.prune(df, view, spark.createDataFrame([(10,)], "chunk_no long"))._jdf.queryExecution().executedPlan().toString()
        scan = plan.split("DataFilters: [")[1]  # the ranges reach the scan
        assert re.search(r"l_partkey#\d+L? >= 1", scan) and "PushedFilters" in plan


def test_sums_keep_large_and_small_digits(spark):
    df = spark.createDataFrame([("a", 1e15), ("a", 0.000001), ("a", -1e15)], "k string, x double")
    ms = (Measure("s", "sum", "x"), Measure("v", "var", "x"))
    got = A.finish(A.aggregate(df, ["k"], ms), ["k"], ms).first()
    assert float(got["s"]) == pytest.approx(0.000001) and got["v"] > 0


def test_late_events_are_dropped(spark, tmp_path):
    from cubeshelf.streaming import views

    import time

    rows_of = [[(1, "2024-01-01 00:10:00"), (2, "2024-01-01 09:10:00")], [(4, "2024-01-01 08:20:00")], [(3, "2024-01-01 00:20:00"), (5, "2024-01-01 20:00:00")], [(6, "2024-01-01 20:30:00")]]
    for part in rows_of:
        time.sleep(1.1)  # files are taken in the order of their times
        spark.createDataFrame(part, "event_id long, ts string").withColumn("ts", F.to_timestamp("ts")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("event_id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    got = {r["hour"].hour: r["n"] for r in views.late_counts(stream).collect()}
    assert got[0] == 1 and got[8] == 1 and got[9] == 1  # event 3 came ten hours late


def test_algebraic_and_sketch_measures(spark, sf):
    df, _ = cube(spark, sf, "sales")
    ms = (Measure("m", "avg", "l_quantity"), Measure("v", "var", "l_quantity"), Measure("d", "distinct", "l_suppkey"))
    ps = A.aggregate(df, ["l_partkey", "l_returnflag"], ms)
    got = {r["l_returnflag"]: r for r in A.finish(A.roll_up(ps, ["l_returnflag"], ms), ["l_returnflag"], ms).collect()}
    for r in df.groupBy("l_returnflag").agg(F.avg("l_quantity").alias("m"), F.var_pop("l_quantity").alias("v"), F.count_distinct("l_suppkey").alias("d")).collect():
        g = got[r["l_returnflag"]]
        assert float(g["m"]) == pytest.approx(r["m"]) and g["v"] == pytest.approx(r["v"]) and abs(g["d"] - r["d"]) <= 1
    with pytest.raises(ValueError):
        A.parts_of((Measure("x", "median", "l_quantity"),))


def test_grid_maps_and_hits(spark):
    g = Q.grid44(spark)
    m = {}
    for a, d in rows(g.chunk_map(spark, ["P", "S"], ["P"])):
        m.setdefault(d, []).append(a)
    assert m[1] == [1, 5, 9, 13]
    assert [a for a, d in rows(g.chunk_map(spark, ["P", "S"], ["S"])) if d == 0] == [0, 1, 2, 3]
    assert {d for _, d in rows(g.chunk_map(spark, ["P", "S"], []))} == {0}
    hit, miss = split_hits(g.chunks_for(spark, ["P", "S"], {"P": [1]}), spark.createDataFrame([(1,), (9,)], "chunk_no long"))
    assert rows(hit) == [(1,), (9,)] and rows(miss) == [(5,), (13,)]
    spec = CubeSpec(flat("P", "S", "T"))
    assert chunk_helps(spec, 3, 1, 7) and not chunk_helps(spec, 4, 1, 7) and not chunk_helps(spec, 3, 1, 1)


@pytest.mark.parametrize("stored", [[], [0, 3, 5, 10], list(range(16))])
def test_mixed_answers(spark, sf, stored):
    df, spec, g = Q.sales_grid(spark, sf)
    view = ["l_partkey", "l_suppkey"]
    parts = g.with_chunks(A.aggregate(df, view, SALES), view)
    got = A.answer_mixed(df, spec, g, view, parts, stored, ["l_suppkey"])
    assert rows(got) == rows(A.finish(A.aggregate(df, ["l_suppkey"], SALES), ["l_suppkey"], SALES))


def test_chunk_choice_and_layouts(spark, sf):
    df, spec, g = Q.sales_grid(spark, sf)
    sizes = chunk_sizes(g.with_chunks(A.aggregate(df, ["l_partkey", "l_suppkey"], SALES), ["l_partkey", "l_suppkey"])).persist()
    assert choose_chunks(sizes, 0, k=3).count() == 3
    total = sizes.agg(F.sum("size")).first()[0]
    assert choose_chunks(sizes, total / 2, choose="densest").agg(F.sum("size")).first()[0] <= total / 2
    p = A.aggregate(df, ["l_partkey"], SALES)
    dense = dense_chunks(p, g, "l_partkey", "n_rows").collect()
    assert len(dense) == 4 and sum(x or 0 for r in dense for x in r["cells"]) == df.count()
    x, spec2 = cube(spark, sf, "star_hier")
    al = ChunkGrid.align(x, spec2, "part", 5)
    both = al.with_ranges(x.select("l_partkey", "p_brand").distinct(), ["l_partkey", "p_brand"])
    assert both.where("_r_l_partkey <> _r_p_brand").count() == 0


def test_ranges_beyond_a_dictionary(spark, monkeypatch):
    """Bounds by rank give the ranges of a dictionary, and dense arrays need none."""
    from cubeshelf.operators import chunks as C

    df = spark.createDataFrame([(v * v % 10_007,) for v in range(4_000)] + [(None,)], "a long")
    spec = CubeSpec(flat("a"))
    view = df.where("a is not null").groupBy("a").agg(F.count("*").alias("n"))
    for r in (1, 4, 7):
        g = ChunkGrid.fit(df, spec, {"a": r})
        ranged, arrays = sorted(g.with_chunks(df, ["a"]).collect(), key=str), sorted((x[0], x[1], list(x[2])) for x in dense_chunks(view, g, "a", "n").collect())
        with monkeypatch.context() as m:
            m.setattr(C, "MOST_DICTIONARY", 100)
            b = ChunkGrid.fit(df, spec, {"a": r})
        assert not b.dicts and len(b.bounds["a"]) == r - 1
        assert sorted(b.with_chunks(df, ["a"]).collect(), key=str) == ranged
        assert sorted((x[0], x[1], list(x[2])) for x in dense_chunks(view, b, "a", "n").collect()) == arrays


def test_unfilled_view_is_shown(spark):
    """Where not one chunk fits, the view that was to be filled is shown with none."""
    from cubeshelf.plans import selection as P
    from cubeshelf.sources import profiles

    lat, spec = profiles.chunk_example(spark)
    p, aqc = P.pick_smallest_chunked(lat, spec, 20.0, {1: 4, 2: 4, 3: 4}, show_unfilled=True)
    assert [(r["part_view"], r["chunks"], r["n_whole"]) for r in Q._filled_summary(p, aqc).collect()] == [(1, 0, 1)]
    assert P.pick_smallest_chunked(lat, spec, 20.0, {1: 4, 2: 4, 3: 4})[0].count() == 1


def test_other_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, "x"), (2, None)], "a int, b string")
    for fmt in ("csv", "json", "orc", "parquet"):
        df.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert rows(read_any(spark, fmt, f"{tmp_path}/{fmt}", "a int, b string").select("a")) == [(1,), (2,)]


def test_scans_are_pruned(spark, sf):
    df, _ = cube(spark, sf, "sales")
    plan = A.aggregate(df.where("l_partkey < 10"), ["l_partkey"], (Measure("n", "count"),))._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(l_partkey), LessThan(l_partkey,10)]" in plan and "l_extendedprice" not in plan


@pytest.mark.parametrize("name", ["recommendations", "timing_density_first_pick", "pick_density_many", "replay_tiny", "pick_smallest_refilled_sales"])
def test_queries_without_sql_run(spark, sf, name):
    assert Q.QUERIES[name](spark, sf).count() > 0


def test_every_sql_belongs_to_a_query():
    assert set(Q.SQL) <= set(Q.QUERIES)


def test_reads_are_measured(spark, sf):
    df, spec = cube(spark, sf, "tiny")
    x, seen = A.measured_reads(df)
    A.aggregate(x, ["l_returnflag"], spec.measures).collect()
    assert seen.get["rows"] == df.count()


def test_many_lattices_pick_as_one_would(spark):
    from cubeshelf.plans import selection as P
    from cubeshelf.sources import profiles

    got = Q.QUERIES["pick_density_many"](spark, "").where("cube = 'R1'").orderBy("pick_no").collect()
    lat, spec = profiles.catalog_profile(spark, "R1")
    g = P.Grid.of(lat, spec)
    assert [r["view_id"] for r in got] == [x[0] for x in P.density_order(g, 0.3 * float(g.size[:-1].sum()))]
