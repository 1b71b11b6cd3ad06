"""Experiments re-expressed as queries: curves of the algorithms, errors, chunked stores, timing."""

from __future__ import annotations

import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import answer as A
from .operators import measures as M
from .operators import sizing as Z
from .operators.chunks import ChunkGrid, choose_chunks, chunk_helps, chunk_probabilities, chunk_sizes, dense_chunks
from .plans import advisor, structure
from .plans import selection as P
from .plans.lattice import ancestors, build_lattice, children, descendants, parents, with_uniform
from .plans.spec import CubeSpec, flat
from .queries import _BUDGETS, _CUBES, _HELD, _PAIR, _RUN, _STAR, _SUMS, _SYN_BUDGETS, _W, _out, _profile_sql, _quarters, _synthetic_values, density_rounds, held_chunks, lat_of, popular_time, query, r, sizes_cte
from .sources import profiles
from .sources.tables import cube, load, to_size

_REAL = {"sales": "sales", "r1": "mail_order", "r2": "grocery", "r3": "dept_store", "r4": "dept_store6"}
_FOURTHS = "power(4, bit_count({v}))::double"


def _top(name: str) -> int:
    return (1 << len(_CUBES[name][2])) - 1


def _budgets(budgets: list[float]) -> str:
    return "bud as (select * from (values " + ", ".join(f"({b}::double)" for b in budgets) + ") t(space))"


def _smallest_order(top: int) -> str:
    return f", ordered as materialized (select view_id, size, {_RUN} as used from sz where view_id < {top})"


_DENSITY_ORDER = ", ordered as materialized (select view_id, size, sum(size) over (order by pick_no) as used from got)"


def curve_sql(top: int, budgets: list[float], chunks: str | None, fits: str = "<") -> str:
    """CTEs from ``sz`` and ``ordered(view_id, size, used)`` to ``curve(space, picks, aqc)``: whole
    views while they fit, then (``chunks``: chunks of a view {v}) as many chunks as fit of the best left."""
    sql = (
        f", {_budgets(budgets)}, whole as materialized (select space, view_id, size, used from bud join ordered o on used {fits} space)"
        f", lefts as (select bud.space, bud.space - coalesce(max(used), 0) as space_left, count(view_id) as picks from bud left join whole w on w.space = bud.space group by bud.space)"
        f", serve as (select space, view_id, size from whole union all select space, {top}, (select size from sz where view_id = {top}) from bud)"
        f", cost as materialized (select u.space, v.view_id, min(u.size)::double as cost, arg_min(u.view_id, (u.size, u.view_id)) as source_id from sz v join serve u on {_PAIR} group by u.space, v.view_id)"
    )
    if chunks is None:
        return sql + f", curve as (select cost.space, any_value(picks)::int as picks, sum(cost) / {float(top + 1)} as aqc from cost join lefts on lefts.space = cost.space group by cost.space)"
    return sql + (
        f", dens as (select c.space, u.view_id, u.size, sum(greatest(0, c.cost - u.size))::double / u.size as d from sz u join sz v on {_PAIR} join cost c on c.view_id = v.view_id"
        f" where u.view_id < {top} and not exists (select 1 from whole w where w.space = c.space and w.view_id = u.view_id) group by c.space, u.view_id, u.size)"
        ", best as (select * from dens qualify row_number() over (partition by space order by d desc, size, bit_count(view_id), view_id) = 1)"
        f", part as (select b.space, b.view_id, b.size, {chunks.format(v='b.view_id')} as n, l.space_left from best b join lefts l on l.space = b.space)"
        ", k as (select space, view_id, size, n, least(n, floor(space_left / (size / n))) as k from part)"
        f", curve as (select c.space, any_value(l.picks)::int as picks, sum(cost - case when k.k > 0 and (c.view_id & k.view_id) = c.view_id and (k.view_id & source_id) = k.view_id and source_id <> k.view_id then k.k / k.n * greatest(0, cost - k.size) else 0 end) / {float(top + 1)} as aqc"
        " from cost c join lefts l on l.space = c.space left join k on k.space = c.space group by c.space)"
    )


_CURVE = " select space, picks, round(aqc, 4) as aqc from curve"

for _k, _name in _REAL.items():
    _t = _top(_name)

    @query(f"curve_filled_{_k}", sizes_cte(_name) + _smallest_order(_t) + curve_sql(_t, _BUDGETS, _FOURTHS) + _CURVE)
    def _(spark, sf, name=_name):
        """Smallest-first with fill over the budgets."""
        lat, spec = lat_of(spark, sf, name)
        return advisor.space_curve(lat, spec, "smallest_chunked", _BUDGETS, _quarters(spec)).select("space", "picks", r("aqc").alias("aqc"))

    if _k == "r1":  # registered with the other curves
        continue

    @query(f"curve_density_{_k}", density_rounds(sizes_cte(_name), _t, _t) + _DENSITY_ORDER + curve_sql(_t, _BUDGETS, None) + _CURVE)
    def _(spark, sf, name=_name):
        """The density greedy over the budgets."""
        lat, spec = lat_of(spark, sf, name)
        return advisor.space_curve(lat, spec, "density", _BUDGETS).select("space", "picks", r("aqc").alias("aqc"))


@query("curve_density_filled_r1", density_rounds(sizes_cte("mail_order"), 15, 15) + _DENSITY_ORDER + curve_sql(15, _BUDGETS, _FOURTHS) + _CURVE)
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "mail_order")
    return advisor.space_curve(lat, spec, "density_chunked", _BUDGETS, _quarters(spec)).select("space", "picks", r("aqc").alias("aqc"))


_R4_BUDGETS = [1e3, 1e4, 1e5, 1e6, 5e6, 2e7, 6e7]
_R4_SMALL = _profile_sql("R4") + _smallest_order(63)
_R4_DENSE = density_rounds(_profile_sql("R4"), 63, 63) + _DENSITY_ORDER


def _error_sql(a: str, b: str) -> str:
    """Relative error of curve ``a`` against curve ``b``, each a chain of CTEs that ends in ``curve``."""
    return f"select a.space, round((a.aqc - b.aqc) / b.aqc, 6) + 0.0 as rel_error from ({a} select * from curve) a join ({b} select * from curve) b using (space)"


for _k, _chunks in (("smallest", None), ("filled", _FOURTHS)):

    @query(f"relerr_{_k}_r4", _error_sql(_R4_SMALL + curve_sql(63, _R4_BUDGETS, _chunks), _R4_DENSE + curve_sql(63, _R4_BUDGETS, None)))
    def _(spark, sf, algorithm="smallest" if _k == "smallest" else "smallest_chunked"):
        """Published profile R4: smallest-first, without and with fill, against the greedy."""
        lat, spec = profiles.catalog_profile(spark, "R4")
        e = M.relative_error(advisor.space_curve(lat, spec, algorithm, _R4_BUDGETS, _quarters(spec)), advisor.space_curve(lat, spec, "density", _R4_BUDGETS))
        return e.select("space", (r("rel_error", 6) + 0.0).alias("rel_error"))


def _optimum(top: int, budgets: list[float]) -> str:
    """CTEs from ``sz`` to ``curve(space, aqc)`` of the exhaustive optimum."""
    return (
        f", {_budgets(budgets)}, sub as materialized (select s.i as subset, coalesce(sum(size), 0) as used from generate_series(0, {(1 << top) - 1}) s(i) left join sz on view_id < {top} and (s.i >> view_id) & 1 = 1 group by s.i)"
        f", c as (select subset, v.view_id, least((select size from sz where view_id = {top}), coalesce(min(u.size), (select size from sz where view_id = {top}))) as cost from sub cross join sz v left join sz u on u.view_id < {top} and (subset >> u.view_id) & 1 = 1 and {_PAIR} group by subset, v.view_id)"
        f", a as materialized (select subset, sum(cost) / {float(top + 1)} as aqc from c group by subset)"
        ", curve as (select space, min(aqc) as aqc from bud join sub on used <= space join a using (subset) group by space)"
    )


for _o in (0, 10, 20, 30, 50, 70):
    _sz = f"with sz as materialized (select * from (values {_synthetic_values(_o / 100)}) t(view_id, size))"

    @query(f"relerr_filled_synthetic_{_o}", _error_sql(_sz + _smallest_order(15) + curve_sql(15, _SYN_BUDGETS, _FOURTHS), _sz + _optimum(15, _SYN_BUDGETS)))
    def _(spark, sf, offset=_o / 100):
        """Smallest-first with fill against the optimum of whole views; negative where it is better."""
        lat, spec = profiles.synthetic_lattice(spark, offset)
        e = M.relative_error(advisor.space_curve(lat, spec, "smallest_chunked", _SYN_BUDGETS, _quarters(spec)), P.optimum_curve(lat, spec, _SYN_BUDGETS))
        return e.select("space", (r("rel_error", 6) + 0.0).alias("rel_error"))


_EVENT_BUDGETS = [50.0, 500.0, 2_000.0, 6_000.0, 20_000.0, 60_000.0]


@query("optimum_curve_events", sizes_cte("activity") + _optimum(15, _EVENT_BUDGETS) + " select space, round(aqc, 4) as aqc from curve")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "activity")
    return P.optimum_curve(lat, spec, _EVENT_BUDGETS).select("space", r("aqc").alias("aqc"))


@query("benefit_ratio_events", "select a.space, round(((select count(*) from events) - a.aqc) / ((select count(*) from events) - b.aqc), 6) as ratio from (" + sizes_cte("activity") + _smallest_order(15) + curve_sql(15, _EVENT_BUDGETS, None) + " select * from curve) a join (" + sizes_cte("activity") + _optimum(15, _EVENT_BUDGETS) + " select * from curve) b using (space)")
def _(spark, sf):
    """Share of the optimum's benefit that smallest-first reaches."""
    lat, spec = lat_of(spark, sf, "activity")
    base = lat.where("is_base").first()["size"]
    best = {x["space"]: x["aqc"] for x in P.optimum_curve(lat, spec, _EVENT_BUDGETS).collect()}
    got = {x["space"]: x["aqc"] for x in advisor.space_curve(lat, spec, "smallest", _EVENT_BUDGETS).collect()}
    rows = [(b, round(M.benefit_ratio(M.benefit_from_aqc(base, got[b]), M.benefit_from_aqc(base, best[b])), 6)) for b in _EVENT_BUDGETS]
    return spark.createDataFrame(rows, "space double, ratio double")


_EXAMPLE_BUDGETS = [10.0, 101.0, 251.0, 501.0, 751.0, 1_001.0, 1_501.0, 2_501.0, 3_000.0]
_EXAMPLE = sizes_cte("parts_suppliers")
_EXAMPLE_CHUNKS = "(case {v} when 1 then 40 when 2 then 60 else 1 end)::double"


def _saved(sql: str, name: str) -> str:
    """Space and benefit ``name`` of a chain of CTEs that ends in ``curve``."""
    return f"({sql} select space, round(4 * ((select size from sz where view_id = 3) - aqc), 6) as {name} from curve)"


@query(
    "chunk_curve_example",
    f"select space, whole, filled from {_saved(_EXAMPLE + _optimum(3, _EXAMPLE_BUDGETS), 'whole')} a join {_saved(_EXAMPLE + _smallest_order(3) + curve_sql(3, _EXAMPLE_BUDGETS, _EXAMPLE_CHUNKS, '<='), 'filled')} b using (space)",
)
def _(spark, sf):
    """Benefit by space over lineitem's parts and suppliers: best whole views, and whole views with chunks."""
    lat, spec = lat_of(spark, sf, "parts_suppliers")
    base = lat.where("is_base").first()["size"]
    whole = P.optimum_curve(lat, spec, _EXAMPLE_BUDGETS).select("space", F.round(4 * (base - F.col("aqc")), 6).alias("whole"))
    filled = advisor.space_curve(lat, spec, "smallest_chunked", _EXAMPLE_BUDGETS, {1: 40, 2: 60}, fit="inclusive")
    return whole.join(filled.select("space", F.round(4 * (base - F.col("aqc")), 6).alias("filled")), "space")


def _half_parts(chunks: str | None) -> str:
    sql = _EXAMPLE + _smallest_order(3) + curve_sql(3, [0.0], chunks, "<=")
    return sql.replace("(0.0::double)", "((select 1 + size / 2.0 from sz where view_id = 1)::double)")


@query("chunk_example", f"select 'whole' as plan, benefit from {_saved(_half_parts(None), 'benefit')} union all select 'filled', benefit from {_saved(_half_parts(_EXAMPLE_CHUNKS), 'benefit')}")
def _(spark, sf):
    """Benefit of whole views, and of whole views and chunks, in space for ALL and half of lineitem's parts."""
    lat, spec = lat_of(spark, sf, "parts_suppliers")
    g = P.Grid.of(lat, spec)
    space = 1 + lat.where("view_id = 1").first()["size"] / 2
    whole, left = P._take(g, g.smallest(), space, "inclusive")
    f = P.fill(g, whole, left, {1: 40, 2: 60, 3: 80})
    return spark.createDataFrame([("whole", round(4 * (g.base - g.aqc(g.costs(whole))), 6)), ("filled", round(4 * (g.base - f.aqc), 6))], "plan string, benefit double")


for _name in ("R1", "R2", "R3"):
    _t = (1 << len(profiles.PROFILES[_name][1])) - 1

    @query(
        f"sr_check_profile_{_name.lower()}",
        _profile_sql(_name)
        + f", e as (select v.size / u.size as ratio, bit_count(u.view_id) as k from sz u join sz v on {_PAIR} and bit_count(v.view_id) = bit_count(u.view_id) - 1 where u.view_id < {_t} and u.size < (select size from sz where view_id = {_t}) * 0.95)"
        + " select count(*)::bigint as n_edges, count(*) filter (where ratio > 1 / (1 + k::double))::bigint as n_violations, count(*) filter (where ratio > 1 / (1 + k::double)) = 0 as is_sr from e",
    )
    def _(spark, sf, name=_name):
        """Size restriction of a published profile; views within 5 % of the database count as saturated."""
        lat, spec = profiles.catalog_profile(spark, name)
        return structure.check_size_restricted(lat, spec, saturation_tol=0.05)


# --- weighted queries -----------------------------------------------------------------------



@query(
    "pick_weighted_pruned_sales",
    density_rounds(sizes_cte("sales") + ", s as materialized (select view_id, size, size >= (select size from sz where view_id = 7) * 0.95 as gone from sz)", 7, 6, "case when view_id = 4 then 0.5 else 0.5 / 7 end").replace("view_id = 7 as gone", "(select gone from s where s.view_id = sz.view_id) as gone", 1)
    + ", run as (select *, sum(size) over (order by pick_no) as used from got) select pick_no::int as pick_no, view_id::bigint as view_id, size::double as size, round(benefit, 4) as benefit from run where used < 90000",
)
def _(spark, sf):
    """Weighted greedy on a lattice without its saturated view: probabilities stay with their views."""
    lat, spec = lat_of(spark, sf, "sales")
    p = P.pick_density(structure.prune_saturated(popular_time(lat), 0.05), spec, 90_000.0, weighted=True)
    return p.select("pick_no", "view_id", "size", r("benefit").alias("benefit"))


_SPACES = [3_000.0, 60_000.0, 120_000.0]
_LEVEL_P = "power(bit_count(view_id) + 1, -1.5) / (select sum(power(bit_count(i) + 1, -1.5)) from generate_series(0, 7) t(i))"


def _weighted_curve(order: str) -> str:
    return (
        f"{order}, w as (select view_id, {_LEVEL_P} as p from sz), {_budgets(_SPACES)}, serve as (select space, view_id, size from bud join ordered on used < space union all select space, 7, (select size from sz where view_id = 7) from bud)"
        f", cost as (select u.space, v.view_id, min(u.size)::double as cost from sz v join serve u on {_PAIR} group by u.space, v.view_id) select space, sum(cost * p) as aqc from cost join w using (view_id) group by space"
    )


_BY_P = f", x as (select view_id, size, size / ({_LEVEL_P}) as k from sz where view_id < 7), ordered as (select view_id, size, sum(size) over (order by k, size, bit_count(view_id), view_id rows unbounded preceding) as used from x)"


@query(
    "weighted_algorithms_sales",
    " union all ".join(
        f"select '{n}' as algorithm, space, round(aqc, 4) as aqc from ({_weighted_curve(o)})"
        for n, o in (("smallest", sizes_cte("sales") + _smallest_order(7)), ("weighted_smallest", sizes_cte("sales") + _BY_P), ("weighted_density", density_rounds(sizes_cte("sales"), 7, 7, _LEVEL_P) + _DENSITY_ORDER))
    ),
)
def _(spark, sf):
    """Non-uniform queries: average cost under each algorithm that knows the probabilities."""
    lat, spec = lat_of(spark, sf, "sales")
    lat, out = profiles.level_probabilities(lat, 1.5).persist(), None
    for space in _SPACES:
        for name, p in (("smallest", P.pick_smallest(lat, space)), ("weighted_smallest", P.pick_smallest_weighted(lat, space)), ("weighted_density", P.pick_density(lat, spec, space, weighted=True))):
            one = M.average_query_cost(lat, spec, p).select(F.lit(name).alias("algorithm"), F.lit(space).alias("space"), r("aqc").alias("aqc"))
            out = one if out is None else out.unionByName(one)
    return out


# --- hierarchies ------------------------------------------------------------------------------

_HIER = (("l_partkey", "p_brand"), ("s_nation", "s_region"), ("c_nation", "c_region"), ("o_month", "o_quarter", "o_year"))


def _hier_sizes() -> str:
    rows, w, top = [], [], 1
    for levels in _HIER:
        w.append(top)
        top *= len(levels) + 1
    for v in range(top - 1):
        cols = [levels[k] for levels, x in zip(_HIER, w, strict=True) if (k := len(levels) - v // x % (len(levels) + 1)) < len(levels)]
        level = len(cols)
        count = f"(select count(*) from (select distinct {', '.join(cols)} from star))" if cols else "1"
        rows.append(f"select {v}::bigint as view_id, {level} as level_no, {count}::bigint as size")
    return f"with {_STAR}, sz as materialized (" + " union all ".join(rows) + f" union all select {top - 1}, 4, (select count(*) from star))"


def _hier(spark: SparkSession, sf: str) -> tuple[DataFrame, object]:
    x, spec, near = to_size(spark, sf, "star_hier")
    return with_uniform(Z.with_sizes(build_lattice(spark, spec), Z.exact_sizes(x, spec, near)), spec).persist(), spec


@query("star_hier_sizes", _hier_sizes() + " select view_id, size::double as size from sz")
def _(spark, sf):
    """Exact sizes of the 108 views over part, supplier, customer and date hierarchies."""
    return _hier(spark, sf)[0].select("view_id", "size")


@query("pick_smallest_star_hier", _hier_sizes() + ", run as (select row_number() over o as pick_no, view_id, size, sum(size) over (o rows unbounded preceding) as used from sz where view_id < 107 window o as (order by size, level_no, view_id)) select pick_no::int as pick_no, view_id, size::double as size from run where used < 200000")
def _(spark, sf):
    return P.pick_smallest(_hier(spark, sf)[0], 200_000.0).select("pick_no", "view_id", "size")


@query("curves_star_hier")
def _(spark, sf):
    """Both algorithms over the hierarchic lattice."""
    lat, spec = _hier(spark, sf)
    b = advisor.log_budgets(lat, 30)
    return advisor.space_curve(lat, spec, "smallest", b).unionByName(advisor.space_curve(lat, spec, "density", b))


# --- stores in chunks -------------------------------------------------------------------------


def _store(spark: SparkSession, sf: str, df: DataFrame) -> A.ViewStore:
    whole, spec = cube(spark, sf, "sales")
    root = spark.conf.get("spark.checkpoint.dir", None) or tempfile.gettempdir()
    grid = ChunkGrid.fit(whole, spec, {"l_partkey": 4, "l_suppkey": 4})
    return A.ViewStore(spark, f"{root.rstrip('/')}/views-{uuid.uuid4().hex[:10]}", spec, df, grid)


@query("refresh_chunked_sales", f"select l_partkey, {_SUMS} from lineitem group by l_partkey")
def _(spark, sf):
    """Chunks of a view and a whole view, both refreshed with the rows of a fifth of the orders."""
    li = load(spark, sf, "lineitem")
    store = _store(spark, sf, li.where("l_orderkey % 5 <> 0"))
    store.write_chunks(3, [0, 3, 5, 10])
    store.materialise_all([2])
    store.refresh(li.where("l_orderkey % 5 = 0"))
    return _out(store.answer_chunked(3, ["l_partkey"]), "l_partkey")


@query("chunked_file_sales", "with pr as (select l_partkey, ntile(4) over (order by l_partkey) - 1 as a from (select distinct l_partkey from lineitem)), sr as (select l_suppkey, ntile(4) over (order by l_suppkey) - 1 as b from (select distinct l_suppkey from lineitem)) select a + 4 * b as chunk_no, count(distinct (l_partkey, l_suppkey))::bigint as size, count(*)::bigint as n_rows from lineitem join pr using (l_partkey) join sr using (l_suppkey) where a + 4 * b in (1, 6, 9) group by 1")
def _(spark, sf):
    """A whole view stored by chunk; three chunks are read by number."""
    store = _store(spark, sf, load(spark, sf, "lineitem"))
    store.write_chunks(3, list(range(16)))
    return store.read_chunks(3, [1, 6, 9]).groupBy("chunk_no").agg(F.count("*").alias("size"), F.sum("n_rows").alias("n_rows"))


@query("sql_front_door", "select l_suppkey, sum(l_extendedprice::decimal(18,4))::double as revenue, count(*)::bigint as n_rows from lineitem where l_partkey <= 300 group by l_suppkey")
def _(spark, sf):
    """A query in SQL over the cube, routed to the stored view of parts and suppliers."""
    store = _store(spark, sf, load(spark, sf, "lineitem"))
    store.materialise_all([2, 3])
    return store.ask("select l_suppkey, cast(sum(revenue) as double) as revenue, sum(n_rows) as n_rows from {cube} where l_partkey <= 300 group by l_suppkey")


@query("pick_smallest_refilled_sales")
def _(spark, sf):
    """Fill that goes on to further views while a chunk fits."""
    lat, spec = lat_of(spark, sf, "sales")
    return P.pick_smallest_chunked(lat, spec, 30_000.0, {3: 16, 5: 16, 6: 16, 1: 4, 2: 4, 4: 4, 0: 1}, max_partial_views=7)[0]


# --- lattice, measures and chunks one by one ---------------------------------------------------


@query("lattice_families", "select 'below' as kind, i as view_id from generate_series(0, 7) t(i) where i & 5 = i union all select 'above', i from generate_series(0, 7) t(i) where i & 5 = 5 union all select 'child', i from generate_series(0, 7) t(i) where i in (1, 4) union all select 'parent', 7")
def _(spark, sf):
    """What can be answered from the view {0, 2} of three dimensions, what answers it, and its neighbours."""
    spec = CubeSpec(flat("a", "b", "c"))
    lat, out = build_lattice(spark, spec), None
    for kind, f in (("below", descendants), ("above", ancestors), ("child", children), ("parent", parents)):
        one = f(lat, spec, 5).select(F.lit(kind).alias("kind"), "view_id")
        out = one if out is None else out.unionByName(one)
    return out


@query("benefit_identity_sales", sizes_cte("sales") + _smallest_order(7) + curve_sql(7, _SPACES, None) + " select space, round((select size from sz where view_id = 7) - aqc, 4) as from_cost, round((select size from sz where view_id = 7) - aqc, 4) as summed from curve")
def _(spark, sf):
    """Weighted benefit from the average cost, and as the sum over views of what each saves."""
    lat, spec = lat_of(spark, sf, "sales")
    base, out = lat.where("is_base").first()["size"], None
    for space in _SPACES:
        picks = P.pick_smallest(lat, space)
        cost = M.average_query_cost(lat, spec, picks).select(F.round(F.lit(base) - F.col("aqc"), 4).alias("from_cost"))
        saved = M.set_benefit(lat, spec, picks).select(F.round(F.col("total_benefit") / 8, 4).alias("summed"))
        one = cost.crossJoin(F.broadcast(saved)).select(F.lit(space).alias("space"), "from_cost", "summed")
        out = one if out is None else out.unionByName(one)
    return out


def _held_counts(spark: SparkSession, sf: str) -> dict[int, int]:
    """Chunks with rows of lineitem, of the views of parts, of suppliers and of both."""
    g, held = held_chunks(spark, sf)
    both, held = ["l_partkey", "l_suppkey"], held.withColumnRenamed("chunk_no", "anc_chunk")
    return {v: g.chunk_map(spark, both, c).join(held, "anc_chunk", "left_semi").select("desc_chunk").distinct().count() for v, c in ((1, both[:1]), (2, both[1:]), (3, both))}


_HELD_COUNTS = f"{_HELD}, n as (select count(distinct a) as p, count(distinct b) as s, count(*) as ps from held)"


@query(
    "chunk_savings",
    sizes_cte("sales") + f", {_HELD_COUNTS}, c as (select view_id, size, (case view_id when 0 then 1 when 1 then p when 2 then s else ps end)::double as n from sz, n where view_id < 4)"
    " select w.view_id::int as w, u.view_id::int as u, w.n as n_w, u.n as n_u, round(u.size / u.n, 6) as piece, round(w.n / u.n * (w.size / w.n) - u.size / u.n, 6) as saved from c w join c u on (w.view_id & u.view_id) = u.view_id and u.view_id <> w.view_id where w.n > 0 and u.n > 0",
)
def _(spark, sf):
    """Tuples of a chunk of u, and tuples that one stored saves over the chunks of w it stands for, in lineitem's views."""
    sizes = {x["view_id"]: x["size"] for x in Z.exact_sizes(*cube(spark, sf, "sales")).where("view_id < 4").collect()}  # a row a view
    n = {0: 1} | _held_counts(spark, sf)
    pairs = [(w, u) for w in range(4) for u in range(w) if w & u == u and n[w] and n[u]]
    rows = [(w, u, float(n[w]), float(n[u]), round(M.chunk_size(sizes[u], n[u]), 6), round(M.chunk_saving(n[w], n[u], sizes[w], sizes[u]), 6)) for w, u in pairs]
    return spark.createDataFrame(rows, "w int, u int, n_w double, n_u double, piece double, saved double")


@query("frontier_bounds", "select i::int as i, j::int as j, (factorial(j::int) / factorial(i::int) + 1)::double as answers, (10 * factorial(j::int + 1) / factorial(i::int + 1))::double as size from generate_series(0, 3) a(i), generate_series(1, 6) b(j) where j > i")
def _(spark, sf):
    """Most views that a view of level j over a frontier view of level i answers, and its least size."""
    rows = [(i, j, *M.frontier_bound(i, j, 10.0)) for i in range(4) for j in range(i + 1, 7)]
    return spark.createDataFrame(rows, "i int, j int, answers double, size double")


def _same_sql(name: str) -> str:
    top = _top(name)
    picks = density_rounds(sizes_cte(name), top, top) + _DENSITY_ORDER + f", small as ({_smallest_order(top)[2:].split('(', 1)[1]}, lim as (select 0.3 * sum(size) as space from sz where view_id < {top})"
    return picks + " select not exists (select view_id from ordered, lim where used < space except select view_id from small, lim where used < space) and not exists (select view_id from small, lim where used < space except select view_id from ordered, lim where used < space) as same"


for _k in ("sales", "r1"):

    @query(f"same_picks_{_k}", _same_sql(_REAL[_k]))
    def _(spark, sf, name=_REAL[_k]):
        """Whether both algorithms pick the same views within three tenths of the cube."""
        lat, spec = lat_of(spark, sf, name)
        space = 0.3 * lat.where("not is_base").agg({"size": "sum"}).first()[0]
        return spark.createDataFrame([(structure.same_picks(P.pick_smallest(lat, space), P.pick_density(lat, spec, space)),)], "same boolean")


@query("pick_none_and_all_sales", sizes_cte("sales") + " select 'none' as plan, 0::bigint as picks, (select size from sz where view_id = 7)::double as aqc union all select 'all', 7, round(sum(size) / 8.0, 4) from sz")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    out = None
    for name, p in (("none", P.pick_none(lat)), ("all", P.pick_all(lat))):
        one = p.agg(F.count("*").alias("picks")).crossJoin(M.average_query_cost(lat, spec, p)).select(F.lit(name).alias("plan"), "picks", r("aqc").alias("aqc"))
        out = one if out is None else out.unionByName(one)
    return out


_RANGES = "pr as (select l_partkey, ntile(4) over (order by l_partkey) - 1 as a from (select distinct l_partkey from lineitem)), sr as (select l_suppkey, ntile(4) over (order by l_suppkey) - 1 as b from (select distinct l_suppkey from lineitem)), ch as (select a + 4 * b as chunk_no, count(distinct (l_partkey, l_suppkey))::bigint as size from lineitem join pr using (l_partkey) join sr using (l_suppkey) group by 1)"


def _chunk_sizes(spark: SparkSession, sf: str) -> DataFrame:
    df, spec = cube(spark, sf, "sales")
    grid = ChunkGrid.fit(df, spec, {"l_partkey": 4, "l_suppkey": 4})
    return chunk_sizes(grid.with_chunks(A.aggregate(df, ["l_partkey", "l_suppkey"], spec.measures), ["l_partkey", "l_suppkey"]))


for _how, _order in (("first", "chunk_no"), ("densest", "size desc, chunk_no")):

    @query(f"choose_chunks_{_how}", f"with {_RANGES}, x as (select *, sum(size) over (order by {_order} rows unbounded preceding) as used from ch) select chunk_no, size from x where used <= 12000")
    def _(spark, sf, how=_how):
        """Chunks of the view of parts and suppliers that fit in 12,000 tuples."""
        return choose_chunks(_chunk_sizes(spark, sf), 12_000.0, choose=how)


@query("chunk_probabilities_sales", f"with {_HELD}, n as (select count(distinct a) as p, count(distinct b) as s, count(*) as ps from held), c as (select i, case i when 1 then p when 2 then s when 3 then ps else 1 end as k from n, generate_series(0, 7) t(i)) select i as view_id, k::int as chunks, 0.125::double / k as p_chunk from c")
def _(spark, sf):
    """Views of parts and suppliers in the chunks that hold rows of lineitem, others in one."""
    spec = cube(spark, sf, "sales")[1]
    return chunk_probabilities(with_uniform(build_lattice(spark, spec), spec), _held_counts(spark, sf))


@query("chunk_helps_pairs", sizes_cte("sales") + " select u.view_id::int as u, v.view_id::int as v, s.view_id::int as source, (s.size - u.size)::double as saved from sz u, sz v, sz s where (v.view_id & u.view_id) = v.view_id and (u.view_id & s.view_id) = u.view_id and u.view_id <> s.view_id")
def _(spark, sf):
    """Stored chunks of u serve v, read from a source, only where v lies under u and u strictly under the
    source; all of them save the tuples that u has fewer of in lineitem."""
    df, spec = cube(spark, sf, "sales")
    size = {x["view_id"]: x["size"] for x in Z.exact_sizes(df, spec).collect()}  # a row a view
    rows = [(u, v, s, float(size[s] - size[u])) for u in size for v in size for s in size if chunk_helps(spec, u, v, s)]
    return spark.createDataFrame(rows, "u int, v int, source int, saved double")


@query("aligned_ranges", "select p_partkey, rng::int as range_no from part join (select p_brand, ntile(5) over (order by p_brand) - 1 as rng from (select distinct p_brand from part join lineitem on p_partkey = l_partkey)) using (p_brand) where p_partkey in (select l_partkey from lineitem)")
def _(spark, sf):
    """Ranges cut at the brand: every part lies in its brand's range."""
    df, spec = cube(spark, sf, "star_hier")
    grid = ChunkGrid.align(df, spec, "part", 5)
    return grid.with_ranges(df.select(F.col("l_partkey")).distinct(), ["l_partkey"]).select(F.col("l_partkey").alias("p_partkey"), F.col("_r_l_partkey").cast("int").alias("range_no"))


@query("dense_chunk_arrays", "with pr as (select l_partkey, ntile(4) over (order by l_partkey) - 1 as chunk_no, count(*) as n from lineitem group by l_partkey) select chunk_no::bigint as chunk_no, min(l_partkey) as first, count(*)::bigint as cells, sum(n)::bigint as n_rows from pr group by 1")
def _(spark, sf):
    """A one-dimensional view as an array a chunk."""
    df, spec = cube(spark, sf, "sales")
    grid = ChunkGrid.fit(df, spec, {"l_partkey": 4})
    view = df.groupBy("l_partkey").agg(F.count("*").alias("n_rows"))
    x = dense_chunks(view, grid, "l_partkey", "n_rows")
    return x.select("chunk_no", "first", F.size("cells").cast("long").alias("cells"), F.aggregate("cells", F.lit(0).cast("long"), lambda a, c: a + c).alias("n_rows"))


for _how in ("sketch", "merged", "sampled"):

    @query(f"{_how}_sizes_within_sales", "select i as view_id, true as within from generate_series(1, 7) t(i)" if _how != "sampled" else "select i as view_id, true as within from generate_series(0, 2) t(i)")
    def _(spark, sf, how=_how):
        """Sizes by sketches within a tenth of the exact ones; by a sample, of views far smaller than it."""
        df, spec = cube(spark, sf, "sales")
        if how == "sketch":
            got = Z.sketch_sizes(df, spec).where("view_id > 0")
        elif how == "merged":
            got = Z.merge_states(Z.sketch_states(df, spec, ["l_returnflag"]), spec).where("view_id > 0")
        else:
            got = Z.sampled_sizes(df, spec, fraction=0.5).where("view_id < 3")
        if how == "merged":  # a sketch counts the base's groups, not its rows
            exact = Z.exact_sizes(df, spec).where("view_id < 7").unionByName(df.select(*spec.columns_of(7)).distinct().agg(F.lit(7).cast("long").alias("view_id"), F.count("*").alias("size")))
        else:
            exact = Z.exact_sizes(df, spec)
        return Z.sizing_error(got, exact).select("view_id", (F.col("rel_error") < 0.1).alias("within"))


# --- SQL surface ------------------------------------------------------------------------------


@query("udtf_space_curve", sizes_cte("sales") + f", run as (select row_number() over (order by size, bit_count(view_id), view_id) as picks, view_id, size, {_RUN} as used from sz where view_id < 7) select picks::int as picks, view_id::bigint as view_id, used::double as used, round((select size from sz where view_id = 7) - sum((select size from sz where view_id = 7) - size) over (order by picks) / 8, 4) as aqc from run union all select 0, null, 0, (select size from sz where view_id = 7)")
def _(spark, sf):
    from .functions.register import register

    register(spark)
    lat, _ = lat_of(spark, sf, "sales")
    lat.select("view_id", "level_no", "size", "p", "is_base").createOrReplaceTempView("sized_lattice")
    return spark.sql("select picks, view_id, used, round(aqc, 4) as aqc from space_curve(table(select * from sized_lattice) with single partition)")


@query("udaf_weighted_median", "with t as (select l_returnflag, l_extendedprice as v, sum(l_quantity) over (partition by l_returnflag order by l_extendedprice) as run, sum(l_quantity) over (partition by l_returnflag) as total from lineitem) select l_returnflag, min(v) as median_price from t where run >= total / 2 group by 1")
def _(spark, sf):
    """Price at which half of the quantity is reached, an aggregate registered for SQL."""
    from .functions.register import register

    register(spark)
    load(spark, sf, "lineitem").select("l_returnflag", "l_extendedprice", "l_quantity").createOrReplaceTempView("priced")
    return spark.sql("select l_returnflag, weighted_median(l_extendedprice, l_quantity) as median_price from priced group by l_returnflag")


@query("sql_derives_levels", "select u::bigint as anc_id, v::bigint as desc_id from generate_series(0, 11) a(u), generate_series(0, 11) b(v) where u % 4 >= v % 4 and u // 4 >= v // 4")
def _(spark, sf):
    """The order of a hierarchic lattice by its SQL function."""
    from .functions.register import register
    from .queries import _HIER as TWO

    register(spark)
    build_lattice(spark, TWO).select("view_id", "levels").createOrReplaceTempView("two_hierarchies")
    return spark.sql("select u.view_id as anc_id, v.view_id as desc_id from two_hierarchies u join two_hierarchies v on derives_levels(v.levels, u.levels)")


# --- timing -----------------------------------------------------------------------------------


def _timed_density(spark: SparkSession, most: int | None, space: float | None = None) -> DataFrame:
    lat, spec, limit = profiles.timing_lattice(spark)
    g = P.Grid.of(lat, spec)
    t = time.perf_counter()
    got = P.density_order(g, limit if space is None else space, most=most)
    took = time.perf_counter() - t
    benefit = sum(x[1] for x in got)
    return spark.createDataFrame([(len(got), float(sum(g.size[x[0]] for x in got)), float(benefit), took)], "picks int, space double, benefit double, seconds double")


@query("timing_density_4665_picks")
def _(spark, sf):
    """A tenth of the 46,656 views by the lazy greedy."""
    return _timed_density(spark, 4_665, float("inf"))


@query("timing_density_full_curve")
def _(spark, sf):
    """The greedy's whole order, which gives its cost at every space."""
    return _timed_density(spark, None, float("inf"))


@query("timing_smallest_curve")
def _(spark, sf):
    """Smallest-first on the same lattice: its whole order and space curve in one pass."""
    lat, _, _ = profiles.timing_lattice(spark)
    return advisor.prefix_costs(lat)
