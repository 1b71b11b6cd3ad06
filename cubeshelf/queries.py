"""Registered queries over the given tables and their SQL equivalents."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .operators import answer as A
from .operators import measures as M
from .operators import sizing as Z
from .operators.chunks import ChunkGrid, chunk_sizes, split_hits
from .plans import advisor, structure
from .plans import selection as P
from .plans.lattice import build_lattice, derivation_pairs, edges, with_uniform
from .plans.spec import CubeSpec, Dimension, flat
from .sources import profiles
from .sources.tables import SALES, cube, load, star, to_size

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def r(c, n: int = 4):
    return F.round(F.col(c) if isinstance(c, str) else c, n)


# --- cubes in SQL ---------------------------------------------------------------------------

_STAR = """star as (
  select l.*, o_custkey, o_orderdate, o_orderpriority, date_trunc('month', o_orderdate)::date as o_month,
    date_trunc('quarter', o_orderdate)::date as o_quarter, year(o_orderdate)::int as o_year, c_mktsegment, s_nationkey,
    p_brand, p_type, cn.n_name as c_nation, cr.r_name as c_region, sn.n_name as s_nation, sr.r_name as s_region
  from lineitem l join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey
  join supplier on l_suppkey = s_suppkey join part on l_partkey = p_partkey
  join nation cn on c_nationkey = cn.n_nationkey join region cr on cn.n_regionkey = cr.r_regionkey
  join nation sn on s_nationkey = sn.n_nationkey join region sr on sn.n_regionkey = sr.r_regionkey)"""
_CUBES = {
    "sales": ("", "lineitem", ["l_partkey", "l_suppkey", "l_shipdate"]),
    "parts_suppliers": ("", "lineitem", ["l_partkey", "l_suppkey"]),
    "activity": ("act as (select user_id, event_type, day(ts) as d, hour(ts) as h from events)", "act", ["user_id", "event_type", "d", "h"]),
    "mail_order": (_STAR, "star", ["o_custkey", "o_orderdate", "l_partkey", "l_returnflag"]),
    "grocery": (_STAR, "star", ["o_orderdate", "c_mktsegment", "l_suppkey", "s_nationkey", "p_brand"]),
    "dept_store": (_STAR, "star", ["l_suppkey", "o_month", "l_partkey", "p_brand", "l_quantity"]),
    "dept_store6": (_STAR, "star", ["l_returnflag", "o_month", "l_partkey", "p_type", "l_suppkey", "l_discount"]),
    "tiny": (_STAR, "star", ["l_returnflag", "l_linestatus", "o_orderpriority", "c_mktsegment"]),
    "documents": ("doc as (select lang, source, least(n_chars // 1000, 10) as band, quality, toxic from documents left join labels using (doc_id))", "doc", ["lang", "source", "band", "quality", "toxic"]),
    "pages": ("pg as (select regexp_extract(url, '^([a-z]+):', 1) as scheme, regexp_extract(url, '^[a-z]+://[^/]*?([^./]+)(/|$)', 1) as suffix, least(floor(length(html) / 1000), 10)::int as band from pages)", "pg", ["scheme", "suffix", "band"]),
    "conversations": ("cv as (select role, turn, least(floor(length(text) / 100), 10)::int as band from conversations)", "cv", ["role", "turn", "band"]),
    "embeddings": ("em as (select label, embedding[1] > 0 as a, embedding[2] > 0 as b, embedding[3] > 0 as c from embeddings)", "em", ["label", "a", "b", "c"]),
    "benchmark": ("bm as (select floor(length(text) / 50)::int as band, floor(len(string_split(text, ' ')) / 10)::int as words from benchmark)", "bm", ["band", "words"]),
}


def sizes_cte(name: str) -> str:
    """CTEs that end in ``sz(view_id, size)``."""
    pre, table, dims = _CUBES[name]
    n = len(dims)
    rows = [f"select {(1 << n) - 1} as view_id, (select count(*) from {table})::bigint as size"]
    for v in range((1 << n) - 1):
        cols = [f"coalesce({c}::varchar, '<null>')" for k, c in enumerate(dims) if v >> k & 1]
        rows.append(f"select {v}, (select count(*) from (select distinct {', '.join(cols)} from {table}))::bigint" if cols else f"select 0, (select least(1, count(*)) from {table})::bigint")
    return "with " + (pre + ", " if pre else "") + "sz as materialized (" + " union all ".join(rows) + ")"


_PAIR = "(v.view_id & u.view_id) = v.view_id"


def lat_of(spark: SparkSession, sf: str, name: str) -> tuple[DataFrame, CubeSpec]:
    """The sized lattice of a cube; sizing is the only pass over its data."""
    x, spec, near = to_size(spark, sf, name)
    return with_uniform(Z.with_sizes(build_lattice(spark, spec), Z.exact_sizes(x, spec, near)), spec).persist(), spec


def picks_of(lat: DataFrame, ids: list[int]) -> DataFrame:
    return lat.where(F.col("view_id").isin(ids)).select(F.lit(1).alias("pick_no"), "view_id", "size")


def share_of_space(lat: DataFrame, share: float) -> float:
    return share * lat.where(~F.col("is_base")).agg(F.sum("size")).first()[0]


# --- lattice and sizes ------------------------------------------------------------------------


@query("sales_view_sizes", sizes_cte("sales") + " select view_id::bigint as view_id, size from sz")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    return Z.exact_sizes(df, spec)


@query("sales_cube_sizes", sizes_cte("sales") + " select view_id::bigint as view_id, size from sz")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    return Z.cube_sizes(df, spec)


_FLAT3 = CubeSpec(flat("l_partkey", "l_suppkey", "l_shipdate"))


@query("lattice_levels", "select i as view_id, bit_count(i)::int as level_no, bit_count(i)::int as n_children, i = 7 as is_base, i = 0 as is_all from generate_series(0, 7) t(i)")
def _(spark, sf):
    return build_lattice(spark, _FLAT3).select("view_id", "level_no", "n_children", "is_base", "is_all")


@query("lattice_edges", "select (i - (1 << k))::bigint as child_id, i as parent_id, k::int as dim from generate_series(0, 7) t(i), generate_series(0, 2) s(k) where (i >> k) & 1 = 1")
def _(spark, sf):
    return edges(build_lattice(spark, _FLAT3), _FLAT3)


@query("derivation_pairs", "select v as desc_id, u as anc_id from generate_series(0, 7) a(v), generate_series(0, 7) b(u) where (v & u) = v")
def _(spark, sf):
    return derivation_pairs(spark, _FLAT3)


_HIER = CubeSpec((Dimension("time", ("day", "month", "year")), Dimension("place", ("store", "region"))))


@query(
    "hierarchy_lattice",
    "select i as view_id, (case when i % 4 > 0 then 1 else 0 end + case when i // 4 > 0 then 1 else 0 end)::int as level_no, (3 - i % 4)::int as time_level, (2 - i // 4)::int as place_level from generate_series(0, 11) t(i)",
)
def _(spark, sf):
    return build_lattice(spark, _HIER).select("view_id", "level_no", F.get("levels", F.lit(0)).alias("time_level"), F.get("levels", F.lit(1)).alias("place_level"))


def _estimate_sql(ndv: str, rows: str) -> str:
    """Expected groups for combinations ``ndv``, by series where plain powers lose digits."""
    x = f"(case when n < 1e6 then {rows} * ln(1 - 1 / n) else -{rows} / n - {rows} / (2 * n * n) end)"
    return f"(select case when n <= 1 then 1.0 else (select case when abs(x) < 1e-4 then -n * (x + x * x / 2 + x * x * x / 6) else n * (1 - exp(x)) end from (select {x} as x)) end from (select {ndv} as n))"


def _profile_sql(name: str) -> str:
    rows, ndv = profiles.PROFILES[name]
    prod = " * ".join(f"(case when (i >> {k}) & 1 = 1 then {n}.0::double else 1.0::double end)" for k, n in enumerate(ndv))
    top = (1 << len(ndv)) - 1
    return f"with sz as materialized (select i as view_id, case when i = {top} then {rows}.0::double else {_estimate_sql(prod, f'{rows}.0::double')} end as size from generate_series(0, {top}) t(i))"


def _analytic_sql(name: str) -> str:
    """Estimated sizes of a named cube from its table's rows and counts of values."""
    pre, table, dims = _CUBES[name]
    top = (1 << len(dims)) - 1
    counts = ", ".join(f"count(distinct {c})::double + max(({c} is null)::int) as n{k}" for k, c in enumerate(dims))
    prod = " * ".join(f"(case when (i >> {k}) & 1 = 1 then n{k} else 1 end)" for k in range(len(dims)))
    return f"with {pre + ', ' if pre else ''}nv as materialized (select {counts}, count(*)::double as d from {table}), est as (select i as view_id, case when i = {top} then d else {_estimate_sql(prod, 'd')} end as size from nv, generate_series(0, {top}) t(i)) select view_id, round(size, 1) as size from est"


for _k, _name in (("r1", "mail_order"), ("r2", "grocery"), ("r3", "dept_store"), ("r4", "dept_store6")):

    @query(f"analytic_sizes_{_k}", _analytic_sql(_name))
    def _(spark, sf, name=_name):
        df, spec = cube(spark, sf, name)
        lat = Z.size_analytic(build_lattice(spark, spec), spec, df.count(), Z.dimension_ndv(df, [d.levels[0] for d in spec.dims]))
        return lat.select("view_id", r("size", 1).alias("size"))


def _sales_analytic(spark, sf) -> tuple[DataFrame, CubeSpec]:
    df, spec = cube(spark, sf, "sales")
    ndv = Z.dimension_ndv(df, ["l_partkey", "l_suppkey", "l_shipdate"])
    return Z.size_analytic(build_lattice(spark, spec), spec, df.count(), ndv), spec


_SALES_EST = (
    "nv as (select count(distinct l_partkey)::double as a, count(distinct l_suppkey)::double as b, count(distinct l_shipdate)::double as c, count(*)::double as d from lineitem), "
    "est as (select i as view_id, case when i = 7 then d else "
    + _estimate_sql("(case when i & 1 = 1 then a else 1 end) * (case when i & 2 = 2 then b else 1 end) * (case when i & 4 = 4 then c else 1 end)", "d")
    + " end as size from nv, generate_series(0, 7) t(i))"
)


@query("analytic_sizes_sales", f"with {_SALES_EST} select view_id, round(size, 3) as size from est")
def _(spark, sf):
    lat, _ = _sales_analytic(spark, sf)
    return lat.select("view_id", r("size", 3).alias("size"))


@query("sizing_error_sales", sizes_cte("sales") + f", {_SALES_EST} select sz.view_id::bigint as view_id, round(est.size, 3) as estimated, sz.size::double as actual, round(abs(est.size - sz.size) / sz.size, 6) as rel_error from sz join est using (view_id)")
def _(spark, sf):
    lat, spec = _sales_analytic(spark, sf)
    e = Z.sizing_error(lat, Z.exact_sizes(cube(spark, sf, "sales")[0], spec))
    return e.select("view_id", r("estimated", 3).alias("estimated"), "actual", r("rel_error", 6).alias("rel_error"))


@query("sketch_sizes_sales")
def _(spark, sf):
    return Z.sketch_sizes(*cube(spark, sf, "sales"))


@query("sketch_merge_sales")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    return Z.merge_states(Z.sketch_states(df, spec, ["l_returnflag"]), spec)


@query("sampled_sizes_sales")
def _(spark, sf):
    return Z.sampled_sizes(*cube(spark, sf, "sales"), fraction=0.2)


@query("monotone_sizes_r1", _profile_sql("R1") + f" select u.view_id, round(max(v.size), 1) as size from sz u join sz v on {_PAIR} group by u.view_id")
def _(spark, sf):
    lat, spec = profiles.catalog_profile(spark, "R1")
    return Z.monotone_sizes(lat, spec).select("view_id", r("size", 1).alias("size"))


for _name in ("documents", "pages", "conversations", "embeddings", "benchmark", "activity", "tiny", "mail_order"):

    @query(f"{_name}_cube", sizes_cte(_name) + " select view_id::bigint as view_id, size from sz")
    def _(spark, sf, name=_name):
        return Z.exact_sizes(*to_size(spark, sf, name))


# --- measures -------------------------------------------------------------------------------

_THREE = [0, 1, 2]  # ALL, P and S are picked
_COST = f""", cost as (
  select v.view_id, min(case when u.view_id in (0, 1, 2, 7) then u.size end) as cost,
    arg_min(u.view_id, (u.size, u.view_id)) filter (where u.view_id in (0, 1, 2, 7)) as source_id
  from sz v join sz u on {_PAIR} group by v.view_id)"""
_SALES_COST = sizes_cte("sales") + _COST


@query("best_source_sales", _SALES_COST + " select view_id::bigint as view_id, source_id::bigint as source_id, cost::double as cost from cost")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.best_source(lat, spec, picks_of(lat, _THREE))


@query("aqc_sales", _SALES_COST + " select round(sum(cost / 8.0), 4) as aqc from cost")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.average_query_cost(lat, spec, picks_of(lat, _THREE)).select(r("aqc").alias("aqc"))


_BENEFIT = f", ben as (select u.view_id, u.size, sum(greatest(0, cost.cost - u.size))::double as benefit, sum(greatest(0, cost.cost - u.size) * w.p) as weighted from sz u join sz v on {_PAIR} join cost on cost.view_id = v.view_id join w on w.view_id = v.view_id where u.view_id not in (0, 1, 2, 7) group by u.view_id, u.size)"
_W = ", w as (select view_id, case when view_id = 4 then 0.5 else 0.5 / 7 end as p from sz)"


@query("benefit_sales", _SALES_COST + _W + _BENEFIT + " select view_id::bigint as view_id, benefit from ben")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.marginal_benefit(lat, spec, picks_of(lat, _THREE))


@query("density_sales", _SALES_COST + _W + _BENEFIT + " select view_id::bigint as view_id, benefit, round(benefit / size, 6) as density from ben")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.benefit_density(lat, spec, picks_of(lat, _THREE)).select("view_id", "benefit", r("density", 6).alias("density"))


def popular_time(lat: DataFrame) -> DataFrame:
    return lat.withColumn("p", F.when(F.col("view_id") == 4, 0.5).otherwise(0.5 / 7))


@query("weighted_density_sales", _SALES_COST + _W + _BENEFIT + " select view_id::bigint as view_id, round(weighted, 4) as benefit, round(weighted / size, 6) as density from ben")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    d = M.benefit_density(popular_time(lat), spec, picks_of(lat, _THREE), weighted=True)
    return d.select("view_id", r("benefit").alias("benefit"), r("density", 6).alias("density"))


@query("set_benefit_sales", _SALES_COST + " select sum((select size from sz where view_id = 7) - cost)::double as total_benefit from cost")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.set_benefit(lat, spec, picks_of(lat, _THREE))


@query("space_report_sales", sizes_cte("sales") + " select 3::bigint as n_picks, sum(size) filter (where view_id < 3)::double as space_used, sum(size) filter (where view_id < 7)::double as cube_size, round(sum(size) filter (where view_id < 3) / sum(size) filter (where view_id < 7), 8) as share_of_cube, 0.375::double as share_of_views from sz")
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    return M.space_report(lat, picks_of(lat, _THREE)).withColumn("share_of_cube", r("share_of_cube", 8))


@query(
    "level_density_table",
    "with lv as (select i::int as level_no, case i when 0 then 1.0 else 2.0 + i end as ratio from generate_series(0, 3) t(i)), s as (select level_no, exp(sum(ln(ratio)) over (order by level_no)) as size from lv) "
    "select level_no, round(size, 6) as size, round(power(2, level_no) * (1e6 - size) / size, 4) as density, round(power(2, level_no) * 1e6 / size, 4) as bound from s",
)
def _(spark, sf):
    t = M.level_density_table(spark, 4, 1.0, [3.0, 4.0, 5.0], 1e6)
    return t.select("level_no", r("size", 6).alias("size"), r("density").alias("density"), r("bound").alias("bound"))


@query("bound_examples", sizes_cte("sales") + ", x as (select view_id, size / (select sum(size) from sz where view_id < 7)::double as f from sz where view_id < 7) select view_id::bigint as view_id, round(f, 6) as f, round(greatest(0, 0.63 - f), 5)::double as floor from x")
def _(spark, sf):
    """The bound that each view would leave as the largest one, in the space of the whole cube."""
    df, spec = cube(spark, sf, "sales")
    sizes = {x["view_id"]: x["size"] for x in Z.exact_sizes(df, spec).where("view_id < 7").collect()}  # a row a view
    rows = [(v, n / sum(sizes.values()), M.guarantee(n / sum(sizes.values()))) for v, n in sizes.items()]
    return spark.createDataFrame(rows, "view_id long, f double, floor double").select("view_id", r("f", 6).alias("f"), r("floor", 5).alias("floor"))


# --- selection --------------------------------------------------------------------------------

_SMALL = "row_number() over (order by size, bit_count(view_id), view_id)"
_RUN = "sum(size) over (order by size, bit_count(view_id), view_id rows unbounded preceding)"


def _smallest_sql(name: str, share: float) -> str:
    top = (1 << len(_CUBES[name][2])) - 1
    return (
        sizes_cte(name)
        + f", b as (select {share} * sum(size) as space from sz where view_id < {top}), run as (select {_SMALL} as pick_no, view_id, size, {_RUN} as used from sz where view_id < {top})"
        + " select pick_no::int as pick_no, view_id::bigint as view_id, size::double as size, round(space - used, 3)::double as space_left from run, b where used < space"
    )


_NAMED = {"sales": "sales", "r1": "mail_order", "r2": "grocery", "r3": "dept_store", "r4": "dept_store6"}
for _k, _name in _NAMED.items():

    @query(f"pick_smallest_{_k}", _smallest_sql(_name, 0.3))
    def _(spark, sf, name=_name):
        lat, _ = lat_of(spark, sf, name)
        return P.pick_smallest(lat, share_of_space(lat, 0.3)).withColumn("space_left", r("space_left", 3))


@query(
    "pick_weighted_sales",
    sizes_cte("sales") + _W + ", x as (select sz.view_id, size, size / p as k from sz join w using (view_id) where sz.view_id < 7), run as (select row_number() over o as pick_no, view_id, size, sum(size) over (o rows unbounded preceding) as used from x window o as (order by k, size, bit_count(view_id), view_id))"
    " select pick_no::int as pick_no, view_id::bigint as view_id, size::double as size, (100000 - used)::double as space_left from run where used < 100000",
)
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    return P.pick_smallest_weighted(popular_time(lat), 100_000.0)


def density_rounds(start: str, top: int, rounds: int, weight: str = "1") -> str:
    """Unrolled greedy, one pick a CTE, after CTEs ``start`` that end in ``sz(view_id, size)``.

    Carries (view_id, size, cost, gone, wt) from pick to pick; ends in
    ``got(pick_no, view_id, size, benefit)`` of the full order.
    """
    sql = start + f", s0 as materialized (select view_id, size, (select size from sz where view_id = {top}) as cost, view_id = {top} as gone, ({weight})::double as wt from sz)"
    for k in range(rounds):
        sql += (
            f", p{k} as materialized (select u.view_id, u.size, sum(greatest(0, v.cost - u.size) * v.wt)::double as benefit from s{k} u join s{k} v on {_PAIR}"
            f" where not u.gone group by u.view_id, u.size order by sum(greatest(0, v.cost - u.size) * v.wt)::double / u.size desc, u.size, bit_count(u.view_id), u.view_id limit 1)"
            f", s{k + 1} as materialized (select s.view_id, s.size, case when (s.view_id & p.view_id) = s.view_id then least(s.cost, p.size) else s.cost end as cost, s.gone or s.view_id = p.view_id as gone, s.wt from s{k} s, p{k} p)"
        )
    return sql + ", got as (" + " union all ".join(f"select {k + 1} as pick_no, * from p{k}" for k in range(rounds)) + ")"


def _density_rounds(name: str, rounds: int) -> str:
    return density_rounds(sizes_cte(name), (1 << len(_CUBES[name][2])) - 1, rounds)


for _k, _name, _n in (("sales", "sales", 7), ("r1", "mail_order", 15), ("r2", "grocery", 31), ("r3", "dept_store", 31), ("r4", "dept_store6", 63)):

    @query(
        f"pick_density_{_k}",
        _density_rounds(_name, _n) + f", b as (select 0.6 * sum(size) as space from sz where view_id < {(1 << len(_CUBES[_name][2])) - 1}), run as (select *, sum(size) over (order by pick_no) as used from got)"
        " select pick_no::int as pick_no, view_id::bigint as view_id, size::double as size, round(space - used, 3)::double as space_left, benefit, round(benefit / size, 6) as density from run, b where used < space",
    )
    def _(spark, sf, name=_name):
        lat, spec = lat_of(spark, sf, name)
        p = P.pick_density(lat, spec, share_of_space(lat, 0.6))
        return p.select("pick_no", "view_id", "size", r("space_left", 3).alias("space_left"), "benefit", r("density", 6).alias("density"))


def _optimum_sql(name: str, share: float) -> str:
    n = len(_CUBES[name][2])
    top = (1 << n) - 1
    return (
        sizes_cte(name)
        + f", b as (select {share} * sum(size) as space, max(size) filter (where view_id = {top}) as d from sz where view_id < {top} or view_id = {top})"
        + f", bb as (select {share} * sum(size) as space from sz where view_id < {top})"
        + f", fit as materialized (select s.i as subset, sum(size) as used from generate_series(0, {(1 << top) - 1}) s(i) left join sz on sz.view_id < {top} and (s.i >> sz.view_id) & 1 = 1 group by s.i having coalesce(sum(size), 0) <= (select space from bb))"
        + f", c as (select subset, any_value(used) as used, v.view_id, least((select d from b), coalesce(min(u.size), (select d from b))) as cost from fit cross join sz v left join sz u on u.view_id < {top} and (subset >> u.view_id) & 1 = 1 and {_PAIR} group by subset, v.view_id)"
        + f", a as (select subset, coalesce(any_value(used), 0) as used, sum(cost) / {float(top + 1)} as aqc from c group by subset)"
        + " select subset, used::double as used, round(aqc, 4) as aqc, round((select d from b) - aqc, 4) as benefit from a order by a.aqc, a.used, subset limit 1"
    )


for _k, _name in (("sales", "sales"), ("events", "activity")):

    @query(f"pick_optimal_{_k}", _optimum_sql(_name, 0.25))
    def _(spark, sf, name=_name):
        lat, spec = lat_of(spark, sf, name)
        return P.pick_exhaustive(lat, spec, share_of_space(lat, 0.25)).select("subset", "used", r("aqc").alias("aqc"), r("benefit").alias("benefit"))


_CH = {3: 16, 5: 16, 6: 16, 1: 4, 2: 4, 4: 4, 0: 1}


def _chunked_sql(order: str) -> str:
    """Whole picks by an order, then chunks of the best view left; each picked view costs itself."""
    cond = "u.view_id not in (select view_id from whole)"
    return (
        f", whole as (select view_id, size, used from ordered where used < 30000), lefts as (select 30000 - coalesce(max(used), 0) as space_left from whole)"
        f", cost as (select v.view_id, min(u.size) as cost, arg_min(u.view_id, u.size) as source_id from sz v join sz u on {_PAIR} where u.view_id = 7 or u.view_id in (select view_id from whole) group by v.view_id)"
        f", best as (select u.view_id, u.size from sz u join sz v on {_PAIR} join cost c on c.view_id = v.view_id where u.view_id < 7 and {cond} group by u.view_id, u.size order by sum(greatest(0, c.cost - u.size))::double / u.size desc, u.size, bit_count(u.view_id), u.view_id limit 1)"
        ", part as (select best.view_id, best.size, case bit_count(best.view_id) when 2 then 16 when 1 then 4 else 1 end as n from best)"
        ", k as (select view_id, size, n, least(n, floor(space_left / (size / n::double))) as k from part, lefts)"
        ", aq as (select sum(cost - case when (cost.view_id & k.view_id) = cost.view_id and (k.view_id & source_id) = k.view_id and source_id <> k.view_id then k.k / k.n * greatest(0, cost - k.size) else 0 end) / 8 as aqc from cost, k)"
        " select (select count(*) from whole)::bigint as n_whole, k.view_id::bigint as part_view, k.k::bigint as chunks, round(aqc, 4) as aqc from k, aq"
    )


@query("pick_smallest_chunked_sales", sizes_cte("sales") + f", ordered as (select view_id, size, {_RUN} as used from sz where view_id < 7)" + _chunked_sql("smallest"))
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    p, aqc = P.pick_smallest_chunked(lat, spec, 30_000.0, _CH, show_unfilled=True)
    return _filled_summary(p, aqc)


@query("pick_density_chunked_sales", _density_rounds("sales", 7) + ", ordered as (select view_id, size, sum(size) over (order by pick_no) as used from got)" + _chunked_sql("density"))
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    p, aqc = P.pick_density_chunked(lat, spec, 30_000.0, _CH, show_unfilled=True)
    return _filled_summary(p, aqc)


def _filled_summary(p: DataFrame, aqc: float) -> DataFrame:
    got = p.agg(F.sum(F.col("chunks").isNull().cast("long")).alias("n_whole"), F.max(F.when(F.col("chunks").isNotNull(), F.col("view_id"))).alias("part_view"), F.max("chunks").alias("chunks"))
    # where every view is whole there is none to fill
    return got.where("part_view is not null").withColumn("aqc", F.round(F.lit(aqc), 4))


# --- curves -----------------------------------------------------------------------------------

_BUDGETS = [10.0**k * m for k in range(1, 6) for m in (1, 2, 5)]


def _budget_sql() -> str:
    return "bud as (select * from (values " + ", ".join(f"({b}::double)" for b in _BUDGETS) + ") t(space))"


def _prefix_sql(name: str) -> str:
    """AQC of each prefix of the smallest-first order by the general definition."""
    top = (1 << len(_CUBES[name][2])) - 1
    return (
        sizes_cte(name)
        + f", {_budget_sql()}, run as materialized (select {_SMALL} as pick_no, view_id, size, {_RUN} as used from sz where view_id < {top})"
        + f", n as (select space, count(pick_no) as picks from bud left join run on used < space group by space)"
        + f", cost as (select n.space, n.picks, v.view_id, coalesce(min(run.size), (select size from sz where view_id = {top})) as cost from n cross join sz v left join run on run.pick_no <= n.picks and (v.view_id & run.view_id) = v.view_id group by all)"
        + f", curve as (select space, picks, sum(cost) / {float(top + 1)} as aqc from cost group by space, picks)"
    )


for _k, _name in (("sales", "sales"), ("r1", "mail_order"), ("r2", "grocery"), ("r3", "dept_store"), ("r4", "dept_store6")):

    @query(f"curve_smallest_{_k}", _prefix_sql(_name) + " select space, picks::int as picks, round(aqc, 4) as aqc from curve")
    def _(spark, sf, name=_name):
        lat, spec = lat_of(spark, sf, name)
        budgets = spark.createDataFrame([(b,) for b in _BUDGETS], "space double")
        return advisor.prefix_curve(lat, budgets).select("space", "picks", r("aqc").alias("aqc"))


@query("curve_slope_sales", _prefix_sql("sales") + " select space, picks::int as picks, round(aqc, 4) as aqc, round((aqc - lag(aqc) over (order by space)) / (space - lag(space) over (order by space)), 6) as slope from curve")
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    c = advisor.prefix_curve(lat, spark.createDataFrame([(b,) for b in _BUDGETS], "space double"))
    return M.curve_slope(c).select("space", "picks", r("aqc").alias("aqc"), r("slope", 6).alias("slope"))


@query("diminishing_point_sales", _prefix_sql("sales") + ", s as (select space, aqc, (aqc - lag(aqc) over (order by space)) / (space - lag(space) over (order by space)) as slope from curve) select space, round(aqc, 4) as aqc, round(slope, 6) as slope from s where -slope < 1.0 order by space limit 1")
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    c = advisor.prefix_curve(lat, spark.createDataFrame([(b,) for b in _BUDGETS], "space double"))
    return M.diminishing_point(c, 1.0).select("space", r("aqc").alias("aqc"), r("slope", 6).alias("slope"))


@query(
    "curve_density_r1",
    _density_rounds("mail_order", 15)
    + f", {_budget_sql()}, run as (select pick_no, view_id, size, sum(size) over (order by pick_no) as used from got), n as (select space, (select count(*) from run r1 where not exists (select 1 from run r2 where r2.pick_no <= r1.pick_no and r2.used >= space)) as picks from bud)"
    + ", cost as (select n.space, n.picks, v.view_id, coalesce(min(run.size), (select size from sz where view_id = 15)) as cost from n cross join sz v left join run on run.pick_no <= n.picks and (v.view_id & run.view_id) = v.view_id group by all)"
    + " select space, picks::int as picks, round(sum(cost) / 16, 4) as aqc from cost group by space, picks",
)
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "mail_order")
    return advisor.space_curve(lat, spec, "density", _BUDGETS).select("space", "picks", r("aqc").alias("aqc"))


def _quarters(spec: CubeSpec) -> dict[int, int]:
    return {v: 4 ** bin(v).count("1") for v in range(spec.n_views)}


for _k, _name in (("r1", "mail_order"), ("r2", "grocery"), ("r3", "dept_store"), ("r4", "dept_store6")):

    @query(f"curves_{_k}")
    def _(spark, sf, name=_name):
        """All four algorithms over one set of budgets."""
        lat, spec = lat_of(spark, sf, name)
        budgets, out = advisor.log_budgets(lat, 40), None
        for algo in ("smallest", "density", "smallest_chunked", "density_chunked"):
            c = advisor.space_curve(lat, spec, algo, budgets, _quarters(spec))
            out = c if out is None else out.unionByName(c)
        return out


@query("curves_profiles")
def _(spark, sf):
    """The published profiles, sized by estimate: all algorithms and budgets."""
    out = None
    for name in profiles.PROFILES:
        lat, spec = profiles.catalog_profile(spark, name)
        budgets = advisor.log_budgets(lat, 60)
        for algo in ("smallest", "density", "smallest_chunked", "density_chunked"):
            c = advisor.space_curve(lat, spec, algo, budgets, _quarters(spec)).withColumn("profile", F.lit(name))
            out = c if out is None else out.unionByName(c)
    return out


@query("relerr_r4")
def _(spark, sf):
    lat, spec = profiles.catalog_profile(spark, "R4")
    b = advisor.log_budgets(lat, 100)
    return M.relative_error(advisor.space_curve(lat, spec, "smallest_chunked", b, _quarters(spec)), advisor.space_curve(lat, spec, "density", b))


def _synthetic_values(offset: float) -> str:
    lv = {}
    for v in range(16):
        size = 1.2e6
        for k in range(4, bin(v).count("1"), -1):
            size *= min(1.0, 1.0 / (1 + k) + offset)
        lv[v] = 1.2e6 if v == 15 else 1.0 if v == 0 else size * (1 - 0.01 * sum(j + 1 for j in range(4) if not v >> j & 1))
    return ", ".join(f"({v}, {s!r}::double)" for v, s in lv.items())


_SYN_BUDGETS = [1e4, 5e4, 2e5, 1e6, 4e6]
for _o in (0, 10, 20, 30, 50, 70):

    @query(
        f"relerr_synthetic_{_o}",
        f"with sz as materialized (select * from (values {_synthetic_values(_o / 100)}) t(view_id, size)), bud as (select * from (values {', '.join(f'({b}::double)' for b in _SYN_BUDGETS)}) t(space))"
        ", sub as materialized (select s.i as subset, coalesce(sum(size), 0) as used from generate_series(0, 32767) s(i) left join sz on view_id < 15 and (s.i >> view_id) & 1 = 1 group by s.i)"
        f", c as (select subset, v.view_id, coalesce(min(u.size), 1.2e6) as cost from sub cross join sz v left join sz u on u.view_id < 15 and (subset >> u.view_id) & 1 = 1 and {_PAIR} group by subset, v.view_id)"
        ", a as materialized (select subset, sum(cost) / 16 as aqc from c group by subset)"
        ", opt as (select space, min(aqc) as aqc from bud join sub on used <= space join a using (subset) group by space)"
        f", run as materialized (select {_SMALL} as pick_no, view_id, size, {_RUN} as used from sz where view_id < 15), n as (select space, count(pick_no) as picks from bud left join run on used < space group by space)"
        ", cost as (select n.space, v.view_id, coalesce(min(run.size), 1.2e6) as cost from n cross join sz v left join run on run.pick_no <= n.picks and (v.view_id & run.view_id) = v.view_id group by n.space, v.view_id)"
        ", sm as (select space, sum(cost) / 16 as aqc from cost group by space)"
        " select space, round((sm.aqc - opt.aqc) / opt.aqc, 6) as rel_error from sm join opt using (space)",
    )
    def _(spark, sf, offset=_o / 100):
        """Smallest-first against the exhaustive optimum."""
        lat, spec = profiles.synthetic_lattice(spark, offset)
        e = M.relative_error(advisor.space_curve(lat, spec, "smallest", _SYN_BUDGETS), P.optimum_curve(lat, spec, _SYN_BUDGETS))
        return e.select("space", r("rel_error", 6).alias("rel_error"))

    @query(f"ablation_{_o}")
    def _(spark, sf, offset=_o / 100):
        """Each algorithm's relative error against the optimum over many budgets."""
        lat, spec = profiles.synthetic_lattice(spark, offset)
        b, out = advisor.log_budgets(lat, 60), None
        best = P.optimum_curve(lat, spec, b).persist()
        for algo in ("smallest", "density", "smallest_chunked", "density_chunked"):
            e = M.relative_error(advisor.space_curve(lat, spec, algo, b, {v: 4 ** bin(v).count("1") for v in range(16)}), best).withColumn("algorithm", F.lit(algo))
            out = e if out is None else out.unionByName(e)
        return out


@query("timing_smallest")
def _(spark, sf):
    """The hierarchic timing lattice: smallest-first picks within its space."""
    lat, _, space = profiles.timing_lattice(spark)
    return P.pick_smallest(lat, space)


@query("timing_density_first_pick")
def _(spark, sf):
    """One pick of the greedy on 46,656 views."""
    lat, spec, space = profiles.timing_lattice(spark)
    rows = P.density_order(P.Grid.of(lat, spec), space, most=1)
    return spark.createDataFrame([(int(v), float(b), float(d)) for v, b, d, _ in rows], "view_id long, benefit double, density double")


# --- structure --------------------------------------------------------------------------------


def _sr_sql(name: str, tol: float = 0.0) -> str:
    n = len(_CUBES[name][2])
    top = (1 << n) - 1
    return (
        sizes_cte(name)
        + f", e as (select v.size as sv, w.size as sw, bit_count(w.view_id) as k from sz w join sz v on (v.view_id & w.view_id) = v.view_id and bit_count(v.view_id) = bit_count(w.view_id) - 1 where w.view_id < {top} and w.size < (select size from sz where view_id = {top}) * (1 - {tol}))"
        + " select count(*)::bigint as n_edges, count(*) filter (where sv / sw::double > 1 / (1 + k::double))::bigint as n_violations, count(*) filter (where sv / sw::double > 1 / (1 + k::double)) = 0 as is_sr from e"
    )


for _k, _name in _NAMED.items():

    @query(f"sr_check_{_k}", _sr_sql(_name))
    def _(spark, sf, name=_name):
        lat, spec = lat_of(spark, sf, name)
        return structure.check_size_restricted(lat, spec)


_EDGES = "(v.view_id & u.view_id) = v.view_id and bit_count(v.view_id) = bit_count(u.view_id) - 1 and u.view_id < 7 and u.size < (select size from sz where view_id = 7)"


@query(
    "sr_check_weighted_sales",
    sizes_cte("sales") + _W + f", e as (select (v.size / wv.p) / (u.size / wu.p) as ratio, bit_count(u.view_id) as k from sz u join sz v on {_EDGES} join w wu on wu.view_id = u.view_id join w wv on wv.view_id = v.view_id)"
    " select count(*)::bigint as n_edges, count(*) filter (where ratio > 1 / (1 + k::double))::bigint as n_violations, count(*) filter (where ratio > 1 / (1 + k::double)) = 0 as is_sr from e",
)
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return structure.check_size_restricted(popular_time(lat), spec, weighted=True)


@query(
    "sr_edges_uncertain_sales",
    sizes_cte("sales") + f", e as (select v.view_id::bigint as child_id, u.view_id::bigint as parent_id, bit_count(u.view_id)::int as k, v.size / u.size::double as ratio from sz u join sz v on {_EDGES})"
    " select child_id, parent_id, k, round(ratio, 6) as ratio, case when ratio * 1.05 / 0.95 <= 1 / (1 + k::double) then 'pass' when ratio * 0.95 / 1.05 > 1 / (1 + k::double) then 'fail' else 'unknown' end as verdict from e",
)
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return structure.restriction_edges(lat, spec, size_error=0.05).withColumn("ratio", r("ratio", 6))


@query("prune_saturated_sales", sizes_cte("sales") + " select view_id::bigint as view_id, size::double as size from sz where view_id = 7 or size < (select size from sz where view_id = 7) * 0.95")
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    return structure.prune_saturated(lat, 0.05).select("view_id", "size")


@query("collapse_equal_r2", sizes_cte("grocery") + " select view_id::bigint as view_id, size::double as size from sz v where not exists (select 1 from sz w where (v.view_id & w.view_id) = v.view_id and bit_count(w.view_id) = bit_count(v.view_id) + 1 and w.size = v.size)")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "grocery")
    return structure.collapse_equal(lat, spec).select("view_id", "size")


@query("frontier_sales", "select v::bigint as view_id from generate_series(0, 6) t(v) where v not in (0, 1, 2) and not exists (select 1 from generate_series(0, 6) s(c) where (c & v) = c and bit_count(c) = bit_count(v) - 1 and c not in (0, 1, 2))")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return structure.frontier(lat, spec, picks_of(lat, _THREE))


@query("self_or_base_sales", _SALES_COST + " select view_id::bigint as view_id, source_id::bigint as source_id, cost::double as cost from cost where source_id <> view_id and source_id <> 7")
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return structure.self_or_base(lat, spec, picks_of(lat, _THREE))


def _guarantee_sql(spaces: tuple[float, ...]) -> str:
    floor = lambda f: f"case when {f} < 0.63 then round(0.63 - {f}, 6)::double end"
    return (
        _sr_sql("sales").replace(" select count(*)::bigint as n_edges", ", sr as (select count(*)::bigint as n_edges", 1)
        + f"), x as (select space, max(size) / space as f, 2000 / space as g from sz, (values {', '.join(f'({b}::double)' for b in spaces)}) t(space) where view_id < 7 group by space)"
        + f" select space, round(f, 6)::double as f, {floor('f')} as density_floor, case when is_sr then {floor('f')} end as smallest_floor, round(g, 6)::double as f_chunk, case when is_sr then {floor('g')} end as filled_floor from x, sr"
    )


def _guarantees(spark, sf, spaces: tuple[float, ...]) -> DataFrame:
    lat, spec = lat_of(spark, sf, "sales")
    rows = []
    for b in spaces:
        g = structure.guarantee_report(lat, spec, b, chunk=2_000.0)
        rows.append((b, *[None if g[k] is None else round(g[k], 6) for k in ("f", "density_floor", "smallest_floor", "f_chunk", "filled_floor")]))
    return spark.createDataFrame(rows, "space double, f double, density_floor double, smallest_floor double, f_chunk double, filled_floor double")


@query("guarantee_sales", _guarantee_sql((60_000.0, 120_000.0, 240_000.0)))
def _(spark, sf):
    """The largest view counts, whether it fits or not; too large a one leaves no bound."""
    return _guarantees(spark, sf, (60_000.0, 120_000.0, 240_000.0))


@query("guarantee_small_space", _guarantee_sql((5_000.0,)))
def _(spark, sf):
    return _guarantees(spark, sf, (5_000.0,))


@query("recommendations")
def _(spark, sf):
    rows = []
    for name in ("sales", "tiny"):
        lat, spec = lat_of(spark, sf, name)
        for chunks in (False, True):
            for bound in (False, True):
                rec = advisor.recommend_algorithm(lat, spec, chunks, bound, not bound, space=120_000.0, chunk=2_000.0)
                rows.append((name, chunks, bound, rec["algorithm"], rec["bound"]))
    return spark.createDataFrame(rows, "cube string, has_chunks boolean, needs_bound boolean, algorithm string, bound double")


# --- chunks -----------------------------------------------------------------------------------


def grid44(spark: SparkSession) -> ChunkGrid:
    return ChunkGrid.explicit(CubeSpec(flat("P", "S")), {"P": [1, 2, 3], "S": [1, 2, 3]})


def sales_grid(spark, sf) -> tuple[DataFrame, CubeSpec, ChunkGrid]:
    df, spec = cube(spark, sf, "sales")
    return df, spec, ChunkGrid.fit(df, spec, {"l_partkey": 4, "l_suppkey": 4})


_GRID = "pr as (select l_partkey, ntile(4) over (order by l_partkey) - 1 as a from (select distinct l_partkey from lineitem)), sr as (select l_suppkey, ntile(4) over (order by l_suppkey) - 1 as b from (select distinct l_suppkey from lineitem))"


_HELD = f"{_GRID}, held as (select distinct a, b from lineitem join pr using (l_partkey) join sr using (l_suppkey))"


def held_chunks(spark, sf) -> tuple[ChunkGrid, DataFrame]:
    """The grid of parts and suppliers, and the chunks in which lineitem has rows."""
    df, _, g = sales_grid(spark, sf)
    return g, g.with_chunks(df.select("l_partkey", "l_suppkey"), ["l_partkey", "l_suppkey"]).select("chunk_no").distinct()


@query("chunk_map_4x4", f"with {_HELD} select a + 4 * b as anc_chunk, a::bigint as desc_chunk, 'P' as view from held union all select a + 4 * b, b, 'S' from held union all select a + 4 * b, 0, 'ALL' from held")
def _(spark, sf):
    """Chunks of the coarser views that each chunk with rows is part of."""
    (g, held), out = held_chunks(spark, sf), None
    held = held.select(F.col("chunk_no").alias("anc_chunk")).persist()  # a row a chunk
    for name, cols in (("P", ["l_partkey"]), ("S", ["l_suppkey"]), ("ALL", [])):
        m = g.chunk_map(spark, ["l_partkey", "l_suppkey"], cols).join(held, "anc_chunk", "left_semi").withColumn("view", F.lit(name))
        out = m if out is None else out.unionByName(m)
    return out


@query("chunk_sizes_ps", f"with {_GRID} select a + 4 * b as chunk_no, count(distinct (l_partkey, l_suppkey))::bigint as size from lineitem join pr using (l_partkey) join sr using (l_suppkey) group by 1")
def _(spark, sf):
    df, spec, g = sales_grid(spark, sf)
    view = A.aggregate(df, ["l_partkey", "l_suppkey"], SALES)
    return chunk_sizes(g.with_chunks(view, ["l_partkey", "l_suppkey"]))


@query(
    "chunk_density_sales",
    _SALES_COST + f" select u.view_id::bigint as view_id, round(sum(case when (u.view_id & c.source_id) = u.view_id and c.source_id <> u.view_id then greatest(0, c.cost - u.size) else 0 end)::double / u.size, 6) as chunk_density from sz u join sz v on {_PAIR} join cost c on c.view_id = v.view_id where u.view_id not in (0, 1, 2, 7) group by u.view_id, u.size",
)
def _(spark, sf):
    lat, spec = lat_of(spark, sf, "sales")
    return M.chunk_density(lat, spec, picks_of(lat, _THREE)).select("view_id", r("chunk_density", 6).alias("chunk_density"))


@query("chunk_hits_misses", f"with {_HELD} select a + 4 * b as chunk_no, a + 4 * b in (1, 2, 5) as stored from held where a in (1, 2)")
def _(spark, sf):
    """Of the chunks with rows that two ranges of parts ask for: which are stored and which missing."""
    g, held = held_chunks(spark, sf)
    wanted = g.chunks_for(spark, ["l_partkey", "l_suppkey"], {"l_partkey": [1, 2]}).join(held, "chunk_no", "left_semi").persist()
    hit, miss = split_hits(wanted, spark.createDataFrame([(1,), (2,), (5,)], "chunk_no long"))
    return hit.withColumn("stored", F.lit(True)).unionByName(miss.withColumn("stored", F.lit(False)))


# --- answers ----------------------------------------------------------------------------------

_SUMS = "sum(l_extendedprice::decimal(18,4))::double as revenue, count(*)::bigint as n_rows, max(l_quantity) as top_qty, min(l_quantity) as low_qty"


def _out(df: DataFrame, *columns: str) -> DataFrame:
    return df.select(*columns, F.col("revenue").cast("double").alias("revenue"), "n_rows", "top_qty", "low_qty")


@query("answer_p_from_ps", f"select l_partkey, {_SUMS} from lineitem group by l_partkey")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    ps = A.aggregate(df, ["l_partkey", "l_suppkey"], SALES)
    return _out(A.finish(A.roll_up(ps, ["l_partkey"], SALES), ["l_partkey"], SALES), "l_partkey")


@query("answer_filtered", f"select l_suppkey, {_SUMS} from lineitem where l_partkey between 10 and 500 group by l_suppkey")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    ps = A.aggregate(df, ["l_partkey", "l_suppkey"], SALES).where("l_partkey between 10 and 500")
    return _out(A.finish(A.roll_up(ps, ["l_suppkey"], SALES), ["l_suppkey"], SALES), "l_suppkey")


@query("answer_average", "select l_suppkey, round(sum(l_extendedprice::decimal(18,4))::double / count(*), 4) as avg_price from lineitem group by l_suppkey")
def _(spark, sf):
    df, spec = cube(spark, sf, "sales")
    ps = A.aggregate(df, ["l_partkey", "l_suppkey"], SALES)
    return A.finish(A.roll_up(ps, ["l_suppkey"], SALES), ["l_suppkey"], SALES).select("l_suppkey", F.round(F.col("avg_price").cast("double"), 4).alias("avg_price"))


def _mixed(spark, sf, columns: list[str]) -> DataFrame:
    df, spec, g = sales_grid(spark, sf)
    view = ["l_partkey", "l_suppkey"]
    stored = g.with_chunks(A.aggregate(df, view, SALES), view)
    return A.answer_mixed(df, spec, g, view, stored, [0, 3, 5, 10], columns)


@query("answer_mixed_all", f"select {_SUMS} from lineitem")
def _(spark, sf):
    return _out(_mixed(spark, sf, []))


@query("answer_mixed_p", f"select l_partkey, {_SUMS} from lineitem group by l_partkey")
def _(spark, sf):
    return _out(_mixed(spark, sf, ["l_partkey"]), "l_partkey")


@query("fill_missing_chunks", f"with {_GRID} select l_partkey, l_suppkey, a + 4 * b as chunk_no, count(*)::bigint as n_rows from lineitem join pr using (l_partkey) join sr using (l_suppkey) where a + 4 * b in (2, 7) group by all")
def _(spark, sf):
    df, spec, g = sales_grid(spark, sf)
    miss = spark.createDataFrame([(2,), (7,)], "chunk_no long")
    return A.fill_missing(df, spec, g, ["l_partkey", "l_suppkey"], miss).select("l_partkey", "l_suppkey", "chunk_no", "n_rows")


@query("hierarchy_rollup", f"with {_STAR} select s_region, o_year, sum(l_extendedprice::decimal(18,4))::double as revenue, count(*)::bigint as n_rows from star group by all")
def _(spark, sf):
    """Region and year from nation and month."""
    df, spec = cube(spark, sf, "star_hier")
    fine = A.aggregate(df, ["s_nation", "s_region", "o_month", "o_quarter", "o_year"], spec.measures)
    out = A.finish(A.roll_up(fine, ["s_region", "o_year"], spec.measures), ["s_region", "o_year"], spec.measures)
    return out.withColumn("revenue", F.col("revenue").cast("double"))


@query("star_cube_q", f"with {_STAR} select c_region, p_brand, sum(l_extendedprice::decimal(18,4))::double as revenue, count(*)::bigint as n_rows from star where o_year = 1995 group by all")
def _(spark, sf):
    df, spec = cube(spark, sf, "star_hier")
    x = A.finish(A.aggregate(df.where("o_year = 1995"), ["c_region", "p_brand"], spec.measures), ["c_region", "p_brand"], spec.measures)
    return x.withColumn("revenue", F.col("revenue").cast("double"))


@query("region_year_cube", f"with {_STAR} select coalesce(c_region, '') as c_region, coalesce(o_year, 0)::int as o_year, grouping(c_region, o_year)::bigint as gid, count(*)::bigint as n_rows from star group by grouping sets ((c_region, o_year), (c_region), ())")
def _(spark, sf):
    x = star(spark, sf).rollup("c_region", "o_year").agg(F.grouping_id().alias("gid"), F.count("*").alias("n_rows"))
    return x.select(F.coalesce("c_region", F.lit("")).alias("c_region"), F.coalesce("o_year", F.lit(0)).alias("o_year"), "gid", "n_rows")


# --- joins, windows, sets, scalars ------------------------------------------------------------


@query("join_star_broadcast", "select n_name, count(*)::bigint as n from supplier join nation on s_nationkey = n_nationkey group by n_name")
def _(spark, sf):
    n = load(spark, sf, "nation")
    return load(spark, sf, "supplier").join(F.broadcast(n), F.col("s_nationkey") == n.n_nationkey).groupBy("n_name").agg(F.count("*").alias("n"))


@query("join_sort_merge", "select o_orderpriority, count(*)::bigint as n, sum(l_quantity::decimal(18,2))::double as qty from lineitem join orders on l_orderkey = o_orderkey group by 1")
def _(spark, sf):
    o = load(spark, sf, "orders").hint("merge")
    x = load(spark, sf, "lineitem").join(o, F.col("l_orderkey") == o.o_orderkey)
    return x.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("qty"))


@query("join_semi_anti", "select 'buys' as kind, count(*)::bigint as n from customer where c_custkey in (select o_custkey from orders) union all select 'idle', count(*) from customer where c_custkey not in (select o_custkey from orders)")
def _(spark, sf):
    c, o = load(spark, sf, "customer"), load(spark, sf, "orders").select(F.col("o_custkey").alias("c_custkey"))
    count = lambda how, k: c.join(o, "c_custkey", how).agg(F.lit(k).alias("kind"), F.count("*").alias("n"))
    return count("left_semi", "buys").unionByName(count("left_anti", "idle"))


@query("join_full_outer", "select count(*)::bigint as n, count(a.k)::bigint as n_left, count(b.k)::bigint as n_right from (select distinct l_suppkey % 50 as k from lineitem where l_suppkey % 50 > 10) a full join (select distinct s_suppkey % 50 as k from supplier where s_suppkey % 50 < 40) b on a.k = b.k")
def _(spark, sf):
    a = load(spark, sf, "lineitem").select((F.col("l_suppkey") % 50).alias("k")).where("k > 10").distinct()
    b = load(spark, sf, "supplier").select((F.col("s_suppkey") % 50).alias("j")).where("j < 40").distinct()
    return a.join(b, a.k == b.j, "full_outer").agg(F.count("*").alias("n"), F.count("k").alias("n_left"), F.count("j").alias("n_right"))


@query("join_range_budgets", sizes_cte("sales") + ", bud as (select * from (values (10.0::double), (3000.0::double), (60000.0::double)) t(space)) select space, count(view_id)::bigint as fits from bud left join sz on size < space group by space")
def _(spark, sf):
    lat, _ = lat_of(spark, sf, "sales")
    b = spark.createDataFrame([(10.0,), (3000.0,), (60000.0,)], "space double")
    return b.join(F.broadcast(lat), F.col("size") < F.col("space"), "left").groupBy("space").agg(F.count("view_id").alias("fits"))


@query("join_asof_events", "select e.event_id, (select max(o_orderdate) from orders o where o_custkey = user_id and o_orderdate <= ts) as last_order from events e")
def _(spark, sf):
    """The last order before each event of the same customer: union and a running last."""
    e = load(spark, sf, "events").select(F.col("user_id").alias("k"), F.col("ts").alias("t"), "event_id", F.lit(None).cast("timestamp_ntz").alias("d"), F.lit(1).alias("o"))
    o = load(spark, sf, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderdate").alias("d"), F.lit(0).alias("o"))
    w = W.partitionBy("k").orderBy("t", "o").rowsBetween(W.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("last_order", F.last("d", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "last_order")


@query("join_interval_events", "select a.event_id, count(b.event_id)::bigint as near from events a join events b on a.user_id = b.user_id and b.ts between a.ts and a.ts + interval 1 hour and a.event_id <> b.event_id group by a.event_id")
def _(spark, sf):
    """Events of the same user within the next hour: hour buckets make the range join an equi join."""
    e = load(spark, sf, "events").select("event_id", "user_id", F.col("ts").cast("timestamp").cast("double").alias("t"))
    a = e.withColumn("b", F.explode(F.array(F.floor(F.col("t") / 3600), F.floor(F.col("t") / 3600) + 1)))
    b = e.select(F.col("event_id").alias("other"), "user_id", F.col("t").alias("u"), F.floor(F.col("t") / 3600).alias("b"))
    x = a.join(b, ["user_id", "b"]).where("u between t and t + 3600 and event_id <> other")
    return x.groupBy("event_id").agg(F.count("*").alias("near"))


@query("window_ranks", "select p_partkey, p_brand, row_number() over w as rn, rank() over w2 as rk, dense_rank() over w2 as dr, ntile(4) over w as quarter, round(percent_rank() over w2, 6) as pr from part window w as (partition by p_brand order by p_retailprice, p_partkey), w2 as (partition by p_brand order by p_size)")
def _(spark, sf):
    w, w2 = W.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey"), W.partitionBy("p_brand").orderBy("p_size")
    return load(spark, sf, "part").select("p_partkey", "p_brand", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w2).cast("long").alias("rk"), F.dense_rank().over(w2).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("quarter"), r(F.percent_rank().over(w2), 6).alias("pr"))


@query("window_running", "select event_id, sum(value::decimal(18,4)) over (partition by user_id order by ts, event_id rows unbounded preceding)::double as running, coalesce(lag(event_id) over (partition by user_id order by ts, event_id), -1)::bigint as prev, coalesce(nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows unbounded preceding), -1)::bigint as second from events")
def _(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    run = w.rowsBetween(W.unboundedPreceding, 0)
    return load(spark, sf, "events").select("event_id", F.sum(F.col("value").cast("decimal(18,4)")).over(run).cast("double").alias("running"), F.coalesce(F.lag("event_id").over(w), F.lit(-1)).alias("prev"), F.coalesce(F.nth_value("event_id", 2).over(run), F.lit(-1)).alias("second"))


@query("window_moving", "select event_id, count(*) over (partition by user_id order by epoch(ts) range between 86400 preceding and current row)::bigint as day_before from events")
def _(spark, sf):
    w = W.partitionBy("user_id").orderBy("t").rangeBetween(-86400, 0)
    e = load(spark, sf, "events").withColumn("t", F.col("ts").cast("timestamp").cast("double"))
    return e.select("event_id", F.count("*").over(w).alias("day_before"))


@query("top_k_per_group", "select l_returnflag, l_orderkey, l_linenumber from (select *, row_number() over (partition by l_returnflag order by l_extendedprice desc, l_orderkey, l_linenumber) as n from lineitem) where n <= 3")
def _(spark, sf):
    w = W.partitionBy("l_returnflag").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber")
    x = load(spark, sf, "lineitem").select("l_returnflag", "l_orderkey", "l_linenumber", "l_extendedprice")
    return x.withColumn("n", F.row_number().over(w)).where("n <= 3").select("l_returnflag", "l_orderkey", "l_linenumber")


@query("pivot_curve", "select o_orderpriority, count(*) filter (where o_orderstatus = 'F')::bigint as f, count(*) filter (where o_orderstatus = 'O')::bigint as o, count(*) filter (where o_orderstatus = 'P')::bigint as p from orders group by 1")
def _(spark, sf):
    x = load(spark, sf, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return x.select("o_orderpriority", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in ("F", "O", "P")])


@query("setop_union_except", "select s_nationkey as k, 'both' as kind from (select s_nationkey from supplier intersect select c_nationkey from customer) union all select c_nationkey, 'customer' from (select c_nationkey from customer except select s_nationkey from supplier)")
def _(spark, sf):
    s, c = load(spark, sf, "supplier").select(F.col("s_nationkey").alias("k")), load(spark, sf, "customer").select(F.col("c_nationkey").alias("k"))
    return s.intersect(c).withColumn("kind", F.lit("both")).unionByName(c.exceptAll(s).distinct().join(s, "k", "left_anti").withColumn("kind", F.lit("customer")))


@query("aggregate_parts", "select event_type, count(*)::bigint as n, min(value) as low, max(value) as high, round(avg(value), 6) as mean, round(stddev_pop(value), 4) as sd, count(distinct user_id)::bigint as users, min_by(event_id, (value, event_id)) as least_event from events group by event_type")
def _(spark, sf):
    g = load(spark, sf, "events").groupBy("event_type")
    return g.agg(F.count("*").alias("n"), F.min("value").alias("low"), F.max("value").alias("high"), r(F.avg("value"), 6).alias("mean"), r(F.stddev_pop("value")).alias("sd"), F.count_distinct("user_id").alias("users"), F.min_by("event_id", F.struct("value", "event_id")).alias("least_event"))


@query("scalar_dates", "select strftime(o_orderdate, '%Y-%m') as month, quarter(o_orderdate)::int as q, count(*)::bigint as n from orders group by all")
def _(spark, sf):
    return load(spark, sf, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("month"), F.quarter("o_orderdate").alias("q")).agg(F.count("*").alias("n"))


@query("scalar_json", "select (props::json->>'k')::int as k, count(*)::bigint as n from events group by 1")
def _(spark, sf):
    return load(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("int").alias("k")).agg(F.count("*").alias("n"))


@query("scalar_json_round_trip", "select (props::json->>'k')::int as k, count(*)::bigint as n, '{\"k\":' || (props::json->>'k') || '}' as again from events group by all")
def _(spark, sf):
    """Parsed with a schema and written back."""
    parsed = F.from_json("props", "k int").alias("p")
    return load(spark, sf, "events").select(parsed).groupBy(F.col("p.k").alias("k"), F.to_json("p").alias("again")).agg(F.count("*").alias("n")).select("k", "n", "again")


@query(
    "scalar_maps",
    "with c as (select user_id, event_type, count(*)::bigint as n from events group by all) select user_id, count(*)::bigint as kinds, sum(n)::bigint as total, coalesce(max(n) filter (where event_type = (select min(event_type) from events)), 0)::bigint as first_kind, count(*) filter (where n > 5)::bigint as busy from c group by user_id",
)
def _(spark, sf):
    """A map a user from event type to count: entries, lookup, filter, transform and sum of values."""
    c = load(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    first = F.broadcast(load(spark, sf, "events").agg(F.min("event_type").alias("first")))
    twice = F.aggregate(F.map_values(F.transform_values("m", lambda k, v: v * 2)), F.lit(0).cast("long"), lambda a, x: a + x)
    busy = F.size(F.map_keys(F.map_filter("m", lambda k, v: v > 5))).cast("long")
    return m.crossJoin(first).select("user_id", F.size("m").cast("long").alias("kinds"), (twice / 2).cast("long").alias("total"), F.coalesce(F.try_element_at("m", "first"), F.lit(0)).alias("first_kind"), busy.alias("busy"))


@query("aggregate_sets", "select event_type, len(list_distinct(list(user_id)))::bigint as users, bit_or(user_id)::bigint as bits, max(value) - min(value) as spread from events group by 1")
def _(spark, sf):
    g = load(spark, sf, "events").groupBy("event_type")
    return g.agg(F.size(F.collect_set("user_id")).cast("long").alias("users"), F.bit_or("user_id").alias("bits"), (F.max("value") - F.min("value")).alias("spread"))


@query("page_of_orders", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 20 offset 40")
def _(spark, sf):
    return load(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(40).limit(20)


@query("join_shuffle_hash", "select s_nationkey, count(*)::bigint as n from lineitem join supplier on l_suppkey = s_suppkey group by 1")
def _(spark, sf):
    s = load(spark, sf, "supplier").select("s_suppkey", "s_nationkey").hint("shuffle_hash")
    return load(spark, sf, "lineitem").join(s, F.col("l_suppkey") == s.s_suppkey).groupBy("s_nationkey").agg(F.count("*").alias("n"))


@query("scalar_strings", "select lower(p_brand) as brand, length(p_type)::int as n, count(*)::bigint as parts from part group by all")
def _(spark, sf):
    return load(spark, sf, "part").groupBy(F.lower("p_brand").alias("brand"), F.length("p_type").alias("n")).agg(F.count("*").alias("parts"))


@query("scalar_bits", "select i as view_id, bit_count(i)::int as ones, i << 1 as twice, (i & 5)::bigint as masked from generate_series(0, 63) t(i)")
def _(spark, sf):
    v = F.col("view_id")
    return spark.range(64).select(F.col("id").alias("view_id")).select(v, F.bit_count(v).alias("ones"), F.shiftleft(v, 1).alias("twice"), v.bitwiseAND(5).alias("masked"))


# --- streams ----------------------------------------------------------------------------------


def _stream(name: str):
    def run(spark, sf):
        from .streaming import views

        return getattr(views, name)(spark, sf)

    return run


query("stream_tumbling", "select date_trunc('hour', ts) as hour, event_type, count(*)::bigint as n, sum(value::decimal(18,4))::double as total from events group by all")(_stream("hourly"))
query("stream_view_maintenance", "select user_id, event_type, count(*)::bigint as n_rows, sum(value::decimal(18,4))::double as total from events group by all")(_stream("maintained"))
query(
    "stream_sessions",
    "with g as (select user_id, ts, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) as no from (select *, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 30 minute then 0 else 1 end as new from events)) select min(ts) as start, user_id, count(*)::bigint as n from g group by user_id, no",
)(_stream("sessions"))
query(
    "stream_sliding",
    "select start, count(*)::bigint as n from (select time_bucket(interval 15 minute, ts) - k * interval 15 minute as start from events, generate_series(0, 3) t(k)) group by start",
)(_stream("sliding"))
query("stream_update_mode", "select event_type, count(*)::bigint as n, sum(value::decimal(18,4))::double as total from events group by 1")(_stream("by_type"))
query("stream_dedup", "select count(distinct event_id)::bigint as n from events")(_stream("deduplicated"))
query("stream_static_join", "select c_mktsegment, count(*)::bigint as n from events join customer on user_id = c_custkey group by 1")(_stream("with_segments"))
query("stream_running_sizes_processor", "select event_type, count(distinct user_id)::bigint as size from events group by event_type")(_stream("running_sizes_by_processor"))
query("stream_running_sizes", "select event_type, count(distinct user_id)::bigint as size from events group by event_type")(_stream("running_sizes"))


# --- SQL surface ------------------------------------------------------------------------------


@query("udtf_lattice", "select i as view_id, bit_count(i)::int as level_no from generate_series(0, 15) t(i)")
def _(spark, sf):
    from .functions.register import register

    register(spark)
    return spark.sql("select view_id, level_no from cube_lattice(4)")


@query("sql_estimate", "select round(1000 * (1 - power(1 - 1 / 1000.0::double, 500)), 6) as groups_, true as below")
def _(spark, sf):
    from .functions.register import register

    register(spark)
    return spark.sql("select round(group_estimate(array(10, 100), 500), 6) as groups_, derives(1L, 3L) as below")


@query("source_lattice", "select i as view_id, ((case when i % 3 > 0 then 1 else 0 end) + (case when i // 3 > 0 then 1 else 0 end))::int as level_no from generate_series(0, 5) t(i)")
def _(spark, sf):
    from .sources.lattice_source import register

    register(spark)
    return spark.read.format("cube_lattice").option("radices", "3,2").load().select("view_id", "level_no")


@query("pick_density_many")
def _(spark, sf):
    """The four published profiles side by side, one task each."""
    out, specs = None, {}
    for name in profiles.PROFILES:
        lat, specs[name] = profiles.catalog_profile(spark, name)
        one = lat.select(F.lit(name).alias("cube"), "view_id", "size")
        out = one if out is None else out.unionByName(one)
    return P.pick_density_many(out, specs, 0.3)


@query("replay_tiny")
def _(spark, sf):
    """A drawn workload over a store of three views: how often each template ran and what it read."""
    import tempfile
    import uuid

    df, spec = cube(spark, sf, "tiny")
    root = spark.conf.get("spark.checkpoint.dir", None) or tempfile.gettempdir()
    store = A.ViewStore(spark, f"{root.rstrip('/')}/views-{uuid.uuid4().hex[:10]}", spec, df)
    store.materialise_all([1, 3, 12])
    return A.replay(store, with_uniform(build_lattice(spark, spec), spec), 2_000)
