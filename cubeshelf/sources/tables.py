"""Fact tables and the cubes on them, read with only the columns that a cube needs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.blocks import Joined
from ..plans.spec import CubeSpec, Dimension, Measure, flat

SALES = (Measure("revenue", "sum", "l_extendedprice"), Measure("n_rows", "count"), Measure("top_qty", "max", "l_quantity"), Measure("low_qty", "min", "l_quantity"), Measure("avg_price", "avg", "l_extendedprice"))


STAR_CUBES = ("mail_order", "grocery", "dept_store", "dept_store6", "tiny", "star_hier")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, fmt: str, path: str, schema: str | None = None, **options) -> DataFrame:
    """csv, json, orc, parquet or text with a declared schema."""
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema else r).load(path)


def _star_tables(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, ...]:
    """What the star takes of lineitem, orders, customer, supplier, part, and of nations with their regions."""
    t = lambda n: load(spark, sf_dir, n)
    nation, region = t("nation"), t("region")
    return (
        t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_returnflag", "l_linestatus", "l_shipdate"),
        t("orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"),
        t("customer").select("c_custkey", "c_nationkey", "c_mktsegment"),
        t("supplier").select("s_suppkey", "s_nationkey"),
        t("part").select("p_partkey", "p_brand", "p_type"),
        nation.join(F.broadcast(region), nation.n_regionkey == region.r_regionkey).select("n_nationkey", "n_name", "r_name"),
    )


def _in_nations(x: DataFrame, geo: DataFrame, p: str) -> DataFrame:
    return x.join(F.broadcast(geo.select(F.col("n_nationkey").alias(f"{p}_nationkey"), F.col("n_name").alias(f"{p}_nation"), F.col("r_name").alias(f"{p}_region"))), f"{p}_nationkey")


def _dated(x: DataFrame) -> DataFrame:
    return x.withColumn("o_month", F.trunc("o_orderdate", "month")).withColumn("o_quarter", F.trunc("o_orderdate", "quarter")).withColumn("o_year", F.year("o_orderdate"))


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its dimensions' levels. Orders take their customers before lineitem meets
    them, and names of nations come last, so that lineitem's rows are dealt once for each large
    table and carry keys only. Small dimensions are broadcast by size (Spark checks it)."""
    li, o, c, s, p, geo = _star_tables(spark, sf_dir)
    oc = o.join(c, o.o_custkey == c.c_custkey)
    x = li.join(s, li.l_suppkey == s.s_suppkey).join(oc, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    return _dated(_in_nations(_in_nations(x, geo, "c"), geo, "s"))


def star_joins(spark: SparkSession, sf_dir: str) -> Joined:
    """The same rows as tables that are yet to be joined, for sizing. Orders come first: their
    key is the longest, and rows carry it once."""
    li, o, c, s, p, geo = _star_tables(spark, sf_dir)
    oc = Joined(_dated(o), (("o_custkey", _in_nations(c, geo, "c"), "c_custkey"),))
    return Joined(li, (("l_orderkey", oc, "o_orderkey"), ("l_suppkey", _in_nations(s, geo, "s"), "s_suppkey"), ("l_partkey", p, "p_partkey")))


def to_size(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame | Joined, CubeSpec, tuple[int, dict[str, int]] | None]:
    """What ``exact_sizes`` takes of a named cube."""
    df, spec = cube(spark, sf_dir, name)
    return star_joins(spark, sf_dir) if name in STAR_CUBES else df, spec, about(spark, sf_dir, name, spec)


def about(spark: SparkSession, sf_dir: str, name: str, spec: CubeSpec) -> tuple[int, dict[str, int]] | None:
    """Rows and values a column of a cube on the star, near enough, from its tables one by one:
    its joins are not done for them. None for other cubes."""
    if name not in STAR_CUBES:
        return None
    derived = {"o_month": F.trunc("o_orderdate", "month"), "o_quarter": F.trunc("o_orderdate", "quarter"), "o_year": F.year("o_orderdate"), "c_nation": F.col("n_name"), "s_nation": F.col("n_name"), "c_region": F.col("r_name"), "s_region": F.col("r_name")}
    of = {"l": "lineitem", "o": "orders", "c": "customer", "s": "supplier", "p": "part"}
    by_table: dict[str, list[str]] = {"lineitem": []}
    for c in dict.fromkeys(c for d in spec.dims for c in d.levels):
        by_table.setdefault({"nation": "nation", "region": "region"}.get(c[2:], of[c[0]]), []).append(c)
    rows, values = 0, {}
    for table, cols in by_table.items():
        n, *ndv = load(spark, sf_dir, table).agg(F.count("*"), *[F.approx_count_distinct(derived.get(c, F.col(c))) for c in cols]).first()
        rows = n if table == "lineitem" else rows
        values |= zip(cols, ndv, strict=True)
    return rows, values


def cube(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, CubeSpec]:
    """A named cube: its fact table and specification."""
    if name == "sales":
        return load(spark, sf_dir, "lineitem"), CubeSpec(flat("l_partkey", "l_suppkey", "l_shipdate"), SALES)
    if name == "parts_suppliers":
        return load(spark, sf_dir, "lineitem"), CubeSpec(flat("l_partkey", "l_suppkey"), SALES)
    if name == "activity":
        e = load(spark, sf_dir, "events").select("user_id", "event_type", F.dayofmonth("ts").alias("day"), F.hour("ts").alias("hour"), "value")
        return e, CubeSpec(flat("user_id", "event_type", "day", "hour"), (Measure("total", "sum", "value"), Measure("n_rows", "count")))
    if name == "documents":
        d = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.least(F.expr("n_chars div 1000"), F.lit(10)).alias("band"), "n_chars")
        lab = load(spark, sf_dir, "labels")
        return d.join(lab, "doc_id", "left"), CubeSpec(flat("lang", "source", "band", "quality", "toxic"), (Measure("chars", "sum", "n_chars"), Measure("n_rows", "count")))
    if name == "pages":
        p = load(spark, sf_dir, "pages").select(F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"), F.substring_index(F.parse_url("url", F.lit("HOST")), ".", -1).alias("suffix"), F.least(F.length("html") / 1000, F.lit(10)).cast("int").alias("band"))
        return p, CubeSpec(flat("scheme", "suffix", "band"))
    if name == "conversations":
        return load(spark, sf_dir, "conversations").select("role", "turn", F.least(F.length("text") / 100, F.lit(10)).cast("int").alias("band")), CubeSpec(flat("role", "turn", "band"))
    if name == "embeddings":
        e = load(spark, sf_dir, "embeddings").select("label", *[(F.get("embedding", F.lit(k)) > 0).alias(f"sign{k}") for k in range(3)])
        return e, CubeSpec(flat("label", "sign0", "sign1", "sign2"))
    if name == "benchmark":
        return load(spark, sf_dir, "benchmark").select((F.length("text") / 50).cast("int").alias("band"), (F.size(F.split("text", " ")) / 10).cast("int").alias("words")), CubeSpec(flat("band", "words"))
    x = star(spark, sf_dir)
    dims = {
        "mail_order": ("o_custkey", "o_orderdate", "l_partkey", "l_returnflag"),
        "grocery": ("o_orderdate", "c_mktsegment", "l_suppkey", "s_nationkey", "p_brand"),
        "dept_store": ("l_suppkey", "o_month", "l_partkey", "p_brand", "l_quantity"),
        "dept_store6": ("l_returnflag", "o_month", "l_partkey", "p_type", "l_suppkey", "l_discount"),
        "tiny": ("l_returnflag", "l_linestatus", "o_orderpriority", "c_mktsegment"),
    }
    if name in dims:
        return x.select(*dims[name], "l_extendedprice"), CubeSpec(flat(*dims[name]), (Measure("revenue", "sum", "l_extendedprice"), Measure("n_rows", "count")))
    if name == "star_hier":
        spec = CubeSpec(
            (Dimension("part", ("l_partkey", "p_brand")), Dimension("supplier", ("s_nation", "s_region")), Dimension("customer", ("c_nation", "c_region")), Dimension("date", ("o_month", "o_quarter", "o_year"))),
            (Measure("revenue", "sum", "l_extendedprice"), Measure("n_rows", "count")),
        )
        return x, spec
    raise KeyError(name)
