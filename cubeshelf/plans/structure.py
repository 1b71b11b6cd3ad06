"""What the sizes of a lattice guarantee: the size restriction, prunings and the frontier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.measures import best_source, floor_of, largest_fraction
from .lattice import edges
from .spec import CubeSpec


def restriction_edges(lat: DataFrame, spec: CubeSpec, k_of: str = "parent", saturation_tol: float = 0.0, weighted: bool = False, size_error: float = 0.0) -> DataFrame:
    """Edges under a view that is not saturated: (child_id, parent_id, k, ratio, verdict).

    An edge passes when the child is at most 1/(1+k) of the parent, k being the children of
    the parent (or of the child). With ``size_error`` the verdict is pass, fail or unknown
    over the whole interval of possible ratios.
    """
    base = lat.where("is_base").select(F.col("size").alias("d"))
    own = (F.col("size") / F.col("p")) if weighted else F.col("size")
    v = lat.select("view_id", own.alias("s"), "n_children", "size", "is_base")
    e = (
        edges(lat, spec)
        .join(v.select(F.col("view_id").alias("child_id"), F.col("s").alias("sv"), F.col("n_children").alias("kv")), "child_id")
        .join(v.select(F.col("view_id").alias("parent_id"), F.col("s").alias("sw"), F.col("n_children").alias("kw"), F.col("size").alias("w_size"), F.col("is_base").alias("w_base")), "parent_id")
        .crossJoin(F.broadcast(base))
    )
    e = e.where(F.col("w_base") | (F.col("w_size") < F.col("d") * (1 - saturation_tol)))
    k = F.col("kw") if k_of == "parent" else F.col("kv")
    e = e.where(~F.col("w_base")).withColumn("k", k).withColumn("ratio", F.col("sv") / F.col("sw"))
    lim = 1 / (1 + F.col("k"))
    hi, lo = F.col("ratio") * (1 + size_error) / (1 - size_error), F.col("ratio") * (1 - size_error) / (1 + size_error)
    verdict = F.when(hi <= lim, "pass").when(lo > lim, "fail").otherwise("unknown")
    return e.select("child_id", "parent_id", "k", "ratio", verdict.alias("verdict"))


def check_size_restricted(lat: DataFrame, spec: CubeSpec, **options) -> DataFrame:
    """(n_edges, n_violations, is_sr) in one aggregation."""
    e = restriction_edges(lat, spec, **options)
    bad = F.coalesce(F.sum((F.col("verdict") == "fail").cast("long")), F.lit(0))
    return e.agg(F.count("*").alias("n_edges"), bad.alias("n_violations"), (bad == 0).alias("is_sr"))


def prune_saturated(lat: DataFrame, tol: float = 0.0) -> DataFrame:
    """The lattice without views as large as the database, which save nothing; the base stays."""
    base = lat.where("is_base").select(F.col("size").alias("_d"))
    return lat.crossJoin(F.broadcast(base)).where(F.col("is_base") | (F.col("size") < F.col("_d") * (1 - tol))).drop("_d")


def collapse_equal(lat: DataFrame, spec: CubeSpec) -> DataFrame:
    """Drop a view that has a finer one of equal size: the finer answers more at the same cost.

    A chain of equal sizes collapses to its finest view, since each link is an edge.
    """
    s = lat.select("view_id", "size")
    e = edges(lat, spec).join(s.withColumnRenamed("view_id", "child_id"), "child_id").join(s.select(F.col("view_id").alias("parent_id"), F.col("size").alias("ps")), "parent_id")
    return lat.join(e.where("size = ps").select(F.col("child_id").alias("view_id")).distinct(), "view_id", "left_anti")


def frontier(lat: DataFrame, spec: CubeSpec, picks: DataFrame) -> DataFrame:
    """(view_id): unpicked views all of whose children are picked."""
    todo = lat.where(~F.col("is_base")).join(picks.select("view_id"), "view_id", "left_anti").select("view_id")
    waits = edges(lat, spec).join(todo.select(F.col("view_id").alias("child_id")), "child_id").select(F.col("parent_id").alias("view_id"))
    return todo.join(waits, "view_id", "left_anti")


def same_picks(a: DataFrame, b: DataFrame) -> bool:
    x = a.select("view_id").join(b.select(F.col("view_id").alias("other")), F.col("view_id") == F.col("other"), "full_outer")
    return x.where("view_id is null or other is null").limit(1).count() == 0


def self_or_base(lat: DataFrame, spec: CubeSpec, picks: DataFrame) -> DataFrame:
    """Views that read neither themselves nor the base: none on a size-restricted lattice."""
    return best_source(lat, spec, picks).where((F.col("source_id") != F.col("view_id")) & (F.col("source_id") != spec.base_id))


def guarantee_report(lat: DataFrame, spec: CubeSpec, space: float, chunk: float | None = None, **options) -> dict:
    """f, f' and the floors that apply: the greedy's for any lattice, smallest-first's if restricted.

    f is the largest view of all, whether it fits or not, over the space; a floor is None
    where f leaves no bound.
    """
    sr = bool(check_size_restricted(lat, spec, **options).first()["is_sr"])
    f = largest_fraction(lat, space)
    out = {"f": f, "is_sr": sr, "density_floor": floor_of(f), "smallest_floor": floor_of(f) if sr else None}
    if chunk is not None:
        f_chunk = largest_fraction(lat, space, chunk)
        out |= {"f_chunk": f_chunk, "filled_floor": floor_of(f_chunk) if sr else None}
    return out
