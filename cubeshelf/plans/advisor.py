"""The space curve, where it flattens, and which algorithm to use."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..operators.measures import curve_slope
from .selection import Grid, _take, density_order, fill
from .spec import CubeSpec
from .structure import guarantee_report


def prefix_costs(lat: DataFrame) -> DataFrame:
    """(picks, used, aqc) of every smallest-first prefix, by running sums alone.

    Holds where finer views are never smaller: then a view that is not picked has no picked
    ancestor, so it costs the base, and a picked one costs itself.
    """
    order = W.orderBy("size", "level_no", "view_id").rowsBetween(W.unboundedPreceding, 0)
    base = F.broadcast(lat.where("is_base").select(F.col("size").alias("d")))
    x = lat.where(~F.col("is_base")).crossJoin(base)
    n = F.row_number().over(W.orderBy("size", "level_no", "view_id"))
    return x.select(n.alias("picks"), F.sum("size").over(order).alias("used"), (F.col("d") - F.sum(F.col("p") * (F.col("d") - F.col("size"))).over(order)).alias("aqc"))


def prefix_curve(lat: DataFrame, budgets: DataFrame, fit: str = "strict") -> DataFrame:
    """(space, picks, aqc) of smallest-first at every budget: an as-of join of budgets to prefixes."""
    base = lat.where("is_base").select(F.lit(0).alias("picks"), F.lit(0.0).alias("used"), F.col("size").cast("double").alias("aqc"))
    pre = prefix_costs(lat).unionByName(base)
    tag = 1 if fit == "strict" else 0  # at equal space a budget comes before (strict) or after its prefix
    both = pre.select(F.col("used").alias("x"), F.lit(1).alias("o"), "picks", "aqc").unionByName(budgets.select(F.col("space").alias("x"), F.lit(0 if tag else 2).alias("o"), F.lit(None).cast("int").alias("picks"), F.lit(None).cast("double").alias("aqc")))
    w = W.orderBy("x", "o", "picks").rowsBetween(W.unboundedPreceding, 0)
    seen = both.select("x", "o", F.last("picks", ignorenulls=True).over(w).alias("picks"), F.last("aqc", ignorenulls=True).over(w).alias("aqc"))
    return seen.where("o <> 1").select(F.col("x").alias("space"), "picks", "aqc")


def space_curve(lat: DataFrame, spec: CubeSpec, algorithm: str, budgets: list[float], chunks_of: dict[int, int] | None = None, rank: str = "view", fit: str = "strict") -> DataFrame:
    """(algorithm, space, picks, aqc) for "smallest", "density", or either with "_chunked".

    Whole-view orders do not depend on the budget, so one full order serves every budget.
    """
    g = Grid.of(lat, spec)
    order = g.smallest() if algorithm.startswith("smallest") else [x[0] for x in density_order(g)]
    rows = []
    for b in budgets:
        whole, left = _take(g, order, b, fit)
        if algorithm.endswith("_chunked"):
            f = fill(g, whole, left, chunks_of or {}, rank)
            rows.append((algorithm, float(b), len(whole), float(f.aqc)))
        else:
            rows.append((algorithm, float(b), len(whole), g.aqc(g.costs(whole))))
    return lat.sparkSession.createDataFrame(rows, "algorithm string, space double, picks int, aqc double")


def curve_with_slope(curve: DataFrame) -> DataFrame:
    return curve_slope(curve, "algorithm")


def log_budgets(lat: DataFrame, n: int = 100) -> list[float]:
    """Budgets spaced evenly in logarithm from one tuple to the whole cube."""
    import numpy as np

    total = lat.where(~F.col("is_base")).agg(F.sum("size")).first()[0]
    return [float(x) for x in np.round(np.geomspace(2.0, 1.05 * float(total), n), 6)]


def recommend_algorithm(lat: DataFrame, spec: CubeSpec, has_chunks: bool, needs_bound: bool, wants_speed: bool, space: float, chunk: float | None = None, **options) -> dict:
    """Which algorithm suits within ``space``: chunks and restricted sizes favour smallest-first
    with fill; a general lattice needs the greedy where a bound is wanted.

    ``bound`` is the guaranteed share: of chunks of ``chunk`` tuples where views are filled on a
    restricted lattice, else of whole views; None where the largest unit leaves none.
    """
    report = guarantee_report(lat, spec, space, chunk if has_chunks else None, **options)
    sr, tail = report["is_sr"], "_chunked" if has_chunks else ""
    if sr:
        return {"algorithm": f"smallest{tail}", "bound": report["filled_floor"] if has_chunks and chunk is not None else report["smallest_floor"], "size_restricted": True}
    if needs_bound or not wants_speed:
        return {"algorithm": f"density{tail}", "bound": report["density_floor"], "size_restricted": False}
    return {"algorithm": f"smallest{tail}", "bound": None, "size_restricted": False}


def timed(run: Callable[[], object]) -> tuple[object, float]:
    t = time.perf_counter()
    return run(), time.perf_counter() - t
