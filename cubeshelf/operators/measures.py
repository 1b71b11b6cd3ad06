"""Cost, benefit and guarantee measures over the lattice.

Frames: a lattice with ``size`` (and ``p``), and picks (pick_no, view_id, size). The base
view is always available and never a pick.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.lattice import derivation_pairs
from ..plans.spec import CubeSpec


def best_source(lat: DataFrame, spec: CubeSpec, picks: DataFrame) -> DataFrame:
    """(view_id, source_id, cost): the least picked view that answers each view, or the base."""
    here = picks.select(F.col("view_id").alias("anc_id"), F.col("size").cast("double").alias("s")).unionByName(
        lat.where("is_base").select(F.col("view_id").alias("anc_id"), F.col("size").cast("double").alias("s"))
    )
    pairs = derivation_pairs(lat.sparkSession, spec).join(F.broadcast(here), "anc_id")
    least = pairs.groupBy("desc_id").agg(F.min(F.struct("s", "anc_id")).alias("m"))
    return least.select(F.col("desc_id").alias("view_id"), F.col("m.anc_id").alias("source_id"), F.col("m.s").alias("cost"))


def marginal_benefit(lat: DataFrame, spec: CubeSpec, picks: DataFrame, weighted: bool = False) -> DataFrame:
    """(view_id, benefit) of each unpicked view: what it would save over all views it answers.

    ``weighted``: each saving counts by its query probability.
    """
    cost = best_source(lat, spec, picks).select(F.col("view_id").alias("desc_id"), "cost")
    if weighted:
        cost = cost.join(lat.select(F.col("view_id").alias("desc_id"), "p"), "desc_id")
    else:
        cost = cost.withColumn("p", F.lit(1.0))
    sizes = lat.where(~F.col("is_base")).join(picks.select("view_id"), "view_id", "left_anti").select(F.col("view_id").alias("anc_id"), "size")
    x = derivation_pairs(lat.sparkSession, spec).join(F.broadcast(sizes), "anc_id").join(F.broadcast(cost), "desc_id")
    saved = F.col("p") * F.greatest(F.lit(0.0), F.col("cost") - F.col("size"))
    return x.groupBy(F.col("anc_id").alias("view_id")).agg(F.sum(saved).alias("benefit"))


def benefit_density(lat: DataFrame, spec: CubeSpec, picks: DataFrame, weighted: bool = False) -> DataFrame:
    """(view_id, benefit, density): benefit per tuple of space."""
    return marginal_benefit(lat, spec, picks, weighted).join(lat.select("view_id", "size"), "view_id").select("view_id", "benefit", (F.col("benefit") / F.col("size")).alias("density"))


def set_benefit(lat: DataFrame, spec: CubeSpec, picks: DataFrame) -> DataFrame:
    """(total_benefit): the marginal benefits in pick order, which telescope."""
    base = lat.where("is_base").select(F.col("size").alias("d"))
    return best_source(lat, spec, picks).crossJoin(F.broadcast(base)).agg(F.sum(F.col("d") - F.col("cost")).alias("total_benefit"))


def average_query_cost(lat: DataFrame, spec: CubeSpec, picks: DataFrame, partial: tuple[int, float] | None = None) -> DataFrame:
    """(aqc): probability-weighted cost; ``partial`` = (view, stored share of its chunks)."""
    src = best_source(lat, spec, picks).join(lat.select("view_id", "p"), "view_id")
    cost: Column = F.col("cost")
    if partial:
        u, share = partial
        size = lat.where(F.col("view_id") == u).select(F.col("size").alias("su"))
        below = derivation_pairs(lat.sparkSession, spec)
        under = below.where(F.col("anc_id") == u).select(F.col("desc_id").alias("view_id"), F.lit(True).alias("in_u"))
        above = below.where((F.col("desc_id") == u) & (F.col("anc_id") != u)).select(F.col("anc_id").alias("source_id"), F.lit(True).alias("over_u"))
        src = src.join(F.broadcast(under), "view_id", "left").join(F.broadcast(above), "source_id", "left").crossJoin(F.broadcast(size))
        cost = cost - F.when(F.col("in_u") & F.col("over_u"), share * F.greatest(F.lit(0.0), F.col("cost") - F.col("su"))).otherwise(0.0)
    return src.agg(F.sum(F.col("p") * cost).alias("aqc"))


def benefit_from_aqc(base_size: float, aqc: float) -> float:
    """Weighted benefit of a set from its average query cost."""
    return base_size - aqc


def relative_error(a: DataFrame, b: DataFrame, on: str = "space") -> DataFrame:
    """(space, rel_error) of curve ``a`` against curve ``b``; negative where ``a`` is better."""
    x = a.select(on, F.col("aqc").alias("aqc_a")).join(b.select(on, F.col("aqc").alias("aqc_b")), on)
    return x.withColumn("rel_error", (F.col("aqc_a") - F.col("aqc_b")) / F.col("aqc_b"))


def largest_fraction(lat: DataFrame, space: float, chunk: float | None = None) -> float:
    """Largest indivisible unit over the space: a view, or a chunk where views are filled in part."""
    unit = chunk if chunk is not None else lat.where(~F.col("is_base")).agg(F.max("size")).first()[0]
    return float(unit) / space


def guarantee(f: float) -> float:
    """Share of the optimum's benefit that is guaranteed; 0 says none."""
    return max(0.0, 0.63 - f)


def floor_of(f: float) -> float | None:
    """The guaranteed share, or None where the largest unit leaves no bound."""
    return guarantee(f) if f < 0.63 else None


def benefit_ratio(benefit: float, best: float) -> float:
    return 1.0 if best == 0 else benefit / best


def space_report(lat: DataFrame, picks: DataFrame) -> DataFrame:
    """(n_picks, space_used, cube_size, share_of_cube, share_of_views); the base is no candidate."""
    whole = lat.where(~F.col("is_base")).agg(F.sum("size").alias("cube_size"), F.count("*").alias("n"))
    mine = picks.agg(F.count("*").alias("n_picks"), F.coalesce(F.sum("size"), F.lit(0.0)).alias("space_used"))
    return mine.crossJoin(whole).select("n_picks", "space_used", "cube_size", (F.col("space_used") / F.col("cube_size")).alias("share_of_cube"), (F.col("n_picks") / (F.col("n") + 1)).alias("share_of_views"))


def level_density_table(spark: SparkSession, d: int, all_size: float, ratios: list[float], base_size: float) -> DataFrame:
    """Density of a view of each level before any pick, exact and bounded from above.

    The view of level i is ``ratios`` deep products above ALL and answers 2^i views, each at
    the base's cost; the bound drops what its own size takes off.
    """
    rows = spark.createDataFrame([(k + 1, float(r)) for k, r in enumerate(ratios)], "level_no int, ratio double")
    lv = spark.range(d).select(F.col("id").cast("int").alias("level_no")).join(F.broadcast(rows), "level_no", "left").withColumn("ratio", F.coalesce("ratio", F.lit(1.0)))
    w = W.orderBy("level_no").rowsBetween(W.unboundedPreceding, 0)
    size = all_size * F.exp(F.sum(F.log("ratio")).over(w))
    answers = F.pow(F.lit(2.0), F.col("level_no"))
    return lv.withColumn("size", size).select("level_no", "size", (answers * (base_size - F.col("size")) / F.col("size")).alias("density"), (answers * base_size / F.col("size")).alias("bound"))


def chunk_density(lat: DataFrame, spec: CubeSpec, picks: DataFrame) -> DataFrame:
    """(view_id, chunk_density): savings count only where the view lies strictly under the source used."""
    src = best_source(lat, spec, picks).select(F.col("view_id").alias("desc_id"), "source_id", "cost")
    pairs = derivation_pairs(lat.sparkSession, spec)
    sizes = lat.where(~F.col("is_base")).join(picks.select("view_id"), "view_id", "left_anti").select(F.col("view_id").alias("anc_id"), "size")
    x = pairs.join(F.broadcast(sizes), "anc_id").join(F.broadcast(src), "desc_id")
    over = pairs.select(F.col("desc_id").alias("anc_id"), F.col("anc_id").alias("source_id")).where("anc_id <> source_id").withColumn("under", F.lit(True))
    x = x.join(over, ["anc_id", "source_id"], "left")
    saved = F.when(F.col("under"), F.greatest(F.lit(0.0), F.col("cost") - F.col("size"))).otherwise(0.0)
    return x.groupBy(F.col("anc_id").alias("view_id")).agg((F.sum(saved) / F.max("size")).alias("chunk_density"))


def chunk_size(size: float, chunks: int) -> float:
    return size / chunks


def chunk_saving(n_w: int, n_u: int, size_w: float, size_u: float) -> float:
    """Tuples saved by one stored chunk of u in place of the chunks of w that it stands for."""
    return n_w / n_u * (size_w / n_w) - size_u / n_u


def curve_slope(curve: DataFrame, by: str | None = None) -> DataFrame:
    """Curve with ``slope``: change of cost per tuple of space since the last budget."""
    w = W.partitionBy(by).orderBy("space") if by else W.orderBy("space")
    gone = F.col("space") - F.lag("space").over(w)
    return curve.withColumn("slope", F.when(gone > 0, (F.col("aqc") - F.lag("aqc").over(w)) / gone))


def diminishing_point(curve: DataFrame, min_gain: float) -> DataFrame:
    """First budget from which a tuple of space gains less than ``min_gain``; none if it never does."""
    s = curve_slope(curve).where(F.col("slope").isNotNull() & (-F.col("slope") < min_gain))
    return s.orderBy("space").limit(1).select("space", "aqc", "slope")


def frontier_bound(i: int, j: int, size_u: float) -> tuple[float, float]:
    """For a level-j view over a frontier view of level i: most views it answers, least size it has."""
    answers = math.prod(range(i + 1, j + 1)) + 1
    return float(answers), size_u * math.prod(range(i + 2, j + 2))
