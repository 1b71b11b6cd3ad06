"""The lattice of aggregate views as DataFrames: vertices, edges, derivability."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .spec import CubeSpec


def build_lattice(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """(view_id, levels, attrs, level_no, n_children, is_base, is_all): one row a view.

    Digits are arithmetic on ``range``, so nothing is enumerated on the driver.
    """
    v = F.col("view_id")
    digits = []
    for d, w in zip(spec.dims, spec.weights(), strict=True):
        digits.append((F.lit(d.radix - 1) - F.pmod(F.expr(f"view_id div {w}"), F.lit(d.radix))).cast("int"))
    names = F.array(*[F.element_at(F.array(*map(F.lit, (*d.levels, None))), F.get("levels", F.lit(k)) + 1) for k, d in enumerate(spec.dims)])
    kept = F.array(*[F.get("levels", F.lit(k)) < d.radix - 1 for k, d in enumerate(spec.dims)])
    return (
        spark.range(spec.n_views)
        .withColumnRenamed("id", "view_id")
        .withColumn("levels", F.array(*digits))
        .withColumn("attrs", F.array_compact(names.cast("array<string>")))
        .withColumn("level_no", F.size(F.filter(kept, lambda x: x)))
        .withColumn("n_children", F.col("level_no"))
        .withColumn("is_base", v == spec.base_id)
        .withColumn("is_all", v == 0)
    )


def derives(coarse: Column, fine: Column) -> Column:
    """Whether the view with levels ``coarse`` can be answered from the one with ``fine``."""
    return F.forall(F.zip_with(coarse, fine, lambda a, b: a >= b), lambda x: x)


def is_flat(spec: CubeSpec) -> bool:
    return all(d.radix == 2 for d in spec.dims)


def derivation_pairs(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """(desc_id, anc_id) of all pairs desc ⪯ anc, self included.

    The order is a product of chains, so pairs are products of per-dimension pairs: each
    dimension multiplies in its own (digit, digit) pairs, and no pair is made only to be
    filtered out.
    """
    out = spark.range(1).select(F.lit(0).cast("long").alias("desc_id"), F.lit(0).cast("long").alias("anc_id"))
    for d, w in zip(spec.dims, spec.weights(), strict=True):
        steps = [(a * w, b * w) for b in range(d.radix) for a in range(b + 1)]
        x = F.explode(F.array(*[F.struct(F.lit(a).cast("long").alias("a"), F.lit(b).cast("long").alias("b")) for a, b in steps])).alias("x")
        out = out.select("desc_id", "anc_id", x).select((F.col("desc_id") + F.col("x.a")).alias("desc_id"), (F.col("anc_id") + F.col("x.b")).alias("anc_id"))
    return out


def edges(lat: DataFrame, spec: CubeSpec) -> DataFrame:
    """(child_id, parent_id, dim) of direct edges: a child is one level coarser in one dimension."""
    steps = F.array(*[F.struct(F.lit(w).cast("long").alias("w"), F.lit(d.radix - 1).alias("top"), F.lit(k).alias("k")) for k, (d, w) in enumerate(zip(spec.dims, spec.weights(), strict=True))])
    x = lat.select("view_id", "levels", F.explode(steps).alias("s")).where("levels[s.k] < s.top")
    return x.select((F.col("view_id") - F.col("s.w")).alias("child_id"), F.col("view_id").alias("parent_id"), F.col("s.k").alias("dim"))


def children(lat: DataFrame, spec: CubeSpec, view_id: int) -> DataFrame:
    return edges(lat, spec).where(F.col("parent_id") == view_id).select(F.col("child_id").alias("view_id"))


def parents(lat: DataFrame, spec: CubeSpec, view_id: int) -> DataFrame:
    return edges(lat, spec).where(F.col("child_id") == view_id).select(F.col("parent_id").alias("view_id"))


def _levels(spec: CubeSpec, view_id: int) -> Column:
    return F.array(*map(F.lit, spec.levels_of(view_id)))


def descendants(lat: DataFrame, spec: CubeSpec, view_id: int) -> DataFrame:
    """Views that can be answered from ``view_id``, itself included."""
    return lat.where(derives(F.col("levels"), _levels(spec, view_id)))


def ancestors(lat: DataFrame, spec: CubeSpec, view_id: int) -> DataFrame:
    """Views from which ``view_id`` can be answered, itself included."""
    return lat.where(derives(_levels(spec, view_id), F.col("levels")))


def normalise_probabilities(lat: DataFrame, p: str = "p") -> DataFrame:
    """Probabilities that add up to one; uniform where there are none."""
    total = lat.agg(F.sum(p).alias("_t"), F.count("*").alias("_n"))
    return lat.crossJoin(F.broadcast(total)).withColumn(p, F.when(F.col("_t") > 0, F.coalesce(p, F.lit(0.0)) / F.col("_t")).otherwise(1 / F.col("_n"))).drop("_t", "_n")


def with_uniform(lat: DataFrame, spec: CubeSpec) -> DataFrame:
    return lat.withColumn("p", F.lit(1.0 / spec.n_views))
