"""Declared cardinality profiles and lattices that need no data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.sizing import size_analytic, size_declared
from ..plans.lattice import build_lattice, with_uniform
from ..plans.spec import CubeSpec, Dimension

#: Rows and distinct values a dimension of four published cubes.
PROFILES = {
    "R1": (5_500_000, (213_972, 2_589, 15_836, 214)),
    "R2": (7_500_000, (1_092, 195, 415, 46, 118)),
    "R3": (9_000_000, (17, 15, 85_161, 44, 63_895)),
    "R4": (3_000_000, (4, 15, 26_412, 6, 22_496, 255)),
}
#: Levels of each of the timing lattice's dimensions, its rows and space.
TIMING = ((100, 50, 25, 5, 2), 6, 10_000_000, 1.6e9)


def profile_spec(name: str) -> tuple[CubeSpec, int]:
    rows, ndv = PROFILES[name]
    return CubeSpec(tuple(Dimension(f"d{k}", (f"d{k}",), (n,)) for k, n in enumerate(ndv))), rows


def catalog_profile(spark: SparkSession, name: str) -> tuple[DataFrame, CubeSpec]:
    spec, rows = profile_spec(name)
    return with_uniform(size_analytic(build_lattice(spark, spec), spec, rows), spec), spec


def timing_lattice(spark: SparkSession) -> tuple[DataFrame, CubeSpec, float]:
    levels, n, rows, space = TIMING
    spec = CubeSpec(tuple(Dimension(f"d{k}", tuple(f"d{k}_l{j}" for j in range(len(levels))), levels) for k in range(n)))
    return with_uniform(size_analytic(build_lattice(spark, spec), spec, rows), spec), spec, space


def synthetic_lattice(spark: SparkSession, offset: float, d: int = 4, base: float = 1.2e6) -> tuple[DataFrame, CubeSpec]:
    """Level sizes fall from the base by min(1, 1/(1 + children) + offset) a level; each
    dimension adds its own small share so that no two views tie."""
    spec = CubeSpec(tuple(Dimension(f"d{k}", (f"d{k}",)) for k in range(d)))
    sizes = {}
    for v in range(spec.n_views):
        level = bin(v).count("1")
        size = base
        for k in range(d, level, -1):  # from a view with k children to one with k - 1
            size *= min(1.0, 1.0 / (1 + k) + offset)
        tilt = 1 - 0.01 * sum(j + 1 for j in range(d) if not v >> j & 1)
        sizes[v] = base if v == spec.base_id else 1.0 if v == 0 else size * tilt
    return with_uniform(size_declared(build_lattice(spark, spec), sizes), spec), spec


def chunk_example(spark: SparkSession) -> tuple[DataFrame, CubeSpec]:
    """Two dimensions with declared sizes: PS 2000, P 1000, S 1500, ALL 1."""
    spec = CubeSpec((Dimension("P", ("P",)), Dimension("S", ("S",))))
    return with_uniform(size_declared(build_lattice(spark, spec), {0: 1, 1: 1000, 2: 1500, 3: 2000}), spec), spec


def level_probabilities(lat: DataFrame, skew: float = 1.0) -> DataFrame:
    """Non-uniform queries: a view's probability falls with the rank of its level."""
    w = 1 / F.pow(F.col("level_no") + 1, F.lit(skew))
    total = lat.agg(F.sum(w).alias("_t"))
    return lat.crossJoin(F.broadcast(total)).withColumn("p", w / F.col("_t")).drop("_t")
