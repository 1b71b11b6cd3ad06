"""SQL names for the lattice's functions: scalar functions, table functions and an aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import Row


class CubeLattice:
    """Vertices of a flat lattice of ``d`` dimensions."""

    def eval(self, d: int):
        for v in range(1 << d):
            yield v, bin(v).count("1")


class SpaceCurve:
    """Smallest-first prefixes of a sized lattice (view_id, level_no, size, p, is_base): one row a
    pick with the space used and the average query cost, for sizes that grow with detail.

    ``space_curve(table(...) with single partition)``: a lattice is metadata.
    """

    def __init__(self):
        self.views, self.base = [], 0.0

    def eval(self, view: Row):
        if view["is_base"]:
            self.base = float(view["size"])
        else:
            self.views.append((float(view["size"]), view["level_no"], view["view_id"], float(view["p"])))

    def terminate(self):
        used, cost = 0.0, self.base
        yield 0, None, used, cost
        for k, (size, _, v, p) in enumerate(sorted(self.views)):
            used += size
            cost -= p * (self.base - size)
            yield k + 1, v, used, cost


def _weighted_median(values: pd.Series, weights: pd.Series) -> float:
    """Least value at which half of the weight is reached; null where there is none."""
    t = pd.DataFrame({"v": values, "w": weights}).dropna().sort_values("v")
    t = t[t["w"] > 0]
    return float(t["v"][t["w"].cumsum() >= t["w"].sum() / 2].iloc[0]) if len(t) else None


def register(spark: SparkSession) -> None:
    spark.udtf.register("cube_lattice", udtf(CubeLattice, returnType="view_id long, level_no int"))
    spark.udtf.register("space_curve", udtf(SpaceCurve, returnType="picks int, view_id long, used double, aqc double"))
    spark.udf.register("weighted_median", pandas_udf(_weighted_median, "double"))
    spark.sql("create or replace temporary function derives(v bigint, u bigint) returns boolean return (v & u) = v")
    spark.sql("create or replace temporary function derives_levels(v array<int>, u array<int>) returns boolean return forall(zip_with(v, u, (a, b) -> a >= b), x -> x)")
    spark.sql(
        "create or replace temporary function group_estimate(ndvs array<int>, n_rows double) returns double return "
        "(select case when n <= 1 then 1.0d else -n * expm1(n_rows * log1p(-1 / n)) end from (select aggregate(ndvs, 1.0d, (a, x) -> a * x) as n))"
    )
