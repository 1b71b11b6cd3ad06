"""Which views to precompute within a space limit.

Selection works on the lattice's metadata. Smallest-first is one sort and one running sum,
whatever the size of the lattice. The density greedy holds the lattice as an array of one
axis per dimension, in which the views that a view answers are a block; its lazy form
re-scores only the head of a heap, since scores never rise. A frame engine does the same by
joins for lattices beyond one machine's memory.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .lattice import derivation_pairs
from .spec import CubeSpec

PICKS = "pick_no int, view_id long, size double, space_left double, benefit double, density double, chunks long"
#: Views up to which all subsets are tried.
MOST_EXHAUSTIVE = 20


def pick_smallest(lat: DataFrame, space: float, fit: str = "strict", on_misfit: str = "stop", key: str = "size") -> DataFrame:
    """Views in increasing size while they fit: (pick_no, view_id, size, space_left).

    ``fit``: "strict" refuses an exact fit, "inclusive" takes it; ``on_misfit``: "stop" ends
    at the first view that does not fit, "skip" goes on to later ones of equal or other key.
    """
    if on_misfit == "skip":
        return _pick_skipping(lat, space, fit, key)
    order = W.orderBy(key, "size", "level_no", "view_id")
    run = F.sum("size").over(order.rowsBetween(W.unboundedPreceding, 0))
    x = lat.where(~F.col("is_base")).select(F.row_number().over(order).alias("pick_no"), "view_id", F.col("size").cast("double").alias("size"), run.alias("used"))
    x = x.where(F.col("used") < space if fit == "strict" else F.col("used") <= space)
    return x.select("pick_no", "view_id", "size", (F.lit(float(space)) - F.col("used")).alias("space_left"))


def pick_smallest_weighted(lat: DataFrame, space: float, fit: str = "strict", on_misfit: str = "stop") -> DataFrame:
    """The same in increasing size per probability; views never asked for come last."""
    keyed = lat.withColumn("weighted_size", F.when(F.col("p") > 0, F.col("size") / F.col("p")).otherwise(F.lit(float("inf"))))
    return pick_smallest(keyed, space, fit, on_misfit, "weighted_size")


def _pick_skipping(lat: DataFrame, space: float, fit: str, key: str) -> DataFrame:
    left, out = float(space), []
    for r in lat.where(~F.col("is_base")).orderBy(key, "size", "level_no", "view_id").select("view_id", "size").collect():
        if r["size"] < left or (fit != "strict" and r["size"] == left):
            left -= r["size"]
            out.append((len(out) + 1, r["view_id"], float(r["size"]), left))
    return lat.sparkSession.createDataFrame(out, "pick_no int, view_id long, size double, space_left double")


@dataclass
class Grid:
    """Lattice metadata on one machine: sizes and probabilities with an axis per dimension."""

    spec: CubeSpec
    size: np.ndarray
    p: np.ndarray
    _blocks: dict[int, tuple[slice, ...]] = field(default_factory=dict, repr=False)

    @classmethod
    def of(cls, lat: DataFrame, spec: CubeSpec) -> Grid:
        cols = ["view_id", "size"] + (["p"] if "p" in lat.columns else [])
        t = lat.select(*[F.col(c).cast("double" if c != "view_id" else "long") for c in cols]).toPandas().sort_values("view_id")
        if len(t) != spec.n_views:
            # views taken out of the lattice cannot be picked but are still asked for: they share
            # the probability that is left
            at = t["view_id"].to_numpy()
            full, p = np.full(spec.n_views, np.inf), np.full(spec.n_views, 1.0 / spec.n_views)
            full[at] = t["size"].to_numpy()
            if "p" in t:
                p[:] = max(0.0, 1.0 - float(t["p"].sum())) / (spec.n_views - len(t))
                p[at] = t["p"].to_numpy(float)
            return cls(spec, full, p)
        p = t["p"].to_numpy(float) if "p" in t else np.full(len(t), 1.0 / len(t))
        return cls(spec, t["size"].to_numpy(float), p)

    @property
    def shape(self) -> tuple[int, ...]:
        return tuple(d.radix for d in reversed(self.spec.dims))

    @property
    def base(self) -> float:
        return float(self.size[-1])

    def block(self, view: int) -> tuple[slice, ...]:
        """Where the views that ``view`` answers lie."""
        if view not in self._blocks:
            self._blocks[view] = tuple(slice(0, d.radix - k) for d, k in zip(reversed(self.spec.dims), reversed(self.spec.levels_of(view)), strict=True))
        return self._blocks[view]

    def costs(self, picks: list[int]) -> np.ndarray:
        cost = np.full(self.shape, self.base)
        for v in picks:
            b = self.block(v)
            np.minimum(cost[b], self.size[v], out=cost[b])
        return cost

    def aqc(self, cost: np.ndarray) -> float:
        return float((cost.ravel() * self.p).sum())

    def benefit(self, view: int, cost: np.ndarray, weights: np.ndarray | None = None) -> float:
        b = self.block(view)
        saved = cost[b] - self.size[view]
        np.maximum(saved, 0.0, out=saved)
        if weights is not None:
            saved *= weights[b]
        return float(saved.sum())

    def order_key(self, view: int) -> tuple:
        return (self.size[view], sum(k < d.radix - 1 for d, k in zip(self.spec.dims, self.spec.levels_of(view), strict=True)), view)

    def smallest(self) -> list[int]:
        return [v for v in sorted(range(len(self.size) - 1), key=self.order_key) if np.isfinite(self.size[v])]


def density_order(g: Grid, space: float = float("inf"), weighted: bool = False, fit: str = "strict", on_misfit: str = "stop", lazy: bool = True, stop_at_zero: bool = False, most: int | None = None) -> list[tuple[int, float, float, float]]:
    """(view, benefit, density, space left) in the order of greatest benefit per tuple.

    Lazy: a view's density can only fall as others are picked, so a stale score is an upper
    bound and only the head of the heap is scored again.
    """
    weights = g.p.reshape(g.shape) if weighted else None
    cost, left, out = np.full(g.shape, g.base), float(space), []
    keys = {v: g.order_key(v) for v in range(len(g.size) - 1) if np.isfinite(g.size[v])}

    def score(v: int) -> tuple[float, float]:
        b = g.benefit(v, cost, weights)
        return b, b / float(g.size[v]) if g.size[v] > 0 else float("inf")

    fresh = {v: score(v) for v in keys}
    heap = [(-fresh[v][1], keys[v], v, 0) for v in keys]
    heapq.heapify(heap)
    round_no = 0
    while heap and (most is None or len(out) < most):
        if lazy:
            d, key, v, when = heapq.heappop(heap)
            if when < round_no:
                fresh[v] = score(v)
                heapq.heappush(heap, (-fresh[v][1], key, v, round_no))
                continue
        else:
            fresh = {x[2]: score(x[2]) for x in heap}
            d, key, v, _ = min((-fresh[x[2]][1], x[1], x[2], 0) for x in heap)
            heap = [x for x in heap if x[2] != v]
        b, density = fresh[v]
        if stop_at_zero and b <= 0:
            break
        if not (g.size[v] < left or (fit != "strict" and g.size[v] == left)):
            if on_misfit == "stop":
                break
            continue
        left -= float(g.size[v])
        out.append((v, b, density, left))
        box = g.block(v)
        np.minimum(cost[box], g.size[v], out=cost[box])
        round_no += 1
    return out


def pick_density(lat: DataFrame, spec: CubeSpec, space: float, weighted: bool = False, fit: str = "strict", on_misfit: str = "stop", engine: str = "lazy", stop_at_zero: bool = False) -> DataFrame:
    """Greedy by benefit per tuple: picks with benefit and density. Engines: lazy, arrays, frames."""
    if engine == "frames":
        return _pick_density_frames(lat, spec, space, weighted, fit)
    rows = density_order(Grid.of(lat, spec), space, weighted, fit, on_misfit, engine == "lazy", stop_at_zero)
    g = [(k + 1, v, None, left, b, d, None) for k, (v, b, d, left) in enumerate(rows)]
    picked = lat.sparkSession.createDataFrame(g, PICKS)
    return picked.drop("size").join(lat.select("view_id", F.col("size").cast("double").alias("size")), "view_id").select("pick_no", "view_id", "size", "space_left", "benefit", "density")


def _pick_density_frames(lat: DataFrame, spec: CubeSpec, space: float, weighted: bool, fit: str) -> DataFrame:
    """One aggregation over derivation pairs and one top-1 a pick; costs are carried as a frame."""
    spark = lat.sparkSession
    sizes = lat.select("view_id", F.col("size").cast("double").alias("size"), "level_no", "is_base", *(["p"] if weighted else [])).persist()
    pairs = derivation_pairs(spark, spec).persist()
    base = sizes.where("is_base").first()["size"]
    cost = sizes.select(F.col("view_id").alias("desc_id"), F.lit(base).alias("cost"), (F.col("p") if weighted else F.lit(1.0)).alias("w"))
    left, out, gone = float(space), [], [spec.base_id]
    while len(gone) < spec.n_views:
        saved = F.col("w") * F.greatest(F.lit(0.0), F.col("cost") - F.col("size"))
        cand = pairs.join(F.broadcast(sizes.where(~F.col("view_id").isin(gone)).withColumnRenamed("view_id", "anc_id")), "anc_id").join(cost, "desc_id")
        best = cand.groupBy("anc_id", "size", "level_no").agg(F.sum(saved).alias("b")).withColumn("d", F.col("b") / F.col("size")).orderBy(F.desc("d"), "size", "level_no", "anc_id").first()
        if best is None or not (best["size"] < left or (fit != "strict" and best["size"] == left)):
            break
        left -= best["size"]
        out.append((len(out) + 1, best["anc_id"], best["size"], left, best["b"], best["d"]))
        gone.append(best["anc_id"])
        under = pairs.where(F.col("anc_id") == best["anc_id"]).select("desc_id", F.lit(best["size"]).alias("s"))
        cost = cost.join(F.broadcast(under), "desc_id", "left").select("desc_id", F.least("cost", F.coalesce("s", "cost")).alias("cost"), "w")
        if len(out) % 8 == 0:
            cost = cost.checkpoint() if spark.sparkContext._jsc.sc().getCheckpointDir().isDefined() else spark.createDataFrame(cost.collect(), cost.schema)  # a row a view
    return spark.createDataFrame(out, "pick_no int, view_id long, size double, space_left double, benefit double, density double")


def exhaustive_table(lat: DataFrame, spec: CubeSpec) -> DataFrame:
    """(subset, used, aqc, benefit) of every subset of candidate views; bit k is the k-th candidate.

    One row a subset and no join: each view's cost is the least over its ancestors' bits.
    """
    g = Grid.of(lat, spec)
    cand = [v for v in range(spec.n_views - 1) if np.isfinite(g.size[v])]
    if len(cand) > MOST_EXHAUSTIVE:
        raise ValueError(f"{len(cand)} candidates; all subsets are tried up to {MOST_EXHAUSTIVE}")
    lv = [spec.levels_of(v) for v in range(spec.n_views)]
    s = F.col("subset")
    used, aqc = F.lit(0.0), F.lit(0.0)
    for k, v in enumerate(cand):
        used = used + F.when(s.bitwiseAND(1 << k) != 0, F.lit(float(g.size[v]))).otherwise(0.0)
    for v in range(spec.n_views):
        c = F.lit(g.base)
        above = sorted((u for u in cand if all(a >= b for a, b in zip(lv[v], lv[u], strict=True))), key=lambda u: -g.size[u])
        for u in above:  # the smallest is asked first
            c = F.when(s.bitwiseAND(1 << cand.index(u)) != 0, F.lit(float(g.size[u]))).otherwise(c)
        aqc = aqc + F.lit(float(g.p[v])) * c
    return lat.sparkSession.range(1 << len(cand)).select(F.col("id").alias("subset")).withColumn("used", used).withColumn("aqc", aqc).withColumn("benefit", F.lit(g.base) - F.col("aqc"))


def pick_exhaustive(lat: DataFrame, spec: CubeSpec, space: float, fit: str = "inclusive") -> DataFrame:
    """(subset, used, aqc, benefit) of the best subset that fits; ties to less space, then lower mask."""
    t = exhaustive_table(lat, spec)
    ok = F.col("used") < space if fit == "strict" else F.col("used") <= space
    return t.where(ok).orderBy("aqc", "used", "subset").limit(1)


def optimum_curve(lat: DataFrame, spec: CubeSpec, budgets: list[float]) -> DataFrame:
    """(space, aqc) of the exhaustive optimum at each budget: one pass over all subsets."""
    b = lat.sparkSession.createDataFrame([(float(x),) for x in budgets], "space double")
    return exhaustive_table(lat, spec).join(F.broadcast(b), F.col("used") <= F.col("space")).groupBy("space").agg(F.min("aqc").alias("aqc"))


@dataclass
class Filled:
    """Whole picks and the chunks of one or more further views."""

    whole: list[int]
    parts: list[tuple[int, int, int, float]]  # view, chunks stored, chunks in all, chunk size
    aqc: float
    space_left: float


def fill(g: Grid, whole: list[int], left: float, chunks_of: dict[int, int], rank: str = "view", most: int = 1, show_unfilled: bool = False) -> Filled:
    """Store as many chunks as fit of the view with the best density, up to ``most`` views.

    ``show_unfilled``: a view of which not one chunk fits is a part of zero chunks.
    """
    cost = g.costs(whole)
    source = np.full(g.shape, len(g.size) - 1)
    for v in sorted(whole, key=lambda v: (-g.size[v], -v)):
        source[g.block(v)] = np.where(cost[g.block(v)] == g.size[v], v, source[g.block(v)])
    open_ = [v for v in range(len(g.size) - 1) if v not in set(whole) and np.isfinite(g.size[v]) and g.size[v] > 0]
    parts: list[tuple[int, int, int, float]] = []
    lv = [np.array(g.spec.levels_of(v)) for v in range(len(g.size))]

    def under(u: int) -> np.ndarray:
        """Among the views u answers, those whose source lies strictly above u."""
        src = source[g.block(u)]
        ids, at = np.unique(src, return_inverse=True)
        ok = np.array([s != u and bool((lv[u] >= lv[s]).all()) for s in ids])
        return ok[at].reshape(src.shape)

    def density(u: int) -> float:
        saved = np.maximum(0.0, cost[g.block(u)] - g.size[u])
        return float((saved * under(u) if rank == "chunk" else saved).sum() / g.size[u])

    while open_ and len(parts) < most:
        u = min(open_, key=lambda v: (-density(v), g.order_key(v)))
        open_.remove(u)
        n = chunks_of.get(u, 1)
        piece = float(g.size[u]) / n
        k = min(n, int(left // piece)) if piece > 0 else 0
        if k < 1:
            if show_unfilled:
                parts.append((u, 0, n, piece))
            if most == 1:
                break
            continue
        box = g.block(u)
        saved = np.maximum(0.0, cost[box] - g.size[u]) * under(u)
        cost[box] = cost[box] - k / n * saved
        left -= float(k * piece)
        parts.append((u, k, n, piece))
    return Filled(whole, parts, g.aqc(cost), left)


def _take(g: Grid, order: list[int], space: float, fit: str) -> tuple[list[int], float]:
    left, out = float(space), []
    for v in order:
        if not (g.size[v] < left or (fit != "strict" and g.size[v] == left)):
            break
        left -= float(g.size[v])
        out.append(v)
    return out, left


def _filled_frame(spark: SparkSession, g: Grid, f: Filled, space: float) -> DataFrame:
    rows, left = [], float(space)
    for k, v in enumerate(f.whole):
        left -= float(g.size[v])
        rows.append((k + 1, v, float(g.size[v]), left, None))
    for u, k, _, piece in f.parts:
        left -= float(k * piece)
        rows.append((len(rows) + 1, u, float(k * piece), left, k))
    return spark.createDataFrame(rows, "pick_no int, view_id long, size double, space_left double, chunks long")


def pick_density_chunked(lat: DataFrame, spec: CubeSpec, space: float, chunks_of: dict[int, int], rank: str = "view", fit: str = "strict", max_partial_views: int = 1, show_unfilled: bool = False) -> tuple[DataFrame, float]:
    """Density greedy, then chunks of the next best view: (picks, average query cost)."""
    g = Grid.of(lat, spec)
    whole = [x[0] for x in density_order(g, space, fit=fit)]
    f = fill(g, whole, float(space - sum(g.size[v] for v in whole)), chunks_of, rank, max_partial_views, show_unfilled)
    return _filled_frame(lat.sparkSession, g, f, space), f.aqc


def pick_smallest_chunked(lat: DataFrame, spec: CubeSpec, space: float, chunks_of: dict[int, int], rank: str = "view", fit: str = "strict", max_partial_views: int = 1, show_unfilled: bool = False) -> tuple[DataFrame, float]:
    """Smallest-first, then chunks of the next best view: (picks, average query cost)."""
    g = Grid.of(lat, spec)
    whole, left = _take(g, g.smallest(), space, fit)
    f = fill(g, whole, left, chunks_of, rank, max_partial_views, show_unfilled)
    return _filled_frame(lat.sparkSession, g, f, space), f.aqc


def pick_none(lat: DataFrame) -> DataFrame:
    return lat.sparkSession.createDataFrame([], "pick_no int, view_id long, size double, space_left double")


def pick_all(lat: DataFrame) -> DataFrame:
    return pick_smallest(lat, float("inf"))


def pick_density_many(lattices: DataFrame, specs: dict[str, CubeSpec], share: float) -> DataFrame:
    """Lazy greedy over many independent lattices side by side: (cube, pick_no, view_id, density).

    ``lattices`` has (cube, view_id, size); each cube's space is ``share`` of its whole cube.
    """

    def run(key, t):
        import pandas as pd

        spec = specs[key[0]]
        size = t.sort_values("view_id")["size"].to_numpy(float)
        g = Grid(spec, size, np.full(len(size), 1.0 / len(size)))
        got = density_order(g, share * float(size[:-1].sum()))
        return pd.DataFrame([(key[0], k + 1, v, d) for k, (v, _, d, _) in enumerate(got)], columns=["cube", "pick_no", "view_id", "density"])

    return lattices.groupBy("cube").applyInPandas(run, "cube string, pick_no int, view_id long, density double")
