"""Sizes of views in tuples: estimated from counts of values, exact, sketched, sampled or declared."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.lattice import derivation_pairs
from ..plans.spec import CubeSpec
from .blocks import KIND, SENT, Joined, arrived, blocks, codes, dealt, met

#: Sketch aggregates of one pass over the data.
SKETCHES_A_PASS = 200
#: Rows that a task of the exact count holds, where values are spread evenly.
ROWS_A_TASK = 600_000


def group_estimate(combinations: Column, n_rows: Column | float) -> Column:
    """Expected distinct groups when ``n_rows`` rows fall at random on ``combinations``.

    n - n (1 - 1/n)^rows, by expm1 and log1p so that it holds for n far above 1e15.
    """
    n = combinations.cast("double")
    rows = F.lit(n_rows) if isinstance(n_rows, int | float) else n_rows
    return F.when(n <= 1, F.lit(1.0)).otherwise(-n * F.expm1(rows * F.log1p(-1 / n)))


def size_analytic(lat: DataFrame, spec: CubeSpec, n_rows: float, ndv: dict[str, int] | None = None) -> DataFrame:
    """``size`` by the estimate; the base view has the table's rows."""
    prod = F.lit(1.0)
    for k, d in enumerate(spec.dims):
        values = [float(ndv[c]) if ndv else float(d.ndv[j]) for j, c in enumerate(d.levels)]
        prod = prod * F.element_at(F.array(*map(F.lit, (*values, 1.0))), F.get("levels", F.lit(k)) + 1)
    return lat.withColumn("size", F.when(F.col("is_base"), F.lit(float(n_rows))).otherwise(group_estimate(prod, float(n_rows))))


def dimension_ndv(df: DataFrame, columns: list[str], exact: bool = True, rsd: float = 0.02) -> dict[str, int]:
    """Distinct values (null counts as one) of each column in one scan."""
    count = (lambda c: F.count_distinct(c)) if exact else (lambda c: F.approx_count_distinct(c, rsd))
    row = df.agg(*[(count(c) + F.max(F.col(c).isNull().cast("int"))).alias(f"c{k}") for k, c in enumerate(columns)]).first()
    return dict(zip(columns, row, strict=True))


def _counts_within(on: tuple[str, str] | None, cols: list[str], views: dict[int, list[str]], rest: list[str], by: str | None, tasks: int, base: int | None):
    """A task's groups of each view (its rows, of ``base``), and its distinct ``rest`` in blocks dealt by
    ``by``. ``on``: its rows meet a table there first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = []
        for b in batches:
            sent = pc.is_valid(b.column("_block"))
            held.append(b.filter(sent))
            yield b.filter(pc.invert(sent))  # counts of earlier steps pass by
        cuts = list(arrived(held, on, cols))
        held.clear()
        if not cuts:
            return
        t = pa.concat_tables(cuts)
        cuts.clear()
        n = t.num_rows
        if not n:
            return
        coded = {c: codes(t[c]) for c in cols}

        def groups(cs: list[str]) -> np.ndarray:
            key, width = np.zeros(n, np.int64), 1
            for c in cs:
                code, values = coded[c]
                k = max(1, len(values))
                if width * k >= 1 << 62:
                    u, key = np.unique(key, return_inverse=True)
                    width = len(u)
                key, width = key * k + code, width * k
            return key

        got = {}
        for v, cs in views.items():
            key = groups(cs)
            key.sort()  # np.unique hashes, which takes far longer
            got[v] = 1 + int(np.count_nonzero(key[1:] != key[:-1]))
        if base is not None:
            got[base] = n
        names = np.fromiter(got, np.int64)
        yield pa.RecordBatch.from_arrays([pa.array((names % tasks).astype(np.int32)), pa.array(names), pa.array(list(got.values()), pa.int64()), pa.nulls(len(got), pa.binary())], schema=SENT)
        if rest:
            key = groups(rest)
            order = np.argsort(key)
            first = order[np.append(True, np.diff(key[order]) != 0)]
            yield blocks(t.select(rest).take(pa.array(first)), by, tasks)

    return run


def exact_sizes(df: DataFrame | Joined, spec: CubeSpec, about: tuple[int, dict[str, int]] | None = None) -> DataFrame:
    """(view_id, size BIGINT): group counts of all views but the base, which has the table's rows.

    A view's groups never cross tasks where rows are dealt by one of its columns, so all views
    that keep the column are counted side by side after one shuffle by it, and their counts add
    up. Rows are dealt by the column of most values first; a task sends on its distinct rows
    without that column, and the views left go on the same way. No view has a shuffle of its
    own, rows travel as compressed blocks of columns and nothing is persisted. A task holds
    ``ROWS_A_TASK`` rows or so. Joins of a ``Joined`` are done by blocks too, and the last in the
    tasks of the first count where that deals by its column.

    ``about``: the table's rows and each column's values, near enough; they set the order and
    the number of tasks, never a size. Without it they are counted first, which reads ``df``
    a second time; a ``Joined`` needs it.
    """
    cols = list(dict.fromkeys(c for d in spec.dims for c in d.levels))

    def zeroed(x: DataFrame) -> DataFrame:
        """0.0 and -0.0 are one value."""
        return x.select(*[(F.col(c) + 0.0 if t in ("double", "float") and c in cols else F.col(c)).alias(c) for c, t in x.dtypes])

    rows = df.each(zeroed) if isinstance(df, Joined) else zeroed(df.select(*cols))
    if about is None:
        n_rows, *ndv = rows.agg(F.count("*"), *[F.approx_count_distinct(c) for c in cols]).first()
        about = n_rows, dict(zip(cols, ndv, strict=True))
    spark = (df.rows if isinstance(df, Joined) else df).sparkSession
    order = sorted(cols, key=lambda c: (about[1][c], c), reverse=True)
    todo, steps, held = {v: spec.columns_of(v) for v in range(1, spec.base_id)}, [], order
    for by in order:
        if views := {v: cs for v, cs in todo.items() if by in cs}:
            todo = {v: cs for v, cs in todo.items() if by not in cs}
            rest = [c for c in order if any(c in cs for cs in todo.values())]
            steps.append((by, held, views, rest))
            held = rest
    tasks = max(spark.sparkContext.defaultParallelism, -(-about[0] // ROWS_A_TASK))
    steps = steps or [(order[0], order, {}, [])]  # the base is the only view
    on, first = None, steps[0][0]
    if isinstance(rows, Joined) and (rows := rows.last(first)).tables[-1][0] == first:
        x, on = met(rows, order, tasks)
    else:
        x = dealt(rows, order, first, tasks).repartitionById(tasks, "_to")
    for k, (_, held, views, rest) in enumerate(steps):
        x = x.repartitionById(tasks, "_to") if k else x
        x = x.mapInArrow(_counts_within(None if k else on, held, views, rest, steps[k + 1][0] if rest else None, tasks, None if k else spec.base_id), KIND)
    sizes = dict.fromkeys(range(spec.n_views), 0) | {r["_view"]: r["n"] for r in x.groupBy("_view").agg(F.sum("_n").alias("n")).collect()}
    sizes[0] = min(1, sizes[spec.base_id])
    return spark.createDataFrame(sorted(sizes.items()), "view_id long, size long")


def cube_sizes(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The same by one ``cube`` for small flat inputs: it multiplies rows by the number of views."""
    cols = [d.levels[0] for d in spec.dims]
    n = len(cols)
    grouped = df.cube(*cols).agg(F.grouping_id().alias("g"))
    counts = grouped.groupBy("g").agg(F.count("*").alias("size"))
    # grouping_id sets the bit of what is aggregated away, first column highest
    kept = sum(((1 - F.col("g").bitwiseAND(1 << (n - 1 - k)).cast("boolean").cast("long")) * (1 << k) for k in range(n)), F.lit(0).cast("long"))
    rows = df.count()
    return counts.select(kept.alias("view_id"), "size").withColumn("size", F.when(F.col("view_id") == spec.base_id, F.lit(rows)).otherwise(F.col("size")))


def sketch_sizes(df: DataFrame, spec: CubeSpec, rsd: float = 0.02) -> DataFrame:
    """(view_id, size) by one mergeable sketch a view; a scan serves ``SKETCHES_A_PASS`` views."""
    views, out = list(range(1, spec.n_views - 1)), []
    for k in range(0, len(views), SKETCHES_A_PASS):
        part = views[k : k + SKETCHES_A_PASS]
        row = df.agg(*[F.approx_count_distinct(F.xxhash64(*spec.columns_of(v)), rsd).alias(f"v{v}") for v in part]).first()
        out += [(v, float(row[f"v{v}"])) for v in part]
    rows = float(df.count())
    out += [(spec.base_id, rows)] + ([(0, min(1.0, rows))] if spec.base_id else [])
    return df.sparkSession.createDataFrame(sorted(out), "view_id long, size double")


def sketch_states(df: DataFrame, spec: CubeSpec, by: list[str]) -> DataFrame:
    """HLL states of every view per ``by`` slice, to be merged by ``merge_states`` as data arrive."""
    aggs = [F.hll_sketch_agg(F.xxhash64(*spec.columns_of(v))).alias(f"v{v}") for v in range(1, spec.n_views)]
    return df.groupBy(*by).agg(*aggs)


def merge_states(states: DataFrame, spec: CubeSpec) -> DataFrame:
    row = states.agg(*[F.hll_sketch_estimate(F.hll_union_agg(f"v{v}")).alias(f"v{v}") for v in range(1, spec.n_views)])
    pairs = F.array(*[F.struct(F.lit(v).cast("long").alias("view_id"), F.col(f"v{v}").cast("double").alias("size")) for v in range(1, spec.n_views)])
    return row.select(F.explode(pairs).alias("x")).select("x.view_id", "x.size")


def sampled_sizes(df: DataFrame, spec: CubeSpec, fraction: float, seed: int = 7) -> DataFrame:
    """Scale-up of sampled group counts: each singleton stands for 1/sqrt(fraction) groups.

    One job for all views; the sample is reduced to its finest groups first.
    """
    rows = float(df.count())
    finest = df.sample(fraction=fraction, seed=seed).groupBy(*[c for d in spec.dims for c in d.levels]).agg(F.count("*").alias("n")).persist()
    ones, each = F.coalesce(F.sum((F.col("n") == 1).cast("long")), F.lit(0)), []
    for v in range(1, spec.base_id):
        groups = finest.groupBy(*spec.columns_of(v)).agg(F.sum("n").alias("n"))
        each.append(groups.agg(F.lit(v).cast("long").alias("view_id"), F.least(F.lit(rows), ones / fraction**0.5 + F.count("*") - ones).alias("size")))
    got = [tuple(r) for r in reduce(DataFrame.unionAll, each).collect()] if each else []
    finest.unpersist()
    ends = {0: min(1.0, rows)} | {spec.base_id: rows}
    return df.sparkSession.createDataFrame(sorted([*ends.items(), *got]), "view_id long, size double")


def with_sizes(lat: DataFrame, sizes: DataFrame) -> DataFrame:
    return lat.join(F.broadcast(sizes.select("view_id", F.col("size").cast("double").alias("size"))), "view_id")


def size_declared(lat: DataFrame, rows: dict[int, float]) -> DataFrame:
    s = lat.sparkSession.createDataFrame([(int(v), float(x)) for v, x in rows.items()], "view_id long, size double")
    return with_sizes(lat, s)


def monotone_sizes(lat: DataFrame, spec: CubeSpec) -> DataFrame:
    """Raise each size to the largest among its descendants, so that finer is never smaller."""
    pairs = derivation_pairs(lat.sparkSession, spec)
    top = pairs.join(lat.select(F.col("view_id").alias("desc_id"), F.col("size").alias("s")), "desc_id").groupBy(F.col("anc_id").alias("view_id")).agg(F.max("s").alias("size"))
    return lat.drop("size").join(top, "view_id")


def sizing_error(estimated: DataFrame, exact: DataFrame) -> DataFrame:
    """(view_id, estimated, actual, rel_error)."""
    e = estimated.select("view_id", F.col("size").cast("double").alias("estimated"))
    a = exact.select("view_id", F.col("size").cast("double").alias("actual"))
    return e.join(a, "view_id").withColumn("rel_error", F.abs(F.col("estimated") - F.col("actual")) / F.col("actual"))
