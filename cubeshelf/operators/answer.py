"""Materialised views and the answers they give: whole, filtered, or mixed from chunks."""

from __future__ import annotations

import json
import re
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec, Measure
from .chunks import ChunkGrid, split_hits

#: How a stored part is aggregated again: fixed by distributivity.
REAGG = {"sum": F.sum, "count": F.sum, "min": F.min, "max": F.max, "sumsq": F.sum, "sketch": lambda c: F.hll_union_agg(c)}

#: Type of stored sums, so that they do not depend on the order of rows: 26 digits before and
#: 12 after the point.
SUM_TYPE = "decimal(38,12)"


def parts_of(measures: tuple[Measure, ...]) -> list[tuple[str, str, str | None]]:
    """(column, kind, input) stored for the measures; avg and var keep sums, counts and squares."""
    out: dict[str, tuple[str, str, str | None]] = {}
    for m in measures:
        if m.kind in ("sum", "count", "min", "max"):
            out[m.name] = (m.name, m.kind, m.column)
        elif m.kind in ("avg", "var"):
            for k, kind in (("s", "sum"), ("n", "count"), *((("q", "sumsq"),) if m.kind == "var" else ())):
                out[f"_{k}_{m.column}"] = (f"_{k}_{m.column}", kind, m.column)
        elif m.kind == "distinct":
            out[f"_h_{m.column}"] = (f"_h_{m.column}", "sketch", m.column)
        else:
            raise ValueError(f"{m.name}: {m.kind} cannot be put together from parts; read the base")
    return list(out.values())


def _first(kind: str, column: str | None) -> Column:
    c = F.col(column) if column else F.lit(1)
    exact = lambda x: F.sum(x.cast(SUM_TYPE))
    return {"sum": lambda: exact(c), "count": lambda: F.count(c), "min": lambda: F.min(c), "max": lambda: F.max(c), "sumsq": lambda: F.sum(c.cast("double") * c.cast("double")), "sketch": lambda: F.hll_sketch_agg(F.xxhash64(c))}[kind]()


def aggregate(df: DataFrame, columns: list[str], measures: tuple[Measure, ...]) -> DataFrame:
    """View of the base table: grouping columns and stored parts."""
    return df.groupBy(*columns).agg(*[_first(kind, c).alias(name) for name, kind, c in parts_of(measures)])


def roll_up(view: DataFrame, columns: list[str], measures: tuple[Measure, ...]) -> DataFrame:
    """A coarser view from a stored one."""
    return view.groupBy(*columns).agg(*[REAGG[kind](name).alias(name) for name, kind, _ in parts_of(measures)])


def finish(view: DataFrame, columns: list[str], measures: tuple[Measure, ...]) -> DataFrame:
    """Measures from parts."""
    out = []
    for m in measures:
        if m.kind == "avg":
            out.append((F.col(f"_s_{m.column}").cast("double") / F.col(f"_n_{m.column}")).alias(m.name))
        elif m.kind == "var":
            s, n, q = (F.col(f"_{k}_{m.column}").cast("double") for k in "snq")
            out.append(((q - s * s / n) / n).alias(m.name))
        elif m.kind == "distinct":
            out.append(F.hll_sketch_estimate(f"_h_{m.column}").alias(m.name))
        else:
            out.append(F.col(m.name))
    return view.select(*columns, *out)


class ViewStore:
    """Views as Parquet folders under ``root`` with one manifest row each."""

    def __init__(self, spark: SparkSession, root: str, spec: CubeSpec, base: DataFrame, grid: ChunkGrid | None = None):
        self.spark, self.root, self.spec, self.base, self.grid = spark, root.rstrip("/"), spec, base, grid
        self.manifest: dict[int, dict] = {}

    def write(self, view_id: int, frame: DataFrame, chunks: list[int] | None = None) -> None:
        """Write a view, or the chunks of one that ``frame`` holds, to a path of its own; only then
        does the manifest point there and the older version go."""
        path = f"{self.root}/view={view_id}-{uuid.uuid4().hex[:8]}"
        if chunks is not None:  # files hold ranges of chunks, so a chunk filter skips row groups and files
            frame = frame.repartitionByRange("chunk_no").sortWithinPartitions("chunk_no")
        frame.write.parquet(path)
        old = self.manifest.get(view_id)
        self.manifest[view_id] = {"path": path, "rows": self.spark.read.parquet(path).count(), "chunks": chunks}
        if old:
            self._remove(old["path"])

    def _remove(self, path: str) -> None:
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(p, True)

    def write_chunks(self, view_id: int, chunks: list[int]) -> None:
        """Store some chunks of a view, computed from the base's rows in those chunks alone."""
        cols = self.view_columns(view_id)
        want = self.spark.createDataFrame([(int(c),) for c in chunks], "chunk_no long")
        self.write(view_id, fill_missing(self.base, self.spec, self.grid, cols, want), sorted(map(int, chunks)))

    def read_chunks(self, view_id: int, chunks: list[int]) -> DataFrame:
        """Direct access to stored chunks: the filter reaches the scan."""
        return self.read(view_id).where(F.col("chunk_no").isin([int(c) for c in chunks]))

    def save_manifest(self) -> DataFrame:
        rows = [(v, m["path"], m["rows"], json.dumps(m["chunks"])) for v, m in sorted(self.manifest.items())]
        df = self.spark.createDataFrame(rows, "view_id long, path string, rows long, chunks string")
        df.coalesce(1).write.mode("overwrite").parquet(f"{self.root}/manifest")
        return df

    def load_manifest(self) -> None:
        rows = self.spark.read.parquet(f"{self.root}/manifest").collect()
        self.manifest = {r["view_id"]: {"path": r["path"], "rows": r["rows"], "chunks": json.loads(r["chunks"])} for r in rows}

    def read(self, view_id: int) -> DataFrame:
        return self.spark.read.parquet(self.manifest[view_id]["path"])

    def _answers(self, fine: int, columns: list[str]) -> bool:
        need = self.spec.levels_of(self.spec.id_of(self.spec_columns(columns)))
        return all(a >= b for a, b in zip(need, self.spec.levels_of(fine), strict=True))

    def spec_columns(self, columns: list[str]) -> list[str]:
        """The finest asked level of each dimension."""
        out = []
        for d in self.spec.dims:
            mine = [c for c in d.levels if c in columns]
            out += mine[:1]
        return out

    def source_of(self, columns: list[str]) -> int | None:
        """Smallest stored whole view that answers a grouping, or None for the base."""
        ok = [v for v, m in self.manifest.items() if m["chunks"] is None and self._answers(v, columns)]
        return min(ok, key=lambda v: (self.manifest[v]["rows"], v), default=None)

    def materialise_all(self, picks: list[int]) -> None:
        """Finest picks first, each from the smallest view already stored, else from the base."""
        detail = lambda v: -sum(d.radix - 1 - k for d, k in zip(self.spec.dims, self.spec.levels_of(v), strict=True))
        for v in sorted(picks, key=detail):
            cols = self.view_columns(v)
            src = self.source_of(cols)
            frame = aggregate(self.base, cols, self.spec.measures) if src is None else roll_up(self.read(src), cols, self.spec.measures)
            self.write(v, frame)

    def view_columns(self, view_id: int) -> list[str]:
        """A view keeps its levels and all coarser ones, which depend on them."""
        out = []
        for d, k in zip(self.spec.dims, self.spec.levels_of(view_id), strict=True):
            out += d.levels[k:]
        return out

    def answer(self, columns: list[str], where: Column | None = None, where_columns: tuple[str, ...] = ()) -> DataFrame:
        """GROUP BY ``columns`` of rows that pass ``where``, from the cheapest stored view.

        The filter's columns join the needed set, so a view without them is not used.
        """
        src = self.source_of([*columns, *where_columns])
        x = self.base if src is None else self.read(src)
        x = x.where(where) if where is not None else x
        x = aggregate(x, columns, self.spec.measures) if src is None else roll_up(x, columns, self.spec.measures)
        return finish(x, columns, self.spec.measures)

    def sql(self, columns: list[str], text: str) -> DataFrame:
        """Run SQL over ``{view}``, which stands for the cheapest stored view with these columns."""
        src = self.source_of(columns)
        x = aggregate(self.base, columns, self.spec.measures) if src is None else roll_up(self.read(src), columns, self.spec.measures)
        return self.spark.sql(text, view=finish(x, columns, self.spec.measures))

    def answer_chunked(self, view_id: int, columns: list[str]) -> DataFrame:
        """A grouping answered from a view's stored chunks and, for the others, from the base."""
        m = self.manifest[view_id]
        return answer_mixed(self.base, self.spec, self.grid, self.view_columns(view_id), self.read(view_id), m["chunks"], columns)

    def ask(self, text: str) -> DataFrame:
        """SQL over ``{cube}``, a table of all dimension columns and measures, from the cheapest view.

        A dimension column that the text names, in whatever place, is needed; ``{cube}`` then
        stands for the cube grouped by those columns, so sums, counts, least and greatest
        values are aggregated again by the text itself.
        """
        said = {x.lower() for x in re.findall(r"[A-Za-z_][A-Za-z_0-9]*", text)}
        need = [c for d in self.spec.dims for c in d.levels if c.lower() in said]
        src = self.source_of(need)
        x = aggregate(self.base, need, self.spec.measures) if src is None else roll_up(self.read(src), need, self.spec.measures)
        return self.spark.sql(text, cube=finish(x, need, self.spec.measures))

    def refresh(self, delta: DataFrame) -> None:
        """Fold appended base rows into every stored view; of a view in chunks, into those stored."""
        for v, m in list(self.manifest.items()):
            cols = self.view_columns(v)
            if m["chunks"] is None:
                self.write(v, roll_up(self.read(v).unionByName(aggregate(delta, cols, self.spec.measures)), cols, self.spec.measures))
            else:
                have = self.spark.createDataFrame([(c,) for c in m["chunks"]], "chunk_no long")
                new = fill_missing(delta, self.spec, self.grid, cols, have)
                both = self.read(v).unionByName(new)
                self.write(v, roll_up(both, [*cols, "chunk_no"], self.spec.measures), m["chunks"])
        self.base = self.base.unionByName(delta, allowMissingColumns=True)


def answer_mixed(base: DataFrame, spec: CubeSpec, grid: ChunkGrid, view: list[str], stored: DataFrame, stored_chunks: list[int], columns: list[str]) -> DataFrame:
    """Answer a coarser grouping from a view's stored chunks and, for the rest, from the base.

    ``stored`` holds the view's parts with ``chunk_no``; the base is read only where its rows
    fall in chunks that are missing, by ranges of the view's columns that reach the scan.
    """
    spark = base.sparkSession
    have = spark.createDataFrame([(int(c),) for c in stored_chunks], "chunk_no long")
    wanted = grid.chunks_for(spark, view, {})
    _, missing = split_hits(wanted, have)
    rest = grid.with_chunks(grid.prune(base, view, missing), view).join(F.broadcast(missing), "chunk_no", "left_semi")
    both = stored.join(F.broadcast(have), "chunk_no", "left_semi").drop("chunk_no").unionByName(aggregate(rest, view, spec.measures))
    return finish(roll_up(both, columns, spec.measures), columns, spec.measures)


def fill_missing(base: DataFrame, spec: CubeSpec, grid: ChunkGrid, view: list[str], missing: DataFrame) -> DataFrame:
    """The missing chunks of a view, computed from a finer table: only its rows in those chunks."""
    rest = grid.with_chunks(grid.prune(base, view, missing), view).join(F.broadcast(missing), "chunk_no", "left_semi")
    return grid.with_chunks(aggregate(rest, view, spec.measures), view)


def measured_reads(df: DataFrame, name: str = "reads"):
    """(frame, observation): rows that pass this point are counted as the query runs."""
    from pyspark.sql import Observation

    o = Observation(name)
    return df.observe(o, F.count(F.lit(1)).alias("rows")), o


def replay(store: ViewStore, lat: DataFrame, n_queries: int) -> DataFrame:
    """(view_id, n, cost): template queries drawn by probability through a fixed hash, and what they read."""
    from pyspark.sql import Window as W

    cum = F.sum("p").over(W.orderBy("view_id").rowsBetween(W.unboundedPreceding, 0))
    hi = lat.select("view_id", cum.alias("hi"), (cum - F.col("p")).alias("lo"))
    draws = store.spark.range(n_queries).select(((F.pmod(F.xxhash64("id"), F.lit(1 << 30)) + 0.5) / float(1 << 30)).alias("u"))
    got = draws.join(F.broadcast(hi), (F.col("u") > F.col("lo")) & (F.col("u") <= F.col("hi"))).groupBy("view_id").agg(F.count("*").alias("n"))
    base = store.base.count()
    cost = [(v, float(store.manifest[s]["rows"] if (s := store.source_of(store.spec.columns_of(v))) is not None else base)) for v in range(store.spec.n_views)]
    return got.join(F.broadcast(store.spark.createDataFrame(cost, "view_id long, cost double")), "view_id")
