"""Views in chunks: ranges of values a dimension, chunk numbers, and which chunks a query needs."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from math import prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.spec import CubeSpec

#: Distinct values of a dimension up to which each value's range is kept in a dictionary.
MOST_DICTIONARY = 1_000_000


def _bounds_by_rank(values: DataFrame, n: int, r: int) -> list:
    """First values of ranges 1 to r - 1 in equal counts, exact: the first n mod r ranges hold one more.

    Values are dealt by sorted ranges and counted; only partitions that hold a bound are ranked.
    """
    size, more = divmod(n, r)
    starts = [k * size + min(k, more) for k in range(1, r)]
    dealt = values.repartitionByRange("value").select("value", F.spark_partition_id().alias("part")).persist()
    ranked, before = [], 0
    for part, count in sorted(dealt.groupBy("part").count().collect()):
        inside = [s - before + 1 for s in starts if before <= s < before + count]
        if inside:
            rank = F.row_number().over(W.partitionBy("part").orderBy("value"))
            ranked.append(dealt.where(F.col("part") == part).select("value", rank.alias("rank")).where(F.col("rank").isin(inside)).select("value"))
        before += count
    out = sorted(x["value"] for x in reduce(DataFrame.unionAll, ranked).collect()) if ranked else []
    dealt.unpersist()
    return out


@dataclass
class ChunkGrid:
    """``ranges``: ranges a column; ``dicts``: (value, range_no) of each; ``bounds``: upper bounds
    instead, for columns with more values than a dictionary should hold."""

    spec: CubeSpec
    ranges: dict[str, int]
    dicts: dict[str, DataFrame]
    bounds: dict[str, list]

    @classmethod
    def fit(cls, df: DataFrame, spec: CubeSpec, ranges: dict[str, int]) -> ChunkGrid:
        """Ranges of equal counts of distinct values, ordered by value, numbered from 0."""
        dicts, bounds = {}, {}
        for c, r in ranges.items():
            values = df.select(F.col(c).alias("value")).where("value is not null").distinct()
            n = values.count()
            if n <= MOST_DICTIONARY:
                # one task numbers at most MOST_DICTIONARY values
                dicts[c] = values.select("value", (F.ntile(r).over(W.orderBy("value")) - 1).alias("range_no"))
            else:
                bounds[c] = _bounds_by_rank(values, n, r)
        return cls(spec, dict(ranges), dicts, bounds)

    @classmethod
    def explicit(cls, spec: CubeSpec, bounds: dict[str, list]) -> ChunkGrid:
        """Ranges by the upper bounds given (exclusive), one more than there are bounds."""
        return cls(spec, {c: len(b) + 1 for c, b in bounds.items()}, {}, dict(bounds))

    @classmethod
    def align(cls, df: DataFrame, spec: CubeSpec, dim: str, ranges: int) -> ChunkGrid:
        """Ranges cut at the coarsest level; a finer value falls in its coarse value's range."""
        d = next(x for x in spec.dims if x.name == dim)
        top = df.select(F.col(d.levels[-1]).alias("top")).where("top is not null").distinct().select("top", (F.ntile(ranges).over(W.orderBy("top")) - 1).alias("range_no"))
        dicts = {d.levels[-1]: top.withColumnRenamed("top", "value")}
        for c in d.levels[:-1]:
            pairs = df.select(F.col(c).alias("value"), F.col(d.levels[-1]).alias("top")).where("value is not null").groupBy("value").agg(F.min("top").alias("top"))
            dicts[c] = pairs.join(F.broadcast(top), "top").select("value", "range_no")
        return cls(spec, dict.fromkeys(d.levels, ranges), dicts, {})

    def n_chunks(self, columns: list[str]) -> int:
        return prod((self.ranges[c] for c in columns), start=1)

    def with_ranges(self, df: DataFrame, columns: list[str]) -> DataFrame:
        """Add ``_r_<column>`` range numbers; null falls in range 0."""
        for c in columns:
            if c in self.dicts:
                d = self.dicts[c].select(F.col("value").alias(c), F.col("range_no").alias(f"_r_{c}"))
                df = df.join(F.broadcast(d), c, "left").withColumn(f"_r_{c}", F.coalesce(f"_r_{c}", F.lit(0)))
            else:
                at = sum((F.coalesce((F.col(c) >= F.lit(b)).cast("int"), F.lit(0)) for b in self.bounds[c]), F.lit(0))
                df = df.withColumn(f"_r_{c}", at)
        return df

    def chunk_no(self, columns: list[str]) -> Column:
        """Mixed radix of range numbers, the first dimension fastest."""
        out, w = F.lit(0).cast("long"), 1
        for c in columns:
            out = out + F.col(f"_r_{c}").cast("long") * w
            w *= self.ranges[c]
        return out

    def with_chunks(self, df: DataFrame, columns: list[str]) -> DataFrame:
        x = self.with_ranges(df, columns).withColumn("chunk_no", self.chunk_no(columns))
        return x.drop(*[f"_r_{c}" for c in columns])

    def chunk_map(self, spark: SparkSession, anc: list[str], desc: list[str]) -> DataFrame:
        """(anc_chunk, desc_chunk): which chunks of the finer view make up each of the coarser."""
        a, w, to, step = F.col("id"), 1, F.lit(0).cast("long"), {}
        for c in desc:
            step[c] = w
            w *= self.ranges[c]
        w = 1
        for c in anc:
            if c in step:
                to = to + F.pmod(F.expr(f"id div {w}"), F.lit(self.ranges[c])) * step[c]
            w *= self.ranges[c]
        return spark.range(self.n_chunks(anc)).select(a.alias("anc_chunk"), to.cast("long").alias("desc_chunk"))

    def chunks_for(self, spark: SparkSession, columns: list[str], allowed: dict[str, list[int]]) -> DataFrame:
        """(chunk_no) of the chunks whose ranges are allowed; columns not named allow all."""
        x, w = spark.range(self.n_chunks(columns)), 1
        for c in columns:
            if c in allowed:
                x = x.where(F.pmod(F.expr(f"id div {w}"), F.lit(self.ranges[c])).isin([int(k) for k in allowed[c]] or [-1]))
            w *= self.ranges[c]
        return x.select(F.col("id").alias("chunk_no"))

    def prune(self, df: DataFrame, columns: list[str], chunks: DataFrame) -> DataFrame:
        """Rows that can fall in ``chunks``, by value ranges of each column that a scan can use.

        A superset: columns are judged one by one. Range 0 also takes null and values that a
        dictionary does not know, so a column whose range 0 is asked for is not cut.
        """
        w = 1
        for c in columns:
            n = self.ranges[c]
            digit = F.pmod(F.expr(f"chunk_no div {w}"), F.lit(n))
            asked = sorted(r[0] for r in chunks.select(digit.alias("r")).distinct().collect())  # a row a range
            w *= n
            if len(asked) == n or (asked and asked[0] == 0):
                continue
            if c in self.dicts:
                ends = self.dicts[c].where(F.col("range_no").isin(asked or [-1])).groupBy("range_no").agg(F.min("value"), F.max("value")).collect()
                cut = [F.col(c).between(F.lit(r[1]), F.lit(r[2])) for r in ends]
            else:
                b = self.bounds[c]
                cut = [(F.col(c) >= F.lit(b[k - 1])) & ((F.col(c) < F.lit(b[k])) if k < len(b) else F.lit(True)) for k in asked]
            df = df.where(reduce(Column.__or__, cut, F.lit(False)))
        return df

    def ranges_of(self, column: str, low, high) -> list[int]:
        """Ranges that meet [low, high]."""
        if column in self.dicts:
            rows = self.dicts[column].where((F.col("value") >= F.lit(low)) & (F.col("value") <= F.lit(high))).select("range_no").distinct().collect()
            return sorted(r[0] for r in rows)
        b = self.bounds[column]
        return list(range(sum(low >= x for x in b), sum(high >= x for x in b) + 1))


def split_hits(wanted: DataFrame, stored: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Chunks of a query that are stored, and those that are missing."""
    return wanted.join(stored, "chunk_no", "left_semi"), wanted.join(stored, "chunk_no", "left_anti")


def chunk_sizes(view: DataFrame) -> DataFrame:
    """(chunk_no, size) as stored: chunks of a skewed view are not alike."""
    return view.groupBy("chunk_no").agg(F.count("*").alias("size"))


def chunk_probabilities(lat: DataFrame, chunks_of: dict[int, int]) -> DataFrame:
    """(view_id, chunks, p_chunk): a view's probability falls on each of its chunks alike."""
    n = F.create_map(*[x for v, k in chunks_of.items() for x in (F.lit(v).cast("long"), F.lit(k))])
    return lat.withColumn("chunks", F.coalesce(F.try_element_at(n, F.col("view_id")), F.lit(1))).select("view_id", "chunks", (F.col("p") / F.col("chunks")).alias("p_chunk"))


def choose_chunks(sizes: DataFrame, space: float, k: int | None = None, choose: str = "first") -> DataFrame:
    """Chunks to store: the first ``k``, or as many as fit by running size, densest or first."""
    order = W.orderBy(F.desc("size"), "chunk_no") if choose == "densest" else W.orderBy("chunk_no")
    x = sizes.withColumn("used", F.sum("size").over(order.rowsBetween(W.unboundedPreceding, 0))).withColumn("n", F.row_number().over(order))
    return x.where((F.col("n") <= k) if k is not None else (F.col("used") <= space)).select("chunk_no", "size")


def dense_chunks(view: DataFrame, grid: ChunkGrid, column: str, measure: str) -> DataFrame:
    """One-dimensional chunks as dense arrays: (chunk_no, first, cells), absent cells null.

    Worth it where most cells are filled; a chunk is bounded by its range of values.
    """
    if column in grid.dicts:
        known = grid.dicts[column]
    else:  # no dictionary of so many values: the view's own are ranged by the bounds
        own = view.select(column).where(F.col(column).isNotNull()).distinct()
        known = grid.with_ranges(own, [column]).select(F.col(column).alias("value"), F.col(f"_r_{column}").alias("range_no"))
    d = known.withColumn("pos", F.row_number().over(W.partitionBy("range_no").orderBy("value")) - 1)
    x = d.join(view.select(F.col(column).alias("value"), measure), "value", "left")
    return x.groupBy(F.col("range_no").cast("long").alias("chunk_no")).agg(F.min("value").alias("first"), F.expr(f"transform(array_sort(collect_list(struct(pos, {measure}))), s -> s.{measure})").alias("cells"))


def chunk_helps(spec: CubeSpec, u: int, v: int, source: int) -> bool:
    """Whether stored chunks of u can serve v, now read from ``source``: only if v ⪯ u ≺ source."""
    below = lambda a, b: all(x >= y for x, y in zip(spec.levels_of(a), spec.levels_of(b), strict=True))
    return below(v, u) and below(u, source) and u != source
