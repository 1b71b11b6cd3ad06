"""Staging in the shared folder, row clean-up and distributed connected components."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN_DIR: dict[str, str] = {}
#: Bits of ``possible``: 4 MB are broadcast, however many keys there are.
MARKED_BITS = 1 << 25
#: Bits that ``bitmap_construct_agg`` puts into one value.
_BITMAP = 1 << 15


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors share.

    It is the one the cluster names in ``spark.checkpoint.dir``. Only where that is
    unset (tests, one machine) a temporary folder is made and set for checkpoints.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _OWN_DIR:
        _OWN_DIR[app] = tempfile.mkdtemp(prefix="cubeshelf-")
        spark.sparkContext.setCheckpointDir(_OWN_DIR[app])
    return _OWN_DIR[app]


def scratch(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex[:12]}"


def stage(df: DataFrame, tag: str, codec: str = "zstd") -> DataFrame:
    """Write ``df`` to the shared folder and read it back: a cut in the lineage that
    survives the loss of any executor. The folder is kept on ``staged_at``."""
    spark = df.sparkSession
    path = scratch(spark, tag)
    df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def drop_stage(*frames: DataFrame) -> None:
    """Delete staged tables that nothing reads any more."""
    for df in frames:
        path = getattr(df, "staged_at", None)
        if path:
            remove(df.sparkSession, path)


def remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def width(spark: SparkSession) -> int:
    """Partitions for explicit deals: what the session uses for shuffles."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200")))


def possible(rows: DataFrame, key: str, keys: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``rows`` whose ``key``, taken as a long, may be among the one column of ``keys``, and the others,
    which surely are not. A join of the first is exact; the others need no shuffle for it.

    A key sets the bit of its hash, so that rows of other keys are among the first by chance
    only: a share of (keys / ``MARKED_BITS``) or less, and all of them at worst. ``keys`` and
    ``rows`` are read twice.
    """
    at = lambda c: F.pmod(F.xxhash64(F.col(c).cast("long")), F.lit(MARKED_BITS))
    part, bit = F.expr(f"cast(at div {_BITMAP} as int)"), F.expr(f"cast(at % {_BITMAP} as int)")
    dealt = keys.select(at(keys.columns[0]).alias("at")).select(part.alias("part"), bit.alias("bit")).repartition(width(rows.sparkSession), "part")
    marked = F.broadcast(dealt.groupBy("part").agg(F.bitmap_construct_agg("bit").alias("bits")))
    asked = rows.select(F.struct(*rows.columns).alias("row"), at(key).alias("at")).withColumn("part", part).join(marked, "part", "left")
    byte = F.conv(F.hex(F.substring("bits", F.expr(f"cast(at % {_BITMAP} div 8 as int)") + 1, F.lit(1))), 16, 10).cast("int")
    found = F.coalesce(F.getbit(byte, F.expr("cast(at % 8 as int)")) == 1, F.lit(False))
    return asked.where(found).select("row.*"), asked.where(~found).select("row.*")


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """Smallest reachable node of each node that has an edge: (node, component).

    Alternating large-star and small-star contraction. Each round is two
    aggregations with map-side combine and two joins, all of the edge table's size;
    the edge table is staged each round, and only its row count and checksum reach
    the driver. Rounds grow with the logarithm of the longest path. Loops, repeated
    and reversed edges are harmless; an empty input gives an empty result.
    """
    spark = edges.sparkSession
    e = (
        edges.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo"))
        .where("hi <> lo")
        .distinct()
    )
    nodes = None
    e = stage(e, "cc")
    first = e
    before = None
    for _ in range(max_rounds):
        # large-star: every larger neighbour of a node points at the least neighbour
        both = e.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionAll(
            e.select(F.col("lo").alias("u"), F.col("hi").alias("v"))
        )
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()
        # small-star: smaller neighbours of a node, and the node, point at the least of them
        floor = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = (
            large.join(floor, "hi")
            .select(F.explode(F.array(F.struct(F.col("lo").alias("hi"), F.col("m").alias("lo")), F.struct("hi", F.col("m").alias("lo")))).alias("x"))
            .select("x.hi", "x.lo")
            .where("hi <> lo")
            .distinct()
        )
        nxt = stage(small, "cc")
        now = tuple(nxt.agg(F.count("*"), F.sum(F.xxhash64("hi", "lo").cast("decimal(38,0)"))).first())
        if e is not first:
            drop_stage(e)
        e = nxt
        if now == before or now[0] == 0:
            break
        before = now
    else:
        raise RuntimeError("components did not settle; raise max_rounds")
    roots = e.groupBy("hi").agg(F.min("lo").alias("component")).withColumnRenamed("hi", "node")
    nodes = first.select(F.explode(F.array("hi", "lo")).alias("node")).distinct()
    return nodes.join(roots, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
