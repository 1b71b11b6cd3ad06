"""Nearest neighbours by multiprobe p-stable hashing.

A table hashes a vector by floors of Gaussian projections over a width. A query visits,
besides its own bucket, buckets whose floors are moved by one, in the order of their
estimated success (the squared distances from the query's projection to the borders that
a move crosses). Candidates of all tables are merged and ranked by exact distance.

Width and number of probes are fitted to a recall target on a bounded sample of the queries
themselves (``FIT_QUERIES``, by hash) and their true nearest among all rows, found by an exact
scan; every row is indexed. Buckets are dealt
over shards; a bucket larger than its fair share is dealt over several. A task joins the
queries that visit a shard with its rows as blocks and sends on each query's nearest only.
A query whose buckets hold fewer than k rows is answered by an exact scan in blocks.

Vectors that are null, zero, of another length than the most usual, or hold null or
non-finite components take no part. Repeated rows of one vec_id count once; a null
vec_id takes no part; ties go to the smaller vec_id; an empty table gives an empty
result; only vec_id and embedding are read.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

#: Queries on which an index is fitted.
FIT_QUERIES = 400
#: Vectors of a shard, and queries of one block of the exact scan.
SHARD_ROWS = 40_000
SCAN_QUERIES = 2_048
#: Queries that one task holds: beyond as many visits to a shard, its rows go to several tasks.
SHARD_QUERIES = 40_000


@lru_cache(maxsize=8)
def probe_order(hashes: int, probes: int) -> tuple[tuple[int, ...], ...]:
    """Sets of moves in the order of expected cost: move j of 2·hashes is the j-th nearest
    border, so the order is the same for all queries and made once."""
    m = hashes
    j = np.arange(1, 2 * m + 1)
    cost = np.where(j <= m, j * (j + 1) / (4 * (m + 1) * (m + 2)), 1 - (2 * m + 1 - j) / (m + 1) + (2 * m + 1 - j) * (2 * m + 2 - j) / (4 * (m + 1) * (m + 2)))
    heap: list[tuple[float, tuple[int, ...]]] = [(float(cost[0]), (0,))]
    out: list[tuple[int, ...]] = [()]
    while heap and len(out) < probes:
        c, s = heapq.heappop(heap)
        if len({min(x, 2 * m - 1 - x) for x in s}) == len(s):  # a projection moves one way only
            out.append(s)
        last = s[-1]
        if last + 1 < 2 * m:
            heapq.heappush(heap, (c - float(cost[last]) + float(cost[last + 1]), (*s[:-1], last + 1)))
            heapq.heappush(heap, (c + float(cost[last + 1]), (*s, last + 1)))
    return tuple(out)


@dataclass(frozen=True)
class Hashing:
    tables: int
    hashes: int
    width: float
    probes: int
    dim: int
    seed: int = 11

    def planes(self) -> tuple[np.ndarray, np.ndarray]:
        r = np.random.default_rng(self.seed)
        return r.standard_normal((self.tables, self.hashes, self.dim)), r.uniform(0, self.width, (self.tables, self.hashes))

    def floors(self, x: np.ndarray, t: int) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.planes()
        p = (x @ a[t].T + b[t]) / self.width
        f = np.floor(p)
        return f.astype(np.int64), p - f

    def keys(self, floors: np.ndarray, t: int) -> np.ndarray:
        """One 63-bit number for each row of floors."""
        h = np.full(floors.shape[:-1], 1469598103934665603 + t, np.uint64)
        for k in range(floors.shape[-1]):
            h = (h ^ (floors[..., k].astype(np.uint64) & np.uint64(0xFFFFFFFF))) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        return (h >> np.uint64(1)).astype(np.int64)

    def visits(self, x: np.ndarray, t: int) -> np.ndarray:
        """Keys of the buckets that each row visits, in order."""
        f, frac = self.floors(x, t)
        n, m = f.shape
        # distance to the lower and to the upper border of each projection
        d = np.concatenate([frac, 1 - frac], axis=1)
        order = np.argsort(d, axis=1)
        near = np.take_along_axis(np.broadcast_to(np.concatenate([np.arange(m), np.arange(m)]), d.shape), order, 1)
        step = np.take_along_axis(np.broadcast_to(np.concatenate([-np.ones(m, int), np.ones(m, int)]), d.shape), order, 1)
        sets = probe_order(m, self.probes)
        out = np.empty((n, len(sets)), np.int64)
        rows = np.arange(n)
        for k, s in enumerate(sets):
            g = f.copy()
            for j in s:
                g[rows, near[:, j]] += step[:, j]
            out[:, k] = self.keys(g, t)
        return out


def fit(q: np.ndarray, of: np.ndarray, near: np.ndarray, recall: float, tables: int, hashes: int, seed: int = 11) -> Hashing:
    """Fewest probes that find the share ``recall`` of the pairs (q[of], near).

    Moves by one in every projection reach a neighbour only as far as the width, so the width
    grows by half until the moves there are suffice; a width above all pairs' projected
    differences always does.
    """
    dim = q.shape[1] if q.ndim == 2 and len(q) else 1
    if not len(near):
        return Hashing(tables, hashes, 1.0, 1, dim, seed)
    far = np.sqrt(((q[of] - near) ** 2).sum(1))
    width = 1.6 * float(np.median(far[far > 0])) if (far > 0).any() else 1.0
    most = len(probe_order(hashes, 3**hashes))
    while True:
        h = Hashing(tables, hashes, width, most, dim, seed)
        at = np.full(len(near), most)  # the first probe that reaches each neighbour
        for t in range(tables):
            v, keys = h.visits(q, t), h.keys(h.floors(near, t)[0], t)
            for a in range(0, len(near), 256):
                same = v[of[a : a + 256]] == keys[a : a + 256, None]
                at[a : a + 256] = np.minimum(at[a : a + 256], np.where(same.any(1), same.argmax(1), most))
        last = int(np.sort(at)[min(len(at), int(np.ceil(recall * len(at)))) - 1])
        if last < most:
            return Hashing(tables, hashes, width, last + 1, dim, seed)
        width *= 1.5


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, x) of the vectors that take part."""
    v = vectors.select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>").alias("x")).where(
        "vec_id is not null and x is not null and not exists(x, v -> v is null or isnan(v) or abs(v) = double('infinity')) and exists(x, v -> v <> 0)"
    )
    dim = v.groupBy(F.size("x").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return v.where(F.size("x") == (dim[0] if dim else 0))


def _matrix(column: pa.Array) -> np.ndarray:
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(n, -1) if n else np.zeros((0, 1))


def nearest_of(q: np.ndarray, q_id: np.ndarray, x: np.ndarray, x_id: np.ndarray, k: int, allowed: np.ndarray | None = None):
    """(query, row, distance) of each query's k nearest allowed rows, exact and tie-safe."""
    out_q, out_x, out_d = [], [], []
    # about the rows' mean, so that a large common offset costs no digits
    mid = x.mean(0) if len(x) else 0.0
    x_, q_ = x - mid, q - mid
    nx, nq = (x_**2).sum(1), (q_**2).sum(1)
    # what rounding can do to a distance that is computed from norms and products
    slack = 8 * np.finfo(float).eps * (x.shape[1] + 4) * (nq + (nx.max() if len(x) else 0.0))
    for a in range(0, len(q), 256):
        d = nq[a : a + 256, None] + nx[None] - 2 * q_[a : a + 256] @ x_.T
        d[q_id[a : a + 256, None] == x_id[None]] = np.inf
        if allowed is not None:
            d[~allowed[a : a + 256]] = np.inf
        kk = min(k, d.shape[1])
        lim = np.partition(d, kk - 1, axis=1)[:, kk - 1]
        for i in range(len(d)):
            c = np.flatnonzero((d[i] <= lim[i] + slack[a + i]) & np.isfinite(d[i])) if np.isfinite(lim[i]) else np.flatnonzero(np.isfinite(d[i]))
            e = np.sqrt(((x[c] - q[a + i]) ** 2).sum(1))
            o = np.lexsort((x_id[c], e))[:k]
            out_q.append(np.full(len(o), a + i))
            out_x.append(c[o])
            out_d.append(e[o])
    cat = lambda z, t: np.concatenate(z) if z else np.zeros(0, t)
    return cat(out_q, int), cat(out_x, int), cat(out_d, float)


_FOUND = "query_id long, vec_id long, score double"


def _top(found: DataFrame, k: int) -> DataFrame:
    w = W.partitionBy("query_id").orderBy("score", "vec_id")
    return found.distinct().withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def exact_scan(queries: DataFrame, rows: DataFrame, k: int) -> DataFrame:
    """Nearest of a query set against all rows: blocks of queries are broadcast in turn."""
    spark = rows.sparkSession
    n = queries.count()
    blocks, out = -(-n // SCAN_QUERIES), None
    for i in range(blocks):
        mine = queries.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == i).collect()
        sent = spark.sparkContext.broadcast((np.array([r[0] for r in mine], np.int64), np.array([r[1] for r in mine], np.float64)))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            q_id, q = sent.value
            for b in batches:
                if b.num_rows and len(q_id):
                    x_id, x = b.column(0).to_numpy(), _matrix(b.column(1))
                    a, c, d = nearest_of(q, q_id, x, x_id, k)
                    yield pa.RecordBatch.from_arrays([pa.array(q_id[a]), pa.array(x_id[c]), pa.array(d)], names=["query_id", "vec_id", "score"])

        found = rows.select("vec_id", "x").mapInArrow(run, _FOUND)
        out = found if out is None else out.unionAll(found)
    return _top(out if out is not None else spark.createDataFrame([], _FOUND), k)


def search(vectors: DataFrame, is_query: str = "vec_id % 100 = 0", k: int = 10, recall: float = 0.94, tables: int = 4, hashes: int = 6) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k nearest found."""
    spark = vectors.sparkSession
    rows = usable(vectors)
    n = rows.count()
    queries = rows.where(is_query).dropDuplicates(["vec_id"])
    if not n:
        return _top(spark.createDataFrame([], _FOUND), k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
    # judged by the queries that will be asked, against their true nearest among all rows
    some = queries.orderBy(F.xxhash64("vec_id"), "vec_id").limit(FIT_QUERIES).collect()
    place = {r["vec_id"]: i for i, r in enumerate(some)}
    true = exact_scan(spark.createDataFrame(some, queries.schema), rows, k).select("query_id", "vec_id")
    pairs = rows.join(F.broadcast(true), "vec_id").select("query_id", "x").collect()
    h = fit(np.array([r["x"] for r in some], np.float64), np.array([place[r["query_id"]] for r in pairs], np.int64), np.array([r["x"] for r in pairs], np.float64), recall, tables, hashes)
    shards = max(1, -(-n * tables // SHARD_ROWS))

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = _matrix(b.column(1))
            for t in range(h.tables if b.num_rows else 0):
                yield pa.RecordBatch.from_arrays([pa.array(h.keys(h.floors(x, t)[0], t)), b.column(0), b.column(1)], names=["key", "vec_id", "x"])

    indexed = rows.select("vec_id", "x").mapInArrow(index, "key long, vec_id long, x array<double>")
    # buckets above a quarter of a shard are dealt out; there are at most four a shard of them
    fair = max(1, SHARD_ROWS // 4)
    wide = {r[0]: -(-r[1] // fair) for r in indexed.groupBy("key").count().where(F.col("count") > fair).collect()}
    sent = spark.sparkContext.broadcast(wide)

    def shard_of(key: np.ndarray, part: np.ndarray) -> np.ndarray:
        z = (key.astype(np.uint64) + part.astype(np.uint64) * np.uint64(0x632BE59BD9B4E019)) * np.uint64(0x9E3779B97F4A7C15)
        return ((z >> np.uint64(20)) % np.uint64(shards)).astype(np.int64)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            key, vid = b.column(0).to_numpy(), b.column(1).to_numpy()
            parts = np.array([sent.value.get(x, 1) for x in key.tolist()], np.int64) if sent.value else np.ones(len(key), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(shard_of(key, (vid * 2654435761 >> 7) % parts)), *b.columns], names=["shard", "key", "vec_id", "x"])

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A row for each query and shard that it visits, with the keys it visits there."""
        for b in batches:
            for a in range(0, b.num_rows, 200):
                part = b.slice(a, 200)
                x = _matrix(part.column(1))
                v = np.concatenate([h.visits(x, t) for t in range(h.tables)], axis=1)
                to, keys, who = [], [], []
                for i, row in enumerate(v):
                    key, no = row, np.zeros(len(row), np.int64)
                    if sent.value:
                        extra = [(kk, p) for kk in row.tolist() for p in range(1, sent.value.get(kk, 1))]
                        if extra:
                            key, no = np.concatenate([row, [e[0] for e in extra]]), np.concatenate([no, [e[1] for e in extra]])
                    s = shard_of(key, no)
                    o = np.argsort(s, kind="stable")
                    cut = np.flatnonzero(np.diff(s[o])) + 1
                    for g in np.split(o, cut):
                        to.append(s[g[0]])
                        keys.append(np.unique(key[g]))
                        who.append(i)
                offs = np.concatenate([[0], np.cumsum([len(z) for z in keys])]).astype(np.int32)
                lists = pa.ListArray.from_arrays(pa.array(offs), pa.array(np.concatenate(keys)))
                yield pa.RecordBatch.from_arrays([pa.array(np.array(to, np.int64)), lists, part.column(0).take(pa.array(who)), part.column(1).take(pa.array(who))], names=["shard", "keys", "query_id", "q"])

    def meet(left: pa.Table, right: pa.Table) -> pa.Table:
        empty = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        if not left.num_rows or not right.num_rows:
            return empty
        key, x_id = left["key"].to_numpy(), left["vec_id"].to_numpy()
        uniq, where = np.unique(key, return_inverse=True)
        x = _matrix(left["x"].combine_chunks())
        q_id, q = right["query_id"].to_numpy(), _matrix(right["q"].combine_chunks())
        lists = right["keys"].combine_chunks()
        flat, ends = lists.flatten().to_numpy(), np.asarray(lists.value_lengths())
        got = []
        for a in range(0, len(q), 256):
            lo, hi = ends[:a].sum(), ends[: a + 256].sum()
            asked, by = flat[lo:hi], np.repeat(np.arange(min(256, len(q) - a)), ends[a : a + 256])
            at = np.minimum(np.searchsorted(uniq, asked), len(uniq) - 1)
            is_here = uniq[at] == asked
            open_ = np.zeros((min(256, len(q) - a), len(uniq)), bool)
            open_[by[is_here], at[is_here]] = True
            some_rows = open_.any(axis=0)[where]
            xs, ids = x[some_rows], x_id[some_rows]
            if len(ids):
                c, r, d = nearest_of(q[a : a + 256], q_id[a : a + 256], xs, ids, k, open_[:, where[some_rows]])
                got.append((q_id[a : a + 256][c], ids[r], d))
        if not got:
            return empty
        return pa.table({n: np.concatenate([g[j] for g in got]) for j, n in enumerate(("query_id", "vec_id", "score"))})

    dealt = indexed.mapInArrow(deal, "shard long, key long, vec_id long, x array<double>")
    asked = queries.select("vec_id", "x").mapInArrow(ask, "shard long, keys array<long>, query_id long, q array<double>")
    # of the queries at most min(1, visits / shards) go to a shard with even buckets
    visits = h.tables * h.probes
    blocks = max(1, -(-int(queries.count() * min(1.0, visits / shards)) // SHARD_QUERIES))
    dealt = dealt.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    asked = asked.withColumn("block", F.pmod(F.xxhash64("query_id"), F.lit(blocks)).cast("int"))
    found = dealt.groupBy("shard", "block").cogroup(asked.groupBy("shard", "block")).applyInArrow(meet, _FOUND)
    top = _top(found, k).persist()
    enough = min(k, n - 1)
    short = queries.join(top.groupBy("query_id").count().where(F.col("count") >= enough).select(F.col("query_id").alias("vec_id")), "vec_id", "left_anti")
    if short.limit(1).count():
        top = top.join(short.select(F.col("vec_id").alias("query_id")), "query_id", "left_anti").unionByName(exact_scan(short, rows, k))
    return top.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def measured_recall(vectors: DataFrame, found: DataFrame, k: int = 10, most: int = 200) -> float:
    """Share of the true nearest that ``found`` holds, over up to ``most`` of its queries (by hash)."""
    asked = found.select(F.col("query_id").alias("vec_id")).distinct().orderBy(F.xxhash64("vec_id"), "vec_id").limit(most)
    rows = usable(vectors)
    true = exact_scan(rows.join(F.broadcast(asked), "vec_id").dropDuplicates(["vec_id"]).select("vec_id", "x"), rows, k).select("query_id", "vec_id")
    n = true.count()
    return true.join(found.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").count() / n if n else 1.0
