"""Packing of token pieces into sequences by bin completion over the length histogram.

Only lengths matter to a packing, and there are at most ``cap`` of them, so the search
runs over a histogram whose size does not grow with the corpus: it yields fillings with
multiplicities. Each filling completes the largest piece left; the undominated ones are
enumerated, pruned by the waste they could still reach, and the least waste is kept.
Once few pieces remain, branch-and-bound over whole packings takes over from the best-fit
incumbent. Best-fit of all pieces, over the histogram too, is the incumbent of the whole and
kept where the completion needs more sequences. Pieces then find their places in parallel, by their rank among equals.

Null text counts as empty, and an empty document is its end id alone; null and repeated
doc_ids keep their pieces; an empty table gives an empty result; only doc_id and text are
read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from .common import stage
from .tokens import encoder

#: Steps of one search for a filling, and of the search over whole packings.
FILL_STEPS = 20_000
TREE_STEPS = 3_000
#: Pieces left at which whole packings are searched.
TREE_PIECES = 60
#: Rows of the counts by task and length up to which they are broadcast to the pieces.
MOST_SENT = 1_000_000


def fillings(room: int, lengths: list[int], count: dict[int, int], keep: int, steps: int = FILL_STEPS) -> list[tuple[int, ...]]:
    """Up to ``keep`` fillings of ``room`` by available lengths (descending), least waste first.

    A filling is dominated if another one holds, instead of some of its pieces, one
    piece of at least their total length: those waste more or use smaller pieces.
    """
    found: dict[tuple[int, ...], int] = {}
    best, left = room, steps
    suffix = np.cumsum([x * min(count[x], room // x if x else 0) for x in reversed(lengths)])[::-1].tolist()

    def go(k: int, rest: int, took: list[int]) -> bool:
        nonlocal best, left
        left -= 1
        if rest <= best and (took or not found):
            found[tuple(took)] = rest
            best = rest if len(found) >= keep else best
            if rest == 0 and keep == 1:
                return True
        while k < len(lengths) and left > 0:
            x = lengths[k]
            if x > rest:  # the next length that fits
                lo, hi = k, len(lengths)
                while lo < hi:
                    mid = (lo + hi) // 2
                    lo, hi = (mid + 1, hi) if lengths[mid] > rest else (lo, mid)
                k = lo
                continue
            if rest - suffix[k] > best:  # even all that remains would waste more
                return False
            for n in range(min(count[x], rest // x), 0, -1):
                if go(k + 1, rest - n * x, took + [x] * n):
                    return True
                if left <= 0:
                    break
            k += 1
        return False

    go(0, room, [])
    order = sorted(found.items(), key=lambda f: (f[1], [-x for x in f[0]]))
    out: list[tuple[int, ...]] = []
    for f, _ in order:
        if not any(_dominates(g, f) for g in out):
            out.append(f)
        if len(out) == keep:
            break
    return out


def _dominates(g: tuple[int, ...], f: tuple[int, ...]) -> bool:
    """Whether f's pieces can be dealt to g's pieces without exceeding any of them."""
    room = sorted(g, reverse=True)
    for x in sorted(f, reverse=True):
        fits = [k for k, r in enumerate(room) if r >= x]
        if not fits:
            return False
        k = min(fits, key=lambda i: room[i])
        room[k] -= x
    return True


def lower_bound(hist: dict[int, int], cap: int) -> int:
    """The larger of the volume bound and, for each threshold, the bound that counts
    pieces which cannot share a sequence."""
    total = sum(n * x for x, n in hist.items())
    best = -(-total // cap)
    lengths = sorted(hist)
    for a in sorted({x for x in lengths if x <= cap // 2} | {1}):
        large = sum(hist[x] for x in lengths if x > cap - a)
        mid = [(x, hist[x]) for x in lengths if cap - a >= x > cap // 2]
        small = sum(hist[x] * x for x in lengths if a <= x <= cap // 2)
        n_mid = sum(n for _, n in mid)
        over = small - (n_mid * cap - sum(n * x for x, n in mid))
        best = max(best, large + n_mid + max(0, -(-over // cap)))
    return best


def best_fit(hist: dict[int, int], cap: int) -> list[tuple[tuple[int, ...], int]]:
    """Best-fit decreasing over the histogram: (filling, how many sequences have it).

    Each piece goes into the fullest sequence that holds it. A sequence that got a piece is
    the fullest for the next equal one while it fits, so equal sequences are filled alike, all
    but one a length, and the work depends on the lengths alone.
    """
    open_: dict[int, list[tuple[tuple[int, ...], int]]] = {}
    for x in sorted(hist, reverse=True):
        n, rooms = hist[x], sorted(r for r in open_ if r >= x)
        for r in [*rooms, cap]:
            had = open_.pop(r, [])
            if r == cap:
                had.append(((), -(-n // (cap // x))))
            put: dict[int, list] = {}
            for filling, times in had:
                most = r // x
                whole = min(times, n // most)
                rest = min(n - whole * most, most - 1) if whole < times else 0
                n -= whole * most + rest
                for extra, count in ((most, whole), (rest, 1 if rest else 0), (0, times - whole - (1 if rest else 0))):
                    if count and (filling or extra):
                        put.setdefault(r - extra * x, []).append((filling + (x,) * extra, count))
            for k, v in put.items():
                open_.setdefault(k, []).extend(v)
            if not n:
                break
    return [f for v in open_.values() for f in v]


def pack_exactly(hist: dict[int, int], cap: int, steps: int = TREE_STEPS) -> list[tuple[int, ...]]:
    """Bin-completion branch-and-bound over whole packings, best-fit as incumbent."""
    best = [f for f, times in best_fit(hist, cap) for _ in range(times)]
    bound, left = lower_bound(hist, cap), steps
    seen: dict[tuple, int] = {}

    def go(count: dict[int, int], made: list[tuple[int, ...]]) -> bool:
        nonlocal best, left
        left -= 1
        lengths = [x for x in sorted(count, reverse=True) if count[x]]
        if not lengths:
            if len(made) < len(best):
                best = list(made)
            return len(best) <= bound
        rest = {x: count[x] for x in lengths}
        if left <= 0 or len(made) + lower_bound(rest, cap) >= len(best):
            return False
        state = tuple(rest.items())
        if seen.get(state, 1 << 60) <= len(made):
            return False
        seen[state] = len(made)
        rest[lengths[0]] -= 1
        for f in fillings(cap - lengths[0], lengths, rest, 12, 2_000):
            nxt = dict(rest)
            for x in f:
                nxt[x] -= 1
            if go(nxt, [*made, (lengths[0], *f)]):
                return True
        return False

    if len(best) > bound:
        go(dict(hist), [])
    return best


def solve(hist: dict[int, int], cap: int) -> list[tuple[tuple[int, ...], int]]:
    """(filling, how many sequences have it) for all pieces of the histogram."""
    count = {x: n for x, n in hist.items() if n}
    if any(x < 1 or x > cap for x in count):
        raise ValueError("lengths must lie between 1 and the capacity")
    out: list[tuple[tuple[int, ...], int]] = []
    left = sum(count.values())
    while left > TREE_PIECES:
        lengths = sorted(count, reverse=True)
        big = lengths[0]
        count[big] -= 1
        rest = [x for x in lengths if count[x]]
        filling = (big, *(fillings(cap - big, rest, count, 1) or [()])[0])
        count[big] += 1
        need = {x: filling.count(x) for x in filling}
        times = max(1, min(count[x] // n for x, n in need.items()))
        for x, n in need.items():
            count[x] -= n * times
            if not count[x]:
                del count[x]
        out.append((filling, times))
        left -= len(filling) * times
    out += [(f, 1) for f in (pack_exactly(count, cap) if count else [])]
    made = sum(n for _, n in out)
    if made > lower_bound(hist, cap):
        plain = best_fit({x: n for x, n in hist.items() if n}, cap)
        if sum(n for _, n in plain) < made:
            return plain
    return out


def pieces(docs: DataFrame, path: str, end_id: int, cap: int) -> DataFrame:
    """(doc_id, piece, start, length, ids, task, rank): ids of whole texts, cut only where
    longer than ``cap``; ``rank`` counts equal lengths within a task of this stage."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc, task, seen = encoder(path), TaskContext.get().partitionId(), [0] * (cap + 1)
        end = np.array([end_id], "<u4")
        for b in batches:
            for k in range(0, b.num_rows, 500):
                part = b.slice(k, 500)
                rows: list[list] = [[] for _ in range(7)]
                for doc, ids in zip(part.column("doc_id").to_pylist(), enc.encode_many(part.column("text")), strict=True):
                    ids = np.concatenate([ids, end]).astype("<u4")
                    at = 0
                    for no in range(-(-len(ids) // cap)):
                        to = at + ((len(ids) - 1) % cap + 1 if no == 0 else cap)
                        for col, v in zip(rows, (doc, no, at, to - at, ids[at:to].tobytes(), task, seen[to - at]), strict=True):
                            col.append(v)
                        seen[to - at] += 1
                        at = to
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.int32(), pa.int64()), strict=True)],
                    names=["doc_id", "piece", "start", "length", "ids", "task", "rank"],
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids binary, task int, rank long")


def place(cut: DataFrame, cap: int) -> DataFrame:
    """Add ``sequence_id`` and ``offset`` to staged pieces.

    Per task and length one count is aggregated; their running sums give each piece its
    rank among all of its length. Up to ``MOST_SENT`` of them are broadcast, so that the ids
    stay where they are; beyond that the pieces are joined to them by task and length. The
    plan's runs (at most a few per filling) do not grow with the corpus.
    """
    per_task = stage(cut.groupBy("length", "task").agg(F.count("*").alias("n")), "counts")
    sizes = per_task.groupBy("length").agg(F.sum("n"), F.count("*")).collect()
    hist, n_counts = {r[0]: r[1] for r in sizes}, sum(r[2] for r in sizes)
    runs: dict[int, list[tuple[int, int, int]]] = {}
    used: dict[int, int] = {}
    base = 0
    for filling, times in solve(hist, cap):
        at = 0
        for x in filling:
            runs.setdefault(x, []).append((used.get(x, 0), base, at))
            used[x] = used.get(x, 0) + times
            at += x
        base += times
    plan = {x: tuple(np.array(c, np.int64) for c in zip(*r, strict=True)) for x, r in runs.items()}

    @F.pandas_udf(T.StructType([T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())]))
    def seat(length, rank):
        import pandas as pd

        n, r = length.to_numpy(), rank.to_numpy()
        seq, off = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
        for x in np.unique(n):
            first, start, at = plan[int(x)]
            m = n == x
            k = np.searchsorted(first, r[m], "right") - 1
            seq[m], off[m] = start[k] + r[m] - first[k], at[k]
        return pd.DataFrame({"sequence_id": seq, "offset": off})

    before = W.partitionBy("length").orderBy("task").rowsBetween(W.unboundedPreceding, -1)
    bases = per_task.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    ranked = cut.join(F.broadcast(bases) if n_counts <= MOST_SENT else bases, ["length", "task"]).withColumn("seat", seat("length", F.col("before") + F.col("rank")))
    return ranked.select(*[c for c in cut.columns if c not in ("task", "rank")], "seat.sequence_id", "seat.offset")


def pack(docs: DataFrame, path: str, end_id: int, cap: int = 1024) -> DataFrame:
    """Pieces with their ids and places."""
    return place(stage(pieces(docs, path, end_id, cap), "pieces"), cap)


def sequences(packed: DataFrame) -> DataFrame:
    """One row a sequence with its ids end to end and its doc_ids; a sequence is bounded by the capacity."""
    got = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "doc_id", "piece", "ids"))).alias("p"))
    return got.select("sequence_id", F.expr("aggregate(p, cast('' as binary), (a, x) -> a || x.ids)").alias("ids"), F.expr("p.doc_id").alias("doc_ids"))
