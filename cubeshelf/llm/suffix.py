"""Removal of long repeated byte strings by suffix sorting.

Every start i of a ``length``-byte string belongs to one window: all starts whose least
hashed 8 bytes, within their first ``REACH`` bytes, lie at one anchor. Equal strings have
their anchors at the same place and agree on the ``length - REACH + 1`` bytes from the
anchor on; those bytes are the window's key. A key that occurs once holds no repeat. Where
all windows of a key are equal, all its starts repeat. Only the distinct windows of the other keys meet
in a task: a suffix array of their block sequences (the key, then blocks of ``BLOCK`` bytes)
tells how far each agrees with its neighbours to the right, and starts are grouped by that
run, the rest of a block and the bytes before the anchor. A key with more distinct windows
than a task should hold is settled by counting the strings themselves, with map-side
combine, so that no group ever has to fit one task.

The suffix array is built by linear grouping: groups of suffixes that share a Lyndon prefix
are handled from the greatest down; each member finds its previous smaller suffix through
pointers that skip what is done, and the suffixes pointed at leave their group for a new one
right after it, those with more pointers further up. A sweep from the least suffix then
writes each suffix's predecessor chain to the front of its group. Nothing is renamed or
sorted recursively.

Null text counts as empty; matches never cross documents; overlapping occurrences count;
strings are judged on the input. Repeated rows count as occurrences and keep their rows;
null doc_ids stay; an empty table gives an empty result; only doc_id and text are read.
A text is named by its doc_id and a hash, so texts of different doc_ids are never confused.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_stage, stage, width

#: Starts that can share an anchor (a power of two), and bytes of a block of the right side.
REACH = 128
BLOCK = 16
#: Starts handled at once, windows of one suffix array, distinct windows of a key that meet in a task.
CHUNK = 1 << 20
TOGETHER = 20_000
MOST_WINDOWS = 20_000


def group_suffixes(s: list[int]) -> list[int]:
    """Suffix array of ``s`` (integers of 1 and above), by linear grouping."""
    text = [*s, 0]
    n = len(text)
    count: dict[int, int] = {}
    for c in text:
        count[c] = count.get(c, 0) + 1
    first, at = {}, 0
    for c in sorted(count):
        first[c] = at
        at += count[c]
    # a group is an interval of ``order`` and named by its start
    size, order, place, group = [0] * n, [0] * n, [0] * n, [0] * n
    for i, c in enumerate(text):
        g = first[c]
        group[i] = g
        place[i] = g + size[g]
        order[place[i]] = i
        size[g] += 1
    before = [-1] * n
    top = n - 1
    while top >= 0:
        g = group[order[top]]
        pointed: dict[int, int] = {}
        for i in sorted(order[g : top + 1]):
            p = i - 1
            while p >= 0 and group[p] >= g:
                p = before[p]
            before[i] = p
            if p >= 0:
                pointed[p] = pointed.get(p, 0) + 1
        by: dict[tuple[int, int], list[int]] = {}
        for p, times in pointed.items():
            by.setdefault((-times, group[p]), []).append(p)
        for (_, old), leave in sorted(by.items()):
            if len(leave) == size[old]:
                continue  # the whole group stays together
            last = old + size[old] - 1
            for p in leave:
                q, a = order[last], place[p]
                order[a], order[last] = q, p
                place[q], place[p] = a, last
                last -= 1
            size[old] -= len(leave)
            size[last + 1] = len(leave)
            for p in leave:
                group[p] = last + 1
        top = g - 1
    out, done = [0] * n, [False] * n
    front = list(range(n))
    out[0], done[n - 1] = n - 1, True
    for k in range(n):
        j = out[k] - 1
        while j >= 0 and not done[j]:
            g = group[j]
            out[front[g]] = j
            front[g] += 1
            done[j] = True
            j = before[j]
    return out[1:]


def windows_of(data: bytes, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first start, last start, anchor) of each window of a text."""
    los, his, anchors = [], [], []
    for begin in range(0, len(data) - length + 1, CHUNK):
        part = data[begin : begin + CHUNK + length - 1]
        n = len(part) - length + 1
        m = n + REACH - 1
        grams = np.ndarray((m,), "<u8", part, strides=(1,)).copy()
        grams *= np.uint64(0x9E3779B97F4A7C15)
        grams ^= grams >> np.uint64(29)
        grams *= np.uint64(0xC2B2AE3D27D4EB4F)
        v = (grams & np.uint64(0xFFFFFFFF00000000)) | np.arange(m, dtype=np.uint64)
        step = 1
        while step < REACH:
            v = np.minimum(v[:-step], v[step:])
            step *= 2
        a = (v & np.uint64(0xFFFFFFFF)).astype(np.int64)
        edge = np.flatnonzero(np.diff(a)) + 1
        lo = np.concatenate([[0], edge])
        los.append(lo + begin)
        his.append(np.concatenate([edge, [n]]) - 1 + begin)
        anchors.append(a[lo] + begin)
    if not los:
        z = np.zeros(0, np.int64)
        return z, z, z
    return np.concatenate(los), np.concatenate(his), np.concatenate(anchors)


_WINDOW = "d long, h long, key long, whole long, lo int, hi int, anchor int"


def _utf8(text: str | bytes | None) -> bytes:
    return text if isinstance(text, bytes) else (text or "").encode("utf-8", "surrogatepass")


def all_windows(docs: DataFrame, length: int) -> DataFrame:
    core = length - REACH + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        for b in batches:
            cols: list[list] = [[] for _ in range(7)]
            for d, h, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data = _utf8(text)
                if len(data) < length:
                    continue
                lo, hi, a = windows_of(data, length)
                view = memoryview(data)
                key = np.array([xxh64_intdigest(view[x : x + core]) for x in a.tolist()], np.uint64).astype(np.int64)
                whole = np.array([xxh64_intdigest(view[x : y + length], z - x) for x, y, z in zip(lo.tolist(), hi.tolist(), a.tolist(), strict=True)], np.uint64).astype(np.int64)
                for c, x in zip(cols, (np.full(len(a), d), np.full(len(a), h), key, whole, lo.astype(np.int32), hi.astype(np.int32), a.astype(np.int32)), strict=True):
                    c.append(x)
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], names=["d", "h", "key", "whole", "lo", "hi", "anchor"])

    return docs.select("d", "h", "text").mapInArrow(run, _WINDOW)


def _prefix_hashes(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Running polynomial hashes of byte rows, and the base's powers."""
    base = np.uint64(0x9E3779B97F4A7C55)
    h = np.zeros((rows.shape[1] + 1, rows.shape[0]), np.uint64)
    power = np.ones(rows.shape[1] + 1, np.uint64)
    with np.errstate(over="ignore"):  # arithmetic modulo 2^64
        for j in range(rows.shape[1]):
            h[j + 1] = h[j] * base + rows[:, j].astype(np.uint64) + np.uint64(1)
            power[j + 1] = power[j] * base
    return h, power


def repeated_starts(keys: np.ndarray, times: np.ndarray, lefts: np.ndarray, spans: np.ndarray, data: list[bytes], length: int) -> list[np.ndarray]:
    """For each window the starts (from its first) whose string occurs twice or more.

    ``lefts``: bytes before the anchor; ``spans``: starts of the window; ``data``: its bytes.
    """
    n, core = len(data), length - REACH + 1
    n_blocks = (REACH - 1) // BLOCK
    symbol: dict = {}
    seq: list[int] = []
    begin = []
    for w in range(n):
        begin.append(len(seq))
        right = data[w][lefts[w] + core :]
        seq.append(symbol.setdefault(("key", int(keys[w])), len(symbol) + 2))
        for j in range(n_blocks):
            piece = right[j * BLOCK : (j + 1) * BLOCK]
            if len(piece) < BLOCK:
                break
            seq.append(symbol.setdefault(piece, len(symbol) + 2))
        seq.append(1)
    is_start = dict(zip(begin, range(n), strict=True))
    order = [is_start[p] for p in group_suffixes(seq) if p in is_start]
    # blocks that neighbours in suffix order share, the key included
    ends = [*begin[1:], len(seq)]
    share = np.zeros(n, np.int64)
    for r in range(1, n):
        a, b = order[r - 1], order[r]
        m, x, y = 0, begin[a], begin[b]
        while x + m < ends[a] - 1 and y + m < ends[b] - 1 and seq[x + m] == seq[y + m]:
            m += 1
        share[r] = m
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    runs = [np.cumsum(share < m + 1)[rank] for m in range(n_blocks + 1)]
    longest = max(map(len, data))
    rows = np.zeros((n, longest), np.uint8)
    for w, x in enumerate(data):
        rows[w, : len(x)] = np.frombuffer(x, np.uint8)
    h, power = _prefix_hashes(rows)
    out = [np.zeros(spans[w], bool) for w in range(n)]
    for d in range(REACH):
        live = np.flatnonzero((lefts - d >= 0) & (lefts - d < spans))
        if len(live) == 0:
            continue
        need = length - d - core
        m, head = need // BLOCK, need % BLOCK
        at = lefts[live]
        left = h[at, live] - h[at - d, live] * power[d]
        e = at + core + m * BLOCK
        tail = h[e + head, live] - h[e, live] * power[head]
        ids = np.stack([runs[m][live].astype(np.uint64), left, tail], axis=1)
        _, where = np.unique(ids, axis=0, return_inverse=True)
        total = np.bincount(where.ravel(), times[live])
        for w in live[total[where.ravel()] >= 2].tolist():
            out[w][lefts[w] - d] = True
    return out


def _intervals(flags: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate([[0], flags.astype(np.int8), [0]])))
    return [(int(a), int(b) - 1) for a, b in zip(edge[::2], edge[1::2], strict=True)]


_DECIDED = "key long, whole long, runs array<struct<a:int,b:int>>"


def decide(windows: DataFrame, length: int) -> DataFrame:
    """(key, whole, runs) from distinct windows (key, whole, n, left, span, data), by key."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []

        def settle(rows: list[dict]) -> pa.RecordBatch:
            got = repeated_starts(np.array([r["key"] for r in rows]), np.array([r["n"] for r in rows], float), np.array([r["left"] for r in rows]), np.array([r["span"] for r in rows]), [bytes(r["data"]) for r in rows], length)
            rr = [[{"a": a, "b": b} for a, b in _intervals(f)] for f in got]
            return pa.RecordBatch.from_arrays([pa.array([r["key"] for r in rows], pa.int64()), pa.array([r["whole"] for r in rows], pa.int64()), pa.array(rr, pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())])))], names=["key", "whole", "runs"])

        for b in batches:
            for r in b.to_pylist():
                if len(held) >= TOGETHER and r["key"] != held[-1]["key"]:
                    yield settle(held)
                    held = []
                held.append(r)
        if held:
            yield settle(held)

    n = width(windows.sparkSession)
    return windows.select("key", "whole", "n", "left", "span", "data").repartition(n, "key").sortWithinPartitions("key").mapInArrow(run, _DECIDED)


def decide_by_counts(windows: DataFrame, length: int) -> DataFrame:
    """The same for keys of very many distinct windows: strings are counted by their hash."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_128_intdigest

        for b in batches:
            for r in b.to_pylist():
                view = memoryview(bytes(r["data"]))
                hashes = [xxh3_128_intdigest(view[j : j + length]) for j in range(r["span"])]
                k = len(hashes)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([r["key"]] * k, pa.int64()), pa.array([r["whole"]] * k, pa.int64()), pa.array([r["n"]] * k, pa.int64()), pa.array(range(k), pa.int32())]
                    + [pa.array(np.array([x >> s & 0xFFFFFFFFFFFFFFFF for x in hashes], np.uint64).astype(np.int64)) for s in (0, 64)],
                    names=["key", "whole", "n", "j", "h0", "h1"],
                )

    each = windows.mapInArrow(run, "key long, whole long, n long, j int, h0 long, h1 long")
    twice = each.groupBy("h0", "h1").agg(F.sum("n").alias("n")).where("n >= 2").select("h0", "h1")
    hits = each.join(twice, ["h0", "h1"], "left_semi")
    return hits.groupBy("key", "whole").agg(F.sort_array(F.collect_list(F.struct(F.col("j").alias("a"), F.col("j").alias("b")))).alias("runs"))


def repeated_spans(docs: DataFrame, length: int = 400) -> DataFrame:
    """(d, h, spans) of texts that hold repeats; ``docs`` has (d, h, text).

    d and h (a doc_id and a hash of the text) together name a text; rows that agree in both
    hold one text, occur twice and have the same spans.
    """
    name = ["d", "h"]
    found = all_windows(docs, length)
    keys = found.groupBy("key").agg(F.count("*").alias("n"), (F.min("whole") == F.max("whole")).alias("alike")).where("n >= 2").select("key", "alike")
    # staged, so that the join below reads two plain exchanges and a hot key's windows can be split
    keys = stage(keys, "keys")
    open_ = stage(found.join(keys, "key"), "windows")
    mixed = open_.where("not alike")
    kinds = mixed.groupBy("key", "whole").agg(F.count("*").alias("n"), F.min(F.struct(*name, "lo", "hi", "anchor")).alias("x"))
    at = kinds.select("x.d", "x.h", F.struct("key", "whole", "n", F.col("x.lo").alias("lo"), F.col("x.hi").alias("hi"), F.col("x.anchor").alias("anchor")).alias("w"))
    of_text = at.groupBy(name).agg(F.collect_list("w").alias("ws"))  # bounded by the text's length

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for text, ws in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                data = _utf8(text)
                cols = [[w["key"] for w in ws], [w["whole"] for w in ws], [w["n"] for w in ws], [w["anchor"] - w["lo"] for w in ws], [w["hi"] - w["lo"] + 1 for w in ws], [data[w["lo"] : w["hi"] + length] for w in ws]]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()), strict=True)], names=["key", "whole", "n", "left", "span", "data"])

    bytes_of = stage(docs.join(of_text, name).select("text", "ws").mapInArrow(cut, "key long, whole long, n long, left int, span int, data binary").dropDuplicates(["key", "whole"]), "kinds")
    # keys of many distinct windows: at most windows / MOST_WINDOWS of them, joined as a table
    wide = bytes_of.groupBy("key").count().where(F.col("count") > MOST_WINDOWS).select("key")
    wide = stage(wide, "wide")
    if wide.limit(1).count():
        ruled = decide(bytes_of.join(wide, "key", "left_anti"), length).unionByName(decide_by_counts(bytes_of.join(wide, "key", "left_semi"), length))
    else:
        ruled = decide(bytes_of, length)
    ruled = stage(ruled.where(F.size("runs") > 0), "ruled")
    span = lambda a, b: F.struct(a.alias("a"), (b + length).alias("b"))
    plain = open_.where("alike").select(*name, span(F.col("lo"), F.col("hi")).alias("s"))
    told = mixed.join(ruled, ["key", "whole"]).select(*name, "lo", F.explode("runs").alias("r")).select(*name, span(F.col("lo") + F.col("r.a"), F.col("lo") + F.col("r.b")).alias("s"))
    out = stage(plain.unionByName(told).groupBy(name).agg(F.collect_list("s").alias("spans")), "spans")
    drop_stage(keys, open_, bytes_of, wide, ruled)
    return out


def merged(spans: list[dict] | None) -> list[list[int]]:
    """Maximal runs [a, b) that the spans cover, in order."""
    out: list[list[int]] = []
    for a, b in sorted((x["a"], x["b"]) for x in spans or ()):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def shared_cores(docs: DataFrame, passage: int) -> DataFrame:
    """(d, h, spans) of texts with passages that occur elsewhere, by their anchors alone.

    The ``passage - REACH + 1`` bytes from each anchor are a core; spans are the cores that
    occur twice or more. A repeated passage of ``passage`` bytes has one at least, so it always
    shows, and no span holds a byte that is not repeated; a run can be shorter than the passage.
    """
    core = passage - REACH + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        for b in batches:
            cols: list[list] = [[] for _ in range(4)]
            for d, h, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data = _utf8(text)
                if len(data) < passage:
                    continue
                a = windows_of(data, passage)[2]
                view = memoryview(data)
                key = np.array([xxh64_intdigest(view[x : x + core]) for x in a.tolist()], np.uint64).astype(np.int64)
                for c, x in zip(cols, (np.full(len(a), d), np.full(len(a), h), key, a.astype(np.int32)), strict=True):
                    c.append(x)
            if cols[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in cols], names=["d", "h", "key", "anchor"])

    found = docs.select("d", "h", "text").mapInArrow(run, "d long, h long, key long, anchor int")
    keys = stage(found.groupBy("key").agg(F.count("*").alias("n")).where("n >= 2").select("key"), "keys")
    span = F.struct(F.col("anchor").alias("a"), (F.col("anchor") + core).alias("b"))
    out = stage(found.join(keys, "key").groupBy("d", "h").agg(F.collect_list(span).alias("spans")), "cores")  # bounded by the text's length
    drop_stage(keys)
    return out


_RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, n_passages long, n_passage_bytes long, kept binary"


def remove_repeats(docs: DataFrame, length: int = 400, passage: int = 256) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, n_passages, n_passage_bytes, kept) of every row.

    ``kept`` is what remains without the strings of ``length`` bytes that occur elsewhere.
    Passages of ``passage`` bytes and more that occur elsewhere are reported but stay: runs of
    their cores and the bytes these cover (``shared_cores``).
    """
    if not 2 * REACH <= passage <= length:
        raise ValueError(f"passages of {2 * REACH} bytes and more, strings at least as long")
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(F.col("doc_id").cast("long"), F.lit(0)).alias("d"), F.xxhash64("text").alias("h"))
    named = keyed.select("d", "h", "text")
    gone = repeated_spans(named, length).withColumnRenamed("spans", "gone")
    seen = shared_cores(named, passage).withColumnRenamed("spans", "all_")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for doc, text, all_, gone in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data, seen = _utf8(text), merged(all_)
                cut, kept, at = merged(gone), [], 0
                for a, z in cut:
                    kept.append(data[at:a])
                    at = z
                kept.append(data[at:])
                rows.append((doc, len(data), sum(z - a for a, z in cut), len(cut), len(seen), sum(z - a for a, z in seen), b"".join(kept)))
            kinds = [*[pa.int64()] * 6, pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], t) for j, t in enumerate(kinds)], names=[x.split()[0] for x in _RESULT.split(", ")])

    both = seen.join(gone, ["d", "h"], "full")
    return keyed.join(both, ["d", "h"], "left").select("doc_id", "text", "all_", "gone").mapInArrow(run, _RESULT)
