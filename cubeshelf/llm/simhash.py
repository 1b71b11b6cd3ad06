"""SimHash near-duplicates with bit-sliced comparison.

Fingerprints are the majority bits of XXH64 hashes of word shingles. Equal fingerprints
form a class first, so that copies cost nothing further. By the pigeonhole principle two
fingerprints within the radius agree on some choice of whole segments; each choice is a
hash key, and only fingerprints that share a key are compared. The comparison is bit
sliced: a block keeps bit plane k of all its fingerprints as one row of machine words,
mismatches with a fingerprint are added plane by plane into carry-save counters, and the
block is left as soon as every lane is beyond the radius. A key held by more fingerprints
than a block is dealt out as pairs of blocks over many tasks. Links between the blocks
are thinned to a forest before they leave a task (components are the same), and a
distributed contraction joins them.

Null text counts as a text with no words: fingerprint zero, compared like any other.
Null doc_ids: such a row keeps its fingerprint, links others like any, and has a null
component where no row of its component has a doc_id; repeated rows are copies. An empty table gives an empty result. Only doc_id and
text are read.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, drop_stage, possible, stage, width

#: Shingles whose bits are counted at once, and fingerprints of a block.
SHINGLES_AT_ONCE = 1 << 15
BLOCK = 4096
#: Rows of a small bucket, lanes of a block that small buckets share, and the radius up to which they do.
FEW = 24
SHARED_LANES = 1024
NARROW = 8
_BLANK = re.compile(rb"[\x20\x09-\x0d]+")


def fingerprint(text: str | None, words: int = 3, seed: int = 42) -> int:
    """64 majority bits of the hashes of all word shingles, repeats included."""
    from xxhash import xxh64_intdigest

    w = (text or "").encode("utf-8", "surrogatepass").lower().split()  # A-Z only; blanks are 0x20 and 0x09-0x0D
    if not w:
        return 0
    if len(w) < words:
        return xxh64_intdigest(b" ".join(w), seed)
    joined = b" ".join(w)
    size = np.fromiter(map(len, w), np.int64, len(w)) + 1
    begin = np.cumsum(size) - size
    n = len(w) - words + 1
    ends = (begin[words - 1 :] + size[words - 1 :] - 1).tolist()
    begin = begin[:n].tolist()
    view = memoryview(joined)
    ones = np.zeros(64, np.int64)
    for k in range(0, n, SHINGLES_AT_ONCE):
        h = np.array([xxh64_intdigest(view[a:b], seed) for a, b in zip(begin[k : k + SHINGLES_AT_ONCE], ends[k : k + SHINGLES_AT_ONCE], strict=True)], np.uint64)
        bits = np.unpackbits(h.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        for j in range(0, len(bits), 255):  # byte sums cannot overflow within 255 rows
            ones += np.add.reduce(bits[j : j + 255], axis=0, dtype=np.uint8)
    return int(np.packbits(2 * ones > n).view(">u8")[0])


def fingerprints(docs: DataFrame, words: int = 3) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            f = np.array([fingerprint(t, words) for t in b.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(f.astype(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp long")


def segment_masks(radius: int, segments: int, bits: int = 64) -> list[int]:
    """Masks of all choices of ``segments - radius`` segments: fingerprints within the
    radius agree under at least one."""
    cut = [round(k * bits / segments) for k in range(segments + 1)]
    part = [((1 << (b - a)) - 1) << a for a, b in zip(cut, cut[1:], strict=False)]
    return [sum(part[k] for k in c) for c in combinations(range(segments), segments - radius)]


def bit_rows(sketch: np.ndarray) -> np.ndarray:
    """Sketches (n, words of 64 bits) as rows of single bits."""
    return np.unpackbits(np.ascontiguousarray(sketch).astype(">u8").view(np.uint8).reshape(len(sketch), -1), axis=1)


class BitSlices:
    """Sketches as bit planes, 64 lanes a word."""

    def __init__(self, sketch: np.ndarray):
        self.n = len(sketch)
        bits = bit_rows(sketch).T
        pad = np.zeros((len(bits), -(-self.n // 64) * 64), np.uint8)
        pad[:, : self.n] = bits
        self.planes = np.packbits(pad, axis=1, bitorder="little").view("<u8")
        self.idle = np.packbits((np.arange(pad.shape[1]) >= self.n).astype(np.uint8), bitorder="little").view("<u8")

    def within(self, queries: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
        """(query, lane) of all pairs at distance up to ``radius``.

        One pass over the planes serves all queries: a row of counters each, of just
        enough bits to hold the radius, and a mark for lanes beyond it.
        """
        flip = bit_rows(queries).astype(bool)
        live = np.arange(len(queries))
        depth = int(radius + 1).bit_length()
        sums = [np.zeros((len(queries), self.planes.shape[1]), "<u8") for _ in range(depth)]
        over = np.broadcast_to(self.idle, sums[0].shape).copy()
        for k in range(len(self.planes)):
            carry = np.where(flip[live, k, None], ~self.planes[k], self.planes[k])
            for s in sums:  # carry-save: each counter bit takes the carry of the one below
                s ^= carry
                carry = carry & ~s
            over |= carry
            if radius + 1 < 1 << depth:
                over |= self._beyond(sums, radius)
            if k >= 8 and k % 4 == 0:
                keep = ~(over == ~np.uint64(0)).all(axis=1)
                if not keep.all():
                    live, over, sums = live[keep], over[keep], [s[keep] for s in sums]
                    if not len(live):
                        break
        lanes = np.unpackbits((~over).view(np.uint8).reshape(len(live), -1), axis=1, bitorder="little") if len(live) else np.zeros((0, 0), np.uint8)
        q, lane = np.nonzero(lanes)
        return live[q], lane

    @staticmethod
    def _beyond(sums: list[np.ndarray], radius: int) -> np.ndarray:
        """Lanes whose counter exceeds the radius, compared bit by bit from the top."""
        more, same = np.zeros_like(sums[0]), np.full_like(sums[0], ~np.uint64(0))
        for k in range(len(sums) - 1, -1, -1):
            if radius >> k & 1:
                same = same & sums[k]
            else:
                more |= same & sums[k]
                same = same & ~sums[k]
        return more


def _forest(n: int, pairs: Iterator[tuple[np.ndarray, np.ndarray]], alike: Callable[[int, int], bool] | None = None) -> list[tuple[int, int]]:
    """Links that join what was apart: at most n - 1. Only pairs that are ``alike`` count, where it is given."""
    root = list(range(n))
    out = []

    def find(x: int) -> int:
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b in pairs:
        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            if (p := find(x)) != (q := find(y)) and (alike is None or alike(x, y)):
                root[max(p, q)] = min(p, q)
                out.append((x, y))
    return out


def _links(sketch: np.ndarray, side: np.ndarray, radius: int, alike: Callable[[int, int], bool] | None = None) -> list[tuple[int, int]]:
    """Forest of links among a bucket's sketches; of two blocks only links across."""
    n = len(sketch)
    if n <= FEW:  # too few lanes for planes to pay; of narrow radii see _links_of_few
        d = np.bitwise_count(sketch[:, None] ^ sketch[None, :]).sum(2, dtype=np.int64) <= radius
        a, b = np.nonzero(np.triu(d, 1))
        return _forest(n, [(a, b)], alike)
    first, second = np.flatnonzero(side == side[0]), np.flatnonzero(side != side[0])
    lanes = second if len(second) else first
    slices = BitSlices(sketch[lanes])

    def pairs():
        for k in range(0, len(first), 256):
            q, lane = slices.within(sketch[first[k : k + 256]], radius)
            yield first[k : k + 256][q], lanes[lane]

    return _forest(n, pairs(), alike)


def _links_of_few(sketch: np.ndarray, bucket: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Forest of links within small buckets, rows sorted by bucket: many share a block's lanes, and
    pairs of different buckets, rare at a narrow radius, are passed over."""
    out, a = [], 0
    while a < len(sketch):
        z = min(len(sketch), a + SHARED_LANES)
        if z < len(sketch):  # no bucket is cut: it has far fewer rows than a block has lanes
            z = int(np.searchsorted(bucket, bucket[z], "left"))
        slices, own = BitSlices(sketch[a:z]), bucket[a:z]

        def pairs(a=a, z=z, slices=slices, own=own):
            for k in range(a, z, 256):
                q, lane = slices.within(sketch[k : min(z, k + 256)], radius)
                q = q + (k - a)
                ok = (own[q] == own[lane]) & (q < lane)
                yield q[ok], lane[ok]

        out += [(a + x, a + y) for x, y in _forest(z - a, pairs())]
        a = z
    return out


def link_buckets(keyed: DataFrame, sketch: list[str], radius: int, block: int = BLOCK) -> DataFrame:
    """Links (a, b) of ``rep`` among rows of one (choice, key) whose sketches are within the radius."""
    # keys of more rows than a block: a table of at most (keys a row) N / block rows, joined, not collected
    wide = keyed.groupBy("choice", "key").agg(F.count("*").alias("n")).where(F.col("n") > block)
    hot = stage(wide.withColumn("parts", F.ceil(F.col("n") / block).cast("int")), "wide")
    if not hot.limit(1).count():
        dealt = keyed.withColumn("cell", F.lit(0)).withColumn("part", F.lit(0))
    else:
        with_parts = keyed.join(hot.select("choice", "key", "parts"), ["choice", "key"], "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
        mine = with_parts.withColumn("part", F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int"))
        dealt = mine.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).withColumn(
            "cell", F.least("part", "other") * F.col("parts") + F.greatest("part", "other")
        )
    by = ["choice", "key", "cell"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def groups(rows: np.ndarray, last: bool) -> list[tuple[int, int]]:
            out = []
            cut = np.flatnonzero((rows[1:, :3] != rows[:-1, :3]).any(axis=1)) + 1
            edge = np.concatenate([[0], cut, [len(rows)]])
            size = np.diff(edge)[: len(edge) - (1 if last else 2)]
            shared = (size > 1) & (size <= FEW) if radius <= NARROW else np.zeros(len(size), bool)
            if shared.any():
                bucket = np.repeat(np.arange(len(size)), size)
                mine = np.flatnonzero(shared[bucket])
                out += [(int(rows[mine[a], 4]), int(rows[mine[b], 4])) for a, b in _links_of_few(rows[mine, 5:].astype(np.uint64), bucket[mine], radius)]
            for k in np.flatnonzero((size > 1) & ~shared):
                own = rows[edge[k] : edge[k + 1]]
                out += [(int(own[a, 4]), int(own[b, 4])) for a, b in _links(own[:, 5:].astype(np.uint64), own[:, 3], radius)]
            held[:] = [] if last else [rows[edge[-2] :]]
            return out

        def batch(found: list[tuple[int, int]]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], names=["a", "b"])

        for b in batches:
            if b.num_rows:
                rows = np.stack([c.to_numpy(zero_copy_only=False).astype(np.int64) for c in b.columns], axis=1)
                yield batch(groups(np.concatenate([*held, rows]), False))
        if held:
            yield batch(groups(held[0], True))

    n = width(keyed.sparkSession)
    links = dealt.select(*by, "part", "rep", *sketch).repartition(n, *by).sortWithinPartitions(*by).mapInArrow(run, "a long, b long")
    found = stage(links, "links")
    drop_stage(hot)
    return found


def link_classes(classes: DataFrame, radius: int = 2, segments: int = 4, block: int = BLOCK) -> DataFrame:
    """Links (a, b) among representatives ``rep`` of distinct fingerprints ``fp``."""
    signed = [m - (1 << 64) if m >> 63 else m for m in segment_masks(radius, segments)]
    keys = F.array(*[F.struct(F.lit(k).alias("choice"), F.col("fp").bitwiseAND(F.lit(m)).alias("key")) for k, m in enumerate(signed)])
    keyed = classes.select("fp", "rep", F.explode(keys).alias("x")).select("fp", "rep", "x.choice", "x.key")
    return link_buckets(keyed, ["fp"], radius, block)


def near_duplicates(docs: DataFrame, radius: int = 2, words: int = 3, segments: int = 4) -> DataFrame:
    """(doc_id, fp, component_id) of every row: the smallest doc_id reachable by links."""
    own = stage(fingerprints(docs, words), "fingerprints")
    classes = stage(own.groupBy("fp").agg(F.min("doc_id").alias("least")), "classes")
    # fingerprints are the nodes, so that one that only null doc_ids hold links others too
    links = link_classes(classes.select("fp", F.col("fp").alias("rep")), radius, segments)
    comp = connected_components(links).withColumnRenamed("node", "fp")
    rooted = classes.join(comp, "fp", "left").select("fp", "least", F.coalesce("component", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    moved = stage(rooted.join(least, "root").select("fp", "component_id"), "moved")
    drop_stage(links, classes)
    return own.join(moved, "fp").select("doc_id", "fp", "component_id")


#: The wide sketch: words of 64 bits, and bands of minima that form its keys.
WIDE_WORDS = 4
BANDS = 20
BAND_ROWS = 4
_MIX = np.random.default_rng(17).integers(1, 1 << 63, WIDE_WORDS + BANDS * BAND_ROWS).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_hashes(text: str | None, words: int, seed: int = 42) -> np.ndarray:
    """Distinct hashes of all word shingles of a whole text."""
    from xxhash import xxh64_intdigest

    w = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = max(1, len(w) - words + 1) if w else 0
    return np.unique(np.array([xxh64_intdigest(b" ".join(w[k : k + words]), seed) for k in range(n)], np.uint64))


def _mixed(h: np.ndarray, by: np.uint64) -> np.ndarray:
    x = (h ^ (h >> np.uint64(32))) * by
    return x ^ (x >> np.uint64(29))


def majority_bits(h: np.ndarray) -> list[int]:
    """Majority bits of ``WIDE_WORDS`` hashes of each shingle, as signed words."""
    if not len(h):
        return [0] * WIDE_WORDS
    sketch = []
    for k in range(WIDE_WORDS):
        ones = np.zeros(64, np.int64)
        for a in range(0, len(h), SHINGLES_AT_ONCE):
            ones += bit_rows(_mixed(h[a : a + SHINGLES_AT_ONCE], _MIX[k])[:, None]).sum(0, dtype=np.int64)
        sketch.append(int(np.packbits(2 * ones > len(h)).view(">i8")[0]))
    return sketch


def band_keys(h: np.ndarray) -> list[int]:
    if not len(h):
        return [0] * BANDS
    least = np.array([_mixed(h, m).min() for m in _MIX[WIDE_WORDS:]], np.uint64).reshape(BANDS, BAND_ROWS)
    key = np.zeros(BANDS, np.uint64)
    for k in range(BAND_ROWS):
        key = _mixed(key + least[:, k], _MIX[k])
    return key.astype(np.int64).tolist()


#: Characters of a group's texts that are compared as one block.
GROUP_CHARS = 1 << 23


def verified_links(docs: DataFrame, groups: DataFrame, words: int, similarity: float, radius: int, chars: int = GROUP_CHARS) -> DataFrame:
    """Links (a, b) of doc_ids of one group (node, component) whose shingle sets are alike to ``similarity``.

    Of a group all pairs within the radius are checked on the sets themselves unless links
    join them already; a group of more characters than a block is dealt as pairs of blocks.
    Texts of no group are left out before the join, which would shuffle all of them.
    """
    groups = stage(groups, "groups")
    mine, _ = possible(docs.select(F.col("doc_id").cast("long").alias("node"), "text"), "node", groups.select("node"))
    texts = stage(mine.join(groups, "node"), "alike")
    drop_stage(groups)
    size = texts.groupBy("component").agg(F.ceil(F.sum(F.length("text")) / chars).cast("int").alias("parts"))
    mine = texts.join(size, "component").withColumn("part", F.pmod(F.xxhash64("node"), F.greatest("parts", F.lit(1))).cast("int"))
    cell = F.least("part", "other") * F.col("parts") + F.greatest("part", "other")
    dealt = mine.withColumn("other", F.explode(F.sequence(F.lit(0), F.greatest("parts", F.lit(1)) - 1))).withColumn("cell", cell)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def found() -> pa.RecordBatch:
            out = []
            if len(held) > 1:
                sets = [h for _, _, h in held]

                def alike(x: int, y: int) -> bool:
                    small, large = sorted((len(sets[x]), len(sets[y])))
                    if small < similarity * large:
                        return False
                    both = len(np.intersect1d(sets[x], sets[y], assume_unique=True))
                    return both / (small + large - both) >= similarity

                sketch = np.array([majority_bits(h) for h in sets], np.int64).astype(np.uint64)
                out = [(held[a][0], held[b][0]) for a, b in _links(sketch, np.array([p for _, p, _ in held]), radius, alike)]
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

        for b in batches:
            for group, at, part, node, text in zip(*[c.to_pylist() for c in b.columns], strict=True):
                if now != (group, at):
                    yield found()
                    now, held = (group, at), []
                h = shingle_hashes(text, words)
                if len(h):
                    held.append((node, part, h))
        yield found()

    by = ["component", "cell"]
    links = dealt.select(*by, "part", "node", "text").repartition(width(docs.sparkSession), *by).sortWithinPartitions(*by).mapInArrow(run, "a long, b long")
    out = stage(links, "links")
    drop_stage(texts)
    return out


def similar_documents(docs: DataFrame, words: int = 5, similarity: float = 0.8) -> DataFrame:
    """(doc_id, component_id) of rows whose sets of shingles are alike to ``similarity`` or more.

    A similarity of 0.8 is far beyond the few bits that pigeonhole keys allow, so the keys
    here are bands of the shingles' minima; the comparison is the same, bit sliced over a
    sketch of 256 bits. Sketches only pick candidates: their radius is the expected distance
    at the similarity and six deviations more (four for sets of four and five shingles,
    whose sketches lie farther apart), and a link needs the sets' own similarity.
    """
    sketch = [f"s{k}" for k in range(WIDE_WORDS)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [shingle_hashes(t, words) for t in b.column(1).to_pylist()]
            bits_of = [majority_bits(h) for h in sets]
            cols = [pa.array([g[k] for g in bits_of], pa.int64()) for k in range(WIDE_WORDS)]
            whole = pa.array([hashlib.blake2b(h.tobytes(), digest_size=16).digest() for h in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), whole, *cols, pa.array([band_keys(h) for h in sets], pa.list_(pa.int64()))], names=["doc_id", "whole", *sketch, "bands"])

    bits = 64 * WIDE_WORDS
    share = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)
    radius = int(bits * share + 6 * (bits * share * (1 - share)) ** 0.5)
    schema = "doc_id long, whole binary, " + "".join(f"{c} long, " for c in sketch) + "bands array<long>"
    own = stage(docs.select(F.col("doc_id").cast("long"), "text").where("doc_id is not null").mapInArrow(run, schema), "sketches")
    classes = stage(own.groupBy("whole").agg(F.min(F.struct("doc_id", *sketch, "bands")).alias("x")).select("whole", F.col("x.doc_id").alias("rep"), *[f"x.{c}" for c in sketch], "x.bands"), "classes")
    keyed = classes.select(*sketch, "rep", F.posexplode("bands").alias("choice", "key"))
    groups = connected_components(link_buckets(keyed, sketch, radius))
    comp = connected_components(verified_links(docs, groups, words, similarity, radius))
    moved = classes.join(comp.withColumnRenamed("node", "rep"), "rep", "left").select("whole", F.coalesce("component", "rep").alias("component_id"))
    return own.join(moved, "whole").select("doc_id", "component_id")
