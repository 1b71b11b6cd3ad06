"""Benchmark decontamination by pigeonhole edit matching.

A test item with an edit budget of k is split into k + 1 pieces: whoever holds the item
with at most k edits holds one piece unchanged. All pieces go into one Aho-Corasick
automaton, texts are scanned once, and around each hit Myers' bit-parallel distance
decides (bits of one integer run the whole column of the edit table). Pieces are the leaves
of a tree: the two parts of a span of budget k have budgets that sum to k - 1, so that one
of them is held within its own. A short piece's hit counts only if the spans above it are
held within theirs, which spares most hits the whole item's comparison.

Texts and items are compared lower-cased, with every run of characters that are neither
letters nor digits read as one space, and at word boundaries. The budget is ``rate`` of
an item's length; items of a budget of zero match only unchanged. Null or empty items match nothing, null or
empty texts hold nothing, repeated items are reported each, rows of a repeated doc_id
are reported together with the least distance, an empty table gives an empty result;
only doc_id, text and item_id are read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Characters of items whose automaton is sent to the executors at once; more items make more passes.
BLOCK_CHARS = 8 << 20
_GAP = re.compile(r"[\W_]+")


def normal(text: str | None) -> str:
    t = _GAP.sub(" ", (text or "").lower()).strip()
    return f" {t} " if t else ""


def budget(length: int, rate: float, least_piece: int = 16) -> int:
    """Edits allowed; ``least_piece`` says which pieces are filtered (see ``Matcher``) and takes nothing off."""
    return max(0, min(int(rate * length), length - 1))


def split(m: int, k: int, upto: int) -> list[tuple[int, int, list[tuple[int, int, int]]]]:
    """k + 1 pieces (begin, end) of an item of length m, each with the spans (begin, end, budget)
    of up to ``upto`` characters that hold it, the smallest first."""
    out, todo = [], [(0, k + 1, [])]
    cut = [round(j * m / (k + 1)) for j in range(k + 2)]
    while todo:
        a, b, above = todo.pop()
        if b - a == 1:
            out.append((cut[a], cut[b], above))
            continue
        span = (cut[a], cut[b], b - a - 1)
        inner = [span, *above] if b - a <= k and cut[b] - cut[a] <= upto else above
        mid = (a + b) // 2
        todo += [(a, mid, inner), (mid, b, inner)]
    return out


def letters(item: str) -> dict[str, int]:
    """For each character the places where the item has it, as bits."""
    out: dict[str, int] = {}
    for j, c in enumerate(item):
        out[c] = out.get(c, 0) | 1 << j
    return out


def least_distance(masks: dict[str, int], m: int, text: str, enough: int = 0) -> int:
    """Least edits between the item and any part of ``text``; ends once ``enough`` is met."""
    full, top = (1 << m) - 1, 1 << (m - 1)
    up, down, score = full, 0, m  # column differences +1 and -1
    best = m
    get = masks.get
    for c in text:
        eq = get(c, 0)
        diag = eq | down
        horiz = ((eq & up) + up) ^ up | eq
        plus = down | ~(horiz | up)
        minus = up & horiz
        if plus & top:
            score += 1
        elif minus & top:
            score -= 1
            if score < best:
                best = score
                if best <= enough:
                    return best
        plus, minus = plus << 1, minus << 1
        up = (minus | ~(diag | plus)) & full
        down = plus & diag & full
    return best


class Matcher:
    """Items in an automaton. Hits of pieces under ``least_piece`` characters are filtered by
    the spans of up to four times that."""

    def __init__(self, items: list[tuple[int, str]], rate: float, least_piece: int):
        import ahocorasick

        self.auto, at = ahocorasick.Automaton(), {}
        self.items = []
        for item_id, text in items:
            t = normal(text)
            if not t:
                continue
            k = budget(len(t), rate, least_piece)
            for begin, end, spans in split(len(t), k, 4 * least_piece):
                at.setdefault(t[begin:end], []).append((len(self.items), end, spans if end - begin < least_piece else []))
            self.items.append((item_id, t, k, letters(t)))
        self.span_letters: dict[tuple[int, int, int], dict[str, int]] = {}
        for piece, places in at.items():
            self.auto.add_word(piece, places)
        if self.items:
            self.auto.make_automaton()

    def held(self, item: int, spans: list[tuple[int, int, int]], t: str, start: int) -> bool:
        """Whether a text that would hold the item from ``start`` on holds all of these spans within their budgets."""
        for a, b, k in spans:
            masks = self.span_letters.get((item, a, b))
            if masks is None:
                masks = self.span_letters[item, a, b] = letters(self.items[item][1][a:b])
            if least_distance(masks, b - a, t[max(0, start + a - k) : max(0, start + b + k)], k) > k:
                return False
        return True

    def matches(self, text: str | None) -> list[tuple[int, int]]:
        """(item_id, distance) of every item found in the whole text."""
        t = normal(text)
        if not t or not self.items:
            return []
        starts: dict[int, list[int]] = {}
        for end, places in self.auto.iter(t):
            for item, upto, spans in places:
                if self.held(item, spans, t, end + 1 - upto):
                    starts.setdefault(item, []).append(end + 1 - upto)
        out = []
        for item, found in starts.items():
            item_id, pattern, k, masks = self.items[item]
            m, best = len(pattern), k + 1
            if any(t.startswith(pattern, s) for s in found if s >= 0):
                best = 0
            a = z = None
            for s in sorted(set(found)) if best else ():
                if z is not None and s - k > z:  # windows that touch are read as one
                    best = min(best, least_distance(masks, m, t[max(0, a) : z]))
                    a = None
                a = s - k if a is None else a
                z = s + m + k
            if z is not None and best:
                best = min(best, least_distance(masks, m, t[max(0, a) : z]))
            if best <= k:
                out.append((item_id, best))
        return out


def find_leaks(docs: DataFrame, benchmark: DataFrame, rate: float = 0.1, least_piece: int = 16) -> DataFrame:
    """(doc_id, item_id, distance) for every item that a document holds within its budget."""
    spark = docs.sparkSession
    items = benchmark.select(F.col("item_id").cast("long"), "text").where("text is not null and text <> ''")
    total = items.agg(F.sum(F.length("text"))).first()[0] or 0
    blocks = -(-total // BLOCK_CHARS)
    out = None
    for k in range(blocks):
        mine = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        sent = spark.sparkContext.broadcast([tuple(r) for r in mine.collect()])

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(sent.value, rate, least_piece)
            for b in batches:
                rows = [(d, *x) for d, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for x in matcher.matches(t)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int32())],
                    names=["doc_id", "item_id", "distance"],
                )

        found = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, item_id long, distance int")
        out = found if out is None else out.unionAll(found)
    if out is None:
        return spark.createDataFrame([], "doc_id long, item_id long, distance int")
    return out.groupBy("doc_id", "item_id").agg(F.min("distance").alias("distance"))
