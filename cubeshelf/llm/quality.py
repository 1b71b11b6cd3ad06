"""Document quality by ordinal cumulative-link regression over hashed text.

Grades are ordered; one score per text, from weights that all grades share, is compared
with ordered thresholds: P(grade <= j) = logistic(threshold_j - score). That gives an
expected grade and, for selection, the probability of a grade or better.

Features are the distinct words of the whole text and coarse shape measures (share of
letters, of capitals, of repeated words, word length), hashed into one weight table. The
fit uses a bounded sample of rated rows (``TRAIN_ROWS``, by hash of doc_id).

Null text counts as empty and is scored by its shape alone; null ratings do not train;
with fewer than two grades rated every text gets that grade (or 0). Null and repeated
doc_ids keep their rows; an empty table gives an empty result; only doc_id and text are read.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TRAIN_ROWS = 6_000
BITS = 18
#: Rounds of the fit after which words without a weight are left out.
WARM = 80
_WORD = re.compile(r"[^\W\d_]+")


def features(text: str | None) -> np.ndarray:
    """Distinct rows of the weight table that a text touches."""
    from xxhash import xxh32_intdigest

    t = text or ""
    low = t.lower()
    words = _WORD.findall(low)
    kinds = set(words)
    n = max(1, len(t))
    letters = sum(map(len, words))
    tokens = max(1, len(t.split()))
    top = Counter(words).most_common(1)[0][1] if words else 0
    lines = t.split("\n")
    shape = (
        f"#letters{int(20 * letters / n)}",
        f"#caps{int(20 * sum(map(str.isupper, t)) / max(1, letters))}",
        f"#kinds{int(10 * len(kinds) / max(1, len(words)))}",
        f"#length{int(letters / max(1, len(words)))}",
        f"#size{len(words).bit_length()}",
        f"#top{int(20 * top / max(1, len(words)))}",
        f"#perblank{int(10 * len(words) / tokens)}",
        f"#lines{int(10 * len(set(lines)) / len(lines))}",
    )
    mask = (1 << BITS) - 1
    return np.unique(np.fromiter((xxh32_intdigest(w) & mask for w in (*kinds, *shape)), np.int64, len(kinds) + len(shape)))


def logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


@dataclass
class Ordinal:
    weights: np.ndarray
    cuts: np.ndarray

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= j) for j = 1, 2, ... of each score."""
        return 1 - logistic(self.cuts[None, :] - score[:, None])


def fit(rows: list[np.ndarray], grades: np.ndarray, rounds: int = 600, rate: float = 0.3, sparse: float = 5e-4, least_df: int = 4) -> Ordinal:
    """Maximum likelihood by per-weight steps over the whole sample, each followed by a pull of
    ``sparse`` towards zero, so that only words that tell grades apart keep a weight."""
    top = int(grades.max()) if len(grades) else 0
    size = 1 << BITS
    if top == 0 or len(set(grades.tolist())) < 2:
        only = int(grades[0]) if len(grades) else 0
        return Ordinal(np.zeros(size), np.array([-40.0] * only))
    flat = np.concatenate(rows)
    by = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    often = np.bincount(flat, minlength=size) >= least_df
    keep = often[flat]
    flat, by = flat[keep], by[keep]
    w, gw = np.zeros(size), np.full(size, 1e-6)
    share = np.array([(grades <= j).mean() for j in range(top)]).clip(1e-3, 1 - 1e-3)
    cuts = np.maximum.accumulate(np.log(share / (1 - share)) + 1e-3 * np.arange(top))
    gc = np.full(top, 1e-6)
    n = len(grades)
    for k in range(rounds):
        if k == WARM:  # words without a weight by now get none
            keep = w[flat] != 0
            flat, by = flat[keep], by[keep]
        s = np.bincount(by, w[flat], n)
        up = logistic(np.concatenate([cuts, [np.inf]])[grades] - s)
        lo = logistic(np.concatenate([[-np.inf], cuts])[grades] - s)
        p = np.maximum(up - lo, 1e-9)
        g = np.bincount(flat, (up + lo - 1)[by], size) / n
        gw += g * g
        step = rate / np.sqrt(gw)
        w += step * g
        w = np.sign(w) * np.maximum(0.0, np.abs(w) - step * sparse)
        d = np.zeros(top)
        for j in range(top):
            f = logistic(cuts[j] - s)
            f *= 1 - f
            d[j] = ((grades == j) * f / p - (grades == j + 1) * f / p).mean()
        gc += d * d
        cuts = np.maximum.accumulate(cuts + rate * d / np.sqrt(gc) + 0.0)
    return Ordinal(w, cuts)


def rated_sample(docs: DataFrame, ratings: DataFrame, most: int = TRAIN_ROWS) -> tuple[list[np.ndarray], np.ndarray]:
    """Features and grades of up to ``most`` rated texts; ``ratings`` is (doc_id, grade)."""
    chosen = ratings.where("doc_id is not null and grade is not null").groupBy("doc_id").agg(F.max("grade").alias("grade")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(1), pa.array([features(t).astype(np.int32) for t in b.column(0).to_pylist()], pa.list_(pa.int32()))], names=["grade", "f"])

    # one text a doc_id, so that ``most`` holds whatever repeats
    one = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "grade").agg(F.min("text").alias("text"))
    got = one.select("text", F.col("grade").cast("int").alias("grade")).mapInArrow(run, "grade int, f array<int>")
    rows = got.toArrow()
    f = rows["f"].combine_chunks()
    ends = np.concatenate([[0], np.cumsum(np.asarray(f.value_lengths()))]) if len(f) else np.zeros(1, int)
    flat = f.flatten().to_numpy()
    return [flat[a:b] for a, b in zip(ends[:-1], ends[1:], strict=True)], rows["grade"].to_numpy().astype(int)


def grade(docs: DataFrame, model: Ordinal) -> DataFrame:
    """(doc_id, score, expected_grade, tails) of every whole text; tails[j-1] = P(grade >= j)."""
    sent = docs.sparkSession.sparkContext.broadcast((model.weights.astype(np.float32), model.cuts))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, cuts = sent.value
        m = Ordinal(w, cuts)
        for b in batches:
            s = np.array([float(w[features(t)].sum(dtype=np.float64)) for t in b.column(1).to_pylist()])
            tails = m.tails(s) if len(s) else np.zeros((0, len(cuts)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s, pa.float64()), pa.array(tails.sum(1), pa.float64()), pa.array(list(tails), pa.list_(pa.float64()))], names=["doc_id", "score", "expected_grade", "tails"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, score double, expected_grade double, tails array<double>")
