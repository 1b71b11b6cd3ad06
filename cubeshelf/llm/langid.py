"""Language identification of code-switched text by a linear-chain conditional random field.

Every word gets scores from its affixes, its character n-grams and a lexicon, all hashed
into one weight table; learned transitions tie neighbours, and forward-backward gives each
word its probability of each language. A text's language is the one of most probability
over its words. Chains run in fixed segments: transfer matrices of all segments of a
batch are multiplied side by side, so long texts cost no more steps than short ones, and
the result is exact.

The model is fitted on a bounded sample (``TRAIN_TEXTS`` texts of each language, drawn by
hash); its word labels come from the texts' language, and texts are cut and
interleaved so that transitions between languages are learned too.

A null text or one without a letter gets ``und`` with score 0. Rows with a null label do not
train; without any training text every text is ``und``. Null and repeated doc_ids keep
their rows; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tokens import forget

#: Bounds of the training sample: texts of each language and their longest, and words of each language.
TRAIN_TEXTS = 160
TRAIN_CHARS = 50_000
TRAIN_WORDS = 120_000
#: Weight rows, characters of a word that features see, words of a chain segment.
ROWS = 1 << 17
CHARS = 24
SEGMENT = 128
BATCH_BYTES = 4 << 20


def letters_of(texts: pa.Array) -> pa.Array:
    """Lists of lower-cased words (runs of letters) of each text."""
    spaced = pc.utf8_trim(pc.replace_substring_regex(pc.utf8_lower(texts), r"[^\p{L}]+", " "), " ")
    return pc.split_pattern(spaced, " ")


def word_features(words: list[str]) -> np.ndarray:
    """Rows of the weight table for each word: affixes, bi- and trigrams and the word itself.

    Of a word longer than the window its first and last halves are seen.
    """
    half = CHARS // 2
    cut = [w if len(w) <= CHARS else w[:half] + w[-half:] for w in words]
    a = np.array([f"^{w}$" for w in cut], f"U{CHARS + 2}").view(np.uint32).reshape(len(words), CHARS + 2).astype(np.uint64)
    n = (a > 0).sum(1)
    p, q = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)

    def fold(x: np.ndarray, kind: int) -> np.ndarray:
        x = (x ^ np.uint64(kind)) * q
        return ((x ^ (x >> np.uint64(31))) % np.uint64(ROWS - 1) + np.uint64(1)).astype(np.int64)

    two = a[:, :-1] * p + a[:, 1:]
    three = two[:, :-1] * p + a[:, 2:]
    cols = [np.where(a[:, 1:] > 0, fold(two, 2), 0), np.where(a[:, 2:] > 0, fold(three, 3), 0)]
    h = a[:, 0] * p
    rows = np.arange(len(words))
    for k in range(1, 5):  # prefixes
        h = h * p + a[:, k]
        cols.append(np.where(n - 2 >= k, fold(h, 10 + k), 0)[:, None])
    h = np.full(len(words), 7, np.uint64)
    for k in range(1, 5):  # suffixes, read from the end
        h = h * p + a[rows, np.maximum(0, n - 1 - k)]
        cols.append(np.where(n - 2 >= k, fold(h, 20 + k), 0)[:, None])
    h = np.full(len(words), 11, np.uint64)
    for k in range(CHARS + 2):
        h = np.where(a[:, k] > 0, h * p + a[:, k], h)
    cols.append(fold(h, 30)[:, None])  # the lexicon
    return np.concatenate(cols, axis=1)


def forward_backward(emit: np.ndarray, lengths: np.ndarray, trans: np.ndarray, pairs: bool = False):
    """Marginals (words, labels) of chains laid end to end; with ``pairs`` the expected
    number of each transition as well. ``emit`` and ``trans`` are positive factors."""
    size = emit.shape[1]
    segs = np.maximum(1, -(-lengths // SEGMENT))
    first = np.cumsum(segs) - segs
    n = int(segs.sum())
    begin = np.cumsum(lengths) - lengths
    chain = np.repeat(np.arange(len(lengths)), segs)
    at = begin[chain] + (np.arange(n) - first[chain]) * SEGMENT
    left = np.minimum(SEGMENT, lengths[chain] - (np.arange(n) - first[chain]) * SEGMENT)
    where = at[None, :] + np.arange(SEGMENT)[:, None]
    real = np.arange(SEGMENT)[:, None] < left[None, :]
    e = np.where(real[..., None], emit[np.where(real, where, 0)] if len(emit) else 1.0, 1.0)
    prod = np.broadcast_to(np.eye(size), (n, size, size)).copy()
    for t in range(SEGMENT):
        step = np.matmul(prod, trans) * e[t][:, None, :]
        step /= step.sum(axis=(1, 2), keepdims=True)
        prod = np.where(real[t][:, None, None], step, prod)
    a_in, b_out = np.full((n, size), 1.0 / size), np.ones((n, size))
    for k in range(1, int(segs.max(initial=1))):
        has = np.flatnonzero(segs > k)
        s = first[has] + k
        v = np.einsum("ni,nij->nj", a_in[s - 1], prod[s - 1])
        a_in[s] = v / v.sum(1, keepdims=True)
        s = first[has] + segs[has] - 1 - k
        v = np.einsum("nij,nj->ni", prod[s + 1], b_out[s + 1])
        b_out[s] = v / v.sum(1, keepdims=True)
    alpha = np.empty((SEGMENT, n, size))
    x = a_in
    for t in range(SEGMENT):
        y = (x @ trans) * e[t]
        x = np.where(real[t][:, None], y / y.sum(1, keepdims=True), x)
        alpha[t] = x
    out, y = np.empty((int(lengths.sum()), size)), b_out
    moves = np.zeros((size, size))
    for t in range(SEGMENT - 1, -1, -1):
        g = alpha[t] * y
        g /= g.sum(1, keepdims=True)
        out[where[t][real[t]]] = g[real[t]]
        if pairs:
            before = alpha[t - 1] if t else a_in
            z = before[:, :, None] * trans[None] * (e[t] * y)[:, None, :]
            z /= z.sum(axis=(1, 2), keepdims=True)
            moves += z[real[t]].sum(0)
        z = (e[t] * y) @ trans.T
        y = np.where(real[t][:, None], z / z.sum(1, keepdims=True), y)
    return (out, moves) if pairs else out


@dataclass
class Model:
    labels: list[str]
    weights: np.ndarray
    moves: np.ndarray

    def emissions(self, words: list[str]) -> np.ndarray:
        out = np.empty((len(words), len(self.labels)))
        for k in range(0, len(words), 20_000):
            out[k : k + 20_000] = self.weights[word_features(words[k : k + 20_000])].sum(1)
        out -= out.max(1, keepdims=True) if len(out) else 0
        return np.exp(np.maximum(out, -30))

    def predict(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        """Language and score of each text."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        group = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False)) // BATCH_BYTES
        edges = np.flatnonzero(np.diff(group)) + 1
        langs: list[str] = []
        scores = []
        for a, b in zip([0, *edges], [*edges, len(texts)], strict=True):
            share = self._batch(texts.slice(a, b - a))
            best = share.argmax(1) if len(self.labels) else np.zeros(len(share), int)
            top = share.max(1) if len(self.labels) else np.zeros(len(share))
            langs += [self.labels[k] if s > 0 else "und" for k, s in zip(best, top, strict=True)]
            scores.append(np.minimum(1.0, top))
        return langs, np.concatenate(scores) if scores else np.zeros(0)

    def _batch(self, texts: pa.Array) -> np.ndarray:
        lists = letters_of(texts)
        coded = lists.flatten().dictionary_encode()
        size = np.diff(lists.offsets.to_numpy())
        codes = coded.indices.to_numpy()
        names = coded.dictionary.to_pylist()
        blank = names.index("") if "" in names else -1
        has = codes != blank
        n = np.add.reduceat(np.append(has, False).astype(int), np.cumsum(size) - size) * (size > 0) if len(size) else size
        share = np.zeros((len(size), len(self.labels)))
        some = np.flatnonzero(n > 0)
        if not len(some) or not self.labels:
            return share
        emit = self.emissions(names)[codes[has]]
        out = forward_backward(emit, n[some], np.exp(self.moves))
        share[some] = np.add.reduceat(out, np.cumsum(n[some]) - n[some], axis=0) / n[some][:, None]
        return share


def train(texts: list[tuple[str, str]], rounds: int = 30, rate: float = 0.5, seed: int = 5) -> Model:
    """Fit on (text, label) by gradient ascent with per-weight steps."""
    labels = sorted({y for _, y in texts})
    if not labels:
        return Model([], np.zeros((ROWS, 0)), np.zeros((0, 0)))
    rng, pieces = np.random.default_rng(seed), []
    seen = dict.fromkeys(labels, 0)
    for words, (_, y) in zip(letters_of(pa.array([t for t, _ in texts], pa.large_string())).to_pylist(), texts, strict=True):
        words = [w for w in words if w]
        k = 0
        while k < len(words) and seen[y] < TRAIN_WORDS:
            n = int(rng.integers(3, 60))
            pieces.append((labels.index(y), words[k : k + n]))
            seen[y] += len(words[k : k + n])
            k += n
    order = rng.permutation(len(pieces))  # chains of pieces in any languages
    vocab: dict[str, int] = {}
    codes, gold, lengths = [], [], []
    for j, k in enumerate(order):
        y, words = pieces[k]
        codes += [vocab.setdefault(w, len(vocab)) for w in words]
        gold += [y] * len(words)
        if j % 6 == 0:
            lengths.append(0)
        lengths[-1] += len(words)
    codes, gold, lengths = np.array(codes), np.array(gold), np.array(lengths)
    if not len(codes):
        return Model([], np.zeros((ROWS, 0)), np.zeros((0, 0)))
    feats, size = word_features(list(vocab)), len(labels)
    flat = feats.ravel()
    w, m = np.zeros((ROWS, size)), np.zeros((size, size))
    gw, gm = np.full((ROWS, size), 1e-2), np.full((size, size), 1e-2)
    starts = np.cumsum(lengths) - lengths
    inner = np.ones(len(codes), bool)
    inner[starts] = False
    prev = np.roll(gold, 1)
    true_moves = np.zeros((size, size))
    np.add.at(true_moves, (prev[inner], gold[inner]), 1)
    for _ in range(rounds):
        score = w[feats].sum(1)
        emit = np.exp(np.maximum(score - score.max(1, keepdims=True), -30))[codes]
        marg, moves = forward_backward(emit, lengths, np.exp(m - m.max()), pairs=True)
        for y in range(size):
            d = np.bincount(codes, (gold == y) - marg[:, y], len(vocab))
            g = np.bincount(flat, np.repeat(d, feats.shape[1]), ROWS) / len(codes) * 100 - 1e-4 * w[:, y]
            g[0] = 0
            gw[:, y] += g * g
            w[:, y] += rate * g / np.sqrt(gw[:, y])
        g = (true_moves - moves * inner.mean()) / len(codes) * 100
        gm += g * g
        m += rate * g / np.sqrt(gm)
    return Model(labels, w, m - m.max())


def sample(docs: DataFrame, keep: str = "pmod(crc32(cast(doc_id as string)), 3) <> 1", per_label: int = TRAIN_TEXTS) -> list[tuple[str, str]]:
    """Up to about ``per_label`` labelled texts of each language, by hash of doc_id."""
    known = docs.where(f"lang is not null and text is not null and doc_id is not null and length(text) <= {TRAIN_CHARS}").where(keep)
    sizes = {r[0]: r[1] for r in known.groupBy("lang").count().collect()}
    # languages are few; each row is kept with the chance that gives its language its share
    chance = F.create_map(*[F.lit(x) for k, n in sizes.items() for x in (k, min(1.0, per_label / n))]) if sizes else None
    if chance is None:
        return []
    u = (F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30))
    rows = known.where(u < chance[F.col("lang")]).select("text", "lang", "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(4 * per_label * len(sizes)).collect()
    return [(r["text"], r["lang"]) for r in rows]


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with ``lang_pred`` and ``lang_score``; every other column of ``docs`` passes through
    unread, and columns of these two names give way."""
    docs = docs.drop("lang_pred", "lang_score")
    sent = docs.sparkSession.sparkContext.broadcast((model.labels, model.weights.astype(np.float32), model.moves))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()  # a reused worker may still hold an earlier operator's pieces
        labels, weights, moves = sent.value
        m = Model(labels, weights, moves)
        for b in batches:
            lang, score = m.predict(b.column("text"))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(lang, pa.string()), pa.array(score)], names=[*b.schema.names, "lang_pred", "lang_score"])

    from pyspark.sql import types as T

    schema = T.StructType([*docs.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("lang_score", T.DoubleType())])
    return docs.mapInArrow(run, schema)
