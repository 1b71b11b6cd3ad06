"""Stupid-backoff language-model scores from n-gram count tables partitioned by hash.

Documents are dealt into batches of bounded size, staged as word codes. Each batch is
exploded into its distinct n-grams of every order, as 64-bit hashes with counts; these go to
the hash range (bucket) that owns them, where the count table of that range is summed and
joined back to the batches that asked. A batch's counts then come home and its documents'
scores are summed. Every word and n-gram has counts of its own, however many there are; an
n-gram in every document is one row a batch, so no key is hot. Hashes of m n-grams have
about m * m / 2**65 collisions.

On the way a bucket's hashes of one batch are one row: sorted, as differences, in byte
planes, compressed. Buckets are as many as the words ask for, so that a bucket of bounded
size meets in a task.

score = mean of ln S over a document's words. A document's own occurrences are taken off
all counts, so that it cannot vouch for itself. S of a word is what is left of its n-gram's
count over what is left of its context's, where the n-gram occurs in another document; else
``backoff`` times the S of the next shorter order; at one word it is what is left of the
word's count (one at least) over all words. Before a text stands a start, which occurs once
a document.

Null or empty texts have zero words and a null score; rows that share a doc_id (null too)
keep a row each; an empty table gives an empty result; only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage, width

BACKOFF = 0.4
#: Text bytes of a batch (a longer text is a batch of its own), and words a bucket.
BATCH_BYTES = 8 << 20
BUCKET_WORDS = 1 << 20
#: Hash of a text's start.
START = np.uint64(0x5BD1E9955BD1E995)

_BATCH = "batch long, doc_ids array<long>, lengths array<long>, n long, codes binary, words binary, n_words long"


def _planes(x: np.ndarray) -> bytes:
    """Integers as compressed byte planes, so that leading zeros cost next to nothing."""
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes(), codec="zstd", asbytes=True) if len(x) else b""


def _unplaned(data: bytes, n: int, kind: str) -> np.ndarray:
    if not n:
        return np.empty(0, kind)
    size = np.dtype(kind).itemsize
    raw = np.frombuffer(pa.decompress(data, decompressed_size=n * size, codec="zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(raw.reshape(size, n).T).view(kind).ravel()


def word_codes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """(codes, words a text, distinct words): lower-cased runs between 0x20 and 0x09 to 0x0D."""
    lists = pc.ascii_split_whitespace(pc.utf8_lower(pc.fill_null(texts.cast(pa.large_string()), "")))
    flat = lists.flatten().dictionary_encode()
    words, codes = flat.dictionary.to_pylist(), flat.indices.to_numpy().astype(np.int64)
    at = lists.offsets.to_numpy()
    at = at - at[0]
    if "" in words:  # blanks at either end of a text
        gone = words.index("")
        keep = codes != gone
        at = np.concatenate([[0], np.cumsum(keep)])[at]
        codes = codes[keep]
        codes -= codes > gone
        del words[gone]
    return codes, np.diff(at), words


def word_hashes(words: list[str]) -> np.ndarray:
    from xxhash import xxh64_intdigest

    return np.array([xxh64_intdigest(x.encode("utf-8", "surrogatepass"), 42) for x in words], np.uint64)


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
    """Rows one at a time: each can hold a batch of documents."""
    for b in batches:
        for k in range(b.num_rows):
            yield b.slice(k, 1).to_pylist()[0]


def batches_of(docs: DataFrame) -> DataFrame:
    """Batches of documents as word codes, each with its distinct words' hashes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        no = TaskContext.get().partitionId() << 32
        held: list[pa.RecordBatch] = []
        size = 0

        def out() -> pa.RecordBatch:
            nonlocal held, size, no
            t = pa.Table.from_batches(held).combine_chunks()
            codes, lengths, words = word_codes(t.column(1).combine_chunks())
            row = [no, t.column(0).to_pylist(), lengths.tolist(), len(codes), _planes(codes.astype("<u4")), word_hashes(words).astype("<u8").tobytes(), len(words)]
            no, held, size = no + 1, [], 0
            kinds = (pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.int64(), pa.binary(), pa.binary(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, kinds, strict=True)], names=[x.split()[0] for x in _BATCH.split(", ")])

        for b in batches:
            ends = np.cumsum(pc.fill_null(pc.binary_length(b.column(1)), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 16)
            a = 0
            while a < b.num_rows:
                before = int(ends[a - 1]) if a else 0
                z = max(a + 1, int(np.searchsorted(ends, before + BATCH_BYTES - size, "right")))
                if held and z == a + 1 and ends[a] - before > BATCH_BYTES - size:
                    yield out()
                    continue
                held.append(b.slice(a, z - a))
                size += int(ends[z - 1]) - before
                a = z
                if size >= BATCH_BYTES:
                    yield out()
        if held:
            yield out()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, _BATCH)


def _mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """64-bit hash of two hashes; their order matters."""
    with np.errstate(over="ignore"):
        x = a * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x165667B19E3779F9) ^ b
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


class Grams:
    """Distinct n-grams of a batch: ``at[k]`` numbers the (k+1)-gram that ends at each word."""

    def __init__(self, row: dict, order: int):
        self.lengths = np.asarray(row["lengths"], np.int64)
        codes = _unplaned(row["codes"], row["n"], "<u4").astype(np.int64)
        own = np.frombuffer(row["words"], "<u8")
        first = (np.cumsum(self.lengths) - self.lengths)[self.lengths > 0]
        self.starts = np.zeros(len(codes), bool)
        self.starts[first] = True
        self.at, self.hashes = [codes], [own]
        self.counts = [np.bincount(codes, minlength=len(own))]
        for k in range(1, order):
            before = np.empty_like(codes)
            before[1:] = self.at[-1][:-1]
            before[self.starts] = len(self.hashes[-1])
            uniq, at, n = np.unique(before * len(own) + codes, return_inverse=True, return_counts=True)
            context = np.append(self.hashes[-1], START + np.uint64(k))  # a first word counts once in each order
            self.hashes.append(_mix(context[uniq // max(1, len(own))], own[uniq % max(1, len(own))]))
            self.at.append(at)
            self.counts.append(n)
        every = np.concatenate(self.hashes)
        self.rank = np.argsort(every, kind="stable")
        self.sorted = every[self.rank]

    def asked(self, buckets: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(bucket, hashes, counts) of each hash range that the batch has something of."""
        n = np.concatenate(self.counts)[self.rank]
        no = (self.sorted >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)
        edge = np.flatnonzero(np.diff(no)) + 1
        for a, z in zip([0, *edge], [*edge, len(no)], strict=True):
            if z > a:
                yield int(no[a]), self.sorted[a:z], n[a:z]

    def score(self, totals: np.ndarray, n_all: int, n_docs: int, backoff: float) -> np.ndarray:
        """Sum of ln S over the words of each document, from whole counts in hash order."""
        doc = np.repeat(np.arange(len(self.lengths)), self.lengths)
        every = np.empty(len(totals))
        every[self.rank] = totals
        s = left = None
        begin = 0
        for k, (at, h) in enumerate(zip(self.at, self.hashes, strict=True)):
            _, where, n = np.unique(doc * len(h) + at, return_inverse=True, return_counts=True)
            rest = every[begin : begin + len(h)][at] - n[where]
            if k == 0:
                s = np.maximum(rest, 1) / max(1, n_all)
            else:
                before = np.empty_like(rest)
                before[1:] = left[:-1]
                before[self.starts] = n_docs - 1
                s = np.where(rest > 0, rest / np.maximum(before, 1), backoff * s)
            left = rest
            begin += len(h)
        return np.bincount(doc, np.log(s), len(self.lengths))


_ASKED = "batch long, bucket long, n long, hashes binary, counts binary"


def count_tables(batches: DataFrame, order: int, buckets: int) -> DataFrame:
    """(batch, bucket, n, totals): corpus counts of what each batch asked of each hash range."""

    def ask(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(parts):
            got = [(row["batch"], no, len(h), _planes(np.diff(h, prepend=h.dtype.type(0))), _planes(n.astype("<u4"))) for no, h, n in Grams(row, order).asked(buckets)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*got, strict=True)) or [[]] * 5, (pa.int64(),) * 3 + (pa.binary(),) * 2, strict=True)], names=[x.split()[0] for x in _ASKED.split(", ")])

    def total(rows: list[dict]) -> pa.RecordBatch:
        hashes = np.concatenate([np.cumsum(_unplaned(r["hashes"], r["n"], "<u8"), dtype=np.uint64) for r in rows])
        counts = np.concatenate([_unplaned(r["counts"], r["n"], "<u4") for r in rows])
        _, where = np.unique(hashes, return_inverse=True)
        sums = np.bincount(where, counts).astype("<u8")[where]
        ends = np.cumsum([r["n"] for r in rows])
        blobs = [_planes(sums[e - r["n"] : e]) for e, r in zip(ends, rows, strict=True)]
        cols = [[r[c] for r in rows] for c in ("batch", "bucket", "n")]
        return pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols), pa.array(blobs, pa.binary())], names=["batch", "bucket", "n", "totals"])

    def answer(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []
        for row in _rows(parts):
            if held and held[-1]["bucket"] != row["bucket"]:
                yield total(held)
                held = []
            held.append(row)
        if held:
            yield total(held)

    asked = batches.select("batch", "lengths", "n", "codes", "words").mapInArrow(ask, _ASKED)
    owned = asked.repartition(min(buckets, max(width(batches.sparkSession), buckets // 8)), "bucket").sortWithinPartitions("bucket")
    return owned.mapInArrow(answer, "batch long, bucket long, n long, totals binary")


def score(docs: DataFrame, order: int = 2, backoff: float = BACKOFF) -> DataFrame:
    """(doc_id, n_words, score) of every document, by n-grams of up to ``order`` words."""
    if order < 1:
        raise ValueError("order is at least 1")
    batches = stage(batches_of(docs), "batches", "uncompressed")
    n_all, n_docs = batches.agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.sum(F.size("doc_ids")), F.lit(0))).first()
    buckets = max(width(docs.sparkSession), -(-n_all * order // BUCKET_WORDS))
    totals = stage(count_tables(batches, order, buckets), "counts", "uncompressed")
    home = totals.groupBy("batch").agg(F.sort_array(F.collect_list(F.struct("bucket", "n", "totals"))).alias("found"))

    def run(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for row in _rows(parts):
            parts_ = [_unplaned(x["totals"], x["n"], "<u8") for x in row["found"] or ()]
            g = Grams(row, order)
            got = g.score(np.concatenate(parts_) if parts_ else np.empty(0), n_all, n_docs, backoff)
            n = g.lengths
            mean = np.divide(got, n, out=np.zeros(len(n)), where=n > 0)
            yield pa.RecordBatch.from_arrays([pa.array(row["doc_ids"], pa.int64()), pa.array(n, pa.int64()), pa.array(mean, pa.float64(), mask=n == 0)], names=["doc_id", "n_words", "score"])

    return batches.select("batch", "doc_ids", "lengths", "n", "codes", "words").join(home, "batch", "left").drop("batch").mapInArrow(run, "doc_id long, n_words long, score double")


#: The same by words as strings, over whole tables.
ORACLE_SQL = rf"""
with words as (
  select doc_id, unnest(ws) as w, generate_subscripts(ws, 1) as i from (
    select doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[ \t-\r]+'), lambda x: x <> '') as ws from documents)),
pairs as (select doc_id, coalesce(lag(w) over (partition by doc_id order by i), '') as a, w as b from words),
mine as (select doc_id, a, b, count(*) as n from pairs group by all),
whole as (select a, b, sum(n) as c from mine group by all),
own as (
  select doc_id, w, count(*) as n from words group by all
  union all select doc_id, '', 1 from documents),
uni as (select w, sum(n) as c from own group by w),
size_ as (select count(*) as c from words),
each_ as (
  select m.doc_id, m.n, m.n * ln(case when t.c - m.n > 0 then (t.c - m.n) / (ua.c - oa.n)::double
      else {BACKOFF} * greatest(ub.c - ob.n, 1) / size_.c::double end) as part
  from mine m join whole t using (a, b)
  join uni ua on ua.w = m.a join uni ub on ub.w = m.b
  join own oa on oa.w = m.a and oa.doc_id = m.doc_id join own ob on ob.w = m.b and ob.doc_id = m.doc_id
  cross join size_)
select d.doc_id, coalesce(sum(n), 0)::bigint as n_words, round(sum(part) / sum(n), 6) as score
from documents d left join each_ e using (doc_id) group by d.doc_id
"""
