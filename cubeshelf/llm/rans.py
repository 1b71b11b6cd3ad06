"""Token-id files coded by a static range asymmetric numeral system.

A file set holds one frequency table (``table``) that every block shares, and blocks
(``blocks``, one row each in a Parquet container so that Spark's commit protocol
covers lost executors and any file system works). A block codes whole documents in
interleaved lanes: lane j codes symbols j, j+K, j+2K, ... so that one vector step
moves all lanes. Checkpoints hold lane states and the word offset every so many
steps; a block is decoded from all of them side by side. The payload and every
document carry checksums.

Null text counts as empty, an empty document has only the end id; a null doc_id sorts
first; repeated doc_ids keep a row each; an empty table gives empty files and an empty
result. Only doc_id and text are read, so other columns never clash.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import drop_stage, scratch, stage, width
from .tokens import encoder, forget

#: Fixed values of the format.
SCALE_BITS = 20
LOW = 1 << 31
WORD_BITS = 32
#: Symbols after which a block closes, most lanes, symbols between checkpoints.
BLOCK_SYMBOLS = 1 << 18
MOST_LANES = 512
CHECKPOINT_SYMBOLS = 1 << 16

_IDS = "doc_id long, n_tokens long, ids binary, ids_crc32 long"
_BLOCK = (
    "part int, block int, start_in_part long, doc_ids array<long>, lengths array<long>, crcs array<long>, "
    "n_symbols long, lanes int, states binary, check_steps array<int>, check_words array<long>, payload binary, payload_crc32 long"
)


def normalise(counts: dict[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """Symbols and their frequencies, which add up to the scale; each is at least one."""
    symbols = np.array(sorted(counts), np.int64)
    if not len(symbols):
        return symbols, symbols
    scale = 1 << SCALE_BITS
    if len(symbols) > scale:
        raise ValueError("more distinct symbols than the scale has slots")
    n = np.array([counts[s] for s in symbols.tolist()], np.float64)
    f = np.maximum(1, np.floor(n * (scale / n.sum()))).astype(np.int64)
    over = int(f.sum()) - scale
    order = np.argsort(-f, kind="stable")
    if over < 0:
        f[order[0]] -= over
    for k in order if over > 0 else ():
        take = min(over, int(f[k]) - 1)
        f[k] -= take
        over -= take
        if not over:
            break
    return symbols, f


class Coder:
    def __init__(self, symbols: np.ndarray, freq: np.ndarray):
        top = int(symbols.max()) + 1 if len(symbols) else 1
        self.freq, self.cum = np.ones(top, np.uint64), np.zeros(top, np.uint64)
        self.freq[symbols], self.cum[symbols] = freq, np.cumsum(freq) - freq
        self.slot = np.repeat(symbols.astype(np.uint32), freq)

    def encode(self, ids: np.ndarray, lanes: int) -> tuple[np.ndarray, np.ndarray, list[int], list[int]]:
        """Words, states at each checkpoint (first: the start), their steps and word offsets."""
        n, every = len(ids), max(1, CHECKPOINT_SYMBOLS // lanes)
        f, c = self.freq[ids], self.cum[ids]
        most = f << np.uint64(63 - SCALE_BITS)
        x = np.full(lanes, LOW, np.uint64)
        parts, sizes, states, steps = [], [], [], []
        for t in range((n - 1) // lanes, -1, -1):
            a, b = t * lanes, min(n, (t + 1) * lanes)
            y, ft = x[: b - a], f[a:b]
            full = y >= most[a:b]
            out = y[full]
            parts.append((out & np.uint64(0xFFFFFFFF)).astype("<u4"))
            sizes.append(len(out))
            y[full] = out >> np.uint64(WORD_BITS)
            q = y // ft
            y[:] = (q << np.uint64(SCALE_BITS)) + (y - q * ft) + c[a:b]
            if t % every == 0:
                states.append(x.copy())
                steps.append(t)
        words = np.concatenate(parts[::-1]) if parts else np.empty(0, "<u4")
        before = np.concatenate([[0], np.cumsum(sizes[::-1])]).astype(int)
        steps.reverse()
        return words, np.array(states[::-1], "<u8").reshape(-1, lanes), steps, [int(before[t]) for t in steps]

    def decode(self, words: np.ndarray, n: int, lanes: int, states: np.ndarray, steps: list[int], at: list[int]) -> np.ndarray:
        """All symbols, decoded from every checkpoint (states, steps, word offsets) side by side."""
        last, whole = -(-n // lanes), n // lanes  # of the steps, all but perhaps the last fill every lane
        out, words = np.empty(last * lanes, "<u4"), np.append(words.astype(np.uint64), np.uint64(0))
        x, at = states.astype(np.uint64), np.array(at, np.int64)
        begin = np.array(steps, np.int64)
        end = np.append(begin[1:], whole)
        for j in range(int((end - begin).max()) if len(begin) else 0):
            live = int(np.count_nonzero(end - begin > j))  # a prefix: only the last run of steps can be short
            self._step(x[:live], words, at[:live], out.reshape(last, lanes), begin[:live] + j)
        if last > whole:
            rest = n - whole * lanes
            tail = np.empty((1, rest), "<u4")
            self._step(x[-1:, :rest], words, at[-1:], tail, np.zeros(1, np.int64))
            out[whole * lanes : n] = tail[0]
        return out[:n]

    def _step(self, x: np.ndarray, words: np.ndarray, at: np.ndarray, out: np.ndarray, rows: np.ndarray) -> None:
        """One symbol of each lane of each run; runs that need words take them from their own place."""
        low = x & np.uint64((1 << SCALE_BITS) - 1)
        s = self.slot[low]
        out[rows] = s
        x[:] = self.freq[s] * (x >> np.uint64(SCALE_BITS)) + low - self.cum[s]
        short = x < LOW
        taken = np.cumsum(short, axis=1)
        where = (at[:, None] + taken - 1)[short]
        x[short] = (x[short] << np.uint64(WORD_BITS)) | words[where]
        at += taken[:, -1]


def lanes_for(n: int) -> int:
    return max(1, min(MOST_LANES, n // 128))


def width_of(path: str, end_id: int) -> str:
    """Width of an id on the way to the files: two bytes where the vocabulary allows."""
    return "<u2" if max(encoder(path).lib.get_vocab_size(with_added_tokens=True) - 1, end_id) < 1 << 16 else "<u4"


def tokenise(docs: DataFrame, path: str, end_id: int) -> DataFrame:
    """(doc_id, n_tokens, ids, ids_crc32) of each row; ids end with ``end_id`` and are as wide
    as ``width_of`` says, the checksum is that of 32-bit ids."""
    end = np.array([end_id], "<u4")
    narrow = width_of(path, end_id)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for b in batches:
            for k in range(0, b.num_rows, 4000):
                part = b.slice(k, 4000)
                ids = [np.concatenate([x, end]).astype("<u4") for x in enc.encode_many(part.column("text"))]
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id").cast(pa.int64()), pa.array([len(x) for x in ids], pa.int64()), pa.array([x.astype(narrow).tobytes() for x in ids], pa.binary()), pa.array([zlib.crc32(x) for x in ids], pa.int64())],
                    names=["doc_id", "n_tokens", "ids", "ids_crc32"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, _IDS)


def token_counts(tokens: DataFrame, kind: str) -> dict[int, int]:
    """Occurrences of each id; at most a row an id of the vocabulary reaches the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()  # all texts have their ids by now
        total = np.zeros(1, np.int64)
        for b in batches:
            for x in b.column(0):
                n = np.bincount(np.frombuffer(x.as_buffer(), kind))
                if len(n) > len(total):
                    total = np.pad(total, (0, len(n) - len(total)))
                total[: len(n)] += n
        has = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(has, pa.int64()), pa.array(total[has], pa.int64())], names=["id", "n"])

    rows = tokens.select("ids").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    return {r["id"]: r["n"] for r in rows}


def write(docs: DataFrame, root: str, path: str, end_id: int) -> None:
    """Tokenise whole texts and write the files under ``root``, in ascending doc_id order."""
    spark, kind = docs.sparkSession, width_of(path, end_id)
    tokens = stage(tokenise(docs, path, end_id), "ids")
    symbols, freq = normalise(token_counts(tokens, kind))
    spark.createDataFrame([(int(s), int(f)) for s, f in zip(symbols, freq, strict=True)], "symbol long, freq long").coalesce(1).write.parquet(f"{root}/table")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        forget()
        coder, part, block, start = Coder(symbols, freq), TaskContext.get().partitionId(), 0, 0
        held: list[tuple] = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal held, size, block, start
            ids = np.concatenate([np.frombuffer(h[2], kind) for h in held])
            lanes = lanes_for(len(ids))
            words, states, steps, at = coder.encode(ids, lanes)
            payload = words.tobytes()
            row = [part, block, start, [h[0] for h in held], [h[1] for h in held], [h[3] for h in held], len(ids), lanes, states.tobytes(), steps, at, payload, zlib.crc32(payload)]
            block, start, held, size = block + 1, start + len(ids), [], 0
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, _ARROW, strict=True)], names=_NAMES)

        for b in batches:
            for doc, n, ids, crc in zip(*(b.column(k).to_pylist() for k in range(4)), strict=True):
                held.append((doc, n, ids, crc))
                size += n
                if size >= BLOCK_SYMBOLS:
                    yield flush()
        if held:
            yield flush()

    ordered = tokens.repartitionByRange(width(spark), "doc_id").sortWithinPartitions("doc_id", "ids_crc32")
    ordered.mapInArrow(run, _BLOCK).write.option("compression", "uncompressed").parquet(f"{root}/blocks")
    drop_stage(tokens)


_NAMES = [x.split()[0] for x in _BLOCK.split(", ")]
_ARROW = [{"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "array<long>": pa.list_(pa.int64()), "array<int>": pa.list_(pa.int32())}[x.split()[1]] for x in _BLOCK.split(", ")]


def read(spark: SparkSession, root: str) -> DataFrame:
    """Documents of the files: (doc_id, start, n_tokens, ids). Blocks decode in parallel; a
    damaged payload or document raises."""
    table = spark.read.parquet(f"{root}/table").orderBy("symbol").collect()
    symbols, freq = np.array([r[0] for r in table], np.int64), np.array([r[1] for r in table], np.int64)
    blocks = spark.read.schema(_BLOCK).parquet(f"{root}/blocks")
    # one row a partition of the write: what came before each
    sums = sorted((r[0], r[1]) for r in blocks.groupBy("part").agg(F.sum("n_symbols")).collect())
    base, total = [], 0
    for part, n in sums:
        base.append((part, total))
        total += n

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        coder = Coder(symbols, freq)
        for b in batches:
            for r in b.to_pylist():
                if zlib.crc32(r["payload"]) != r["payload_crc32"]:
                    raise ValueError(f"damaged block {r['part']}/{r['block']}")
                states = np.frombuffer(r["states"], "<u8").reshape(-1, r["lanes"])
                ids = coder.decode(np.frombuffer(r["payload"], "<u4"), r["n_symbols"], r["lanes"], states, r["check_steps"], r["check_words"])
                ends = np.cumsum(r["lengths"])
                each = [ids[e - n : e].tobytes() for e, n in zip(ends, r["lengths"], strict=True)]
                if [zlib.crc32(x) for x in each] != r["crcs"]:
                    raise ValueError(f"damaged documents in block {r['part']}/{r['block']}")
                yield pa.RecordBatch.from_arrays(
                    [pa.array([r["part"]] * len(each), pa.int32()), pa.array(r["doc_ids"], pa.int64()), pa.array(ends - r["lengths"] + r["start_in_part"], pa.int64()), pa.array(r["lengths"], pa.int64()), pa.array(each, pa.binary())],
                    names=["part", "doc_id", "local", "n_tokens", "ids"],
                )

    docs = blocks.mapInArrow(run, "part int, doc_id long, local long, n_tokens long, ids binary")
    bases = F.broadcast(spark.createDataFrame(base, "part int, base long"))
    return docs.join(bases, "part").select("doc_id", (F.col("base") + F.col("local")).alias("start"), "n_tokens", "ids")


def round_trip(spark: SparkSession, docs: DataFrame, path: str, end_id: int) -> DataFrame:
    root = scratch(spark, "rans")
    write(docs, root, path, end_id)
    return read(spark, root)
