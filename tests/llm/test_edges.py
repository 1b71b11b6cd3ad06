"""Every operator on one odd table: nulls, empty and very long texts, ties, repeated rows, clashing columns, no rows."""

import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from cubeshelf.llm import decontam, langid, ngram_lm, packing, pii, quality, rans, simhash, suffix
from cubeshelf.llm.tokens import encoder, vocabulary_path

CLASHES = ["component_id", "fp", "n_replaced", "lang_pred", "lang_score", "score", "expected_grade", "tails", "spans", "gone", "all_", "kept", "length", "piece", "batch", "bucket", "key", "_pii_map2", "row", "d", "h", "leak", "n_words", "text2"]
ITEM = "the quick brown fox jumps over the lazy dog near the river bank at dawn"


@pytest.fixture(scope="module")
def rows():
    r = random.Random(6)
    word = lambda: "".join(r.choice(["ba", "de", "ka", "lo", "mi", "ru"]) for _ in range(r.randint(1, 4)))
    long_ = " ".join(word() for _ in range(250_000))  # beyond every chunk and block
    middle = len(long_) // 2
    long_ = long_[:middle] + f" {ITEM} call (606) 555-7814 " + long_[middle:] + " " + long_[:3_000]
    return [(1, long_), (1, long_), (2, None), (3, ""), (None, "tie one two three"), (4, "tie one two three"), (5, "tie one two three"), (6, "12 34"), (None, None), (7, long_[5_000:9_000])]


@pytest.fixture(scope="module")
def docs(spark, rows):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for k, c in enumerate(CLASHES):
        df = df.withColumn(c, F.lit(k if k % 2 else str(k)))
    return df.persist()


def ids_of(df):
    return Counter(r[0] for r in df.select("doc_id").collect())


def test_fingerprints(docs, rows):
    got = simhash.near_duplicates(docs)
    assert got.columns == ["doc_id", "fp", "component_id"] and ids_of(got) == Counter(d for d, _ in rows)
    by = {(r["doc_id"], r["fp"]): r["component_id"] for r in got.collect()}
    assert {v for (d, f), v in by.items() if d in (4, 5)} == {4} and {v for (d, f), v in by.items() if d in (2, 3)} == {2}
    assert simhash.near_duplicates(docs.where("false")).count() == 0


def test_similar(docs):
    got = dict(map(tuple, simhash.similar_documents(docs).collect()))
    assert got[4] == got[5] == 4 and got[1] == 1 and got[7] == 7
    assert simhash.similar_documents(docs.where("false")).count() == 0


def test_surrogates(docs, rows):
    got = pii.pseudonymise(docs)
    assert sorted(got.columns) == sorted(docs.columns) and ids_of(got) == Counter(d for d, _ in rows)
    text = {r["text"] for r in got.where("doc_id = 1").collect()}
    assert len(text) == 1 and "555-7814" not in (t := text.pop()) and len(t) == len(rows[0][1])
    assert pii.pseudonymise(docs.where("false")).count() == 0


def test_token_files(spark, docs, rows):
    path = vocabulary_path("word_bpe_49k.json")
    got = rans.round_trip(spark, docs, path, 1).collect()
    want = Counter((d, zlib.crc32(np.append(encoder(path).whole(t), 1).astype("<u4").tobytes())) for d, t in rows)
    assert Counter((r["doc_id"], zlib.crc32(r["ids"])) for r in got) == want
    at = 0
    for r in sorted(got, key=lambda r: r["start"]):
        assert r["start"] == at
        at += r["n_tokens"]


def test_scores(docs, rows):
    got = ngram_lm.score(docs)
    assert got.columns == ["doc_id", "n_words", "score"] and ids_of(got) == Counter(d for d, _ in rows)
    assert Counter((r["doc_id"], r["n_words"]) for r in got.collect()) == Counter((d, len((t or "").split())) for d, t in rows)


def test_packing(docs, rows):
    path = vocabulary_path("byte_bpe_50k.json")
    got = packing.pack(docs, path, 2, 1024).collect()
    want = Counter()
    for d, t in rows:
        want[d] += len(encoder(path).whole(t)) + 1
    total = Counter()
    for r in got:
        total[r["doc_id"]] += r["length"]
    assert total == want and all(len(r["ids"]) == 4 * r["length"] <= 4096 for r in got)
    assert packing.pack(docs.where("false"), path, 2, 1024).count() == 0


def test_language(docs, rows):
    model = langid.train([("the cat is here and there " * 5, "en"), ("ba deka lomi ruba kalo " * 20, "xx")])
    got = langid.identify(docs, model)
    assert sorted(got.columns) == sorted(docs.columns) and ids_of(got) == Counter(d for d, _ in rows)
    said = {r["doc_id"]: (r["lang_pred"], r["lang_score"]) for r in got.collect()}
    assert said[1][0] == "xx" and said[4] == said[5] and said[2][0] == said[3][0] == said[6][0] == "und"


def test_repeats(docs, rows):
    got = suffix.remove_repeats(docs)
    assert ids_of(got) == Counter(d for d, _ in rows)
    for r in got.collect():
        if r["doc_id"] in (1, 7):  # copies, and a passage of one
            assert r["n_removed"] == r["n_bytes"] and r["n_spans"] == 1 and not r["kept"] and r["n_passages"] == 1
        else:
            assert r["n_removed"] == r["n_passages"] == 0


def test_grades(spark, docs, rows):
    rated = spark.createDataFrame([(1, 0), (4, 2), (5, 2), (None, 1), (6, None)], "doc_id long, grade int")
    model = quality.fit(*quality.rated_sample(docs, rated), least_df=1)
    got = quality.grade(docs, model)
    assert ids_of(got) == Counter(d for d, _ in rows)
    by = {r["doc_id"]: r["expected_grade"] for r in got.collect()}
    assert by[4] == by[5] > by[1] and quality.grade(docs.where("false"), model).count() == 0


def test_leaks(spark, docs):
    bench = spark.createDataFrame([(1, ITEM.upper()), (1, ITEM), (2, None), (3, ""), (4, "of another kind entirely, not held by any text")], "item_id long, text string")
    got = decontam.find_leaks(docs, bench).select("doc_id", "item_id").distinct().collect()
    assert [tuple(r) for r in got] == [(1, 1)]
    assert decontam.find_leaks(docs.where("false"), bench).count() == 0
