"""Fitted models by held-out accuracy, search by recall, the pipeline by brute force."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cubeshelf.llm import ann, langid, quality
from cubeshelf.llm import queries as Q


def test_forward_backward_against_enumeration():
    r = np.random.default_rng(0)
    trans = r.random((3, 3)) + 0.1
    lengths = np.array([1, 300, 2, 129, 128])
    emit = r.random((lengths.sum(), 3)) + 0.1
    got, moves = langid.forward_backward(emit, lengths, trans, pairs=True)
    at = 0
    for n in lengths:
        e = emit[at : at + n]
        a, b = np.empty((n, 3)), np.empty((n, 3))
        x = np.full(3, 1 / 3)
        for t in range(n):
            x = (x @ trans) * e[t]
            x /= x.sum()
            a[t] = x
        y = np.ones(3)
        for t in range(n - 1, -1, -1):
            b[t] = y
            y = trans @ (e[t] * y)
            y /= y.sum()
        m = a * b
        assert np.allclose(got[at : at + n], m / m.sum(1, keepdims=True))
        at += n
    assert moves.sum() == pytest.approx(lengths.sum())


def test_language_held_out(spark):
    got = Q.op6_crf_language(spark, "/root/testdata/sf0.01")
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "lang")
    x = got.join(docs, "doc_id").where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double")), F.min("score"), F.max("score")).first()
    assert x[0] > 0.97 and 0 <= x[1] and x[2] <= 1


def test_language_edges(spark):
    model = langid.train([("the cat is here and there " * 5, "en"), ("der hund ist hier und dort " * 5, "de")])
    langs, scores = model.predict(pa.array(["the cat", None, "", "123 !!", "der hund und der hund", "x" * 500]))
    assert langs[:5] == ["en", "und", "und", "und", "de"] and scores[1] == scores[3] == 0 and langs[5] in ("en", "de")
    d = spark.createDataFrame([(1, "the cat", "q"), (None, None, "q")], "doc_id long, text string, score string")
    assert langid.identify(d, model).columns == ["doc_id", "text", "score", "lang_pred", "lang_score"]
    assert langid.identify(d.where("false"), model).count() == 0
    assert langid.train([]).predict(pa.array(["a"]))[0] == ["und"]
    words = langid.word_features(["abc", "abcd", "x" * 100])
    assert words.shape[0] == 3 and (words[0] != words[1]).any()


def test_mixed_text_labels_words():
    model = langid.train([("the cat is here and there with them " * 20, "en"), ("der hund ist hier und dort mit ihnen " * 20, "de")])
    w = ["the", "cat", "is", "here"] * 4 + ["der", "hund", "ist", "dort"] * 4
    out = langid.forward_backward(model.emissions(w), np.array([len(w)]), np.exp(model.moves))
    assert [model.labels[k] for k in out.argmax(1)] == ["en"] * 16 + ["de"] * 16


def test_quality_grades(spark):
    sf = "/root/testdata/sf0.1"
    got = Q.op8_ordinal_quality(spark, sf).join(Q.ratings_of(spark.read.parquet(f"{sf}/labels.parquet")), "doc_id")
    m = {r["grade"]: r for r in got.groupBy("grade").agg(F.avg("expected_grade").alias("e"), F.avg(F.col("keep").cast("double")).alias("k")).collect()}
    assert m[0]["e"] < m[1]["e"] < m[2]["e"] and m[2]["k"] > 0.99 and m[0]["k"] < 0.2


def test_quality_held_out(spark):
    """Fitted on rated documents of even hash, judged on the others."""
    sf = "/root/testdata/sf0.1"
    docs, rated = spark.read.parquet(f"{sf}/documents.parquet"), Q.ratings_of(spark.read.parquet(f"{sf}/labels.parquet"))
    part = F.pmod(F.xxhash64("doc_id"), F.lit(2))
    model = quality.fit(*quality.rated_sample(docs, rated.where(part == 0)))
    other = docs.join(rated.where(part == 1).select("doc_id", F.col("grade").alias("truth")), "doc_id")
    got = quality.grade(other, model).join(rated, "doc_id").select("grade", "expected_grade", F.get("tails", F.lit(0)).alias("p")).collect()
    mean = {g: np.mean([r["expected_grade"] for r in got if r["grade"] == g]) for g in (0, 1, 2)}
    assert len(got) > 1500 and mean[0] < mean[1] < mean[2]
    toxic = [r["p"] for r in got if r["grade"] == 0]
    clean = [r["p"] for r in got if r["grade"] == 2]
    # some three in ten toxic documents hold no word that other toxic ones share
    assert np.mean(np.array(toxic) < Q.KEEP) > 0.65 and np.mean(np.array(clean) >= Q.KEEP) > 0.98


def test_quality_edges(spark):
    with pytest.MonkeyPatch.context():
        d = spark.createDataFrame([(1, "good fine words", 7), (2, None, 7), (None, "", 7), (1, "good fine words", 7)], "doc_id long, text string, grade int")
        r = spark.createDataFrame([(1, 2), (2, None), (None, 0)], "doc_id long, grade int")
        model = quality.fit(*quality.rated_sample(d.select("doc_id", "text"), r))
        got = quality.grade(d, model).collect()
        assert len(got) == 4 and all(x["expected_grade"] == pytest.approx(2.0) for x in got)
        assert quality.grade(d.where("false"), model).count() == 0


def test_ordinal_gradient_orders_grades():
    r = np.random.default_rng(1)
    y = r.integers(0, 4, 600)
    rows = [np.unique(np.concatenate([[k + 1], r.integers(100, 200, 5)])) for k in y]
    m = quality.fit(rows, y)
    assert m.weights[1] < m.weights[2] < m.weights[3] < m.weights[4] and (np.diff(m.cuts) > 0).all()


def brute(ids, x, k):
    out = {}
    for i in range(len(ids)):
        if ids[i] % 100 == 0:
            d = np.sqrt(((x - x[i]) ** 2).sum(1))
            o = [j for j in np.lexsort((ids, d)) if ids[j] != ids[i]][:k]
            out[int(ids[i])] = [(int(ids[j]), float(d[j])) for j in o]
    return out


def test_search(spark):
    r = np.random.default_rng(3)
    x = r.standard_normal((900, 16)).astype(np.float32).astype(np.float64)
    x[300:420] = x[300] + 1e-3 * r.standard_normal((120, 16))  # one crowded bucket
    x[500:520] = x[100]  # ties
    rows = [(i, v.tolist(), "l") for i, v in enumerate(x)]
    bad = [(2000, None, "l"), (2100, [0.0] * 16, "l"), (2200, [float("nan")] * 16, "l"), (2300, [1.0] * 3, "l"), (None, [1.0] * 16, "l"), (2400, [None] + [1.0] * 15, "l"), (0, x[0].tolist(), "l")]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<double>, key string")
    got = {}
    for q in ann.search(df).orderBy("query_id", "rank").collect():
        got.setdefault(q["query_id"], []).append((q["vec_id"], q["score"]))
    want = brute(np.arange(900), x, 10)
    assert got.keys() == want.keys() and all(len(v) == 10 for v in got.values())
    hit = sum(len({a for a, _ in got[q]} & {a for a, _ in want[q]}) for q in want)
    assert hit >= 0.9 * 10 * len(want)
    assert [a for a, _ in got[100]] == [a for a, _ in want[100]]
    few = spark.createDataFrame(rows[:4], "vec_id long, embedding array<double>, key string")
    assert ann.search(few).count() == 3
    assert ann.search(few.where("false")).count() == 0
    exact = ann.exact_scan(ann.usable(df).where("vec_id % 100 = 0").dropDuplicates(["vec_id"]), ann.usable(df), 10)
    assert {(r["query_id"], r["vec_id"]) for r in exact.collect()} == {(q, a) for q, v in want.items() for a, _ in v}


def test_recall_on_the_given_table(spark):
    vectors = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    found = Q.op9_multiprobe_search(spark, "/root/testdata/sf0.1").persist()
    assert found.select("query_id").distinct().count() == 20 and ann.measured_recall(vectors, found) >= 0.9


def test_recall_of_queries_unlike_the_rows(spark):
    """Every tenth row, and so every query, lies farther out than the others."""
    r = np.random.default_rng(1)
    x = r.standard_normal((3000, 16))
    x[::10] *= 2.5
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    want = {(q, a) for q, v in brute(np.arange(3000), x, 10).items() for a, _ in v}
    got = {(q["query_id"], q["vec_id"]) for q in ann.search(df).collect()}
    assert len(got) == len(want) == 300 and len(got & want) >= 0.9 * len(want)


def test_nearest_is_exact_far_from_the_origin():
    r = np.random.default_rng(4)
    x = 1e6 + 0.01 * r.standard_normal((500, 16))
    ids = np.arange(500)
    q, row, d = ann.nearest_of(x[:50], ids[:50], x, ids, 10)
    want = brute(np.arange(500) * 100, x, 10)
    for i in range(50):
        assert [(int(a) * 100, float(b)) for a, b in zip(row[q == i], d[q == i], strict=True)] == want[100 * i]


def test_queries_are_dealt_over_tasks(spark, monkeypatch):
    r = np.random.default_rng(5)
    rows = [(100 * k, v.tolist()) for k, v in enumerate(r.standard_normal((300, 8)))]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    whole = ann.search(df).collect()
    monkeypatch.setattr(ann, "SHARD_QUERIES", 40)
    assert sorted(map(tuple, ann.search(df).collect())) == sorted(map(tuple, whole)) and len(whole) == 3000


def test_probe_order():
    sets = ann.probe_order(3, 27)
    assert sets[0] == () and len(set(sets)) == len(sets) == 27
    assert all(len({min(j, 5 - j) for j in s}) == len(s) for s in sets)


def test_pipeline_stages(spark):
    import corpus_pipeline as P

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(9001, None, None, None, None), (9002, "12 34", "en", "s", 5), (9003, "", None, None, 0)], docs.schema)
    x = docs.unionByName(odd)
    known = P.keep_known_language(spark, x, sf)
    assert known.columns == docs.columns and {r[0] for r in x.select("doc_id").collect()} - {r[0] for r in known.select("doc_id").collect()} == {9001, 9002, 9003}
    one = P.keep_one_of_near_copies(spark, known, sf)
    kept = one.select("text").collect()
    assert len(kept) == len({r[0] for r in kept}) and one.columns == docs.columns
    assert {r[0] for r in kept} <= {r[0] for r in known.select("text").collect()}
    clean = P.drop_leaks(spark, one, sf)
    items = [r[0] for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("text").collect()]
    assert not [t for (t,) in clean.select("text").collect() if any(i in t for i in items)]
    assert one.count() - clean.count() == sum(any(i in t for i in items) for (t,) in kept)
    private = P.replace_personal_data(spark, clean, sf)
    assert private.columns == docs.columns and private.count() == clean.count()
    packed = P.pack_sequences(spark, private, sf)
    assert {r[0] for r in packed.select("doc_id").distinct().collect()} == {r[0] for r in private.select("doc_id").collect()}
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 1024").count() == 0
    assert P.run(spark, sf).count() > 0 and [n for n, _ in P.STAGES] == ["language_id", "near_dedup", "decontamination", "pii", "packing"]


def test_pipeline_decides_row_by_row(spark):
    import corpus_pipeline as P

    sf = "/root/testdata/sf0.001"
    item = spark.read.parquet(f"{sf}/benchmark.parquet").first()["text"]
    docs = spark.createDataFrame([(None, f"so it says {item} and on", "x"), (1, f"see {item}", "x"), (1, "a clean text of its own", "x"), (None, "another clean one", "x"), (2, None, "x")], "doc_id long, text string, lang_pred string")
    kept = P.drop_leaks(spark, docs, sf)
    assert kept.columns == docs.columns
    assert sorted((r["doc_id"] or 0, r["text"] or "") for r in kept.collect()) == [(0, "another clean one"), (1, "a clean text of its own"), (2, "")]
    none = spark.read.parquet(f"{sf}/documents.parquet").where("false")
    for name, step in P.STAGES:
        assert step(spark, none, sf).count() == 0, name
