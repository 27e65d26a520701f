import numpy as np
from pyspark.sql import functions as F

from hierscan.llm import language_id as L
from hierscan.llm import site_quality as Q
from hierscan.llm import toxicity as X
from hierscan.llm.common import remainder, table

MID = "/root/testdata/sf0.01"


def brute_segments(s):
    """Maximal scoring segments by their definition: the best segment, then the same to its left and right."""
    best = None
    for a in range(len(s)):
        total = 0.0
        for b in range(a, len(s)):
            total += s[b]
            if total > 1e-12 and (best is None or total > best[2] + 1e-12 or abs(total - best[2]) <= 1e-12 and (b - a) < best[1] - 1 - best[0]):
                best = (a, b + 1, total)
    if best is None:
        return []
    a, b, _ = best
    return brute_segments(s[:a]) + [best] + [(x + b, y + b, v) for x, y, v in brute_segments(s[b:])]


def test_maximal_segments():
    rng = np.random.default_rng(2)
    for n in (0, 1, 5, 12, 25):
        for _ in range(25):
            s = np.round(rng.normal(-0.3, 1, n), 3)
            got, want = X.maximal_segments(s), brute_segments(s.tolist())
            assert [(a, b) for a, b, _ in got] == [(a, b) for a, b, _ in want]
            assert np.allclose([v for *_, v in got], [v for *_, v in want])


def test_lambda_and_logistic():
    from collections import Counter

    lam = X.root_lambda(Counter({1.0: 1, -1.0: 3}))
    assert abs(lam - np.log(3)) < 1e-6
    slope, bias = X.logistic(np.array([0.0, 0, 1, 1] * 50), np.array([0.0, 0, 1, 1] * 49 + [0, 1, 1, 0]))
    assert slope > 2 and X.logistic(np.zeros(0), np.zeros(0))[0] == 0


def test_toxicity_on_held_out_rows(spark, odd, nothing):
    docs, labels = table(spark, MID, "documents"), table(spark, MID, "labels")
    model = X.fit(docs, labels)
    held = X.toxicity(docs, model).join(labels, "doc_id").where(remainder(F.col("doc_id"), 5) == 0)
    r = held.agg(F.sum(((F.col("score") >= 0.5) & (F.col("toxic") == 1)).cast("int")).alias("tp"), F.sum((F.col("score") >= 0.5).cast("int")).alias("flagged"), F.sum("toxic").alias("toxic")).first()
    assert r.tp / r.flagged >= 0.8 and r.tp / r.toxic >= 0.6
    got = X.toxicity(odd, model).collect()
    assert len(got) == 10 and all(0 <= x.score < 0.5 for x in got)
    assert X.acceptable(odd, model).columns == odd.columns and X.acceptable(odd, model).count() == 10
    assert X.toxicity(nothing, model).count() == 0
    untaught = X.fit(odd, labels.limit(0))
    assert not untaught.scores and X.acceptable(odd, untaught).count() == 10


def test_language_on_held_out_rows(spark, odd, nothing):
    docs = table(spark, MID, "documents")
    model = L.fit(docs)
    got = L.languages(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where(remainder(F.col("doc_id"), 4) == 2)
    assert got.where("lang = lang_pred").count() >= 0.97 * got.count()
    assert (np.abs(model.weights) > 0).mean() < 0.7
    by = {r.doc_id: r for r in L.languages(odd, model).collect()}
    assert by[3].lang_pred == by[4].lang_pred == by[5].lang_pred == "und" and by[1].lang_pred in model.languages
    assert L.languages(nothing, model).count() == 0
    assert {r.lang_pred for r in L.languages(odd, L.fit(nothing)).collect()} == {"und"}


def test_site_posteriors(spark, odd, nothing):
    docs, labels = table(spark, MID, "documents"), table(spark, MID, "labels")
    model = Q.fit(docs, labels)
    got = Q.site_posteriors(docs, model, host="source", path="lang").join(labels, "doc_id").where(remainder(F.col("doc_id"), 5) == 0)
    assert got.where("kept = (quality = 1)").count() >= 0.95 * got.count()
    assert Q.site_posteriors(odd, model, host="source", path="lang").count() == 10
    assert Q.site_posteriors(nothing, model, host="source", path="lang").count() == 0


def test_sparse_sites_lean_on_the_corpus(spark):
    model = Q.EvidenceModel(np.zeros((0, Q.STATISTICS)), np.zeros(0))  # two words speak for a document, one against it
    model.w[0] = 4 / np.log(1.5)  # evidence 2 for two words, -2 for one
    model.w[-1] = -2 - model.w[0] * np.log(2)
    rows = [(k, "a b" if k % 10 else "a", "good", "g") for k in range(500)] + [(1000 + k, "a", "bad", "b") for k in range(500)] + [(5000, "a", "lone", "l"), (5001, "a b", "lone", "l")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, h string, p string")
    by = {r.doc_id: r for r in Q.site_posteriors(docs, model, host="h", path="p").collect()}
    assert by[1].path_mean > 0.75 and by[1000].path_mean < 0.2
    assert 0.3 < by[5000].path_mean < 0.75


def test_host_and_path(spark):
    urls = [("HTTP://u:p@Example.org:80/a/b?q=1",), ("https://x.y",), (None,), ("nonsense",)]
    host, path = Q.host_and_path(F.col("u"))
    got = [tuple(r) for r in spark.createDataFrame(urls, "u string").select(host, path).collect()]
    assert got == [("example.org", "example.org/a"), ("x.y", "x.y/"), (None, None), (None, None)]
