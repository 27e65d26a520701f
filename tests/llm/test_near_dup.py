import random

import numpy as np
import xxhash
from pyspark.sql import functions as F

from hierscan.llm import near_dup as N


def brute(text):
    words = [w for w in __import__("re").split(r"[ \t\n\x0b\x0c\r]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")) if w]
    if not words:
        return 0
    shingles = [" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or [" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s.encode(), seed=42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprint_is_brute_force():
    rng = random.Random(3)
    for n in (0, 1, 2, 3, 4, 50, 400):
        text = " ".join(rng.choice(["Ab", "é", "x", "Long", "\n", "q!"]) for _ in range(n))
        assert N.simhash(text.encode(), block=7) == brute(text)
    assert N.simhash(None) == N.simhash(b" \n") == 0


def test_hash_is_that_of_spark(spark):
    x = spark.range(1).select(F.xxhash64(F.lit("a b c")).alias("h")).first()["h"]
    assert x % 2**64 == xxhash.xxh64_intdigest(b"a b c", seed=42)


def test_links_are_complete(spark):
    rng = random.Random(5)
    base = [rng.getrandbits(64) for _ in range(60)]
    values = set(base) | {0, 2**64 - 1, 1, 2**63}
    for v in base:
        for _ in range(6):
            values.add(v ^ sum(1 << b for b in rng.sample(range(64), rng.randint(1, 4))))
    signed = sorted(v - 2**64 if v >= 2**63 else v for v in values)
    got = {(r.u, r.v) for r in N.links(spark.createDataFrame([(v,) for v in signed], "fp long")).collect()}
    want = {(a, b) for k, a in enumerate(signed) for b in signed[k + 1 :] if ((a ^ b) % 2**64).bit_count() <= 2}
    assert got == want and len(want) > 100


def test_busy_homes_lose_no_link(spark):
    rng = random.Random(8)
    values = {(0xABCD1234 << 32) | rng.getrandbits(8) * 0x01010101 & 0xFFFFFFFF for _ in range(60)}  # many that share a half
    values |= {v ^ (1 << rng.randrange(32)) ^ (1 << rng.randrange(64)) for v in list(values)} | {rng.getrandbits(64) for _ in range(40)}
    signed = sorted(v - 2**64 if v >= 2**63 else v for v in values)
    frame = spark.createDataFrame([(v,) for v in signed], "fp long")
    want = {(a, b) for k, a in enumerate(signed) for b in signed[k + 1 :] if ((a ^ b) % 2**64).bit_count() <= 2}
    for full in (3, 2_000):
        assert {(r.u, r.v) for r in N.links(frame, full).collect()} == want


def test_hot_keys_are_dealt(spark, monkeypatch):
    from hierscan.llm import common

    monkeypatch.setattr(common, "ROWS_PER_KEY", 10)
    rows = spark.range(500).selectExpr("id AS doc_id", "IF(id % 3 = 0, 7L, id) AS fp")
    groups = rows.groupBy("fp").agg(F.count("*").alias("n"), F.min("doc_id").alias("least")).where("fp <> 4")
    got = common.dealt_join(rows, groups, "fp", "n", F.xxhash64("doc_id"), 500)
    assert sorted(map(tuple, got.select("doc_id", "least").collect())) == [(k, 0 if k % 3 == 0 or k == 7 else None if k == 4 else k) for k in range(500)]


def test_slices_keep_long_texts_apart():
    import pyarrow as pa

    from hierscan.llm.common import in_slices

    batch = pa.record_batch({"text": pa.array(["a" * n for n in (5, 5, 100, 1, 1, 1, 40)] + [None])})
    assert [x.num_rows for x in in_slices([batch], 3, 50)] == [2, 1, 3, 2]
    assert [x.num_rows for x in in_slices([batch])] == [8]


def test_components_in_rounds(spark):
    pairs = [(k, k + 1) for k in range(200) if k % 50 != 49] + [(1000, 1003), (1001, 1003)]
    frame = spark.createDataFrame(pairs, "u long, v long")
    for per_task in (7, 10_000):
        labels = {r.node: r.label for r in N.components(frame, per_task).collect()}
        assert len(labels) == 203 and len(set(labels.values())) == 5
        assert len({labels[k] for k in range(50)}) == 1 and labels[0] != labels[50]
    assert N.components(frame.limit(0)).count() == 0


def test_few_links_take_one_round_in_any_partitions(spark, monkeypatch):
    """A shuffle by key may have more partitions than asked for; then each link lay in a task of its own and a chain lost one link a round."""
    held, dealt = [], type(spark.range(1)).repartition
    monkeypatch.setattr(N, "settle", lambda df, f=N.settle: held.append(1) or f(df))
    monkeypatch.setattr(type(spark.range(1)), "repartition", lambda self, n, *keys: dealt(self, max(n, 40) if keys else n, *keys))
    pairs = [(k, k + 1) for k in range(8)] + [(20, 30), (25, 30)]
    frame = spark.createDataFrame(pairs * 2, "u long, v long").repartition(5, "u")
    labels = {r.node: r.label for r in N.components(frame).collect()}
    assert labels == {k: 0 for k in range(9)} | {20: 20, 25: 20, 30: 20}
    assert len(held) == 1


def test_a_task_reduces_its_links_in_bounded_parts(spark):
    rng = random.Random(2)
    pairs = [tuple(sorted(rng.sample(range(300), 2))) for _ in range(260)]
    node, root = N.roots_of(*np.array(pairs).T)
    frame = spark.createDataFrame(pairs, "u long, v long").coalesce(1)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "20")
    try:
        for per_task in (50, 1_000):
            assert {r.node: r.label for r in N.components(frame, per_task).collect()} == dict(zip(node.tolist(), root.tolist()))
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


def test_roots_of():
    node, root = N.roots_of(np.array([5, 3, 9]), np.array([3, 1, 8]))
    assert dict(zip(node.tolist(), root.tolist())) == {1: 1, 3: 1, 5: 1, 8: 8, 9: 8}


def test_odd_rows(odd, nothing):
    rows = N.near_duplicates(odd).collect()
    assert len(rows) == 10
    by = {r.doc_id: r.component_id for r in rows}
    assert by[2] == 1 and by[3] == by[4] == by[5] == 3 and by[7] == 7
    assert [r.component_id for r in rows if r.doc_id is None] == [None]
    kept = N.one_of_each(odd)
    assert kept.columns == odd.columns
    assert sorted((r.doc_id for r in kept.collect()), key=str) == [1, 3, 6, 7, 8, None]
    assert N.near_duplicates(nothing).count() == N.one_of_each(nothing).count() == 0


def test_repeated_rows_leave_one(spark):
    docs = spark.createDataFrame([(1, "a b c d"), (1, "a b c d"), (2, "other words here now")], "doc_id long, text string")
    assert sorted(r.doc_id for r in N.one_of_each(docs).collect()) == [1, 2]


def test_similar_texts_are_linked_as_by_brute_force(spark):
    rng, docs = random.Random(11), []
    for _ in range(25):  # families of edited copies around the threshold, some far from each other but chained
        text = [rng.choice("abcdefghijklmnopqrstuvwxyz") + str(rng.randrange(40)) for _ in range(rng.choice([3, 30, 90]))]
        docs.append(text)
        for _ in range(8):
            text = list(rng.choice([text, docs[-1]]))
            for _ in range(rng.randint(0, 3)):
                text[rng.randrange(len(text))] = f"x{rng.randrange(9999)}"
            docs.append(text)
    common = ["one", "very", "common", "line", "of", "many", "words", "here"]
    docs = [d + common * (k % 3 == 0) for k, d in enumerate(docs)]
    sets = [{tuple(d[k : k + 5]) for k in range(max(1, len(d) - 4))} for d in docs]
    up = list(range(len(docs)))
    for a in range(len(docs)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]) and up[a] != up[b]:
                up = [min(up[a], up[b]) if x in (up[a], up[b]) else x for x in up]
    frame = spark.createDataFrame([(k, " ".join(d)) for k, d in enumerate(docs)], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in N.near_duplicates(frame, size=5, similarity=0.8).collect()}
    assert got == dict(enumerate(up))
    assert 25 < len(set(up)) < len(docs)
    assert N.one_of_each(frame, size=5, similarity=0.8).count() == len(set(up))


def test_pipeline_drops_texts_of_similarity_80(spark):
    import corpus_pipeline

    words = [f"w{k}" for k in range(100)]
    edited = words[:40] + ["new"] + words[41:]  # J = 91 / 101
    other = words[:20] + ["p"] + words[21:50] + ["q"] + words[51:80] + ["r"] + words[81:]  # J = 81 / 111
    docs = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate([words, edited, other])], "doc_id long, text string")
    assert sorted(r.doc_id for r in corpus_pipeline.without_copies(spark, docs, "").collect()) == [0, 2]


def test_odd_rows_by_similarity(odd, nothing):
    kept = N.one_of_each(odd, size=5, similarity=0.8)
    assert kept.columns == odd.columns
    assert sorted((r.doc_id for r in kept.collect()), key=str) == [1, 3, 6, 7, 8, None]
    assert N.one_of_each(nothing, size=5, similarity=0.8).count() == 0


def test_fingerprints_of_shingles_are_simhashes():
    from hierscan.llm import similar as S

    rng = random.Random(4)
    for n in (0, 1, 4, 5, 6, 50, 400):
        text = " ".join(rng.choice(["Ab", "é", "x", "Long", "\n", "q!"]) for _ in range(n)).encode()
        assert S.fingerprint(S.hashes(text, 5)[1], block=7) % 2**64 == N.simhash(text, 5)


def test_the_stage_goes_by_the_anchors_and_beyond(spark, monkeypatch):
    """Close copies are linked by the anchors alone, those of similarity 0.8 beyond them; dense groups lose no link."""
    from hierscan.llm import similar as S

    asked = []

    def links(fps):
        asked.append(fps.count())
        return N.links(fps)

    words = [f"w{k}" for k in range(400)]
    close, far = words[:399] + ["new"], words[:80] + ["a"] + words[81:200] + ["b"] + words[201:]
    docs = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate([words, close, far, words, ["other", "text"]])], "doc_id long, text string")
    distance = lambda a, b: (N.simhash(" ".join(a).encode(), 5) ^ N.simhash(" ".join(b).encode(), 5)).bit_count()
    assert distance(words, close) <= 2
    whole, labels = S.similar(docs, 5, 0.8, links, N.components)
    assert asked and labels.count() == 3
    none = lambda t, batches: (x for x in [] if list(batches))
    monkeypatch.setattr(S, "near_pairs", none)
    _, labels = S.similar(docs, 5, 0.8, links, N.components)
    assert labels.count() == 2 + (distance(words, far) <= 2)
