import hashlib
import random
import re

import numpy as np

from hierscan.llm import decontaminate as D


def brute(text, items, window):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    hit, found = set(), set()
    for name, item in items:
        own = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (item or "").lower())
        size = min(window, len(own))
        for p in range(len(own) - size + 1 if own else 0):
            for k in range(len(words) - size + 1):
                if words[k : k + size] == own[p : p + size]:
                    hit |= set(range(k, k + size))
                    found.add(str(name))
    return len(words), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit)


def test_against_brute_force_in_one_and_many_blocks(spark):
    rng = random.Random(4)
    text = lambda n: " ".join(rng.choice(["a", "b", "C", "é", "d1"]) + rng.choice([" ", ", ", "\n", "-"]).strip(" ") for _ in range(n))
    docs = [(k, text(rng.randint(0, 60))) for k in range(40)] + [(98, None), (99, "")]
    items = [(k, text(n)) for k, n in enumerate((0, 1, 2, 3, 4, 5, 7, 12, 20))] + [(50, None), (51, text(4)), (51, text(6))]
    a, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = {k: brute(t, items, 5) for k, t in docs}
    for most in (100_000, 3):
        got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in D.contamination(a, b, window=5, windows_per_block=most).collect()}
        assert got == want
        clean = {r.doc_id for r in D.decontaminated(a, b, window=5, windows_per_block=most).collect()}
        assert clean == {k for k, x in want.items() if not x[-1]}


def test_covered():
    assert D.covered(np.array([[5, 8], [0, 3], [2, 6]])) == 8 and D.covered(np.zeros((0, 2), int)) == 0


def test_odd_rows(spark, odd, nothing):
    bench = spark.createDataFrame([(1, "quick brown fox jumps over the lazy dog near the river")], "item_id long, text string")
    got = D.contamination(odd, bench).collect()
    assert len(got) == 10 and sum(r.contaminated for r in got) == 3
    assert D.decontaminated(odd, bench).columns == odd.columns and D.decontaminated(odd, bench).count() == 7
    assert D.contamination(odd, bench.limit(0)).where("contaminated").count() == 0
    assert D.contamination(nothing, bench).count() == D.decontaminated(nothing, bench).count() == 0


def test_items_without_an_id_are_hit(spark):
    from hierscan.llm import decontaminate as D

    docs = spark.createDataFrame([(1, "one two three"), (2, "four five")], "doc_id long, text string")
    items = spark.createDataFrame([(None, "two three"), ("a", "one"), ("b", None)], "item_id string, text string")
    got = {r.doc_id: (r.n_hit, r.n_items, r.contaminated) for r in D.contamination(docs, items).collect()}
    assert got == {1: (3, 1, True), 2: (0, 0, False)}
