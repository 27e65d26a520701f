import random
import struct
import zlib

from hypothesis import given, settings
from hypothesis import strategies as st

from hierscan.llm import packing as P


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 40), min_size=1, max_size=12))
def test_plan_uses_each_length_as_often_as_it_occurs(counts):
    plan = P.best_two_fit(counts, 64)
    used = {}
    for times, items in plan:
        assert times > 0 and sum(length * n for length, n in items) <= 64
        for length, n in items:
            used[length] = used.get(length, 0) + times * n
    assert used == counts


def first_fit(lengths, capacity):
    bins = []
    for x in sorted(lengths, reverse=True):
        for k, b in enumerate(bins):
            if b + x <= capacity:
                bins[k] += x
                break
        else:
            bins.append(x)
    return len(bins)


def test_no_worse_than_first_fit():
    rng = random.Random(1)
    for _ in range(30):
        lengths = [rng.randint(1, 400) for _ in range(200)]
        counts = {x: lengths.count(x) for x in set(lengths)}
        assert sum(t for t, _ in P.best_two_fit(counts, 400)) <= first_fit(lengths, 400) + 1


def test_two_take_the_place_of_one():
    # 60 + 30 leaves 10; 30 gives way to 21 + 19, which fill the bin.
    plan = P.best_two_fit({60: 1, 30: 1, 21: 1, 19: 1}, 100)
    assert plan[0] == (1, [(60, 1), (21, 1), (19, 1)])


def test_ids_are_the_tokenizers(odd):
    from tokenizers import Tokenizer

    words, t = P.WordIds(P.default_tokenizer()), Tokenizer.from_file(P.default_tokenizer())
    rng = random.Random(2)
    alphabet = "aZéÉß.,'!…   \n\t\x1c0٣世Σςσ́<|endoftext|> İ☃×÷x's 're"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(400)] + ["<|endoftext|>", "A<|endoftext|>b. C,", "don't. It's, we'RE. é. ×.", ""]
    for text, got in zip(texts, words.of([x.encode() for x in texts])):
        ids = t.encode(text, add_special_tokens=False).ids + [1]
        assert got == struct.pack(f"<{len(ids)}I", *ids)


def test_pieces_and_places(odd, nothing):
    rows = [r.asDict() for r in P.pack(P.pieces(odd)).collect()]
    assert len([r for r in rows if r["doc_id"] == 7]) == 8 and len(rows) == 17
    assert [r["length"] for r in rows if r["doc_id"] in (3, 4, 5)] == [1, 1, 1]
    assert {r["ids_crc32"] for r in rows if r["doc_id"] == 3} == {zlib.crc32(struct.pack("<I", 1))}
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= P.MAX_TOKENS
    long = sorted((r["piece"], r["start"], r["length"]) for r in rows if r["doc_id"] == 7)
    assert [x[1] for x in long] == [4096 * k for k in range(8)] and sum(x[2] for x in long) == 30_001
    assert P.pack(P.pieces(nothing)).count() == 0


def test_other_tokenizers_are_encoded_whole():
    import json

    from hierscan.llm import packing as P

    path = P.default_tokenizer()
    texts = [b"An Example, with 12 numbers. And's words", None, "Ünïcode \u2028 text".encode(), b"<|startoftext|> x"]
    assert type(P.ids_of(path)) is P.WordIds
    assert P.WordIds(path).of(texts) == P.WholeTexts(path).of(texts)
    own = json.load(open(path, encoding="utf-8"))
    own["normalizer"] = None
    import tempfile

    with tempfile.NamedTemporaryFile("w", suffix=".json") as f:
        json.dump(own, f)
        f.flush()
        assert type(P.ids_of(f.name)) is P.WholeTexts
