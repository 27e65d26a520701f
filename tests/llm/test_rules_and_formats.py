import gzip
import json
import random
import re
import uuid
from collections import Counter

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from hierscan.llm import chat_format as C
from hierscan.llm import license_scan as S
from hierscan.llm import quality_rules as R
from hierscan.llm import warc as W


def brute_repeats(words, n=8):
    grams = [tuple(words[k : k + n]) for k in range(len(words) - n + 1)]
    often = Counter(grams)
    return len({k + j for k, g in enumerate(grams) if often[g] > 1 for j in range(n)})


def test_repeated_words():
    rng = random.Random(6)
    for n in (0, 7, 8, 9, 40, 300):
        for letters in ("ab", "abcdefgh"):
            words = [rng.choice(letters).encode() for _ in range(n)]
            assert R.repeated_words(words) == brute_repeats(words)


def test_line_rules(odd, nothing):
    assert R.failing(b"a | b | c | d", b"a | b | c | d".split()) == "navigation"
    assert R.failing(b"Accept cookies and click here", [b"x"] * 5) == "boilerplate"
    assert R.failing(b"An ordinary sentence, with a stop.", b"An ordinary sentence, with a stop.".split()) is None
    good = "This is a line of words that ends well, as most lines do in prose.\n" + "And here another one stands, with words of its own, to read on.\n" * 1
    junk = "x% y$ z& a# b*\n" * 1 + "one | two | three | four | five | six\n"
    (n, chars, symbols, dup, rep, base, kept), clean = R.judged((good + junk + good).encode())
    assert kept is False or "%" not in clean.decode()
    assert dup == 2 and symbols == 5 + 5
    rows = {r.doc_id: r for r in R.line_quality(odd).collect()}
    assert not rows[3].kept and rows[3].clean_text is None and rows[4].n_words == 0 and rows[7].base_failed
    assert R.cleaned(odd).columns == odd.columns
    assert R.line_quality(nothing).count() == R.cleaned(nothing).count() == 0


def brute_rules(text):
    """The counts by their definitions, and the share of word characters on lines that pass."""
    words = [w for w in re.split(r"[ \t\n\x0b\x0c\r]+", text) if w]
    lines = [x for x in text.split("\n") if re.search(r"[^ \t\n\x0b\x0c\r]", x)]
    repeats = brute_repeats(words)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), sum(x in lines[:k] for k, x in enumerate(lines)), repeats, len(words) < 20 or 100 * repeats > 30 * len(words)


def test_whole_result_is_brute_force(spark):
    rng = random.Random(4)
    pool = ["One line of ten words that ends with a stop, here.", "a | b | c | d", "no mark at the end of this line of quite ordinary words", "Short", "x% y$ &&", "Ünïcode Zeilen mit zehn Wörtern und einem Punkt am Ende hier.", ""]
    texts = ["\n".join(rng.choice(pool) for _ in range(rng.randint(0, 9))) for _ in range(60)]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in R.line_quality(frame).collect():
        text = texts[r.doc_id]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute_rules(text)
        left = len("".join(r.clean_text.split()).encode())
        assert r.kept == (not r.base_failed and 2 * left >= len("".join(text.split()).encode()))
        assert set(r.clean_text.split("\n")) <= set(text.split("\n"))


def test_punctuation_by_neighbours():
    prose = b"This is a line of more than ten words and it ends well."
    stray = b"This line has more than ten words but it never comes to an end"
    rules = lambda *lines: R.examined(b"\n".join(lines))[0][7]
    assert rules(prose, stray, prose + b"!") == "punctuation:1" and rules(stray, prose) == "punctuation:1"
    assert rules(stray, b"A heading", prose) == "punctuation:1"
    assert rules(stray, stray + b" too", b"and " + stray) == ""  # nowhere a mark: verse or a transcript
    assert rules(prose, stray, b"which the next line carries on in lower case, until it ends.") == ""
    assert rules(prose, b"A heading", prose + b"!") == ""
    assert rules(b" ".join(b"w%d" % k for k in range(149))) == "" and rules(b" ".join(b"w%d" % k for k in range(150))) == "punctuation:1"


@given(st.lists(st.tuples(st.text(max_size=8), st.text(max_size=30)), max_size=5))
def test_chat_round_trip(turns):
    out, mask = C.render(turns)
    assert C.parse(out) == turns
    assert [C.unescape(out[a:b]) for a, b in mask] == [t for r, t in turns if r == "assistant"]


def test_layouts(spark):
    records = [
        {"prompt": "p", "response": "r"}, {"instruction": "i", "input": "", "output": "o"}, {"messages": [{"role": "user", "content": "u"}, {"role": "assistant", "content": "</s>"}]},
        {"conversations": [{"from": "human", "value": "h"}, {"from": "gpt", "value": None}]}, {"something": "else"},
    ]
    turns = [C.canonical(r) for r in records]
    assert turns[0] == [("user", "p"), ("assistant", "r")] and turns[1] == [("system", "i"), ("assistant", "o")] and turns[3] == [("user", "h"), ("assistant", "")] and turns[4] is None
    frame = spark.createDataFrame([(json.dumps(r),) for r in records] + [(None,), ("[1]",), ("{bad",)], "record string")
    got = C.format_records(frame).collect()
    assert [r.formatted is None for r in got] == [False] * 4 + [True] * 4 and len({r.fingerprint for r in got[:5]}) == 5


def test_schemas_choose_mappings(spark):
    rows = spark.createDataFrame([(1, 0, "human", "h"), (1, 1, "assistant", "a")], "conversation_id long, index long, `from` string, value string")
    listed = spark.createDataFrame([(1, [("user", "h"), ("gpt", "a")])], "id long, messages array<struct<role:string,content:string>>")
    pairs = spark.createDataFrame([(1, "h", "a")], "id long, prompt string, response string")
    assert len({C.fingerprint(C.schema_paths(x.schema)) for x in (rows, listed, pairs)}) == 3
    assert C.mapping_of(listed.schema).messages and C.mapping_of(pairs.schema).fields and C.mapping_of(rows.schema).turn == ("from", "value")
    for frame, role in ((rows, "human"), (listed, "user"), (pairs, "user")):
        got = [(r.conv_id, r.turn, r.role, r.formatted) for r in C.format_turns(frame).orderBy("turn").collect()]
        assert got == [(1, 0, role, f"<s>[{role}] h [/{role}]</s>"), (1, 1, "assistant", "<s>[assistant] a [/assistant]</s>")]
    assert C.mapping_of(rows.withColumn("more", F.lit(1)).schema) is C.mapping_of(rows.schema)
    with pytest.raises(ValueError):
        C.format_turns(spark.createDataFrame([(1,)], "x int"))
    own = {C.fingerprint(["who", "what"]): C.Mapping(("who", "what"), turn=("who", "what"))}
    assert C.format_turns(spark.createDataFrame([("user", "x")], "who string, what string"), own).first().formatted == "<s>[user] x [/user]</s>"


def test_long_conversations(spark):
    frame = spark.range(3000).selectExpr("7L AS conv_id", "id AS turn", "IF(id % 2 = 0, 'user', 'assistant') AS role", "concat('text ', id) AS text").repartition(7)
    (r,) = C.read_back(C.format_turns(frame)).collect()
    import hashlib

    texts = [f"text {k}" for k in range(3000)]
    assert r.n_turns == 3000 and r.loss_sha256 == hashlib.sha256("".join(texts[1::2]).encode()).hexdigest()
    big = spark.createDataFrame([(1, 0, "assistant", "[x] " * 500_000)], "conv_id long, turn long, role string, text string")
    assert C.read_back(C.format_turns(big)).first().loss_chars == 2_000_000


def test_turn_rows(spark):
    rows = [(1, 1, "assistant", None), (1, 0, "user", "[/INST]"), (1, None, None, "x"), (None, 0, "user", "y"), (1, 1, "assistant", "b"), (1, 1, "assistant", "b")]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("mask", F.lit(1))
    got = {r.conv_id: r for r in C.read_back(C.format_turns(frame)).collect()}
    assert got[1].n_turns == 5 and got[1].loss_chars == 2 and got[None].n_turns == 1
    assert C.read_back(C.format_turns(frame.limit(0))).count() == 0


def test_license_scan(spark, odd, nothing):
    by = {r.doc_id: r for r in S.scan(odd).collect()}
    r = by[6]
    assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == (12, 3, 3, 10, "apache,mit") and r.labels == "apache,apache-2.0,mit" and r.score == 1.0
    assert by[3].n_words == by[4].n_words == 0 and by[1].n_base == 0 and by[1].labels == ""
    assert S.scan(odd).count() == 10 and S.scan(nothing).count() == 0


def test_licences_go_through_the_index(spark, monkeypatch):
    texts = ["MIT License", "the license of general things", "SPDX-License-Identifier: Apache-2.0", "licensed under CC x 4 0", "licensed under CC BY 4.0", "either version 3 of the License, or (at your option) any later version"]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    idf = S.rarity(frame)
    assert idf["license"] < idf["mit"]
    for t in S.TEMPLATES:
        looked_up, key = S.looked_up(t, idf), [idf[w] for w in t.key]
        assert len(looked_up) == min(2, t.size) and sorted((idf[w] for w, _ in looked_up), reverse=True) == sorted(key, reverse=True)[:2]
    got = {r.doc_id: (r.base_labels, r.labels) for r in S.scan(frame).collect()}
    assert got == {0: ("mit", "mit"), 1: ("", ""), 2: ("", "apache-2.0"), 3: ("", ""), 4: ("", "cc-by-4.0"), 5: ("", "gpl")}
    monkeypatch.setattr(S, "looked_up", lambda t, idf: [("zzz", 0)])  # an index that knows none of the words finds nothing
    assert S.scan(frame).where("n_base > 0 OR labels <> ''").count() == 0


def test_scan_has_no_python_and_no_shuffle(spark, odd):
    idf = S.rarity(odd)
    plan = S.scan(odd, idf=idf)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan and "Arrow" not in plan


def test_license_words_are_brute_force(spark):
    texts = ["", " ", "mit license", ".mit license.", "MIT-License gpl", "İmit license", "a" * 10 + "\u0000mit\tlicense é", "general public license version 3 mit  license"]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in S.scan(frame).collect():
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in texts[r.doc_id]))
        places = sorted(k for p, _ in S.BASE for k in range(len(words)) if words[k : k + len(p.split())] == p.split())
        assert r.n_words == len(words) and r.n_base == len(places) and (r.first_word, r.last_word) == ((places[0], places[-1]) if places else (None, None))


@pytest.mark.parametrize("compression", ["gzip", "none"])
def test_warc_round_trip(spark, tmp_path, compression):
    W.register(spark)
    pages = [(1, "http://a/é b\r\nX: y", "<p>é</p>\r\nWARC/1.1\r\n\r\n"), (2, None, None), (3, "http://b", ""), (4, "http://c", "<p>é</p>\r\nWARC/1.1\r\n\r\n"), (None, "http://d", ""), (5, "http://e", "x" * 3_000_000)]
    frame = spark.createDataFrame(pages, "page_id long, url string, html string").withColumn("hex", F.lit(1))
    path = f"file://{tmp_path}/{uuid.uuid4().hex}"
    records = W.records_of_pages(frame)
    records.write.format("warc").mode("append").option("path", path).option("compression", compression).option("fileBytes", 2000).save()
    got = spark.read.format("warc").load(path)
    rows = {(r.headers.get(W.PAGE)): r for r in got.where("record_type <> 'warcinfo'").collect()}
    assert {k: bytes(r.payload).decode() for k, r in rows.items() if r.payload is not None} == {"1": pages[0][2], "2": "", "5": pages[5][2]}
    assert rows["4"].record_type == rows["3"].record_type == rows[None].record_type == "revisit"
    assert rows["4"].refers_to == rows["1"].record_id and rows["4"].payload_bytes == len(pages[0][2].encode())
    assert got.where("record_type = 'warcinfo'").count() >= 1
    plan = got.where("target_uri = 'http://e' AND record_type = 'response'")
    assert plan.count() == 1 and plan.first().target_uri == "http://e"
    checked = spark.read.format("warc").option("payload", "verify").load(path).where("record_type = 'response'")
    assert checked.where("payload_ok").count() == 3 and checked.where("payload IS NOT NULL").count() == 0
    assert spark.read.format("warc").option("payload", "skip").load(path).where("payload IS NOT NULL").count() == 0
    if compression == "gzip":
        data = gzip.decompress(next(tmp_path.rglob("part-*.warc.gz")).read_bytes())
        assert data.startswith(b"WARC/1.1\r\n")
    records.limit(0).write.format("warc").mode("overwrite").option("path", path).save()
    assert not list(tmp_path.rglob("part-*.warc*"))


def written(spark, path, rows, fail_at=None):
    """What one attempt of a writing task leaves, without its commit."""
    import pyarrow as pa

    records = W.records_of_pages(spark.createDataFrame(rows, "page_id long, url string, html string"))
    batches = records.drop("_").toArrow().to_batches()

    def attempt():
        yield from batches
        if fail_at:
            raise RuntimeError("lost")

    writer = W.WarcWriter({"path": path}, False)
    assert all(isinstance(b, pa.RecordBatch) for b in batches)
    return writer, writer.write(attempt())


def test_lost_attempts_are_never_read(spark, tmp_path):
    W.register(spark)
    path, page = f"file://{tmp_path}/w", [(1, "http://a", "x")]
    _, lost = written(spark, path, page)  # an attempt that finished and was never committed
    writer, counted = written(spark, path, page)
    writer.commit([counted])
    assert W.archives(spark, path).where("record_type = 'response'").count() == 1 and W.archives(spark, path).count() == 2
    with pytest.raises(RuntimeError):
        written(spark, path, page, fail_at=1)
    assert len(list((tmp_path / "w").iterdir())) == 2  # the failed attempt has taken its file away
    writer.abort([lost, None])
    assert [f.name for f in (tmp_path / "w").iterdir()] == [counted.files[0][1].rsplit("/", 1)[1]]
    hidden = tmp_path / "w" / "_old"
    hidden.mkdir()
    (hidden / "a.warc").write_bytes(b"nothing")
    assert W.archives(spark, path).count() == 2


def test_headers_in_any_case_and_files_that_end_early(spark, tmp_path):
    import io

    class Raw(io.BytesIO):
        def size(self):
            return len(self.getbuffer())

    record = W.page_record(1, "http://a", b"<p>payload</p>", "response", W.base32_sha1(b"<p>payload</p>"), None, "2020-01-01T00:00:00Z")
    head, _, rest = record.partition(b"\r\n\r\n")
    lowered = b"\r\n".join(line if k == 0 else line.split(b":", 1)[0].lower() + b":" + line.split(b":", 1)[1] for k, line in enumerate(head.split(b"\r\n"))) + b"\r\n\r\n" + rest
    (tmp_path / "a.warc").write_bytes(lowered + record)
    W.register(spark)
    rows = spark.read.format("warc").load(f"file://{tmp_path}").collect()
    assert [bytes(r.payload) for r in rows] == [b"<p>payload</p>"] * 2 and rows[0].headers[W.PAGE] == "1" and rows[0].record_type == "response"
    packed = gzip.compress(record) + gzip.compress(record)
    assert len(list(W.Records(Raw(packed), True))) == 2
    for broken, gz in ((packed[:-20], True), (record + record[:-30], False), (gzip.compress(record[:-30]), True)):
        with pytest.raises(ValueError):
            for _ in (records := W.Records(Raw(broken), gz)):
                pass
        records = W.Records(Raw(broken), gz)
        with pytest.raises(ValueError):
            for _ in records:
                records.http_header()
                records.payload()


def test_pages_of_odd_rows(spark, odd, nothing, tmp_path):
    from pyspark.sql import functions as F

    W.register(spark)
    path = f"file://{tmp_path}/odd"
    pages = odd.withColumnRenamed("doc_id", "page_id").withColumnRenamed("text", "html").withColumn("url", F.lit("http://x"))
    W.records_of_pages(pages).write.format("warc").mode("append").option("path", path).save()
    got = spark.read.format("warc").option("payload", "verify").load(path).where("record_type <> 'warcinfo'").collect()
    assert len(got) == 10 and sorted(r.payload_bytes for r in got)[-1] == 150_000 and all(r.payload_ok in (True, None) for r in got)
    assert W.records_of_pages(pages.limit(0)).count() == 0
    more = W.BROADCAST_GROUPS
    try:
        W.BROADCAST_GROUPS = 0  # the join by shuffle gives the same records
        key = lambda df: sorted(map(repr, df.drop("payload").collect()))
        by_shuffle = key(W.records_of_pages(pages))
    finally:
        W.BROADCAST_GROUPS = more
    assert by_shuffle == key(W.records_of_pages(pages))


def test_least_bytes(spark):
    pages = [(1, "u", "ab"), (2, "u", "ab"), (3, "u", "abcd"), (4, "u", "abcd")]
    frame = spark.createDataFrame(pages, "page_id long, url string, html string")
    got = {r.page_id: r.record_type for r in W.records_of_pages(frame, least_bytes=3).collect()}
    assert got == {1: "response", 2: "response", 3: "response", 4: "revisit"}
