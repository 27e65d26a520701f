"""Line-first cleaning: rules on each line, removal of the lines that fail, then a verdict on what is left of the document."""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from hierscan.llm.common import in_slices, table, text_bytes

WINDOW = 8
SYMBOLS = b"#*$%&|<>"
LEAST_WORDS, MOST_REPEATED_PERCENT = 20, 30
#: A document is rejected if its lines that pass hold less than this share of its word characters.
LEAST_LEFT = 0.5
#: Words from which a line counts as prose, and words from which it needs a sentence mark somewhere, whatever stands around it.
PROSE, WALL = 10, 150
BOILERPLATE = re.compile(
    rb"(?i)\b(lorem ipsum|javascript|cookie policy|accept (all )?cookies|all rights reserved|terms of (use|service)|privacy policy|"
    rb"skip to (main )?content|click here|sign up|log ?in|subscribe to|share (this|on)|read more|back to top|"
    rb"alle rechte vorbehalten|datenschutzerkl|nutzungsbedingungen|cookies akzeptieren|mehr lesen|weiterlesen|nach oben|jetzt anmelden|"
    rb"tous droits r|politique de confidentialit|conditions d'utilisation|accepter les cookies|lire la suite|haut de page|se connecter|"
    rb"todos los derechos reservados|pol\xc3\xadtica de (cookies|privacidad)|aceptar (las )?cookies|leer m\xc3\xa1s|iniciar sesi|volver arriba)"
)
ENDED = re.compile(rb"(?:[.!?:;]|\xe2\x80\xa6|\xe3\x80\x82|\xef\xbc[\x81\x9f])(?:[\"')\]*_]|\xc2\xbb|\xe2\x80[\x99\x9d])*\s*$")
ENDS = re.compile(rb"[.!?;:]|\xe2\x80\xa6|\xe3\x80\x82|\xef\xbc[\x81\x9f]")


def repeated_words(words: list[bytes], window: int = WINDOW) -> int:
    """Words inside windows that occur twice or more. Windows are named exactly, by pairs of the names of their halves."""
    if len(words) < window + 1:
        return 0
    known: dict[bytes, int] = {}
    names, span = np.fromiter((known.setdefault(w, len(known)) for w in words), np.int64, len(words)), 1
    while span < window:
        names = np.unique(names[:-span] * (len(words) + 1) + names[span:], return_inverse=True)[1]
        span *= 2
    marks = np.zeros(len(words) + 1, np.int64)
    often = np.flatnonzero(np.bincount(names)[names] > 1)
    np.add.at(marks, often, 1)
    np.add.at(marks, often + window, -1)
    return int((np.cumsum(marks) > 0).sum())


def failing(line: bytes, words: list[bytes]) -> str | None:
    """The first rule that a line with words fails."""
    n = len(words)
    symbols = len(line) - len(line.translate(None, SYMBOLS))
    bars = sum(w in (b"|", b">", b"\xc2\xbb", b"\xe2\x80\xba", b"\xe2\x80\xa2") for w in words)
    if bars >= 3 and 3 * bars >= n:
        return "navigation"
    if symbols > 2 and 2 * symbols > n:
        return "symbols"
    if n <= 25 and BOILERPLATE.search(line):
        return "boilerplate"
    if n >= 5 and 2 * sum(w.endswith(b"!!") for w in words) > n:
        return "punctuation"
    if n >= WALL and not ENDS.search(line):
        return "punctuation"
    if n >= 10 and 3 * max(sum(1 for _ in g) for _, g in groupby(words)) > n:
        return "one word over and over"
    return None


def stray(lines: list[tuple[bytes, list[bytes]]]) -> set[int]:
    """Places of prose lines that end without a mark where the prose lines beside them end with one, and that the next line doesn't carry on in lower case.

    A text that nowhere marks its ends, as verse or a transcript, has none; nor has a paragraph that is broken into lines.
    """
    prose = [k for k, (_, words) in enumerate(lines) if len(words) >= PROSE]
    ended = [bool(ENDED.search(lines[k][0])) for k in prose]
    out = set()
    for j, k in enumerate(prose):
        beside = ended[max(0, j - 1) : j] + ended[j + 1 : j + 2]
        if not ended[j] and beside and all(beside) and not (k + 1 < len(lines) and lines[k + 1][1][0].decode("utf-8", "replace")[:1].islower()):
            out.add(k)
    return out


def judged(data: bytes | None) -> tuple[tuple[int, int, int, int, int, bool, bool], bytes]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept) and the text of the lines that pass."""
    found, clean = examined(data)
    return found[:-1], clean


def examined(data: bytes | None) -> tuple[tuple[int, int, int, int, int, bool, bool, str], bytes]:
    """What judged gives, and failed_rules after kept."""
    data = data or b""
    words, lines = data.split(), data.split(b"\n")
    joined = b"".join(words)
    n, chars = len(words), len(joined.decode())
    full = [(line, own) for line in lines if (own := line.split())]
    out_of_place = stray(full)
    seen: set[bytes] = set()
    duplicates, lost, passed, at, failed = 0, 0, [], -1, Counter()
    for line in lines:
        if own := line.split():
            at += 1
            again = line in seen
            seen.add(line)
            duplicates += again
            if rule := "repeated line" if again else failing(line, own) or ("punctuation" if at in out_of_place else None):
                failed[rule] += 1
                lost += sum(map(len, own))
                continue
        passed.append(line)
    repeats = repeated_words(words)
    base = n < LEAST_WORDS or 100 * repeats > MOST_REPEATED_PERCENT * n
    kept = not base and len(joined) - lost >= LEAST_LEFT * len(joined)
    rules = ",".join(f"{rule}:{k}" for rule, k in sorted(failed.items()))
    return (n, chars, len(data) - len(data.translate(None, SYMBOLS)), duplicates, repeats, base, kept, rules), b"\n".join(passed)


COUNTS = (("n_words", "long"), ("word_chars", "long"), ("n_symbols", "long"), ("n_dup_lines", "long"), ("n_repeat_words", "long"), ("base_failed", "boolean"), ("kept", "boolean"), ("failed_rules", "string"))
ARROW = {"long": pa.int64(), "boolean": pa.bool_(), "string": pa.string()}


def line_quality(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, the counts, base_failed, kept, failed_rules ("rule:lines" of each rule that lines failed), and clean_text, the lines that pass (null if the text is null).

    Null and empty texts have no words and fail. Repeated and null ids give a row each. Columns of other names don't matter.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            texts = text_bytes(batch, "text")
            found = [examined(x) for x in texts]
            columns = list(zip(*(x[0] for x in found))) or [[]] * len(COUNTS)
            clean = pa.array([None if t is None else x[1] for t, x in zip(texts, found)], pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x, ARROW[t]) for x, (_, t) in zip(columns, COUNTS)), clean], names=["doc_id", *(n for n, _ in COUNTS), "clean_text"])

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return source.mapInArrow(run, "doc_id long, " + ", ".join(f"{n} {t}" for n, t in COUNTS) + ", clean_text string")


def cleaned(docs: DataFrame, text_col: str = "text", chars_col: str = "n_chars") -> DataFrame:
    """The rows of docs that are kept, all columns, their text without the lines that fail and its length brought up to date."""
    schema = T.StructType([T.StructField(f.name, f.dataType, True) for f in docs.schema.fields])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in in_slices(batches):
            found = [judged(x) for x in text_bytes(batch, text_col)]
            at = batch.schema.get_field_index(text_col)
            batch = batch.set_column(at, batch.schema.field(at), pa.array([x[1] for x in found], pa.binary()).cast(batch.schema.field(at).type))
            yield batch.filter(pa.array([x[0][6] for x in found], pa.bool_()))

    out = docs.mapInArrow(run, schema)
    return out.withColumn(chars_col, F.length(text_col).cast(out.schema[chars_col].dataType)) if chars_col in docs.columns else out


def op9_line_cleaning(spark, sf_dir):
    return line_quality(table(spark, sf_dir, "documents")).drop("clean_text")
