"""Licence scan by a positional index of rare tokens, with DataFrame functions only.

Each licence notice is a template: words at relative places, with a key phrase of which every word is mandatory. The
corpus at hand gives each word its inverse document frequency, in a first pass that counts the templates' vocabulary. The
index holds a template under its two rarest mandatory words, with their places. In the second pass a file's words that
the index knows are looked up; a posting (template, place) of a word at a position gives the template's start, and the
starts of both words are intersected. At a start that is left the whole key phrase is compared with the file's words, and
the score is the share of the weight of the template's rarest words, key phrase or not, that stand at their places. The
three base phrases are templates of which every word is mandatory.

The index is a few dozen words, whatever the size of the corpus, and becomes part of the plan: the second pass is a single
scan without a shuffle.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hierscan.llm.common import table

#: Rarest mandatory words under which the index holds a template, rarest words that make its score, and the least share of their weight.
LOOKED_UP, ANCHORS, LEAST_SHARE = 2, 4, 0.6
#: Phrases whose words must stand consecutively, with their labels.
BASE = (("mit license", "mit"), ("apache license", "apache"), ("general public license", "gpl"))
#: Fixed values: (label, notice, key phrase). The key phrase occurs in the notice; all its words are mandatory.
NOTICES = (
    ("apache-2.0", "licensed under the apache license version 2 0", "apache license version 2 0"),
    ("gpl-2.0", "licensed under the gnu general public license version 2", "general public license version 2"),
    ("gpl-3.0", "licensed under the gnu general public license version 3", "general public license version 3"),
    ("lgpl", "licensed under the gnu lesser general public license", "lesser general public license"),
    ("agpl", "licensed under the gnu affero general public license", "affero general public license"),
    ("mit", "released under the mit license", "mit license"),
    ("mit", "permission is hereby granted free of charge to any person obtaining a copy of this software", "hereby granted free of charge"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted", "source and binary forms"),
    ("isc", "permission to use copy modify and or distribute this software for any purpose", "copy modify and or distribute"),
    ("mpl-2.0", "subject to the terms of the mozilla public license version 2 0", "mozilla public license"),
    ("epl-2.0", "subject to the terms of the eclipse public license version 2 0", "eclipse public license"),
    ("bsl-1.0", "distributed under the boost software license version 1 0", "boost software license"),
    ("unlicense", "this is free and unencumbered software released into the public domain", "unencumbered software released"),
    ("cc0-1.0", "dedicated to the public domain under cc0 1 0 universal", "cc0 1 0"),
    ("cc-by-4.0", "licensed under cc by 4 0", "cc by 4 0"),
    ("cc-by-sa-4.0", "licensed under cc by sa 4 0", "cc by sa 4 0"),
    ("cc-by-nc-4.0", "licensed under cc by nc 4 0", "cc by nc 4 0"),
    ("cc-by-nd-4.0", "licensed under cc by nd 4 0", "cc by nd 4 0"),
    ("cc-by-4.0", "creative commons attribution 4 0 international license", "creative commons attribution 4 0"),
)
#: Identifiers that stand after the tag of machine-readable licence lines, as words, with their labels.
TAGGED = (
    ("mit", "mit"), ("apache 2 0", "apache-2.0"), ("gpl 2 0", "gpl-2.0"), ("gpl 3 0", "gpl-3.0"), ("lgpl 2 1", "lgpl"), ("lgpl 3 0", "lgpl"), ("agpl 3 0", "agpl"), ("bsd 2 clause", "bsd"), ("bsd 3 clause", "bsd"),
    ("isc", "isc"), ("mpl 2 0", "mpl-2.0"), ("epl 2 0", "epl-2.0"), ("bsl 1 0", "bsl-1.0"), ("unlicense", "unlicense"), ("cc0 1 0", "cc0-1.0"), ("cc by 4 0", "cc-by-4.0"), ("cc by sa 4 0", "cc-by-sa-4.0"),
)
TAG = "spdx license identifier"
#: Passages of the full texts and of notices that leave the version open.
PASSAGES = (
    ("apache-2.0", "terms and conditions for use reproduction and distribution", "use reproduction and distribution"),
    ("gpl", "either version 3 of the license or at your option any later version", "at your option any later version"),
    ("gpl", "gnu general public license terms and conditions for copying distribution and modification", "copying distribution and modification"),
    ("mit", "the software is provided as is without warranty of any kind express or implied", "provided as is without warranty of any kind"),
    ("bsd", "neither the name of the copyright holder nor the names of its contributors may be used to endorse", "names of its contributors"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license", "source code form"),
)
BREAKS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Template:
    label: str
    base: bool
    words: tuple[str, ...]
    first: int  # of the key phrase in words
    size: int

    @property
    def key(self) -> tuple[str, ...]:
        return self.words[self.first : self.first + self.size]


def templates() -> list[Template]:
    found = [Template(label, True, tuple(phrase.split()), 0, len(phrase.split())) for phrase, label in BASE]
    notices = [*NOTICES, *((label, f"{TAG} {name}", f"{TAG} {name}") for name, label in TAGGED), *PASSAGES]
    for label, notice, key in notices:
        words, phrase = tuple(notice.split()), tuple(key.split())
        at = next(k for k in range(len(words)) if words[k : k + len(phrase)] == phrase)
        found.append(Template(label, False, words, at, len(phrase)))
    return found


TEMPLATES = templates()


def words_of(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id and w, the words of the whole text, A-Z not yet lower-cased."""
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.split(F.coalesce(F.col(text_col).cast("string"), F.lit("")), BREAKS).alias("w"))
    lead = F.when(F.col("w")[0] == "", 1).otherwise(0)
    tail = F.when((F.size("w") > 1) & (F.element_at("w", -1) == ""), 1).otherwise(0)
    return source.select("doc_id", F.slice("w", lead + 1, F.greatest(F.lit(0), F.size("w") - lead - tail)).alias("w"))


def lowered(word: Column) -> Column:
    return F.translate(word, UPPER, LOWER)


def occurrences(words: str, wanted: list[str]) -> Column:
    """Positions and words of those that are wanted. Lower-casing by Unicode passes all of them and a few more."""
    found = F.transform(words, lambda w, k: F.when(F.lower(w).isin(wanted), F.struct(k.cast("long").alias("at"), lowered(w).alias("word"))))
    return F.filter(found, lambda x: x.isNotNull() & x["word"].isin(wanted))


def rarity(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> dict[str, float]:
    """Inverse document frequency of each word of the templates, over all files; one row a word comes to the driver."""
    vocabulary = sorted({w for t in TEMPLATES for w in t.words})
    each = words_of(docs, id_col, text_col).select(F.explode(F.array_append(F.array_distinct(occurrences("w", vocabulary)["word"]), F.lit(""))).alias("word"))
    df = {r["word"]: r["n"] for r in each.groupBy("word").agg(F.count("*").alias("n")).collect()}
    return {w: math.log((1 + df.get("", 0)) / (1 + df.get(w, 0))) for w in vocabulary}


def looked_up(t: Template, idf: dict[str, float]) -> list[tuple[str, int]]:
    """The rarest mandatory words of a template and their places."""
    return [(t.words[k], k) for k in sorted(range(t.first, t.first + t.size), key=lambda k: (-idf[t.words[k]], k))[:LOOKED_UP]]


def weighed(t: Template, idf: dict[str, float]) -> list[tuple[str, int, float]]:
    """The rarest words of a template, their places and weights."""
    return [(t.words[k], k, idf[t.words[k]]) for k in sorted(range(len(t.words)), key=lambda k: (-idf[t.words[k]], k))[:ANCHORS]]


def starts(t: Template, idf: dict[str, float]) -> str:
    """SQL for where a template's looked-up words meet: arrays of starts, one for each word, intersected."""
    first, *others = (f"transform(filter(hits, h -> h.word = '{w}'), h -> h.at - {p}L)" for w, p in looked_up(t, idf))
    out = f"array_distinct({first})"
    for other in others:
        out = f"array_intersect({out}, {other})"
    return out


def accepted(t: Template, idf: dict[str, float]) -> str:
    """SQL for the starts at which the key phrase stands word by word, with the template's label and the share of its weight that is there."""
    parts = weighed(t, idf)
    total = sum(v for *_, v in parts)
    key = ", ".join(f"'{w}'" for w in t.key)
    there = f"s >= 0 AND transform(slice(w, cast(s + {t.first + 1} AS INT), {t.size}), x -> translate(x, '{UPPER}', '{LOWER}')) = array({key})"
    here = " + ".join(f"if(translate(get(w, cast(s + {p} AS INT)), '{UPPER}', '{LOWER}') = '{w}', {v!r}D, 0D)" for w, p, v in parts)
    share = "1D" if t.base or total <= 0 else f"least(1D, ({here}) / {total!r}D)"
    found = f"transform(filter({starts(t, idf)}, s -> {there}), s -> named_struct('start', s, 'label', '{t.label}', 'base', {str(t.base).lower()}, 'share', {share}))"
    return f"filter({found}, x -> x.share >= {LEAST_SHARE}D)"


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", idf: dict[str, float] | None = None) -> DataFrame:
    """Per document: doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score.

    score is the largest share of a template's weight that meets at an accepted start, 1 for a base phrase, 0 if none is
    accepted. Null and wordless texts have no words. Rows that repeat an id, or have none, each give a row. Very long texts
    are split into words whole. idf: weights from another corpus, else those of docs.
    """
    idf = rarity(docs, text_col, id_col) if idf is None else idf
    rare = sorted({w for t in TEMPLATES for w, _ in looked_up(t, idf)})
    files = words_of(docs, id_col, text_col).withColumn("hits", occurrences("w", rare))
    none = F.expr("cast(array() as array<struct<start:bigint,label:string,base:boolean,share:double>>)")
    files = files.select("doc_id", F.size("w").cast("long").alias("n_words"), F.when(F.size("hits") > 0, F.expr(f"concat({', '.join(accepted(t, idf) for t in TEMPLATES)})")).otherwise(none).alias("found"))
    places = F.transform(F.filter("found", lambda x: x["base"]), lambda x: x["start"])
    joined = lambda some: F.array_join(F.array_sort(F.array_distinct(F.transform(some, lambda x: x["label"]))), ",")
    return files.select(
        "doc_id", "n_words", F.size(places).cast("long").alias("n_base"), F.array_min(places).alias("first_word"), F.array_max(places).alias("last_word"),
        joined(F.filter("found", lambda x: x["base"])).alias("base_labels"), joined(F.col("found")).alias("labels"), F.round(F.coalesce(F.array_max(F.transform("found", lambda x: x["share"])), F.lit(0.0)), 6).alias("score"),
    )


def op6_license_scan(spark, sf_dir):
    return scan(table(spark, sf_dir, "documents"))


_LIST = lambda words: "[" + ", ".join(f"'{w}'" for w in words) + "]"
_VALUES = ", ".join(f"({k}, '{t.label}', {str(t.base).lower()}, {_LIST(t.words)}, {_LIST(t.key)}, {t.first})" for k, t in enumerate(TEMPLATES))
OP6_SQL = rf"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
     t(t, label, base, words, key, head) AS (VALUES {_VALUES}),
     v AS (SELECT t, unnest(words) AS word, generate_subscripts(words, 1) - 1 AS place FROM t),
     f AS (SELECT word, count(*) AS df FROM (SELECT r, unnest(list_distinct(w)) AS word FROM d) WHERE word IN (SELECT word FROM v) GROUP BY word),
     a AS (SELECT t, v.word, place, ln((1 + (SELECT count(*) FROM d)) / (1 + coalesce(df, 0))) AS idf FROM v LEFT JOIN f USING (word) QUALIFY row_number() OVER (PARTITION BY t ORDER BY idf DESC, place) <= {ANCHORS}),
     p AS (SELECT r, w, word, pos FROM (SELECT r, w, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM d) WHERE word IN (SELECT key[1] FROM t)),
     c AS (SELECT r, t, label, base, w, pos - 1 - head AS start FROM p JOIN t ON word = key[1] WHERE list_slice(w, pos, pos + len(key) - 1) = key AND pos - 1 - head >= 0),
     s AS (SELECT r, c.t, label, base, start, CASE WHEN base OR sum(idf) <= 0 THEN 1 ELSE least(1, sum(CASE WHEN w[start + place + 1] = word THEN idf ELSE 0 END) / sum(idf)) END AS share
           FROM c JOIN a ON a.t = c.t GROUP BY r, c.t, label, base, start),
     g AS (SELECT r, count(*) FILTER (base) AS n_base, min(start) FILTER (base) AS first_word, max(start) FILTER (base) AS last_word,
                  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base) AS base_labels, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(share) AS score
           FROM s WHERE share >= {LEAST_SHARE} GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_base, 0) AS BIGINT) AS n_base, first_word, last_word,
       coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, round(CAST(coalesce(score, 0) AS DOUBLE), 6) AS score
FROM d LEFT JOIN g USING (r)
"""
