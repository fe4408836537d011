"""License scans with a positional index of rare tokens. DataFrame functions only.

Templates are short licence notices: words, a label, and the span of a mandatory key phrase. Step one keeps, for each
file that holds an anchor of some template at all, the positions of template words (its postings). Step two counts in
how many files each template word occurs, over all files: IDF. Step three looks up each template by its highest-IDF
word, intersects the other words' postings by relative position, rarest first, verifies the mandatory phrase in full, and
scores the share of the template's words that stand where the template has them; ``MIN_SHARE`` or more gives the label.
The three base phrases are templates that are mandatory as a whole; all their places count.

Null or empty texts: no words, no labels, empty strings, score 0. Repeated rows are judged one by one. Other columns are
never read. Ties in IDF go to the word that stands first in the template.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.llm.common import NOT_ALNUM, Scratch

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
MIN_SHARE = 0.6

#: fixed values: base phrases and their labels
BASE = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))

#: fixed values: words of public notices, with the mandatory phrase between bars
NOTICES = (
    ("released under the |mit license|", "mit"),
    ("|permission is hereby granted free of charge| to any person obtaining a copy of this software", "mit"),
    ("licensed under the |apache license| version 2 0", "apache-2"),
    ("licensed under |cc by nc|", "cc-by-nc"),
    ("licensed under |cc by sa|", "cc-by-sa"),
    ("|creative commons attribution| license", "cc-by"),
    ("licensed under the |gnu general public license| version 3", "gpl-3"),
    ("licensed under the |gnu general public license version 2|", "gpl-2"),
    ("|gnu lesser general public license|", "lgpl"),
    ("|gnu affero general public license|", "agpl"),
    ("|mozilla public license| version 2 0", "mpl-2"),
    ("|redistribution and use in source and binary forms| with or without modification are permitted", "bsd"),
    ("|this is free and unencumbered software| released into the public domain", "unlicense"),
    ("|permission to use copy modify and or distribute this software| for any purpose with or without fee", "isc"),
    ("|eclipse public license| v 2 0", "epl-2"),
)
#: each template's mandatory words hold one of these pieces, so a file without any has no match
ANCHORS = ("licen", "permission", "redistribution", "unencumbered", "attribution")
ANCHOR_WORD = r"(?i)(?<![0-9a-z])cc(?![0-9a-z])"


def templates() -> list[tuple[tuple[str, ...], str, int, int, bool]]:
    """(words, label, start and end of the mandatory phrase, whether base)."""
    out = [(tuple(p.split()), label, 0, len(p.split()), True) for p, label in BASE]
    for text, label in NOTICES:
        before, key, after = (x.split() for x in text.split("|"))
        out.append((tuple(before + key + after), label, len(before), len(before) + len(key), False))
    for words, _, first, end, _ in out:
        assert "cc" in words[first:end] or any(a in w for w in words[first:end] for a in ANCHORS), words
    return out


def postings(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, seen: the distinct template words of each file, and hits: (word, position) of them in files that hold an anchor."""
    vocabulary = sorted({w for t in templates() for w in t[0]})
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    d = d.select("doc_id", "text", F.array_remove(F.split("text", NOT_ALNUM), "").alias("w"))
    low = F.lower("text")
    held = reduce(lambda a, b: a | b, [low.contains(a) for a in ANCHORS]) | F.col("text").rlike(ANCHOR_WORD)
    words = F.transform("w", lambda x, i: F.struct(F.translate(x, UPPER, LOWER).alias("w"), i.alias("p")))
    hits = F.when(held, F.filter(words, lambda h: h["w"].isin(*vocabulary)))
    seen = F.array_intersect(F.split(F.translate("text", UPPER, LOWER), NOT_ALNUM), F.array(*map(F.lit, vocabulary)))
    return d.select("doc_id", F.size("w").cast("bigint").alias("n_words"), hits.alias("hits"), seen.alias("seen"))


def idf(index: DataFrame) -> dict[str, float]:
    """Of the template words, over all files. Only these, some eighty, come to the driver."""
    seen = index.select(F.explode("seen").alias("w")).groupBy("w").count()
    n = index.count()
    return {w: math.log((1 + n) / (1 + c)) for w, c in seen.collect()}


def starts(words: tuple[str, ...], first: int, end: int, weight: dict[str, float], rare: float) -> Column:
    """Template starts at which words[first:end] stand in full: postings less their offset, intersected, rarest first."""
    order = sorted(range(first, end), key=lambda j: (-weight.get(words[j], rare), j))
    at = lambda j: F.transform(F.filter("hits", lambda h: h["w"] == words[j]), lambda h: h["p"] - j)
    found = reduce(F.array_intersect, map(at, order[1:]), at(order[0]))
    lead = F.exists("hits", lambda h: h["w"] == words[order[0]])
    return F.when(lead, found).otherwise(F.array().cast("array<int>"))


def share(words: tuple[str, ...]):
    """From a template's start to the share of its words that stand where they should."""
    text, n = F.array(*map(F.lit, words)), len(words)

    def of(start: Column) -> Column:
        inside = lambda h: (h["p"] >= start) & (h["p"] < start + n)
        stands = F.filter("hits", lambda h: inside(h) & h["w"].eqNullSafe(F.get(text, h["p"] - start)))
        return F.size(stands) / F.lit(float(n))

    return of


def scan(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score."""
    index = scratch.keep(postings(docs), "postings")
    weight = idf(index)
    rare = max(weight.values(), default=0.0) + 1  # of a word that no file has
    found = templates()
    d = index
    for k, (words, _, first, end, base) in enumerate(found):
        s = starts(words, first, end, weight, rare)
        if base:
            d = d.withColumn(f"s{k}", s)
            continue
        d = d.withColumn(f"s{k}", F.coalesce(F.array_max(F.transform(s, share(words))), F.lit(0.0)))
    bases = [(f"s{k}", t[1]) for k, t in enumerate(found) if t[4]]
    others = [(f"s{k}", t[1]) for k, t in enumerate(found) if not t[4]]
    size = lambda c: F.coalesce(F.size(c), F.lit(0))
    places = F.flatten(F.array(*(F.coalesce(F.col(c), F.array().cast("array<int>")) for c, _ in bases)))
    n_base = sum((F.greatest(size(c), F.lit(0)) for c, _ in bases), F.lit(0)).cast("bigint")
    join = lambda pairs: F.array_join(F.array_sort(F.array_distinct(F.array_compact(F.array(*pairs)))), ",")
    base_labels = [F.when(size(c) > 0, label) for c, label in bases]
    more = [F.when(F.col(c) >= MIN_SHARE, label) for c, label in others]
    score = F.when(n_base > 0, 1.0).otherwise(F.greatest(*(F.col(c) for c, _ in others)))
    return d.select(
        "doc_id", "n_words", n_base.alias("n_base"),
        F.array_min(places).cast("bigint").alias("first_word"), F.array_max(places).cast("bigint").alias("last_word"),
        join(base_labels).alias("base_labels"), join(base_labels + more).alias("labels"), score.alias("score"),
    )


def _sql() -> str:
    """DuckDB: template words meet the files' words at every offset; a start counts if its mandatory words all stand."""
    quoted = lambda words: ", ".join(f"'{w}'" for w in words)
    values = ", ".join(f"({k}, [{quoted(w)}], '{label}', {a}, {z}, {base})" for k, (w, label, a, z, base) in enumerate(templates()))
    return f"""
WITH t(k, words, label, a, z, base) AS (VALUES {values}),
v AS (SELECT k, label, a, z, base, len(words) AS size, unnest(words) AS x, unnest(range(len(words))) AS j FROM t),
d AS (SELECT row_number() OVER () AS r, doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '') AS w FROM documents),
u AS (SELECT r, unnest(w) AS x, unnest(range(len(w))) AS p FROM d),
s AS (SELECT r, k, label, base, size, p - j AS s, count(*) AS n FROM u JOIN v USING (x)
  GROUP BY r, k, label, base, size, a, z, s HAVING count(*) FILTER (j >= a AND j < z) = z - a),
g AS (SELECT r, count(*) FILTER (base) AS n_base, min(s) FILTER (base) AS lo, max(s) FILTER (base) AS hi, max(n / size) FILTER (NOT base) AS share,
  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base) AS base_labels,
  string_agg(DISTINCT label, ',' ORDER BY label) FILTER (base OR n / size >= {MIN_SHARE}) AS labels FROM s GROUP BY r)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0)::BIGINT AS n_base, lo::BIGINT AS first_word, hi::BIGINT AS last_word,
  coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels,
  (CASE WHEN n_base > 0 THEN 1.0 ELSE coalesce(share, 0.0) END)::DOUBLE AS score
FROM d LEFT JOIN g ON g.r = d.r
"""


SQL = _sql()
