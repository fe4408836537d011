"""Quality rules, line first: lines that fail are cut, documents that lose too much go. DataFrame functions only.

A line fails on
- symbols: as many of ``#*$%&|<>`` as it has words,
- shouting: three words or more, and an exclamation or question mark for every other word,
- punctuation: 80 words or more without a single mark,
- navigation: two separators or more with no more than four words for each,
- boilerplate: 40 words or fewer with a phrase that sites put on every page,
- repetition: it equals an earlier line of the text.

A document goes if a base rule fails (fewer than ``MIN_WORDS`` words; over 30 % of its words in 8-word windows that come
again), or if its kept lines hold less than ``KEEP`` of its word characters.

Nulls and texts without words: no words, base_failed, not kept. Rows are judged one by one, so repeated rows get equal
results; an empty table gives an empty result. Other columns are never read, whatever their names.
Windows are compared by 64-bit hashes within one text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from veil.llm.common import words_of

MIN_WORDS = 20
REPEAT_PERCENT = 30
KEEP = 0.5
SYMBOLS = r"[#*$%&|<>]"

#: fixed values: phrases of site furniture
BOILERPLATE = (
    "all rights reserved", "terms of use", "terms of service", "privacy policy", "cookie policy", "use of cookies",
    "uses cookies", "accept cookies", "enable javascript", "javascript is disabled", "click here", "read more",
    "sign up", "log in", "subscribe to our", "newsletter", "share this", "follow us", "back to top", "skip to content",
    "lorem ipsum", "powered by",
)


def line_fails(line: Column, n: Column) -> Column:
    """n: the line's words."""
    return (
        (F.regexp_count(line, F.lit(SYMBOLS)) >= n)
        | ((n >= 3) & (2 * F.regexp_count(line, F.lit("[!?]+")) >= n))
        | ((n >= 80) & ~line.rlike(r"[.,;:!?…。]"))
        | (F.regexp_count(line, F.lit(r"[|»›·•]")) * 4 >= F.greatest(n, F.lit(8)))
        | ((n <= 40) & line.rlike("(?i)" + "|".join(BOILERPLATE)))
    )


def paired(name: str, by: int) -> Column:
    """From hashes of i-grams at each place those of (i + by)-grams. Arrays of by places or fewer become empty."""
    n = F.greatest(F.size(name) - by, F.lit(0))
    return F.zip_with(F.slice(name, F.lit(1), n), F.slice(name, F.lit(1 + by), n), lambda x, y: F.xxhash64(x, y))


def covered(starts: Column, width: int) -> Column:
    """Positions in the union of [s, s + width) over ascending starts."""
    return F.aggregate(
        starts,
        F.struct(F.lit(-width).alias("last"), F.lit(0).cast("bigint").alias("n")),
        lambda acc, s: F.struct(s.alias("last"), (acc["n"] + F.least(F.lit(width), s - acc["last"])).cast("bigint").alias("n")),
        lambda acc: acc["n"],
    )


def quality(docs: DataFrame) -> DataFrame:
    """doc_id, the base counts, base_failed, kept_share (of word characters), kept and text_clean (failed lines cut)."""
    return judged(docs.select("doc_id", "text"))


def cleaned(docs: DataFrame) -> DataFrame:
    """The kept documents with their columns, failed lines cut from their texts and n_chars, if there is one, set anew."""
    d = judged(docs.select("doc_id", "text", F.struct(*(c for c in docs.columns if c != "text")).alias("given")))
    # Always true, but not deterministic: else the optimizer writes all that is above into the filter, over and over.
    d = d.withColumn("kept", F.col("kept") & (F.monotonically_increasing_id() >= 0)).where("kept")
    new = {"text": F.col("text_clean"), "n_chars": F.length("text_clean").cast(dict(docs.dtypes).get("n_chars", "bigint"))}
    return d.select(*(new[c].alias(c) if c in new else F.col("given")[c].alias(c) for c in docs.columns))


def judged(docs: DataFrame) -> DataFrame:
    """What quality() returns, from (doc_id, text) or (doc_id, text, given), which passes through."""
    given = docs.columns[2:]
    d = docs.select("doc_id", "text", *given)
    d = d.select("doc_id", "text", *given, words_of(F.col("text")).alias("w"), F.split(F.coalesce("text", F.lit("")), "\n").alias("lines"))
    d = d.select(
        "doc_id", "text", *given,
        F.size("w").cast("bigint").alias("n_words"),
        F.length(F.array_join("w", "")).cast("bigint").alias("word_chars"),
        F.regexp_count(F.coalesce("text", F.lit("")), F.lit(SYMBOLS)).cast("bigint").alias("n_symbols"),
        F.transform("w", lambda x: F.xxhash64(x)).alias("h"),
        F.filter("lines", lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("full"),
    )
    for by in (1, 2, 4):  # a column each: within one expression each level would compute the last one again
        d = d.withColumn("h", paired("h", by))
    d = d.withColumn("again", F.size("h") > F.size(F.array_distinct("h")))
    d = d.withColumn("sorted", F.when(F.col("again"), F.sort_array(F.transform("h", lambda x, i: F.struct(x.alias("h"), i.alias("i"))))))
    near = lambda x, i: (F.get("sorted", i - 1)["h"].eqNullSafe(x["h"])) | (F.get("sorted", i + 1)["h"].eqNullSafe(x["h"]))
    starts = F.sort_array(F.transform(F.filter("sorted", near), lambda x: x["i"]))
    # A later copy of a line: equal to one that array_distinct has kept already. Only texts that have any pay for it.
    d = d.withColumn("n_dup_lines", (F.size("full") - F.size(F.array_distinct("full"))).cast("bigint"))
    d = d.withColumn("n_repeat_words", F.when(F.col("again"), covered(starts, 8)).otherwise(F.lit(0)).cast("bigint"))
    first = F.when(F.col("n_dup_lines") > 0, F.array_distinct("full")).otherwise(F.col("full"))
    counted = F.transform(first, lambda x: F.struct(x.alias("s"), F.size(words_of(x)).alias("n")))
    d = d.withColumn("good", F.transform(F.filter(counted, lambda x: ~line_fails(x["s"], x["n"])), lambda x: x["s"]))
    left = F.length(F.array_join(F.flatten(F.transform("good", words_of)), ""))
    d = d.withColumn("text_clean", F.when(F.col("text").isNotNull(), F.array_join("good", "\n")))
    d = d.withColumn("kept_share", F.when(F.col("word_chars") > 0, left / F.col("word_chars")).otherwise(F.lit(0.0)))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEAT_PERCENT * F.col("n_words"))
    d = d.withColumn("base_failed", failed)
    return d.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & (F.col("kept_share") >= KEEP)).alias("kept"), "kept_share", "text_clean", *given,
    )


def quality_query(docs: DataFrame) -> DataFrame:
    return quality(docs).drop("text_clean", "kept_share")


#: DuckDB: the whole of op7, line rules included
SQL = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, list_filter(regexp_split_to_array(t, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w,
  list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS f FROM d),
u AS (SELECT doc_id, unnest(w) AS x, unnest(range(1, len(w) + 1)) AS i FROM w),
q AS (SELECT doc_id, i, concat_ws(' ', x, LEADS) AS s, lead(i, 7) OVER o AS e FROM u WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
g AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, hash(s), s) AS c FROM q WHERE e IS NOT NULL),
r AS (SELECT doc_id, count(DISTINCT k) AS n FROM (SELECT doc_id, unnest(range(i, i + 8)) AS k FROM g WHERE c > 1) GROUP BY 1),
c AS (SELECT w.doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
  length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
  (len(f) - len(list_distinct(f)))::BIGINT AS n_dup_lines, coalesce(r.n, 0)::BIGINT AS n_repeat_words,
  list_filter(list_distinct(f), lambda x: NOT (
    length(regexp_replace(x, '[^#*$%&|<>]', '', 'g')) >= len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> ''))
    OR (len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '')) >= 3
      AND 2 * len(regexp_extract_all(x, '[!?]+')) >= len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '')))
    OR (len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '')) >= 80 AND NOT regexp_matches(x, '[.,;:!?\x{2026}\x{3002}]'))
    OR 4 * length(regexp_replace(x, '[^|\x{bb}\x{203a}\x{b7}\x{2022}]', '', 'g'))
      >= greatest(8, len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '')))
    OR (len(list_filter(regexp_split_to_array(x, '[\x20\x09-\x0D]+'), lambda y: y <> '')) <= 40 AND regexp_matches(x, '(?i)PHRASES')))) AS good
  FROM w LEFT JOIN r ON r.doc_id = w.doc_id),
b AS (SELECT *, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  length(regexp_replace(array_to_string(good, ''), '[\x20\x09-\x0D]', '', 'g')) AS left_chars FROM c)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  (NOT base_failed AND left_chars >= 0.5 * word_chars) AS kept FROM b
""".replace("PHRASES", "|".join(BOILERPLATE)).replace("LEADS", ", ".join(f"lead(x, {i}) OVER o" for i in range(1, 8)))
