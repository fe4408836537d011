"""The corpus pipeline: quality rules, near-duplicates, repeated passages, benchmark passages, mixing.

A stage takes (spark, docs, sf_dir) and returns a DataFrame; it is written and read again before the next one.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from veil.llm import decontaminate, jaccard, mixing, quality, substring
from veil.llm.common import Scratch, read


def quality_rules(spark, docs, sf_dir):
    """Failed lines are cut; documents that the rules reject go."""
    return quality.cleaned(docs)


def near_duplicates(spark, docs, sf_dir):
    """One row of each class of similar texts stays: the smallest doc_id, then the smallest hash of its text. Null ids come last.

    Five words and a similarity of 0.8: SimHash links with pivot tables first, then what their radius can't reach.
    """
    classes = jaccard.near_duplicates(docs, Scratch(spark, "pipeline-near"))
    first = classes.groupBy("root").agg(F.min("least").alias("least")).select("least.doc_id", "least.hash").alias("first")
    d = docs.withColumn("veil_hash", F.xxhash64("text")).alias("d")
    same = F.col("d.doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("d.veil_hash") == F.col("first.hash"))
    return d.join(first, same, "left_semi").dropDuplicates(["doc_id", "veil_hash"]).select(*docs.columns)


def repeated_passages(spark, docs, sf_dir):
    """Words in repeated windows go from the texts; documents stay."""
    d = substring.substring_dedup(docs, spans=None)
    return d.withColumn("n_chars", F.length("text").cast("bigint")).select(*docs.columns)


def benchmark_passages(spark, docs, sf_dir):
    """Documents that hold a window of a benchmark item go."""
    return decontaminate.clean(docs, read(spark, sf_dir, "benchmark"), Scratch(spark, "pipeline-benchmark"))


def target_weights(spark, docs, sf_dir):
    """Each document's rate, and the copies to take of it: the rate rounded up or down by a hash of its id."""
    d = mixing.mix(docs, read(spark, sf_dir, "labels"), Scratch(spark, "pipeline-mixing"))
    chance = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    return d.withColumn("copies", (F.floor("rate") + (chance < F.col("rate") - F.floor("rate")).cast("int")).cast("bigint"))


STAGES = [
    ("quality rules", quality_rules),
    ("SimHash near-dedup", near_duplicates),
    ("substring dedup", repeated_passages),
    ("benchmark decontamination", benchmark_passages),
    ("mixing to target weights", target_weights),
]

#: Similar shingle sets and the classifier can't be expressed; tests/llm holds the pipeline against brute force
ORACLE_SQL = None


def run(spark, sf_dir):
    scratch = Scratch(spark, "pipeline")
    docs = read(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = scratch.keep(stage(spark, docs, sf_dir), f"stage{k}")
    return docs
