"""Corpus pipeline: toxicity, line dedup, SimHash near-dedup, decontamination, packing.

Each stage works on all rows that the stage before it kept and has its own
effect on them; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from anonclust.llm import decontam, linededup, packing, simhash, toxicity
from anonclust.llm.base import table, write

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scoring at or over the threshold go.  The model is fitted on the labelled rows of ``docs``."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"), held_out=False)
    return toxicity.reject(docs.select(*COLUMNS), model)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated lines go; a document that keeps no line stays with an empty text; n_chars follows the text."""
    kept = linededup.with_kept(docs.select(*COLUMNS))
    changed = F.col("__n_dropped") > 0
    return kept.select("doc_id", F.col("__kept").alias("text"), "lang", "source", F.when(changed, F.char_length("__kept").cast("bigint")).otherwise(F.col("n_chars")).alias("n_chars"))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each SimHash component the document of the smallest id stays."""
    return simhash.keep_representatives(docs.select(*COLUMNS))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with at least one word in twenty inside benchmark windows go."""
    return decontam.remove(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the remaining documents, placed into sequences."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("packing", pack),
]

#: a fitted classifier and a packing plan have no SQL form
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written and read again."""
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = write(docs, name).read()
    return docs
