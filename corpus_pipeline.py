"""From documents to piece ids: language, near copies, repeated passages, mixing, pieces.

Every stage reads all rows its predecessor kept. The first four return the columns of
`documents`; the last adds the piece ids.

Defined cases, for every stage: columns beside those of `documents` pass through, whatever their
names; an empty table gives an empty result. Rows of null or empty text go in the first stage
(no language). A later stage that meets one keeps it, except that mixing takes rows without a
word no times, as it takes words; rows without a doc_id are documents of their own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm import language_id, mixing, near_join, piece_sampling, substring_dedup
from bandsample.llm.common import Staged, parquet, scope


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents go that have no letter, or no language with a good share of their words."""
    return language_id.accepted(docs, language_id.train(docs))


def one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by 5-word shingle similarity of 0.8 or more the smallest id stays."""
    return near_join.distinct_documents(docs)


def without_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of 50-word windows that smaller ids have too are cut; documents left without a word go."""
    n = "cut_words"
    while n in {c.lower() for c in docs.columns}:
        n += "_"
    cut = substring_dedup.deduped_text(docs, count=n)
    emptied = (F.col(n) > 0) & (F.trim(F.translate("text", "\t\n\x0b\x0c\r", "     ")) == "")
    changed = F.when(F.col(n) > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))
    return cut.filter(~F.coalesce(emptied, F.lit(False))).withColumn("n_chars", changed).select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of source weights takes them."""
    return mixing.mixed(docs)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with sampled piece ids."""
    return piece_sampling.encode(docs)


STAGES = [
    ("language", known_language),
    ("near copies", one_of_each_class),
    ("repeated passages", without_repeated_passages),
    ("mixing", mixed),
    ("pieces", encoded),
]
#: SQL has no form for the trained language model and the sampled pieces; tests/llm has a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`, each written and read again."""
    docs, before = parquet(spark, sf_dir, "documents"), None
    for name, stage in STAGES[:-1]:
        with scope() as kept:  # what a stage wrote on its way goes when its result is written
            after = Staged(stage(spark, docs, sf_dir), name.replace(" ", "-"))
            kept.append(after)
        if before:
            before.drop()
        docs, before = after.df, after
    return STAGES[-1][1](spark, docs, sf_dir)
