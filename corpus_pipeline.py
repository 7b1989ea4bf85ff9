"""Documents through quality rules, language identification, near-duplicate removal and packing.

Each stage is (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame
that is written as Parquet and read again as the next one's docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.llm import language_id, line_quality, packing, prefix_tree_join
from tilecurve.llm.common import crc_mod, final, table, written

#: Of a text's n-grams, those the winning language holds; the number of languages has no part in it.
LEAST_SCORE = 0.3


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts that fail the base rules or lose most of their words; frequent lines go from the others."""
    return line_quality.cleaned(docs)


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops texts without a language or with an uncertain one; lang becomes the predicted one.

    Learns from the documents it is given, without those of the held-out part.
    """
    model = language_id.learn(docs.where(crc_mod("doc_id", 5) != 0).select("doc_id", "text", "lang"))
    names = tuple(next(n for n in (f"{base}{'_' * k}" for k in range(99)) if n not in docs.columns) for base in ("lang_pred", "score", "lang_share"))
    found = language_id.identify(docs, model, names)
    sure = found.where((F.col(names[0]) != language_id.UNKNOWN) & (F.col(names[2]) >= LEAST_SCORE))
    return sure.select(*[F.col(names[0]).alias("lang") if c == "lang" else F.col(c) for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the smallest doc_id of every group linked at 80 % of five-word shingles."""
    return prefix_tree_join.one_of_each(docs, width=5, percent=80)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Length buckets and batches: doc_id, n_tokens, bucket, boundary, batch, slot, padding."""
    return packing.pack(packing.token_lengths(docs))


STAGES = [("quality_rules", quality_rules), ("language", language), ("near_duplicates", near_duplicates), ("packed", packed)]

#: The stages learn a classifier and join by similarity over each other's results; the tests
#: hold the pipeline against a brute-force version instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every stage's result is written; what it rested on is then deleted."""
    docs = table(spark, sf_dir, "documents")
    mark = written()
    for name, stage in STAGES[:-1]:
        docs = final(stage(spark, docs, sf_dir), name, mark)
    return STAGES[-1][1](spark, docs, sf_dir)


QUERIES = {"pipeline": run}
