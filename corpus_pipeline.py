"""A training corpus in five stages: quality rules, near-duplicates, personal data, mixture, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame: documents in their own columns, but for the last, which
returns packed pieces. Between stages the documents are written and read again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dagprobe.llm import line_rules, mixture, neardup, packing, pii
from dagprobe.llm.common import materialise, row_key, ship_by_value, table

ship_by_value()


def _as_documents(rows: DataFrame, row: str, text: Column, docs: DataFrame) -> DataFrame:
    """The columns of documents from a struct of them, with another text, and n_chars (where there is one) as that text has."""
    put = {"text": text}
    if "n_chars" in docs.columns:
        put["n_chars"] = F.length(text).cast(docs.schema["n_chars"].dataType)
    return rows.select(*[put.get(c, F.col(row)[c]).alias(c) for c in docs.columns])


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; the others lose the lines that are over the limits."""
    kept = line_rules.judged(docs).where("kept")
    return _as_documents(kept, "q_doc", F.col("cleaned"), docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-copies stays, the one of the smallest doc_id (null is the largest); repeated rows count once."""
    groups = materialise(neardup.near_duplicates(docs.select(row_key().alias("doc_id"), "text")).select(F.col("doc_id").alias("of_row"), F.col("component_id").alias("component")).distinct(), "groups")
    ids = docs.select(row_key().alias("row"), F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), row_key().alias("row")).alias("place"))
    kept = ids.join(groups, F.col("row") == F.col("of_row")).groupBy("component").agg(F.min("place").alias("first")).select(F.col("first.row").alias("kept_row"))
    kept = materialise(kept, "kept")
    rows = docs.select(row_key().alias("row"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"))
    return rows.join(kept, F.col("row") == F.col("kept_row"), "left_semi").dropDuplicates(["row"]).select(*[F.col("doc")[c].alias(c) for c in docs.columns])


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Spans of personal data become the name of their kind."""
    told = pii.redacted(docs)
    return _as_documents(told.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc")), "doc", F.col("doc")["text"], docs)


def mixture_of_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document comes as often as the mix takes it."""
    return mixture.mixed_rows(docs)


def packing_of_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences."""
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("near_duplicates", near_duplicates),
    ("personal_data", personal_data),
    ("mixture", mixture_of_sources),
    ("packing", packing_of_tokens),
]

#: Minima of permutations, random rounding and token ids have no SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
