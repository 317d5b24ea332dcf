"""The corpus pipeline: documents through quality rules, line dedup, near-duplicate removal, source mixing and packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes every stage's result as Parquet to the shared folder and
reads it again as the next stage's docs. All stages but the last return the columns of documents, and any further columns that docs have, whatever their
names. An empty table gives an empty one in every stage; texts of any length are used whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from cubeblocks.llm import line_dedup, mixing, ngram_join, packing, quality_rules
from cubeblocks.llm.common import materialise


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rules or a certified cutoff go. A null or empty text fails; a null language is a stratum of its own; repeated rows stay
    or go together."""
    return quality_rules.keep_good(docs, _labels(spark, sf_dir))


def boilerplate_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines on too large a share of their source's documents go. A null text stays null, one that loses all lines becomes empty; a null source is one
    of its own; repeated rows count as documents each."""
    return line_dedup.drop_boilerplate(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one with the smallest id stays, once where its row is repeated. Texts without words are linked with nothing;
    rows with a null id stay."""
    return ngram_join.keep_one(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document's row as often as the mix takes it. Texts without words are never taken; a null source is one of its own; repeated rows are taken
    each; ties of keys fall to the smaller id, then to the text's hash."""
    return mixing.mixed(docs, _labels(spark, sf_dir))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their sequence and offset. A null text is its end token alone; repeated rows are packed each."""
    return packing.pack(docs)


STAGES = [
    ("quality_rules", quality),
    ("line_dedup", boilerplate_lines),
    ("ngram_jaccard_join", near_duplicates),
    ("source_mixing", source_mix),
    ("best_fit_packing", packed),
]

#: Packing has no SQL form; the tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
