"""A corpus pipeline of five operators: toxicity, near-duplicates, repeated passages, mixture of quality, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows of docs; all but the last return rows of documents' columns, and
keep further columns, whatever they are called. An empty table stays empty through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from hotregion.llm import mixing, near_dedup, packing, substring_dedup, toxicity
from hotregion.llm.shared import Staged


def _labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/labels.parquet")


def remove_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the factorization machine rejects go. Null, empty and wordless texts have the intercept's score; rows are judged each."""
    return toxicity.without_toxic(docs, toxicity.train_split(docs, _labels(spark, sf_dir)))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked at a similarity of 0.8 or more, that with the smallest doc_id stays.

    Texts without words and rows without doc_id stay; rows with the same doc_id and text count once; of different texts under
    one doc_id none vanishes unless all are copies.
    """
    return near_dedup.one_of_each(docs, threshold=80)


def cut_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of passages that stand earlier go; n_chars follows the text. Rows without doc_id neither cut nor are cut."""
    return substring_dedup.cut_texts(docs, length="n_chars")


def mix_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of the low-quality domain are thinned until it has its weight; those of the other stay.

    The budget is 1.05 times what the high domain allows, on purpose out of its reach, so that its documents have rate 1.
    Rows without words keep their posterior's rate; rows without doc_id have one chance in common; without labels all stay.
    """
    return mixing.repeated_to_targets(docs, _labels(spark, sf_dir), mixing.quality(), mixing.WEIGHTS, most=1.0, slack=1.05, whole="1")


def pack_windows(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token ids in windows of 1024; a null text has its end id alone."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", remove_toxic),
    ("near_dedup", one_of_each_group),
    ("substring_dedup", cut_repeated_passages),
    ("mixing", mix_quality),
    ("packing", pack_windows),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each one's rows written to the shared folder before the next begins."""
    staged = Staged(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = staged.write(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
