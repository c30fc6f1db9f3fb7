"""The training-data pipeline: quality, near duplicates, repeated passages, benchmark leaks, pieces.

Each stage takes (spark, docs, sf_dir), works on all rows that the stage before it kept and returns a
DataFrame with the columns of documents (the last one adds `pieces`). An empty table passes through.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cadence.llm import common, decontaminate, jaccard, pieces, quality, suffix_dedup
from cadence.llm.queries import tokenizer_path

#: The stages sample segmentations, sort suffixes and fit a model, so they are tested against brute force instead.
ORACLE_SQL = None


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    return quality.keep_good(docs, common.table(spark, sf_dir, "labels"))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document of the least id stays."""
    return jaccard.keep_one(docs)


def first_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of passages are cut out of the texts; n_chars follows."""
    return suffix_dedup.deduplicated(docs).withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def no_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a passage of the benchmark go."""
    return decontaminate.clean(docs, common.table(spark, sf_dir, "benchmark"))


def as_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with their sampled pieces; text is what these decode to, and a text that does not come back is an error."""
    model = tokenizer_path("piece_bpe_32k.model")
    both = pieces.encode(docs, model, decoded_col="decoded")  # one worker does both
    back = F.when(F.col("decoded").eqNullSafe(F.col("text")), F.col("decoded")).otherwise(F.raise_error(F.lit("the pieces do not decode to the text")))
    return both.withColumn("text", back).select(*docs.columns, "pieces")


STAGES = [
    ("quality classifier", good_quality),
    ("n-gram Jaccard join", one_of_each),
    ("suffix-array dedup", first_passages),
    ("benchmark decontamination", no_leaks),
    ("SentencePiece encoding and decoding", as_pieces),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; each stage is written as Parquet and read again for the next."""
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.stored(stage(spark, docs, sf_dir), f"pipeline-{name.split()[0]}")
    return STAGES[-1][1](spark, docs, sf_dir)
