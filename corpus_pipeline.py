"""Cleaning of a training corpus, stage by stage, from documents to packed sequences.

Each stage takes the whole of what the one before it kept, as reread from Parquet, and its
decisions take effect: toxic documents go, boilerplate lines are cut from texts, one
document of each group of near copies stays, contaminated documents go, and the rest is packed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kshell.llm import common, decontamination, jaccard_join, line_dedup, packing, toxicity


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity is below 0.7; fitted on the labelled ones among them."""
    model = toxicity.train(docs, common.table(spark, sf_dir, "labels"))
    return toxicity.drop_toxic(docs, model, 0.7)


def drop_boilerplate_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that stand on over a tenth of their source's documents, and on three."""
    return line_dedup.drop_boilerplate(docs, host="source", ratio=line_dedup.RATIO, min_pages=line_dedup.MIN_PAGES, chars="n_chars")


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies: four fifths of the five-word shingles of both."""
    return jaccard_join.keep_one(docs, k=5, t=(80, 100))


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a ten-word passage of a benchmark item."""
    return decontamination.drop_contaminated(docs, common.table(spark, sf_dir, "benchmark"), window=10)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the documents in sequences of at most 4096 tokens."""
    return packing.pack_documents(docs, "word_bpe_49k.json", end_id=2, window=4096)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_boilerplate_lines),
    ("n-gram Jaccard join", drop_near_copies),
    ("benchmark decontamination", drop_contaminated),
    ("packing", pack),
]

#: The first and the last stage are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        docs = out if name == STAGES[-1][0] else common.stored(out, name.replace(" ", "-"))
    return docs
