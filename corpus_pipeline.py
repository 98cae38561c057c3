"""From raw documents to token ids: five stages, each over all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandex.llm import linededup, mixing, pieces, quality, shingles
from strandex.llm.common import spared
from strandex.llm.registry import MODEL
from strandex.session import cut, table


def _inside(docs: DataFrame) -> tuple[DataFrame, list[str]]:
    """docs with columns that no stage reads under names of their own, so that none can clash; and the names."""
    names = list(spared(docs.columns, ("doc_id", "text", "source", "n_chars")).values())
    return docs.toDF(*names), names


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the compression classifier rejects go."""
    rows, names = _inside(docs)
    return quality.keep_good(rows, quality.fit_quality(rows, table(spark, sf_dir, "labels"))).toDF(*docs.columns)


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of repeated line runs go, and with them documents that held nothing else."""
    rows, names = _inside(docs)
    out = linededup.drop_repeated_lines(rows)
    kept = out.where((F.col("n_removed") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    return kept.withColumn("n_chars", F.length("text").cast("long")).select(*names).toDF(*docs.columns)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays."""
    return shingles.one_of_each(_inside(docs)[0]).toDF(*docs.columns)


def mix_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each copy that the mix takes, shard after shard, each in the order of `place`; a source's last one is cut to the words that its target leaves."""
    rows, names = _inside(docs)
    out = mixing.draw(mixing.mix(rows))
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*names).toDF(*docs.columns)


def encode_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SentencePiece ids of each text."""
    return pieces.encode_column(docs, MODEL)


STAGES = [
    ("quality_classifier", quality_stage),
    ("line_dedup", line_stage),
    ("ngram_jaccard_join", near_stage),
    ("source_mixing", mix_stage),
    ("sentencepiece_encoding", encode_stage),
]

#: The classifier and the encoder are no SQL: tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are written and read again."""
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = cut(docs, name)
    return docs


QUERIES = {"pipeline": run}
ORACLES = {} if ORACLE_SQL is None else {"pipeline": ORACLE_SQL}
