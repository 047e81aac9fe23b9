"""From raw documents to encoded training documents, stage by stage.

Each stage takes what the one before kept; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

from rankprobe import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from rankprobe.llm.decontaminate import without_benchmark
from rankprobe.llm.lines import without_repeated_lines
from rankprobe.llm.neardup import without_near_duplicates
from rankprobe.llm.pieces import encoded_sizes
from rankprobe.llm.quality import good_documents
from rankprobe.session import materialise


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier rejects go; a null text is judged as an empty one, by row."""
    return good_documents(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that an earlier line equals, or is within one edit of, go from the texts; no document goes.

    Blank lines, null and empty texts stay as they are; ties of lines go to the earlier document.
    """
    return without_repeated_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near-duplicate texts the row with the least doc_id stays, null last.

    Repeated rows are one group; null, empty and blank texts are no duplicates and stay.
    """
    return without_near_duplicates(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark passage go; null and empty texts hold none."""
    return without_benchmark(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document's number of words and pieces, a digest of its ids, and whether they decode to it.

    A null or empty text has no words; null and repeated ids stay rows of their own.
    """
    return encoded_sizes(docs, _tokenizer_assets.path("piece_bpe_32k.model"))


STAGES = [("quality", quality), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("encoding", encoding)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


#: No SQL can express a trained network, similarity sketches, alignment or the lattice.
ORACLE_SQL = None
