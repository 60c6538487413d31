"""The corpus pipeline: five stages, each on all that the stage before kept.

A stage is a function of (spark, docs, sf_dir) that returns a DataFrame. ``run`` writes each
result as Parquet and hands what it rereads to the next stage. All but the last stage
return the columns of ``documents``; the last returns packed pieces.

Edge cases, in all stages: columns beyond doc_id and text pass through, whatever their names and types; null and empty
texts are scored like any other, come out of line dedup as empty texts, are near copies of nothing and free of benchmark words, and are packed
as an end id; rows that repeat in doc_id and text count as one for near duplicates and each elsewhere; a null doc_id
is a document like any other; an empty table gives empty results, and one without labels keeps all documents.
"""

from __future__ import annotations

from dpcorpus import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.llm import decontaminate, lines, ngram_join, packing, quality_pu
from dpcorpus.llm.common import Scratch, table


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the classifier rejects (score under 0.3)."""
    model = quality_pu.fit(docs, table(spark, sf_dir, "labels"))
    # the input's columns travel as one, so that none can clash with the score's
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    return quality_pu.score(docs.select(row, "text"), model).where("predicted = 1").select("row.*")


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops lines that at least 10 documents hold; n_chars, where there is one, follows the text."""
    out = lines.drop_common_lines(docs, counts=False)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out


def keep_one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document with the least doc_id of each group that links join."""
    return ngram_join.one_of_each(docs).select(*docs.columns)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents in which a benchmark window occurs."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark")).select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs what is left into sequences of at most 2048 tokens."""
    return packing.pack_documents(docs, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=0, capacity=2048)


STAGES = [
    ("quality_classifier", keep_good_quality),
    ("line_dedup", drop_repeated_lines),
    ("ngram_jaccard_join", keep_one_of_near_duplicates),
    ("benchmark_decontamination", drop_benchmark_leaks),
    ("best_fit_packing", pack_sequences),
]

#: The classifier and the packing have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    work = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = work.save(stage(spark, docs, sf_dir), f"{k}-{name}")
        if k:
            work.drop(f"{k - 1}-{STAGES[k - 1][0]}")
    return docs
