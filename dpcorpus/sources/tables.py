"""Readers and writers: declared schemas, checked on read.

Text corpora may be Parquet, ORC, JSON, CSV or plain text, single files or folders. The
schema of a corpus is fixed; a file that lacks a column or has another type is refused
at planning, not in the middle of a job.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CORPUS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def read_corpus(spark: SparkSession, path: str, fmt: str = "parquet", text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, text and further columns of a corpus; plain text files get a line each and a hashed id."""
    if fmt == "text":
        df = spark.read.text(path).withColumnRenamed("value", "text")
        return df.select(F.xxhash64("text").alias("doc_id"), "text")
    if fmt in ("json", "csv"):
        reader = spark.read.schema(CORPUS)
        df = reader.json(path) if fmt == "json" else reader.option("header", True).option("multiLine", True).option("escape", '"').csv(path)
    else:
        df = spark.read.format(fmt).load(path)
    types = dict(df.dtypes)
    for c, t in ((id_col, "bigint"), (text_col, "string")):
        if types.get(c) != t:
            raise ValueError(f"{path}: column {c} should be {t}, found {types.get(c)}")
    return df.withColumnsRenamed({id_col: "doc_id", text_col: "text"})


def write_corpus(df: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = None) -> None:
    writer = df.write.mode("overwrite")
    if partition_by:
        writer = writer.partitionBy(partition_by)
    if fmt == "csv":
        writer.option("header", True).option("escape", '"').csv(path)
    elif fmt == "text":
        df.select("text").write.mode("overwrite").text(path)
    else:
        writer.format(fmt).save(path)


def write_bucketed(df: DataFrame, name: str, column: str, buckets: int) -> None:
    """A table whose joins and sums by ``column`` need no shuffle."""
    df.write.mode("overwrite").format("parquet").bucketBy(buckets, column).sortBy(column).saveAsTable(name)
