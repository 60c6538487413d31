"""Scratch tables, table readers and column helpers that the operators share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space: what separates words and is stripped from lines.
BLANKS = " \t\n\x0b\f\r"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def shared_root(spark: SparkSession) -> str:
    """Folder that the driver and all executors share (``spark.checkpoint.dir``).

    Only where the session names none, as in tests, a local folder is made; executors on other
    machines would not see it, so on a cluster that is an error.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = found.get() if found.isDefined() else None
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="dpcorpus-")
        spark.sparkContext.setCheckpointDir(root)
    return str(root).rstrip("/")


class Scratch:
    """Intermediate tables of one operator call, in the shared folder.

    ``save`` cuts lineage: a lost executor costs a reread, not a recomputation.
    ``drop`` removes tables that nothing reads any more.
    """

    def __init__(self, spark: SparkSession, name: str):
        self.spark = spark
        self.root = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def save(self, df: DataFrame, name: str, partition_by: Iterable[str] = ()) -> DataFrame:
        writer = df.write.mode("overwrite").option("compression", "zstd")
        if keys := list(partition_by):
            writer = writer.partitionBy(*keys)
        writer.parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names:
            self._delete(self.path(name))

    def keep(self, *names: str) -> None:
        """Removes all tables but those named."""
        jvm = self.spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(self.root)
        found = at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).listStatus(at)
        self.drop(*({x.getPath().getName() for x in found} - set(names)))

    def close(self) -> None:
        self._delete(self.root)

    def _delete(self, path: str) -> None:
        jvm = self.spark.sparkContext._jvm
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """Lower-cases A-Z and nothing else."""
    return F.translate(text, UPPER, UPPER.lower())


def crc_of_id(doc_id: Column) -> Column:
    """crc32 of the id written as text; null ids count as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary"))


def pieces(spark: SparkSession) -> int:
    """Number of partitions that this session deals shuffles to."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def only(df: DataFrame, **needed: str) -> DataFrame:
    """Selects the needed columns, cast; columns that are absent become nulls.

    Any further columns, whatever their names, stay out of the operator's way.
    """
    have = set(df.columns)
    return df.select(*[(F.col(f"`{c}`") if c in have else F.lit(None)).cast(t).alias(c) for c, t in needed.items()])


def row_hashes(doc_id: Column, text: Column, a: str = "t1", b: str = "t2") -> dict[str, Column]:
    """Two hashes that stand for a row's id and whole text; rows equal in both share them."""
    text = F.coalesce(text, F.lit(""))
    return {a: F.xxhash64(doc_id, doc_id.isNull(), text), b: F.xxhash64(F.lit("row"), text, doc_id)}


def broadcast_if_small(df: DataFrame, rows: int, limit: int) -> DataFrame:
    """Broadcast hint for a table whose counted rows are within the limit, else none."""
    return F.broadcast(df) if rows <= limit else df


def neighbour_pairs(words: Column) -> Column:
    """Hash of each word and the next. No lambda refers to an array outside it, so the
    cost stays linear even where the optimizer repeats the expression for ``words``."""
    n = F.greatest(F.size(words) - 1, F.lit(0))
    return F.zip_with(F.slice(words, F.lit(1), n), F.slice(words, F.lit(2), n), lambda a, b: F.xxhash64(a, b))
