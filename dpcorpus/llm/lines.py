"""Line dedup with levelled sorted runs [native].

A ``LineRuns`` store keeps the line keys seen so far as sorted runs in levels: tables that are
bucketed and sorted by the key, with the number of documents at the key's first sighting. Each batch
is merge-anti-joined with the runs: what no run holds becomes a run of its own, and what some run
holds already is noted with its count. When a level holds ``fanout`` runs they are merged
into one run of the next level, so a key is rewritten a logarithmic number of times. Runs are never shuffled
or sorted again: joins and merges read them bucket by bucket, in order.

``dedup_batch`` keeps first sights only. ``drop_common_lines``, and so the query and the
pipeline, need counts: a key's documents are those at its first sighting and those noted later.

A line's key is the line stripped of ASCII white space at both ends with A-Z
lower-cased. It is carried as a pair of 64-bit hashes.

Edge cases: a null or empty text is one empty line, an empty line has no key and
always stays; a repeated row counts as one document where the doc_id and the text
agree, and each copy gets its own output row; an empty table gives an empty result;
columns beyond ``doc_id`` and ``text`` are passed through untouched, but for columns named n_lines or n_dropped,
which the counts replace (unless ``counts`` is off).
"""

from __future__ import annotations

import contextlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dpcorpus.llm.common import BLANKS, Scratch, ascii_lower, only, pieces, row_hashes

KEY = ["k1", "k2"]


def line_key(line: Column) -> Column:
    return F.trim(line, F.lit(BLANKS))


def key_hashes(key: Column) -> tuple[Column, Column]:
    return F.xxhash64(key).alias("k1"), F.xxhash64(F.lit("line"), key).alias("k2")


ROWS = "k1 bigint, k2 bigint, n_docs bigint"


@contextlib.contextmanager
def _ordered_runs(spark: SparkSession):
    """Plans made inside read a bucket of one sorted file as sorted."""
    name = "spark.sql.legacy.bucketedTableScan.outputOrdering"
    before = spark.conf.get(name, "false")
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before)


class LineRuns:
    """Levelled sorted runs of (k1, k2, n_docs); no key is in two of them.

    As many buckets as the session deals shuffles to when the store is made.
    """

    def __init__(self, spark: SparkSession, fanout: int = 4, name: str = "line-runs"):
        self.spark, self.fanout, self.buckets = spark, fanout, pieces(spark)
        self.scratch = Scratch(spark, name)
        self.prefix = "line_runs_" + self.scratch.root.rpartition("-")[2]
        self.levels: list[list[str]] = [[]]
        self.again: list[str] = []
        self._made = 0

    def _write(self, df: DataFrame) -> str:
        """A bucketed and sorted table in the shared folder; rows have been dealt by key already."""
        self._made += 1
        name = f"{self.prefix}_{self._made}"
        writer = df.select(*KEY, "n_docs").write.format("parquet").option("path", self.scratch.path(name)).option("compression", "zstd")
        writer.bucketBy(self.buckets, *KEY).sortBy(*KEY).saveAsTable(name)
        return name

    def _drop(self, *names: str) -> None:
        for name in names:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        self.scratch.drop(*names)

    def runs(self) -> list[str]:
        return [x for level in self.levels for x in level]

    def unseen(self, keys: DataFrame) -> DataFrame:
        """Rows of ``keys`` that no run holds: one merge anti-join for each run."""
        for x in self.runs():
            keys = keys.join(self.spark.table(x).hint("merge"), KEY, "left_anti")
        return keys

    def add(self, keys: DataFrame) -> str:
        """Adds a batch of (k1, k2, n_docs), keys may repeat; returns the run of those that are new."""
        with _ordered_runs(self.spark):
            if not self.runs():
                new = self._write(keys.groupBy(*KEY).agg(F.sum("n_docs").alias("n_docs")))
            else:
                batch = self._write(keys.groupBy(*KEY).agg(F.sum("n_docs").alias("n_docs")))
                new = self._write(self.unseen(self.spark.table(batch)))
                self.again.append(self._write(self.spark.table(batch).join(self.spark.table(new).hint("merge"), KEY, "left_anti")))
                self._drop(batch)
            self.levels[0].append(new)
        return new

    def compact(self) -> None:
        """Merges the runs of each level that is full."""
        level = 0
        while level < len(self.levels) and len(self.levels[level]) >= self.fanout:
            full, self.levels[level] = self.levels[level], []
            with _ordered_runs(self.spark):
                merged = self._write(self._merged(full))
            if level + 1 == len(self.levels):
                self.levels.append([])
            self.levels[level + 1].append(merged)
            self._drop(*full)
            level += 1

    def _merged(self, names: list[str]) -> DataFrame:
        """One merge over runs that share no key."""
        df = self.spark.table(names[0])
        for x in names[1:]:
            n = F.coalesce("n_docs", "n_other").alias("n_docs")
            df = df.join(self.spark.table(x).withColumnRenamed("n_docs", "n_other").hint("merge"), KEY, "full").select(*KEY, n)
        return df

    def common(self, min_docs: int, work: Scratch, name: str) -> DataFrame:
        """The keys of at least ``min_docs`` documents, as a table: at the first sighting and later."""
        found = []
        later = self.spark.read.schema(ROWS).parquet(*[self.scratch.path(x) for x in self.again]) if self.again else None
        with _ordered_runs(self.spark):
            for i, x in enumerate(self.runs()):  # run by run: each is read in order, and only the later counts are dealt
                rows, n = self.spark.table(x), F.col("n_docs")
                if later is not None:
                    sums = later.groupBy(*KEY).agg(F.sum("n_docs").alias("n_later"))
                    rows, n = rows.join(sums.hint("merge"), KEY, "left"), n + F.coalesce("n_later", F.lit(0))
                work.save(rows.where(n >= min_docs).select(*KEY), f"{name}/{i}")
                found.append(work.path(f"{name}/{i}"))
        return self.spark.read.schema("k1 bigint, k2 bigint").parquet(*found)

    def dedup_batch(self, lines: DataFrame) -> DataFrame:
        """First sightings among rows that carry k1 and k2: one row for each key that no batch before held."""
        lines = self.scratch.save(lines, f"lines-{self._made}")
        new = self.add(lines.select(*KEY, F.lit(1).cast("bigint").alias("n_docs")))
        kept = lines.dropDuplicates(KEY).join(self.spark.table(new).select(*KEY), KEY, "left_semi")
        kept = self.scratch.save(kept, f"first-{self._made}")
        self.compact()
        return kept

    def close(self) -> None:
        self._drop(*[f"{self.prefix}_{i + 1}" for i in range(self._made)])
        self.scratch.close()


def drop_common_lines(docs: DataFrame, min_docs: int = 10, min_chars: int = 1, batches: int = 4, fanout: int = 3, counts: bool = True) -> DataFrame:
    """Drops each line whose key occurs in at least ``min_docs`` documents.

    Returns the input's columns with ``text`` replaced by the lines that stay, joined
    by a newline, and with ``counts`` ``n_lines`` and ``n_dropped``. The documents' lines enter the
    runs in ``batches`` parts by a hash of the line's document.

    Text is shuffled once, to meet its line flags; all else that moves is hashes.
    """
    spark = docs.sparkSession
    work = Scratch(spark, "line-dedup")
    src = only(docs, doc_id="bigint", text="string")
    src = src.withColumns(row_hashes(F.col("doc_id"), F.col("text")))
    low = src.select("t1", "t2", F.split(ascii_lower(F.coalesce("text", F.lit(""))), "\n", -1).alias("lines"))
    at = low.select("t1", "t2", F.posexplode("lines").alias("pos", "line")).withColumn("key", line_key(F.col("line")))
    at = at.where(F.char_length("key") >= min_chars).select("t1", "t2", "pos", *key_hashes(F.col("key")))
    at = at.withColumn("batch", F.pmod("t1", F.lit(batches)).cast("int"))
    at = work.save(at, "lines", ["batch"])

    runs = LineRuns(spark, fanout)
    for b in range(batches):
        part = at.where(F.col("batch") == b).select("t1", "t2", *KEY).distinct()
        runs.add(part.select(*KEY, F.lit(1).cast("bigint").alias("n_docs")))
        runs.compact()
    # a table of its own: a join straight on the sums would keep each key's lines in one task
    common = runs.common(min_docs, work, "common")
    # the lines that go, by document: a sorted list of positions
    goes = at.join(common, KEY, "left_semi").select("t1", "t2", "pos").distinct()
    flags = goes.groupBy("t1", "t2").agg(F.array_sort(F.collect_list("pos")).alias("gone"))
    flags = work.save(flags, "flags")
    work.drop("lines", "common")
    runs.close()

    # the input's columns travel as one struct, so that none can clash with the operator's own
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), *[x.alias(c) for c, x in row_hashes(_id(docs), F.col("text").cast("string")).items()])
    whole = whole.withColumn("text", F.coalesce(F.col("row.text").cast("string"), F.lit("")))
    # Each kept stretch lies between two neighbouring dropped positions: linear in the lines.
    # The arrays are columns of their own, else each lambda call would build them again.
    out = whole.join(flags, ["t1", "t2"], "left").withColumn("lines", F.split("text", "\n", -1))
    n = F.size("lines")
    out = out.withColumn("edges", F.concat(F.array(F.lit(-1)), F.coalesce("gone", F.array().cast("array<int>")), F.array(n)))
    edges = F.col("edges")
    stretches = F.transform(
        F.sequence(F.lit(0), F.size(edges) - 2),
        lambda i: F.slice(F.col("lines"), edges[i] + 2, edges[i + 1] - edges[i] - 1),
    )
    kept = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.array_join(F.flatten(stretches), "\n"))
    out = out.select("row", kept.alias("text"), n.cast("bigint").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("bigint").alias("n_dropped"))
    own = ["n_lines", "n_dropped"] if counts else []
    return out.select(*[F.col("text") if c == "text" else F.col(f"row.`{c}`") for c in docs.columns if c not in own], *own)


def _id(docs: DataFrame) -> Column:
    return F.col("doc_id").cast("bigint")
