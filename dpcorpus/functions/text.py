"""Words and word tuples as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = r"[\p{L}\p{N}]+"


def split_words(text: Column, lower: bool = True, pattern: str = WORD) -> Column:
    """Runs of letters and digits; null texts have none."""
    text = F.coalesce(text, F.lit(""))
    return F.regexp_extract_all(F.lower(text) if lower else text, F.lit(pattern), F.lit(0))


def strip_html(html: Column) -> Column:
    """Text of a page: scripts and styles go first, then tags, then a few entities."""
    out = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    for entity, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        out = F.replace(out, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(out, r"\s+", " "))


def build_examples(df: DataFrame, text_col: str = "text", id_col: str = "doc_id", tuple_words: int = 256, mode: str = "per_document", tail: str = "keep", keep: tuple[str, ...] = ()) -> DataFrame:
    """Cuts texts to tuples of ``tuple_words`` words: example_id, id, chunk_no, words.

    ``per_document`` needs no shuffle. ``concatenated`` treats the corpus as one sequence of
    words in id order: documents' word counts are summed by ranges of ids (a running sum inside
    each range, and the ranges' totals on the driver), so no task sees more than one range.
    ``tail`` says what becomes of a last, shorter tuple: ``keep`` or ``drop``. Merging it
    into the tuple before would break the bound on a tuple's words, so it is refused. Tuples of a document
    carry its columns named in ``keep``.
    """
    if tail not in ("keep", "drop"):
        raise ValueError("a tuple may not hold more than tuple_words words: tail is 'keep' or 'drop'")
    if keep and mode != "per_document":
        raise ValueError("a tuple across documents has no single document's columns")
    words = df.select(F.col(id_col), *keep, split_words(F.col(text_col)).alias("words"))
    if mode == "per_document":
        # texts without words explode to nothing; a filter would be pushed down and split them twice
        at = F.when(F.size("words") > 0, F.sequence(F.lit(0), F.ceil(F.size("words") / tuple_words).cast("int") - 1))
        cut = words.select(id_col, *keep, F.explode(at).alias("chunk_no"), "words")
        out = cut.select(
            F.concat_ws(":", F.col(id_col).cast("string"), F.col("chunk_no").cast("string")).alias("example_id"),
            id_col,
            *keep,
            "chunk_no",
            F.slice("words", F.col("chunk_no") * tuple_words + 1, F.lit(tuple_words)).alias("words"),
        )
    elif mode == "concatenated":
        out = _concatenated(words, id_col, tuple_words)
    else:
        raise ValueError(f"unknown mode {mode!r}")
    return out.where(F.size("words") == tuple_words) if tail == "drop" else out


def _concatenated(words: DataFrame, id_col: str, n: int) -> DataFrame:
    from pyspark.sql import Window

    spark = words.sparkSession
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    sized = words.select(id_col, F.size("words").alias("n_words"))
    bounds = sized.select(F.percentile_approx(id_col, [i / ranges for i in range(1, ranges)], 10_000).alias("b")).first()["b"] or []
    cuts = sorted(set(bounds))
    part = F.lit(0)
    for b in cuts:
        part = part + (F.col(id_col) > b).cast("int")
    sized = sized.withColumn("part", part)
    before, acc = {}, 0
    for row in sized.groupBy("part").agg(F.sum("n_words").alias("n")).orderBy("part").collect():
        before[row["part"]] = acc
        acc += row["n"]
    base = F.create_map([F.lit(x) for kv in (before or {0: 0}).items() for x in kv])
    own = Window.partitionBy("part").orderBy(id_col).rowsBetween(Window.unboundedPreceding, -1)
    offsets = sized.select(id_col, (base[F.col("part")] + F.coalesce(F.sum("n_words").over(own), F.lit(0))).alias("offset"))
    # a document's words go to their tuples as whole slices, one row for each tuple it touches
    doc = words.join(offsets, id_col).where(F.size("words") > 0)
    first, last = F.floor(F.col("offset") / n), F.floor((F.col("offset") + F.size("words") - 1) / n)
    slices = doc.select("offset", "words", F.explode(F.sequence(first, last)).alias("chunk_no"))
    low = F.greatest(F.col("chunk_no") * n - F.col("offset"), F.lit(0))
    high = F.least((F.col("chunk_no") + 1) * n - F.col("offset"), F.size("words").cast("bigint"))
    slices = slices.select("chunk_no", (F.col("offset") + low).alias("at"), F.slice("words", (low + 1).cast("int"), (high - low).cast("int")).alias("part"))
    joined = slices.groupBy("chunk_no").agg(F.array_sort(F.collect_list(F.struct("at", "part"))).alias("parts"))
    return joined.select(F.concat(F.lit("all:"), F.col("chunk_no").cast("string")).alias("example_id"), F.lit(None).cast("bigint").alias(id_col), "chunk_no", F.flatten(F.col("parts.part")).alias("words"))
