"""Line dedup: drop lines that many documents share."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WHITE, ascii_fold_key, materialize, text_tag, whole_text, without


def line_keys(docs: DataFrame, id_col: str, text_col: str, min_chars: int) -> DataFrame:
    """A row (id, tag, pos, h) for each line whose key is long enough to count."""
    text = whole_text(text_col)
    lines = docs.select(
        F.col(id_col).alias("__id"), text_tag(text).alias("__tag"), F.posexplode_outer(F.split(text, "\n")).alias("__pos", "__line")
    )
    key = F.trim(F.col("__line"), F.lit(WHITE))
    return lines.withColumn("__key", key).where(F.length("__key") >= min_chars).select(
        "__id", "__tag", "__pos", F.unhex(F.md5(ascii_fold_key(F.col("__key")).cast("binary"))).alias("__h")
    )


def repeated_keys(lines: DataFrame, min_docs: int) -> DataFrame:
    """(h, n, keeper): the keys in at least min_docs documents, and the largest id with each."""
    return (
        lines.groupBy("__h")
        .agg(F.count_distinct("__id").alias("__n"), F.max("__id").alias("__keeper"))
        .where(F.col("__n") >= min_docs)
    )


def drop_repeated_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", *, min_chars: int = 40, min_docs: int = 5
) -> DataFrame:
    """docs with the text less its repeated lines, and n_lines, n_dropped.

    The text splits at newlines.  A line's key is the line stripped of white
    space at both ends with A-Z lowered; keys of at least ``min_chars`` code
    points in at least ``min_docs`` documents lose all their lines, except in
    the largest id that holds them.  The other lines stay as they were, joined
    by newlines in their order.

    Lines travel as 16-byte digests and are counted with map-side combining,
    so a line that a third of all documents hold costs a row for each task.
    The texts move once, to meet the positions of the lines they lose.

    Cases: a null or empty text is one empty line and yields an empty text.
    Rows that repeat an id count as one document, and each keeps or loses its
    own lines.  Rows with a null id count as no document and never keep a
    repeated line.  Columns of the input named n_lines or n_dropped give way;
    all others pass through.  Very long texts are arrays of lines within a row.
    An empty table gives an empty one.
    """
    docs = without(docs, "n_lines", "n_dropped")
    lines = line_keys(docs, id_col, text_col, min_chars)
    # written, so that their size is known to the join: few are broadcast, and beside many a common line's rows can be split
    repeated = materialize(repeated_keys(lines, min_docs), "repeated-lines")
    gone = (
        lines.join(repeated, "__h")
        .where(~F.col("__id").eqNullSafe(F.col("__keeper")))
        .groupBy(F.col("__id").alias("__gid"), F.col("__tag").alias("__gtag"))
        .agg(F.collect_set("__pos").alias("__gone"))
    )
    rows = docs.withColumn("__text", whole_text(text_col)).withColumn("__tag", text_tag(F.col("__text")))
    joined = rows.join(
        gone.hint("shuffle_hash"), F.col(id_col).eqNullSafe(F.col("__gid")) & (F.col("__tag") == F.col("__gtag")), "left"
    )
    every = F.split("__text", "\n")
    rest = F.array_except(F.sequence(F.lit(0), F.size("__lines") - 1), F.col("__gone"))
    kept = F.when(F.col("__gone").isNull(), F.col("__text")).otherwise(
        F.array_join(F.transform(rest, lambda i: F.get(F.col("__lines"), i)), "\n")
    )
    return (
        joined.withColumn("__lines", every)
        .withColumn("n_lines", F.size("__lines").cast("long"))
        .withColumn("n_dropped", F.when(F.col("__gone").isNull(), F.lit(0).cast("long")).otherwise(F.size("__gone").cast("long")))
        .withColumn("__kept", kept)
        .select(*[F.col("__kept").alias(c) if c == text_col else F.col(c) for c in docs.columns], "n_lines", "n_dropped")
    )
