"""The inverted index: element names and attribute=value keys to positions, without text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def build_postings(nodes: DataFrame, *, height: bool = True, parent: bool = True) -> DataFrame:
    """A posting for each element and each attribute; an attribute's has its owner's positions.

    height and parent may be left out, to measure what they are worth.
    """
    place = ["doc_id", "s", "e", *(["h"] if height else []), *(["parent_s"] if parent else [])]
    elements = nodes.select("name", F.lit("e").alias("kind"), *place)
    pairs = F.transform(F.map_entries("attrs"), lambda p: F.concat(p["key"], F.lit("="), p["value"]))
    return elements.unionByName(nodes.select(F.explode_outer(pairs).alias("name"), F.lit("a").alias("kind"), *place).where("name IS NOT NULL"))


def position_lists(postings: DataFrame, *, width: int = 1 << 16) -> DataFrame:
    """(name, kind, doc_id, range, n, positions): lists of (s, e, h) for each key and document, by start.

    A row holds what starts within ``width`` positions, so no list outgrows a row however large its document is.
    """
    ranged = postings.withColumn("range", F.floor(F.col("s") / width))
    return ranged.groupBy("name", "kind", "doc_id", "range").agg(
        F.count("*").alias("n"), F.sort_array(F.collect_list(F.struct("s", "e", "h"))).alias("positions")
    )


def key_stats(postings: DataFrame, *, exact: bool = True) -> DataFrame:
    """(name, kind, n_nodes, n_docs, most_in_doc, span_sum): how long each key's list is, in all documents and in one at most."""
    per = postings.groupBy("name", "kind", "doc_id").agg(F.count("*").alias("n"), F.sum(F.col("e") - F.col("s") + 1).alias("span"))
    docs = F.count("*") if exact else F.approx_count_distinct("doc_id")
    return per.groupBy("name", "kind").agg(F.sum("n").alias("n_nodes"), docs.alias("n_docs"), F.max("n").alias("most_in_doc"), F.sum("span").alias("span_sum"))


def merged_stats(parts: DataFrame) -> DataFrame:
    """Statistics of an index from those of its parts, which hold different documents."""
    return parts.groupBy("name", "kind").agg(F.sum("n_nodes").alias("n_nodes"), F.sum("n_docs").alias("n_docs"), F.max("most_in_doc").alias("most_in_doc"), F.sum("span_sum").alias("span_sum"))


def save(postings: DataFrame, path: str, *, partitions: int | None = None) -> None:
    """Sorted by key, so that one key is a few row groups; a bloom filter on the key skips files."""
    by = ["name", "doc_id"]
    dealt = postings.repartitionByRange(partitions, *by) if partitions else postings.repartitionByRange(*by)
    writer = dealt.sortWithinPartitions("name", "doc_id", "s").write.mode("overwrite")
    writer.option("parquet.bloom.filter.enabled#name", "true").parquet(path)


def load(spark: SparkSession, path: str, names: list[str] | None = None) -> DataFrame:
    """The index, or of it only the keys named: that filter reaches the files."""
    found = spark.read.parquet(path)
    return found.where(F.col("name").isin(names)) if names else found


def append(postings: DataFrame, path: str) -> None:
    postings.sortWithinPartitions("name", "doc_id", "s").write.mode("append").parquet(path)


def elements(postings: DataFrame, name: str | None = None) -> DataFrame:
    """Element postings of a name; of all names for None; ``prefix:*`` for a namespace."""
    found = postings.where("kind = 'e'")
    if name and name.endswith(":*"):
        return found.where(F.startswith("name", F.lit(name[:-1])))
    return found.where(F.col("name") == name) if name else found


def attributes(postings: DataFrame, name: str, value: str | None = None) -> DataFrame:
    """Attribute postings: one key for a value, a scan of the names without."""
    found = postings.where("kind = 'a'")
    return found.where(F.col("name") == f"{name}={value}") if value is not None else found.where(F.startswith("name", F.lit(f"{name}=")))


def edge_index(nodes: DataFrame) -> DataFrame:
    """Parent-child pairs: the scheme that node indexes replace."""
    up = nodes.select("doc_id", F.col("s").alias("parent_s"), F.col("name").alias("parent_name"))
    return nodes.where("parent_s IS NOT NULL").select("doc_id", "parent_s", F.col("s").alias("child_s"), F.col("name").alias("child_name")).join(up, ["doc_id", "parent_s"])


def label_paths(nodes: DataFrame) -> DataFrame:
    """nodes with path: the names from the root down, found level by level."""
    heights = nodes.agg(F.max("h")).first()[0]
    level = nodes.where("h = 0").withColumn("path", F.concat(F.lit("/"), "name"))
    out = level
    for h in range(1, (heights or 0) + 1):
        up = level.select("doc_id", F.col("s").alias("parent_s"), F.col("path").alias("up"))
        level = nodes.where(F.col("h") == h).join(up, ["doc_id", "parent_s"]).withColumn("path", F.concat("up", F.lit("/"), "name")).drop("up")
        out = out.unionByName(level)
    return out


def path_summary(nodes: DataFrame) -> DataFrame:
    """(path, n, n_docs): a row for each distinct label path."""
    return label_paths(nodes).groupBy("path").agg(F.count("*").alias("n"), F.count_distinct("doc_id").alias("n_docs"))


def number_chunks(tags: DataFrame) -> DataFrame:
    """Positions of one huge document's tags: (doc_id, chunk, k, open) to s, depth, by two prefix sums.

    Tags are counted and their net depth taken per chunk; the sums over the
    chunks before are added to the sums inside.  No task sorts the document.
    """
    per = tags.groupBy("doc_id", "chunk").agg(F.count("*").alias("n"), F.sum(F.when(F.col("open"), 1).otherwise(-1)).alias("d"))
    before = Window.partitionBy("doc_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    per = per.select("doc_id", "chunk", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}0") for c in ("n", "d")])
    inside = Window.partitionBy("doc_id", "chunk").orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
    net = F.sum(F.when(F.col("open"), 1).otherwise(-1)).over(inside)
    rows = tags.withColumn("__n", F.count("*").over(inside)).withColumn("__d", net).join(per, ["doc_id", "chunk"])
    depth = F.col("d0") + F.col("__d") - F.when(F.col("open"), 1).otherwise(0)
    return rows.select("doc_id", "chunk", "k", "open", (F.col("n0") + F.col("__n")).alias("position"), depth.alias("h"))
