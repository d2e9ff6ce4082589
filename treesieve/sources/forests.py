"""Forests: the tables as tree documents, either as text or as numbered nodes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import written


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_documents(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, body) of text files, a document each; ids follow from the file names."""
    files = spark.read.text(path, wholetext=True).withColumn("file", F.input_file_name())
    return files.select(F.xxhash64("file").alias("doc_id"), F.col("value").alias("body"))


def running_total(df: DataFrame, parent: list[str], key: str, size: Column, width: int = 1 << 14) -> DataFrame:
    """df with before: the sizes of rows of the same parent with smaller (unique) keys, summed.

    Sums within ranges of ``width`` keys, then over the ranges, so that no task
    holds more than a range, or the ranges of a parent.
    """
    df = df.withColumn("__size", size).withColumn("__range", F.floor(F.col(key) / width))
    ranges = df.groupBy(*parent, "__range").agg(F.sum("__size").alias("__sum"))
    earlier = Window.partitionBy(*(parent or [F.lit(0)])).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.withColumn("__carry", F.coalesce(F.sum("__sum").over(earlier), F.lit(0))).drop("__sum")
    within = Window.partitionBy(*parent, "__range").orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    df = df.withColumn("__before", F.coalesce(F.sum("__size").over(within), F.lit(0)))
    return df.join(ranges, [*parent, "__range"]).withColumn("before", F.col("__before") + F.col("__carry")).drop("__size", "__range", "__before", "__carry")


def _node(name: Column, pre: Column, size: Column, h: int, parent: Column | None, attrs: Column | None = None) -> Column:
    """A row of the node table, as a struct, from pre-order rank, subtree size and height; positions follow from these."""
    s = 2 * pre - h - 1
    return F.struct(
        name.alias("name"),
        s.cast("bigint").alias("s"),
        (s + 2 * size - 1).cast("bigint").alias("e"),
        F.lit(h).alias("h"),
        (2 * parent - (h - 1) - 1 if parent is not None else F.lit(None)).cast("bigint").alias("parent_s"),
        *[F.lit(None).cast("bigint").alias(c) for c in ("s_off", "o_off", "e_off")],
        (attrs if attrs is not None else F.create_map().cast("map<string,string>")).alias("attrs"),
    )


def _ident(kind: str, key: str) -> Column:
    return F.create_map(F.lit("id"), F.concat(F.lit(kind), F.col(key).cast("string")))


LINE_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate", "l_quantity"]


def site_tree(spark: SparkSession, sf_dir: str, copies: int = 1) -> DataFrame:
    """The node table of one document: continents, nations, suppliers, customers, orders, lines; and parts.

    Subtree sizes are summed bottom-up and ranks handed top-down; the order of
    siblings is never a global sort.  Each level is written before the next
    reads it, so none is computed twice, and a row yields its node and its leaves
    at once.  ``copies`` gives that many such documents.
    """
    t = lambda name: load(spark, sf_dir, name)
    c, lit, none = F.col, F.lit, F.lit(0)
    lines = t("lineitem").select(c("l_orderkey").alias("o"), c("l_returnflag"), *LINE_ORDER)
    n_lines = lines.groupBy("o").agg(F.count("*").alias("n"))
    orders = t("orders").select(c("o_orderkey").alias("o"), c("o_custkey").alias("c"), "o_orderstatus")
    orders = written(orders.join(n_lines, "o", "left").select("o", "c", "o_orderstatus", (2 + 3 * F.coalesce("n", none)).alias("o_size")), "orders")
    c_sums = orders.groupBy("c").agg(F.sum("o_size").alias("n"))
    customers = t("customer").select(c("c_custkey").alias("c"), c("c_nationkey").alias("n_key"))
    customers = written(customers.join(c_sums, "c", "left").select("c", "n_key", (2 + F.coalesce("n", none)).alias("c_size")), "customers")
    suppliers = t("supplier").select(c("s_suppkey").alias("sup"), c("s_nationkey").alias("n_key"))
    nations = t("nation").select(c("n_nationkey").alias("n_key"), c("n_regionkey").alias("r"))
    nations = nations.join(customers.groupBy("n_key").agg(F.sum("c_size").alias("x")), "n_key", "left")
    nations = nations.join(suppliers.groupBy("n_key").agg(F.count("*").alias("n_sup")), "n_key", "left").withColumn("n_sup", F.coalesce("n_sup", none))
    nations = written(nations.select("n_key", "r", "n_sup", (2 + 2 * c("n_sup") + F.coalesce("x", none)).alias("n_size")), "nations")
    regions = t("region").select(c("r_regionkey").alias("r"), F.lower(F.replace("r_name", lit(" "), lit("_"))).alias("r_name"))
    regions = regions.join(nations.groupBy("r").agg(F.sum("n_size").alias("x")), "r", "left").select("r", "r_name", (1 + F.coalesce("x", none)).alias("r_size"))
    regions = written(running_total(regions, [], "r", c("r_size")).withColumn("r_pre", 3 + c("before")).drop("before"), "regions")
    n_parts = t("part").agg(F.count("*").alias("n_parts"))
    top = written(regions.agg((1 + F.coalesce(F.sum("r_size"), none)).alias("all_size")).join(n_parts), "top")

    nations = running_total(nations, ["r"], "n_key", c("n_size")).join(regions.select("r", "r_pre"), "r")
    nations = written(nations.withColumn("n_pre", c("r_pre") + 1 + c("before")).drop("before"), "nation-ranks")
    suppliers = running_total(suppliers, ["n_key"], "sup", lit(2)).join(nations.select("n_key", "n_pre"), "n_key")
    suppliers = suppliers.withColumn("pre", c("n_pre") + 2 + c("before"))
    customers = running_total(customers, ["n_key"], "c", c("c_size")).join(nations.select("n_key", "n_pre", "n_sup"), "n_key")
    customers = written(customers.withColumn("c_pre", c("n_pre") + 2 + 2 * c("n_sup") + c("before")).drop("before", "n_sup"), "customer-ranks")
    by_customer = Window.partitionBy("c").orderBy("o").rowsBetween(Window.unboundedPreceding, -1)
    orders = orders.withColumn("before", F.coalesce(F.sum("o_size").over(by_customer), none)).join(customers.select("c", "c_pre"), "c")
    orders = written(orders.withColumn("o_pre", c("c_pre") + 2 + c("before")).drop("before"), "order-ranks")
    by_order = Window.partitionBy("o").orderBy(*LINE_ORDER)
    lines = lines.withColumn("k", F.row_number().over(by_order)).join(orders.select("o", "o_pre"), "o")
    lines = lines.withColumn("pre", c("o_pre") + 2 + 3 * (c("k") - 1))
    parts = running_total(t("part").select("p_partkey"), [], "p_partkey", lit(3)).join(F.broadcast(top.select("all_size")))
    parts = parts.withColumn("pre", 3 + c("all_size") + c("before"))

    leaf = lambda name, pre, shift, h: _node(lit(name), c(pre) + shift, lit(1), h, c(pre))
    of_order = F.map_concat(_ident("order", "o"), F.create_map(lit("status"), c("o_orderstatus")))
    rows = {
        "top": (top, _node(lit("site"), lit(1), 2 + c("all_size") + 3 * c("n_parts"), 0, None), _node(lit("regions"), lit(2), c("all_size"), 1, lit(1)),
                _node(lit("parts"), 2 + c("all_size"), 1 + 3 * c("n_parts"), 1, lit(1))),
        "region": (regions, _node(c("r_name"), c("r_pre"), c("r_size"), 2, lit(2))),
        "nation": (nations, _node(lit("nation"), c("n_pre"), c("n_size"), 3, c("r_pre"), _ident("nation", "n_key")), leaf("name", "n_pre", 1, 4)),
        "supplier": (suppliers, _node(lit("supplier"), c("pre"), lit(2), 4, c("n_pre"), _ident("supplier", "sup")), leaf("name", "pre", 1, 5)),
        "customer": (customers, _node(lit("customer"), c("c_pre"), c("c_size"), 4, c("n_pre"), _ident("customer", "c")), leaf("name", "c_pre", 1, 5)),
        "order": (orders, _node(lit("order"), c("o_pre"), c("o_size"), 5, c("c_pre"), of_order), leaf("total", "o_pre", 1, 6)),
        "line": (lines, _node(lit("lineitem"), c("pre"), lit(3), 6, c("o_pre"), F.create_map(lit("flag"), c("l_returnflag"))), leaf("quantity", "pre", 1, 7), leaf("price", "pre", 2, 7)),
        "part": (parts, _node(lit("part"), c("pre"), lit(3), 2, 2 + c("all_size"), _ident("part", "p_partkey")), leaf("name", "pre", 1, 3), leaf("brand", "pre", 2, 3)),
    }
    ids = F.explode(F.sequence(lit(0).cast("bigint"), lit(copies - 1).cast("bigint"))).alias("doc_id")
    pieces = [df.select("*", ids).select("doc_id", F.inline(F.array(*nodes))) for df, *nodes in rows.values()]
    return reduce(DataFrame.unionByName, pieces)


def escaped(text: Column) -> Column:
    text = F.replace(F.replace(F.replace(text, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    return F.regexp_replace(F.replace(text, F.lit('"'), F.lit("&quot;")), "[\\x00-\\x08\\x0B\\x0C\\x0E-\\x1F]", " ")


def page_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.col("html").alias("body"))


def order_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One small document for each order, its lines inside."""
    text = lambda c: F.col(c).cast("string")
    line = F.format_string(
        '<lineitem flag="%s" line="%s"><quantity>%s</quantity><price>%s</price><part>%s</part></lineitem>',
        "l_returnflag", text("l_linenumber"), text("l_quantity"), text("l_extendedprice"), text("l_partkey"),
    )
    lines = load(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(*LINE_ORDER, line.alias("x")))), lambda t: t["x"]), "").alias("lines")
    )
    orders = load(spark, sf_dir, "orders").join(lines, "o_orderkey", "left")
    body = F.format_string(
        '<order id="%s" status="%s" priority="%s"><total>%s</total><date>%s</date>%s</order>',
        text("o_orderkey"), "o_orderstatus", "o_orderpriority", text("o_totalprice"), F.date_format("o_orderdate", "yyyy-MM-dd"), F.coalesce("lines", F.lit("")),
    )
    return orders.select(F.col("o_orderkey").alias("doc_id"), body.alias("body"))


def conversation_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    turn = F.concat(F.lit("<"), F.col("role"), F.lit(' turn="'), F.col("turn").cast("string"), F.lit('">'), escaped(F.coalesce("text", F.lit(""))), F.lit("</"), F.col("role"), F.lit(">"))
    grouped = load(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", turn.alias("x")))).alias("t"))
    inner = F.array_join(F.transform("t", lambda x: x["x"]), "")
    return grouped.select(F.col("conv_id").alias("doc_id"), F.concat(F.lit('<conversation id="'), F.col("conv_id").cast("string"), F.lit('">'), inner, F.lit("</conversation>")).alias("body"))


def document_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as lines, with their labels as attributes where they have some."""
    docs = load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels").withColumn("labelled", F.lit(True)), "doc_id", "left")
    lines = F.array_join(F.transform(F.split(F.coalesce("text", F.lit("")), "\n"), lambda x: F.concat(F.lit("<line>"), escaped(x), F.lit("</line>"))), "")
    label = F.when(F.col("labelled"), F.concat(F.lit('" quality="'), F.col("quality").cast("string"), F.lit('" toxic="'), F.col("toxic").cast("string"))).otherwise(F.lit(""))
    head = F.concat(F.lit('<doc id="'), F.col("doc_id").cast("string"), F.lit('" lang="'), F.coalesce("lang", F.lit("")), F.lit('" source="'), F.coalesce("source", F.lit("")), label, F.lit('">'))
    return docs.select("doc_id", F.concat(head, lines, F.lit("</doc>")).alias("body"))


def feature_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A document for each label: its vectors as points, the first two values as position."""
    x, y = (F.get("embedding", F.lit(k)).cast("double").cast("string") for k in (0, 1))
    member = F.concat(F.lit('<gml:featureMember label="'), F.col("label").cast("string"), F.lit('" id="'), F.col("vec_id").cast("string"), F.lit('"><gml:Point><gml:pos>'), x, F.lit(" "), y, F.lit("</gml:pos></gml:Point></gml:featureMember>"))
    grouped = load(spark, sf_dir, "embeddings").groupBy("label").agg(F.array_sort(F.collect_list(F.struct("vec_id", member.alias("x")))).alias("m"))
    inner = F.array_join(F.transform("m", lambda t: t["x"]), "")
    return grouped.select(F.col("label").cast("bigint").alias("doc_id"), F.concat(F.lit('<gml:FeatureCollection xmlns:gml="http://www.opengis.net/gml">'), inner, F.lit("</gml:FeatureCollection>")).alias("body"))


def event_documents(events: DataFrame) -> DataFrame:
    """A message for each event; works on batches and streams alike."""
    body = F.concat(
        F.lit('<event id="'), F.col("event_id").cast("string"), F.lit('" type="'), F.col("event_type"), F.lit('" user="'), F.col("user_id").cast("string"), F.lit('"><value>'),
        F.col("value").cast("string"), F.lit('</value><props k="'), F.coalesce(F.get_json_object("props", "$.k"), F.lit("")), F.lit('"/></event>'),
    )
    return events.select(F.col("event_id").alias("doc_id"), F.col("ts").cast("timestamp").alias("ts"), body.alias("body"))


def passage_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    body = F.concat(F.lit('<items><item id="'), F.col("item_id").cast("string"), F.lit('"><text>'), escaped(F.col("text")), F.lit("</text></item></items>"))
    return load(spark, sf_dir, "benchmark").select(F.col("item_id").alias("doc_id"), body.alias("body"))


#: Ten elements whose tags take the positions of the worked example; inner names are ours.
EXAMPLE = "<A><B><x1></x1><x2></x2></B><E><x3><x4></x4><x5></x5></x3></E><ns:I><x6></x6></ns:I></A>"


def worked_example(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(1, EXAMPLE)], "doc_id bigint, body string")
