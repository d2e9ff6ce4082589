"""The experiment's queries, on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import sources
from .operators.scan import scan_nodes
from .prefilter import Index, stored
from .sources.shared import new_folder

W1_STRICT = '/site/regions/customer[@id="customer1"]/name'
W1_WILD = '/site/regions/*/nation/customer[@id="customer1"]/name'
W2 = "/site/regions/asia"
W2_SMALL = '/site/regions/asia/nation[@id="nation2"]'
WORKED = "/A/child::E"
SUPPLIERS = "/site/regions/asia/nation/supplier/name"
NARROW = '/order[@id="77"]/lineitem/price'
BROAD = {"site": "/site", "pages": "/html/body"}
PAGES = ('//a[@href="/The"]', "//nav/ul/li/a", '//div[@class="ad"]', "//article/h1")
FEATURES = '//gml:featureMember[@label="3"]/gml:Point'
MESSAGES = '/event[@type="purchase"]/value'
REVERSE = ("//assistant/preceding-sibling::user", "//lineitem/ancestor::nation")
#: Copies of the site document for the size sweep.
COPIES = (1, 2, 5, 10, 20, 30)
#: Positions that a task sweeps of one huge document.
SEGMENT = 1 << 17

_BUILT: dict[tuple, Index] = {}
_TEXTS: dict[tuple, DataFrame] = {}


def _once(spark: SparkSession, sf_dir: str, kind: str, nodes: Callable[[], DataFrame], markup: str = "xml", in_order: bool = False) -> Index:
    """An index is built and written once in a session, then loaded by every query."""
    key = (spark.sparkContext.applicationId, sf_dir, kind)
    if key not in _BUILT:
        _BUILT[key] = stored(nodes(), new_folder(spark), markup=markup, in_order=in_order)
    return _BUILT[key]


def site_index(spark: SparkSession, sf_dir: str, copies: int = 1) -> Index:
    return _once(spark, sf_dir, f"site{copies}", lambda: sources.site_tree(spark, sf_dir, copies))


def site_copies(spark: SparkSession, sf_dir: str, copies: int) -> Index:
    """The index of so many copies of the site document, each row repeated as it is read.

    A copy differs in doc_id only, so the files hold one; thirty written apart
    take thirty times the disk.  Every row of every copy still goes through the query.
    """
    one = site_index(spark, sf_dir)
    ids = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(copies - 1).cast("bigint"))).alias("doc_id")
    each = lambda df: df.select(ids, *[c for c in df.columns if c != "doc_id"]).select(*df.columns)
    scaled = [(F.col(c) * copies).alias(c) for c in ("n_nodes", "n_docs")]
    stats = one.stats.select("name", "kind", *scaled, "most_in_doc", (F.col("span_sum") * copies).alias("span_sum"))
    return Index(each(one.nodes), each(one.postings), stats, one.markup)


def text_documents(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """A forest of texts: pages, orders, conversations, documents, features or passages."""
    make = {
        "pages": sources.page_documents,
        "orders": sources.order_documents,
        "conversations": sources.conversation_documents,
        "documents": sources.document_documents,
        "features": sources.feature_documents,
        "passages": sources.passage_documents,
    }[kind]
    key = (spark.sparkContext.applicationId, sf_dir, kind, "docs")
    if key not in _TEXTS:  # the documents are files in the experiment, so they are written once as well
        path = new_folder(spark)
        make(spark, sf_dir).repartitionByRange("doc_id").sortWithinPartitions("doc_id").write.parquet(path)
        _TEXTS[key] = spark.read.parquet(path)
    return _TEXTS[key]


def text_index(spark: SparkSession, sf_dir: str, kind: str) -> tuple[DataFrame, Index]:
    """(documents, index) of a forest of texts."""
    docs, markup = text_documents(spark, sf_dir, kind), "html" if kind == "pages" else "xml"
    return docs, _once(spark, sf_dir, kind, lambda: scan_nodes(docs, markup=markup), markup, in_order=True)
