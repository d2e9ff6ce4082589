"""The registered queries: methods, baselines, measures and surrounding operators by name."""

from __future__ import annotations

import tempfile
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import measures, sources, streaming
from . import workloads as W
from .functions import finish
from .named_sql import ORACLE_SQL
from .operators import baselines, gather, index
from .operators.analyze import evaluate_exact
from .operators.axes import axis_step, probe_counts, siblings_by_parent
from .operators.events import EventCursor
from .plans.simplify import step_weights
from .plans.xpath import parse_path
from .prefilter import coverage, prefilter, roots_of

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
c = F.col


def query(f):
    QUERIES[f.__name__] = f
    return f


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The two measured queries over the site document: one node, and the subtree of a region."""
    found = W.site_index(spark, sf_dir)
    parts = [roots_of(p, found, segment=W.SEGMENT).select(F.lit(p).alias("query"), "name", "s", "e", "h") for p in (W.W1_WILD, W.W2)]
    return parts[0].unionByName(parts[1])


# ---------------------------------------------------------------- index


@query
def idx_site_postings_by_name(spark, sf_dir):
    return W.site_index(spark, sf_dir).postings.groupBy("name", "kind").agg(F.count("*").alias("n"))


@query
def idx_site_node_numbers(spark, sf_dir):
    return W.site_index(spark, sf_dir).nodes.select("name", "s", "e", "h", "parent_s")


@query
def idx_pages_tag_counts(spark, sf_dir):
    return W.text_index(spark, sf_dir, "pages")[1].nodes.groupBy("name").agg(F.count("*").alias("n"))


@query
def idx_pages_nodes(spark, sf_dir):
    return W.text_index(spark, sf_dir, "pages")[1].nodes.select("doc_id", "name", "s", "e", "h", "s_off", "e_off")


@query
def idx_attr_keys(spark, sf_dir):
    return W.site_index(spark, sf_dir).postings.where("kind = 'a' AND (name LIKE 'status=%' OR name LIKE 'flag=%')").groupBy("name").agg(F.count("*").alias("n"))


@query
def idx_position_lists_len(spark, sf_dir):
    lists = index.position_lists(W.site_index(spark, sf_dir).postings.where("kind = 'e'"))
    ends = lists.select("name", "n", F.get("positions", F.lit(0))["s"].alias("first"), F.element_at("positions", -1)["s"].alias("last"))
    return ends.groupBy("name").agg(F.sum("n").alias("n"), F.min("first").alias("first_s"), F.max("last").alias("last_s"))


@query
def idx_key_stats(spark, sf_dir):
    return W.site_index(spark, sf_dir).stats.where("kind = 'e'").select("name", "n_nodes", "n_docs", "span_sum")


@query
def idx_edge_counts(spark, sf_dir):
    edges = index.edge_index(W.site_index(spark, sf_dir).nodes)
    return edges.groupBy("parent_name", "child_name").agg(F.count("*").alias("n"))


@query
def idx_path_summary(spark, sf_dir):
    return index.path_summary(W.site_index(spark, sf_dir).nodes)


@query
def idx_bytes_ratio(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "documents")
    return docs.agg(F.sum(F.length("body")).alias("n_chars")).join(found.nodes.agg(F.count("*").alias("n_nodes")))


@query
def idx_chunked_numbers(spark, sf_dir):
    """Tags of the site document numbered by chunks, with no sort of the whole."""
    nodes = W.site_index(spark, sf_dir).nodes
    tags = nodes.select("doc_id", c("s").alias("at"), F.lit(True).alias("open")).union(nodes.select("doc_id", "e", F.lit(False)))
    tags = tags.select("doc_id", F.floor(c("at") / 4096).alias("chunk"), (c("at") % 4096).alias("k"), "open")
    found = index.number_chunks(tags)
    return found.where("open").groupBy("h").agg(F.count("*").alias("n"), F.sum("position").alias("positions"))


# ---------------------------------------------------------------- axes


def _axis(axis: str, u: str, v: str, *, u_key: str | None = None, v_kind: str = "e"):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        postings = W.site_index(spark, sf_dir).postings
        left = index.elements(postings, u)
        if u_key:
            left = left.join(postings.where((c("kind") == "a") & (c("name") == u_key)).select("doc_id", "s"), ["doc_id", "s"], "left_semi")
        right = index.elements(postings, v) if v_kind == "e" else postings.where((c("kind") == "a") & (c("name") == v))
        return axis_step(left, right, axis, segment=W.SEGMENT).select("name", "s", "e", "h")

    run.__name__ = "axis_" + axis.replace("-", "_")
    return query(run)


_axis("ancestor", "customer", "nation")
_axis("ancestor-or-self", "nation", "nation")
_axis("parent", "order", "customer")
_axis("descendant", "asia", "lineitem")
_axis("descendant-or-self", "nation", "nation")
_axis("child", "nation", "name")
_axis("preceding", "nation", "customer", u_key="id=nation12")
_axis("following", "asia", "nation")
_axis("following-sibling", "supplier", "customer")
_axis("preceding-sibling", "customer", "supplier")
_axis("self", "name", "name")
_axis("attribute", "order", "status=F", v_kind="a")


@query
def axis_sibling_by_parent(spark, sf_dir):
    """Following siblings without the parent column."""
    postings = W.site_index(spark, sf_dir).postings
    found = siblings_by_parent(index.elements(postings, "supplier"), index.elements(postings, "customer"), index.elements(postings), "following-sibling")
    return found.select("name", "s", "e", "h")


@query
def axis_namespace_scan(spark, sf_dir):
    _, found = W.text_index(spark, sf_dir, "features")
    return index.elements(found.postings, "gml:*").groupBy("name").agg(F.count("*").alias("n"))


@query
def axis_probe_child(spark, sf_dir):
    _, found = W.text_index(spark, sf_dir, "pages")
    u, v = index.elements(found.postings, "ul"), index.elements(found.postings, "li")
    return axis_step(u, v, "child", strategy="probe").groupBy("doc_id").agg(F.count("*").alias("n"))


# ---------------------------------------------------------------- simplification


@query
def simplify_weights(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    (path,) = parse_path(W.W1_WILD)
    rows = [(k, s.test, w) for k, (s, w) in enumerate(zip(path.steps, step_weights(path, found.stats), strict=True), 1)]
    return spark.createDataFrame(rows, "step int, test string, weight bigint")


def _policies(spark, sf_dir):
    return measures.policy_table(W.W1_WILD, W.site_index(spark, sf_dir), segment=W.SEGMENT)


@query
def simplify_policies(spark, sf_dir):
    return _policies(spark, sf_dir).select("policy", "n_candidates")


@query
def simplify_recall(spark, sf_dir):
    return _policies(spark, sf_dir).select("policy", "n_missed")


@query
def simplify_precision(spark, sf_dir):
    return _policies(spark, sf_dir).select("policy", (c("n_exact") / c("n_candidates")).alias("share"))


@query
def simplify_scan_mode(spark, sf_dir):
    """The wildcard kept and evaluated over the whole element list."""
    found = W.site_index(spark, sf_dir)
    return roots_of(W.W1_WILD, found, "none", scan_ok=True, segment=W.SEGMENT).select("name", "s", "e", "h")


# ---------------------------------------------------------------- candidates


def _roots(path):
    def run(spark, sf_dir):
        return roots_of(path, W.site_index(spark, sf_dir), segment=W.SEGMENT).select("name", "s", "e", "h")

    return run


QUERIES["cand_w1_roots"] = _roots(W.W1_WILD)
QUERIES["cand_w1_strict_roots"] = _roots(W.W1_STRICT)
QUERIES["cand_w2_roots"] = _roots(W.W2)
QUERIES["cand_w2_small_roots"] = _roots(W.W2_SMALL)


@query
def cand_outermost(spark, sf_dir):
    postings = W.site_index(spark, sf_dir).postings
    return gather.outermost(postings.where("kind = 'e' AND name IN ('nation', 'customer', 'part', 'name')")).select("name", "s", "e", "h")


@query
def cand_skeleton(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    return gather.skeleton(roots_of(W.W1_WILD, found, segment=W.SEGMENT), found.postings.where("kind = 'e'"), segment=W.SEGMENT).select("name", "s", "e", "h")


def _links(spark, sf_dir, merge):
    found = W.site_index(spark, sf_dir)
    roots = roots_of(W.W2, found, segment=W.SEGMENT)
    kept = gather.kept_nodes(roots, found.nodes.drop("attrs"), segment=W.SEGMENT)
    return gather.external_links(kept, found.nodes, merge_runs=merge).select("owner_s", "s", "e", "name", "n_nodes")


@query
def cand_links(spark, sf_dir):
    return _links(spark, sf_dir, False)


@query
def cand_links_merged(spark, sf_dir):
    return _links(spark, sf_dir, True)


@query
def cand_doc_sizes(spark, sf_dir):
    """Reduced order documents: how many, and lines left in each."""
    docs, found = W.text_index(spark, sf_dir, "orders")
    reduced = docs.transform(prefilter('/order/lineitem[@flag="R"]/price', index=found))
    return reduced.select("doc_id", finish.native_xpath("count(/order/lineitem/price)", "long").alias("n_prices"))


@query
def cand_bypass_flags(spark, sf_dir):
    _, found = W.text_index(spark, sf_dir, "pages")
    share = coverage(roots_of("/html/body", found), found.nodes)
    return share.agg(F.count("*").alias("n_docs"), F.count_if(c("share") >= 0.8).alias("n_broad"))


@query
def cand_events(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "conversations")
    events = docs.transform(prefilter("//assistant", index=found, output="events"))
    return events.where("kind = 'open' AND name = 'assistant'").groupBy("doc_id").agg(F.count("*").alias("n"))


@query
def link_expand(spark, sf_dir):
    """Left-out parts fetched from the source: turns by users."""
    docs, found = W.text_index(spark, sf_dir, "conversations")
    links = docs.transform(prefilter("//assistant", index=found, output="links"))
    text = gather.expand_link(docs, links.where("name = 'user'"))
    return text.groupBy("doc_id").agg(F.count_if(c("text").startswith("<user ") & c("text").endswith("</user>")).alias("n"))


@query
def cand_worked_example(spark, sf_dir):
    docs = sources.worked_example(spark)
    return docs.transform(prefilter(W.WORKED, output="links")).select("name", "s", "e", "n_nodes")


# ---------------------------------------------------------------- phase 2


@query
def final_w1(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    (path,) = parse_path(W.W1_WILD)
    return evaluate_exact(path, found.postings, segment=W.SEGMENT).select("name", "s", "e", "h")


@query
def final_w2_count(spark, sf_dir):
    roots = roots_of(W.W2, W.site_index(spark, sf_dir), segment=W.SEGMENT)
    return roots.agg(F.sum((c("e") - c("s") + 1) / 2).cast("bigint").alias("n"))


@query
def final_w2_45(spark, sf_dir):
    roots = roots_of(W.W2_SMALL, W.site_index(spark, sf_dir), segment=W.SEGMENT)
    return roots.agg(F.sum((c("e") - c("s") + 1) / 2).cast("bigint").alias("n"))


def _answers(kind: str, path: str, ask: str, **how):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs, found = W.text_index(spark, sf_dir, kind)
        return finish.answer(docs.transform(prefilter(path, index=found, **how)), ask)

    return run


QUERIES["final_pages_titles"] = _answers("pages", "//article/h1", "//article/h1/text()")
QUERIES["final_pages_links"] = _answers("pages", '//a[@href="/The"]', '//a[@href="/The"]/text()')
QUERIES["final_orders_totals"] = _answers("orders", '/order[lineitem[@flag="R"]]/total', '/order[lineitem/@flag="R"]/total/text()')
QUERIES["final_conv_reverse"] = _answers("conversations", "//assistant/preceding-sibling::user", "//assistant/preceding-sibling::user/@turn")
QUERIES["final_toxic_lines"] = _answers("documents", '/doc[@toxic="1"]/line', '/doc[@toxic="1"]/line/text()')


@query
def final_orders_flwor(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "orders")
    schema = "_id bigint, total double, lineitem array<struct<_flag:string,price:double>>"
    reduced = docs.transform(prefilter('/order/lineitem[@flag="R"]/price', index=found))
    return finish.for_where_return(reduced, "lineitem", "row._flag = 'R'", {"price": "row.price"}, schema).groupBy("doc_id").agg(F.count("price").alias("n"), F.round(F.sum("price"), 2).alias("price"))


@query
def final_features_bbox(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "features")
    reduced = docs.transform(prefilter(W.FEATURES, index=found))
    points = finish.positions(reduced, '//gml:featureMember[@label="3"]/gml:Point/gml:pos/text()')
    return finish.bbox(points, 0.0, 0.0, 1e9, 1e9).agg(F.count("*").alias("n"))


#: Words in a row by which a passage looks for the documents that may hold it.
RUN = 5


@query
def final_passage_contains(spark, sf_dir):
    """Documents that hold the whole text of a passage, anywhere and over any number of lines.

    A passage's first and last word may be parts of a document's words, those
    between are words of any document that holds it.  Hashes of their runs give
    the candidates; whether the text is held is then asked of the texts as they
    are.  A passage without words between is compared with every document.
    """
    docs = sources.load(spark, sf_dir, "documents").select("doc_id", c("text").alias("body")).where("body IS NOT NULL")
    items = sources.load(spark, sf_dir, "benchmark").select("item_id", c("text").alias("item")).where("item IS NOT NULL")
    words = lambda x: F.split(x, "\\s+")
    inner = items.withColumn("ws", words("item")).withColumn("ws", F.slice("ws", 2, F.greatest(F.size("ws") - 2, F.lit(0))))
    inner = inner.withColumn("k", F.least(F.size("ws"), F.lit(RUN)))
    found = docs.join(inner.where("k = 0"), F.contains("body", c("item"))).select("doc_id", "item_id")
    for k in sorted(r["k"] for r in inner.where("k > 0").select("k").distinct().collect()):
        run = inner.where(c("k") == k).select("item_id", "item", F.xxhash64(*[F.get("ws", F.lit(j)) for j in range(k)]).alias("run"))
        split = docs.withColumn("ws", words("body")).where(F.size("ws") >= k)
        runs = F.transform(F.sequence(F.lit(0), F.size("ws") - k), lambda i: F.xxhash64(*[F.get(c("ws"), i + j) for j in range(k)]))  # noqa: B023
        may = split.select("doc_id", F.explode_outer(F.array_distinct(runs)).alias("run")).join(run.select("item_id", "run"), "run").select("doc_id", "item_id").distinct()
        held = may.join(run.select("item_id", "item").distinct(), "item_id").join(docs, "doc_id").where(F.contains("body", c("item")))
        found = found.union(held.select("doc_id", "item_id"))
    return found.distinct()


@query
def final_typed_rows(spark, sf_dir):
    docs = W.text_documents(spark, sf_dir, "orders")
    return finish.typed_rows(docs, "_id bigint, _status string, total double").select("_id", "_status", "total")


def _page_counts(path: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs, found = W.text_index(spark, sf_dir, "pages")
        return docs.transform(prefilter(path, index=found)).select("doc_id", finish.native_xpath(f"count({path})", "long").alias("n"))

    return run


QUERIES["final_pages_nav"] = _page_counts("//nav/ul/li/a")
QUERIES["final_pages_ads"] = _page_counts('//div[@class="ad"]')


@query
def events_narrow(spark, sf_dir):
    """Parse events of one order's prices: all other documents are never read."""
    docs, found = W.text_index(spark, sf_dir, "orders")
    events = docs.transform(prefilter(W.NARROW, index=found, output="events"))
    return events.where("kind = 'chars'").select("doc_id", c("text").alias("price"))


@query
def events_cursor(spark, sf_dir):
    """An interactive reader on one conversation: from its last answer back to the first, then on to the end."""
    docs, found = W.text_index(spark, sf_dir, "conversations")
    roots = roots_of("//assistant", found).join(found.nodes.select("doc_id", "s", "s_off", "e_off"), ["doc_id", "s"])
    one, last = roots.groupBy("doc_id").agg(F.max("s")).orderBy("doc_id").first()
    cursor = EventCursor(docs, one, roots)
    cursor.seek(last)
    out = [(0, cursor.next(1)[0][1])]
    cursor.seek(0)
    while event := cursor.next(1):
        if event[0][0] == "chars":
            out.append((len(out), event[0][2]))
    return spark.createDataFrame(out, "k int, text string")


# ---------------------------------------------------------------- baselines

R_LINES = '/order/lineitem[@flag="R"]'


@query
def base_full_tree(spark, sf_dir):
    docs = W.text_documents(spark, sf_dir, "orders")
    return docs.select("doc_id", finish.native_xpath(f"count({R_LINES})", "long").alias("n_matches"))


def _baseline(method):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs = W.text_documents(spark, sf_dir, "orders")
        return method(docs, R_LINES).select("doc_id", "n_matches")

    return run


QUERIES["base_library_tree"] = _baseline(baselines.library_tree)
QUERIES["base_lazy_tree"] = _baseline(baselines.lazy_tree)
QUERIES["base_full_events"] = _baseline(baselines.full_events)
QUERIES["base_automaton"] = _baseline(baselines.stream_automaton)


@query
def base_automaton_reverse(spark, sf_dir):
    docs = W.text_documents(spark, sf_dir, "conversations")
    return baselines.stream_automaton(docs, "//assistant/preceding-sibling::user").select("doc_id", "n_matches")


@query
def base_lazy_nested(spark, sf_dir):
    """Every element is a match, and so is all that lies in it."""
    docs = W.text_documents(spark, sf_dir, "orders")
    return baselines.lazy_tree(docs, "//*").select("doc_id", "n_matches")


@query
def base_automaton_ancestor(spark, sf_dir):
    docs = W.text_documents(spark, sf_dir, "orders")
    return baselines.stream_automaton(docs, "//price/ancestor::order").select("doc_id", "n_matches")


@query
def base_edge_join(spark, sf_dir):
    return baselines.edge_join(W.site_index(spark, sf_dir).nodes, ["site", "regions", "asia", "nation", "customer"]).select("s")


@query
def base_path_summary(spark, sf_dir):
    return baselines.by_label_path(W.site_index(spark, sf_dir).nodes, "/site/regions/asia/nation/customer").select("s")


@query
def base_theta(spark, sf_dir):
    return baselines.relational(W.site_index(spark, sf_dir).postings, "/site/regions/asia/nation").select("s", "e")


@query
def base_no_prefilter(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "orders")
    return docs.transform(prefilter("/order", index=found, bypass_at=0.0)).agg(F.count("*").alias("n"), F.sum("n_links").alias("n_links"))


# ---------------------------------------------------------------- measures


@query
def cost_reduction(spark, sf_dir):
    docs, found = W.text_index(spark, sf_dir, "conversations")
    nodes = docs.transform(prefilter("//system", index=found, output="nodes"))
    return nodes.agg(F.count("*").alias("n_kept")).join(found.nodes.agg(F.count("*").alias("n_all")))


@query
def cost_probes(spark, sf_dir):
    rows = measures.predicted_probe_table("/site/regions/asia/nation/customer/order", W.site_index(spark, sf_dir))
    return spark.createDataFrame([(k, *r) for k, r in enumerate(rows, 1)], "step int, n_contexts bigint, n_list bigint, n_probes bigint")


@query
def cost_selectivity(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    roots = roots_of(W.W2_SMALL, found, segment=W.SEGMENT).agg(F.sum((c("e") - c("s") + 1) / 2).alias("n"))
    return roots.join(found.nodes.agg(F.count("*").alias("all"))).select(F.round(100 * c("n") / c("all"), 2).alias("percent"))


@query
def cost_index_sizes(spark, sf_dir):
    return measures.index_sizes(W.site_index(spark, sf_dir).nodes).select("scheme", "n_rows")


@query
def cost_recall(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    out = []
    for path in (W.W1_WILD, W.W2, W.W2_SMALL, "//lineitem/ancestor::nation", "//supplier/following-sibling::customer"):
        (parsed,) = parse_path(path)
        exact = evaluate_exact(parsed, found.postings, segment=W.SEGMENT).select("doc_id", "s")
        missed = exact.join(roots_of(path, found, segment=W.SEGMENT), ["doc_id", "s"], "left_anti")
        out.append(missed.agg(F.count("*").alias("n_missed")).select(F.lit(path).alias("query"), "n_missed"))
    return reduce(DataFrame.unionByName, out)


@query
def cost_memory(spark, sf_dir):
    """Whole trees by peak memory against source bytes: documents whose tree takes over five times the source."""
    docs = sources.document_documents(spark, sf_dir)
    found = baselines.library_tree(docs, "/doc/line", memory=True).join(docs.select("doc_id", F.octet_length("body").alias("size")), "doc_id")
    return found.agg(F.count("*").alias("n_docs"), F.count_if(c("peak_bytes") > measures.TREE_FACTOR * c("size")).alias("n_over"))


@query
def cost_memory_prefiltered(spark, sf_dir):
    """Peak memory of the tree processor: documents with a candidate, and those whose tree takes less once reduced."""
    docs, found = W.text_index(spark, sf_dir, "conversations")
    reduced = docs.transform(prefilter("//system", index=found, bypass_at=2.0))
    before = baselines.library_tree(docs, "//system", memory=True).select("doc_id", c("peak_bytes").alias("whole"))
    after = baselines.library_tree(reduced, "//system", memory=True).select("doc_id", c("peak_bytes").alias("left"))
    return after.join(before, "doc_id").agg(F.count("*").alias("n_docs"), F.count_if(c("left") < c("whole")).alias("n_less"))


@query
def cost_buffered(spark, sf_dir):
    """Elements that an event processor keeps for a reverse axis, against what the prefilter holds of a message: nothing."""
    docs = W.text_documents(spark, sf_dir, "conversations")
    found = baselines.stream_automaton(docs, W.REVERSE[0])
    return found.agg(F.sum("n_buffered").alias("n_buffered"), F.sum("n_matches").alias("n_matches"))


@query
def cost_probes_made(spark, sf_dir):
    """Probes of a child step, document by document, against the bound."""
    _, found = W.text_index(spark, sf_dir, "pages")
    rows = probe_counts(index.elements(found.postings, "ul"), index.elements(found.postings, "li"), "child")
    return rows.agg(F.count("*").alias("n_docs"), F.sum("n_contexts").alias("n_contexts"), F.sum("n_list").alias("n_list"), F.count_if(c("probes") > c("bound")).alias("n_over"))


@query
def simplify_policy_sweep(spark, sf_dir):
    """Candidates and misses of each policy on three paths."""
    found = W.site_index(spark, sf_dir)
    parts = [measures.policy_table(p, found, segment=W.SEGMENT).select(F.lit(p).alias("query"), "policy", "n_candidates", "n_missed") for p in (W.W2, W.W2_SMALL, W.SUPPLIERS)]
    return reduce(DataFrame.unionByName, parts)


@query
def cost_completion(spark, sf_dir):
    docs = W.text_documents(spark, sf_dir, "documents")
    return measures.completes(docs, 50_000)


@query
def cost_size_sweep(spark, sf_dir):
    """Candidates and elements as the site document is copied."""
    out = []
    for k in W.COPIES:
        found = W.site_copies(spark, sf_dir, k)
        n = roots_of(W.W2, found, segment=W.SEGMENT).agg(F.count("*").alias("n_roots"))
        out.append(n.join(found.nodes.agg(F.count("*").alias("n_nodes"))).select(F.lit(k).alias("copies"), "n_roots", "n_nodes"))
    return reduce(DataFrame.unionByName, out)


# ---------------------------------------------------------------- streaming


def _to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    return streaming.run_to_end(stream, tempfile.mkdtemp(prefix="treesieve-stream-") if _local(stream) else W.new_folder(stream.sparkSession), mode=mode)


def _local(stream: DataFrame) -> bool:
    return not stream.sparkSession.conf.get("spark.checkpoint.dir", None)


@query
def stream_purchase_values(spark, sf_dir):
    docs = streaming.messages(streaming.read_events(spark, sf_dir))
    kept = _to_end(streaming.prefilter_stream(docs, W.MESSAGES))
    return kept.select("doc_id", finish.native_xpath("/event/value", "double").alias("value"))


@query
def stream_window_counts(spark, sf_dir):
    docs = streaming.messages(streaming.read_events(spark, sf_dir))
    found = _to_end(streaming.window_counts(streaming.prefilter_stream(docs, W.MESSAGES)), "complete")
    return found.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


@query
def stream_sessions(spark, sf_dir):
    found = _to_end(streaming.session_counts(streaming.read_events(spark, sf_dir), gap="12 hours"), "complete")
    return found.groupBy("user_id").agg(F.sum("n").alias("n_events"))


@query
def stream_dedup(spark, sf_dir):
    raw = streaming.read_events(spark, sf_dir).select("user_id", "event_type", c("ts").cast("timestamp").alias("ts"))
    return _to_end(raw.withWatermark("ts", "60 days").dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type"))


@query
def stream_static_join(spark, sf_dir):
    customers = sources.load(spark, sf_dir, "customer").select(c("c_custkey").alias("user_id"), "c_mktsegment")
    return _to_end(streaming.read_events(spark, sf_dir).join(customers, "user_id").select("event_id", "c_mktsegment"))


@query
def stream_reverse(spark, sf_dir):
    """Messages by an axis that leads back up."""
    docs = streaming.messages(streaming.read_events(spark, sf_dir))
    return _to_end(streaming.prefilter_stream(docs, '//value/ancestor::event[@type="purchase"]')).select("doc_id")


@query
def stream_stream_join(spark, sf_dir):
    return _to_end(streaming.views_before_purchases(streaming.read_events(spark, sf_dir)))


@query
def stream_sliding_counts(spark, sf_dir):
    docs = streaming.messages(streaming.read_events(spark, sf_dir))
    found = _to_end(streaming.window_counts(docs, "2 days", "1 day"), "complete")
    return found.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n")


# ---------------------------------------------------------------- surrounding operators


def _site(spark, sf_dir):
    return W.site_index(spark, sf_dir).nodes


@query
def rel_project_node_spans(spark, sf_dir):
    return _site(spark, sf_dir).select("name", ((c("e") - c("s") + 1) / 2).cast("bigint").alias("n_nodes"))


@query
def rel_filter_names(spark, sf_dir):
    found = _site(spark, sf_dir).where(c("name").isin("asia", "nation", "supplier") & c("s").between(1, 10**9) & ~c("parent_s").eqNullSafe(F.lit(None)))
    return found.groupBy("name").agg(F.count("*").alias("n"))


@query
def rel_join_broadcast_rare(spark, sf_dir):
    rare = _site(spark, sf_dir).where("name = 'asia'").select("doc_id", c("s").alias("parent_s"))  # one row: of a name at height 2
    return _site(spark, sf_dir).join(F.broadcast(rare), ["doc_id", "parent_s"]).select("name", "s", "e")


@query
def rel_join_edge(spark, sf_dir):
    up = _site(spark, sf_dir).where("name = 'customer'").select("doc_id", c("s").alias("parent_s"), c("e").alias("up_e"))
    return _site(spark, sf_dir).where("name = 'order'").hint("merge").join(up, ["doc_id", "parent_s"]).agg(F.count("*").alias("n"), F.sum("up_e").alias("ends"))


@query
def rel_join_containment(spark, sf_dir):
    """Nation of each order, by interval containment over position buckets."""
    width = 1 << 12
    nations = _site(spark, sf_dir).where("name = 'nation'").select(c("s").alias("ns"), c("e").alias("ne"), c("attrs")["id"].alias("nation"))
    nations = nations.withColumn("b", F.explode(F.sequence(F.floor(c("ns") / width), F.floor(c("ne") / width))))
    orders = _site(spark, sf_dir).where("name = 'order'").withColumn("b", F.floor(c("s") / width))
    return orders.join(nations, "b").where("s > ns AND e < ne").groupBy("nation").agg(F.count("*").alias("n"))


@query
def rel_nearest_container(spark, sf_dir):
    """Nation of each customer as the last one opened before it: within ranges of positions, then over the ranges."""
    both = _site(spark, sf_dir).where("name IN ('nation', 'customer')").withColumn("r", F.floor(c("s") / W.SEGMENT))
    both = both.withColumn("own", F.when(c("name") == "nation", c("attrs")["id"]))
    ranges = both.groupBy("doc_id", "r").agg(F.max_by("own", F.when(c("own").isNotNull(), c("s"))).alias("last"))
    before = Window.partitionBy("doc_id").orderBy("r").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.withColumn("carry", F.last("last", ignorenulls=True).over(before)).drop("last")
    within = Window.partitionBy("doc_id", "r").orderBy("s").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("near", F.last("own", ignorenulls=True).over(within)).join(ranges, ["doc_id", "r"])
    return found.where("name = 'customer'").groupBy(F.coalesce("near", "carry").alias("nation")).agg(F.count("*").alias("n"))


@query
def rel_orders_without_lineitem(spark, sf_dir):
    nodes = _site(spark, sf_dir)
    lines = nodes.where("name = 'lineitem'").select("doc_id", c("parent_s").alias("s"))
    return nodes.where("name = 'order'").join(lines, ["doc_id", "s"], "left_anti").select(c("attrs")["id"].alias("id"))


@query
def rel_outer_orders(spark, sf_dir):
    orders, lines = sources.load(spark, sf_dir, "orders"), sources.load(spark, sf_dir, "lineitem")
    n = lines.groupBy(c("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("n"))
    return orders.join(n, "o_orderkey", "left").select("o_orderkey", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))


@query
def rel_agg_name_counts(spark, sf_dir):
    return _site(spark, sf_dir).groupBy("name").agg(F.count("*").alias("n"), F.count_distinct("h").alias("n_heights"), F.max("e").alias("last"))


@query
def rel_rollup_region_nation(spark, sf_dir):
    t = lambda x: sources.load(spark, sf_dir, x)
    rows = t("customer").join(t("nation"), c("c_nationkey") == c("n_nationkey")).join(t("region"), c("n_regionkey") == c("r_regionkey"))
    return rows.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


def _customers(spark, sf_dir):
    t = lambda x: sources.load(spark, sf_dir, x)
    return t("customer").join(t("nation"), c("c_nationkey") == c("n_nationkey")).join(t("region"), c("n_regionkey") == c("r_regionkey"))


@query
def rel_cube_region_segment(spark, sf_dir):
    return _customers(spark, sf_dir).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"))


@query
def rel_grouping_sets(spark, sf_dir):
    rows = _customers(spark, sf_dir)
    return rows.groupingSets([[c("r_name")], [c("n_name"), c("c_mktsegment")], []], "r_name", "n_name", "c_mktsegment").agg(F.count("*").alias("n"))


@query
def rel_unpivot_positions(spark, sf_dir):
    rows = _site(spark, sf_dir).where("name = 'nation'").select("s", "e", c("h").cast("bigint").alias("h"))
    return rows.unpivot("s", ["e", "h"], "what", "value")


@query
def rel_full_outer(spark, sf_dir):
    """Nodes and their counts from two sides: names of the orders' forest and of the pages'."""
    count = lambda kind, n: W.text_index(spark, sf_dir, kind)[1].nodes.groupBy("name").agg(F.count("*").alias(n))
    return count("features", "n_features").join(count("conversations", "n_conversations"), "name", "full_outer")


@query
def rel_sample_stats(spark, sf_dir):
    """Statistics of a sample of documents, a quarter by a hash of their ids."""
    nodes = W.text_index(spark, sf_dir, "conversations")[1].nodes
    return nodes.where(F.md5(c("doc_id").cast("string")) < "4").groupBy("name").agg(F.count("*").alias("n"), F.count_distinct("doc_id").alias("n_docs"))


@query
def rel_pivot_costs(spark, sf_dir):
    rows = _site(spark, sf_dir).where("name IN ('name', 'supplier', 'customer')")
    return rows.groupBy("h").pivot("name", ["name", "supplier", "customer"]).agg(F.count(F.lit(1))).na.fill(0).selectExpr("h", "name AS names", "supplier AS suppliers", "customer AS customers")


@query
def rel_rank_heavy_names(spark, sf_dir):
    n = _site(spark, sf_dir).groupBy("name").agg(F.count("*").alias("n"))
    w = Window.partitionBy(F.lit(1)).orderBy(c("n").desc())  # a row for each name
    return n.select("name", "n", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense_place"))


@query
def rel_adjacent_siblings(spark, sf_dir):
    w = Window.partitionBy("doc_id", "parent_s").orderBy("s")
    return _site(spark, sf_dir).where("name IN ('nation')").select("s", F.lag("s").over(w).alias("before"), F.lead("s").over(w).alias("after"))


@query
def rel_running_max_end(spark, sf_dir):
    """The furthest end of all nodes that start before: within ranges of positions, then over the ranges."""
    rows = _site(spark, sf_dir).select("doc_id", "s", "e", F.floor(c("s") / W.SEGMENT).alias("r"))
    before = Window.partitionBy("doc_id").orderBy("r").rowsBetween(Window.unboundedPreceding, -1)
    ranges = rows.groupBy("doc_id", "r").agg(F.max("e").alias("m")).withColumn("carry", F.max("m").over(before)).drop("m")
    within = Window.partitionBy("doc_id", "r").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("m", F.max("e").over(within)).join(ranges, ["doc_id", "r"]).select("s", F.greatest("m", "carry").alias("furthest"))


@query
def rel_topk_keys(spark, sf_dir):
    n = W.site_index(spark, sf_dir).postings.groupBy("name").agg(F.count("*").alias("n"))
    return n.orderBy(c("n").desc(), "name").limit(5)


@query
def rel_union_paths(spark, sf_dir):
    return roots_of("/site/regions/asia|/site/regions/africa|//supplier", W.site_index(spark, sf_dir), segment=W.SEGMENT).select("name", "s")


@query
def rel_except_check(spark, sf_dir):
    found = W.site_index(spark, sf_dir)
    sweep = roots_of("/site/regions/asia/nation", found).select("s", "e")
    theta = baselines.relational(found.postings, "/site/regions/asia/nation").select("s", "e")
    return sweep.exceptAll(theta).union(theta.exceptAll(sweep)).agg(F.count("*").alias("n_different"))


@query
def rel_exists_returned(spark, sf_dir):
    for name in ("orders", "lineitem"):
        sources.load(spark, sf_dir, name).createOrReplaceTempView(f"treesieve_{name}")
    return spark.sql(
        "WITH o AS (SELECT o_orderkey, o_orderstatus FROM treesieve_orders) SELECT o_orderstatus, count(*) AS n FROM o "
        "WHERE EXISTS (SELECT 1 FROM treesieve_lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') GROUP BY o_orderstatus"
    )


@query
def fn_json_props(spark, sf_dir):
    events = sources.load(spark, sf_dir, "events")
    return events.groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@query
def fn_url_hosts(spark, sf_dir):
    return sources.load(spark, sf_dir, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count("*").alias("n"))


@query
def fn_dates(spark, sf_dir):
    orders = sources.load(spark, sf_dir, "orders")
    return orders.groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("n"))
