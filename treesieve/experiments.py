"""The experiments end to end, as rows (query, variant, metric, value)."""

from __future__ import annotations

import json
import subprocess
import sys
import tempfile
import time
from pathlib import Path as File

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import measures as K
from . import workloads as W
from .functions import finish
from .model import NODE
from .operators import baselines
from .operators.analyze import candidate_roots, evaluate_exact
from .operators.axes import axis_step
from .operators.gather import external_links, kept_nodes
from .operators.index import build_postings, elements
from .operators.scan import scan_nodes
from .plans.simplify import POLICIES, simplify
from .plans.xpath import parse_path
from .prefilter import prefilter, roots_of, stored
from .sources.shared import new_folder, written

NOT_FINISHED = float("nan")


def size_sweep(spark: SparkSession, sf_dir: str, path: str, copies: tuple[int, ...] = W.COPIES, *, budget_bytes: float = 1e9, runs: int = 1) -> DataFrame:
    """Both tables' experiment: the query over ever larger documents.

    For the plain way, evaluation over all nodes (no simplification, nothing
    left out), and for the prefilter: seconds, nodes, the estimated tree in
    bytes, and whether that tree would fit the budget.
    """
    out: list[tuple] = []
    (parsed,) = parse_path(path)
    for k in copies:
        site = W.site_index(spark, sf_dir, k)
        nodes = site.nodes.count()
        # a node's share of a document as text: two tags with its name, and its tree
        width = site.nodes.agg(F.sum(2 * F.length("name") + 5)).first()[0]

        def reduced() -> DataFrame:
            return kept_nodes(roots_of(path, site, segment=W.SEGMENT), site.nodes.drop("attrs"), segment=W.SEGMENT)

        left = reduced().count()
        for variant, n, action in (
            ("plain", nodes, lambda: elements(site.postings).join(evaluate_exact(parsed, site.postings, segment=W.SEGMENT), ["doc_id", "s"], "left")),
            ("prefilter", left, reduced),
        ):
            tree = K.TREE_FACTOR * width * n / nodes
            fits = tree <= budget_bytes
            out.append((path, f"{variant} x{k}", "seconds", K.best_of(action, runs) if fits else NOT_FINISHED))
            out += [(path, f"{variant} x{k}", "nodes", n), (path, f"{variant} x{k}", "tree_bytes", tree), (path, f"{variant} x{k}", "finished", fits)]
    return K.rows(spark, out)


def policy_sweep(spark: SparkSession, sf_dir: str, paths: tuple[str, ...] = (W.W1_WILD, W.W2, W.W2_SMALL)) -> DataFrame:
    """Steps removed, postings read, candidates and misses under each policy."""
    site = W.site_index(spark, sf_dir)
    out: list[tuple] = []
    for path in paths:
        for r in K.policy_table(path, site, segment=W.SEGMENT).collect():
            out += [(path, r["policy"], m, r[m]) for m in ("n_removed", "n_read", "n_candidates", "n_exact", "n_missed")]
    return K.rows(spark, out)


def index_ablation(spark: SparkSession, sf_dir: str, runs: int = 1) -> DataFrame:
    """Sizes of the index schemes, and a child step with and without the height column."""
    site = W.site_index(spark, sf_dir)
    out = [("index", r["scheme"], m, r[m]) for r in K.index_sizes(site.nodes).collect() for m in ("n_rows", "n_bytes")]
    u, v = elements(site.postings, "nation"), elements(site.postings, "name")
    out.append(("nation/name", "height", "seconds", K.best_of(lambda: axis_step(u, v, "child", segment=W.SEGMENT), runs)))
    # without heights the nearest element around a node has to be found first
    plain = build_postings(site.nodes, height=False, parent=False)

    def nearest() -> DataFrame:
        opens = plain.where("kind = 'e'").select("doc_id", F.col("s").alias("at"), F.lit(1).alias("step"), "name", "s")
        closes = plain.where("kind = 'e'").select("doc_id", F.col("e").alias("at"), F.lit(-1).alias("step"), "name", "s")
        both = opens.unionByName(closes)
        w = Window.partitionBy("doc_id").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
        depth = both.withColumn("depth", F.sum("step").over(w)).where("step = 1")
        holder = Window.partitionBy("doc_id", "k").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
        heads = depth.withColumn("k", F.col("depth")).withColumn("head", F.col("name")).select("doc_id", "at", "k", "head", F.lit(None).cast("string").alias("name"))
        tails = depth.select("doc_id", "at", (F.col("depth") - 1).alias("k"), F.lit(None).cast("string").alias("head"), "name")
        found = heads.unionByName(tails).withColumn("up", F.last("head", ignorenulls=True).over(holder))
        return found.where("name = 'name' AND up = 'nation'")

    out.append(("nation/name", "no_height", "seconds", K.best_of(nearest, runs)))
    return K.rows(spark, out)


def narrow_and_broad(spark: SparkSession, sf_dir: str, runs: int = 1) -> DataFrame:
    """Speed-up over the event pass and the trees for a narrow query, overhead for one that returns nearly everything."""
    docs, index = W.text_index(spark, sf_dir, "orders")
    narrow, broad = '/order[@id="order77"]/lineitem/price', "/order"
    answers = lambda df: finish.answer(df, narrow + "/text()")
    count = lambda df: df.select("doc_id", finish.native_xpath("count(/order/lineitem)", "long"))
    t = {
        "prefilter": K.best_of(lambda: answers(docs.transform(prefilter(narrow, index=index))), runs),
        "full_tree": K.best_of(lambda: answers(docs), runs),
        "full_events": K.best_of(lambda: baselines.full_events(docs, narrow), runs),
        "lazy_tree": K.best_of(lambda: baselines.lazy_tree(docs, narrow), runs),
        "automaton": K.best_of(lambda: baselines.stream_automaton(docs, narrow), runs),
    }
    out = [(narrow, v, "seconds", x) for v, x in t.items()]
    out += [(narrow, v, "speed_up", K.speed_up(t["prefilter"], x)) for v, x in t.items() if v != "prefilter"]
    b = {"prefilter": K.best_of(lambda: count(docs.transform(prefilter(broad, index=index))), runs), "plain": K.best_of(lambda: count(docs), runs)}
    out += [(broad, v, "seconds", x) for v, x in b.items()]
    out.append((broad, "prefilter", "overhead", K.overhead(b["prefilter"], b["plain"])))
    size = docs.agg(F.sum(F.length("body"))).first()[0]
    out += [(broad, v, "mb_per_second", K.throughput(size, x)) for v, x in b.items()]
    return K.rows(spark, out)


def pruning(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links and pruned nodes of the region query, and characters left of each forest's documents."""
    site = W.site_index(spark, sf_dir)
    kept = kept_nodes(roots_of(W.W2, site, segment=W.SEGMENT), site.nodes.drop("attrs"), segment=W.SEGMENT)
    links = external_links(kept, site.nodes).agg(F.count("*"), F.sum("n_nodes")).first()
    out = [(W.W2, "site", "n_links", links[0]), (W.W2, "site", "n_pruned", links[1])]
    for kind, path in (("pages", "//nav/ul/li/a"), ("conversations", "//assistant"), ("features", W.FEATURES)):
        docs, index = W.text_index(spark, sf_dir, kind)
        r = K.reduction(docs, docs.transform(prefilter(path, index=index, bypass_at=2.0))).first()
        out += [(path, kind, m, r[m]) for m in ("n_docs", "n_reduced", "chars", "chars_left")]
    return K.rows(spark, out)


def rarest_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Candidates when each policy's plan is evaluated."""
    site = W.site_index(spark, sf_dir)
    (parsed,) = parse_path(W.W1_WILD)
    found = [(W.W1_WILD, p, "n_candidates", candidate_roots(simplify(parsed, site.stats, p), site.postings, segment=W.SEGMENT).count()) for p in POLICIES]
    return K.rows(spark, found)


# ---------------------------------------------------------------- one document of growing size against trees in memory

_PROCESSOR = """
import resource, sys, time
from xml.dom import minidom, pulldom
sys.path.insert(0, sys.argv[5])
from treesieve.operators.states import pulled, walk
from treesieve.plans.xpath import parse_path
file, path, kind, most = sys.argv[1:5]
most = int(most) + int(open("/proc/self/statm").read().split()[0]) * resource.getpagesize()
resource.setrlimit(resource.RLIMIT_AS, (most, most))
peak = lambda: int(open("/proc/self/status").read().split("VmHWM:")[1].split()[0])
base = peak()
began = time.perf_counter()
(parsed,) = parse_path(path)
n = len(walk([minidom.parse(file)], parsed.steps)) if kind == "tree" else pulled(pulldom.parse(file), parsed.steps)[0]
print(n, time.perf_counter() - began, (peak() - base) / 1024)
"""


def processed(file: str, path: str, kind: str, budget_mb: int, limit_s: int = 120) -> tuple[int, float, float] | None:
    """(matches, seconds, MB) of a processor in a process of its own; None if it ran out of memory or time."""
    home = str(File(__file__).resolve().parent.parent)
    try:
        run = subprocess.run(
            [sys.executable, "-c", _PROCESSOR, file, path, kind, str(budget_mb << 20), home], capture_output=True, text=True, timeout=limit_s, env={"MALLOC_ARENA_MAX": "1"}
        )
    except subprocess.TimeoutExpired:
        return None
    if run.returncode:
        return None
    n, seconds, mb = run.stdout.split()
    return int(n), float(seconds), float(mb)


def site_text(spark: SparkSession, sf_dir: str) -> str:
    """The site document as text, one copy."""
    nodes = W.site_index(spark, sf_dir).nodes
    shown = F.array_join(F.transform(F.array_sort(F.map_entries("attrs")), lambda p: F.concat(F.lit(" "), p["key"], F.lit('="'), p["value"], F.lit('"'))), "")
    marks = nodes.select(F.col("s").alias("at"), F.concat(F.lit("<"), "name", shown, F.lit(">")).alias("tag")).union(nodes.select("e", F.concat(F.lit("</"), "name", F.lit(">"))))
    return "".join(marks.orderBy("at").toPandas()["tag"])


def grafted(spark: SparkSession, text: str, copies: int) -> tuple[DataFrame, DataFrame]:
    """(document, its nodes): that many copies of a document below one root; the nodes of one copy are scanned and shifted."""
    one = written(scan_nodes(spark.createDataFrame([(0, text)], "doc_id bigint, body string")), "copy")
    size = one.agg(F.max("e")).first()[0]
    k = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("k")
    at = lambda c: (F.col(c) + 1 + F.col("k") * size).cast("bigint").alias(c)
    off = lambda c: (F.col(c) + len("<sites>") + F.col("k") * len(text)).cast("bigint").alias(c)
    own = one.select("*", k).select(
        "doc_id", "name", at("s"), at("e"), (F.col("h") + 1).alias("h"), F.coalesce(at("parent_s"), F.lit(1)).cast("bigint").alias("parent_s"), off("s_off"), off("o_off"), off("e_off"), "attrs"
    )
    end = len("<sites>") + copies * len(text) + len("</sites>")
    root = spark.createDataFrame([(0, "sites", 1, 2 + copies * size, 0, None, 0, len("<sites>"), end, {})], NODE)
    body = "<sites>" + text * copies + "</sites>"
    return spark.createDataFrame([(0, body)], "doc_id bigint, body string"), root.unionByName(own)


def tables(spark: SparkSession, sf_dir: str, *, budget_mb: int = 400, copies: tuple[int, ...] = W.COPIES) -> list[dict]:
    """Both measured queries over one document of growing size: the same processors on it and on what the prefilter leaves.

    Seconds of the prefilter are those of loading the index, evaluating and
    writing the reduced document; building the index is told apart.  A
    processor that does not finish within the memory is None.
    """
    text, out = site_text(spark, sf_dir), []
    queries = {"one_node": W.W1_WILD, "region": W.W2_SMALL}
    with tempfile.TemporaryDirectory() as folder:
        for k in copies:
            docs, nodes = grafted(spark, text, k)
            began = time.perf_counter()
            index = stored(nodes, new_folder(spark))
            built = time.perf_counter() - began
            whole = f"{folder}/{k}.xml"
            File(whole).write_text(docs.first()["body"])
            for name, path in queries.items():
                asked = "/sites" + path
                began = time.perf_counter()
                left = docs.transform(prefilter(asked, index=index, segment=W.SEGMENT, bypass_at=2.0)).collect()
                phase1 = time.perf_counter() - began
                reduced = f"{folder}/{k}-{name}.xml"
                File(reduced).write_text(left[0]["body"] if left else "<sites></sites>")
                row = {"query": name, "copies": k, "mb": round(File(whole).stat().st_size / 1e6, 2), "reduced_mb": round(File(reduced).stat().st_size / 1e6, 3), "index_s": round(built, 2), "prefilter_s": round(phase1, 2)}
                for kind in ("tree", "lazy"):
                    for side, file in (("whole", whole), ("reduced", reduced)):
                        found = processed(file, asked, kind, budget_mb)
                        row[f"{kind}_{side}"] = None if found is None else {"matches": found[0], "s": round(found[1], 2), "mb": round(found[2], 1)}
                out.append(row)
            File(whole).unlink()
    return out


ALL = {
    "one_node": lambda spark, sf_dir: size_sweep(spark, sf_dir, W.W1_WILD),
    "region": lambda spark, sf_dir: size_sweep(spark, sf_dir, W.W2_SMALL),
    "policies": policy_sweep,
    "index": index_ablation,
    "narrow_and_broad": narrow_and_broad,
    "pruning": pruning,
    "rarest_step": rarest_step,
}


def main(args: list[str]) -> None:
    """python -m treesieve.experiments NAME SF_DIR [FILE]: tables, or one of ALL, as JSON."""
    name, sf_dir, *rest = args
    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    found = tables(spark, sf_dir) if name == "tables" else [r.asDict() for r in ALL[name](spark, sf_dir).collect()]
    text = json.dumps(found, indent=1)
    File(rest[0]).write_text(text + "\n") if rest else print(text)
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1:])
