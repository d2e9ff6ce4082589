"""Cost and accuracy measures, as rows (query, variant, metric, value)."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import COST
from .operators.analyze import evaluate_exact
from .operators.axes import predicted_probes
from .operators.index import build_postings, edge_index, path_summary
from .plans.simplify import POLICIES, simplify, weights_of
from .plans.xpath import parse_path
from .prefilter import Index

#: A full tree takes about this many times its document's bytes.
TREE_FACTOR = 5.0


def rows(spark: SparkSession, found: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(q, v, m, float(x)) for q, v, m, x in found], COST)


def seconds(action: Callable[[], DataFrame]) -> float:
    """Run time, the result written to nowhere."""
    began = time.perf_counter()
    action().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def best_of(action: Callable[[], DataFrame], runs: int = 3) -> float:
    return min(seconds(action) for _ in range(runs))


def overhead(filtered: float, plain: float) -> float:
    """How much longer the two phases took than the plain way, as a share of it."""
    return (filtered - plain) / plain


def speed_up(filtered: float, plain: float) -> float:
    return plain / filtered


def completes(docs: DataFrame, budget_bytes: float, factor: float = TREE_FACTOR) -> DataFrame:
    """(n_docs, n_fit): documents, and those whose tree would fit the budget; the others count as not finished."""
    fits = F.octet_length("body") * factor <= budget_bytes
    return docs.agg(F.count("*").alias("n_docs"), F.count_if(fits).alias("n_fit"))


def throughput(docs_bytes: float, secs: float) -> float:
    return docs_bytes / 1e6 / secs


def reduction(docs: DataFrame, reduced: DataFrame) -> DataFrame:
    """(n_docs, n_reduced, chars, chars_left): how much of the source is left."""
    a = docs.agg(F.count("*").alias("n_docs"), F.sum(F.length("body")).alias("chars"))
    b = reduced.agg(F.count("*").alias("n_reduced"), F.coalesce(F.sum(F.length("body")), F.lit(0)).alias("chars_left"))
    return a.join(b)


def policy_table(path: str, index: Index, policies: dict | None = None, **how) -> DataFrame:
    """For each policy: steps removed, postings read, candidates, misses (recall is 1 if none) and hits."""
    from .operators.analyze import candidate_roots

    (parsed,) = parse_path(path)
    exact = evaluate_exact(parsed, index.postings, **how).select("doc_id", "s")
    out = None
    for name, policy in (policies or POLICIES).items():
        plan = simplify(parsed, index.stats, policy)
        weights, _ = weights_of(parsed, index.stats)
        kept = {x.step for x in plan.links}
        read = sum(w or 0 for s, w in zip(parsed.steps, weights, strict=True) if s in kept)
        found = candidate_roots(plan, index.postings, **how).select("doc_id", "s")
        marked = found.withColumn("c", F.lit(1)).join(exact.withColumn("x", F.lit(1)), ["doc_id", "s"], "full")
        one = marked.agg(
            F.count("c").alias("n_candidates"), F.count("x").alias("n_exact"), F.count_if(F.col("c").isNull()).alias("n_missed")
        ).select(F.lit(name).alias("policy"), F.lit(plan.removed).alias("n_removed"), F.lit(read).cast("bigint").alias("n_read"), "n_candidates", "n_exact", "n_missed")
        out = one if out is None else out.unionByName(one)
    return out


def predicted_probe_table(path: str, index: Index) -> list[tuple[int, int, int]]:
    """(contexts at most, list, probes at most) of each step, from the statistics."""
    (parsed,) = parse_path(path)
    weights, total = weights_of(parsed, index.stats)
    lists = [total if w is None else w for w in weights]
    return [(a, b, predicted_probes(a, b)) for a, b in zip(lists, lists[1:], strict=False)]


def index_sizes(nodes: DataFrame) -> DataFrame:
    """(scheme, n_rows, n_bytes): each index scheme's rows, and its bytes at 8 for a position, 4 for a height, and its names."""
    width = {"name": F.octet_length("name")}
    schemes = {
        "plain": (build_postings(nodes, height=False, parent=False), 24),
        "height": (build_postings(nodes, parent=False), 28),
        "height_parent": (build_postings(nodes), 36),
    }
    out = None
    for scheme, (df, fixed) in schemes.items():
        one = df.agg(F.count("*").alias("n_rows"), F.sum(width["name"] + fixed).cast("bigint").alias("n_bytes")).withColumn("scheme", F.lit(scheme))
        out = one if out is None else out.unionByName(one)
    edges = edge_index(nodes).agg(F.count("*").alias("n_rows"), F.sum(F.octet_length("parent_name") + F.octet_length("child_name") + 24).cast("bigint").alias("n_bytes")).withColumn("scheme", F.lit("edges"))
    paths = path_summary(nodes).agg(F.count("*").alias("n_rows"), F.sum(F.octet_length("path") + 16).cast("bigint").alias("n_bytes")).withColumn("scheme", F.lit("paths"))
    return out.unionByName(edges).unionByName(paths).select("scheme", "n_rows", "n_bytes")


def same_answers(a: DataFrame, b: DataFrame) -> bool:
    """Whether two answers are equal as bags."""
    return not a.exceptAll(b).head(1) and not b.exceptAll(a).head(1)
