"""The prefilter in one call: docs.transform(prefilter(path)) before any consumer."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.analyze import contexts_of, step_nodes
from .operators.events import candidate_events, events_few, reduced_few
from .operators.gather import candidate_documents, external_links, kept_nodes, outermost, split_documents, witnesses
from .operators.index import build_postings, key_stats, load, save
from .operators.scan import scan_nodes
from .plans.simplify import DEFAULT, Plan, Policy, simplify, weights_of
from .plans.xpath import Path, parse_path
from .sources.shared import written


@dataclass(frozen=True)
class Index:
    """What phase 1 reads: nodes, postings and key statistics.  Build it once, use it for many queries."""

    nodes: DataFrame
    postings: DataFrame
    stats: DataFrame
    markup: str = "xml"


def build_index(docs: DataFrame, *, markup: str = "xml") -> Index:
    nodes = scan_nodes(docs, markup=markup)
    postings = build_postings(nodes)
    return Index(nodes, postings, key_stats(postings), markup)


def index_of_nodes(nodes: DataFrame) -> Index:
    postings = build_postings(nodes)
    return Index(nodes, postings, key_stats(postings))


def stored(nodes: DataFrame, path: str, *, markup: str = "xml", in_order: bool = False) -> Index:
    """The index of nodes written to files, each part from the one written before, and read again.

    ``in_order``: the nodes come by document already, so they are not dealt out
    anew, for which they would be made twice.
    """
    spark = nodes.sparkSession

    def kept(df: DataFrame, part: str) -> DataFrame:
        df.write.mode("overwrite").parquet(f"{path}/{part}")
        return spark.read.parquet(f"{path}/{part}")

    dealt = nodes if in_order else nodes.repartitionByRange("doc_id", "s")
    nodes = kept(dealt.sortWithinPartitions("doc_id", "s"), "nodes")  # few documents are few row groups
    save(build_postings(nodes), f"{path}/postings")
    postings = load(spark, f"{path}/postings")
    return Index(nodes, postings, kept(key_stats(postings), "stats"), markup)


def plans_of(path: str, index: Index, policy: str | Policy = DEFAULT, *, scan_ok: bool = False) -> list[Plan]:
    return [simplify(p, index.stats, policy, scan_ok=scan_ok) for p in parse_path(path)]


def lists_of(plan: Plan, index: Index) -> list[int]:
    """The length of each link's list; that of all elements for nameless steps."""
    weights, total = weights_of(Path(plan.absolute, tuple(x.step for x in plan.links)), index.stats)
    return [total if w is None else w for w in weights]


def roots_of(path: str, index: Index, policy: str | Policy = DEFAULT, *, scan_ok: bool = False, **how) -> DataFrame:
    """Candidate roots of all paths of a union, by way of the rarest steps; nothing is read if a step has no list."""
    plans = plans_of(path, index, policy, scan_ok=scan_ok)
    if why := next((p.bypass for p in plans if p.bypass), ""):
        raise ValueError(f"not answerable by the index: {why}")
    found = []
    for p in plans:
        lists = lists_of(p, index)
        found.append(contexts_of(p, index.postings, weights=lists, **how)[-1] if min(lists) else nothing(index.postings))
    return reduce(DataFrame.unionByName, found).distinct()


def nothing(df: DataFrame) -> DataFrame:
    return df.sparkSession.createDataFrame([], df.schema)


def coverage(roots: DataFrame, nodes: DataFrame, *, segment: int | None = None) -> DataFrame:
    """(doc_id, share): the share of each document's elements that lies in candidate fragments."""
    inside = outermost(roots, segment=segment).groupBy("doc_id").agg(F.sum((F.col("e") - F.col("s") + 1) / 2).alias("n"))
    whole = nodes.where("h = 0").groupBy("doc_id").agg(F.sum((F.col("e") - F.col("s") + 1) / 2).alias("all"))
    return whole.join(inside, "doc_id", "left").select("doc_id", (F.coalesce("n", F.lit(0)) / F.col("all")).alias("share"))


#: Up to this many nodes of a rare step, their documents' ids are named in the filters of the files; up to the second, sent to every executor.
FEW, RARE = 1_000, 200_000
#: Bytes of a document up to which it is evaluated in memory if only few are concerned.
SMALL = 4 << 20
#: Elements from which sweeps over the index of small documents move more than one reading of the texts, and the share of documents that then has to be concerned.
MANY, MOST = 1_000_000, 0.5


def narrowed(plans: list[Plan], lists: list[list[int]], index: Index, docs: DataFrame) -> tuple[Index, DataFrame, bool]:
    """Index and documents less those that miss the rarest step of every plan, and whether their ids were few enough to name.

    A candidate needs all steps of its plan in its document.  The lists' lengths
    are known: if they are few, their documents' ids reach the scans as literals,
    and files sorted by document are read in a few places; more are broadcast up
    to a bound; else nothing changes.
    """
    ids, most = [], 0
    for plan, own in zip(plans, lists, strict=True):
        rare = min(range(len(own)), key=own.__getitem__)
        most += own[rare]
        if own[rare] > RARE:
            return index, docs, False
        if own[rare]:
            ids.append(step_nodes(index.postings, plan.links[rare].step).select("doc_id"))
    if not ids:
        return Index(nothing(index.nodes), nothing(index.postings), index.stats, index.markup), nothing(docs), False
    found = reduce(DataFrame.union, ids).distinct()
    if most <= FEW:
        few = sorted(r[0] for r in found.collect())
        keep = lambda df: df.where(F.col("doc_id").isin(few))
    else:
        sent = F.broadcast(found)
        keep = lambda df: df.join(sent, "doc_id", "left_semi")
    return Index(keep(index.nodes), keep(index.postings), index.stats, index.markup), keep(docs), most <= FEW


def concerns_most(plans: list[Plan], index: Index, docs: DataFrame) -> bool:
    """Whether the index is large and yet leaves out few documents, as the statistics tell, so that nearly all texts will be read anyway.

    A plan concerns no more documents than hold its rarest step.
    """
    rows = index.stats.where(F.col("n_docs") > 1).select("kind", "name", "n_nodes", "n_docs")
    names = {x.step.test for p in plans for x in p.links if x.step.named} | {f"{k.name}={k.value}" for p in plans for x in p.links for k in x.step.keys}
    held = {(r["kind"], r["name"]): r["n_docs"] for r in rows.where(F.col("name").isin(sorted(names))).collect()}
    if (index.stats.where("kind = 'e'").agg(F.sum("n_nodes")).first()[0] or 0) < MANY:
        return False
    every = docs.count()

    def concerned(plan: Plan) -> int:
        own = [[held.get(("e", x.step.test), 0)] * x.step.named + [held.get(("a", f"{k.name}={k.value}"), 0) for k in x.step.keys] for x in plan.links]
        return min((n for found in own for n in found), default=every)

    return max(map(concerned, plans)) >= MOST * every


def covers(plans: list[Plan], index: Index, share: float) -> bool:
    """Whether the statistics alone say that the query returns at least that share of everything.

    Only for paths without predicates of which no step's spans, summed, fall below it.
    """
    links = [x for p in plans for x in p.links]
    if any(x.step.predicates for x in links) or share > 1:
        return False
    names = sorted({x.step.test for x in links})
    rows = index.stats.where("kind = 'e'").groupBy(F.when(F.col("name").isin(names), F.col("name")).otherwise("").alias("k")).agg(
        F.sum("span_sum").alias("span"), F.sum("n_nodes").alias("n")
    ).collect()
    total = 2 * sum(r["n"] for r in rows)
    spans = {r["k"]: r["span"] for r in rows}
    return total > 0 and all(spans.get(n, 0) >= share * total for n in names)


def prefilter(
    path: str,
    *,
    index: Index | None = None,
    policy: str | Policy = DEFAULT,
    output: str = "text",
    bypass_at: float = 0.8,
    scan_ok: bool = False,
    markup: str = "xml",
    segment: int | None = None,
) -> Callable[[DataFrame], DataFrame]:
    """A transformation of (doc_id, body) that keeps what the query may need.

    output is "text" (reduced documents), "split" (doc_id, s, body: a row for
    each fragment with its ancestors, for documents too large for one row),
    "nodes", "links" or "events".  Documents of which candidates cover bypass_at
    or more are passed on whole, as are all if the query is one that the index
    must not answer; documents without a candidate are left out.  ``segment``
    is the number of positions that a task takes of one huge document.
    """

    def run(docs: DataFrame) -> DataFrame:
        found = index or build_index(docs, markup=markup)
        plans = plans_of(path, found, policy, scan_ok=scan_ok)
        if any(p.bypass for p in plans):
            return docs.select("doc_id", "body").withColumn("n_links", F.lit(0).cast("bigint")) if output == "text" else found.nodes
        if output == "text" and covers(plans, found, bypass_at):
            return docs.select("doc_id", "body").withColumn("n_links", F.lit(0).cast("bigint"))
        lists = [lists_of(p, found) for p in plans]
        if not any(min(own) for own in lists) and output == "text":  # some step of every plan has no list at all
            return nothing(docs.select("doc_id", "body").withColumn("n_links", F.lit(0).cast("bigint")))
        found, docs, few = narrowed(plans, lists, found, docs)
        if few and output in ("text", "events") and (docs.agg(F.max(F.octet_length("body"))).first()[0] or 0) <= SMALL:
            if output == "events":
                return events_few(docs, plans, markup=found.markup)
            return reduced_few(docs, plans, markup=found.markup, bypass_at=bypass_at)
        if output == "text" and concerns_most(plans, found, docs) and (docs.agg(F.max(F.octet_length("body"))).first()[0] or 0) <= SMALL:
            return reduced_few(docs, plans, markup=found.markup, bypass_at=bypass_at)
        nodes = found.nodes.drop("attrs")
        roots, stubs, whole = [], [], []
        for plan, own in zip(plans, lists, strict=True):
            contexts = contexts_of(plan, found.postings, weights=own, segment=segment)
            roots.append(contexts[-1])
            more, full = witnesses(plan, contexts, found.postings, segment=segment)
            stubs += more
            whole += full
        place = ["doc_id", "s", "e", "h", "parent_s"]
        top = reduce(DataFrame.unionByName, [r.select(*place) for r in roots]).distinct()
        kept = kept_nodes(top, nodes, [s.select(*place) for s in stubs], [w.select(*place) for w in whole], segment=segment)
        if output == "nodes":
            return kept
        kept, top = written(kept, "kept"), written(top, "top")  # each is read several times below
        if output == "split":
            return split_documents(docs, kept, markup=found.markup, segment=segment)
        links = external_links(kept, nodes)
        if output == "links":
            return links
        if output == "events":
            return candidate_events(docs, kept, links, markup=found.markup)
        broad = coverage(top, nodes, segment=segment).where(F.col("share") >= bypass_at).select("doc_id")
        cut = candidate_documents(
            docs, kept.join(broad, "doc_id", "left_anti"), links.join(broad, "doc_id", "left_anti"), markup=found.markup, segment=segment
        )
        same = docs.join(broad, "doc_id", "left_semi").select("doc_id", "body", F.lit(0).cast("bigint").alias("n_links"))
        return cut.unionByName(same)

    return run


def register(spark) -> None:
    """SQL surface: table functions prefilter(TABLE docs, path[, markup]) and tag_events(doc_id, body, markup)."""
    from .operators.events import PREFILTER, TagEvents

    spark.udtf.register("prefilter", PREFILTER)
    spark.udtf.register("tag_events", TagEvents)
