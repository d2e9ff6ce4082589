"""Axes between position lists: which nodes of V are related to at least one of U.

Three strategies give the same rows.  ``sweep``, for scale, passes once over
both lists in document order, with window functions and no range join.
``probe`` searches sorted arrays, a document at a time.  ``theta`` is the
definition as an inequality join, for small data and as a yardstick.
"""

from __future__ import annotations

from math import ceil, log2

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.simplify import Relation, relation_of

VERTICAL = ("descendant", "descendant-or-self", "ancestor", "ancestor-or-self")


def condition(r: Relation) -> Column:
    """The relation of v to u, as columns of both."""
    u, v = (lambda c: F.col(f"u.{c}")), (lambda c: F.col(f"v.{c}"))
    inside = (v("s") > u("s")) & (v("e") < u("e"))
    around = (v("s") < u("s")) & (v("e") > u("e"))
    same = v("s") == u("s")
    siblings = u("parent_s") == v("parent_s")
    out = {
        "descendant": inside,
        "descendant-or-self": inside | same,
        "ancestor": around,
        "ancestor-or-self": around | same,
        "following": v("s") > u("e"),
        "preceding": v("e") < u("s"),
        "following-sibling": siblings & (v("s") > u("e")),
        "preceding-sibling": siblings & (v("e") < u("s")),
        "self": same,
        "attribute": same,
        "starts-after": v("s") > u("s"),
        "ends-before": v("e") < u("e"),
        "unconstrained": F.lit(True),
    }[r.kind]
    if r.gap is not None:
        out = out & (v("h") == u("h") + (r.gap if r.kind == "descendant" else -r.gap))
    return out


def _theta(u: DataFrame, v: DataFrame, r: Relation) -> DataFrame:
    return v.alias("v").join(u.alias("u"), (F.col("u.doc_id") == F.col("v.doc_id")) & condition(r), "left_semi")


def _by_bound(u: DataFrame, v: DataFrame, on: list[str], bound: Column, test: Column) -> DataFrame:
    """Rows of v that pass a test against one number for each key of u."""
    bounds = u.groupBy(*on).agg(bound.alias("__bound"))
    return v.join(bounds, on).where(test).drop("__bound")


def _sweep_vertical(u: DataFrame, v: DataFrame, r: Relation, segment: int | None) -> DataFrame:
    """Intervals nest or lie apart, so one running bound decides containment.

    Downwards: the furthest end of the u rows so far lies past v's end.
    Upwards: the nearest end of the u rows to come lies before v's end.
    With a known gap, levels that cannot match go to other partitions.
    With ``segment``, so do ranges of positions, and no task holds a whole
    document: the holding side (u downwards, v upwards) is copied into each range
    it reaches into.  As intervals of a level lie apart, those copies are at most
    one for each range and level above the rows themselves.  Both sides are read
    once, so a chain of steps grows by one shuffle a step.
    """
    down = r.kind.startswith("descendant")
    level = F.lit(0) if r.gap is None else F.col("h")
    shift = 0 if r.gap is None else (r.gap if down else -r.gap)
    columns = v.columns

    def placed(df: DataFrame, holds: bool) -> DataFrame:
        if not segment:
            return df.withColumn("__seg", F.lit(0).cast("bigint"))
        at = lambda c: F.floor(F.col(c) / segment)
        return df.withColumn("__seg", F.explode(F.sequence(at("s"), at("e"))) if holds else at("s"))

    left = placed(u.select("doc_id", "s", "e", level.alias("__level"), F.lit(0).alias("__side")), down)
    right = placed(v.withColumn("__level", level - shift).withColumn("__side", F.lit(1)), not down)
    rows = right.unionByName(left, allowMissingColumns=True)
    order = [F.col("s") if down else F.col("s").desc(), F.col("__side")]
    w = Window.partitionBy("doc_id", "__level", "__seg").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = rows.withColumn("__bound", (F.max if down else F.min)(F.when(F.col("__side") == 0, F.col("e"))).over(w))
    own = r.kind.endswith("or-self")
    test = {(True, True): F.col("__bound") >= F.col("e"), (True, False): F.col("__bound") > F.col("e"), (False, True): F.col("__bound") <= F.col("e"), (False, False): F.col("__bound") < F.col("e")}[down, own]
    found = rows.where((F.col("__side") == 1) & test).select(*columns)
    # upwards, a node may hold contexts in several ranges
    return found.dropDuplicates([c for c in ("doc_id", "s", "name", "kind") if c in columns]) if segment and not down else found


def _sweep(u: DataFrame, v: DataFrame, r: Relation, segment: int | None) -> DataFrame:
    s, e, bound = F.col("s"), F.col("e"), F.col("__bound")
    if r.kind in VERTICAL:
        return _sweep_vertical(u, v, r, segment)
    if r.kind == "following":
        return _by_bound(u, v, ["doc_id"], F.min("e"), s > bound)
    if r.kind == "preceding":
        return _by_bound(u, v, ["doc_id"], F.max("s"), e < bound)
    if r.kind == "starts-after":
        return _by_bound(u, v, ["doc_id"], F.min("s"), s > bound)
    if r.kind == "ends-before":
        return _by_bound(u, v, ["doc_id"], F.max("e"), e < bound)
    if r.kind == "following-sibling":
        return _by_bound(u, v, ["doc_id", "parent_s"], F.min("e"), s > bound)
    if r.kind == "preceding-sibling":
        return _by_bound(u, v, ["doc_id", "parent_s"], F.max("s"), e < bound)
    if r.kind in ("self", "attribute"):
        return v.join(u.select("doc_id", "s"), ["doc_id", "s"], "left_semi")
    return v.join(u.select("doc_id"), "doc_id", "left_semi")


def probe_arrays(u: dict[str, np.ndarray], v: dict[str, np.ndarray], r: Relation) -> tuple[np.ndarray, int]:
    """(mask over v, probes): binary searches in one document's lists, both sorted by start.

    Each search takes a probe for every halving of its list; that of a subtree
    costs two, for where it begins and ends, those from one bound a scan.
    """
    n = len(v["s"])
    hit = np.zeros(n, bool)
    probes = 0
    if not len(u["s"]) or not n:
        return hit, probes
    kind = r.kind
    depth = lambda size: max(1, ceil(log2(size + 1)))
    if kind in VERTICAL:
        levels = np.unique(v["h"]) if r.gap is not None else [None]
        for h in levels:
            at = np.arange(n) if h is None else np.flatnonzero(v["h"] == h)
            mine = np.ones(len(u["s"]), bool) if h is None else u["h"] == (h - r.gap if kind == "descendant" else h + r.gap)
            us, ue, vs, ve = u["s"][mine], u["e"][mine], v["s"][at], v["e"][at]
            side = "left" if kind.endswith("or-self") else "right"
            if kind.startswith("descendant"):
                lo, hi = np.searchsorted(vs, us, side), np.searchsorted(vs, ue, "left")
                probes += 2 * len(us) * depth(len(vs))
                edge = np.zeros(len(vs) + 1, np.int64)
                np.add.at(edge, lo, 1)
                np.add.at(edge, np.maximum(hi, lo), -1)
                hit[at] |= np.cumsum(edge[:-1]) > 0
            else:
                hit[at] |= np.searchsorted(us, ve, "left") > np.searchsorted(us, vs, side)
                probes += 2 * len(vs) * depth(len(us))
        return hit, probes
    if kind.endswith("sibling"):
        keep = ~pd.isna(u["parent_s"])
        bounds = pd.Series(u["e" if kind.startswith("following") else "s"][keep]).groupby(u["parent_s"][keep])
        edge = pd.Series(v["parent_s"]).map(bounds.min() if kind.startswith("following") else bounds.max()).to_numpy(float)
        return (v["s"] > edge) if kind.startswith("following") else (v["e"] < edge), probes
    if kind in ("self", "attribute"):
        return np.isin(v["s"], u["s"]), len(u["s"]) * depth(n)
    test = {"following": lambda: v["s"] > u["e"].min(), "preceding": lambda: v["e"] < u["s"].max(), "starts-after": lambda: v["s"] > u["s"].min(), "ends-before": lambda: v["e"] < u["e"].max()}
    return (test[kind]() if kind in test else np.ones(n, bool)), probes


def _probe(u: DataFrame, v: DataFrame, r: Relation) -> DataFrame:
    columns = v.columns

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return right[columns].iloc[:0].astype(object)
        left = left.rename(columns=lambda n: n.removeprefix("u_"))
        left, right = left.sort_values("s"), right.sort_values("s")
        arrays = lambda df: {c: df[c].to_numpy() for c in ("s", "e", "h", "parent_s")}
        return right[probe_arrays(arrays(left), arrays(right), r)[0]][columns]

    # renamed, as both sides may be columns of one table
    mine = u.select(*[F.col(n).alias(f"u_{n}") for n in ("doc_id", "s", "e", "h", "parent_s")])
    return mine.groupBy("u_doc_id").cogroup(v.groupBy("doc_id")).applyInPandas(run, v.schema)


def probe_counts(u: DataFrame, v: DataFrame, axis: str) -> DataFrame:
    """(doc_id, n_contexts, n_list, probes, bound): probes that ``probe`` makes in each document, and twice the predicted number,
    as a subtree has two ends."""
    r = relation_of(axis)

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left = left.rename(columns=lambda n: n.removeprefix("u_"))
        if not len(left) or not len(right):
            return pd.DataFrame({"doc_id": [], "n_contexts": [], "n_list": [], "probes": [], "bound": []}, dtype="int64")
        arrays = lambda df: {c: df.sort_values("s")[c].to_numpy() for c in ("s", "e", "h", "parent_s")}
        a, b = arrays(left), arrays(right)
        made = probe_arrays(a, b, r)[1]
        bound = 2 * max(predicted_probes(len(a["s"]), len(b["s"])), predicted_probes(len(b["s"]), len(a["s"])))
        return pd.DataFrame({"doc_id": [left["doc_id"].iloc[0]], "n_contexts": [len(left)], "n_list": [len(right)], "probes": [made], "bound": [bound]})

    place = ("doc_id", "s", "e", "h", "parent_s")
    mine = u.select(*[F.col(n).alias(f"u_{n}") for n in place])
    schema = "doc_id bigint, n_contexts bigint, n_list bigint, probes bigint, bound bigint"
    return mine.groupBy("u_doc_id").cogroup(v.select(*place).groupBy("doc_id")).applyInPandas(run, schema)


def relate(u: DataFrame, v: DataFrame, r: Relation, *, strategy: str = "sweep", segment: int | None = None) -> DataFrame:
    if strategy == "theta":
        return _theta(u, v, r)
    if strategy == "probe":
        return _probe(u, v, r)
    return _sweep(u, v, r, segment)


#: Nodes of a document's lists up to which they are searched in memory.
PROBE_NODES = 100_000


def chosen(r: Relation, n_nodes: int, n_docs: int, largest: int, tasks: int) -> str:
    """The strategy of ``auto``: documents are searched one by one if no list is large and there are enough for all tasks.

    Axes that need one number for each document are aggregations either way.
    """
    one_by_one = r.kind in VERTICAL and n_docs >= tasks and largest <= PROBE_NODES and n_nodes <= n_docs * PROBE_NODES
    return "probe" if one_by_one else "sweep"


def axis_step(u: DataFrame, v: DataFrame, axis: str, *, strategy: str = "auto", segment: int | None = None, stats: DataFrame | None = None, test: str | None = None) -> DataFrame:
    """Distinct rows of V that stand on the axis from at least one context of U.

    ``auto`` sweeps, unless the statistics of V's name (``stats``, ``test``) tell that its lists are many and small.
    """
    r = relation_of(axis)
    if strategy == "auto":
        strategy = "sweep"
        if stats is not None and test and not segment:
            row = stats.where((F.col("kind") == "e") & (F.col("name") == test)).agg(F.sum("n_nodes"), F.sum("n_docs"), F.max("most_in_doc")).first()
            if row[0]:
                strategy = chosen(r, row[0], row[1], row[2], int(v.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return relate(u, v, r, strategy=strategy, segment=segment)


def siblings_by_parent(u: DataFrame, v: DataFrame, everything: DataFrame, axis: str) -> DataFrame:
    """Siblings without the parent column, over parents of any name: candidates for each context's parent, then its children on the right side."""
    parents = relate(u, everything, Relation("ancestor", 1))
    children = relate(parents, v, Relation("descendant", 1))
    holder = Window.partitionBy("doc_id", "__level").orderBy("s").rowsBetween(Window.unboundedPreceding, Window.currentRow)

    def with_parent(df: DataFrame, shift: int) -> DataFrame:
        heads = parents.select("doc_id", "s", F.lit(None).cast("bigint").alias("e"), F.col("h").alias("__level"), F.col("s").alias("__p"), F.lit(True).alias("__head"))
        rows = df.drop("parent_s").withColumn("__level", F.col("h") - shift).withColumn("__head", F.lit(False)).withColumn("__p", F.lit(None).cast("bigint"))
        both = rows.unionByName(heads, allowMissingColumns=True)
        return both.withColumn("parent_s", F.last("__p", ignorenulls=True).over(holder)).where("NOT __head").drop("__level", "__p", "__head")

    return relate(with_parent(u, 1), with_parent(children, 1).select(*children.columns), relation_of(axis))


def predicted_probes(n_u: int, n_v: int) -> int:
    """The bound on probes of one axis step."""
    return n_u * max(1, ceil(log2(n_v + 1)))


INVERSE = {
    "descendant": "ancestor", "ancestor": "descendant", "descendant-or-self": "ancestor-or-self", "ancestor-or-self": "descendant-or-self",
    "following": "preceding", "preceding": "following", "following-sibling": "preceding-sibling", "preceding-sibling": "following-sibling",
    "self": "self", "unconstrained": "unconstrained",
}


def inverse(r: Relation) -> Relation | None:
    return Relation(INVERSE[r.kind], r.gap) if r.kind in INVERSE else None
