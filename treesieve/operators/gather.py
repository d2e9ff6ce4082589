"""Fragment gatherer: candidate roots to reduced documents."""

from __future__ import annotations

from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.simplify import Plan, Relation, relation_of
from ..plans.xpath import Exists, Opaque
from .axes import relate
from .index import elements
from .local import CLOSE, FRAGMENT, MARK, OPEN, joined_pieces


def outermost(roots: DataFrame, *, segment: int | None = None) -> DataFrame:
    """Roots that lie in no other root: those whose end no earlier start has passed.

    With ``segment``, the running maximum is taken within ranges of so many
    positions and then over the ranges, so no task holds a document's roots.
    """
    if not segment:
        before = Window.partitionBy("doc_id").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
        return roots.withColumn("__past", F.max("e").over(before)).where("__past IS NULL OR __past < e").drop("__past")
    rows = roots.withColumn("__seg", F.floor(F.col("s") / segment))
    earlier = Window.partitionBy("doc_id").orderBy("__seg").rowsBetween(Window.unboundedPreceding, -1)
    ranges = rows.groupBy("doc_id", "__seg").agg(F.max("e").alias("__e")).withColumn("__carry", F.max("__e").over(earlier)).drop("__e")
    within = Window.partitionBy("doc_id", "__seg").orderBy("s").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("__past", F.max("e").over(within)).join(ranges, ["doc_id", "__seg"])
    past = F.greatest("__past", "__carry")  # skips nulls
    return rows.where(past.isNull() | (past < F.col("e"))).drop("__past", "__carry", "__seg")


def witnesses(plan: Plan, contexts: list[DataFrame], postings: DataFrame, **how) -> tuple[list[DataFrame], list[DataFrame]]:
    """(stubs, whole): nodes that the original query must still see, and nodes it may have to read in full."""
    stubs, whole = [], []
    for link, nodes in zip(plan.links, contexts, strict=True):
        stubs.append(nodes)
        for p in link.step.predicates:
            if isinstance(p, Opaque):
                whole.append(nodes)
                stubs += [relate(nodes, elements(postings, link.step.test), relation_of(axis), **how) for axis in ("preceding-sibling", "following-sibling")]
            if isinstance(p, Exists):
                at = nodes
                for s in p.path.steps:
                    at = relate(at, elements(postings, s.test), relation_of(s.axis), **how)
                    stubs.append(at)
    return stubs, whole


def kept_nodes(roots: DataFrame, nodes: DataFrame, stubs: list[DataFrame] = (), whole: list[DataFrame] = (), *, segment: int | None = None) -> DataFrame:
    """Nodes of the reduced document: whole fragments, stubs, and all ancestors of either."""
    place = ["doc_id", "s", "e", "h", "parent_s"]
    full = outermost(reduce(DataFrame.unionByName, [x.select(*place) for x in (roots, *whole)]).distinct(), segment=segment)
    inside = relate(full, nodes, Relation("descendant-or-self"), segment=segment)
    tips = reduce(DataFrame.unionByName, [full, *[x.select(*place) for x in stubs]]).distinct()
    above = relate(tips, nodes, Relation("ancestor-or-self"), segment=segment)
    return inside.withColumn("whole", F.lit(True)).unionByName(above.withColumn("whole", F.lit(False))).groupBy(*[c for c in nodes.columns if c != "attrs"]).agg(F.max("whole").alias("whole"))


def skeleton(roots: DataFrame, nodes: DataFrame, *, segment: int | None = None) -> DataFrame:
    """Ancestors of the roots."""
    return relate(outermost(roots, segment=segment), nodes, Relation("ancestor"), segment=segment)


def external_links(kept: DataFrame, nodes: DataFrame, *, merge_runs: bool = False) -> DataFrame:
    """A link for each largest subtree that was left out, on the kept node that held it."""
    gone = nodes.join(kept.select("doc_id", "s"), ["doc_id", "s"], "left_anti")
    owners = kept.select("doc_id", F.col("s").alias("parent_s"))
    top = gone.join(owners, ["doc_id", "parent_s"], "left_semi")
    links = top.select("doc_id", F.col("parent_s").alias("owner_s"), "s", "e", "name", ((F.col("e") - F.col("s") + 1) / 2).cast("bigint").alias("n_nodes"), "s_off", "e_off")
    if not merge_runs:
        return links
    w = Window.partitionBy("doc_id", "owner_s").orderBy("s")
    run = F.sum(F.when(F.lag("e").over(w) == F.col("s") - 1, 0).otherwise(1)).over(w)
    return links.withColumn("run", run).groupBy("doc_id", "owner_s", "run").agg(
        F.min("s").alias("s"), F.max("e").alias("e"), F.min_by("name", "s").alias("name"), F.sum("n_nodes").alias("n_nodes"), F.min("s_off").alias("s_off"), F.max("e_off").alias("e_off")
    ).drop("run")


PIECE = "struct<pos:bigint,kind:int,a:bigint,b:bigint,text:string>"


def _piece(pos: str, kind: int, a: str | None = None, b: str | None = None, text: Column | None = None) -> Column:
    none = F.lit(None)
    at = lambda c: F.col(c) if c else none.cast("bigint")
    return F.struct(F.col(pos).alias("pos"), F.lit(kind).alias("kind"), at(a).alias("a"), at(b).alias("b"), (none.cast("string") if text is None else text).alias("text")).cast(PIECE)


def _cut(markup: str):
    @F.arrow_udf("string")
    def run(bodies: pa.Array, pieces: pa.Array) -> pa.Array:
        both = zip(bodies.to_pylist(), pieces.to_pylist(), strict=True)
        return pa.array([joined_pieces(b or "", sorted(p, key=lambda x: x["pos"]), markup=markup) for b, p in both], pa.string())

    return run


def candidate_documents(docs: DataFrame, kept: DataFrame, links: DataFrame, *, markup: str = "xml", segment: int | None = None) -> DataFrame:
    """(doc_id, body, n_links): fragments cut from the source, the tags around them, and a marker for each link.

    Offsets are gathered by document; then each text is joined once and all its
    pieces are cut in one pass.  Pages are rendered anew, as their source need
    not be well-formed; other markup is passed on as it stands.
    """
    frame = kept.where("NOT whole")
    mark = F.format_string("<?left-out %d %d %d %d?>", "s", "e", "s_off", "e_off")
    pieces = [
        outermost(kept.where("whole"), segment=segment).select("doc_id", _piece("s", FRAGMENT, "s_off", "e_off").alias("p")),
        frame.select("doc_id", F.explode(F.array(_piece("s", OPEN, "s_off", "o_off"), _piece("e", CLOSE, text=F.concat(F.lit("</"), F.col("name"), F.lit(">"))))).alias("p")),
        links.select("doc_id", _piece("s", MARK, text=mark).alias("p")),
    ]
    gathered = reduce(DataFrame.unionByName, pieces).groupBy("doc_id").agg(F.collect_list("p").alias("p"), F.count_if(F.col("p.kind") == MARK).alias("n_links"), F.count_if(F.col("p.kind") == FRAGMENT).alias("__n"))
    gathered = gathered.where("__n > 0")  # contexts alone, without a candidate, hold no answer
    return gathered.join(docs.select("doc_id", "body"), "doc_id").select("doc_id", _cut(markup)("body", "p").alias("body"), "n_links")


def split_documents(docs: DataFrame, kept: DataFrame, *, markup: str = "xml", segment: int | None = None) -> DataFrame:
    """(doc_id, s, body): a row for each top fragment with its ancestors' tags around it, for documents too large for one row.

    A fragment's ancestors are found from its parent upwards, a level of equal
    keys at a time; the text is joined once for a document, and its fragments
    are cut from it in one pass.
    """
    place = ["doc_id", "s", "e", "h", "parent_s"]
    tops = outermost(kept.where("whole"), segment=segment).select(*place, "s_off", "e_off")
    frame = kept.where("NOT whole").select("doc_id", F.col("s").alias("at"), F.col("parent_s").alias("up"), "name", F.col("s_off").alias("a"), F.col("o_off").alias("b"))
    around = tops.select("doc_id", "s", F.col("parent_s").alias("at"))
    found = tops.select("doc_id", "s", F.array(_piece("s", FRAGMENT, "s_off", "e_off")).alias("p"))
    deepest = tops.agg(F.max("h")).first()[0] or 0
    for _ in range(deepest):
        met = around.join(frame, ["doc_id", "at"])
        close = F.struct((-F.col("at")).alias("pos"), F.lit(CLOSE).alias("kind"), F.lit(None).cast("bigint").alias("a"), F.lit(None).cast("bigint").alias("b"), F.concat(F.lit("</"), F.col("name"), F.lit(">")).alias("text")).cast(PIECE)
        found = found.unionByName(met.select("doc_id", "s", F.array(_piece("at", OPEN, "a", "b"), close).alias("p")))
        around = met.select("doc_id", "s", F.col("up").alias("at")).where("at IS NOT NULL")
    own = found.groupBy("doc_id", "s").agg(F.flatten(F.collect_list("p")).alias("p"))
    per = own.groupBy("doc_id").agg(F.collect_list(F.struct("s", "p")).alias("f")).join(docs.select("doc_id", "body"), "doc_id")

    @F.arrow_udf("array<string>")
    def cut(bodies: pa.Array, fragments: pa.Array) -> pa.Array:
        order = lambda x: (x["pos"] < 0, x["pos"])  # noqa: E731  closing tags last, the innermost first
        both = zip(bodies.to_pylist(), fragments.to_pylist(), strict=True)
        return pa.array([[joined_pieces(b or "", sorted(x["p"], key=order), markup=markup) for x in f] for b, f in both], pa.list_(pa.string()))

    return per.select("doc_id", F.explode(F.arrays_zip(F.col("f.s").alias("s"), cut("body", "f").alias("body"))).alias("x")).select("doc_id", "x.s", "x.body")


def expand_link(docs: DataFrame, links: DataFrame) -> DataFrame:
    """links with text: the subtree that was left out, fetched from the source by its offsets, all of a document in one pass."""
    per = links.groupBy("doc_id").agg(F.collect_list(F.struct(*[c for c in links.columns if c != "doc_id"])).alias("l")).join(docs.select("doc_id", "body"), "doc_id")

    @F.arrow_udf("array<string>")
    def cut(bodies: pa.Array, starts: pa.Array, ends: pa.Array) -> pa.Array:
        rows = zip(bodies.to_pylist(), starts.to_pylist(), ends.to_pylist(), strict=True)
        return pa.array([[(t or "")[a:b] for a, b in zip(x, y, strict=True)] for t, x, y in rows], pa.list_(pa.string()))

    found = per.select("doc_id", F.explode(F.arrays_zip(F.col("l").alias("l"), cut("body", "l.s_off", "l.e_off").alias("text"))).alias("x"))
    return found.select("doc_id", "x.l.*", "x.text").select(*links.columns, "text")


#: Ends a document in the text form; no XML document may hold it.
RECORD_END = "\x1e"


def write_candidates(df: DataFrame, path: str, *, form: str = "parquet") -> None:
    """The reduced documents as files: parquet, json, xml or text, none of which changes them.

    xml: elements ``candidate`` with the document's id around each, which a
    reader of rows finds by that tag.  text: documents end with RECORD_END, see
    read_candidates(); a document that holds it stops the job.
    """
    writer = df.write.mode("overwrite")
    if form == "text":
        whole = F.when(F.contains("body", F.lit(RECORD_END)), F.raise_error(F.lit("a document holds the record end"))).otherwise(F.col("body"))
        df.select(whole.cast("string").alias("value")).write.mode("overwrite").option("lineSep", RECORD_END).text(path)
    elif form == "xml":
        open_tag = F.concat(F.lit('<candidate doc_id="'), F.col("doc_id").cast("string"), F.lit('">'))
        df.select(F.concat(open_tag, F.coalesce("body", F.lit("")), F.lit("</candidate>")).alias("value")).write.mode("overwrite").text(path)
    else:
        writer.format(form).save(path)


def read_candidates(spark: SparkSession, path: str) -> DataFrame:
    """(body) of documents written in the text form."""
    return spark.read.option("lineSep", RECORD_END).text(path).withColumnRenamed("value", "body")
