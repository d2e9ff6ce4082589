"""The engine against definitions: worked example, axes, simplification, preserved answers, edge cases."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from treesieve import measures, sources
from treesieve import workloads as W
from treesieve.functions import finish
from treesieve.operators import baselines, gather, index
from treesieve.operators.analyze import candidate_roots, contexts_of, evaluate_exact, rarest_first
from treesieve.operators.axes import axis_step, predicted_probes, probe_arrays, relate
from treesieve.operators.events import EventCursor, events_of
from treesieve.operators.scan import read_nodes, scan_nodes, tag_events, well_formed
from treesieve.plans.simplify import POLICIES, Relation, compose_axes, is_empty, none, relation_of, removable, simplify
from treesieve.plans.xpath import AXES, AnyOf, Exists, Key, Opaque, parse_path
from treesieve.prefilter import build_index, prefilter, roots_of

SF = "/root/testdata/sf0.001"
ELEMENT_AXES = [a for a in AXES if a not in ("attribute", "namespace")]


def random_tree(r, size, names="abc"):
    """Markup of a random tree with recursive names and some keys."""
    out, open_, n = ["<r>"], ["r"], 1
    while n < size:
        if len(open_) > 1 and r.random() < 0.45:
            out.append(f"</{open_.pop()}>")
            continue
        name = r.choice(names)
        out.append(f"<{name}" + (f' k="{r.randint(0, 2)}"' if r.random() < 0.3 else "") + ">")
        open_.append(name)
        n += 1
    while open_:
        out.append(f"</{open_.pop()}>")
    return "".join(out)


@pytest.fixture(scope="module")
def forest(spark):
    r = random.Random(11)
    docs = [(k, random_tree(r, r.randint(1, 25))) for k in range(60)]
    df = spark.createDataFrame(docs, "doc_id bigint, body string").repartition(2).cache()
    found = build_index(df)
    return df, type(found)(found.nodes.cache(), found.postings.cache(), found.stats.cache())


def plain(nodes):
    return [(d, n.name, n.s, n.e, n.h, n.parent) for d, body in nodes for n in read_nodes(body)]


HOLDS = {
    "ancestor": lambda u, v: v[2] < u[2] and v[3] > u[3],
    "ancestor-or-self": lambda u, v: v[2] <= u[2] and v[3] >= u[3],
    "parent": lambda u, v: v[2] < u[2] and v[3] > u[3] and v[4] == u[4] - 1,
    "descendant": lambda u, v: v[2] > u[2] and v[3] < u[3],
    "descendant-or-self": lambda u, v: v[2] >= u[2] and v[3] <= u[3],
    "child": lambda u, v: v[2] > u[2] and v[3] < u[3] and v[4] == u[4] + 1,
    "preceding": lambda u, v: v[3] < u[2],
    "following": lambda u, v: v[2] > u[3],
    "following-sibling": lambda u, v: v[2] > u[3] and u[5] == v[5] and u[5] is not None,
    "preceding-sibling": lambda u, v: v[3] < u[2] and u[5] == v[5] and u[5] is not None,
    "self": lambda u, v: v[2] == u[2],
}


def test_worked_example(spark):
    docs = sources.worked_example(spark)
    nodes = {r["name"]: (r["s"], r["e"]) for r in scan_nodes(docs).collect()}
    assert nodes["A"] == (1, 20) and nodes["B"] == (2, 7) and nodes["ns:I"] == (16, 19)
    links = docs.transform(prefilter(W.WORKED, output="links")).collect()
    assert {(x["name"], x["s"], x["e"], x["n_nodes"], x["owner_s"]) for x in links} == {("B", 2, 7, 3, 1), ("ns:I", 16, 19, 2, 1)}
    kept = docs.transform(prefilter(W.WORKED, output="nodes")).count()
    assert kept == 5 and kept + sum(x["n_nodes"] for x in links) == 10
    (doc,) = docs.transform(prefilter(W.WORKED)).collect()
    assert doc["n_links"] == 2 and "<E><x3>" in doc["body"] and "<B>" not in doc["body"]


def test_numbering(forest, spark):
    docs, found = forest
    rows = found.nodes.collect()
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
    for own in by_doc.values():
        own.sort(key=lambda r: r["s"])
        assert sorted([r["s"] for r in own] + [r["e"] for r in own]) == list(range(1, 2 * len(own) + 1))
        assert all(r["s"] == 2 * pre - r["h"] - 1 for pre, r in enumerate(own, 1))
    tags = tag_events(docs).groupBy("doc_id").count().collect()
    assert {r["doc_id"]: r["count"] for r in tags} == {d: 2 * len(o) for d, o in by_doc.items()}


@pytest.mark.parametrize("axis", ELEMENT_AXES)
def test_axes_agree(forest, axis):
    docs, found = forest
    nodes = plain([(r["doc_id"], r["body"]) for r in docs.collect()])
    u, v = index.elements(found.postings, "a"), index.elements(found.postings, "b" if axis != "self" else None)
    want = {(x[0], x[2]) for x in nodes if (x[1] == "b" or axis == "self") and any(w[1] == "a" and w[0] == x[0] and HOLDS[axis](w, x) for w in nodes)}
    got = lambda **how: sorted((r["doc_id"], r["s"]) for r in axis_step(u, v, axis, **how).select("doc_id", "s").collect())
    assert got() == got(segment=5) == got(strategy="theta") == got(strategy="probe") == sorted(want)


def test_or_self_within_one_name(forest):
    docs, found = forest
    a = index.elements(found.postings, "a")
    for axis in ("ancestor", "descendant", "ancestor-or-self", "descendant-or-self"):
        got = [sorted((r["doc_id"], r["s"]) for r in axis_step(a, a, axis, **how).collect()) for how in ({}, {"strategy": "theta"}, {"segment": 7})]
        assert got[0] == got[1] == got[2]


def test_composition_is_a_superset():
    r = random.Random(4)
    axes = [a for a in ELEMENT_AXES if a != "self"]
    arrays = lambda ns: {k: np.array([n[j] for n in ns], dtype=object if k == "parent_s" else np.int64) for k, j in (("s", 2), ("e", 3), ("h", 4), ("parent_s", 5))}
    for _ in range(120):
        nodes = plain([(0, random_tree(r, r.randint(2, 14)))])
        for x in axes:
            for y in axes:
                u = r.choice(nodes)
                mid = [m for m in nodes if HOLDS[x](u, m)]
                want = {n[2] for n in nodes if any(HOLDS[y](m, n) for m in mid)}
                got, _ = probe_arrays(arrays([u]), arrays(nodes), compose_axes(relation_of(x), relation_of(y)))
                assert want <= {n[2] for n, ok in zip(nodes, got, strict=True) if ok}, (x, y)


def test_parser():
    (p,) = parse_path(W.W1_WILD)
    assert [s.test for s in p.steps] == ["site", "regions", "*", "nation", "customer", "name"] and p.steps[4].keys == (Key("id", "customer1"),)
    (p,) = parse_path("//a[b/c and @x='1'][2]/following-sibling::ns:b")
    assert isinstance(p.steps[0].predicates[0], Exists) and p.steps[0].predicates[1:] == (Key("x", "1"), Opaque("2"))
    assert p.steps[1].axis == "following-sibling" and p.steps[1].test == "ns:b"
    assert isinstance(parse_path('a[@x="1" or "2"=@y]')[0].steps[0].predicates[0], AnyOf)
    assert len(parse_path("/a|//b|c")) == 3 and parse_path("../@id")[0].steps[0].axis == "parent"
    for bad in ("/a[", "a//", "/a/unknown::b", "/"):
        with pytest.raises(ValueError):
            parse_path(bad)


QUERIES = [
    "/r/a", "//a", "//b/c", "//a//b", "/r/*/b", "//a[b]", "//a[b/c]/c", '//a[@k="1"]', '//a[@k="1" or @k="2"]/b', "//b/parent::a", "//c/ancestor::a",
    "//b/following-sibling::c", "//b/preceding-sibling::a", "//c/following::a", "//c/preceding::b", "//a/../b", "//a/b/ancestor::c/b", "/r/a/b|//c/c", "//a//c[b]/a",
]


@pytest.mark.parametrize("path", QUERIES)
def test_answers_are_preserved(forest, path):
    """Counts by the built-in processor on the reduced documents equal those on the source, for every policy."""
    docs, found = forest
    count = finish.native_xpath(f"count({path})", "long").alias("n")
    want = {r["doc_id"]: r["n"] for r in docs.select("doc_id", count).collect() if r["n"]}
    for policy in (none, "last_only"):
        reduced = docs.transform(prefilter(path, index=found, policy=policy, bypass_at=2.0))
        assert {r["doc_id"]: r["n"] for r in reduced.select("doc_id", count).collect() if r["n"]} == want, policy


@pytest.mark.parametrize("path", ["//a[2]", "//a[not(b)]", "//a[count(b)>1]/c", "//a[last()]", '//b[@k!="1"]'])
def test_opaque_predicates(forest, path):
    docs, found = forest
    count = finish.native_xpath(f"count({path})", "long").alias("n")
    want = {r["doc_id"]: r["n"] for r in docs.select("doc_id", count).collect() if r["n"]}
    reduced = docs.transform(prefilter(path, index=found, bypass_at=2.0))
    assert {r["doc_id"]: r["n"] for r in reduced.select("doc_id", count).collect() if r["n"]} == want


def test_kept_and_left_out_make_the_whole(forest):
    docs, found = forest
    for path in ("//b/c", "//a[b]"):
        kept = docs.transform(prefilter(path, index=found, output="nodes"))
        links = docs.transform(prefilter(path, index=found, output="links"))
        touched = kept.select("doc_id").distinct()
        left = links.agg(F.coalesce(F.sum("n_nodes"), F.lit(0))).first()[0]
        assert kept.count() + left == found.nodes.join(touched, "doc_id", "left_semi").count()
        assert kept.count() == kept.select("doc_id", "s").distinct().count()


def test_policies_only_enlarge(forest):
    _, found = forest
    (path,) = parse_path("/r/a/b/c")
    exact = {(r["doc_id"], r["s"]) for r in evaluate_exact(path, found.postings).collect()}
    for policy in POLICIES:
        plan = simplify(path, found.stats, policy)
        assert plan.links[-1].step == path.steps[-1]
        assert exact <= {(r["doc_id"], r["s"]) for r in candidate_roots(plan, found.postings).collect()}
    plan = simplify(path, found.stats, "none")
    weights = [5, 4, 1, 3]
    assert {(r["doc_id"], r["s"]) for r in rarest_first(plan, found.postings, weights).collect()} == exact


def test_planner_rules(forest):
    _, found = forest
    assert simplify(parse_path("/r/*/b")[0], found.stats, "none").removed == 1
    assert simplify(parse_path("/r/*/b")[0], found.stats, "none", scan_ok=True).removed == 0
    assert simplify(parse_path("//a/text()")[0], found.stats, "none").links[-1].step.test == "a"
    assert simplify(parse_path("//a/comment()")[0], found.stats).bypass
    assert simplify(parse_path("//b/preceding::*/following::c")[0], found.stats).bypass
    links = list(simplify(parse_path("//b/preceding::c/following::a")[0], None, "none").links)
    assert not removable(links, 1)
    assert is_empty(parse_path("//nowhere")[0], found.stats) and not is_empty(parse_path("//a")[0], found.stats)
    assert compose_axes(Relation("descendant", 1), Relation("descendant", 2)) == Relation("descendant", 3)
    assert predicted_probes(10, 1023) == 100


def test_bypass_and_union(forest):
    docs, found = forest
    whole = docs.transform(prefilter("/r", index=found))
    assert measures.same_answers(whole.select("doc_id", "body"), docs.select("doc_id", "body"))
    both = roots_of("/r/a|/r/b", found).count()
    assert both == roots_of("/r/a", found).count() + roots_of("/r/b", found).count()


def test_pages_are_well_formed_and_answers_hold(spark):
    docs = sources.page_documents(spark, SF)
    found = build_index(docs, markup="html")
    reduced = docs.transform(prefilter("//nav/ul/li/a", index=found)).collect()
    assert len(reduced) == docs.count() and all("<script" not in r["body"] for r in reduced)
    want = docs.select("doc_id", F.size(F.regexp_extract_all("body", F.lit("<a href"), F.lit(0))).alias("n")).collect()
    got = docs.transform(prefilter("//nav/ul/li/a", index=found)).select("doc_id", finish.native_xpath("count(//nav/ul/li/a)", "long").alias("n")).collect()
    assert dict(want) == dict(got)
    names = {(r["name"], r["h"]): r["n"] for r in found.nodes.groupBy("name", "h").agg(F.count("*").alias("n")).collect()}
    assert names["html", 0] == names["body", 1] == names["ul", 3] == docs.count() and names["li", 4] == names["a", 5]


def test_edge_literals():
    assert read_nodes(None) == [] and read_nodes("") == []
    (one,) = read_nodes("<a/>")
    assert (one.s, one.e, one.h) == (1, 2, 0)
    odd = read_nodes("<?xml version='1.0'?><!DOCTYPE x><a q='x=\"y\"' r=\"é &amp; z\"><!-- <b> --><![CDATA[<c>]]><d></a></z>")
    assert [(n.name, n.s, n.e) for n in odd] == [("a", 1, 4), ("d", 2, 3)] and odd[0].attrs == {"q": 'x="y"', "r": "é & z"}
    deep = read_nodes("<a>" * 600 + "</a>" * 600)
    assert deep[-1].h == 599 and deep[0].e == 1200
    page = read_nodes("<p>x<b>y<p>z<br>", markup="html")
    assert [(n.name, n.h) for n in page] == [("p", 0), ("b", 1), ("p", 0), ("br", 1)]
    assert well_formed("<p>x<b>y & z<br>") == "<p>x<b>y &amp; z<br></br></b></p>"
    assert [k for k, _, _ in events_of("<a>x<b>y</b></a>")] == ["open", "chars", "open", "chars", "close", "close"]


def test_events_and_cursor(spark):
    docs = sources.conversation_documents(spark, SF)
    found = build_index(docs)
    first = docs.select("doc_id").orderBy("doc_id").first()[0]
    links = docs.transform(prefilter("//assistant", index=found, output="links"))
    roots = roots_of("//assistant", found).join(found.nodes.select("doc_id", "s", "s_off", "e_off"), ["doc_id", "s"])
    cursor = EventCursor(docs, first, roots, links)
    events = cursor.next(3)
    assert [e[:2] for e in events] == [("open", "assistant"), ("chars", ""), ("close", "assistant")]
    whole = docs.where(F.col("doc_id") == first).select(F.length("body")).first()[0]
    assert cursor.chars_read < whole
    link = links.where(F.col("doc_id") == first).first()
    assert cursor.expand(link["s"])[0][:2] == ("open", link["name"])
    while cursor.skip():
        pass
    assert cursor.next(1) == []


def test_baselines_agree(spark):
    docs = sources.order_documents(spark, SF).limit(60).cache()
    path = '/order/lineitem[@flag="R"]'
    counts = [sorted((r["doc_id"], r["n_matches"]) for r in method(docs, path).collect()) for method in (baselines.library_tree, baselines.lazy_tree, baselines.full_events, baselines.stream_automaton)]
    native = sorted((r["doc_id"], r["n"]) for r in docs.select("doc_id", finish.native_xpath(f"count({path})", "long").alias("n")).collect())
    assert all(x == native for x in counts)
    assert baselines.library_tree(docs, path, memory=True).agg(F.min("peak_bytes")).first()[0] > 0


def test_plans_have_no_nested_loop(forest):
    _, found = forest
    for path in ("/r/a/b", "//a[b]/c", "//b/following-sibling::c", "//c/preceding::b"):
        plan = candidate_roots(simplify(parse_path(path)[0], found.stats, "none"), found.postings)._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_index_files(forest, tmp_path, spark):
    _, found = forest
    index.save(found.postings, str(tmp_path / "p"), partitions=3)
    one = index.load(spark, str(tmp_path / "p"), ["a"])
    assert one.count() == index.elements(found.postings, "a").count()
    assert "In(name" in one._jdf.queryExecution().executedPlan().toString() or "EqualTo(name" in one._jdf.queryExecution().executedPlan().toString()
    lists = index.position_lists(found.postings).where("name = 'a'").first()
    assert lists["n"] == len(lists["positions"]) and lists["positions"] == sorted(lists["positions"])
    assert index.build_postings(found.nodes, height=False, parent=False).columns == ["name", "kind", "doc_id", "s", "e"]


def test_segmented_contexts_match(spark):
    found = build_index(sources.worked_example(spark))
    plan = simplify(parse_path("//x3/x4")[0], found.stats, "none")
    assert [c.count() for c in contexts_of(plan, found.postings, segment=3)] == [1, 1]
    assert relate(index.elements(found.postings, "E"), index.elements(found.postings, "x4"), Relation("descendant", 2), segment=2).count() == 1


def test_split_documents_and_data_source(spark, tmp_path):
    from treesieve.sources.datasource import PrefilteredSource

    docs = sources.order_documents(spark, SF).limit(20).cache()
    found = build_index(docs)
    kept = docs.transform(prefilter("/order/lineitem", index=found, output="nodes", policy=none))
    parts = gather.split_documents(docs, kept)
    want = docs.select(F.sum(finish.native_xpath("count(/order/lineitem)", "long"))).first()[0]
    assert parts.select(F.sum(finish.native_xpath("count(/order/lineitem)", "long"))).first()[0] == want == parts.count()
    for r in docs.collect():
        (tmp_path / f"{r['doc_id']}.xml").write_text(r["body"])
    spark.dataSource.register(PrefilteredSource)
    assert spark.read.format("treesieve").option("path", str(tmp_path)).option("xpath", "/order/lineitem").load().count() == want
