"""Queries at sizes the given tables do not have: what they write, read and build on the way."""

import random
from xml.dom import pulldom

import pytest

from treesieve import named
from treesieve import prefilter as prefilter_module
from treesieve import workloads as W
from treesieve.functions import finish
from treesieve.operators import local
from treesieve.operators.scan import read_nodes
from treesieve.operators.states import lazily, pulled
from treesieve.plans.simplify import Relation
from treesieve.plans.xpath import parse_path
from treesieve.prefilter import prefilter, roots_of

SF = "/root/testdata/sf0.001"


def test_copies_of_the_site_document_take_the_disk_of_one(spark):
    one, three = W.site_index(spark, SF), W.site_copies(spark, SF, 3)
    for part in ("nodes", "postings"):
        assert set(getattr(three, part).inputFiles()) == set(getattr(one, part).inputFiles())
        assert getattr(three, part).columns == getattr(one, part).columns
        n = getattr(one, part).count()
        assert {tuple(r) for r in getattr(three, part).groupBy("doc_id").count().collect()} == {(k, n) for k in range(3)}
    assert sorted(r["doc_id"] for r in roots_of(W.W2, three, segment=W.SEGMENT).collect()) == [0, 1, 2]


@pytest.mark.parametrize("name", ["base_lazy_tree", "base_automaton_ancestor"])
def test_baselines_build_no_index(spark, monkeypatch, name):
    def built(*args):
        raise AssertionError("an index is built that the query does not read")

    monkeypatch.setattr(W, "_once", built)
    assert named.QUERIES[name](spark, SF).count() == spark.read.parquet(f"{SF}/orders.parquet").count()


def _random_text(r, depth=0):
    inner = "".join(_random_text(r, depth + 1) for _ in range(r.randint(0, 3))) if depth < 5 else ""
    name = r.choice("abc")
    return f'<{name} x="{r.randint(0, 1)}">{r.choice(["", "t", "&amp;"])}{inner}</{name}>'


def test_lazy_tree_counts_as_the_pull_parser():
    r = random.Random(5)
    for path in ("//a", "/a/b", '//b[@x="1"]/c', "//a//a", "//*", "/c"):
        (parsed,) = parse_path(path)
        for _ in range(40):
            text = _random_text(r)
            assert lazily(text, parsed.steps) == pulled(pulldom.parseString(text), parsed.steps)


def test_few_pairs_by_definition_as_by_arrays(monkeypatch):
    r = random.Random(6)
    kinds = ["descendant", "descendant-or-self", "ancestor", "ancestor-or-self"]
    relations = [Relation(k, g) for k in kinds[::2] for g in (1, 2)] + [Relation(k) for k in kinds]
    relations += [Relation(k) for k in ("following", "preceding", "following-sibling", "preceding-sibling", "self", "attribute", "starts-after", "ends-before", "unconstrained")]
    for _ in range(60):
        nodes = read_nodes(_random_text(r))
        u, v = ([n for n in nodes if r.random() < 0.5] for _ in range(2))
        for relation in relations:
            found = []
            for few in (0, 10**9):
                monkeypatch.setattr(local, "FEW_PAIRS", few)
                found.append([n.s for n in local.related(u, v, relation)])
            assert found[0] == found[1], relation


def test_references_without_a_semicolon_are_text(spark):
    pages = spark.createDataFrame(
        [(1, "<html><body><article><h1>a &amp;&amp b &copy; &copy &quot;x&quot &#65;&#66 &nosuch;</h1></article></body></html>")], "doc_id bigint, body string"
    )
    reduced = pages.transform(prefilter("//article/h1", markup="html"))
    assert [r["value"] for r in finish.answer(reduced, "//article/h1/text()").collect()] == ['a &&amp b \u00a9 &copy "x&quot A&#66 &nosuch;']
    assert read_nodes('<a x="?b=1&copy=2&amp;c" y="&ampx">t</a>')[0].attrs == {"x": "?b=1&copy=2&c", "y": "&ampx"}


def test_forests_that_are_read_anyway_are_evaluated_where_they_are_read(spark, monkeypatch):
    docs, found = W.text_index(spark, SF, "orders")
    broad, narrow = '/order/lineitem[@flag="R"]/price', '/order[@id="7"]/lineitem/price'
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    want = rows(docs.transform(prefilter(broad, index=found)))
    plans = lambda path: prefilter_module.plans_of(path, found)
    assert not prefilter_module.concerns_most(plans(broad), found, docs)  # few elements
    monkeypatch.setattr(prefilter_module, "MANY", 1)
    assert prefilter_module.concerns_most(plans(broad), found, docs)
    assert not prefilter_module.concerns_most(plans(narrow), found, docs)
    monkeypatch.setattr(prefilter_module, "kept_nodes", None)  # no sweep over the index
    monkeypatch.setattr(prefilter_module, "FEW", 0)
    monkeypatch.setattr(prefilter_module, "RARE", 0)
    assert rows(docs.transform(prefilter(broad, index=found))) == want
