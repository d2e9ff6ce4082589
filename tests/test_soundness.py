"""Cases that once gave other answers than the original query."""

import pytest

from treesieve import sources, streaming
from treesieve import workloads as W
from treesieve.functions import finish
from treesieve.operators import baselines, gather, local
from treesieve.operators.events import EventCursor, events_of
from treesieve.operators.index import elements
from treesieve.operators.scan import read_nodes
from treesieve.prefilter import build_index, prefilter, register, roots_of

SF = "/root/testdata/sf0.001"
TEXTS = [
    "<c><user>1</user><assistant>2</assistant><user>3</user></c>", "<c><user>1</user></c>", "<c><assistant>2</assistant><user>3</user></c>", "<c><a><a x=''/></a><b><a/></b></c>",
    "<a><a/></a>", "<r><a><b/><a x='1'><b/></a></a><c/></r>", None, "",
]


def table(spark):
    return spark.createDataFrame(list(enumerate(TEXTS)), "doc_id bigint, body string")


@pytest.mark.parametrize("path", ["//assistant/preceding-sibling::user", "//b/ancestor::r", "//a/parent::b", "//a/following::c", '//a[@x=""]', "//a/a", "//c/text()", "//*[position()=2]"])
def test_streams_and_fragments_keep_all_that_may_answer(spark, path, tmp_path):
    docs = table(spark)
    exact = {r["doc_id"] for r in finish.answer(docs.where("body <> ''"), f"{path}/ancestor-or-self::*/@*|{path}").collect()} | {
        r["doc_id"] for r in docs.where("body <> ''").select("doc_id", finish.native_xpath(f"count({path})", "long").alias("n")).where("n > 0").collect()
    }
    kept = {r["doc_id"] for r in streaming.prefilter_stream(docs, path).collect()}
    assert exact <= kept
    plans = local.plans_without_index(path)
    for k in exact:
        assert local.roots(read_nodes(TEXTS[k]), plans)


def test_data_source_on_a_reverse_axis(spark, tmp_path):
    from treesieve.sources.datasource import PrefilteredSource

    spark.dataSource.register(PrefilteredSource)
    for k, t in enumerate(TEXTS[:3]):
        (tmp_path / f"{k}.xml").write_text(t)
    found = spark.read.format("treesieve").option("path", str(tmp_path)).option("xpath", "//assistant/preceding-sibling::user").load()
    assert [(r["file"], r["fragment"]) for r in found.collect()] == [("0.xml", "<user>1</user>")]


@pytest.mark.parametrize("path,want", [("//a", {3: 3, 4: 2, 5: 2}), ('//a[@x=""]', {3: 1}), ("//a/a", {3: 1, 4: 1, 5: 1}), ("//a/b", {5: 2})])
def test_baselines_on_nested_and_absent(spark, path, want):
    docs = table(spark).where("body <> ''")
    for method in (baselines.library_tree, baselines.lazy_tree, baselines.full_events, baselines.stream_automaton):
        assert {r["doc_id"]: r["n_matches"] for r in method(docs, path).where("n_matches > 0").collect()} == want, method.__name__


@pytest.mark.parametrize("path", ["//assistant/preceding-sibling::user", "//b/ancestor::a", "//b/parent::a", "//b/ancestor::r/c", "//assistant/preceding::user", "//b/ancestor-or-self::b"])
def test_automaton_on_reverse_axes(spark, path):
    docs = table(spark).where("body <> ''")
    want = {r["doc_id"]: r["n"] for r in docs.select("doc_id", finish.native_xpath(f"count({path})", "long").alias("n")).collect()}
    rows = baselines.stream_automaton(docs, path).collect()
    assert {r["doc_id"]: r["n_matches"] for r in rows} == want
    assert sum(r["n_buffered"] for r in rows) >= sum(want.values()) > 0


def test_processors_refuse_what_they_cannot_take(spark):
    for method in (baselines.lazy_tree, baselines.full_events, baselines.stream_automaton):
        with pytest.raises(ValueError):
            method(table(spark), "//a[b]/following::c")


@pytest.mark.parametrize("form", ["text", "xml", "json", "parquet"])
def test_sinks_change_nothing(spark, tmp_path, form):
    docs = spark.createDataFrame([(1, "<a>x\ny\r\n z</a>"), (2, "<a>é</a>")], "doc_id bigint, body string")
    path = f"{tmp_path}/{form}"
    gather.write_candidates(docs, path, form=form)
    if form == "text":
        got = {r[0] for r in gather.read_candidates(spark, path).collect()}
    elif form == "xml":
        raw = "".join((p.read_bytes().decode()) for p in sorted((tmp_path / form).glob("part-*")))
        got = {x.split(">", 1)[1] for x in raw.split("</candidate>")[:-1]}
    else:
        got = {r["body"] for r in spark.read.format(form).load(path).collect()}
    assert got == {"<a>x\ny\r\n z</a>", "<a>é</a>"}


def test_text_sink_stops_at_a_record_end(spark, tmp_path):
    with pytest.raises(Exception, match="record end"):
        gather.write_candidates(spark.createDataFrame([(1, "<a>\x1e</a>")], "doc_id bigint, body string"), f"{tmp_path}/x", form="text")


def test_sql_prefilter_is_the_engine_s(spark):
    register(spark)
    for kind, path, markup in (("conversations", "//assistant/preceding-sibling::user", "xml"), ("orders", '/order/lineitem[@flag="R"]/price', "xml"), ("pages", "//article/h1", "html")):
        docs, found = W.text_index(spark, SF, kind)
        docs.createOrReplaceTempView("treesieve_docs")
        sql = spark.sql(f"SELECT * FROM prefilter(TABLE(treesieve_docs), '{path}', '{markup}')")
        ours = docs.transform(prefilter(path, index=found, bypass_at=2.0, policy="none"))
        assert sorted(map(tuple, sql.collect())) == sorted(map(tuple, ours.select("doc_id", "body", "n_links").collect()))


@pytest.mark.parametrize("path", [W.W2, W.W1_WILD, "//lineitem/ancestor::nation"])
def test_segments_change_nothing(spark, path):
    found = W.site_index(spark, SF)
    a = found.nodes.sparkSession.createDataFrame([], "doc_id bigint, body string")
    for output in ("nodes", "links"):
        whole, cut = (a.transform(prefilter(path, index=found, output=output, segment=n)) for n in (None, 1 << 12))
        assert not whole.exceptAll(cut).head(1) and not cut.exceptAll(whole).head(1) and whole.head(1)


def test_outermost_by_segments(spark):
    docs = sources.document_documents(spark, SF)
    found = build_index(docs)
    rows = found.nodes.drop("attrs").where("name = 'line' OR doc_id % 3 = 0")
    for n in (3, 1000):
        assert gather.outermost(rows, segment=n).select("doc_id", "s").exceptAll(gather.outermost(rows).select("doc_id", "s")).count() == 0
        assert gather.outermost(rows, segment=n).count() == gather.outermost(rows).count()


def test_split_documents_answer_alike(spark):
    docs, found = W.text_index(spark, SF, "orders")
    parts = docs.transform(prefilter('/order/lineitem[@flag="R"]', index=found, output="split"))
    want = finish.answer(docs, '/order/lineitem[@flag="R"]/price/text()')
    got = finish.answer(parts.select("doc_id", "body"), '/order/lineitem[@flag="R"]/price/text()')
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_few_documents_are_literals_and_none_reads_nothing(spark):
    docs, found = W.text_index(spark, SF, "orders")
    key = docs.select("doc_id").orderBy("doc_id").first()[0]
    reduced = docs.transform(prefilter(f'/order[@id="{key}"]/lineitem', index=found))
    plan = reduced._jdf.queryExecution().executedPlan().toString()
    assert reduced.count() == 1 and "PushedFilters: [IsNotNull(doc_id)" in plan.replace("In(doc_id", "IsNotNull(doc_id)")
    nothing = docs.transform(prefilter("//nowhere", index=found))
    assert nothing.count() == 0 and "Scan parquet" not in nothing._jdf.queryExecution().executedPlan().toString()
    assert roots_of("/order/nowhere", found).count() == 0


def test_rarest_step_gives_the_same_contexts(spark):
    from treesieve.operators.analyze import _by_way_of, contexts_of
    from treesieve.plans.simplify import simplify
    from treesieve.plans.xpath import parse_path

    found = W.site_index(spark, SF)
    plan = simplify(parse_path('//order/lineitem/ancestor::nation[@id="nation3"]')[0], found.stats, "none")
    weights = [9000, 60000, 1]
    assert _by_way_of(plan, weights) == 2
    a, b = (contexts_of(plan, found.postings, weights=w)[-1].select("s") for w in (None, weights))
    assert sorted(a.collect()) == sorted(b.collect()) and a.count() == 1


def test_cursor_seeks(spark):
    docs, found = W.text_index(spark, SF, "conversations")
    roots = roots_of("//assistant", found).join(found.nodes.select("doc_id", "s", "s_off", "e_off"), ["doc_id", "s"])
    one = roots.groupBy("doc_id").count().orderBy("count", ascending=False).first()["doc_id"]
    body = docs.where(f"doc_id = {one}").first()["body"]
    own = sorted(roots.where(f"doc_id = {one}").collect(), key=lambda r: r["s"])
    cursor = EventCursor(docs, one, roots)
    assert cursor.seek(own[-1]["s"]) and cursor.position == own[-1]["s"]
    assert cursor.next(100) == list(events_of(body[own[-1]["s_off"] : own[-1]["e_off"]]))
    assert cursor.seek(0) and cursor.position == own[0]["s"] and cursor.chars_read == own[0]["e_off"] - own[0]["s_off"] + own[-1]["e_off"] - own[-1]["s_off"]
    assert not cursor.seek(10**9)
    assert elements(found.postings, "assistant").count() > 0
