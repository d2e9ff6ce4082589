"""Whole passages in whole documents, against Python's own search."""

from pyspark.sql import functions as F

from treesieve.named import QUERIES


def held(spark, sf):
    docs, items = (spark.read.parquet(f"{sf}/{n}.parquet").collect() for n in ("documents", "benchmark"))
    return {(d["doc_id"], i["item_id"]) for d in docs for i in items if None not in (d["text"], i["text"]) and i["text"] in d["text"]}


def test_whole_passages(spark, tmp_path):
    long = "one two three four five six seven eight nine ten\n\neleven <b> & twelve thirteen"
    other = long[:40] + " and then something else"
    docs = [(1, f"x{long}y z"), (2, long[:40] + " no more"), (3, "a\n" + long), (4, long[3:]), (5, None), (6, "two words"), (7, other.replace(" ", "\n")), (8, "wo wor"), (9, "p q  r")]
    items = [(1, long), (2, other), (3, "wo wor"), (4, None), (5, "p q"), (6, "q  r"), (7, "x"), (8, "q r"), (9, long[3:])]
    spark.createDataFrame(docs, "doc_id bigint, text string").withColumn("lang", F.lit("en")).withColumn("source", F.lit("s")).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(items, "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = [tuple(r) for r in QUERIES["final_passage_contains"](spark, str(tmp_path)).collect()]
    want = held(spark, str(tmp_path))
    assert len(got) == len(set(got)) and set(got) == want
    assert {(1, 1), (3, 1), (4, 9)} <= want and (2, 1) not in want


def test_whole_passages_of_the_given_documents(spark):
    sf = "/root/testdata/sf0.01"
    got = {tuple(r) for r in QUERIES["final_passage_contains"](spark, sf).collect()}
    assert got == held(spark, sf) and got
