"""The driver's contract, with and without the operators for training data."""

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).parent.parent


def test_imports_without_training_data_operators(tmp_path):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 80 and 'pipeline' not in q; assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=copy, check=True, timeout=120)


def test_flagship(spark):
    import __spark_entry__

    rows = __spark_entry__.entry(spark).collect()
    assert [r["name"] for r in rows if "customer1" in r["query"]] == ["name"]
    assert len([r for r in rows if r["name"] == "asia"]) == 1


def test_chunked_messages(spark, tmp_path):
    from treesieve.streaming import open_elements, run_to_end

    body = "<a><b>x</b><c><d/></c></a>"
    cuts = [body[:4], body[4:9], body[9:13], body[13:]]
    rows = [(1, k, t, k == len(cuts) - 1) for k, t in enumerate(cuts)]
    spark.createDataFrame(rows, "doc_id bigint, chunk_no bigint, text string, last boolean").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("doc_id bigint, chunk_no bigint, text string, last boolean").parquet(str(tmp_path / "in"))
    (r,) = run_to_end(open_elements(stream), str(tmp_path / "run")).collect()
    assert (r["n_tags"], r["max_depth"], r["complete"]) == (8, 3, True)


def test_stream_index_append(spark, tmp_path):
    from treesieve import streaming

    docs = streaming.messages(streaming.read_events(spark, "/root/testdata/sf0.001"))
    write = streaming.append_index(str(tmp_path / "index"))
    q = docs.writeStream.foreachBatch(write).option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.read.parquet(str(tmp_path / "index/postings")).where("name = 'event'").count() == 1000
    stats = streaming.index_stats(spark, str(tmp_path / "index"))
    assert stats.where("name = 'event'").select("n_nodes", "n_docs", "most_in_doc").first()[:] == (1000, 1000, 1)


def test_sql_surface(spark):
    from treesieve.prefilter import register

    register(spark)
    spark.sql("SELECT 1L AS doc_id, '<a><b>x</b></a>' AS body").createOrReplaceTempView("docs_view")
    found = spark.sql("SELECT t.* FROM docs_view, LATERAL tag_events(doc_id, body, 'xml') t")
    assert [r["kind"] for r in found.orderBy("seq").collect()] == ["open", "open", "chars", "close", "close"]
