"""The pipeline's quality stage is decided by the ledger's bits, and a query reaches the ablations."""

from test_operators import SF

from treesieve.llm import quality
from treesieve.llm.queries import QUERIES


def test_keep_reads_the_ledger(spark, monkeypatch):
    docs = spark.createDataFrame([(1, "a", 7), (2, " ".join(f"w{k}x" for k in range(60)), 8), (3, None, 9)], "doc_id bigint, text string, n_words int")
    kept = quality.keep(docs)
    assert kept.columns == docs.columns and [tuple(r)[::2] for r in kept.collect()] == [(2, 8)]
    asked = []
    whole = quality.ledger
    monkeypatch.setattr(quality, "ledger", lambda *a, **k: asked.append(1) or whole(*a, **k))
    assert quality.keep(docs).count() == 1 and asked


def test_ablations_query(spark):
    found = QUERIES["op8_ablations"](spark, SF).collect()
    assert len(found) == sum(len(p.rules) for p in quality.POLICIES)
    kept = QUERIES["op8_quality"](spark, SF).where("kept").count()
    assert {r["n_docs"] - r["n_rejected"] for r in found if r["version"] == quality.CURRENT.version} == {kept}
