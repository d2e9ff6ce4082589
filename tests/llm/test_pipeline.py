"""run() against its stages restated plainly."""

import hashlib
import random
from collections import defaultdict

from test_operators import SF, brute_components, brute_decontam, plain_simhash, sentence

import corpus_pipeline
from treesieve.llm import bpe


def rejected(text):
    raw = (text or "").encode()
    w = raw.split()
    grams = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
    again = set()
    for k, g in enumerate(grams):
        if grams.count(g) > 1:
            again |= {k, k + 1, k + 2}
    lines = [x for x in raw.split(b"\n") if x.strip()]
    chars = len(b"".join(w).decode())
    symbols = sum(text.count(c) for c in "#*$%&|<>") if text else 0
    return (
        len(w) < 50 or 100 * len(again) > 50 * len(w) or 10 * symbols > len(w) or chars < 3 * len(w) - len(w) // 2
        or chars > 12 * len(w) or 10 * (len(lines) - len(set(lines))) > 3 * len(lines)
    )


def test_pipeline(spark, tmp_path):
    from tokenizers import Tokenizer

    r = random.Random(3)
    words = [f"{a}{b}" for a in "kal mor tes vin dra pol".split() for b in "a en is or um eta".split()]
    line = "A line that is found in many of these documents and should go"
    text = lambda n: " ".join(r.choice(words) for _ in range(n))
    docs = [(k, text(r.randint(40, 200)) + ("\n" + line if k % 3 == 0 else "") + "\n" + text(30)) for k in range(60)]
    passage = text(30)
    docs += [(60, docs[5][1]), (61, docs[5][1] + " kala"), (62, text(60) + " " + passage + " " + text(60)), (63, None), (64, ""), (65, sentence(r, 3) * 40), (66, text(60) + " ### " * 60)]
    rows = [(i, t, "en", "s", len(t or "")) for i, t in docs]
    spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(str(tmp_path / "documents.parquet"))
    items = [(1, passage), (2, None)]
    spark.createDataFrame(items, "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))

    left = {i: t for i, t in docs if not rejected(t)}
    holders = defaultdict(set)
    for i, t in left.items():
        for x in t.split("\n"):
            if len(x.strip()) >= 40:
                holders[x.strip().lower()].add(i)
    drop = lambda i, x: len(holders.get(x.strip().lower(), ())) >= 5 and max(holders[x.strip().lower()]) != i
    left = {i: "\n".join(x for x in t.split("\n") if not drop(i, x)) for i, t in left.items()}
    heads = brute_components({i: plain_simhash(t) for i, t in left.items()})
    left = {i: t for i, t in left.items() if heads[i] == i}
    hit = brute_decontam(list(left.items()), items)
    left = {i: t for i, t in left.items() if not hit[i][3]}
    whole = Tokenizer.from_file(bpe.default_path())
    want = {}
    for i, t in left.items():
        ids = whole.encode(t, add_special_tokens=False).ids
        want[i] = (len(ids), " ".join(map(str, ids)), hashlib.sha256(whole.decode(ids, skip_special_tokens=False).encode()).hexdigest())
    got = corpus_pipeline.run(spark, str(tmp_path)).collect()
    assert {x["doc_id"]: (x["n_tokens"], x["ids"], x["decoded_sha256"]) for x in got} == want
    assert 40 < len(want) < 66 and 62 not in want and not {60, 61, 63, 64, 65, 66} & set(want)


def test_stages_return_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.dtypes == docs.dtypes
        assert stage(spark, docs.limit(0), SF).count() == 0
