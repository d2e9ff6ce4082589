"""The automata decide what op9 removes."""

import random

import numpy as np
import pyarrow as pa
import pytest
from test_operators import brute_phrases, sentence

from treesieve.llm import passages as P
from treesieve.llm import substring_dedup as S


def told(passages, length=13):
    parcels = S.PassageParcels()
    for source, words in passages:
        parcels.add(0, source, np.zeros(1, np.int64), np.array([len(words) - length + 1]), words)
    return pa.Table.from_batches([P.to_batch(parcels.blocks())])


@pytest.mark.parametrize("most", [1, 60, 1 << 19])
def test_passages_without_places_are_located(most):
    r = random.Random(3)
    words = [f"w{r.randint(0, 600)}".encode() for _ in range(400)]
    passages = [(5, words[10:30]), (9, words[20:40]), (2, words[200:213]), (9, words[200:213]), (1, [b"a"] * 13)]
    doc = words[:50] + [b"a"] * 20 + words[205:] + words[195:220]
    hit = np.zeros(len(doc), bool)
    machines = list(S.automata(told(passages), 13, most))
    assert len(machines) == (5 if most == 1 else len(machines)) and (most < 1000 or len(machines) == 1)
    for machine in machines:
        for lo, past in zip(*machine.located(doc, 7), strict=True):
            hit[lo:past] = True
    want = np.zeros(len(doc), bool)
    for source, p in passages:
        for s in range(len(doc) - len(p) + 1):
            if source < 7 and doc[s : s + len(p)] == p:
                want[s : s + len(p)] = True
    assert want.any() and hit.tolist() == want.tolist()


def test_nothing_goes_without_the_automata(spark, monkeypatch):
    r = random.Random(8)
    docs = [(k, sentence(r, 30)) for k in range(8)]
    docs += [(k + 8, docs[k][1] + " tail") for k in range(8)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    want = brute_phrases(docs)
    assert {x["doc"]: (x["n_words"], x["n_removed"], x["kept"]) for x in S.remove_repeated_phrases(df).collect()} == want
    blind = [x for x in S.remove_repeated_phrases(df, locate_with=lambda told, length, most: iter(())).collect()]
    assert sum(n for _, n, _ in want.values()) > 0 and sum(x["n_removed"] for x in blind) == 0


def test_periodic_text_makes_few_units():
    for raw in (b"z" * 20_000, b"-=" * 10_000, b"abcdefg" * 3000):
        grams = P.byte_grams(np.frombuffer(raw, np.uint8))
        a, _, lo, n, _ = P.units(grams, np.array([0]), np.array([len(raw)]), 100, 24)
        assert n.sum() == len(raw) - 99 and len(lo) < len(raw) / 30
        # equal windows have equal anchors
        anchor = np.repeat(a, n)
        first = {}
        for s in range(0, len(raw) - 99, 7):
            assert first.setdefault(raw[s : s + 100], anchor[s]) == anchor[s]


def test_anchors_do_not_depend_on_what_stands_around():
    r = np.random.default_rng(5)
    raw = bytes(r.choice(np.frombuffer(b"ab", np.uint8), 4000)) + b"ab" * 500 + b"z" * 900
    for cut in (0, 3, 50):
        items = np.frombuffer(raw[cut:], np.uint8)
        a, _, lo, n, _ = P.units(P.byte_grams(items), np.array([0]), np.array([len(items)]), 100, 24)
        own = np.repeat(a, n)
        if not cut:
            whole = own
        assert (own == whole[cut:]).all()


def test_a_run_of_ten_megabytes(spark):
    docs = [(1, " " * 10_000_000), (2, "x " * 300_000), (3, "a" * 150 + " " * 200)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    from treesieve.llm import suffix_dedup

    got = {x["doc"]: (x["n_bytes"], x["n_removed"]) for x in suffix_dedup.remove_repeated_bytes(df).select("doc", "n_bytes", "n_removed").collect()}
    assert got == {1: (10_000_000, 9_999_999), 2: (600_000, 599_998), 3: (350, 349)}
    found = {x["doc"]: (x["n_words"], x["n_removed"]) for x in S.remove_repeated_phrases(df).select("doc", "n_words", "n_removed").collect()}
    assert found == {1: (0, 0), 2: (300_000, 0), 3: (1, 0)}
