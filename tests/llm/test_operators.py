"""Each operator against a plain restatement of its contract, edge cases included."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash

from treesieve.llm import bpe, chat, components, decontam, line_dedup, passages, quality, simhash, substring_dedup, suffix_dedup, url_filter, warc

SF = "/root/testdata/sf0.001"
WORDS = "the a of and passage line model data Éa straße 日本 x1 long-word repeated tokens in on at by".split()


def sentence(r, n):
    return " ".join(r.choice(WORDS) for _ in range(n))


def corpus(seed=7, n=60):
    """Documents with nulls, empty and long texts, copies, shared passages and repeated rows."""
    r = random.Random(seed)
    shared = [sentence(r, 40) for _ in range(4)]
    docs = []
    for i in range(n):
        parts = [sentence(r, r.randint(1, 60)) for _ in range(r.randint(1, 4))]
        if r.random() < 0.6:
            parts.insert(r.randint(0, len(parts)), r.choice(shared))
        docs.append((i, r.choice(["\n", " ", "\n\n"]).join(parts)))
    docs += [(n, None), (n + 1, ""), (n + 2, "  \n\t"), (n + 3, docs[3][1]), (n + 4, docs[3][1] + " more"), (n + 5, "ab " * 400), (n + 6, "z" * 700)]
    docs += [(n + 7, sentence(r, 6000))]
    return docs


def table(spark, docs, extra="n_words string, n_lines int, rule string, __x int"):
    """The documents, with extra columns whose names clash with results."""
    rows = [(i, t, "kept", 1, "other", 2) for i, t in docs]
    return spark.createDataFrame(rows, "doc_id bigint, text string, " + extra).repartition(3)


def empty(spark):
    return spark.createDataFrame([], "doc_id bigint, text string")


def sha(x):
    return hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()


# ---------------------------------------------------------------- 1


def test_line_dedup(spark):
    docs = corpus()
    line = "This very line is shared by a good many documents, is it not"
    docs = [(i, t if t is None or i % 3 else t + "\n  " + (line.upper() if i % 2 else line) + " ") for i, t in docs]
    holders = defaultdict(set)
    key = lambda x: "".join(c.lower() if "A" <= c <= "Z" else c for c in x.strip(" \t\n\x0b\x0c\r"))
    for i, t in docs:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 40:
                holders[key(x)].add(i)
    want = {}
    for i, t in docs:
        lines = (t or "").split("\n")
        kept = [x for x in lines if len(holders.get(key(x), ())) < 5 or max(holders[key(x)]) == i]
        want[i] = (len(lines), len(lines) - len(kept), "\n".join(kept))
    got = line_dedup.drop_repeated_lines(table(spark, docs)).collect()
    assert {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["text"]) for r in got} == want
    assert len(got) == len(docs) and got[0]["__x"] == 2
    assert sum(w[1] for w in want.values()) > 10
    assert line_dedup.drop_repeated_lines(empty(spark)).count() == 0


def test_line_dedup_null_and_repeated_ids(spark):
    line = "x" * 50
    docs = [(None, line), (None, line), *[(i, line + "\ny") for i in range(4)], (9, line + "\na"), (9, line + "\nb")]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    got = Counter((r["doc_id"], r["text"]) for r in line_dedup.drop_repeated_lines(df).collect())
    assert got == Counter({(None, ""): 2, (9, line + "\na"): 1, (9, line + "\nb"): 1, **{(i, "y"): 1 for i in range(4)}})


# ---------------------------------------------------------------- 2


def test_warc_round_trip(spark, tmp_path):
    big, small = "<p>é" * 400, "<b>"
    rows = [(1, "u1", big), (2, "u2", big), (3, None, small), (4, "u4", small), (5, "u5", None), (6, "u6", big), (6, "u6", big)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string")
    records, payloads = warc.write_archive(pages)
    got = sorted((r["key"], r["payload_bytes"], r["payload_digest"], r["record_type"], r["refers_to"]) for r in warc.read_archive(records, payloads).collect())
    want = []
    for k, _, h in rows:
        raw = (h or "").encode()
        revisit = h == big and k != 6
        want.append((k, len(raw), hashlib.sha1(raw).hexdigest(), "revisit" if revisit else "response", 6 if revisit else None))
    assert got == sorted(want, key=str) or sorted(got, key=str) == sorted(want, key=str)
    assert payloads.count() == 3
    originals = sorted(bytes(r["record"]) for r in warc.original_records(records, payloads).collect())
    warc.export_warc(records, payloads, str(tmp_path / "out"))
    back = sorted(bytes(r["header"]) + bytes(r["block"]) + b"\r\n\r\n" for r in warc.import_warc(spark, str(tmp_path / "out")).collect())
    assert back == originals and len(back) == len(rows)
    broken = payloads.withColumn("payload", warc.F.lit(b"other"))
    with pytest.raises(Exception, match="missing or damaged"):
        warc.read_archive(records, broken).collect()


# ---------------------------------------------------------------- 3


def test_preferences(spark):
    turns = [
        (1, 0, "user", "hi"), (1, 1, "assistant", "hello there"), (1, 2, "user", "more"), (1, 3, "assistant", "no"),
        (2, 0, "user", "hi"), (2, 1, "assistant", "hello there"), (2, 2, "user", "more"), (2, 3, "assistant", "yes of course"),
        (3, 0, "user", "hi"), (3, 1, "assistant", None), (4, 0, "user", "alone"), (None, 0, "user", "hi"), (5, None, None, None),
    ]
    convs = chat.conversations(spark.createDataFrame(turns, "conv_id bigint, turn bigint, role string, text string"))
    got = {r["rejected_id"]: r for r in chat.format_preferences(chat.shared_opening_pairs(convs)).collect()}
    assert set(got) == {1, 3} and all(r["chosen_id"] == 2 for r in got.values())
    assert got[1]["n_shared"] == 3 and got[1]["prompt"].endswith("<|user|>\nmore\n") and got[1]["chosen_text"] == "<|assistant|>\nyes of course\n"
    (span,) = got[1]["chosen_spans"]
    assert got[1]["chosen_text"][span["start"] : span["start"] + span["length"]] == "yes of course\n"
    assert got[3]["n_shared"] == 1 and len(got[3]["chosen_spans"]) == 2
    swapped = {r["chosen_id"]: r for r in chat.format_preferences(chat.reply_swap_pairs(convs)).collect()}
    assert set(swapped) == {1, 2} and swapped[2]["rejected_text"] == "<|assistant|>\nhello there\n" and swapped[2]["n_shared"] == 3
    same = convs.where("conv = 1").selectExpr("turns AS chosen", "turns AS rejected")
    (one,) = chat.format_preferences(same).collect()
    assert one["n_shared"] == 4 and one["chosen_text"] == "" and one["rejected_spans"] == []


# ---------------------------------------------------------------- 4


def brute_decontam(docs, items, span=10):
    words = lambda t: [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")) if w]
    windows = defaultdict(set)
    for k, t in items:
        w = words(t)
        n = min(span, len(w))
        for s in range(len(w) - n + 1) if n else ():
            windows[tuple(w[s : s + n])].add(k)
    out = {}
    for i, t in docs:
        w = words(t)
        hit, its = set(), set()
        for n in {len(x) for x in windows}:
            for s in range(len(w) - n + 1):
                if (x := tuple(w[s : s + n])) in windows:
                    hit.update(range(s, s + n))
                    its |= windows[x]
        out[i] = (len(w), len(hit), sorted(map(str, its)), bool(hit))
    return out


def test_decontamination(spark):
    docs = corpus()
    w = docs[5][1].split()
    items = [(1, " ".join(docs[2][1].split()[2:30])), (2, "Passage, model: DATA"), (3, None), (4, ""), (5, " ".join(w[:10])), (6, " ".join(docs[2][1].split()[2:30])), (7, "never seen words here " * 4)]
    df = spark.createDataFrame(items, "item_id bigint, text string")
    got = decontam.decontaminate(table(spark, docs), df).collect()
    assert {r["doc_id"]: (r["n_words"], r["n_hit"], r["hit_items"], r["contaminated"]) for r in got} == brute_decontam(docs, items)
    assert len(got) == len(docs) and any(r["contaminated"] for r in got)
    assert decontam.decontaminate(empty(spark), df).count() == 0
    none = decontam.decontaminate(table(spark, docs), df.limit(0)).collect()
    assert len(none) == len(docs) and not any(r["contaminated"] for r in none)


# ---------------------------------------------------------------- 5


def test_bpe(spark):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(bpe.default_path())
    odd = ["don't we'll  ÉCOLE straße", "a<|endoftext|>b <|startoftext|>", "\u00a0x\u3000y e\u0301 \u0301 ΑΣ", "日本語テキスト🙂🙂", "x" * 3000, "</w> a</w>b", "1234 ½ Ⅷ", "\x00\x01\x1c\x1d a", "'s 't's", "ﬁ İI"]
    docs = corpus() + [(1000 + k, t) for k, t in enumerate(odd)]
    got = bpe.encode_documents(table(spark, docs)).collect()
    texts = dict(docs)
    for r in got:
        e = whole.encode(texts[r["doc_id"]] or "", add_special_tokens=False)
        assert r["ids"] == e.ids and r["n_tokens"] == len(e.ids)
        assert r["decoded"] == whole.decode(e.ids, skip_special_tokens=False)
    assert len(got) == len(docs)
    encoder = bpe.encoder(bpe.default_path())
    assert len(encoder.fragments(b"ab1cd\xc3\x80")) > 1 and "".join(encoder.fragments(b"ab-cd#1")) == "ab-cd#1"


# ---------------------------------------------------------------- 6


def brute_components(fps, tau=4):
    ids = list(fps)
    head = {i: i for i in ids}

    def find(x):
        while head[x] != x:
            x = head[x]
        return x

    for k, i in enumerate(ids):
        for j in ids[:k]:
            if (fps[i] ^ fps[j]).bit_count() <= tau:
                a, b = find(i), find(j)
                head[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def plain_simhash(text, shingle=4):
    w = re.findall(rb"[^\x20\x09-\x0D]+", bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()))
    if not w:
        return 0
    grams = [b" ".join(w[k : k + shingle]) for k in range(max(1, len(w) - shingle + 1))]
    hs = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash_components(spark):
    docs = corpus()
    fps = {i: plain_simhash(t) for i, t in docs}
    found = simhash.near_duplicates(table(spark, docs)).collect()
    assert {r["id"]: r["fp"] % 2**64 for r in found} == fps
    assert {r["id"]: r["component_id"] for r in found} == brute_components(fps)
    kept = simhash.keep_one_of_each(table(spark, docs)).collect()
    assert sorted(r["doc_id"] for r in kept) == sorted(set(brute_components(fps).values()))
    assert simhash.near_duplicates(empty(spark)).count() == 0


@pytest.mark.parametrize("how", [None, (2, 3), (3,), (4,)])
def test_links_of_dense_and_sparse_fingerprints(spark, how, monkeypatch):
    monkeypatch.setattr(simhash, "BLOCK", 64)
    r = random.Random(3)
    center = r.getrandbits(64)
    flip = lambda x, k: x ^ sum(1 << b for b in r.sample(range(64), k))
    fps = {flip(center, r.randint(0, 3)) for _ in range(250)} | {r.getrandbits(64) for _ in range(150)}
    for x in list(fps)[:60]:
        fps |= {flip(x, 4), flip(x, 5)}
    chain = r.getrandbits(64)
    for _ in range(30):
        fps.add(chain := flip(chain, 4))
    df = spark.createDataFrame([(x - 2**64 if x >= 2**63 else x,) for x in fps], "fp bigint")
    plan = None
    if how:
        n, both = simhash.bit_statistics(df)
        plan = simhash.plan(n, both, 4, how)
    got = {row["node"] % 2**64: row["component"] % 2**64 for row in components.connected_components(simhash.near_links(df, 4, plan)).collect()}
    want = brute_components({x: x for x in fps})
    same = lambda parts: {frozenset(v) for v in _grouped(parts).values() if len(v) > 1}
    assert same(got) == same(want)


def test_one_row_of_each_part_whatever_their_order(spark):
    a, b = sentence(random.Random(1), 60), sentence(random.Random(2), 60)
    for rows in ([(3, b), (5, a), (5, b)], [(3, b), (5, b), (5, a)], [(5, a), (5, a), (5, b), (None, b)], [(None, a), (None, a)]):
        df = spark.createDataFrame(rows, "doc_id bigint, text string")
        got = sorted((r["doc_id"] or -1, r["text"]) for r in simhash.keep_one_of_each(df).collect())
        least = {}
        for i, t in rows:
            least[t] = min(least.get(t, (True, 0)), (i is None, i or -1))
        assert got == sorted((i, t) for t, (_, i) in least.items())


def test_candidates_foreseen_and_met(spark):
    r = random.Random(9)
    fps = [r.getrandbits(64) for _ in range(3000)]
    df = spark.createDataFrame([(x - 2**64 if x >= 2**63 else x,) for x in fps], "fp bigint")
    rows = simhash.candidate_report(df).collect()
    how = simhash.plan(*simhash.bit_statistics(df), 4, sample=simhash.sampled(df))
    for x in rows:
        mask = simhash.mask_of(how.groups[x["part"]])
        own = np.array(fps, np.uint64) & np.uint64(mask)
        near = sum(int((np.bitwise_count(own[k + 1 :] ^ own[k]) <= x["threshold"]).sum()) for k in range(len(own)))
        assert x["actual_pairs"] == near
        assert x["expected_pairs"] <= 3 * near + 3 and near <= 3 * x["expected_pairs"] + 3


def _grouped(parts):
    out = defaultdict(set)
    for k, v in parts.items():
        out[v].add(k)
    return out


def test_plan_covers_tau():
    both = np.full((64, 64), 250.0)
    np.fill_diagonal(both, 500.0)
    for n in (10, 10**5, 10**9, 10**11):
        how = simhash.plan(n, both * n / 1000, 4)
        assert sum(t + 1 for t in how.thresholds) == 5 and sorted(sum(how.groups, ())) == list(range(64))


# ---------------------------------------------------------------- 7


def test_url_filter(spark):
    listed = [
        ("http://a.com/x", "a.com", "/x", "com/", "allow"), ("https://example.com/en/1", "example.com", "/en/1", "example.com/en/", "block"),
        ("https://WWW.Example.com/en/1?q", "www.example.com", "/en/1", "www.example.com/en/", "allow"), ("http://b.net/es/", "b.net", "/es/", "net/es/", "block"),
        ("http://b.net/es", "b.net", "/es", None, "allow"), ("http://a.com", "a.com", "", None, "allow"), ("no url", "", "", None, "allow"), (None, "", "", None, "allow"),
        ("x://h#f://g/", "h", "", None, "allow"), ("http://notexample.com/en/", "notexample.com", "/en/", "com/", "allow"), ("http://bad.org/spam/1", "bad.org", "/spam/1", None, "block"),
    ]
    labelled = [(f"http://bad.org/spam/{k}", True) for k in range(40)] + [(f"http://good.org/spam{k}/{k}", False) for k in range(80)]
    rules = url_filter.mine_rules(spark.createDataFrame(labelled, "url string, block boolean"), min_support=0.05)
    pages = spark.createDataFrame([(k, x[0], "clash") for k, x in enumerate(listed)], "page_id bigint, url string, verdict string")
    got = {r["page_id"]: (r["url"], r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(pages, rules).collect()}
    assert got == dict(enumerate(listed))
    # the inverted index finds what comparing every rule with every URL finds
    mined = [set(r["rule_tokens"]) for r in rules.collect()]
    have = {r["url"]: set(r["t"]) for r in spark.createDataFrame(labelled, "url string, block boolean").select("url", url_filter.tokens(url_filter.F.col("url")).alias("t")).collect()}
    want = {u for u, t in have.items() if any(m <= t for m in mined)}
    assert {r[0] for r in url_filter.flagged_urls(spark.createDataFrame(labelled, "url string, block boolean"), rules).collect()} == want
    assert any("site=bad.org" in m for m in mined)


# ---------------------------------------------------------------- 8


def test_quality_ledger(spark):
    docs = [(0, None), (1, ""), (2, "word " * 60), (3, " ".join(f"w{k}x" for k in range(60))), (4, " ".join(f"w{k} ##" for k in range(60))), (5, "a b c a b c d\n\na b c\nq q")]
    rows = {r["doc_id"]: r for r in quality.ledger(table(spark, docs)).collect()}
    assert [rows[2][m] for m in quality.MEASURES] == [60, 240, 0, 0, 60, 1]
    assert rows[5]["n_repeat_words"] == 9 and rows[5]["n_dup_lines"] == 0
    assert rows[0]["fail_bits"] == quality.BITS["few_words"] == rows[1]["fail_bits"]
    assert {i for i, r in rows.items() if not r["fail_bits"] & quality.CURRENT.mask} == {3}
    assert {r["doc_id"] for r in quality.keep(table(spark, docs)).collect()} == {3}
    report = {(r["version"], r["rule"]): r for r in quality.ablations(quality.ledger(table(spark, docs))).collect()}
    assert report["base", "few_words"]["n_docs"] == 6 and report["base", "few_words"]["n_only"] == 2
    assert report["2024-02", "symbols"]["n_failing"] == 1


# ---------------------------------------------------------------- 9


def brute_phrases(docs, length=13):
    least = {}
    split = [(i, (t or "").encode().split()) for i, t in docs]
    for i, w in split:
        for s in range(len(w) - length + 1):
            k = tuple(w[s : s + length])
            least[k] = min(least.get(k, i), i)
    out = {}
    for i, w in split:
        gone = set()
        for s in range(len(w) - length + 1):
            if least[tuple(w[s : s + length])] < i:
                gone.update(range(s, s + length))
        out[i] = (len(w), len(gone), b" ".join(x for k, x in enumerate(w) if k not in gone).decode())
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_phrases(spark, seed):
    docs = corpus(seed)
    docs += [(200, docs[4][1][:300] + " tail " + docs[9][1][-300:]), (201, " ".join(docs[4][1].split()[3:]) + " x " + docs[4][1])]
    got = substring_dedup.remove_repeated_phrases(table(spark, docs), hot=2 if seed == 2 else 2048).collect()
    assert {r["doc"]: (r["n_words"], r["n_removed"], r["kept"]) for r in got} == brute_phrases(docs)
    assert substring_dedup.remove_repeated_phrases(empty(spark)).count() == 0


# ---------------------------------------------------------------- 10


def brute_bytes(docs, length=100):
    seen, out = set(), {}
    for i, t in sorted(docs):
        raw = (t or "").encode()
        gone = np.zeros(len(raw), bool)
        for s in range(len(raw) - length + 1):
            k = raw[s : s + length]
            if k in seen:
                gone[s : s + length] = True
            seen.add(k)
        runs = int((np.diff(np.concatenate([[0], gone.astype(int), [0]])) == 1).sum())
        out[i] = (len(raw), int(gone.sum()), runs, bytes(np.frombuffer(raw, np.uint8)[~gone]))
    return out


@pytest.mark.parametrize("seed", [1, 2])
def test_suffixes(spark, seed):
    docs = corpus(seed)
    docs += [(200, docs[4][1][:300] + " tail " + docs[9][1][-300:]), (201, docs[4][1][5:] + docs[4][1]), (202, "abcdefg" * 60 + "é" * 200)]
    got = suffix_dedup.remove_repeated_bytes(table(spark, docs), hot=2 if seed == 2 else 2048).collect()
    assert {r["doc"]: (r["n_bytes"], r["n_removed"], len(r["spans"]), bytes(r["kept"])) for r in got} == brute_bytes(docs)
    whole = suffix_dedup.remove_repeated_bytes(table(spark, docs), by_hash=False).collect()
    assert {r["doc"]: (r["n_bytes"], r["n_removed"], len(r["spans"]), bytes(r["kept"])) for r in whole} == brute_bytes(docs)
    assert suffix_dedup.remove_repeated_bytes(empty(spark)).count() == 0


@pytest.mark.parametrize("text", [b"banana", b"aaaaaaaaab", b"mississippi" * 40, bytes(range(256)) * 3, b"z"])
def test_suffix_array(text):
    got = suffix_dedup.suffix_array(np.frombuffer(text, np.uint8), 1024).tolist()
    assert got == sorted(range(len(text)), key=lambda k: text[k:])


def test_second_anchors_keep_equal_windows_together():
    r = np.random.default_rng(2)
    grams = r.integers(0, 1 << 60, 200).astype(np.uint64)
    grams[[20, 60, 90]] = 7
    runs = list(passages.second_runs(grams, 7, 120, 77))
    assert sum(n for _, _, n in runs) == 120
    for key, start, n in runs:
        for k in range(start, start + n):
            window = grams[k : k + 77]
            (only,) = {x for x, _, _ in passages.second_runs(window, 7, 1, 77)}
            assert only == key


def test_repeated_rows_and_null_ids(spark):
    r = random.Random(5)
    t = sentence(r, 80)
    docs = [(None, t), (5, t), (5, t), (7, "other " + t)]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    n = len(t.split())
    got = sorted((r["doc"] or -1, r["n_removed"]) for r in substring_dedup.remove_repeated_phrases(df).collect())
    assert got == [(-1, 0), (5, n), (5, n), (7, n)]
    size = len(t.encode())
    got = sorted((r["doc"] or -1, r["n_removed"]) for r in suffix_dedup.remove_repeated_bytes(df).collect())
    assert got == [(-1, 0), (5, size), (5, size), (7, size)]
    assert {r["component_id"] for r in simhash.near_duplicates(df.limit(3)).collect()} == {5}
    parts = brute_components({i: plain_simhash(x) for i, x in docs if i is not None})
    assert simhash.keep_one_of_each(df).count() == len(set(parts.values()))
