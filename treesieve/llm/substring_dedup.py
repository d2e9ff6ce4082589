"""Substring dedup with repeated-phrase automata.

Recurring passages are confirmed first: units that share an anchor (see
passages.py) meet in one shard.  Where their whole content recurs, a smaller
document that has it is asked to send its words as a passage to the buckets of
documents in which it recurs; where contents differ, their windows of
``length`` words are compared and runs that recur are sent.  Passages travel as
words with the id of a document that has them, and without places: each bucket
compiles those it was sent into Aho-Corasick automata of bounded size over word
numbers, and all its documents stream through them.  Only what an automaton
locates is removed, so every occurrence is one word by word.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import ahocorasick
import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import passages as P
from .common import materialize, partitions_for

GRAM = 5
#: Bytes of input files for a bucket of documents, and for a shard of anchors.
BUCKET_BYTES, SHARD_BYTES = 2 << 20, 2 << 20
#: And for a task, which takes its buckets and shards one after the other.
TASK_BYTES = 16 << 20
#: Words of passages in one automaton (about 80 bytes each); a bucket with more has several, one after the other.
SHARD_WORDS = 1 << 19
RESULT = "doc bigint, n_words bigint, n_removed bigint, spans array<struct<start:bigint,length:bigint>>, kept string"


def confirmed_windows(contents: list[bytes], doc: np.ndarray, lo: np.ndarray, length: int) -> Iterator[tuple[int, int, int]]:
    """(unit, offset, source) of each window that also stands in a smaller document, with the least such."""
    least: dict[tuple[bytes, ...], int] = {}
    split = [x.split(b" ") for x in contents]
    doc_of = doc.tolist()
    for words, d in zip(split, doc_of, strict=True):
        for k in range(len(words) - length + 1):
            w = tuple(words[k : k + length])
            if d < least.get(w, 1 << 63):
                least[w] = d
    for j, (words, d) in enumerate(zip(split, doc_of, strict=True)):
        for k in range(len(words) - length + 1):
            if (source := least[tuple(words[k : k + length])]) < d:
                yield j, k, source


#: Digits of a word's numeral.  A node of the automaton looks its children up one by one, so a word is two narrow steps.
BASE = 512


def numeral(k: int) -> str:
    """Two characters, of which the second never stands first, so numerals only match whole."""
    return chr(1 + k % BASE) + chr(1 + BASE + k // BASE)


UNKNOWN = numeral(0)


class Numerals(dict):
    """Words to numerals, new ones for new words."""

    def __missing__(self, word: bytes) -> str:
        found = self[word] = numeral(len(self) + 1)
        return found


class PhraseAutomaton:
    """Passages, and for each the smallest document known to have it."""

    def __init__(self) -> None:
        self.numerals = Numerals()
        self.sources: list[int] = []
        self.lengths: list[int] = []
        self.size = 0
        self.machine = ahocorasick.Automaton(ahocorasick.STORE_INTS)

    def holds(self, words: int, most: int) -> bool:
        """Whether it may take a passage of so many words."""
        return self.size < most and len(self.numerals) + words < BASE * BASE

    def add(self, passage: list[bytes], source: int) -> None:
        numerals = self.numerals
        coded = "".join([numerals[w] for w in passage])
        k = self.machine.get(coded, -1)
        if k >= 0:
            self.sources[k] = min(self.sources[k], source)
            return
        self.machine.add_word(coded, len(self.sources))
        self.sources.append(source)
        self.lengths.append(len(passage))
        self.size += len(passage)

    def compile(self) -> None:
        self.machine.make_automaton()

    def located(self, words: list[bytes], doc: int) -> tuple[list[int], list[int]]:
        """Where passages that a smaller document has begin and end among the words."""
        known, sources, lengths = self.numerals.get, self.sources, self.lengths
        lo: list[int] = []
        past: list[int] = []
        for end, k in self.machine.iter("".join([known(w, UNKNOWN) for w in words])):
            if sources[k] < doc:
                stop = (end + 1) // 2
                lo.append(stop - lengths[k])
                past.append(stop)
        return lo, past


def automata(told: pa.Table, length: int, most: int) -> Iterator[PhraseAutomaton]:
    """Compiled automata of all passages of the blocks, each of about ``most`` words."""
    machine = PhraseAutomaton()
    for row in range(told.num_rows):
        part = told.slice(row, 1)
        u, words = P.from_table(part), P.bodies(part).split(b" ")
        for source, lo, n in zip(u["doc"].tolist(), u["lo"].tolist(), u["n"].tolist(), strict=True):
            if not machine.holds(n + length, most):
                machine.compile()
                yield machine
                machine = PhraseAutomaton()
            machine.add(words[lo : lo + n + length - 1], source)
    if machine.sources:
        machine.compile()
        yield machine


def passage_blocks(words: list[bytes], doc: int, lo: np.ndarray, n: np.ndarray, target: np.ndarray, length: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray, list[bytes]]]:
    """(target, doc, lo, n, words): for each target the units asked of a document, those that overlap as one run of its words."""
    order = np.lexsort((lo, target))
    lo, n, target = lo[order], n[order], target[order]
    past = lo + n + length - 1
    fresh = np.ones(len(lo), bool)
    fresh[1:] = (target[1:] != target[:-1]) | (lo[1:] > past[:-1])
    at = np.flatnonzero(fresh)
    ends = np.append(at[1:], len(lo))
    for s, e in zip(at.tolist(), ends.tolist(), strict=True):
        yield int(target[s]), doc, lo[s:e] - lo[s], n[s:e], words[int(lo[s]) : int(past[e - 1])]


class PassageParcels:
    """Passages gathered by target, one block for each."""

    def __init__(self) -> None:
        self.by: dict[int, list] = {}

    def add(self, target: int, doc: int, lo: np.ndarray, n: np.ndarray, words: list[bytes]) -> None:
        size, *parts = self.by.setdefault(target, [0, [], [], [], []])
        for part, x in zip(parts, (np.full(len(lo), doc), lo + size, n), strict=False):
            part.append(x)
        parts[3].extend(words)
        self.by[target][0] = size + len(words)

    def blocks(self) -> list[tuple]:
        return [
            P.block(target, P.PASSAGE, {"doc": np.concatenate(doc), "lo": np.concatenate(lo), "n": np.concatenate(n)}, b" ".join(words))
            for target, (_, doc, lo, n, words) in self.by.items()
        ]


def _word_chunks(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple]:
    digest = xxhash.xxh3_64_intdigest

    def of(buf: bytes, starts: list[int], ends: list[int], shift: list[int], ids: list[tuple[int, int]]) -> tuple:
        first, last, hashes = P.word_hashes(np.frombuffer(buf, np.uint8))
        s = np.array(starts)
        a, text, lo, n, _ = P.units(P.word_grams(hashes, GRAM), s, np.array(ends), length, GRAM)
        at, past = first[lo].tolist(), last[lo + n + length - 2].tolist()
        c = np.fromiter((digest(buf[x:y]) for x, y in zip(at, past, strict=True)), P.U64, len(lo))
        who = np.array(ids, np.int64).reshape(-1, 2)[text]
        return a, c, who[:, 0], who[:, 1], lo - s[text] + np.array(shift)[text], n, np.zeros(len(n), np.int64)

    most = P.CHUNK >> 3  # words at a time
    parts: list[bytes] = []
    starts: list[int] = []
    ends: list[int] = []
    shift: list[int] = []
    ids: list[tuple[int, int]] = []
    size = 0
    for batch in batches:
        for d, t, text in zip(*P.texts_of(batch), strict=True):
            words = text.split()
            if len(words) < length:
                continue
            for cut in range(0, len(words) - length + 1, most - length + 1):
                piece = words[cut : cut + most]
                if size + len(piece) > most and parts:
                    yield of(b"".join(parts), starts, ends, shift, ids)
                    parts, starts, ends, shift, ids, size = [], [], [], [], [], 0
                parts.append(b" ".join(piece) + b" ")
                starts.append(size)
                ends.append(size := size + len(piece))
                shift.append(cut)
                ids.append((d, t))
    if parts:
        yield of(b"".join(parts), starts, ends, shift, ids)


def remove_repeated_phrases(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = 13, hot: int = P.HOT, locate_with=automata) -> DataFrame:
    """(doc, n_words, n_removed, spans, kept): each text's words less those in a window that a smaller id has too.

    Words lie between white space [\\x20\\x09-\\x0D] and are compared unchanged;
    a window is ``length`` of them.  Windows are judged on the input.  spans
    lists the maximal removed runs of words; the kept words are joined by spaces.

    Documents are held a bucket at a time and anchors a shard at a time, both
    in numbers that grow with the input; an anchor with over ``hot`` contents is
    dealt out by a second one.  The texts are shuffled once.

    Cases: null and empty texts have no words.  A null id comes before all
    others.  Rows that repeat an id are one document: they take nothing from
    each other, and each is returned.  An empty table gives no rows.
    """
    assert length > GRAM
    buckets, shards, tasks = (partitions_for(docs, n) for n in (BUCKET_BYTES, SHARD_BYTES, TASK_BYTES))
    rows = P.numbered(docs, id_col, text_col)
    done = partial(P.asked_of_sources, buckets=buckets)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from P.unit_blocks(_word_chunks(batches, length), shards, done)

    def settle(key: tuple, table: pa.Table) -> pa.Table:
        table = table.select([c for c in table.column_names if c != "at"])
        if key[0].as_py() < 0:
            return table
        return pa.Table.from_batches([P.to_batch(P.settle(table, buckets, done, hot=hot))])

    def fetch(key: tuple, texts: pa.Table, asked: pa.Table) -> pa.Table:
        """What this bucket's documents are asked for: contents for the shards, passages for other buckets."""
        want, ask = P.from_table(asked, P.WANTED), P.from_table(asked, P.ASKED)
        doc, tag, text = P.texts_of(texts)
        parcels = PassageParcels()

        def pieces() -> Iterator[tuple[int, list[bytes]]]:
            seen = set()
            for k, (mine, theirs) in enumerate(zip(P.spans_by_document(want, doc, tag), P.spans_by_document(ask, doc, tag), strict=True)):
                if not len(mine) + len(theirs) or (doc[k], tag[k]) in seen:
                    continue
                seen.add((doc[k], tag[k]))
                words = text[k].split()
                if len(theirs):
                    for parcel in passage_blocks(words, int(doc[k]), ask["lo"][theirs], ask["n"][theirs], ask["src"][theirs], length):
                        parcels.add(*parcel)
                for j in mine.tolist():
                    lo, n = int(want["lo"][j]), int(want["n"][j])
                    yield j, words[lo : lo + n + length - 1]

        def runs(content: list[bytes], a: int, n: int) -> Iterator[tuple[int, int, int]]:
            hashes = P.word_hashes(np.frombuffer(b" ".join(content) + b" ", np.uint8))[2]
            return P.second_runs(P.word_grams(hashes, GRAM), a, n, length - GRAM + 1)

        part = lambda content, start, count: b" ".join(content[start : start + count + length - 1]) + b"\n"
        out = P.contents_by_shard(want, pieces(), shards, runs, part)
        return pa.Table.from_batches([P.to_batch(out + parcels.blocks())])

    def confirm(key: tuple, table: pa.Table) -> pa.Table:
        """Runs of windows that contents of an anchor share, for the bucket of the later document; passages go on as they are."""
        table = table.select([c for c in table.column_names if c != "at"])
        if key[0].as_py() < 0:
            return table
        u, contents = P.from_table(table), P.bodies(table).split(b"\n")[:-1]
        parcels = PassageParcels()
        found = list(confirmed_windows(contents, u["doc"], u["lo"], length))
        if found:
            j, k, source = (np.array(x, np.int64) for x in zip(*found, strict=True))
            # windows in a row with the same source are one passage
            cut = np.concatenate([[True], (j[1:] != j[:-1]) | (k[1:] != k[:-1] + 1) | (source[1:] != source[:-1])])
            at = np.flatnonzero(cut)
            target = P.bucket_of(u["doc"][j[at]], u["tag"][j[at]], buckets)
            zero = np.zeros(1, np.int64)
            for x, t, n in zip(at.tolist(), target.tolist(), np.diff(np.append(at, len(j))).tolist(), strict=True):
                words = contents[j[x]].split(b" ")[k[x] : k[x] + n + length - 1]
                parcels.add(t, int(source[x]), zero, np.array([n]), words)
        return pa.Table.from_batches([P.to_batch(parcels.blocks())])

    def locate(key: tuple, texts: pa.Table, told: pa.Table) -> pa.Table:
        doc, tag, text = P.texts_of(texts)
        places: dict[int, tuple[list[int], list[int]]] = {}
        for machine in locate_with(told, length, SHARD_WORDS):
            for k, d in enumerate(doc.tolist()):
                lo, past = machine.located(text[k].split(), d)
                if lo:
                    mine = places.setdefault(k, ([], []))
                    mine[0].extend(lo)
                    mine[1].extend(past)
        out = []
        for k, d in enumerate(doc.tolist()):
            words = text[k].split()
            text[k] = b""
            if k not in places:
                out.append((d, len(words), 0, [], b" ".join(words).decode("utf-8", "replace")))
                continue
            lo, past = places.pop(k)
            gone = P.covered(len(words), np.array(lo, np.int64), np.array(past, np.int64))
            edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]])))
            spans = [{"start": int(s), "length": int(e - s)} for s, e in zip(edge[::2], edge[1::2], strict=True)]
            kept = b" ".join([w for w, g in zip(words, gone.tolist(), strict=True) if not g])
            out.append((d, len(words), int(gone.sum()), spans, kept.decode("utf-8", "replace")))
        span = pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64())]))
        types = [pa.int64(), pa.int64(), pa.int64(), span, pa.string()]
        columns = list(zip(*out, strict=True)) if out else [[]] * 5
        return pa.table([pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], names=["doc", "n_words", "n_removed", "spans", "kept"])

    # blocks for a shard meet at its number, those for a bucket go through below zero
    meeting = F.when(F.col("kind") == P.UNIT, F.col("route")).otherwise(-1 - F.col("route"))
    blocks = rows.mapInArrow(scan, P.BLOCK).withColumn("at", meeting)
    settled = materialize(blocks.repartition(tasks, "at").groupBy("at").applyInArrow(settle, P.BLOCK), "phrase-units")
    texts = P.bucketed(rows, buckets).repartition(tasks, "q")
    asked = settled.withColumnRenamed("route", "q").repartition(tasks, "q")
    sent = texts.groupBy("q").cogroup(asked.groupBy("q")).applyInArrow(fetch, P.BLOCK)
    told = sent.withColumn("at", meeting).repartition(tasks, "at").groupBy("at").applyInArrow(confirm, P.BLOCK)
    told = told.withColumnRenamed("route", "q").repartition(tasks, "q")
    return texts.groupBy("q").cogroup(told.groupBy("q")).applyInArrow(locate, RESULT).withColumn(
        "doc", F.when(F.col("doc") != P.NO_ID, F.col("doc"))
    )
