"""Suffix-array dedup: remove bytes of long strings that stand earlier already.

Units that share an anchor (see passages.py) are brought into one shard, whose
contents are joined and suffix-sorted in two stages: only the suffixes smaller
than their successors are sorted directly, the others are induced from them by
one scan over the buckets.  Neighbours in the array that share ``length`` bytes
are equal strings; of each such string all places but the first are removed.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import passages as P
from .common import materialize, partitions_for

GRAM = 24
#: Bytes of input files for a bucket of documents, and for a shard of anchors.
BUCKET_BYTES, SHARD_BYTES = 6 << 20, 4 << 20
#: And for a task, which takes its buckets and shards one after the other.
TASK_BYTES = 16 << 20
RESULT = "doc bigint, n_bytes bigint, n_removed bigint, spans array<struct<start:bigint,length:bigint>>, kept binary"


def smaller_than_successor(text: np.ndarray) -> np.ndarray:
    """For each suffix whether it is smaller than the one that begins a byte later (the empty one is least)."""
    n = len(text)
    step = np.zeros(n, np.int8)
    step[:-1] = np.sign(text[1:].astype(np.int16) - text[:-1])
    step[-1] = -1
    place = np.where(step != 0, np.arange(n), n)
    following = np.minimum.accumulate(place[::-1])[::-1]  # where the run of equal bytes ends
    return step[following] > 0


def sort_directly(at: np.ndarray, eight: np.ndarray, depth: int) -> np.ndarray:
    """The suffixes at the given places by their first ``depth`` bytes, eight at a time; only ties are looked at again."""
    at = at[np.argsort(eight[at], kind="stable")]
    key = eight[at]
    new = np.ones(len(at), bool)
    new[1:] = key[1:] != key[:-1]
    for offset in range(8, depth, 8):
        tied = ~new
        tied[:-1] |= ~new[1:]
        where = np.flatnonzero(tied)
        if not len(where):
            break
        group = np.cumsum(new)[where]
        key = eight[at[where] + offset]
        order = np.lexsort((key, group))
        at[where] = at[where[order]]
        group, key = group[order], key[order]
        differ = np.ones(len(where), bool)
        differ[1:] = (group[1:] != group[:-1]) | (key[1:] != key[:-1])
        new[where] = differ
    return at


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """All suffixes in order of their first ``depth`` bytes at least."""
    n = len(text)
    if not n:
        return np.empty(0, np.int64)
    eight = P.eight_bytes(np.concatenate([text, np.zeros(depth + 16, np.uint8)]), ">u8")
    small = smaller_than_successor(text)
    direct = sort_directly(np.flatnonzero(small), eight, depth)
    first = text[direct]
    ends = np.searchsorted(first, np.arange(257))  # the sorted suffixes by first byte
    induced: list[list[np.ndarray]] = [[] for _ in range(256)]
    induced[text[n - 1]].append(np.array([n - 1]))
    out = []

    def hand_on(found: np.ndarray, byte: int) -> np.ndarray:
        """Deals the larger suffixes before the found ones to their buckets; returns those of this same bucket."""
        before = found[found > 0] - 1
        before = before[~small[before]]
        heads = text[before]
        own = heads == byte
        others, heads = before[~own], heads[~own]
        if len(others):
            order = np.argsort(heads, kind="stable")
            others, heads = others[order], heads[order]
            cut = np.concatenate([[0], np.flatnonzero(heads[1:] != heads[:-1]) + 1, [len(heads)]])
            for s, e in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
                induced[heads[s]].append(others[s:e])
        return before[own]

    for byte in range(256):
        wave = np.concatenate(induced[byte]) if induced[byte] else np.empty(0, np.int64)
        while len(wave):  # a run of the same byte induces its own bucket again
            out.append(wave)
            wave = hand_on(wave, byte)
        sorted_part = direct[ends[byte] : ends[byte + 1]]
        if len(sorted_part):
            out.append(sorted_part)
            hand_on(sorted_part, byte)
    return np.concatenate(out)


def shares_prefix(eight: np.ndarray, x: np.ndarray, y: np.ndarray, length: int) -> np.ndarray:
    """Whether the common prefix of the suffixes x and y has ``length`` bytes."""
    same = eight[x] == eight[y]
    for offset in [*range(8, length - 7, 8), max(length - 8, 0)]:
        left = np.flatnonzero(same)
        same[left] = eight[x[left] + offset] == eight[y[left] + offset]
    return same


def repeated_windows(body: bytes, doc: np.ndarray, tag: np.ndarray, lo: np.ndarray, n: np.ndarray, length: int) -> tuple[np.ndarray, ...]:
    """(unit, start, count): runs of windows of the units whose string stands earlier in another or the same unit.

    body holds the units' contents one after the other, n + length - 1 bytes each.
    """
    text = np.frombuffer(body, np.uint8)
    size = n + length - 1
    begin = np.concatenate([[0], np.cumsum(size)[:-1]])
    order = suffix_array(text, length + 4)
    unit = np.repeat(np.arange(len(n)), size)
    offset = np.arange(len(text)) - begin[unit]
    order = order[offset[order] < n[unit[order]]]  # only where a whole window begins
    eight = P.eight_bytes(np.concatenate([text, np.zeros(8, np.uint8)]), ">u8")
    same = shares_prefix(eight, order[1:], order[:-1], length)
    # places in document order: units by id and tag, then position
    rank = np.empty(len(n), np.int64)
    by = np.lexsort((tag, doc))
    fresh = np.concatenate([[True], (doc[by[1:]] != doc[by[:-1]]) | (tag[by[1:]] != tag[by[:-1]])])
    rank[by] = np.cumsum(fresh)
    place = (rank[unit[order]] << 33) + lo[unit[order]] + offset[order]
    starts = np.concatenate([[0], np.flatnonzero(~same) + 1])
    least = np.repeat(np.minimum.reduceat(place, starts), np.diff(np.append(starts, len(place))))
    hit = np.zeros(len(text), bool)
    hit[order[place != least]] = True
    hit_at = np.flatnonzero(hit)
    if not len(hit_at):
        return (np.empty(0, np.int64),) * 3
    cut = np.concatenate([[True], (hit_at[1:] != hit_at[:-1] + 1) | (unit[hit_at[1:]] != unit[hit_at[:-1]])])
    first = np.flatnonzero(cut)
    return unit[hit_at[first]], offset[hit_at[first]], np.diff(np.append(first, len(hit_at)))


def _byte_chunks(batches: Iterator[pa.RecordBatch], length: int) -> Iterator[tuple]:
    """Units of batches of documents, many short ones or a part of a long one at a time."""
    digest = xxhash.xxh3_64_intdigest

    def of(buf: bytes, starts: list[int], ends: list[int], shift: list[int], ids: list[tuple[int, int]]) -> tuple:
        items = np.frombuffer(buf, np.uint8)
        s = np.array(starts)
        a, text, lo, n, periodic = P.units(P.byte_grams(items, GRAM), s, np.array(ends), length, GRAM)
        c = np.fromiter((digest(buf[x:y]) for x, y in zip(lo.tolist(), (lo + n + length - 1).tolist(), strict=True)), P.U64, len(lo))
        who = np.array(ids, np.int64).reshape(-1, 2)[text]
        return a, c, who[:, 0], who[:, 1], lo - s[text] + np.array(shift)[text], n, periodic

    parts: list[bytes] = []
    starts: list[int] = []
    ends: list[int] = []
    shift: list[int] = []
    ids: list[tuple[int, int]] = []
    size = 0
    for batch in batches:
        for d, t, text in zip(*P.texts_of(batch), strict=True):
            if len(text) < length:
                continue
            for cut in range(0, len(text) - length + 1, P.CHUNK - length):
                piece = text[cut : cut + P.CHUNK - 1]
                if size + len(piece) > P.CHUNK and parts:
                    yield of(b"".join(parts), starts, ends, shift, ids)
                    parts, starts, ends, shift, ids, size = [], [], [], [], [], 0
                parts.append(piece)
                starts.append(size)
                ends.append(size := size + len(piece))
                shift.append(cut)
                ids.append((d, t))
    if parts:
        yield of(b"".join(parts), starts, ends, shift, ids)


def remove_repeated_bytes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", length: int = 100, hot: int = P.HOT, by_hash: bool = True) -> DataFrame:
    """(doc, n_bytes, n_removed, spans, kept): the UTF-8 bytes of each text less every byte that a repeated string covers.

    A string of ``length`` bytes is repeated if it also starts earlier, in a
    smaller id or before in the same text; all is judged on the input.  spans
    lists the maximal removed runs; kept is binary, as a cut may part a character.

    Units whose whole content equals an earlier one by 64 bits of anchor and 64
    of content are settled by that; with ``by_hash`` off, all units whose anchor
    occurs twice are sorted, and every repeat is found by comparing bytes.

    Documents are held a bucket at a time and anchors a shard at a time, both
    in numbers that grow with the input; an anchor with over ``hot`` contents is
    dealt out by a second one.  The texts are shuffled once.

    Cases: null and empty texts have no bytes.  Very long texts are read in
    pieces, and a text must fit a worker.  A null id comes before all
    others.  Rows that repeat id and text are one document, returned for each
    row; rows that repeat only the id follow each other in an order fixed by
    their texts.  An empty table gives no rows.
    """
    assert length >= 100
    buckets, shards, tasks = (partitions_for(docs, n) for n in (BUCKET_BYTES, SHARD_BYTES, TASK_BYTES))
    rows = P.numbered(docs, id_col, text_col)
    done = partial(P.found_within, buckets=buckets) if by_hash else P.repeated_rows_only

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from P.unit_blocks(_byte_chunks(batches, length), shards, done)

    def settle(table: pa.Table) -> pa.Table:
        return pa.Table.from_batches([P.to_batch(P.settle(table, buckets, done, hot=hot, every=not by_hash))])

    def fetch(key: tuple, texts: pa.Table, asked: pa.Table) -> pa.Table:
        """The contents that the shards ask of this bucket's documents."""
        want = P.from_table(asked, P.WANTED)
        doc, tag, text = P.texts_of(texts)
        def pieces() -> Iterator[tuple[int, bytes]]:
            seen = set()
            for k, mine in enumerate(P.spans_by_document(want, doc, tag)):
                if not len(mine) or (doc[k], tag[k]) in seen:
                    continue
                seen.add((doc[k], tag[k]))
                for j in mine.tolist():
                    lo, n = int(want["lo"][j]), int(want["n"][j])
                    yield j, text[k][lo : lo + n + length - 1]

        def runs(content: bytes, a: int, n: int) -> Iterator[tuple[int, int, int]]:
            return P.second_runs(P.byte_grams(np.frombuffer(content, np.uint8), GRAM), a, n, length - GRAM + 1)

        part = lambda content, start, count: content[start : start + count + length - 1]
        return pa.Table.from_batches([P.to_batch(P.contents_by_shard(want, pieces(), shards, runs, part))])

    def sort(table: pa.Table) -> pa.Table:
        u = P.from_table(table)
        if not len(u["n"]):
            return pa.Table.from_batches([P.to_batch([])])
        unit, start, count = repeated_windows(P.bodies(table), u["doc"], u["tag"], u["lo"], u["n"], length)
        doc, tag = u["doc"][unit], u["tag"][unit]
        found = {"doc": doc, "tag": tag, "lo": u["lo"][unit] + start, "n": count}
        return pa.Table.from_batches([P.to_batch(list(P.deal(P.bucket_of(doc, tag, buckets), P.FOUND, found)))])

    def cut(key: tuple, texts: pa.Table, told: pa.Table) -> pa.Table:
        found = P.from_table(told, P.FOUND)
        doc, tag, text = P.texts_of(texts)
        out = []
        for k, mine in enumerate(P.spans_by_document(found, doc, tag)):
            raw = text[k]
            if not len(mine):
                out.append((doc[k], len(raw), 0, [], raw))
                continue
            gone = P.covered(len(raw), found["lo"][mine], found["lo"][mine] + found["n"][mine] + length - 1)
            edge = np.flatnonzero(np.diff(np.concatenate([[0], gone.view(np.int8), [0]])))
            spans = [{"start": int(s), "length": int(e - s)} for s, e in zip(edge[::2], edge[1::2], strict=True)]
            out.append((doc[k], len(raw), int(gone.sum()), spans, np.frombuffer(raw, np.uint8)[~gone].tobytes()))
        span = pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64())]))
        types = [pa.int64(), pa.int64(), pa.int64(), span, pa.binary()]
        columns = list(zip(*out, strict=True)) if out else [[]] * 5
        return pa.table([pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], names=["doc", "n_bytes", "n_removed", "spans", "kept"])

    blocks = rows.mapInArrow(scan, P.BLOCK)
    # FOUND blocks are done; UNIT blocks meet in their anchor's shard
    by_shard = blocks.withColumn("shard", F.when(F.col("kind") == P.UNIT, F.col("route")).otherwise(-1 - F.col("route")))

    def settle_or_pass(key: tuple, table: pa.Table) -> pa.Table:
        table = table.select([c for c in table.column_names if c != "shard"])
        return table if key[0].as_py() < 0 else settle(table)

    settled = materialize(by_shard.repartition(tasks, "shard").groupBy("shard").applyInArrow(settle_or_pass, P.BLOCK), "suffix-units")
    texts = P.bucketed(rows, buckets).repartition(tasks, "q")
    asked = settled.where(F.col("kind") == P.WANTED).withColumnRenamed("route", "q").repartition(tasks, "q")
    contents = texts.groupBy("q").cogroup(asked.groupBy("q")).applyInArrow(fetch, P.BLOCK)
    repeats = contents.repartition(tasks, "route").groupBy("route").applyInArrow(sort, P.BLOCK)
    told = settled.where(F.col("kind") == P.FOUND).unionByName(repeats).withColumnRenamed("route", "q").repartition(tasks, "q")
    return texts.groupBy("q").cogroup(told.groupBy("q")).applyInArrow(cut, RESULT).withColumn(
        "doc", F.when(F.col("doc") != P.NO_ID, F.col("doc"))
    )
