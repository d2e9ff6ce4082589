"""Finding passages that recur, by content-defined units.

A text is a row of items, words or bytes.  Every window of ``length`` items
names one of its ``gram``-item runs of least hash: of several the one that the
window before named, or else the last, so that periodic text makes no more
units than other text.  Consecutive windows that name the same run form a
unit; its anchor is the hash of that run.  Equal windows have equal anchors wherever they stand,
so units dealt out by anchor bring all equal windows together, at about
2 / (length - gram + 2) units for an item instead of a row for each window.

Units travel in blocks of packed columns.  Of units with the same anchor and
content only the first moves on from a task to the anchor's shard, so a passage
that a third of all documents hold costs the shard a unit for each task.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_tag, whole_text

U64 = np.uint64
NO_ID = -(1 << 63)  # stands for a null id, before all others
#: Items handled at a time; an index among them takes 20 bits.
CHUNK = 1 << 20
#: Units that a task gathers before it deals them out.
FLUSH = 1 << 19
# Odd multipliers of the hashes; any odd numbers do.
MIX = [U64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB)]
COLUMNS = {"a": U64, "c": U64, "doc": np.int64, "tag": np.int64, "lo": np.int64, "n": np.int64, "src": np.int64}
BLOCK = "route int, kind int, " + ", ".join(f"{c} binary" for c in COLUMNS) + ", body binary"
UNIT, FOUND, WANTED, ASKED, PASSAGE = range(5)
#: An anchor with more contents than that has them dealt out by a second anchor.
HOT = 2048


def mixed(h: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        h = h ^ (h >> U64(32))
        h *= MIX[3]
        h ^= h >> U64(29)
        h *= MIX[4]
        h ^= h >> U64(32)
    return h


def byte_grams(buf: np.ndarray, gram: int = 24) -> np.ndarray:
    """Hash of each run of 24 bytes."""
    assert gram == 24
    n = len(buf)
    if n < gram:
        return np.empty(0, U64)
    eight = eight_bytes(buf, "<u8")
    with np.errstate(over="ignore"):
        return mixed(eight[: n - 23] * MIX[0] + eight[8 : n - 15] * MIX[1] + eight[16 : n - 7] * MIX[2])


def eight_bytes(buf: np.ndarray, order: str) -> np.ndarray:
    """The eight bytes from each place on, as one number."""
    out = np.empty(max(len(buf) - 7, 0), U64)
    raw = np.ascontiguousarray(buf)
    for r in range(8):
        part = raw[r : r + (len(raw) - r) // 8 * 8].view(order)
        out[r::8] = part[: len(out[r::8])]
    return out


def word_grams(words: np.ndarray, gram: int) -> np.ndarray:
    """Hash of each run of ``gram`` words, from the words' hashes."""
    n = len(words) - gram + 1
    if n <= 0:
        return np.empty(0, U64)
    with np.errstate(over="ignore"):
        total = words[:n] * MIX[0]
        for k in range(1, gram):
            total = total * MIX[5] + words[k : k + n] * MIX[k % 3]
    return mixed(total)


_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """B^i and B^-i modulo 2^64."""
    if not _POWERS or len(_POWERS[0]) < n:
        base = 0x9E3779B97F4A7C15
        inverse = pow(base, -1, 1 << 64)
        size = max(n, 1 << 16)
        with np.errstate(over="ignore"):
            _POWERS[:] = [np.cumprod(np.concatenate([[U64(1)], np.full(size - 1, U64(b))]), dtype=U64) for b in (base, inverse)]
    return _POWERS[0][:n], _POWERS[1][:n]


def word_hashes(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and hashes of words in bytes where each word ends at one space."""
    ends = np.flatnonzero(buf == 32)
    starts = np.concatenate([[0], ends[:-1] + 1]) if len(ends) else ends
    up, down = _powers(len(buf) + 1)
    with np.errstate(over="ignore"):
        sums = np.concatenate([[U64(0)], np.cumsum((buf.astype(U64) + U64(1)) * up[: len(buf)], dtype=U64)])
        h = (sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U64) * MIX[2]
    return starts, ends, mixed(h)


def sliding_least(x: np.ndarray, width: int) -> np.ndarray:
    """Least of each ``width`` in a row."""
    have = 1
    while 2 * have <= width:
        x = np.minimum(x[:-have], x[have:])
        have *= 2
    return np.minimum(x[: len(x) - (width - have)], x[width - have :]) if width > have else x


def _named(grams: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """The place of the run that each window of ``width`` runs names, and where windows nearby may equal it.

    Equal windows that overlap name different places as long as of equal runs
    the first is named; such stretches, and no others, are named anew.
    """
    place = (grams & ~U64(CHUNK * 2 - 1)) | np.arange(len(grams), dtype=U64)
    named = (sliding_least(place, width) & U64(CHUNK * 2 - 1)).astype(np.int64)
    # the leftmost least so far; where the same hash follows itself, a place is kept until the window leaves it
    least = grams[named]
    tied = (named[1:] != named[:-1]) & (least[1:] == least[:-1])
    periodic = np.zeros(len(named), bool)
    if not tied.any():
        return named, periodic
    cut = np.concatenate([[0], np.flatnonzero(least[1:] != least[:-1]) + 1, [len(named)]])
    of = np.unique(np.searchsorted(cut, np.flatnonzero(tied), "right") - 1)
    for s, e in zip(cut[of].tolist(), cut[of + 1].tolist(), strict=True):
        at = np.flatnonzero(grams[s : e + width - 1] == least[s]) + s
        periodic[s:e] = True
        k = s
        while k < e:
            now = int(at[np.searchsorted(at, k + width) - 1])
            named[k : min(now + 1, e)] = now
            k = now + 1
    return named, periodic


def units(grams: np.ndarray, starts: np.ndarray, ends: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """(anchor, text, lo, n, periodic) of each unit of texts that lie at starts:ends among the items.

    Unless it is periodic, a unit's windows differ from each other.
    """
    none = np.empty(0, np.int64)
    width = length - gram + 1
    if len(grams) < width:
        return none.astype(U64), none, none, none, none
    named, periodic = _named(grams, width)
    whole = ends - starts >= length
    first, past = starts[whole], ends[whole] - length + 1
    if not len(first):
        return none.astype(U64), none, none, none, none
    cut = np.unique(np.concatenate([np.flatnonzero(named[1:] != named[:-1]) + 1, first, past]))
    at = np.searchsorted(first, cut, "right") - 1
    inside = (at >= 0) & (cut < past[np.maximum(at, 0)])
    lo = cut[inside]
    hi = np.append(cut[1:], 0)[inside]
    return grams[named[lo]], np.flatnonzero(whole)[at[inside]], lo, hi - lo, periodic[lo].astype(np.int64)


# ---------------------------------------------------------------- blocks


def block(route: int, kind: int, columns: dict[str, np.ndarray], body: bytes = b"") -> tuple:
    return (route, kind, *[columns[c].astype(t, copy=False).tobytes() if c in columns else b"" for c, t in COLUMNS.items()], body)


def to_batch(rows: list[tuple]) -> pa.RecordBatch:
    schema = pa.schema([("route", pa.int32()), ("kind", pa.int32()), *[(c, pa.binary()) for c in COLUMNS], ("body", pa.binary())])
    columns = list(zip(*rows, strict=True)) if rows else [[] for _ in schema]
    return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(columns, schema, strict=True)], schema=schema)


def from_table(table: pa.Table, kind: int | None = None) -> dict[str, np.ndarray]:
    """The columns of all blocks (of one kind) in a row; empty ones stay out."""
    kinds = table.column("kind").to_pylist()
    out = {}
    for c, t in COLUMNS.items():
        parts = [b for b, k in zip(table.column(c).to_pylist(), kinds, strict=True) if kind is None or k == kind]
        out[c] = np.frombuffer(b"".join(parts), t)
    return out


def bodies(table: pa.Table) -> bytes:
    return b"".join(table.column("body").to_pylist())


def deal(route: np.ndarray, kind: int, columns: dict[str, np.ndarray]) -> Iterator[tuple]:
    """A block for each route that occurs."""
    if not len(route):
        return
    order = np.argsort(route, kind="stable")
    route = route[order]
    cut = np.concatenate([[0], np.flatnonzero(route[1:] != route[:-1]) + 1, [len(route)]])
    for s, e in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        yield block(int(route[s]), kind, {k: v[order[s:e]] for k, v in columns.items()})


def bucket_of(doc: np.ndarray, tag: np.ndarray, buckets: int) -> np.ndarray:
    """The bucket of a document; bucketed() says the same in SQL."""
    return (doc ^ tag) % buckets


def shard_of(a: np.ndarray, shards: int) -> np.ndarray:
    return ((a >> U64(20)) % U64(shards)).astype(np.int64)


def same_content(a: np.ndarray, c: np.ndarray, doc: np.ndarray, tag: np.ndarray, lo: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, new): the units by anchor and content, then in document order; new marks the first of each content."""
    order = np.lexsort((lo, tag, doc, c, a))
    a, c = a[order], c[order]
    new = np.ones(len(order), bool)
    new[1:] = (a[1:] != a[:-1]) | (c[1:] != c[:-1])
    return order, new


def unit_blocks(chunks: Iterator[tuple], shards: int, settled) -> Iterator[pa.RecordBatch]:
    """Blocks of units from (anchor, content, doc, tag, lo, n, src) chunks; src marks those to be looked at by themselves.

    Per flush, units whose content was met before are settled at once, as
    settled() says; the others go to their anchor's shard.
    """
    gathered: list[tuple] = []
    size = 0

    def flush() -> Iterator[pa.RecordBatch]:
        a, c, doc, tag, lo, n, src = columns = [np.concatenate(x) for x in zip(*gathered, strict=True)]
        with np.errstate(over="ignore"):
            key = a * MIX[0] + c
        order = np.argsort(key, kind="stable")
        same = key[order[1:]] == key[order[:-1]]
        more = np.zeros(len(key), bool)
        more[order[1:]] |= same
        more[order[:-1]] |= same
        again = np.flatnonzero(more)
        drop = np.zeros(len(key), bool)
        if len(again):
            gone, blocks = settled(*(x[again] for x in columns[:6]))
            drop[again[gone]] = True
            yield to_batch(blocks)
        rest = np.flatnonzero(~drop)
        rows = deal(shard_of(a[rest], shards), UNIT, {"a": a[rest], "c": c[rest], "doc": doc[rest], "tag": tag[rest], "lo": lo[rest], "n": n[rest], "src": src[rest]})
        yield to_batch(list(rows))

    for x in chunks:
        if len(x[0]):
            gathered.append(x)
            size += len(x[0])
        if size >= FLUSH:
            yield from flush()
            gathered, size = [], 0
    if gathered:
        yield from flush()


Settled = tuple[np.ndarray, list[tuple]]


def found_within(a, c, doc, tag, lo, n, *, buckets: int) -> Settled:
    """(which units are done, blocks): FOUND, for the unit's own bucket, for each whose content also stands before it."""
    o, new = same_content(a, c, doc, tag, lo)
    doc, tag, lo, n = (x[o] for x in (doc, tag, lo, n))
    head = np.flatnonzero(new)[np.cumsum(new) - 1]
    itself = (doc == doc[head]) & (tag == tag[head]) & (lo == lo[head])
    later = ~itself
    itself &= head != np.arange(len(head))
    found = {"doc": doc[later], "tag": tag[later], "lo": lo[later], "n": n[later], "src": doc[head[later]]}
    return o[later | itself], list(deal(bucket_of(doc[later], tag[later], buckets), FOUND, found))


def repeated_rows_only(a, c, doc, tag, lo, n) -> Settled:
    """(which units are done, blocks): none but those of rows that repeat id and text."""
    o = np.lexsort((lo, tag, doc, c, a))
    same = np.ones(len(o), bool)
    for x in (a, c, doc, tag, lo):
        same[1:] &= x[o[1:]] == x[o[:-1]]
    same[:1] = False
    return o[same], []


def asked_of_sources(a, c, doc, tag, lo, n, *, buckets: int) -> Settled:
    """(which units are done, blocks): ASKED, for the bucket of a smaller document with the same content, to send it as a
    passage to the buckets whose later documents hold it.

    A unit with r of the content's places before its document asks the r // 2-th
    of them, so however many documents share it, each place is asked by few.
    Further places in one document are done too, as its bucket will search it.
    """
    o, new = same_content(a, c, doc, tag, lo)
    doc, tag, lo, n = (x[o] for x in (doc, tag, lo, n))
    first = np.flatnonzero(new)[np.cumsum(new) - 1]
    fresh = new.copy()
    fresh[1:] |= doc[1:] != doc[:-1]
    rank = np.flatnonzero(fresh)[np.cumsum(fresh) - 1] - first
    repeat = np.zeros(len(o), bool)
    repeat[1:] = ~fresh[1:] & (tag[1:] == tag[:-1])
    later = np.flatnonzero(rank > 0)
    source = first[later] + rank[later] // 2
    pair = np.unique(source * buckets + bucket_of(doc[later], tag[later], buckets))
    source, target = pair // buckets, pair % buckets
    asked = {"doc": doc[source], "tag": tag[source], "lo": lo[source], "n": n[source], "src": target}
    return o[(rank > 0) | repeat], list(deal(bucket_of(doc[source], tag[source], buckets), ASKED, asked))


def settle(table: pa.Table, buckets: int, settled, *, hot: int = HOT, every: bool = False) -> list[tuple]:
    """What a shard's units tell: what settled() says of those whose content stands earlier, and WANTED for the first of each
    content that src marks or whose anchor occurs with other contents too, as these may agree in part.  every: WANTED for all
    units whose anchor occurs more than once, whatever their contents."""
    u = from_table(table, UNIT)
    columns = [u[k] for k in ("a", "c", "doc", "tag", "lo", "n", "src")]
    if not len(columns[0]):
        return []
    gone, out = settled(*columns[:6])
    left = np.ones(len(columns[0]), bool)
    left[gone] = False
    a, c, doc, tag, lo, n, marked = (x[left] for x in columns)
    # an anchor has several contents if a first of its own follows another; all places in the first document are asked for
    order, new = same_content(a, c, doc, tag, lo)
    a, doc, tag, lo, n, marked = (x[order] for x in (a, doc, tag, lo, n, marked))
    anchor = np.cumsum(np.concatenate([[True], a[1:] != a[:-1]])) - 1
    contents = np.bincount(anchor, None if every else new)[anchor]
    want = np.flatnonzero((contents > 1) | (marked > 0))
    is_hot = (contents[want] > hot).astype(np.int64)
    out += deal(bucket_of(doc[want], tag[want], buckets), WANTED, {"a": a[want], "doc": doc[want], "tag": tag[want], "lo": lo[want], "n": n[want], "src": is_hot})
    return out


def second_runs(grams: np.ndarray, a: int, n: int, width: int) -> Iterator[tuple[int, int, int]]:
    """(key, start, count) of runs of a unit's n windows that agree on their least gram but the anchor.

    Equal windows have equal keys, so those of an anchor that very many
    contents share can go to as many shards as they have other neighbours.
    """
    other = np.where(grams == U64(a), ~U64(0), grams)
    least = sliding_least(other, width)[:n]
    cut = np.concatenate([[0], np.flatnonzero(least[1:] != least[:-1]) + 1, [n]])
    keys = mixed(least[cut[:-1]] ^ U64(a))
    yield from zip(keys.tolist(), cut[:-1].tolist(), np.diff(cut).tolist(), strict=True)


def contents_by_shard(want: dict[str, np.ndarray], pieces: Iterator[tuple[int, object]], shards: int, runs, part) -> list[tuple]:
    """Blocks of the contents that were asked for, by shard.

    pieces gives (place in want, content); part(content, start, count) cuts the
    bytes of count windows from one, and runs(content, a, n) splits a hot one.
    """
    by_shard: dict[int, list[tuple]] = {}
    home = shard_of(want["a"], shards).tolist()
    for j, content in pieces:
        doc, tag, lo, n = (int(want[k][j]) for k in ("doc", "tag", "lo", "n"))
        if not want["src"][j]:
            by_shard.setdefault(home[j], []).append((doc, tag, lo, n, part(content, 0, n)))
            continue
        for key, start, count in runs(content, int(want["a"][j]), n):
            by_shard.setdefault((key >> 20) % shards, []).append((doc, tag, lo + start, count, part(content, start, count)))
    out = []
    for r, got in by_shard.items():
        *columns, body = zip(*got, strict=True)
        out.append(block(r, UNIT, {k: np.array(x, np.int64) for k, x in zip(("doc", "tag", "lo", "n"), columns, strict=True)}, b"".join(body)))
    return out


# ---------------------------------------------------------------- plan

def numbered(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc, tag, text): null ids as NO_ID, null texts as empty."""
    text = whole_text(text_col)
    return docs.select(
        F.coalesce(F.col(id_col).cast("bigint"), F.lit(NO_ID)).alias("doc"), text_tag(text).alias("tag"), text.cast("binary").alias("text")
    )


def bucketed(rows: DataFrame, buckets: int) -> DataFrame:
    """rows with q, the bucket that bucket_of() gives."""
    return rows.select(F.pmod(F.col("doc").bitwiseXOR(F.col("tag")), F.lit(buckets)).cast("int").alias("q"), "doc", "tag", "text")


def texts_of(batch: pa.RecordBatch | pa.Table) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    return (
        np.asarray(batch.column("doc")).astype(np.int64),
        np.asarray(batch.column("tag")).astype(np.int64),
        batch.column("text").to_pylist(),
    )


def spans_by_document(found: dict[str, np.ndarray], doc: np.ndarray, tag: np.ndarray) -> Iterator[np.ndarray]:
    """For each document the places in found that are its own, in order."""
    order = np.lexsort((found["lo"], found["tag"], found["doc"]))
    fd, ft = found["doc"][order], found["tag"][order]
    for d, t in zip(doc.tolist(), tag.tolist(), strict=True):
        s, e = np.searchsorted(fd, d, "left"), np.searchsorted(fd, d, "right")
        if s < e:
            s, e = s + np.searchsorted(ft[s:e], t, "left"), s + np.searchsorted(ft[s:e], t, "right")
        yield order[s:e]


def covered(n: int, lo: np.ndarray, past: np.ndarray) -> np.ndarray:
    """Which of n items the spans lo:past cover."""
    edge = np.zeros(n + 1, np.int64)
    np.add.at(edge, lo, 1)
    np.add.at(edge, past, -1)
    return np.cumsum(edge[:n]) > 0
