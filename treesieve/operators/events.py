"""Parse events of what survives, in bulk or step by step."""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..model import EVENT
from ..plans.simplify import Plan
from .gather import expand_link, outermost
from .local import parts_of, plans_without_index, reduced
from .scan import TOKEN, read_nodes

_ENTITY = re.compile(r"&[^;\s]+;")


def events_of(text: str, *, markup: str = "xml") -> Iterator[tuple[str, str, str]]:
    """(kind, name, text) for each start, run of characters and end."""
    nodes = read_nodes(text, markup=markup)
    marks = sorted([(n.s, "open", n) for n in nodes] + [(n.e, "close", n) for n in nodes], key=lambda x: x[0])
    at = 0
    for _, kind, n in marks:
        begin, past = (n.s_off, n.o_off) if kind == "open" else (n.e_off - (0 if n.implied else len(n.name) + 3), n.e_off)
        begin = max(begin, at)
        chars = TOKEN.sub("", text[at:begin])
        if chars and at:
            yield "chars", "", html.unescape(chars) if _ENTITY.search(chars) else chars
        yield kind, n.name, ""
        at = max(at, past)


def candidate_events(docs: DataFrame, kept: DataFrame, links: DataFrame, *, markup: str = "xml") -> DataFrame:
    """(doc_id, seq, kind, name, text): events of the kept parts in order, and a link event for each part left out.

    Only the kept fragments' slices of the source are read again.
    """
    tops = outermost(kept.where("whole")).select("doc_id", "s", "s_off", "e_off")
    none = F.lit("")
    parts = [
        fragments(docs, tops).select("doc_id", F.col("s").alias("pos"), F.lit("slice").alias("kind"), none.alias("name"), F.col("text")),
        kept.where("NOT whole").select("doc_id", F.col("s").alias("pos"), F.lit("open").alias("kind"), "name", none.alias("text")),
        kept.where("NOT whole").select("doc_id", F.col("e").alias("pos"), F.lit("close").alias("kind"), "name", none.alias("text")),
        links.select("doc_id", F.col("s").alias("pos"), F.lit("link").alias("kind"), "name", F.concat_ws(":", "s_off", "e_off").alias("text")),
    ]
    rows = parts[0].union(parts[1]).union(parts[2]).union(parts[3])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, types = ["doc_id", "seq", "kind", "name", "text"], [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
        for batch in batches:
            out = []
            for d, pos, kind, name, text in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
                if kind != "slice":
                    out.append((d, pos << 24, kind, name, text))
                    continue
                out += [(d, (pos << 24) + k, *x) for k, x in enumerate(events_of(text, markup=markup))]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

    return rows.mapInArrow(run, EVENT)


def reduced_few(docs: DataFrame, plans: list[Plan], *, markup: str = "xml", bypass_at: float = 2.0) -> DataFrame:
    """Reduced documents of a few small ones, each evaluated in memory where it is read: no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(d, reduced(b, plans, markup=markup, bypass_at=bypass_at)) for d, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)]
            rows = [(d, *x) for d, x in found if x is not None]
            columns = zip(*rows, strict=True) if rows else ((), (), ())
            types = (pa.int64(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, types, strict=True)], ["doc_id", "body", "n_links"])

    return docs.select(F.col("doc_id").cast("bigint"), "body").mapInArrow(run, "doc_id bigint, body string, n_links bigint")


def events_few(docs: DataFrame, plans: list[Plan], *, markup: str = "xml") -> DataFrame:
    """Events of a few small documents, as candidate_events() gives them; each is evaluated in memory where it is read."""

    def of(d: int, body: str | None) -> Iterator[tuple]:
        found = parts_of(read_nodes(body, markup=markup), plans)
        if found is None:
            return
        for n in found.tops:
            for k, x in enumerate(events_of(body[n.s_off : n.e_off], markup=markup)):
                yield (d, (n.s << 24) + k, *x)
        for n in found.frame:
            yield d, n.s << 24, "open", n.name, ""
            yield d, n.e << 24, "close", n.name, ""
        for n in found.gone:
            yield d, n.s << 24, "link", n.name, f"{n.s_off}:{n.e_off}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, types = ["doc_id", "seq", "kind", "name", "text"], [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string()]
        for batch in batches:
            out = [x for d, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for x in of(d, b)]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names)

    return docs.select(F.col("doc_id").cast("bigint"), "body").mapInArrow(run, EVENT)


def fragments(docs: DataFrame, places: DataFrame) -> DataFrame:
    """places with text: each text is joined once, and all places of a document are cut from it in one pass."""
    return expand_link(docs, places)


class EventCursor:
    """Steps through the interesting parts of one document, reading only those.

    The parts' places come from the index; one pass over the source cuts them
    all, and they arrive in document order, a partition at a time.  A consumer
    steers: next(), skip() to the next part, seek() to the part at or behind a
    position, expand() a part that was left out.
    """

    def __init__(self, docs: DataFrame, doc_id: int, roots: DataFrame, links: DataFrame | None = None, *, markup: str = "xml") -> None:
        self.docs = docs.where(F.col("doc_id") == doc_id)
        self.links = links.where(F.col("doc_id") == doc_id) if links is not None else None
        self.markup = markup
        self.tops = outermost(roots.where(F.col("doc_id") == doc_id)).select("doc_id", "s", "e", "s_off", "e_off")
        self.pending: list[tuple[str, str, str]] = []
        self.chars_read = 0
        self.position = 0
        self._from(0)

    def _from(self, position: int) -> None:
        found = fragments(self.docs, self.tops.where(F.col("e") >= position))
        self.roots = found.select("s", "e", "text").orderBy("s").toLocalIterator(prefetchPartitions=True)

    def skip(self) -> bool:
        """Leaves the current part for the next; False at the end."""
        root = next(self.roots, None)
        self.pending = []
        if root is not None:
            self.position = root["s"]
            self.chars_read += len(root["text"])
            self.pending = list(events_of(root["text"], markup=self.markup))
        return root is not None

    def seek(self, position: int) -> bool:
        """Goes to the first part that ends at the position or behind it, forwards or back; False if there is none."""
        self._from(position)
        return self.skip()

    def next(self, n: int = 1) -> list[tuple[str, str, str]]:
        out: list[tuple[str, str, str]] = []
        while len(out) < n and (self.pending or self.skip()):
            take = n - len(out)
            out += self.pending[:take]
            self.pending = self.pending[take:]
        return out

    def expand(self, link_s: int) -> list[tuple[str, str, str]]:
        """Events of a part that was left out."""
        row = fragments(self.docs, self.links.where(F.col("s") == link_s)).first()
        self.chars_read += len(row["text"])
        return list(events_of(row["text"], markup=self.markup))


@udtf(returnType="doc_id bigint, seq bigint, kind string, name string, text string")
class TagEvents:
    """SQL: SELECT * FROM docs, LATERAL tag_events(doc_id, body, 'xml')."""

    def eval(self, doc_id: int, body: str, markup: str):
        for k, (kind, name, text) in enumerate(events_of(body or "", markup=markup)):
            yield doc_id, k, kind, name, text


class Prefilter:
    """SQL: SELECT * FROM prefilter(TABLE(docs), '//a'): the reduced documents (doc_id, body, n_links) of a table with these columns.

    Reads each text once and keeps no index; docs.transform(prefilter(path, index=...)) is for many queries over the same documents.
    """

    def __init__(self) -> None:
        self.plans: dict[str, list] = {}

    def eval(self, row, path: str, markup: str = "xml"):
        if path not in self.plans:
            self.plans[path] = plans_without_index(path)
        found = reduced(row["body"], self.plans[path], markup=markup)
        if found is not None:
            yield row["doc_id"], found[0], found[1]


PREFILTER = udtf(Prefilter, returnType="doc_id bigint, body string, n_links bigint")
