"""What the prefilter is compared with: whole trees, lazy trees, event passes, automata, joins."""

from __future__ import annotations

import time
import tracemalloc
from collections.abc import Callable, Iterator
from functools import reduce
from xml.dom import minidom

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.finish import answer
from ..plans.simplify import relation_of
from ..plans.xpath import Key, Path, parse_path
from .analyze import evaluate_exact
from .index import edge_index, label_paths
from .local import related
from .scan import Node
from .states import START, Tag, advance, fed, lazily, matches_step, walk

RESULT = "doc_id bigint, n_matches bigint, peak_bytes bigint, seconds double, n_events bigint, n_buffered bigint"


def full_tree(docs: DataFrame, path: str) -> DataFrame:
    """The conventional way: a whole tree for each document, then the query."""
    return answer(docs, path)


def _forward_only(path: Path) -> None:
    for s in path.steps:
        if s.axis not in ("child", "descendant") or any(not isinstance(p, Key) for p in s.predicates):
            raise ValueError(f"this processor takes child and descendant steps with keys, not {s.axis}::{s.test} of {path.text}")


def _measured(docs: DataFrame, count: Callable[[str], tuple[int, int, int]], memory: bool) -> DataFrame:
    """Runs count(body) -> (matches, events, buffered) for each document, with time and, if asked for, peak memory.

    Tracing memory slows the work several times, so times are taken without it.
    """

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            out = []
            for d, body in zip(frame["doc_id"], frame["body"], strict=True):
                if memory:
                    tracemalloc.start()
                began = time.perf_counter()
                n, events, buffered = count(body) if body else (0, 0, 0)
                seconds = time.perf_counter() - began
                peak = tracemalloc.get_traced_memory()[1] if memory else None
                if memory:
                    tracemalloc.stop()
                out.append((d, n, peak, seconds, events, buffered))
            yield pd.DataFrame(out, columns=["doc_id", "n_matches", "peak_bytes", "seconds", "n_events", "n_buffered"])

    return docs.select("doc_id", "body").mapInPandas(run, RESULT)


def library_tree(docs: DataFrame, path: str, *, memory: bool = False) -> DataFrame:
    """A whole tree by the standard library, memory recorded."""
    (parsed,) = parse_path(path)
    _forward_only(parsed)

    def count(body: str) -> tuple[int, int, int]:
        return len(walk([minidom.parseString(body)], parsed.steps)), 0, 0

    return _measured(docs, count, memory)


def lazy_tree(docs: DataFrame, path: str, *, memory: bool = False) -> DataFrame:
    """Parsing that builds a tree only below an outermost match, in which matches are then looked for too."""
    (parsed,) = parse_path(path)
    _forward_only(parsed)
    return _measured(docs, lambda body: (*lazily(body, parsed.steps), 0), memory)


class _Forward:
    """A set of step numbers for each open element, from its parent's."""

    def __init__(self, path: Path) -> None:
        self.steps, self.states, self.n, self.events = path.steps, [START], 0, 0

    def startElement(self, name, attrs):  # noqa: N802
        self.events += 1
        now = advance(self.states[-1], Tag(name, attrs), self.steps)
        self.n += len(self.steps) in now
        self.states.append(now)

    def characters(self, content):
        self.events += 1

    def endElement(self, name):  # noqa: N802
        self.events += 1
        self.states.pop()


REVERSE = ("preceding-sibling", "preceding", "parent", "ancestor", "ancestor-or-self")


class _Automaton(_Forward):
    """Forward steps, then reverse ones if any: what these may still select has to be buffered.

    Every element that bears the name of a reverse step is kept, with the
    elements it hangs on, until the end: only then is it known which contexts
    come after it.  The number kept is the price of reverse axes.
    """

    def __init__(self, path: Path) -> None:
        super().__init__(path)
        first = next((k for k, s in enumerate(path.steps) if s.axis in REVERSE), len(path.steps))
        self.steps, self.rest = path.steps[:first], path.steps[first:]
        _forward_only(Path(path.absolute, self.steps, path.text))
        wrong = [s for s in self.rest if s.axis not in (*REVERSE, "child", "descendant") or any(not isinstance(p, Key) for p in s.predicates)]
        if wrong:
            raise ValueError(f"this processor cannot take {wrong[0].axis}::{wrong[0].test} of {path.text}")
        self.position = 0
        self.open: list[Node] = []
        self.kept: list[list[Node]] = [[] for _ in self.rest]
        self.contexts: list[Node] = []

    def startElement(self, name, attrs):  # noqa: N802
        super().startElement(name, attrs)
        if not self.rest:
            return
        self.position += 1
        own = Tag(name, attrs)
        node = Node(name, self.position, len(self.open), self.open[-1].s if self.open else None, 0, 0, own.attrs)
        self.open.append(node)
        if len(self.steps) in self.states[-1]:
            self.contexts.append(node)
        for step, kept in zip(self.rest, self.kept, strict=True):
            if matches_step(own, step):
                kept.append(node)

    def endElement(self, name):  # noqa: N802
        super().endElement(name)
        if self.rest:
            self.position += 1
            self.open.pop().e = self.position

    def answers(self) -> int:
        if not self.rest:
            return self.n
        at = self.contexts
        for step, kept in zip(self.rest, self.kept, strict=True):
            at = related(at, kept, relation_of(step.axis))
        return len(at)

    @property
    def buffered(self) -> int:
        return len({n.s for kept in (*self.kept, self.contexts) for n in kept}) if self.rest else 0


def stream_automaton(docs: DataFrame, path: str, *, memory: bool = False) -> DataFrame:
    """A path processor over parse events; n_buffered counts the elements it had to keep for reverse axes."""
    (parsed,) = parse_path(path)
    _Automaton(parsed)  # refuses here what it cannot take

    def count(body: str) -> tuple[int, int, int]:
        handler = _Automaton(parsed)
        fed(body, handler)
        return handler.answers(), handler.events, handler.buffered

    return _measured(docs, count, memory)


def full_events(docs: DataFrame, path: str, *, memory: bool = False) -> DataFrame:
    """Every parse event of every document, nothing skipped."""
    (parsed,) = parse_path(path)
    _forward_only(parsed)

    def count(body: str) -> tuple[int, int, int]:
        handler = _Forward(parsed)
        fed(body, handler)
        return handler.n, handler.events, 0

    return _measured(docs, count, memory)


def edge_join(nodes: DataFrame, names: list[str]) -> DataFrame:
    """A path of child steps over the edge index: a join for each step."""
    edges = edge_index(nodes)
    at = nodes.where((F.col("h") == 0) & (F.col("name") == names[0])).select("doc_id", "s")
    for name in names[1:]:
        step = edges.where(F.col("child_name") == name).select("doc_id", F.col("parent_s").alias("s"), "child_s")
        at = at.join(step, ["doc_id", "s"]).select("doc_id", F.col("child_s").alias("s"))
    return at


def by_label_path(nodes: DataFrame, path: str) -> DataFrame:
    """A path of child steps by its label path, looked up whole."""
    return label_paths(nodes).where(F.col("path") == path).select("doc_id", "s")


def relational(postings: DataFrame, path: str) -> DataFrame:
    """Inequality joins over the node table, as a relational database would run them."""
    return reduce(DataFrame.unionByName, [evaluate_exact(p, postings, strategy="theta") for p in parse_path(path)])
