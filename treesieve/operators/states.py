"""Path steps over trees and parse events of the standard library; imports nothing else, so a bare process can run them."""

from __future__ import annotations

from xml.dom import pulldom
from xml.parsers import expat


def matches_step(node, step) -> bool:
    """Name and keys; an attribute that is absent equals nothing, not even the empty text."""
    return step.test in ("*", node.nodeName) and all(node.hasAttribute(k.name) and node.getAttribute(k.name) == k.value for k in step.keys)


def walk(context: list, steps: tuple) -> list:
    """Child and descendant steps over a tree of the standard library."""
    for step in steps:
        nxt = []
        for c in context:
            children = [n for n in c.childNodes if n.nodeType == n.ELEMENT_NODE]
            if step.axis == "child":
                nxt += [n for n in children if matches_step(n, step)]
            else:
                todo = children[::-1]
                while todo:
                    n = todo.pop()
                    if matches_step(n, step):
                        nxt.append(n)
                    todo += [x for x in n.childNodes if x.nodeType == x.ELEMENT_NODE][::-1]
        context = list({id(n): n for n in nxt}.values())
    return context


START = frozenset({0})


def advance(states: frozenset[int], node, steps: tuple) -> frozenset[int]:
    """Steps done at a node, from those done at its parent."""
    out = set()
    for k in states:
        if k < len(steps):
            if matches_step(node, steps[k]):
                out.add(k + 1)
            if steps[k].axis == "descendant":
                out.add(k)
    return frozenset(out)


def matches_below(node, states: frozenset[int], steps: tuple) -> int:
    n, todo = 0, [(node, states)]
    while todo:
        at, now = todo.pop()
        n += len(steps) in now
        todo += [(c, advance(now, c, steps)) for c in at.childNodes if c.nodeType == c.ELEMENT_NODE]
    return n


def pulled(stream, steps: tuple) -> tuple[int, int]:
    """(matches, events) of a pull parser: a tree is built below each outermost match only."""
    states, n, events = [START], 0, 0
    for kind, node in stream:
        events += 1
        if kind == pulldom.START_ELEMENT:
            now = advance(states[-1], node, steps)
            if len(steps) in now:
                stream.expandNode(node)
                n += matches_below(node, now, steps)
            else:
                states.append(now)
        elif kind == pulldom.END_ELEMENT and len(states) > 1:
            states.pop()
    return n, events


def fed(body: str, handler) -> None:
    """Parse events of a text given to startElement, endElement and characters; a parser made for each small document is most of the work, so this is expat's own."""
    parser = expat.ParserCreate("utf-8")
    parser.buffer_text = True
    parser.StartElementHandler, parser.EndElementHandler, parser.CharacterDataHandler = handler.startElement, handler.endElement, handler.characters
    parser.Parse(body.encode(), True)


class Tag:
    """An open element, with as much of a tree node as the steps look at."""

    ELEMENT_NODE = nodeType = 1
    __slots__ = ("attrs", "childNodes", "nodeName")

    def __init__(self, name: str, attrs: dict[str, str]) -> None:
        self.nodeName, self.attrs, self.childNodes = name, attrs, []

    def hasAttribute(self, name: str) -> bool:  # noqa: N802  as the tree nodes have it
        return name in self.attrs

    def getAttribute(self, name: str) -> str:  # noqa: N802
        return self.attrs.get(name, "")


class Lazy:
    """Keeps states for open elements, and a tree only below an outermost match, until it is searched at its end."""

    def __init__(self, steps: tuple) -> None:
        self.steps, self.states, self.tree, self.n, self.events = steps, [START], [], 0, 1

    def startElement(self, name, attrs):  # noqa: N802
        node = Tag(name, attrs)
        if self.tree:
            self.tree[-1].childNodes.append(node)
            self.tree.append(node)
            return
        self.events += 1
        self.states.append(advance(self.states[-1], node, self.steps))
        if len(self.steps) in self.states[-1]:
            self.tree.append(node)

    def characters(self, content):
        self.events += not self.tree

    def endElement(self, name):  # noqa: N802
        if not self.tree:
            self.events += 1
            self.states.pop()
            return
        node = self.tree.pop()
        if not self.tree:
            self.n += matches_below(node, self.states.pop(), self.steps)


def lazily(body: str, steps: tuple) -> tuple[int, int]:
    """(matches, events) as pulled() gives them."""
    handler = Lazy(steps)
    fed(body, handler)
    return handler.n, handler.events
