"""A simplified plan evaluated on one document in memory, for streams and readers that have no stored index."""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass

import numpy as np

from ..plans.simplify import Plan, Relation, relation_of, simplify
from ..plans.xpath import AnyOf, Exists, Key, Opaque, Step, parse_path
from .axes import VERTICAL, inverse, probe_arrays
from .scan import Node, read_nodes, well_formed


def arrays(nodes: list[Node]) -> dict[str, np.ndarray]:
    """Position list of nodes, by start."""
    return {
        "s": np.array([n.s for n in nodes], np.int64),
        "e": np.array([n.e for n in nodes], np.int64),
        "h": np.array([n.h for n in nodes], np.int64),
        "parent_s": np.array([np.nan if n.parent is None else n.parent for n in nodes], float),
    }


#: Up to so many pairs are held against the definition one by one; arrays take longer to make.
FEW_PAIRS = 64


def holds(u: Node, v: Node, r: Relation) -> bool:
    """Whether v stands in the relation to u."""
    kind = r.kind
    if kind.endswith("-or-self") and v.s == u.s:
        found = True
    elif kind.startswith("descendant"):
        found = v.s > u.s and v.e < u.e
    elif kind.startswith("ancestor"):
        found = v.s < u.s and v.e > u.e
    elif kind.endswith("sibling"):
        found = u.parent is not None and u.parent == v.parent and (v.s > u.e if kind.startswith("following") else v.e < u.s)
    else:
        found = {"following": v.s > u.e, "preceding": v.e < u.s, "self": v.s == u.s, "attribute": v.s == u.s, "starts-after": v.s > u.s, "ends-before": v.e < u.e}.get(kind, True)
    if r.gap is not None and kind in VERTICAL:
        found = found and v.h == u.h + (r.gap if kind.startswith("descendant") else -r.gap)
    return found


def related(u: list[Node], v: list[Node], r: Relation) -> list[Node]:
    """Nodes of v that stand in the relation to some node of u."""
    if not u or not v:
        return []
    if len(u) * len(v) <= FEW_PAIRS:
        return [n for n in v if any(holds(m, n, r) for m in u)]
    hit, _ = probe_arrays(arrays(u), arrays(v), r)
    return [n for n, x in zip(v, hit.tolist(), strict=True) if x]


def step_nodes(nodes: list[Node], step: Step) -> list[Node]:
    """Nodes of a step's name that have its keys and from which its relative paths lead somewhere."""
    test = step.test
    found = [n for n in nodes if not step.named or n.name == test or (test.endswith(":*") and n.name.startswith(test[:-1]))]
    for p in step.predicates:
        if isinstance(p, (Key, AnyOf)):
            keys = [p] if isinstance(p, Key) else p.keys
            found = [n for n in found if any(n.attrs.get(k.name) == k.value for k in keys)]
        if isinstance(p, Exists):
            at = None
            for k in range(len(p.path.steps) - 1, -1, -1):
                own = step_nodes(nodes, p.path.steps[k])
                at = own if at is None else related(at, own, inverse(relation_of(p.path.steps[k + 1].axis)))
            found = related(at, found, inverse(relation_of(p.path.steps[0].axis)))
    return found


def plans_without_index(path: str) -> list[Plan]:
    """All steps that positions can answer; nameless ones are kept, as the whole list is at hand."""
    return [simplify(p, None, "none", scan_ok=True) for p in parse_path(path)]


def contexts(nodes: list[Node], plan: Plan) -> list[list[Node]] | None:
    """The contexts of each link, the last the candidate roots; None if the plan says that only the original query can tell."""
    if plan.bypass:
        return None
    out: list[list[Node]] = []
    for link in plan.links:
        found = step_nodes(nodes, link.step)
        r = link.relation
        if out:
            found = related(out[-1], found, r)
        elif plan.absolute and r.kind == "descendant" and r.gap is not None:
            found = [n for n in found if n.h == r.gap - 1]
        out.append(found)
    return out


def candidates(nodes: list[Node], plan: Plan) -> list[Node] | None:
    """Candidate roots in document order, or None as for contexts()."""
    found = contexts(nodes, plan)
    return None if found is None else found[-1]


def outermost_of(nodes: list[Node]) -> list[Node]:
    out: list[Node] = []
    for n in sorted(nodes, key=lambda n: n.s):
        if not out or n.e > out[-1].e:
            out.append(n)
    return out


def roots(nodes: list[Node], plans: list[Plan]) -> list[Node]:
    """Outermost candidate roots of a union; the document's own root where a plan must be bypassed."""
    found = [candidates(nodes, p) for p in plans]
    if any(x is None for x in found):
        return nodes[:1]
    return outermost_of([n for x in found for n in x])


@dataclass
class Parts:
    """What is left of a document: outermost fragments, elements kept as tags only, subtrees left out, and the share that candidates cover."""

    tops: list[Node]
    frame: list[Node]
    gone: list[Node]
    share: float


def parts_of(nodes: list[Node], plans: list[Plan]) -> Parts | None:
    """What the queries of the plans may need of a document; None if it holds no candidate.

    The same parts as the engine's: candidates, contexts, what predicates look
    at, and all that lies around these.
    """
    roots, tips, whole = [], [], []
    for plan in plans:
        found = contexts(nodes, plan) or [[]]
        roots += found[-1]
        for link, own in zip(plan.links, found, strict=True):
            tips += own
            for p in link.step.predicates:
                if isinstance(p, Opaque):
                    named = step_nodes(nodes, Step(link.step.axis, link.step.test))
                    whole += own
                    tips += related(own, named, Relation("preceding-sibling")) + related(own, named, Relation("following-sibling"))
                if isinstance(p, Exists):
                    at = own
                    for s in p.path.steps:
                        at = related(at, step_nodes(nodes, Step(s.axis, s.test)), relation_of(s.axis))
                        tips += at
    tops = outermost_of(list({n.s: n for n in roots + whole}.values()))
    if not tops:
        return None
    at, starts = {n.s: n for n in nodes}, [t.s for t in tops]
    inside = {n.s for n in nodes if (k := bisect_right(starts, n.s)) and n.e <= tops[k - 1].e}
    frame: set[int] = set()
    for n in tops + tips:
        up = n.parent if n.s in inside else n.s
        while up is not None and up not in frame and up not in inside:
            frame.add(up)
            up = at[up].parent
    gone = [n for n in nodes if n.s not in frame and n.s not in inside and n.parent in frame]
    share = sum((n.e - n.s + 1) // 2 for n in outermost_of(roots)) / len(nodes)
    return Parts(tops, sorted((at[s] for s in frame), key=lambda n: n.s), gone, share)


def reduced(body: str | None, plans: list[Plan], *, markup: str = "xml", bypass_at: float = 2.0) -> tuple[str, int] | None:
    """(text, links) of one document, as candidate_documents() makes it; None if it holds no candidate."""
    if any(p.bypass for p in plans):
        return body or "", 0
    found = parts_of(read_nodes(body, markup=markup), plans)
    if found is None:
        return None
    if found.share >= bypass_at:
        return body or "", 0
    pieces = [{"pos": n.s, "kind": FRAGMENT, "a": n.s_off, "b": n.e_off} for n in found.tops]
    for n in found.frame:
        pieces += [{"pos": n.s, "kind": OPEN, "a": n.s_off, "b": n.o_off}, {"pos": n.e, "kind": CLOSE, "text": f"</{n.name}>"}]
    pieces += [{"pos": n.s, "kind": MARK, "text": f"<?left-out {n.s} {n.e} {n.s_off} {n.e_off}?>"} for n in found.gone]
    return joined_pieces(body or "", sorted(pieces, key=lambda x: x["pos"]), markup=markup), len(found.gone)


#: Kinds of what a reduced document is made of.
FRAGMENT, OPEN, CLOSE, MARK = range(4)


def joined_pieces(body: str, pieces: list[dict], *, markup: str = "xml") -> str:
    """One document's pieces, by position, cut from its text in one pass."""
    out = []
    for p in pieces:
        if p["kind"] == FRAGMENT:
            part = body[p["a"] : p["b"]]
            out.append(well_formed(part, markup=markup) if markup == "html" else part)
        elif p["kind"] == OPEN:
            tag = body[p["a"] : p["b"]]
            tag = tag.lower() if markup == "html" else tag
            out.append(tag[:-2] + ">" if tag.endswith("/>") else tag)
        else:
            out.append(p["text"])
    return "".join(out)
