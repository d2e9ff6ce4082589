"""Step analyzer: a simplified plan evaluated on the index alone."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.simplify import Plan, Relation, relation_of
from ..plans.xpath import AnyOf, Exists, Key, Path, Step
from .axes import inverse, relate
from .index import attributes, elements


def step_nodes(postings: DataFrame, step: Step) -> DataFrame:
    """The list of a step's name, less the nodes that miss one of its keys."""
    found = elements(postings, step.test if step.named else None)
    for p in step.predicates:
        if isinstance(p, (Key, AnyOf)):
            keys = [p] if isinstance(p, Key) else p.keys
            owners = reduce(DataFrame.union, [attributes(postings, k.name, k.value).select("doc_id", "s") for k in keys])
            found = found.join(owners, ["doc_id", "s"], "left_semi")
    return found


def having(postings: DataFrame, contexts: DataFrame, path: Path, how: dict) -> DataFrame:
    """Contexts from which a relative path leads somewhere: walked backwards, so each step is one semi-join."""
    at = None
    for k in range(len(path.steps) - 1, -1, -1):
        nodes = with_predicates(postings, step_nodes(postings, path.steps[k]), path.steps[k], how)
        if at is not None:
            nodes = relate(at, nodes, inverse(relation_of(path.steps[k + 1].axis)), **how)
        at = nodes
    return relate(at, contexts, inverse(relation_of(path.steps[0].axis)), **how)


def with_predicates(postings: DataFrame, nodes: DataFrame, step: Step, how: dict) -> DataFrame:
    for p in step.predicates:
        if isinstance(p, Exists):
            nodes = having(postings, nodes, p.path, how)
    return nodes


def _by_way_of(plan: Plan, weights: list[int]) -> int:
    """The step to begin with: the rarest, if it is rare enough against one before it and inverse axes lead there; else 0."""
    k = min(range(len(weights)), key=lambda j: weights[j])
    rare = k > 0 and 10 * max(weights[k], 1) <= max(weights[:k])
    return k if rare and all(inverse(x.relation) is not None for x in plan.links[1 : k + 1]) else 0


def contexts_of(plan: Plan, postings: DataFrame, *, strategy: str = "sweep", segment: int | None = None, weights: list[int] | None = None) -> list[DataFrame]:
    """The contexts of each link; the last are the candidate roots.

    With ``weights``, the lengths of the steps' lists, a far rarer step thins out
    those to its left by inverse axes first, so the pass forward has short lists.
    """
    how = {"strategy": strategy, "segment": segment}
    lists = [with_predicates(postings, step_nodes(postings, x.step), x.step, how) for x in plan.links]
    first = plan.links[0].relation
    if plan.absolute and first.kind == "descendant" and first.gap is not None:
        lists[0] = lists[0].where(F.col("h") == first.gap - 1)  # the document stands one level above its root
    for j in range(_by_way_of(plan, weights) if weights else 0, 0, -1):
        lists[j - 1] = relate(lists[j], lists[j - 1], inverse(plan.links[j].relation), **how)
    for j in range(1, len(lists)):
        lists[j] = relate(lists[j - 1], lists[j], plan.links[j].relation, **how)
    return lists


def candidate_roots(plan: Plan, postings: DataFrame, **how) -> DataFrame:
    """Nodes that the plan's last step reaches."""
    return contexts_of(plan, postings, **how)[-1]


def rarest_first(plan: Plan, postings: DataFrame, weights: list[int], **how) -> DataFrame:
    """Candidate roots by way of the rarest step, or left to right where none is much rarer or a relation has no inverse."""
    return candidate_roots(plan, postings, weights=weights, **how)


def evaluate_exact(path: Path, postings: DataFrame, **how) -> DataFrame:
    """All steps, nameless ones over the whole element list: what the query selects, for paths of names, keys and structure."""
    from ..plans.simplify import simplify

    plan = simplify(path, None, "none", scan_ok=True)
    if plan.bypass:
        raise ValueError(plan.bypass)
    return candidate_roots(plan, postings, **how)


__all__ = ["Relation", "candidate_roots", "contexts_of", "evaluate_exact", "having", "rarest_first", "step_nodes", "with_predicates"]
