"""What a path says about its stream: are last nodes unique, are pairs unique, does a field rise.

All tests are sufficient, not necessary. A step's label set is its name, or for a wildcard whatever the graph allows;
without a graph every label may be recursive and a wildcard may be anything.
"""

from __future__ import annotations

from treecast.grammar import ElementGraph
from treecast.lang.paths import PathExpr, Step


def _label_sets(steps: tuple[Step, ...], graph: ElementGraph | None) -> list[frozenset[str]]:
    if graph is None:
        return [frozenset() for _ in steps]
    return graph.step_labels((s.axis, s.label) for s in steps)


def _unique(steps: tuple[Step, ...], sets: list[frozenset[str]], graph: ElementGraph | None) -> bool:
    """At most one descendant step, or all but the last of them on labels that lie on no loop."""
    deep = [i for i, s in enumerate(steps) if s.axis == "desc"]
    if len(deep) <= 1:
        return True
    return graph is not None and not any(graph.on_loop(a) for i in deep[:-1] for a in sets[i])


def unique_last(path: PathExpr, graph: ElementGraph | None = None) -> bool:
    """No two tuples of the stream share their last node."""
    return _unique(path.steps, _label_sets(path.steps, graph), graph)


def unique_pair(path: PathExpr, i: int, graph: ElementGraph | None = None) -> bool:
    """No two tuples share both the node of step i (from 1) and the last node: both parts of the path are unique."""
    sets = _label_sets(path.steps, graph)
    return _unique(path.steps[:i], sets[:i], graph) and _unique(path.steps[i:], sets[i:], graph)


def ordered_on(path: PathExpr, i: int, graph: ElementGraph | None = None) -> bool:
    """The node of step i (from 1) never falls along the stream, which is in the order of last nodes."""
    if i == len(path.steps):
        return True
    deep = [j for j in range(i) if path.steps[j].axis == "desc"]
    if not deep:
        return True
    if graph is None:
        return False
    sets = _label_sets(path.steps, graph)
    here = sets[i - 1]
    return not any(graph.same_loop(a, b) for j in deep for a in sets[j] for b in here)
