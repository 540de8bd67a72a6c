"""The element graph: which labels may stand below which, and what that says about loops and walks."""

from __future__ import annotations

from collections.abc import Iterable
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class ElementGraph:
    """Vertices are labels that the roots reach; an edge leads from parent to child."""

    def __init__(self, edges: Iterable[tuple[str, str]], roots: Iterable[str]) -> None:
        below: dict[str, set[str]] = {}
        for a, b in edges:
            below.setdefault(a, set()).add(b)
        self.roots = tuple(sorted(set(roots)))
        self.below: dict[str, frozenset[str]] = {}
        todo = list(self.roots)
        while todo:
            a = todo.pop()
            if a not in self.below:
                self.below[a] = frozenset(below.get(a, ()))
                todo += self.below[a]

    @classmethod
    def from_edges(cls, edges: Iterable[tuple[str, str]], root: str) -> ElementGraph:
        return cls(edges, [root])

    @classmethod
    def from_label_paths(cls, nodes: DataFrame) -> ElementGraph:
        """Inferred from a batch, and sound for that batch only. Collects the distinct edges, few as labels are."""
        parts = nodes.select("label_path").distinct().select(F.split("label_path", "/").alias("l"))
        pairs = parts.select(F.expr("element_at(l, -1)").alias("b"), F.expr("IF(size(l) > 1, l[size(l) - 2], NULL)").alias("a")).distinct().collect()
        return cls([(r["a"], r["b"]) for r in pairs if r["a"] is not None], [r["b"] for r in pairs if r["a"] is None])

    @property
    def labels(self) -> list[str]:
        return sorted(self.below)

    def edges(self) -> list[tuple[str, str]]:
        return sorted((a, b) for a, own in self.below.items() for b in own)

    @cached_property
    def reach(self) -> dict[str, frozenset[str]]:
        """Labels strictly below each label."""
        out = {}
        for a in self.below:
            seen: set[str] = set()
            todo = list(self.below[a])
            while todo:
                b = todo.pop()
                if b not in seen:
                    seen.add(b)
                    todo += self.below[b]
            out[a] = frozenset(seen)
        return out

    def on_loop(self, a: str) -> bool:
        """Whether a can stand below itself. A label outside the graph never occurs and so never repeats."""
        return a in self.reach.get(a, ())

    def same_loop(self, a: str, b: str) -> bool:
        """Whether a and b lie in one strongly connected part (a superset of sharing one simple loop, hence safe)."""
        return b in self.reach.get(a, ()) and a in self.reach.get(b, ())

    def unique_walk(self, a: str | None, b: str) -> tuple[str, ...] | None:
        """The labels after a up to b if exactly one walk leads from a (None: from above the roots) to b."""
        starts = set(self.roots) if a is None else self.below.get(a, frozenset())
        from_a = set().union(*({s} | self.reach[s] for s in starts)) if starts else set()
        between = {v for v in from_a if v == b or b in self.reach.get(v, ())}
        if b not in between or any(self.on_loop(v) for v in between) or (a is not None and self.on_loop(a)):
            return None
        walk, here = [], starts & between
        while True:
            if len(here) != 1:
                return None
            v = next(iter(here))
            walk.append(v)
            if v == b:
                return tuple(walk)
            here = self.below[v] & between

    def walk_count(self, a: str | None, b: str) -> int | None:
        """How many walks lead from a to b; None if there are endlessly many."""
        starts = set(self.roots) if a is None else self.below.get(a, frozenset())
        from_a = set().union(*({s} | self.reach[s] for s in starts)) if starts else set()
        between = {v for v in from_a if v == b or b in self.reach.get(v, ())}
        if any(self.on_loop(v) for v in between):
            return None
        counts: dict[str, int] = {}

        def count(v: str) -> int:
            if v not in counts:
                counts[v] = (v == b) + sum(count(w) for w in self.below[v] & between)
            return counts[v]

        return sum(count(v) for v in starts & between)

    def label_paths(self, most: int) -> list[tuple[str, ...]] | None:
        """All walks from the roots; None where a loop makes them endless or there are more than `most`."""
        if any(self.on_loop(a) for a in self.below):
            return None
        out: list[tuple[str, ...]] = []
        todo = [(r,) for r in self.roots]
        while todo:
            if len(out) + len(todo) > most:
                return None
            walk = todo.pop()
            out.append(walk)
            todo += [(*walk, b) for b in self.below[walk[-1]]]
        return sorted(out)

    def step_labels(self, steps: Iterable[tuple[str, str]]) -> list[frozenset[str]]:
        """For each (axis, label) step the labels that it can take; a wildcard takes all that fit."""
        out: list[frozenset[str]] = []
        for axis, label in steps:
            if not out:
                room = set(self.roots) if axis == "child" else set(self.below)
            else:
                room = set().union(*((self.below if axis == "child" else self.reach).get(v, frozenset()) for v in out[-1])) if out[-1] else set()
            out.append(frozenset(room if label == "*" else room & {label}))
        return out
