"""Generated messages and subscriptions, with the knobs of the experiments."""

from __future__ import annotations

import random
from collections.abc import Iterator

from treecast.grammar import ElementGraph
from treecast.lang.paths import PathExpr, Pred, Step
from treecast.lang.subscriptions import Subscription
from treecast.rewrite import canonical_query


def _walk(rng: random.Random, graph: ElementGraph, start: str | None, steps: int, prob: float) -> tuple[Step, ...] | None:
    out: list[Step] = []
    here = start
    for _ in range(steps):
        desc = rng.random() < prob
        if here is None:
            choice = graph.labels if desc else list(graph.roots)
        else:
            choice = sorted(graph.reach[here] if desc else graph.below[here])
        if not choice:
            return None
        here = rng.choice(choice)
        out.append(Step("desc" if desc else "child", here))
    return tuple(out)


def subscriptions(graph: ElementGraph, q: int, d1: int = 2, pp: int = 1, rp: int = 2, d2: int = 2, prob: float = 0.2, v: int = 10, seed: int = 42, ranges: float = 0.0, tries: int = 400, kind: str = "text") -> list[Subscription]:
    """q different subscriptions: bindings of d1 steps, pp conditions and rp return paths of up to d2 steps.

    Conditions test the text, or the position (`kind`), of their last node against one of v values. Two are the same if they differ only in the order of conditions and return paths. Raises where the space is too
    small for q of them: raise v, or the depths, then."""
    rng = random.Random(seed)

    def draw() -> Subscription | None:
        binding = _walk(rng, graph, None, d1, prob)
        if binding is None:
            return None
        last = binding[-1].label
        where, returns = [], []
        for k in range(pp + rp):
            for _ in range(20):
                steps = _walk(rng, graph, last, rng.randint(1, d2), prob)
                if steps is not None and (k < pp or PathExpr(steps, "", False) not in returns):
                    break
            else:
                return None
            if k < pp:
                op = rng.choice(("<", "<=", ">", ">=")) if rng.random() < ranges else "="
                steps = (*steps[:-1], Step(steps[-1].axis, steps[-1].label, (Pred(kind, "", op, str(rng.randrange(v) + (kind == "position"))),)))
                where.append(PathExpr(steps))
            else:
                returns.append(PathExpr(steps, "", False))
        return Subscription(PathExpr(binding), tuple(where), tuple(PathExpr(r.steps) for r in returns))

    def fresh() -> Iterator[Subscription]:
        seen: set = set()
        misses = 0
        while len(seen) < q:
            sub = draw()
            key = canonical_query(sub)[0] if sub else None
            if sub is None or key in seen:
                misses += 1
                if misses > tries * max(10, q):
                    raise ValueError(f"only {len(seen)} different subscriptions found: raise v (now {v}) or the depths")
                continue
            seen.add(key)
            yield sub

    return list(fresh())
