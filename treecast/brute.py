"""Everything by navigation, query by query: the strawman that all else is compared with, extensions included."""

from __future__ import annotations

from treecast.tree import Tree
from treecast.lang.paths import PathExpr
from treecast.lang.subscriptions import Subscription


def reach(tree: Tree, start: int, path: PathExpr) -> list[int]:
    """Distinct nodes of a path from a node (0: from above the root), in document order."""
    now = {start}
    for step in path.steps:
        new: set[int] = set()
        for n in now:
            if step.axis == "parent":
                new.add(tree.parent[n - 1])
                continue
            todo = tree.children(n) if step.axis == "child" else range(n + 1, (tree.end[n - 1] if n else len(tree.pre)) + 1)
            new |= {c for c in todo if step.label in ("*", tree.label[c - 1])}
        now = {n for n in new if n and all(tree.passes(n, p) for p in step.preds) and all(reach(tree, 0 if x.absolute else n, x) for x in step.nested)}
    return sorted(now)


def _shown(tree: Tree, n: int, emit: str) -> str | None:
    return tree.value(n, "attr" if emit.startswith("attr:") else emit, emit[5:]) if emit else None


def brute_force(tree: Tree, sub: Subscription) -> list[tuple[int, int, int, list[tuple[int, str | None]]]]:
    """(group_no, bound, list_no, [(node, value)]) of one message."""
    bound = [b for b in reach(tree, 0, sub.binding) if all(reach(tree, b, w) for w in sub.where)]
    if sub.order_by is not None:
        def least(b: int):
            if not sub.order_by.steps:
                values = [_shown(tree, b, sub.order_by.emit)]
            else:
                values = [tree.text[n - 1] if not sub.order_by.emit else _shown(tree, n, sub.order_by.emit) for n in reach(tree, b, sub.order_by)]
            values = [v for v in values if v is not None]
            return (0, min(values), b) if values else (1, "", b)

        bound.sort(key=least)
    lets = {let.name: let for let in sub.lets}
    out = []
    for g, b in enumerate(bound, 1):
        for j, r in enumerate(sub.returns, 1):
            if r.emit.startswith("let:"):
                let = lets[r.emit[4:]]
                own = {tree.text[n - 1] for n in (reach(tree, b, let.value) if let.value.steps else [b])} - {None}
                nodes = [n for n in reach(tree, 0, let.path) if any(tree.text[x - 1] in own for x in (reach(tree, n, let.key) if let.key else [n]))]
                out.append((g, b, j, [(n, None) for n in nodes]))
            else:
                out.append((g, b, j, [(n, _shown(tree, n, r.emit)) for n in reach(tree, b, PathExpr(r.steps))] if r.steps else [(b, _shown(tree, b, r.emit))]))
    return out
