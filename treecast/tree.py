"""A message as arrays in document order; matching with a stack; search below a node. Nothing here knows Spark."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import cached_property

import pyarrow as pa

from treecast.automaton import Automaton
from treecast.lang.paths import Pred


class _Later:
    """A list that is made when it is first asked for: tests on attributes or text are rare, and reading them is not free."""

    def __init__(self, make: Callable[[], list]) -> None:
        self.make = make

    @cached_property
    def rows(self) -> list:
        return self.make()

    def __getitem__(self, i: int):
        return self.rows[i]


@dataclass
class Tree:
    """Arrays over the nodes in document order; index is pre - 1."""

    pre: list[int]
    end: list[int]
    level: list[int]
    parent: list[int]
    label: list[str]
    pos: list[int]
    attrs: list[dict[str, str]]
    text: list[str | None]
    #: Values that tests have looked at, by what they look at, then by node.
    typed: dict[tuple, dict] = field(default_factory=dict, init=False, repr=False, compare=False)
    #: Where several graphs run over a tree untimed: what one of them has matched or found already.
    known: dict | None = field(default=None, init=False, repr=False, compare=False)

    @classmethod
    def of(cls, table) -> Tree:
        """From an Arrow table of NODE rows of one message."""
        pre = table["pre"].to_pylist()
        order = None if pre == list(range(1, len(pre) + 1)) else sorted(range(len(pre)), key=pre.__getitem__)
        placed = lambda v: v if order is None else [v[i] for i in order]
        take = lambda c: placed(table[c].to_pylist())
        return cls(placed(pre), take("end"), take("level"), take("parent"), take("label"), take("pos"), _Later(lambda: placed(_dicts(table["attrs"]))), _Later(lambda: take("text")))

    @cached_property
    def kids(self) -> list[list[int]]:
        """The children of each node in order, by pre; 0 stands above the root."""
        out: list[list[int]] = [[] for _ in range(len(self.pre) + 1)]
        for n, above in enumerate(self.parent, 1):
            out[above].append(n)
        return out

    def children(self, pre: int) -> Iterator[int]:
        """Child nodes in order; 0 stands above the root."""
        at = pre + 1 if pre else 1
        stop = self.end[pre - 1] if pre else len(self.pre)
        while at <= stop:
            yield at
            at = self.end[at - 1] + 1

    def value(self, pre: int, kind: str, name: str) -> str | None:
        i = pre - 1
        return self.attrs[i].get(name) if kind == "attr" else self.text[i] if kind == "text" else str(self.pos[i])

    def passes(self, pre: int, p: Pred) -> bool:
        value = as_kind(self.value(pre, p.kind, p.name), p.numeric)
        return value is not None and TESTS[p.op](value, constant(p))

    def seen(self, kind: str, name: str, numeric: bool) -> Callable[[int], float | str | None]:
        """The values that a test looks at, by node, in the kind of its constant; each is looked up once."""
        held = self.typed.setdefault((kind, name, numeric), {})

        def value(pre: int) -> float | str | None:
            if pre not in held:
                held[pre] = as_kind(self.value(pre, kind, name), numeric)
            return held[pre]

        return value


def _dicts(column) -> list[dict[str, str]]:
    """An Arrow column of maps as dicts, through its flat keys and values where it has them."""
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if isinstance(flat, pa.ChunkedArray) or not pa.types.is_map(flat.type) or flat.null_count:
        return [dict(a or {}) for a in flat.to_pylist()]
    at, keys, values = flat.offsets.to_pylist(), flat.keys.to_pylist(), flat.items.to_pylist()
    return [dict(zip(keys[a:b], values[a:b], strict=True)) for a, b in zip(at, at[1:])]


TESTS = {
    "=": lambda a, b: a == b,
    "!=": lambda a, b: a != b,
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
}


def constant(p: Pred) -> float | str:
    """The constant of a test: a number where it reads as one."""
    return float(p.value) if p.numeric else p.value


def as_kind(value: str | None, numeric: bool) -> float | str | None:
    """A node's value in the kind of the constant that it is compared with; None never matches."""
    if value is None or not numeric:
        return value
    try:
        return float(value)
    except ValueError:
        return None


def match(machine: Automaton, tree: Tree) -> Iterator[tuple[int, tuple[int, ...], tuple[int, ...]]]:
    """(path id, levels, nodes) in the order of last nodes, with a stack of the label paths above the current node. What
    ends at a label path, and at which levels, the automaton says once; the nodes are the ancestors at these levels."""
    at, above = [machine.place()], []
    for pre, level, label in zip(tree.pre, tree.level, tree.label, strict=True):
        del at[level:], above[level - 1 :]
        above.append(pre)
        at.append(here := machine.below(at[-1], label, level))
        for path, levels in here.found:
            yield path, levels, tuple([above[i - 1] for i in levels])


def compiled(steps: tuple) -> tuple:
    """(whether it is a child step, label or None for any, tests as (kind, name, numeric, operator, constant)) of each
    step."""
    return tuple((s.axis == "child", None if s.label == "*" else s.label, tuple((p.kind, p.name, p.numeric, p.op, constant(p)) for p in s.preds)) for s in steps)


def search(tree: Tree, pre: int, steps: tuple, first: bool = False, work: Counter | None = None) -> list[int]:
    """Distinct nodes that a relative path reaches below a node, in document order; `first`: stop at one."""
    return searches(tree, [pre], compiled(steps), first, work)[0]


def searches(tree: Tree, starts: list[int], steps: tuple, first: bool = False, work: Counter | None = None) -> list[list[int]]:
    """The same below each of several nodes, by compiled steps."""
    label, kids, end, last = tree.label, tree.kids, tree.end, len(steps) - 1
    tests = [[(tree.seen(kind, name, numeric), TESTS[op], c) for kind, name, numeric, op, c in own] for _, _, own in steps]
    known = {} if tree.known is None else tree.known.setdefault((steps, first), {})
    visited, out = 0, []

    def walk(node: int, i: int, found: set[int]) -> bool:
        nonlocal visited
        (child, name, _), own = steps[i], tests[i]
        todo = kids[node] if child else range(node + 1, end[node - 1] + 1) if node else range(1, len(label) + 1)
        for at, n in enumerate(todo, 1):
            if name is not None and label[n - 1] != name:
                continue
            for value, test, c in own:
                if (v := value(n)) is None or not test(v, c):
                    break
            else:
                if i == last:
                    found.add(n)
                if first if i == last else walk(n, i + 1, found):
                    visited += at
                    return True
        visited += len(todo)
        return False

    total = 0
    for pre in starts:
        if pre not in known:
            found: set[int] = set()
            visited = 0
            if steps:
                walk(pre, 0, found)
            known[pre] = sorted(found), visited
        nodes, n = known[pre]
        total += n
        out.append(nodes)
    if work is not None:
        work["visited_nodes"] += total
    return out
