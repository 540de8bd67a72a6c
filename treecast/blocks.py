"""Operator graphs over blocks of messages: each operator of a graph (see `execution`) runs once for many messages.

The messages of a block lie behind one another in document order, and a node is known by its place in the block. Nodes
of different messages differ, and places rise as the nodes of each message do. So an operator does to the block what it
does to its messages one by one, by the same method, but over arrays. What one query or graph has found in a block is
kept for all that ask for the same."""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from itertools import count

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from treecast import execution as ex
from treecast.automaton import Automaton
from treecast.lang.paths import Pred
from treecast.tree import TESTS, as_kind, constant

#: Nodes of a block, the numbers that all tuples of its streams have, the tuples of one shared join, the bytes that are
#: kept from one graph to the next, and those that a graph may make. A block is cut between messages only, so a message
#: that is larger makes a block of its own.
NODES, HELD, JOINED, KEPT, MADE = 60_000, 8_000_000, 1_000_000, 150_000_000, 300_000_000
COLUMNS = ("msg_id", "pre", "end", "parent", "label_path", "ancestors", "pos")


class TooWide(Exception):
    """A graph makes more than a block may hold."""


class Engine:
    """The paths that some graphs give to the matching engine between them, and how they match each label path."""

    def __init__(self, graphs: Iterable[ex.OperatorGraph]) -> None:
        self.ids: dict[str, int] = {}
        engine, looked = {}, {}
        for g in graphs:
            steps = g.looked()
            for own, path in g.engine.items():
                i = self.ids.setdefault(str(path), len(self.ids) + 1)
                engine.setdefault(i, path)
                looked.setdefault(i, set()).update(steps[own])
        self.machine = Automaton.build(engine, looked)
        self.lengths = {i: len(p) for i, p in engine.items()}
        self.known: dict[str, tuple[dict[int, np.ndarray], int]] = {}

    def answers(self, label_path: str) -> tuple[dict[int, np.ndarray], int]:
        """By path: the levels of its steps (0: nobody looks at it), row by row in stream order; and how many numbers
        these are in all."""
        if label_path not in self.known:
            by: dict[int, list] = {}
            here = self.machine.place()  # what label paths begin with alike is matched once
            for level, label in enumerate(label_path.split("/"), 1):
                here = self.machine.below(here, label, level)
            for path, levels in here.found:
                by.setdefault(path, []).append(levels)
            made = {p: np.array(rows, np.int16) for p, rows in by.items()}
            self.known[label_path] = made, sum(a.size for a in made.values())
        return self.known[label_path]


class Block:
    """Arrays over the nodes of whole messages. Parents and ends are places; above a root stands -1."""

    def __init__(self, table: pa.Table, engine: Engine) -> None:
        self.engine, self.table, self.n = engine, table, table.num_rows
        array = lambda c: table[c].combine_chunks().to_numpy(zero_copy_only=False)
        msg, pre = array("msg_id"), array("pre")
        starts = np.flatnonzero(np.r_[True, msg[1:] != msg[:-1]])
        self.starts, self.ids = starts, msg[starts]
        self.message = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, self.n]))
        self.base = starts[self.message] - 1
        if not np.array_equal(pre, np.arange(self.n) - self.base):
            raise ValueError("nodes of a message are not numbered one by one")
        self.pre, self.end, parent, self.pos = pre, array("end") + self.base, array("parent"), array("pos")
        self.parent = np.where(parent == 0, -1, parent + self.base)
        coded = table["label_path"].combine_chunks().dictionary_encode()
        self.paths, self.path = coded.dictionary.to_pylist(), coded.indices.to_numpy()
        labels = [p.rsplit("/", 1)[-1] for p in self.paths]
        self.labels = {x: i for i, x in enumerate(sorted(set(labels)))}
        self.label = np.array([self.labels[x] for x in labels], np.int32)[self.path]
        held = table["ancestors"].combine_chunks()
        self.above, self.at = held.flatten().to_numpy(), held.offsets.to_numpy() - held.offsets[0].as_py()
        self.known: dict[tuple, tuple[int, object]] = {}
        self.numbers, self.size = count(), 0
        order = np.argsort(self.path, kind="stable")
        self.by_path = np.split(order, np.cumsum(np.bincount(self.path, minlength=len(self.paths)))[:-1])
        self._values: dict[tuple, tuple] = {}

    def once(self, make: Callable, *key) -> tuple[int, object]:
        """What `make` makes, under a number that stands for it in other keys."""
        if key not in self.known:
            value = make()
            self.size += sum(a.nbytes for a in (value if isinstance(value, tuple) else (value,)) if isinstance(a, np.ndarray))
            self.known[key] = next(self.numbers), value
        return self.known[key]

    def forget(self) -> None:
        """Between graphs: begin anew where much is kept."""
        if self.size > KEPT:
            self.known, self.size = {}, 0

    def stream(self, path: int) -> tuple[int, np.ndarray]:
        return self.once(lambda: self._stream(path), "stream", path)

    def _stream(self, path: int) -> np.ndarray:
        """The tuples of a path, a column for each step, by last node and then by levels."""
        parts = []
        for label_path, rows in zip(self.paths, self.by_path, strict=True):
            levels = self.engine.answers(label_path)[0].get(path)
            if levels is not None:
                fields = self.above[(self.at[rows][:, None, None] + np.maximum(levels, 1)[None]) - 1] + self.base[rows][:, None, None]
                parts.append(fields.astype(np.int32).reshape(-1, levels.shape[1]))
        if not parts:
            return np.empty((0, self.engine.lengths[path]), np.int32)
        out = np.concatenate(parts)
        return out if len(parts) == 1 else out[np.argsort(out[:, -1], kind="stable")]

    def _coded(self, kind: str, name: str) -> tuple[list, np.ndarray]:
        """Different values, and which of them each node has (-1: none)."""
        if kind not in ("attr", "text"):
            values, codes = np.unique(self.pos, return_inverse=True)
            return [str(v) for v in values.tolist()], codes
        if kind == "text":
            column = self.table["text"].combine_chunks()
            owner = None
        else:
            held = self.table["attrs"].combine_chunks()
            at = held.offsets.to_numpy() - held.offsets[0].as_py()
            low, high = held.offsets[0].as_py(), held.offsets[-1].as_py()
            owner = np.repeat(np.arange(self.n), np.diff(at))
            hit = pc.fill_null(pc.equal(held.keys[low:high], name), False).to_numpy(zero_copy_only=False)
            column, owner = held.items[low:high].filter(pa.array(hit)), owner[hit]
        coded = column.dictionary_encode()
        found = coded.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        if owner is None:
            return coded.dictionary.to_pylist(), found
        codes = np.full(self.n, -1, np.int64)
        codes[owner] = found
        return coded.dictionary.to_pylist(), codes

    def values(self, kind: str, name: str, numeric: bool) -> tuple[list, np.ndarray]:
        """The same in the kind of the constants; what does not read as a number is none."""
        if (kind, name, numeric) not in self._values:
            if (kind, name) not in self._values:
                self._values[kind, name] = self._coded(kind, name)
            values, codes = self._values[kind, name]
            self._values[kind, name, numeric] = [as_kind(v, numeric) for v in values], codes
        return self._values[kind, name, numeric]

    def passing(self, kind: str, name: str, numeric: bool, op: str, c) -> np.ndarray:
        """Which nodes pass a test."""

        def make() -> np.ndarray:
            values, codes = self.values(kind, name, numeric)
            return np.array([v is not None and TESTS[op](v, c) for v in values] + [False], bool)[codes]

        return self.once(make, "test", kind, name, numeric, op, c)[1]

    def _reached(self, starts: np.ndarray, steps: tuple) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of start and node that a relative path reaches below it, each once, by start and node."""
        below = here = starts.astype(np.int64)
        for child, name, tests in steps:
            # Nodes that fit the step, and how many of them (by their parents, or by themselves) stand before each place.
            _, (nodes, before) = self.once(lambda c=child, n=name, t=tests: self._fitting(c, n, t), "fitting", child, name, tests)
            i, x = _ranges(before[here + (not child)], before[here + 1 if child else self.end[here] + 1])
            below, here = below[i], nodes[x]
            if len(i) > 1 and ((both := below * self.n + here)[1:] <= both[:-1]).any():
                both = np.unique(both)
                below, here = both // self.n, both % self.n
        return below, here

    def _fitting(self, child: bool, name: str | None, tests: tuple) -> tuple[np.ndarray, np.ndarray]:
        _, nodes = self.once(lambda: self._named(name, tests), "named", name, tests)
        keys = nodes
        if child:
            nodes = nodes[self.parent[nodes] >= 0]
            keys, nodes = _by(self.parent[nodes], nodes)
        return nodes, np.r_[0, np.cumsum(self.counts(keys))]

    def _named(self, name: str | None, tests: tuple) -> np.ndarray:
        keep = np.ones(self.n, bool) if name is None else self.label == self.labels.get(name, -1)
        for test in tests:
            keep &= self.passing(*test)
        return np.flatnonzero(keep)

    def search(self, starts: tuple[int, np.ndarray], steps: tuple) -> tuple[int, tuple[np.ndarray, np.ndarray]]:
        none = np.empty(0, np.int64)
        return self.once(lambda: self._reached(starts[1], steps) if steps else (none, none), "search", starts[0], steps)

    def counts(self, keys: np.ndarray) -> np.ndarray:
        """How often each node occurs."""
        return np.bincount(keys, minlength=self.n)

    def marked(self, nodes: np.ndarray) -> np.ndarray:
        out = np.zeros(self.n, bool)
        out[nodes] = True
        return out


def _by(keys: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    return keys[order], values[order]


def _ranges(low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Number of the range and place for each place in ranges."""
    n = high - low
    i = np.repeat(np.arange(len(n)), n)
    return i, np.arange(len(i)) + np.repeat(low - np.cumsum(n) + n, n)


def _changes(*columns: np.ndarray) -> np.ndarray:
    """Which rows differ from the one before."""
    out = np.ones(len(columns[0]), bool)
    if len(out):
        out[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    return out


class Run:
    """A graph on a block. Slots hold numbered arrays (see Block.once): bound nodes, pairs of bound and last node, tuples
    of a stream, places of a join."""

    def __init__(self, plan: ex.OperatorGraph, block: Block) -> None:
        self.block, self.engine = block, block.engine
        self.own = {i: self.engine.ids[str(p)] for i, p in plan.engine.items()}
        self.slots: dict[tuple, tuple[int, object]] = {}
        self.out: list[tuple] = []
        for _, operators in plan.phases:
            for o in operators:
                if not isinstance(o, ex.Lineage) and not all(self.filled(i) for i in o.inputs):
                    continue
                getattr(self, f"_{type(o).__name__}")(o)
                if block.size > MADE and len(block.starts) > 1:
                    raise TooWide

    def slot(self, key: tuple):
        return self.block.stream(self.own[key[1]]) if key[0] == "stream" else self.slots.get(key)

    def filled(self, key: tuple) -> bool:
        found = self.slot(key)
        return found is not None and len(found[1]) > 0

    def _put(self, o: ex.Operator, make: Callable, *key) -> None:
        self.slots[o.out] = self.block.once(make, type(o).__name__, *key)

    def _Select(self, o: ex.Select) -> None:
        path = self.own[o.path]

        def make() -> np.ndarray:
            rows, keep = self.block.stream(path)[1], True
            for step, p in o.preds:
                keep = keep & self.block.passing(p.kind, p.name, p.numeric, p.op, constant(p))[rows[:, step - 1]]
            return rows[keep]

        self._put(o, make, path, o.preds)

    def _Dedupe(self, o: ex.Dedupe) -> None:
        token, rows = self.slot(o.inputs[0])

        def make() -> np.ndarray:
            columns = [rows[:, at] for at in (*o.fields[:1], -1)[: len(o.fields)]]
            if o.scan:
                keep = np.flatnonzero(_changes(*columns))
            else:
                key = columns[0] if len(columns) == 1 else columns[0].astype(np.int64) * self.block.n + columns[1]
                keep = np.sort(np.unique(key, return_index=True)[1])
            return columns[0][keep] if len(columns) == 1 else np.stack([c[keep] for c in columns], 1)

        self._put(o, make, token, o.fields, o.scan)

    def _Project(self, o: ex.Project) -> None:
        token, rows = self.slot(o.inputs[0])
        self._put(o, lambda: rows[:, o.fields[0]], token, o.fields)

    def _SemiJoin(self, o: ex.SemiJoin) -> None:
        (a, left), (b, right) = map(self.slot, o.inputs)

        def make() -> np.ndarray:
            keys = right[:, o.k]
            if not o.merge:
                return left[self.block.marked(keys)[left]]
            at = np.searchsorted(keys, left)
            return left[(at < len(keys)) & (keys[np.minimum(at, len(keys) - 1)] == left)]

        self._put(o, make, a, b, o.k, o.merge)

    def _WhereFilter(self, o: ex.WhereFilter) -> None:
        left = self.slot(o.inputs[0])
        token, (below, _) = self.block.search(left, o.steps)
        self._put(o, lambda: left[1][self.block.marked(below)[left[1]]], token)

    def _SharedJoin(self, o: ex.SharedJoin) -> None:
        (a, left), (b, right) = map(self.slot, o.inputs)

        def make() -> np.ndarray:
            keys, places = right[:, o.k], np.arange(len(right))
            if not o.merge:
                keys, places = _by(keys, places)
            low, high = np.searchsorted(keys, left[:, o.k], "left"), np.searchsorted(keys, left[:, o.k], "right")
            if (high - low).sum() > JOINED and len(self.block.starts) > 1:
                raise TooWide
            i, x = _ranges(low, high)
            return np.stack([i, places[x]], 1).astype(np.int32)

        self._put(o, make, a, b, o.k, o.merge)

    def _SharedSelection(self, o: ex.SharedSelection) -> None:
        token, rows = self.slot(o.inputs[0])
        left, alone = self.block.stream(self.own[o.b_path])[1], o.w_path is None
        bound = left[:, o.k] if alone else left[rows[:, 0], o.k]
        tests = [o.signature[i] for i in (*o.exact, *o.ranges)]

        def split() -> tuple[list[tuple], np.ndarray, np.ndarray]:
            """The different values of the rows, and the bound nodes with each of them, one behind the other."""
            key, values = np.zeros(len(bound), np.int64), []
            for side, step, kind, name, _, numeric in tests:
                stream = left if side == 0 else self.block.stream(self.own[o.w_path])[1]
                own, codes = self.block.values(kind, name, numeric)
                nodes = stream[:, step - 1]
                codes = codes[nodes if alone else nodes[rows[:, side]]] + 1
                different, key = np.unique(key * (len(own) + 1) + codes, return_inverse=True)
                values = [(*(values[d // (len(own) + 1)] if values else ()), None if not d % (len(own) + 1) else own[d % (len(own) + 1) - 1]) for d in different.tolist()]
            order = np.argsort(key, kind="stable")
            cuts = np.cumsum(np.bincount(key, minlength=len(values) or 1))
            return values or [()], np.r_[0, cuts], bound[order]

        own_k = (token, self.own[o.b_path], o.w_path and self.own[o.w_path], o.k, tuple(tests))
        number, (values, cuts, held) = self.block.once(split, "values", *own_k)
        found: dict[tuple, list[int]] = {}
        for i, v in enumerate(values):
            for c in o.hits(v[: len(o.exact)], list(v[len(o.exact) :])):
                found.setdefault(c, []).append(i)
        for c, places in found.items():
            self.slots[o.key, c] = self.block.once(lambda p=places: np.unique(np.concatenate([held[cuts[i] : cuts[i + 1]] for i in p])), "chosen", number, *places)
        self.slots[o.key] = number, found

    def _Lineage(self, o: ex.Lineage) -> None:
        """One row for each bound node, with a column for each constant that it was chosen by."""
        own = [(bits, self.slots[o.source.key, c]) for c, bits in o.bits.items() if (o.source.key, c) in self.slots]
        if not own:
            return
        bound = np.unique(np.concatenate([rows for _, (_, rows) in own]))
        chosen = np.stack([np.isin(bound, rows) for _, (_, rows) in own], 1)
        self.slots[o.out] = -1, [(bound, chosen, [bits for bits, _ in own])]

    def _Group(self, o: ex.Group) -> None:
        token, rows = self.slot(o.inputs[0])

        def make() -> np.ndarray:
            key, last = rows[:, o.k], rows[:, -1]
            if not o.scan:
                key, last = _by(key, last)
            keep = _changes(key, last)
            return np.stack([key[keep], last[keep]], 1)

        self._put(o, make, token, o.k, o.scan)

    def _Meet(self, o: ex.Meet) -> None:
        tokens, rows = zip(*map(self.slot, o.inputs), strict=True)

        def make() -> np.ndarray:
            out = rows[0]
            for other in rows[1:]:
                out = out[self.block.marked(other)[out]]
            return out

        self._put(o, make, *tokens)

    def _OuterJoin(self, o: ex.OuterJoin) -> None:
        left = self.slot(o.inputs[0])
        if o.bit is not None:
            bound, chosen, bits = left[1][0]
            own = [i for i, b in enumerate(bits) if b >> o.bit & 1]
            left = self.block.once(lambda: bound[chosen[:, own].any(1)], "lineage", o.inputs[0], o.bit)
        if not len(left[1]):
            return
        lists = []
        for how, what in o.returns:
            if how == "group":
                lists.append(((found := self.slot(what)) and found[0], found and (found[1][:, 0], found[1][:, 1]), False))
            elif how == "search":
                lists.append((*self.block.search(left, what), True))
            else:
                found = self.slot(what[0])
                lists.append(((found[0], what[1]), (found[1][:, what[1]], found[1][:, -1]), o.merge) if found is not None else (None, None, False))
        self.out.append(((o.query, *o.also), left, lists))

    def sizes(self, left: tuple, one: tuple) -> tuple[int, np.ndarray]:
        """How many nodes a list shows for each bound node. A list that is in order is cut by bisection."""
        token, rows, ordered = one

        def make() -> np.ndarray:
            if rows is None:
                return np.zeros(len(left[1]), np.int64)
            if ordered:
                return np.searchsorted(rows[0], left[1], "right") - np.searchsorted(rows[0], left[1], "left")
            return self.block.once(lambda: self.block.counts(rows[0]), "counts", token)[1][left[1]]

        return self.block.once(make, "sizes", left[0], token, ordered)

    def counted(self) -> Counter:
        """Matches, lists and nodes shown, over all queries."""
        out: Counter = Counter()
        for queries, left, lists in self.out:
            if lists:
                n = len(queries)
                out["matches"] += n * self.block.once(lambda x=left: int(_changes(self.block.message[x[1]]).sum()), "messages", left[0])[1]
                out["lists"] += n * len(left[1]) * len(lists)
                out["nodes"] += n * sum(self.block.once(lambda z=s: int(z[1].sum()), "sum", s[0])[1] for s in (self.sizes(left, x) for x in lists))
        return out


def cut(batches: Iterable[pa.RecordBatch], engine: Engine) -> Iterator[pa.Table]:
    """Tables of whole messages that a block may hold, from batches in the order of messages."""
    held: list[pa.Table] = []
    weights: list[np.ndarray] = []
    total = 0

    def weigh(batch) -> np.ndarray:
        coded = batch["label_path"].dictionary_encode()
        own = np.array([HELD // NODES + engine.answers(p)[1] for p in coded.dictionary.to_pylist()], np.int64)
        return own[coded.indices.to_numpy()]

    def give(last: bool) -> Iterator[pa.Table]:
        nonlocal held, weights, total
        table, weight = pa.concat_tables(held).combine_chunks(), np.concatenate(weights)
        msg = table["msg_id"].combine_chunks().to_numpy()
        edges = np.r_[np.flatnonzero(np.r_[True, msg[1:] != msg[:-1]]), len(msg)]
        before = np.r_[0, np.cumsum(weight)][edges]
        i, ends = 0, len(edges) - (1 if last else 2)  # the last message may go on
        while i < ends:
            j = max(i + 1, int(np.searchsorted(before, before[i] + 2 * HELD, "right")) - 1)
            if j >= ends and not last and before[ends] - before[i] < HELD:
                break
            j = min(j, ends)
            yield table.slice(edges[i], edges[j] - edges[i])
            i = j
        held, weights = [table.slice(edges[i])], [weight[edges[i] :]]
        total = weights[0].sum()

    for batch in batches:
        if batch.num_rows:
            held.append(pa.Table.from_batches([batch]))
            weights.append(weigh(batch))
            total += weights[-1].sum()
            if total >= HELD:
                yield from give(False)
    if held:
        yield from give(True)


def over(batches: Iterable[pa.RecordBatch], graphs: dict[str, ex.OperatorGraph], use: Callable[[str, Run], object]) -> Iterator[list]:
    """What `use` makes of the run of each graph, block by block. A block in which a graph makes too much is halved."""
    engine = Engine(graphs.values())

    def run(table: pa.Table) -> Iterator[list]:
        block = Block(table, engine)
        try:
            made = []
            for variant, plan in graphs.items():
                made.append(use(variant, Run(plan, block)))
                block.forget()
        except TooWide:
            at = int(block.starts[len(block.starts) // 2])
            del block
            yield from run(table.slice(0, at))
            yield from run(table.slice(at))
            return
        yield made

    for table in cut(batches, engine):
        yield from run(table.combine_chunks())


def looked_at(graphs: Iterable[ex.OperatorGraph]) -> set[str]:
    """Which columns the tests of some graphs look at."""
    kinds = set()
    for g in graphs:
        for o in g.operators.values():
            if isinstance(o, ex.Select):
                kinds |= {p.kind for _, p in o.preds}
            elif isinstance(o, ex.SharedSelection):
                kinds |= {s[2] for s in o.signature}
            steps = [o.steps] if isinstance(o, ex.WhereFilter) else [w for how, w in o.returns if how == "search"] if isinstance(o, ex.OuterJoin) else []
            kinds |= {t[0] for own in steps for _, _, tests in own for t in tests}
    return {c for kind, c in (("attr", "attrs"), ("text", "text")) if kind in kinds}
