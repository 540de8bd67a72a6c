"""Subscriptions as rows of tables.

A path is known by its structure; value tests are kept apart. A selection is a path with the tests on its steps; in
shared post-processing equal selections, and equal pairs of left side and return list, have one id for all queries.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from treecast import claims, rewrite
from treecast.automaton import Automaton
from treecast.grammar import ElementGraph
from treecast.lang.paths import PathExpr, extend
from treecast.lang.subscriptions import Subscription
from treecast.model import BROADCAST_ROWS, small

SHARES, LEVELS = ("for", "for_where", "for_where_return"), ("none", "query", "grammar")


@dataclass(frozen=True)
class SubscriptionPlan:
    """What the planner decided for one query."""

    query_id: int
    binding: int  # selection
    bound_len: int
    where: tuple[int, ...]  # selections, of paths from the root
    returns: tuple[tuple[int, str], ...]  # (path id, what is shown), of paths from the root
    dedupe_binding: bool
    merge: bool
    dedupe_returns: tuple[bool, ...]
    scan_returns: bool


@dataclass
class Catalog:
    graph: ElementGraph | None = None
    share: str = "for_where_return"
    opt: str = "none"
    post: str = "shared"
    paths: dict[PathExpr, int] = field(default_factory=dict)
    selections: dict[tuple, int] = field(default_factory=dict)
    subs: dict[int, Subscription] = field(default_factory=dict)
    plan_of: dict[int, SubscriptionPlan] = field(default_factory=dict)
    version: int = 0

    def __post_init__(self) -> None:
        if self.share not in SHARES or self.opt not in LEVELS or self.post not in ("shared", "per_query"):
            raise ValueError("unknown share level, optimisation level or post mode")
        if self.opt == "grammar" and self.graph is None:
            raise ValueError("level grammar needs an element graph")

    def path_id(self, path: PathExpr) -> int:
        return self.paths.setdefault(path.bare(), len(self.paths) + 1)

    def selection(self, path: PathExpr, bound_len: int, query: int) -> int:
        """The id of a path with its value tests. Unshared, every query has its own."""
        key = (self.path_id(path), bound_len, tuple(path.preds()), None if self.post == "shared" else query)
        return self.selections.setdefault(key, len(self.selections) + 1)

    def add(self, sub: Subscription, query_id: int | None = None) -> int:
        """Register a subscription; returns its id. Grammar-level plans canonicalise the paths first."""
        query_id = max(self.subs, default=0) + 1 if query_id is None else query_id
        self.subs[query_id] = sub
        _, own = rewrite.canonical_query(sub, self.graph if self.opt == "grammar" else None)
        k = len(own.binding)
        where = tuple(extend(own.binding.bare(), w) for w in own.where)
        returns = tuple(extend(own.binding.bare(), r) for r in own.returns)
        graph = self.graph if self.opt == "grammar" else None
        every = [own.binding, *where, *returns]
        merge = self.opt != "none" and all(claims.ordered_on(p, k, graph) for p in every)
        unique = lambda p: self.opt != "none" and claims.unique_pair(p, k, graph)
        self.plan_of[query_id] = SubscriptionPlan(
            query_id,
            self.selection(own.binding, k, query_id),
            k,
            tuple(self.selection(w, k, query_id) for w in where),
            tuple((self.path_id(r), r.emit) for r in returns),
            not (self.opt != "none" and claims.unique_last(own.binding, graph)),
            merge,
            tuple(not unique(r) for r in returns),
            merge,
        )
        self.version += 1
        return query_id

    def remove(self, query_id: int) -> None:
        """Forget a subscription; paths and selections that nobody uses any more go too."""
        del self.subs[query_id], self.plan_of[query_id]
        plans = self.plan_of.values()
        used = {s for p in plans for s in (p.binding, *p.where)}
        self.selections = {k: s for k, s in self.selections.items() if s in used}
        kept = {k[0] for k in self.selections} | {r for p in plans for r, _ in p.returns}
        self.paths = {p: i for p, i in self.paths.items() if i in kept}
        self.version += 1

    def plans(self) -> list[SubscriptionPlan]:
        return [self.plan_of[q] for q in sorted(self.plan_of)]

    def engine_paths(self) -> dict[int, PathExpr]:
        """What the share level gives to the matching engine."""
        plans = self.plans()
        by_id = {i: p for p, i in self.paths.items()}
        path_of = {s: k[0] for k, s in self.selections.items()}
        wanted = {path_of[p.binding] for p in plans}
        if self.share != "for":
            wanted |= {path_of[s] for p in plans for s in p.where}
        if self.share == "for_where_return":
            wanted |= {r for p in plans for r, _ in p.returns}
        return {i: by_id[i] for i in sorted(wanted)}

    def looked(self) -> dict[int, set[int]]:
        """By path: the steps of its tuples that plans look at, the last one aside: bound nodes and what is tested."""
        out: dict[int, set[int]] = {}
        for path, k, preds, _ in self.selections:
            out.setdefault(path, set()).update({k}, (i for i, _ in preds))
        for p in self.plans():
            for r, _ in p.returns:
                out.setdefault(r, set()).add(p.bound_len)
        return out

    def automaton(self) -> Automaton:
        return Automaton.build(self.engine_paths())

    def left_key(self, plan: SubscriptionPlan) -> tuple:
        return plan.binding, tuple(sorted(set(plan.where))), None if self.post == "shared" else plan.query_id

    def unique_plans(self) -> int:
        """Queries that differ in neither left side nor set of return paths share one plan."""
        return len({(self.left_key(p), tuple(sorted(set(p.returns)))) for p in self.plans()})

    def stats(self) -> dict[str, int]:
        return {"queries": len(self.subs), "paths": len(self.engine_paths()), "selections": len(self.selections), "unique_plans": self.unique_plans(), "states": len(self.automaton())}

    def profile(self) -> dict[tuple[str, str], int]:
        """Operators over all plans, by kind and method."""
        out: Counter[tuple[str, str]] = Counter({(op, m): 0 for op in ("semijoin", "outer_join") for m in ("hash", "merge")} | {("dedupe", "all"): 0})
        for p in self.plans():
            method = "merge" if p.merge else "hash"
            out["semijoin", method] += len(p.where)
            out["outer_join", method] += 1
            out["dedupe", "all"] += p.dedupe_binding + sum(p.dedupe_returns)
        return dict(out)

    def fits(self) -> bool:
        """Whether the tables, and what is made of them row by row, are small enough to be broadcast."""
        plans = self.plans()
        return max(sum(len(p.returns) for p in plans), sum(len(p.where) + 1 for p in plans), sum(len(k[2]) for k in self.selections)) <= BROADCAST_ROWS

    def left_sides(self) -> dict[tuple, int]:
        """Ids of the left sides (binding and where selections) that the queries have between them."""
        lefts: dict[tuple, int] = {}
        for p in self.plans():
            lefts.setdefault(self.left_key(p), len(lefts) + 1)
        return lefts

    def conditions(self) -> list[tuple[int, int, int, int]]:
        """left_id, all bits, bit, sel_id of what a bound node must meet. A where path goes on from its binding path,
        so a binding without tests of its own is no condition besides a where path."""
        tested = {s: bool(k[2]) for k, s in self.selections.items()}
        out = []
        for (binding, where, _), left in self.left_sides().items():
            sels = [binding] * (tested[binding] or not where) + list(where)
            out += [(left, (1 << len(sels)) - 1, 1 << n, s) for n, s in enumerate(sels)]
        return out

    def pairs(self) -> list[tuple]:
        """left_id, all bits, bit, and the two selections (where: None if there is none) of each shared join."""
        out = []
        for (binding, where, _), left in self.left_sides().items():
            sels = list(where) or [None]
            out += [(left, (1 << len(sels)) - 1, 1 << n, binding, s) for n, s in enumerate(sels)]
        return out

    def tables(self, spark: SparkSession) -> dict[str, DataFrame]:
        """The catalog as DataFrames, hinted for broadcast within the bound of their size."""
        plans = self.plans()
        lefts = self.left_sides()
        left_of = {p.query_id: lefts[self.left_key(p)] for p in plans}
        one = {left_of[p.query_id]: p for p in plans}
        groups: dict[tuple[int, int], bool] = {}
        for p in plans:
            for (r, _), d in zip(p.returns, p.dedupe_returns, strict=True):
                groups[r, p.bound_len] = groups.get((r, p.bound_len), False) or d
        made = {
            "queries": ("query_id bigint, left_id int", [(p.query_id, left_of[p.query_id]) for p in plans]),
            "lefts": ("left_id int, sel_id int, bound_len int, n_where int, dedupe boolean, merge boolean", [(i, p.binding, p.bound_len, len(set(p.where)), p.dedupe_binding, p.merge) for i, p in sorted(one.items())]),
            "left_where": ("left_id int, ord int, sel_id int", [(i, n, s) for i, p in sorted(one.items()) for n, s in enumerate(sorted(set(p.where)), 1)]),
            "conditions": ("left_id int, full bigint, bit bigint, sel_id int", self.conditions() if self.widest() < 63 else []),
            "returns": ("query_id bigint, left_id int, list_no int, path_id int, bound_len int, emit string", [(p.query_id, left_of[p.query_id], n, r, p.bound_len, e) for p in plans for n, (r, e) in enumerate(p.returns, 1)]),
            "groups": ("path_id int, bound_len int, dedupe boolean", sorted((*k, d) for k, d in groups.items())),
        }
        return {name: small(spark.createDataFrame(rows, schema), len(rows)) for name, (schema, rows) in made.items()}

    def selection_index(self, spark: SparkSession, wanted: set[int]) -> tuple[DataFrame, DataFrame, set[int], bool]:
        """What op.indexed_selection takes for the given selections: signatures (path_id, sig_id, step, kind, name, op,
        numeric), the index (sig_id, op, numeric, key, cs), the tested steps but the last, and whether a selection has
        several predicates."""
        lengths = {i: len(p) for p, i in self.paths.items()}
        sigs: dict[tuple, int] = {}
        index: dict[tuple, list[tuple]] = {}
        steps, many = set(), False
        for (path, k, preds, _), sel in self.selections.items():
            if sel not in wanted:
                continue
            many |= len(preds) > 1
            for n, (step, p) in enumerate(preds) if preds else ((0, (lengths[path], None)),):
                if step != lengths[path]:
                    steps.add(step)
                shape = (path, step, p.kind, p.name, p.op, p.numeric) if p else (path, step, "text", "", "any", False)
                sig = sigs.setdefault(shape, len(sigs) + 1)
                entry = (float(p.value) if p and p.numeric else None, p.value if p and not p.numeric else None, sel, k, max(1, len(preds)), n)
                index.setdefault((sig, shape[4], shape[5], p.value if p and p.op == "=" else ""), []).append(entry)
        rows = [(sig, op, numeric, key, sorted(own, key=lambda e: (e[0] if numeric else e[1] or "", e[2], e[5]))) for (sig, op, numeric, key), own in index.items()]
        return (
            small(spark.createDataFrame([(shape[0], sig, *shape[1:]) for shape, sig in sigs.items()], "path_id int, sig_id int, step int, kind string, name string, op string, numeric boolean"), len(sigs)),
            small(spark.createDataFrame(rows, "sig_id int, op string, numeric boolean, key string, cs array<struct<x:double,s:string,sel_id:int,bound_len:int,n_preds:int,pred_no:int>>"), len(rows)),
            steps,
            many,
        )

    def widest(self) -> int:
        """The most conditions that a left side has."""
        return max((len(where) + 1 for _, where, _ in self.left_sides()), default=0)

