"""The experiments: which knobs they turn, and what each setting costs.

A setting runs in the kernel, where all operators are the textbook ones, over every message that it is given; its
measures are milliseconds and work by operator, matches, and the operators of the plan. Sizes are those of the
experiments unless `q` scales them down."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecast import share, sources
from treecast.catalog import LEVELS, SHARES, Catalog
from treecast.execution import OperatorGraph
from treecast.grammar import ElementGraph
from treecast.lang.subscriptions import Subscription
from treecast.workload import subscriptions

#: Subscriptions of the flat and of the recursive base setting.
Q_FLAT, Q_REC = 5_000, 10_000
FLAT = {"d1": 2, "pp": 1, "rp": 2, "d2": 2, "prob": 0.2, "v": 10}
REC = FLAT | {"d1": 3}
#: What pages hold is text, so their conditions are on positions; there are few.
PAGES = REC | {"kind": "position"}
BEST = (("for_where_return", "grammar", "shared", "slots"),)
ALONE = (("for_where_return", "grammar", "per_query", "slots"),)
EVERY = tuple((how, opt, "per_query", "slots") for how in SHARES for opt in LEVELS)
GRAMMAR = tuple((how, "grammar", "per_query", "slots") for how in SHARES)


@dataclass(frozen=True)
class Setting:
    """One workload, and the ways to run it (share level, optimisation level, post-processing, dispatch)."""

    family: str
    knob: str
    value: float
    q: int
    knobs: dict = field(default_factory=dict, hash=False)
    ways: tuple[tuple[str, str, str, str], ...] = BEST
    seed: int = 42

    def subscriptions(self) -> dict[int, Subscription]:
        return dict(enumerate(subscriptions(sources.graph(self.family), self.q, seed=self.seed, **self.knobs), 1))


def settings(name: str, q: int | None = None) -> list[Setting]:
    """The settings of an experiment. q: subscriptions of the base setting, to which all others keep their ratio."""
    flat, rec = q or Q_FLAT, q or Q_REC
    grid = lambda base, full, steps: [max(1, base * s // steps[0]) if q else full * s // steps[0] for s in steps]
    both = (("outline", REC), ("page_tree", PAGES))
    made = {
        # Share and optimisation levels, on flat and on recursive messages.
        "w1": lambda: [Setting("order_feed", "q", flat, flat, FLAT, EVERY)],
        "w4": lambda: [Setting(f, "q", rec, rec, k, EVERY) for f, k in both],
        # Conditions and return paths.
        "w2": lambda: [Setting("order_feed", "pp", n, flat, FLAT | {"pp": n}, GRAMMAR) for n in (1, 2, 3)],
        "w3": lambda: [Setting("order_feed", "rp", n, flat, FLAT | {"rp": n}, GRAMMAR) for n in (1, 2, 3, 4)],
        "w6": lambda: [Setting("outline", k, n, rec, REC | {k: n}, GRAMMAR) for k in ("pp", "rp") for n in (1, 2, 3)],
        # How often a step is a descendant step.
        "w5": lambda: [Setting(f, "prob", p, rec, k | {"prob": p}, GRAMMAR) for f, k in both for p in (0.05, 0.1, 0.2, 0.4)],
        # How many subscriptions; 100 values keep them different.
        "w7": lambda: [Setting("order_feed", "q", n, n, FLAT | {"v": 100}, GRAMMAR) for n in grid(flat, Q_FLAT, (1, 2, 4, 8))],
        "w8": lambda: [Setting("outline", "q", n, n, REC | {"v": 100}, ALONE) for n in grid(rec, Q_REC, (1, 2, 3, 4, 5))],
        "w9": lambda: [Setting(f, "q", n, n, k | {"v": 100}, ALONE + BEST) for f, k in both for n in grid(rec, Q_REC, (1, 2, 4, 8))],
        "w10": lambda: [Setting("outline", "q", n, n, REC | {"v": 100}, BEST) for n in grid(rec, Q_REC, (1, 2, 3, 4, 5))],
        # How tuples get to their consumers.
        "w12": lambda: [Setting("outline", "q", rec, rec, REC | {"v": 100}, tuple(("for_where_return", "grammar", "shared", d) for d in ("slots", "copy", "lineage")))],
    }
    if name not in made:
        raise ValueError(f"unknown experiment {name}")
    return made[name]()


EXPERIMENTS = ("w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8", "w9", "w10", "w12")


def catalog(family: str, subs: dict[int, Subscription], how: str, opt: str, post: str, graph: ElementGraph | None = None) -> Catalog:
    """graph: what the plans are made for, if not the family's own."""
    out = Catalog(sources.graph(family) if graph is None else graph, how, opt, post)
    for i, s in subs.items():
        out.add(s, i)
    return out


def experiment(spark: SparkSession, sf_dir: str, name: str, q: int | None = None, messages: str | None = None, timed: bool = True) -> DataFrame:
    """experiment, family, knob, setting, share, opt, post, dispatch, what, name, value: `ms` and `work` summed over the
    messages (all, or those of a condition on msg_id), and `plan`, the operators by kind and method. Untimed, the work is matches,
    lists and nodes shown alone, and the operators run over blocks of messages."""
    passes: dict[tuple, list[Setting]] = {}
    for n, s in enumerate(settings(name, q)):
        # Timed, settings run one by one; untimed, all that read the same nodes do so in one pass.
        passes.setdefault((s.family, s.knobs["v"], n if timed else 0), []).append(s)
    out = None
    for (family, v, _), each in passes.items():
        nodes = sources.kept(spark, sf_dir, family, v)
        nodes = nodes.filter(messages) if messages else nodes
        graphs, plans = {}, []
        for s in each:
            subs = s.subscriptions()
            for way in s.ways:
                own = catalog(family, subs, *way[:3])
                variant = "/".join((s.knob, repr(float(s.value)), *way))
                graphs[variant] = OperatorGraph.of(own, way[3])
                plans += [(variant, "plan", f"{o}_{m}", float(n)) for (o, m), n in own.profile().items()] + [(variant, "plan", k, float(n)) for k, n in own.stats().items()]
        rows = (share.profile_many if timed else share.count_many)(nodes, graphs).unionByName(spark.createDataFrame(plans, "variant string, what string, name string, value double"))
        part = F.split("variant", "/")
        labels = [F.lit(name).alias("experiment"), F.lit(family).alias("family"), part[0].alias("knob"), part[1].cast("double").alias("setting")]
        rows = rows.select(*labels, *(part[i].alias(c) for i, c in enumerate(("share", "opt", "post", "dispatch"), 2)), "what", "name", "value")
        out = rows if out is None else out.unionByName(rows)
    return out


def results_only(rows: DataFrame) -> DataFrame:
    """What all ways to run a setting must agree on: matches, lists and nodes shown."""
    key = ["experiment", "family", "knob", "setting", "share", "opt", "post", "dispatch"]
    count = lambda n: F.coalesce(F.sum(F.when(F.col("name") == n, F.col("value"))), F.lit(0)).cast("long").alias(n)
    return rows.filter("what = 'work'").groupBy(*key).agg(count("matches"), count("lists"), count("nodes"))


def canonicalisation(graph: Callable[[str], ElementGraph] = sources.graph, names: tuple[str, ...] = ("order_feed", "outline", "page_tree"), q: int | None = None) -> Iterator[tuple[str, bool, int, int]]:
    """What canonical paths change: family, whether they are used, different paths, different plans. graph: the element
    graph by family that the paths are canonical for."""
    for family in names:
        seen = graph(family)
        subs = dict(enumerate(subscriptions(sources.graph(family), q or Q_FLAT, **((FLAT if family == "order_feed" else REC) | {"v": 100})), 1))
        for used in (False, True):
            own = catalog(family, subs, "for_where_return", "grammar" if used else "none", "shared", seen)
            yield family, used, own.stats()["paths"], own.unique_plans()
