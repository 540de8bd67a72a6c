"""Graphs over blocks of messages give what they give message by message."""

import itertools

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from treecast import blocks, plans, queries, share
from treecast.automaton import Automaton
from treecast.catalog import LEVELS, SHARES, Catalog
from treecast.execution import OperatorGraph, run_message
from treecast.grammar import ElementGraph
from treecast.lang.subscriptions import parse_subscription
from treecast.sources.levels import number_nodes
from treecast.tree import Tree
from treecast.workload import experiments

GRAPH = ElementGraph([("book", "section"), ("section", "section"), ("section", "figure"), ("section", "title"), ("figure", "title"), ("figure", "image")], ["book"])
KEYS = [("0", "book"), ("0.1", "section"), ("0.1.1", "title"), ("0.1.2", "section"), ("0.1.2.1", "figure"), ("0.1.2.1.1", "title"), ("0.1.2.2", "section"), ("0.1.2.2.1", "title"), ("0.2", "section"), ("0.2.1", "figure"), ("0.2.1.1", "image")]
TEXTS = [
    "<r>{ for $s in //section where $s//title = 1 return <a>{ $s//title }</a><b>{ $s/figure }</b> }</r>",
    "<r>{ for $s in //section where $s//title = 1 return <a>{ $s//title }</a><b>{ $s/figure }</b> }</r>",
    "<r>{ for $s in //section/figure return <a>{ $s/image }</a> }</r>",
    '<r>{ for $f in document("doc.xml")//section[@id <= 2]//figure where $f/title < 2 return <a>{ $f/title }</a><b>{ $f/image }</b> }</r>',
    "<r>{ for $s in //section[@id = 2] where $s//title > 0 and $s/section[2]/figure/title != 9 and $s/title >= 0 return <a>{ $s//title }</a> }</r>",
    "<r>{ for $s in //section where $s//section//title >= 0 return <a>{ $s//section//title }</a><b>{ $s/section/title }</b> }</r>",
    '<r>{ for $s in //section where $s/title = "x" return <a>{ $s/title }</a> }</r>',
    "<r>{ for $s in //section[2] return <a>{ $s//image }</a> }</r>",
    "<r>{ for $s in //none return <a>{ $s/title }</a> }</r>",
]


@pytest.fixture(scope="module")
def nodes(spark):
    text = lambda m, i: (None, "x", "", *"01234")[(m * 7 + i * 3) % 8]
    rows = [(m, key, label, {} if i % 4 == 3 else {"id": key[-1], "other": "2"}, text(m, i)) for m in range(9) for i, (key, label) in enumerate(KEYS[: len(KEYS) - m % 4])]
    return number_nodes(spark.createDataFrame(rows, "msg_id long, key string, label string, attrs map<string,string>, text string"), 9).persist()


@pytest.fixture(scope="module")
def graphs():
    out = {}
    for how, opt, post, dispatch in itertools.product(SHARES, LEVELS, ("shared", "per_query"), ("slots", "copy", "lineage")):
        own = Catalog(GRAPH, how, opt, post)
        for t in TEXTS:
            own.add(parse_subscription(t))
        out["/".join((how, opt, post, dispatch))] = OperatorGraph.of(own, dispatch)
    return out


@pytest.mark.parametrize(("held", "joined", "kept", "rows"), [(blocks.HELD, blocks.JOINED, blocks.KEPT, 100), (1, blocks.JOINED, 0, 3), (blocks.HELD, 4, 0, 7)])
def test_blocks_count_what_messages_give(nodes, graphs, monkeypatch, held, joined, kept, rows):
    for name, value in (("HELD", held), ("JOINED", joined), ("KEPT", kept)):
        monkeypatch.setattr(blocks, name, value)
    table = nodes.orderBy("msg_id", "pre").toArrow()
    wanted = {v: {"matches": 0, "lists": 0, "nodes": 0} for v in graphs}
    for m in range(9):
        tree = Tree.of(table.filter(pa.compute.equal(table["msg_id"], m)))
        for v, plan in graphs.items():
            found = run_message(plan, tree)
            for k, n in (("matches", len({r[0] for r in found})), ("lists", len(found)), ("nodes", sum(len(r[4]) for r in found))):
                wanted[v][k] += n
    got = {v: {"matches": 0, "lists": 0, "nodes": 0} for v in graphs}
    for made in blocks.over(table.to_batches(rows), graphs, lambda _, ran: ran.counted()):
        for v, own in zip(graphs, made, strict=True):
            for k in got[v]:
                got[v][k] += own[k]
    assert got == wanted
    assert len({tuple(x.items()) for x in wanted.values()}) == 1 and all(next(iter(wanted.values())).values())


def test_untimed_experiments_run_over_blocks(spark, monkeypatch):
    """One pass over the nodes for all settings, none of it message by message."""
    passes = []
    monkeypatch.setattr(share, "profile_many", None)
    monkeypatch.setattr(share, "count_many", lambda n, g, f=share.count_many: passes.append(len(g)) or f(n, g))
    rows = experiments.results_only(experiments.experiment(spark, "/root/testdata/sf0.001", "w3", 10, "msg_id < 20", timed=False)).collect()
    assert passes == [12] and len(rows) == 12
    assert len({(r.setting, r.matches, r.lists, r.nodes) for r in rows}) == 4 and all(r.matches for r in rows)


def test_plans_are_made_for_what_messages_show(spark, tmp_path, monkeypatch):
    """Documents of few lines show no section below a section, pages without marks no b: plans and canonical paths differ."""
    monkeypatch.setattr(experiments, "Q_FLAT", 60)
    monkeypatch.setattr(experiments, "Q_REC", 60)
    whole = "/root/testdata/sf0.001"
    for t in ("orders", "lineitem", "customer", "part", "supplier", "labels"):
        (tmp_path / f"{t}.parquet").symlink_to(f"{whole}/{t}.parquet")
    spark.read.parquet(f"{whole}/documents.parquet").withColumn("text", F.lit("one\ntwo\nthree")).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{whole}/pages.parquet").withColumn("html", F.lit("<html><body><article><h1>a</h1><p>b</p></article></body></html>")).write.parquet(f"{tmp_path}/pages.parquet")
    profile, canonical = queries._plan_profile, queries._canonicalisation
    for query, of in ((profile, lambda r: r.family == "outline" and r.opt == "grammar"), (canonical, lambda r: r.family != "order_feed" and r.canonical)):
        a, b = ({tuple(r): of(r) for r in query(spark, d).collect()} for d in (whole, str(tmp_path)))
        assert {of for r, of in (*a.items(), *b.items()) if (r in a) != (r in b)} == {True}
    declared = list(experiments.canonicalisation())
    assert sorted(map(tuple, canonical(spark, whole).collect())) == sorted(declared)


def test_label_paths_begin_alike_once():
    """A chain of labels is matched a label at a time, not from its root for each of its nodes."""
    own = Catalog(GRAPH)
    own.add(parse_subscription(TEXTS[5]))
    engine, calls = blocks.Engine([OperatorGraph.of(own)]), []
    below = engine.machine.below
    engine.machine.below = lambda place, label, level: (label not in place.next and calls.append(level)) or below(place, label, level)
    labels = ["book", *["section"] * 20, "title"]
    for n in range(1, len(labels) + 1):
        by, size = engine.answers("/".join(labels[:n]))
        wanted = engine.machine.run(labels[:n])
        assert sorted((p, tuple(row)) for p, rows in by.items() for row in rows.tolist()) == wanted and size == sum(len(a) for _, a in wanted)
    assert calls == list(range(1, len(labels) + 1))


def test_ways_to_match_differ_where_somebody_looks_alone(graphs):
    """Below 120 nested sections a path of three descendant steps has 7,140 ways to end at the last; its bound node has 118."""
    own = Catalog(GRAPH)
    own.add(parse_subscription("<r>{ for $s in //section where $s//section//section = 1 return <a>{ $s//section//section }</a> }</r>"))
    engine = blocks.Engine([OperatorGraph.of(own)])
    deep = {len(rows) for rows in engine.answers("/".join(["book", *["section"] * 120]))[0].values()}
    assert deep == {1, 118}
    labels = ["book", *["section"] * 6, "title"]
    chain = Tree(list(range(1, 9)), [8] * 8, list(range(1, 9)), list(range(8)), labels, [1] * 8, [{"id": str(i % 3)} for i in range(8)], [str(i % 3) for i in range(8)])
    for plan in graphs.values():
        assert run_message(plan, chain, machine=Automaton.build(plan.engine, plan.looked())) == run_message(plan, chain)


def test_queries_with_one_binding_look_it_up_once(nodes, monkeypatch):
    for how in ("for", "for_where"):
        own, wanted = Catalog(GRAPH, how, "query", "per_query"), []
        for t in TEXTS[:2]:
            own.add(parse_subscription(t))
        with monkeypatch.context() as m:
            m.setattr(plans, "_hits", lambda n, c, s, w, f=plans._hits, to=wanted: to.append(len(w)) or f(n, c, s, w))
            got = sorted(map(tuple, plans.run(nodes, own).collect()), key=repr)
        assert wanted == [1, 2]
        assert got == sorted(map(tuple, share.run_kernel(nodes, own).collect()), key=repr) and got
