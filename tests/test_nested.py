"""Labels nested deep within themselves, as in pages whose tags are never closed: work grows with the depth, not with its powers."""

from pyspark.sql import functions as F

from treecast import matching
from treecast.automaton import Automaton
from treecast.lang.paths import parse_path
from treecast.sources import markup

PATHS = {1: parse_path("//p//p"), 2: parse_path("//p//p//b"), 3: parse_path("//p/b/p")}


def test_last_steps_are_not_carried_down():
    machine = Automaton.build(PATHS, {1: {1, 2}, 2: {1}, 3: {1, 3}})
    here = machine.place()
    for level in range(1, 61):
        here = machine.below(here, "p", level)
    assert len(here.live) <= 4 * 60
    assert [at for path, at in here.found if path == 1] == [(level, 60) for level in range(1, 60)]


def test_label_paths_that_begin_alike_are_matched_once(monkeypatch):
    moved = []
    monkeypatch.setattr(Automaton, "_moved", lambda self, *a, own=Automaton._moved: moved.append(1) or own(self, *a))
    machine, labels = Automaton.build(PATHS, {1: {1, 2}, 2: {1}, 3: {1, 3}}), ["p", "b"] * 20
    ends = {n: machine.ends(labels[:n]) for n in range(1, 41)}
    assert len(moved) == 40
    assert all(sorted(found) == machine.run(labels[:n]) for n, found in ends.items())


def test_places_that_a_deep_label_path_needs_are_not_forgotten(monkeypatch):
    monkeypatch.setattr(Automaton, "HELD", 10)
    moved = []
    monkeypatch.setattr(Automaton, "_moved", lambda self, *a, own=Automaton._moved: moved.append(1) or own(self, *a))
    machine, labels = Automaton.build(PATHS, {1: {1, 2}, 2: {1}, 3: {1, 3}}), ["p", "b"] * 20
    for n in range(1, 41):
        machine.ends(labels[:n])
    assert len(moved) == 40


def test_paths_looked_at_at_different_steps_share_no_states():
    machine = Automaton.build({1: parse_path("//p//p//p//b"), 2: parse_path("//p//p//p//i")}, {1: {1}, 2: {2}})
    here = machine.place()
    for level in range(1, 61):
        here = machine.below(here, "p", level)
    assert len(here.live) <= 8 * 60


def test_ways_to_match_are_packed_until_they_are_read(spark):
    pages = spark.createDataFrame([(1, "<p><b>" * 12), (2, "<p>a</p><p>b")], "id long, html string")
    nodes = markup.html_to_nodes(pages, "html", "id")
    late = matching.match_paths(nodes, PATHS, late=True)
    assert late.groupBy("msg_id", "path_id", "last").count().filter("count > 1").isEmpty()
    rows = lambda df: sorted(map(tuple, df.select("msg_id", "path_id", "last", "align", "fields").collect()))
    assert rows(matching.with_fields(late)) == rows(matching.match_paths(nodes, PATHS, "kernel"))
    assert matching.unpacked(late).count() == late.agg(F.sum(F.size("aligns"))).first()[0] == 66 + 286 + 11
