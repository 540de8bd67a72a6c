"""Path matching: nodes to streams of path tuples.

A tuple follows from its last node and the levels at which its steps stand, and the levels follow from the label path.
So the automaton runs over the distinct label paths, and its answers are joined back to the nodes: one scan of the data,
no iteration. Where the element graph has no loop it lists the label paths itself, without a look at the data.
`frontier` joins level by level instead, for data with very many label paths; `kernel` walks message by message in Python.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast import model
from treecast.automaton import Automaton
from treecast.catalog import Catalog
from treecast.grammar import ElementGraph
from treecast.lang.paths import PathExpr
from treecast.tree import Tree, match

#: Label paths up to which the answers are made on the driver.
LISTED = 10_000


def label_paths(nodes: DataFrame) -> DataFrame:
    return nodes.select("label_path").distinct()


def _dictionary(nodes: DataFrame, answer: Callable[[list[str]], Iterable[tuple[int, tuple]]], graph: ElementGraph | None) -> tuple[DataFrame, int]:
    """label_path, path_id, aligns: the answers (path id, levels of its steps) for each label path, those of a path in one
    row, and how many there are. They are made once: on the driver from the graph, or by a job over the distinct label
    paths whose result is kept."""
    spark = nodes.sparkSession

    def packed(label_path: str) -> list[tuple]:
        by: dict[int, list] = {}
        for path, at in answer(label_path.split("/")):
            by.setdefault(path, []).append(at)
        return [(label_path, path, own) for path, own in by.items()]

    schema = "label_path string, path_id int, aligns array<array<int>>"
    listed = graph.label_paths(LISTED) if graph is not None else None
    if listed is not None:
        rows = [r for p in listed for r in packed("/".join(p))]
        return spark.createDataFrame(rows, schema), sum(len(r[2]) for r in rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = [pa.string(), pa.int32(), pa.list_(pa.list_(pa.int32()))]
        for batch in batches:
            for p in sorted(batch.column(0).to_pylist()):  # what label paths begin with alike is matched once
                columns = list(zip(*packed(p), strict=True)) or [()] * 3
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["label_path", "path_id", "aligns"])

    found = model.stored(label_paths(nodes).mapInArrow(run, schema), "dictionary")
    return found, found.agg(F.sum(F.size("aligns"))).first()[0] or 0


def match_paths(nodes: DataFrame, paths: Catalog | dict[int, PathExpr], mode: str = "dictionary", graph: ElementGraph | None = None, carry: bool = False, late: bool = False) -> DataFrame:
    """STREAM rows (see model.STREAM) of all given paths, or of those that a catalog gives to the engine. The dictionary of a
    catalog has 0, and null as the field, at steps that its plans don't look at, and one row for ways that differ there.

    graph: trusted to hold all label paths; a catalog of level grammar brings its own. carry: add `own`, the attributes,
    text and position of the last node, so that tests on it need no second look at the nodes. late: `aligns` and
    `ancestors` in place of fields, one row for all ways in which a path ends at a node, for readers that drop most of
    them (see unpacked and with_fields)."""
    own = paths.engine_paths() if isinstance(paths, Catalog) else paths
    if isinstance(paths, Catalog) and paths.opt == "grammar":
        graph = paths.graph
    if mode == "dictionary":
        machine = Automaton.build(own, paths.looked() if isinstance(paths, Catalog) else None)
        rows = _dictionary(nodes, machine.ends, graph)
        more = [F.expr(OWN)] if carry else []
        found = nodes.join(model.small(*rows), "label_path").select("msg_id", "path_id", F.col("pre").alias("last"), "aligns", "ancestors", *more)
        return found if late else with_fields(found)
    if mode == "frontier":
        found = _frontier(nodes, Automaton.build(own))
    elif mode == "kernel":
        found = _kernel(nodes, own)
    else:
        raise ValueError(f"unknown mode {mode}")
    return found.join(nodes.select("msg_id", F.col("pre").alias("last"), F.expr(OWN)), ["msg_id", "last"]) if carry else found


def unpacked(stream: DataFrame) -> DataFrame:
    """Late streams with a row for each tuple, whose levels are `align`."""
    return stream.withColumn("align", F.explode("aligns")).drop("aligns") if "aligns" in stream.columns else stream


def with_fields(stream: DataFrame) -> DataFrame:
    """Late streams with their fields: the ancestors at the levels of the steps."""
    if "fields" in stream.columns:
        return stream
    stream = unpacked(stream)
    order = ["msg_id", "path_id", "last", "align", "fields"]
    made = stream.withColumn("fields", F.expr("transform(align, l -> get(ancestors, l - 1))")).drop("ancestors")
    return made.select(*order, *(c for c in made.columns if c not in order))


#: What tests look at.
OWN = "named_struct('attrs', attrs, 'text', text, 'pos', pos) AS own"


def _frontier(nodes: DataFrame, machine: Automaton) -> DataFrame:
    """One join with the children and one with the transitions for each level of the deepest message."""
    spark = nodes.sparkSession
    moves = model.small(spark.createDataFrame(Automaton.tables(machine), "state int, axis string, label string, to_state int"), len(machine))
    again = model.small(spark.createDataFrame([(s,) for s in range(len(machine)) if machine.desc[s]], "state int"), len(machine))
    ends = model.small(spark.createDataFrame([(s, p) for s, own in enumerate(machine.accepts) for p in own], "state int, path_id int"), len(machine))
    depth = nodes.agg(F.max("level")).first()[0] or 0
    tree = nodes.select("msg_id", "pre", "parent", "level", "label")
    none = "CAST(array() AS array<int>)"
    live = nodes.filter("level = 1").selectExpr("msg_id", "0 AS node", "0 AS state", f"{none} AS align", f"{none} AS fields").distinct()
    out = None
    for level in range(1, depth + 1):
        below = tree.filter(F.col("level") == level).select("msg_id", F.col("parent").alias("node"), "pre", "label")
        reached = live.join(below, ["msg_id", "node"])
        step = reached.join(moves.withColumnRenamed("label", "test"), "state").filter(f"(test = label OR test = '*') AND (axis = 'desc' OR coalesce(try_element_at(align, -1), 0) = {level - 1})")
        new = step.select("msg_id", F.col("pre").alias("node"), F.col("to_state").alias("state"), F.expr(f"concat(align, array({level}))").alias("align"), F.expr("concat(fields, array(pre))").alias("fields"))
        found = new.join(ends, "state").select("msg_id", "path_id", F.col("node").alias("last"), "align", "fields")
        out = found if out is None else out.unionByName(found)
        stay = reached.join(again, "state").select("msg_id", F.col("pre").alias("node"), "state", "align", "fields")
        live = model.cut(new.unionByName(stay))  # it is read twice on every level
    return out if out is not None else spark.createDataFrame([], model.STREAM)


def _kernel(nodes: DataFrame, paths: dict[int, PathExpr]) -> DataFrame:
    """Each message by itself, in document order, with a stack of live states."""
    made: list[Automaton] = []  # once for each task

    def run(table: pa.Table) -> pa.Table:
        if not made:
            made.append(Automaton.build(paths))
        rows = [(table["msg_id"][0].as_py(), p, f[-1], a, f) for p, a, f in match(made[0], Tree.of(table))]
        columns = list(zip(*rows, strict=True)) or [()] * 5
        types = [pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int32()), pa.list_(pa.int32())]
        return pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["msg_id", "path_id", "last", "align", "fields"])

    return nodes.groupBy("msg_id").applyInArrow(run, model.STREAM)


def ordered_stream(stream: DataFrame, path_id: int | None = None) -> DataFrame:
    """The order that streams have: by last node within a message, then by the levels of the steps."""
    rows = stream if path_id is None else stream.filter(F.col("path_id") == path_id)
    return rows.sortWithinPartitions("msg_id", "path_id", "last", "align")


def stream_facts(stream: DataFrame) -> DataFrame:
    """For each path and field (from 1): tuples, different last nodes, different pairs of field and last node, and how
    often the field falls between neighbours in stream order. What a planner's claim says must hold here."""
    by = F.expr("named_struct('last', last, 'align', align)")
    fields = stream.select("msg_id", "path_id", "last", by.alias("place"), F.posexplode("fields").alias("at", "node"))
    before = F.lag("node").over(Window.partitionBy("msg_id", "path_id", "at").orderBy("place"))
    rows = fields.withColumn("falls", (F.col("node") < before).cast("long"))
    by_message = rows.groupBy("msg_id", "path_id", "at").agg(F.count("*").alias("n"), F.countDistinct("last").alias("u"), F.countDistinct("node", "last").alias("p"), F.sum(F.coalesce("falls", F.lit(0))).alias("f"))
    out = by_message.groupBy("path_id", "at").agg(F.sum("n").alias("tuples"), F.sum("u").alias("last_nodes"), F.sum("p").alias("pairs"), F.sum("f").alias("inversions"))
    return out.select("path_id", (F.col("at") + 1).alias("field"), "tuples", "last_nodes", "pairs", "inversions")


def navigate(bound: DataFrame | None, nodes: DataFrame, paths: dict[int, tuple[int, PathExpr]], mode: str = "all", graph: ElementGraph | None = None, below: bool = False, looked: dict[int, set[int]] | None = None, late: bool = False) -> DataFrame:
    """Search below bound nodes (path_id, msg_id, bound): STREAM rows whose fields before the bound one are null, and
    `own` of the last node; late: with `ancestors` in place of fields, and without bound nodes packed as in match_paths.

    paths: bound length and whole path by id; only the part after the bound step is searched. A node below knows its
    ancestors, so the search is an equi-join on the ancestor at the level where the relative path starts: of each node
    once with each level at which a search can start, whatever the number of paths. Mode `any` keeps one match for each
    bound node and path. below: bound nodes are known to end the first steps of their path, so it is searched only where
    these steps can end; without bound nodes, below all nodes where they can. looked: the steps that are looked at, by
    path; matches that differ at others alone are one."""
    machine = Automaton.build({i: PathExpr(p.steps[k:]) for i, (k, p) in paths.items()}, None if looked is None else {i: {s - k for s in looked[i] if s > k} for i, (k, _) in paths.items()})
    before = {i: (0,) * (k - 1) for i, (k, _) in paths.items()}
    bindings = Automaton.build({i: PathExpr(p.steps[:k]) for i, (k, p) in paths.items()}, {})

    def answer(labels: list[str]) -> Iterator[tuple[int, tuple]]:
        here = bindings.place()
        for start, label in enumerate(labels[:-1], 1):
            here = bindings.below(here, label, start)
            fit = {p for p, _ in here.found}
            if fit or not below:  # what follows alike below two starts is matched once
                for p, at in machine.ends(labels[start:]):
                    if not below or p in fit:
                        yield p, (*before[p], start, *(x and x + start for x in at))

    rows, n_rows = _dictionary(nodes, answer, graph)
    if bound is None:
        found = nodes.join(model.small(rows, n_rows), "label_path")
        if not late or mode != "all":
            found = unpacked(found).withColumn("bound", F.expr("ancestors[filter(align, x -> x > 0)[0] - 1]"))
    else:
        kept = model.stored(rows.select("label_path").distinct().withColumn("place", F.monotonically_increasing_id()), "places")
        n = kept.count()
        places, rows = model.small(kept, n), unpacked(rows.join(model.small(kept, n), "label_path").drop("label_path"))
        rows = rows.withColumn("anchor", F.expr("filter(align, x -> x > 0)[0]"))  # the first level is that of the bound step
        anchors = rows.groupBy("place").agg(F.collect_set("anchor").alias("anchors"))
        starts = model.small(places.join(anchors, "place"), n)
        reached = nodes.join(starts, "label_path").select("msg_id", "pre", "ancestors", "attrs", "text", "pos", "place", F.explode("anchors").alias("anchor"))
        met = reached.withColumn("bound", F.expr("ancestors[anchor - 1]")).join(bound.select("msg_id", "path_id", "bound").distinct(), ["msg_id", "bound"])
        found = met.join(model.small(rows, n_rows), ["place", "anchor", "path_id"])
    if mode != "all":
        found = found.dropDuplicates(["msg_id", "path_id", "bound"])
    found = found.select("msg_id", "path_id", F.col("pre").alias("last"), "aligns" if "aligns" in found.columns else "align", "ancestors", F.expr(OWN))
    return found if late else with_fields(found)
