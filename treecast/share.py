"""Sharing among queries: the literal shared join with selection by pairs of constants, the kernel on Spark, and plans
that grow while messages flow."""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast import blocks, model
from treecast import operators as op
from treecast.automaton import Automaton
from treecast.catalog import Catalog
from treecast.execution import Meter, OperatorGraph, run_message
from treecast.lang.subscriptions import Subscription
from treecast.tree import Tree


def shared_join(stream: DataFrame, signatures: DataFrame) -> DataFrame:
    """Binding and where streams joined once for each signature (sig_id, b_path, w_path, bound_len), all fields kept and
    the last nodes' values with them, where the stream has them. A signature without a where path has its binding
    tuples alone."""
    fits = ["own"] if "own" in stream.columns else []
    side = lambda p, *more: [F.col(c).alias(f"{p}_{c}") for c in (*more, "fields", *fits)]
    sig = signatures.select("sig_id", "b_path", "w_path", "bound_len")
    left = stream.join(sig, F.col("path_id") == F.col("b_path")).select("sig_id", "msg_id", F.expr("fields[bound_len - 1]").alias("bound"), F.col("w_path").isNull().alias("alone"), *side("b"))
    right = stream.join(sig, F.col("path_id") == F.col("w_path")).select("sig_id", "msg_id", F.expr("fields[bound_len - 1]").alias("bound"), *side("w"))
    return left.join(right.hint("shuffle_hash"), ["sig_id", "msg_id", "bound"], "left").filter("alone OR w_fields IS NOT NULL").drop("alone")


def shared_lefts(nodes: DataFrame, catalog: Catalog, stream: DataFrame) -> DataFrame:
    """left_id, msg_id, bound: selections lie above the shared joins, grouped by signature, with the pairs of constants
    in one index.

    A signature of equal tests alone is an equi-join on the values of both sides; where it has other tests too, the
    equal ones are joined and the rest is compared."""
    spark = nodes.sparkSession
    by_id = {s: k[:3] for k, s in catalog.selections.items()}
    lengths = {i: len(p) for p, i in catalog.paths.items()}
    sigs: dict[tuple, int] = {}
    kinds: dict[tuple, int] = {}  # (sig_id, tests) -> id
    rows, steps = [], {"b": set(), "w": set()}
    for left, full, bit, b_sel, w_sel in catalog.pairs():
        b_path, k, b_preds = by_id[b_sel]
        w_path, _, w_preds = by_id[w_sel] if w_sel is not None else (None, k, ())
        sig = sigs.setdefault((b_path, w_path, k), len(sigs) + 1)
        tests = tuple(("b", i, lengths[b_path] == i, p) for i, p in b_preds) + tuple(("w", i, lengths[w_path] == i, p) for i, p in w_preds)
        for side, i, last, _ in tests:
            if not last:
                steps[side].add(i)
        shape = tuple((side, i, p.kind, p.name, p.op, p.numeric) for side, i, _, p in sorted(tests, key=lambda x: x[3].op != "="))
        ordered = [p for *_, p in sorted(tests, key=lambda x: x[3].op != "=")]
        n_equal = sum(p.op == "=" for p in ordered)
        kind = kinds.setdefault((sig, shape), len(kinds) + 1)
        rows.append((kind, left, full, bit, [(p.value, p.numeric) for p in ordered[:n_equal]], [(p.value, p.numeric) for p in ordered[n_equal:]]))
    send = lambda data, schema: op._sent(spark.createDataFrame(data, schema), catalog.fits())
    signatures = send([(i, *s) for s, i in sigs.items()], "sig_id int, b_path int, w_path int, bound_len int")
    shapes = send(
        [(sig, kind, [t for t in shape if t[4] == "="], [t for t in shape if t[4] != "="]) for (sig, shape), kind in kinds.items()],
        "sig_id int, kind int, equal array<struct<side:string,step:int,kind:string,name:string,op:string,numeric:boolean>>, other array<struct<side:string,step:int,kind:string,name:string,op:string,numeric:boolean>>",
    )
    plain = lambda c: f"transform({c}, x -> IF(x.numeric, {op.AS_NUMBER.format('x.c')}, x.c)) AS {c}"
    constants = send(rows, "kind int, left_id int, full bigint, bit bigint, equal_c array<struct<c:string,numeric:boolean>>, other_c array<struct<c:string,numeric:boolean>>")
    constants = op._sent(constants.selectExpr("kind", "left_id", "full", "bit", plain("equal_c"), plain("other_c")), catalog.fits())
    joined = shared_join(stream, signatures)
    for side, own in steps.items():  # tests on earlier steps look their nodes up
        for s in sorted(own):
            held = nodes.select("msg_id", F.col("pre").alias("_node"), F.struct("attrs", "text", "pos").alias(f"{side}{s}"))
            joined = joined.withColumn("_node", F.expr(f"get({side}_fields, {s - 1})")).join(held, ["msg_id", "_node"], "left").drop("_node")
    value = lambda n: f"CASE t.kind WHEN 'attr' THEN {n}.attrs[t.name] WHEN 'text' THEN {n}.text ELSE CAST({n}.pos AS STRING) END"
    cases = [f"WHEN t.side = '{x}' AND t.step = size({x}_fields) THEN {value(f'{x}_own')}" for x in "bw"] + [f"WHEN t.side = '{x}' AND t.step = {s} THEN {value(f'{x}{s}')}" for x, own in steps.items() for s in sorted(own)]
    v = f"CASE {' '.join(cases)} END"
    v = f"IF(t.numeric, {op.AS_NUMBER.format(v)}, {v})"
    valued = joined.join(shapes, "sig_id").select("msg_id", "bound", F.col("kind"), "other", F.expr(f"transform(equal, t -> {v})").alias("equal_c"), F.expr(f"transform(other, t -> {v})").alias("other_v"))
    valued = valued.filter("forall(equal_c, x -> x IS NOT NULL) AND forall(other_v, x -> x IS NOT NULL)")
    hits = valued.join(constants, ["kind", "equal_c"])
    rows = hits.filter(f"forall(arrays_zip(other, other_v, other_c), z -> {_zipped()})")
    return op.all_conditions(rows.select("left_id", "full", "bit", "msg_id", "bound"))


def _zipped() -> str:
    """SQL that compares a value with a constant as the test in z.other says."""
    number = op._COMPARE.format(a="CAST(z.other_v AS DOUBLE)", b="CAST(z.other_c AS DOUBLE)")
    text = op._COMPARE.format(a="z.other_v", b="z.other_c")
    return f"IF(z.other.numeric, {number}, {text})".replace("CASE op", "CASE z.other.op")


def run_kernel(nodes: DataFrame, catalog: Catalog, dispatch: str = "slots") -> DataFrame:
    """Flat extracts, message by message in Python; the plan travels with the function, once for each task."""
    plan = OperatorGraph.of(catalog, dispatch)
    # Nobody counts work here, so ways to match are told apart only where an operator looks.
    machine = Automaton.build(plan.engine, plan.looked())

    def run(table: pa.Table) -> pa.Table:
        msg = table["msg_id"][0].as_py()
        rows = []
        for q, g, b, j, items in run_message(plan, Tree.of(table), machine=machine):
            rows += [(msg, q, g, b, j, i, n, None) for i, n in enumerate(items, 1)] or [(msg, q, g, b, j, None, None, None)]
        columns = list(zip(*rows, strict=True)) or [()] * 8
        types = [pa.int64(), pa.int64(), *[pa.int32()] * 5, pa.string()]
        return pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["msg_id", "query_id", "group_no", "bound_pre", "list_no", "item_no", "node_pre", "item_value"])

    return nodes.groupBy("msg_id").applyInArrow(run, model.EXTRACT)


def profile(nodes: DataFrame, catalog: Catalog, dispatch: str = "slots") -> DataFrame:
    """what (ms or work), name, value: summed over all messages. `total` among the milliseconds is the time from the
    start of matching to the last result, as the experiments count it."""
    return profile_many(nodes, {"": OperatorGraph.of(catalog, dispatch)}).drop("variant")


def profile_many(nodes: DataFrame, graphs: dict[str, OperatorGraph], timed: bool = True) -> DataFrame:
    """The same for several graphs, in one pass over the messages: variant, what, name, value. Untimed, there is work
    alone, the same as timed: what one graph has matched or searched in a message, the next need not do again."""

    def run(table: pa.Table) -> pa.Table:
        tree, rows = Tree.of(table), []
        if not timed:
            tree.known = {}
        for variant, plan in graphs.items():
            meter = Meter()
            plan.phases, plan.machine  # noqa: B018 (made once for each task, outside the time)
            began = time.perf_counter()
            found = run_message(plan, tree, meter)
            meter.ms["total"] += (time.perf_counter() - began) * 1000
            meter.work["messages"] += 1
            meter.work["matches"] += len({r[0] for r in found})
            meter.work["lists"] += len(found)
            meter.work["nodes"] += sum(len(r[4]) for r in found)
            rows += [(variant, "ms", k, float(v)) for k, v in meter.ms.items()] * timed + [(variant, "work", k, float(v)) for k, v in meter.work.items()]
        columns = list(zip(*rows, strict=True)) or [()] * 4
        return pa.table([pa.array(c, t) for c, t in zip(columns, [*[pa.string()] * 3, pa.float64()], strict=True)], names=["variant", "what", "name", "value"])

    return nodes.groupBy("msg_id").applyInArrow(run, "variant string, what string, name string, value double").groupBy("variant", "what", "name").agg(F.sum("value").alias("value"))


def count_many(nodes: DataFrame, graphs: dict[str, OperatorGraph]) -> DataFrame:
    """Matches, lists and nodes shown of several graphs: variant, what, name, value, as in profile_many. Nobody asks for
    times or work here, so each operator runs over blocks of messages."""
    columns = [*blocks.COLUMNS, *sorted(blocks.looked_at(graphs.values()))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, Counter] = {}
        for made in blocks.over(batches, graphs, lambda _, ran: ran.counted()):
            for variant, own in zip(graphs, made, strict=True):
                total.setdefault(variant, Counter()).update(own)
        rows = [(variant, "work", k, float(own[k])) for variant, own in total.items() for k in ("matches", "lists", "nodes")]
        columns = list(zip(*rows, strict=True)) or [()] * 4
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, [*[pa.string()] * 3, pa.float64()], strict=True)], names=["variant", "what", "name", "value"])

    return by_message(nodes, columns).mapInArrow(run, "variant string, what string, name string, value double").groupBy("variant", "what", "name").agg(F.sum("value").alias("value"))


def by_message(nodes: DataFrame, columns: list[str]) -> DataFrame:
    """Nodes with all of a message in one partition, behind one another in document order: a window needs both, and gets
    them from nodes bucketed by message without a shuffle."""
    return nodes.select(*columns, F.row_number().over(Window.partitionBy("msg_id").orderBy("pre")).alias("place"))


class SharedPlan:
    """A catalog and its graph of operators, which grow and shrink while messages flow; a batch takes the version that
    it starts with."""

    def __init__(self, catalog: Catalog, dispatch: str = "slots") -> None:
        self.catalog = catalog
        self.graph = OperatorGraph.of(catalog, dispatch)

    def add(self, sub: Subscription) -> tuple[int, int, int]:
        """The new query's id, and how many of its operators were there and how many are new."""
        query = self.catalog.add(sub)
        return query, *self.graph.add(self.catalog, self.catalog.plan_of[query])

    def remove(self, query_id: int) -> None:
        self.catalog.remove(query_id)
        self.graph.remove(query_id)

    @property
    def version(self) -> int:
        return self.catalog.version
