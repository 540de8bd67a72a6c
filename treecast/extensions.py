"""What goes beyond the core: nested paths, parent steps, wildcards, values, let and order by.

These run subscription by subscription; sharing them is left open. Each is a composition of the core's operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast import matching, model
from treecast import operators as op
from treecast.lang.paths import PathExpr, Step, extend
from treecast.lang.subscriptions import Subscription
from treecast.plans import show


def tuples(nodes: DataFrame, path: PathExpr) -> DataFrame:
    """The stream of a path with all its value tests and nested paths applied.

    A relative nested path is a stream of its own, from the root, that the steps up to its anchor share; it is a
    semijoin on the anchor's field. An absolute one only asks whether the message has it."""
    stream = matching.match_paths(nodes, {1: path.bare()})
    for i, p in path.preds():
        stream = op.select_tuples(stream, nodes, i, p.kind, p.name, p.op, p.value)
    for i, step in enumerate(path.steps, 1):
        for nested in step.nested:
            if nested.absolute:
                stream = stream.join(tuples(nodes, nested).select("msg_id").distinct(), "msg_id", "left_semi")
            else:
                whole = PathExpr(tuple(Step(s.axis, s.label) for s in path.steps[:i]) + nested.steps)
                anchors = tuples(nodes, whole).select("msg_id", F.col("fields")[i - 1].alias("anchor"))
                stream = stream.withColumn("anchor", F.col("fields")[i - 1]).join(anchors, ["msg_id", "anchor"], "left_semi").drop("anchor")
    return stream


def _below(nodes: DataFrame, sub: Subscription, path: PathExpr) -> DataFrame:
    """msg_id, bound, last of a path that starts from the bound node."""
    k = len(sub.binding)
    return tuples(nodes, extend(sub.binding.bare(), path)).select("msg_id", F.col("fields")[k - 1].alias("bound"), "last").distinct()


def let_lists(nodes: DataFrame, sub: Subscription, name: str, bound: DataFrame | None = None) -> DataFrame:
    """msg_id, bound and items: the nodes of a let, in order, for bound nodes that have some. The two streams meet in one
    equi-join on the value.

    bound: only these bound nodes matter (msg_id, bound), so the semijoins of where come before the join on values."""
    let = next(x for x in sub.lets if x.name == name)
    if let.value.steps:
        values = _below(nodes, sub, let.value)
    else:  # the binding path itself meets the let path: no join of its own for the values
        values = bound if bound is not None else tuples(nodes, sub.binding).select("msg_id", F.col("last").alias("bound")).distinct()
        values = values.select("msg_id", "bound", F.col("bound").alias("last"))
    if bound is not None and let.value.steps:
        values = values.join(bound.select("msg_id", "bound"), ["msg_id", "bound"], "left_semi")
    k = len(let.path)
    keyed = tuples(nodes, extend(let.path, let.key) if let.key else let.path).select("msg_id", F.col("fields")[k - 1].alias("shown"), "last")
    found = op.value_join(values, keyed, nodes).select("msg_id", "bound", F.col("shown").alias("last")).distinct()
    return op.collapse(found, ["msg_id", "bound"])


def run_extended(nodes: DataFrame, subs: dict[int, Subscription], shortcuts: bool = True) -> DataFrame:
    """Flat extracts of subscriptions with extensions.

    A let is a sub-plan right before the semijoins of where: the bound nodes, left-outer-joined with the let's nodes,
    ordered and collapsed to one row each. shortcuts: conditions don't look at lets, so their semijoins go below that
    sub-plan; and a let is only shown, so its lists come in with the outer join that makes the groups."""
    model.prepare(nodes.sparkSession)
    out = None
    for query_id, sub in sorted(subs.items()):
        k = len(sub.binding)
        bound = tuples(nodes, sub.binding).select("msg_id", F.col("fields")[k - 1].alias("bound")).distinct()
        names = [] if shortcuts else [let.name for let in sub.lets]
        for n in names:
            bound = bound.join(let_lists(nodes, sub, n).withColumnRenamed("items", f"let_{n}"), ["msg_id", "bound"], "left")
        for w in sub.where:
            bound = bound.join(_below(nodes, sub, w).select("msg_id", "bound"), ["msg_id", "bound"], "left_semi")
        bound = _ordered(nodes, sub, bound)
        key = ["msg_id", "bound", "group_no"]
        for j, r in enumerate(sub.returns, 1):
            emit = "" if r.emit.startswith("let:") else r.emit
            if r.emit.startswith("let:") and not shortcuts:
                rows = bound.select(*key, F.col(f"let_{r.emit[4:]}").alias("items"))
            else:
                if r.emit.startswith("let:"):
                    lists = let_lists(nodes, sub, r.emit[4:], bound)
                elif r.steps:
                    lists = op.collapse(_below(nodes, sub, r).distinct(), ["msg_id", "bound"])
                else:
                    lists = bound.select("msg_id", "bound", F.array("bound").alias("items"))
                rows = bound.select(*key).join(lists, ["msg_id", "bound"], "left")
            rows = rows.withColumns({"query_id": F.lit(query_id).cast("long"), "list_no": F.lit(j), "emit": F.lit(emit), "items": F.coalesce("items", F.expr("CAST(array() AS array<int>)"))})
            shown = show(rows, nodes, {emit})
            out = shown if out is None else out.unionByName(shown)
    return out if out is not None else nodes.sparkSession.createDataFrame([], model.EXTRACT)


def _ordered(nodes: DataFrame, sub: Subscription, bound: DataFrame) -> DataFrame:
    """Group numbers: in document order, or by the least value of the order-by path, those without one last."""
    value = None
    if sub.order_by is not None:
        emit = sub.order_by.emit or "text"
        shown = "attrs['%s']" % emit[5:] if emit.startswith("attr:") else {"text": "text", "position": "CAST(pos AS STRING)"}[emit]
        last = nodes.select("msg_id", F.col("pre").alias("last"), F.expr(shown).alias("value"))
        found = _below(nodes, sub, sub.order_by) if sub.order_by.steps else bound.select("msg_id", "bound", F.col("bound").alias("last"))
        value = found.join(last, ["msg_id", "last"]).groupBy("msg_id", "bound").agg(F.min("value").alias("value"))
    rows = bound.join(value, ["msg_id", "bound"], "left") if value is not None else bound.withColumn("value", F.lit(None).cast("string"))
    by = Window.partitionBy("msg_id").orderBy(F.col("value").asc_nulls_last(), "bound")
    return rows.withColumn("group_no", F.row_number().over(by)).drop("value")


def aggregate_lists(extracts: DataFrame) -> DataFrame:
    """Count, sum, least and greatest of every list; values that are no whole numbers count, but add nothing."""
    value = F.expr("try_cast(item_value AS BIGINT)")
    return extracts.groupBy("msg_id", "query_id", "group_no", "list_no").agg(F.count("node_pre").alias("n"), F.sum(value).alias("total"), F.min(value).alias("least"), F.max(value).alias("greatest"))
