"""Post-processing operators over streams: all are set-at-a-time and stay within the partition of a message."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.lang.paths import Pred

_HINT = {"merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}
#: A node's value for a test; v as number where the constant is one, else as string. A failed cast is no match.
_VALUE = "CASE kind WHEN 'attr' THEN {n}.attrs[name] WHEN 'text' THEN {n}.text ELSE CAST({n}.pos AS STRING) END"
_COMPARE = "CASE op WHEN '=' THEN {a} = {b} WHEN '!=' THEN {a} <> {b} WHEN '<' THEN {a} < {b} WHEN '<=' THEN {a} <= {b} WHEN '>' THEN {a} > {b} ELSE {a} >= {b} END"
PREDICATE = f"IF(numeric, {_COMPARE.format(a='try_cast(v AS DOUBLE)', b='try_cast(constant AS DOUBLE)')}, {_COMPARE.format(a='v', b='constant')})"
#: A number as text, so that equal numbers meet whatever way they are written.
AS_NUMBER = "CAST(try_cast({} AS DOUBLE) + 0D AS STRING)"
_OWN = "named_struct('attrs', attrs, 'text', text, 'pos', pos)"


def with_nodes(stream: DataFrame, nodes: DataFrame, steps: set[int]) -> tuple[DataFrame, str]:
    """The stream with what tests on its steps look at, and SQL for the value of (step, kind, name).

    The last node's part may come with the stream as `own`; only tests on earlier steps (`steps`) need a join."""
    if "own" not in stream.columns:
        last = nodes.select("msg_id", F.col("pre").alias("last"), F.expr(_OWN).alias("own"))
        stream = stream.join(last, ["msg_id", "last"])
    late = "fields" not in stream.columns
    cases = [f"WHEN step = size({'aligns[0]' if 'aligns' in stream.columns else 'align' if late else 'fields'}) THEN {_VALUE.format(n='own')}"]
    for s in sorted(steps):
        held = nodes.select("msg_id", F.col("pre").alias(f"node{s}"), F.expr(_OWN).alias(f"at{s}"))
        stream = stream.withColumn(f"node{s}", F.expr(f"get(ancestors, get(align, {s - 1}) - 1)" if late else f"get(fields, {s - 1})")).join(held, ["msg_id", f"node{s}"], "left").drop(f"node{s}")
        cases.append(f"WHEN step = {s} THEN {_VALUE.format(n=f'at{s}')}")
    return stream, f"CASE {' '.join(cases)} END"


def indexed_selection(stream: DataFrame, nodes: DataFrame, signatures: DataFrame, index: DataFrame, steps: set[int], many: bool = True, fits: bool = True) -> DataFrame:
    """sel_id, bound_len and the tuple for every selection that a tuple passes.

    Predicates are grouped by signature (path, step, what is compared, operator); signatures and index are made by the
    catalog. A tuple's value is looked up once for a signature. Equal constants are found by an equi-join on the value;
    the constants of a range signature lie sorted in one array, of which bisection leaves the part that matches. Paths
    without predicates have a signature that lets everything pass. So one join serves all kinds of selections.

    steps: the steps but the last that are tested; many: whether a selection has several predicates, all of which must
    hit; a packed stream (see matching.match_paths) is tested as it is where only last steps are tested; fits: whether
    the catalog is small enough for its tables, and what is made of them, to be broadcast."""
    if steps and "aligns" in stream.columns:  # ways to match differ in the nodes that are tested
        stream = stream.withColumn("align", F.explode("aligns")).drop("aligns")
    packed = "aligns" in stream.columns
    tuples = ["msg_id", "path_id", "last", *(["fields"] if "fields" in stream.columns else ["aligns" if packed else "align", "ancestors"])]
    columns = ["sel_id", "bound_len", *tuples]
    held, value = with_nodes(stream, nodes, steps)
    looked = held.join(_sent(signatures, fits), "path_id").withColumn("v", F.expr(f"IF(op = 'any', '', {value})"))
    looked = looked.withColumn("vx", F.expr("IF(numeric, try_cast(v AS DOUBLE) + 0D, NULL)")).filter("v IS NOT NULL AND (NOT numeric OR vx IS NOT NULL)")
    looked = looked.select(*tuples, "sig_id", "op", "numeric", "v", "vx", F.expr("CASE WHEN op <> '=' THEN '' WHEN numeric THEN CAST(vx AS STRING) ELSE v END").alias("key"))
    keyed = index.withColumn("key", F.expr(f"IF(op = '=' AND numeric, {AS_NUMBER.format('key')}, key)")).select("sig_id", "key", "cs")
    hits = looked.join(_sent(keyed, fits), ["sig_id", "key"]).select(*tuples, F.explode(F.expr(RANGE_HITS)).alias("c"))
    hits = hits.select("c.sel_id", "c.bound_len", "c.n_preds", *tuples)
    if many:
        hits = hits.groupBy("n_preds", *columns).agg(F.count("*").alias("n")).filter("n >= n_preds")
    hits = hits.select(*columns)
    return hits.withColumn("align", F.explode("aligns")).drop("aligns") if packed else hits


def _sent(df: DataFrame, fits: bool) -> DataFrame:
    return F.broadcast(df) if fits else df


def _place(below: str) -> str:
    """SQL for the place (from 0) of the first constant that is not below v, by bisection."""
    middle = "get(cs, CAST((x.a + x.b) div 2 AS INT))"
    test = f"IF(numeric, {middle}.x {below} vx, {middle}.s {below} v)"
    return (
        "aggregate(sequence(1, 1 + CAST(ceil(log2(size(cs) + 1)) AS INT)), named_struct('a', 0L, 'b', CAST(size(cs) AS BIGINT)), (x, i) -> IF(x.a >= x.b, x,"
        f" IF({test}, named_struct('a', (x.a + x.b) div 2 + 1, 'b', x.b), named_struct('a', x.a, 'b', (x.a + x.b) div 2))), x -> CAST(x.a AS INT))"
    )


#: The entries of an index row that a value matches.
RANGE_HITS = (
    f"CASE op WHEN '<' THEN slice(cs, {_place('<=')} + 1, size(cs)) WHEN '<=' THEN slice(cs, {_place('<')} + 1, size(cs)) WHEN '>' THEN slice(cs, 1, {_place('<')})"
    f" WHEN '>=' THEN slice(cs, 1, {_place('<=')}) WHEN '!=' THEN concat(slice(cs, 1, {_place('<')}), slice(cs, {_place('<=')} + 1, size(cs))) ELSE cs END"
)


def select_tuples(stream: DataFrame, nodes: DataFrame, step: int, kind: str, name: str, op: str, constant: str) -> DataFrame:
    """The tuples whose node at a step (from 1) passes one test."""
    numeric = Pred(kind, name, op, constant).numeric
    values = nodes.select("msg_id", F.col("pre").alias("node"), F.expr(_OWN).alias("own"))
    test = {"kind": kind, "name": name, "op": op, "constant": constant}
    rows = stream.withColumn("node", F.col("fields")[step - 1]).drop("own").join(values, ["msg_id", "node"]).withColumns({k: F.lit(x) for k, x in test.items()} | {"numeric": F.lit(numeric)})
    return rows.withColumn("v", F.expr(_VALUE.format(n="own"))).filter(PREDICATE).select(*[c for c in stream.columns if c != "own"])


def predicate_expr(pred, node: str) -> F.Column:
    """One value test on a struct column (attrs, text, pos) as a Column; null-safe: a missing value never passes."""
    value = {"attr": f"{node}.attrs['{pred.name}']", "text": f"{node}.text", "position": f"CAST({node}.pos AS STRING)"}[pred.kind]
    op = {"!=": "<>"}.get(pred.op, pred.op)
    test = f"try_cast({value} AS DOUBLE) {op} {float(pred.value)!r}D" if pred.numeric else f"{value} {op} '{pred.value.replace(chr(39), chr(92) + chr(39))}'"
    return F.expr(f"coalesce({test}, false)")


def select_fields(stream: DataFrame, levels: list[int]) -> DataFrame:
    """Projection: the stream with some of its fields only (numbers from 1)."""
    return stream.select("msg_id", "path_id", "last", F.expr(f"transform(array({', '.join(map(str, levels))}), i -> fields[i - 1])").alias("fields"))


def dedupe(df: DataFrame, key: list[str], method: str = "hash") -> DataFrame:
    """One row for each key: `hash` keeps a set, `scan` compares neighbours in key order, `none` trusts the planner."""
    if method == "none":
        return df
    if method == "hash":
        return df.dropDuplicates(key)
    by = Window.partitionBy(*key[:-1]).orderBy(key[-1])
    return df.withColumn("_before", F.lag(key[-1]).over(by)).filter(f"_before IS NULL OR _before <> {key[-1]}").drop("_before")


def join_on_bound(left: DataFrame, right: DataFrame, how: str = "inner", method: str = "hash", key: tuple[str, ...] = ("msg_id", "bound")) -> DataFrame:
    """Any join of two streams on the bound node, by `hash`, `merge` or `broadcast`."""
    return left.join(right.hint(_HINT[method]), list(key), how)


def semi_join(left: DataFrame, right: DataFrame, key: list[str], method: str = "hash") -> DataFrame:
    """Left rows with a partner; multiplicity on the right is ignored, so the right needs no dedupe."""
    return left.join(right.hint(_HINT[method]), key, "left_semi")


def semi_chain(left: DataFrame, where: DataFrame, least: int, most: int, method: str = "hash", done: int = 0) -> DataFrame:
    """A left-deep chain. left: left_id, n_where, msg_id, bound; where: left_id, ord, msg_id, bound. least, most: how
    many conditions the left sides have; those with fewer than the step's number pass by it. done: how many steps the
    left has behind it."""
    key = ["left_id", "msg_id", "bound"]
    for i in range(done + 1, most + 1):
        passed = semi_join(left if i <= least else left.filter(f"n_where >= {i}"), where.filter(f"ord = {i}").select(*key), key, method)
        left = passed if i <= least else passed.unionByName(left.filter(f"n_where < {i}"))
    return left


def where_counts(left: DataFrame, where: DataFrame) -> DataFrame:
    """The same as the chain in one step for any number of conditions: as many different ones as there are."""
    key = ["left_id", "msg_id", "bound"]
    held = where.dropDuplicates([*key, "ord"]).groupBy(*key).agg(F.count("*").alias("held"))
    return left.join(held, key, "left").filter("coalesce(held, 0) = n_where").drop("held")


def enough(where: DataFrame) -> DataFrame:
    """The same for bound nodes that come from the conditions that they meet (sel_id, left_id, n_where, ord, msg_id, bound)."""
    key = ["sel_id", "left_id", "n_where", "msg_id", "bound"]
    return where.dropDuplicates([*key, "ord"]).groupBy(*key).agg(F.count("*").alias("held")).filter("held = n_where").drop("held")


def all_conditions(hits: DataFrame) -> DataFrame:
    """left_id, msg_id, bound that meet all conditions of their left side: one aggregation, which dedupes as well.

    hits: left_id, full (the bits of all conditions), bit, msg_id, bound."""
    return hits.groupBy("left_id", "full", "msg_id", "bound").agg(F.bit_or("bit").alias("held")).filter("held = full").select("left_id", "msg_id", "bound")


def group_stream(pairs: DataFrame, dedupe: str = "some") -> DataFrame:
    """One grouping of a return stream serves every outer join that reads it; duplicates fall within a group.

    pairs: path_id, bound_len, msg_id, bound, last, dedupe. `dedupe`: whether all, some or none of the streams may
    hold a pair twice."""
    items = F.array_sort(F.collect_list("last"))
    if dedupe == "all":
        items = F.array_sort(F.collect_set("last"))
    elif dedupe == "some":
        items = F.when(F.max("dedupe"), F.array_distinct(items)).otherwise(items)
    return pairs.groupBy("path_id", "bound_len", "msg_id", "bound").agg(items.alias("items"))


def collapse(stream: DataFrame, key: list[str], what: str = "last") -> DataFrame:
    """One row for each key, with the sequence of what it has, in order."""
    return stream.groupBy(*key).agg(F.array_sort(F.collect_list(what)).alias("items"))


def nest_outer(left: DataFrame, groups: DataFrame, method: str = "hash") -> DataFrame:
    """Every left row (path_id, bound_len, msg_id, bound, ...) with its list; without a partner the list is empty."""
    joined = left.join(groups.hint(_HINT[method]), ["path_id", "bound_len", "msg_id", "bound"], "left")
    return joined.withColumn("items", F.coalesce("items", F.expr("CAST(array() AS array<int>)")))


def contains_join(above: DataFrame, below: DataFrame) -> DataFrame:
    """Pairs of nodes of a message, one within the other: an equi-join of the nodes above with the ancestors of those
    below."""
    a = above.select("msg_id", F.col("pre").alias("above"))
    b = below.select("msg_id", F.col("pre").alias("below"), F.explode(F.expr("slice(ancestors, 1, size(ancestors) - 1)")).alias("above"))
    return a.join(b, ["msg_id", "above"]).select("msg_id", "above", "below")


def contains_join_interval(above: DataFrame, below: DataFrame) -> DataFrame:
    """The same by an equi-join on the message with an interval condition, for nodes without ancestors."""
    a = above.select("msg_id", F.col("pre").alias("above"), F.col("end").alias("above_end"))
    b = below.select("msg_id", F.col("pre").alias("below"))
    return a.join(b, "msg_id").filter("below > above AND below <= above_end").select("msg_id", "above", "below")


def value_join(left: DataFrame, right: DataFrame, nodes: DataFrame) -> DataFrame:
    """Tuples (msg_id, last) of two streams whose last nodes have equal text."""
    text = nodes.select("msg_id", F.col("pre").alias("last"), "text").filter("text IS NOT NULL")
    a = left.join(text, ["msg_id", "last"]).select("msg_id", F.col("last").alias("a"), "text", *[c for c in left.columns if c == "bound"])
    b = right.join(text, ["msg_id", "last"]).select("msg_id", F.col("last").alias("b"), "text", *[c for c in right.columns if c == "shown"])
    return a.join(b, ["msg_id", "text"]).drop("text")


def previous_sibling(nodes: DataFrame) -> DataFrame:
    """Each node with the sibling of its label before it, if any: an as-of join on document order."""
    by = Window.partitionBy("msg_id", "parent", "label").orderBy("pre")
    return nodes.select("msg_id", "pre", F.lag("pre").over(by).alias("previous"))
