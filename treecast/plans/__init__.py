"""Running a catalog over nodes: three share levels, all queries at once.

The nodes are partitioned by message, and nothing after that needs another shuffle: catalog tables and dictionaries are
broadcast, and every join and aggregation has the message in its key. What tests look at travels with the stream, so the
nodes are not joined again for the last step's tests."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast import matching, model, share
from treecast import operators as op
from treecast.catalog import Catalog
from treecast.lang.paths import PathExpr

#: Ways to a left side (bound nodes after where): one aggregation over all conditions, the literal shared join with a
#: selection by pairs of constants, or a left-deep chain of semijoins.
LEFTS = ("mask", "join", "chain")


def _bound(rows: DataFrame) -> F.Column:
    """The bound node of tuples, whose fields may not have been made."""
    return F.expr("fields[bound_len - 1] AS bound" if "fields" in rows.columns else "get(ancestors, align[bound_len - 1] - 1) AS bound")


def _graph(catalog: Catalog):
    return catalog.graph if catalog.opt == "grammar" else None


def _navigated(nodes: DataFrame, catalog: Catalog, bound: DataFrame | None, wanted: set[tuple[int, int]]) -> DataFrame:
    """The part of the streams of `wanted` (path id, bound length) that lies below bound nodes, by subtree search. The bound nodes
    come with the path to search (r_path); without them the search is below all nodes that binding paths end at."""
    by_id = {i: p for p, i in catalog.paths.items()}
    # One path can go on from bindings of several lengths: each of them is searched under an id of its own.
    own = {n: w for n, w in enumerate(sorted(wanted))}
    table = model.small(nodes.sparkSession.createDataFrame([(k, n, i) for n, (i, k) in own.items()], "bound_len int, path_id int, true_id int"), len(own))
    if bound is not None:
        bound = bound.withColumnRenamed("r_path", "true_id").join(table, ["true_id", "bound_len"]).select("path_id", "msg_id", "bound")
    looked = catalog.looked()
    found = matching.navigate(bound, nodes, {n: (k, by_id[i]) for n, (i, k) in own.items()}, graph=_graph(catalog), below=True, looked={n: looked[i] for n, (i, _) in own.items()}, late=True)
    return found.join(table.select("path_id", "true_id"), "path_id").drop("path_id").withColumnRenamed("true_id", "path_id")


def _hits(nodes: DataFrame, catalog: Catalog, stream: DataFrame, wanted: set[int]) -> DataFrame:
    """Hits of some selections, given as a set of ids, among the tuples of their paths."""
    stream = stream.filter(F.col("path_id").isin(sorted({k[0] for k, s in catalog.selections.items() if s in wanted})))
    signatures, index, steps, many = catalog.selection_index(nodes.sparkSession, wanted)
    return op.indexed_selection(stream, nodes, signatures, index, steps, many, catalog.fits())


def left_sides(nodes: DataFrame, catalog: Catalog, t: dict[str, DataFrame], stream: DataFrame, lefts: str = "mask", dedupe: str = "hash") -> DataFrame:
    """left_id, msg_id, bound after where."""
    if lefts not in LEFTS:
        raise ValueError(f"unknown way to left sides {lefts}")
    plans = catalog.plans()
    matched = catalog.share == "for_where_return" and catalog.post == "shared"
    if matched and lefts == "join":
        tested = sorted({k[0] for k in catalog.selections})
        return share.shared_lefts(nodes, catalog, matching.with_fields(stream.filter(F.col("path_id").isin(tested))))
    if matched and lefts == "mask" and catalog.widest() < 63:
        every = t["conditions"]
        hits = _hits(nodes, catalog, stream, {s for _, _, _, s in catalog.conditions()})
        return op.all_conditions(hits.select("sel_id", "msg_id", _bound(hits)).join(every, "sel_id"))
    # Queries that bind the same nodes have them from one selection: it stands in for those of the others.
    first_of: dict[tuple, int] = {}
    bindings = {p.binding for p in plans}
    stand_in = {s: first_of.setdefault(k[:3], s) for k, s in catalog.selections.items() if s in bindings}
    hits = _hits(nodes, catalog, stream, set(first_of.values()))
    key = ["sel_id", "msg_id", "bound"]
    # Bound nodes by selection: queries with the same one come in after the dedupe.
    before = hits.select("sel_id", "msg_id", _bound(hits))
    if catalog.opt == "none" or any(p.dedupe_binding for p in plans):
        before = op.dedupe(before, key, dedupe)
    same = model.small(nodes.sparkSession.createDataFrame(list(stand_in.items()), "own int, sel_id int"), len(stand_in))
    sides = model.small(t["lefts"].withColumnRenamed("sel_id", "own").join(same, "own").select("left_id", "sel_id", "n_where", "merge"), len(plans))
    wheres = [len(set(p.where)) for p in plans]
    if not max(wheres, default=0):
        return before.join(sides, "sel_id").select("left_id", "msg_id", "bound")
    w_sels = {s for p in plans for s in p.where}
    if catalog.share == "for":
        # Values come before bound nodes: few nodes pass a test, and only these are looked up among the bound ones.
        stream = _navigated(nodes, catalog, None, {k[:2] for k, s in catalog.selections.items() if s in w_sels})
    where = _hits(nodes, catalog, stream, w_sels)
    where = where.select("sel_id", "msg_id", _bound(where)).join(t["left_where"], "sel_id").select("left_id", "ord", "msg_id", "bound")
    # A semijoin keeps what both of its sides have, so the conditions, of which few hold, are looked up among the bound
    # nodes of their selection: no list of all bound nodes of each left side is made. Left sides without conditions have it.
    first = (where if catalog.share == "for" else where.filter("ord = 1")).join(sides, "left_id").select(*key, "left_id", "n_where", "ord")
    first = op.enough(first) if catalog.share == "for" else first.drop("ord").distinct()
    # Spark's merge joins sort their inputs, whatever their order; so one method serves all queries.
    method = "merge" if catalog.share != "for" and all(p.merge for p in plans) else "hash"
    bound = op.join_on_bound(before, first, "inner", method, tuple(key))
    if catalog.share != "for":
        bound = op.semi_chain(bound, where, min(wheres), max(wheres), method, done=1)
    bound = bound.select("left_id", "msg_id", "bound")
    if not min(wheres):
        bound = bound.unionByName(before.join(sides.filter("n_where = 0"), "sel_id").select("left_id", "msg_id", "bound"))
    return bound


def return_pairs(nodes: DataFrame, catalog: Catalog, t: dict[str, DataFrame], stream: DataFrame, bound: DataFrame) -> DataFrame:
    """path_id, bound_len, msg_id, bound, last, dedupe of all return streams."""
    below = catalog.share != "for_where_return"
    if below:
        # Below those bound nodes alone that a query shows this list of, so no other list is collected.
        shown = bound.join(t["returns"].select("left_id", F.col("path_id").alias("r_path"), "bound_len").distinct(), "left_id").select("r_path", "bound_len", "msg_id", "bound")
        stream = _navigated(nodes, catalog, shown, {(r, p.bound_len) for p in catalog.plans() for r, _ in p.returns})
    shows = sorted({r for p in catalog.plans() for r, _ in p.returns})
    rows = matching.unpacked(stream.filter(F.col("path_id").isin(shows))).join(t["groups"], "path_id")
    if below:  # a search from another bound step than the group's is not the group's
        rows = rows.filter("align[bound_len - 1] > 0 AND forall(slice(align, 1, bound_len - 1), x -> x = 0)")
    return rows.select("path_id", "bound_len", "msg_id", _bound(rows), "last", "dedupe" if not below else F.lit(True).alias("dedupe"))


def _shared_groups(nodes: DataFrame, catalog: Catalog, t: dict[str, DataFrame], stream: DataFrame, bound: DataFrame) -> DataFrame:
    flags = {d for p in catalog.plans() for d in p.dedupe_returns} if catalog.share == "for_where_return" else {True}
    return op.group_stream(return_pairs(nodes, catalog, t, stream, bound), "some" if len(flags) > 1 else "all" if True in flags else "none")


def run(nodes: DataFrame, catalog: Catalog, mode: str = "dictionary", lefts: str | None = None, dedupe: str = "hash") -> DataFrame:
    """Flat extracts (model.EXTRACT): one row per node shown, and one with nulls for every empty list.

    lefts: see LEFTS; the default is the mask for shared post-processing and the chain else. dedupe: `hash` or `scan`,
    where bindings need it."""
    spark = nodes.sparkSession
    model.prepare(spark)
    if not catalog.subs:
        return spark.createDataFrame([], model.EXTRACT)
    t = catalog.tables(spark)
    stream = matching.match_paths(nodes, catalog, mode, carry=True, late=True)
    bound = left_sides(nodes, catalog, t, stream, lefts or ("mask" if catalog.post == "shared" else "chain"), dedupe)
    if catalog.share != "for_where_return":
        bound = model.stored(bound, "bound")  # read twice: lists are searched below these nodes
    numbered = bound.withColumn("group_no", F.row_number().over(Window.partitionBy("msg_id", "left_id").orderBy("bound")))
    groups = _shared_groups(nodes, catalog, t, stream.drop("own"), bound)
    # Queries come in here and only here: everything before is shared by all that have the same left side.
    wanted = numbered.join(t["returns"], "left_id")
    lists = op.nest_outer(wanted, groups, "merge" if catalog.post == "per_query" and all(p.merge for p in catalog.plans()) else "hash")
    return show(lists, nodes, {e for p in catalog.plans() for _, e in p.returns})


def show(lists: DataFrame, nodes: DataFrame, emits: set[str]) -> DataFrame:
    """Lists (query_id, group_no, bound, list_no, items, emit) to flat extracts, with values where they are asked for."""
    flat = lists.select("msg_id", "query_id", "group_no", F.col("bound").alias("bound_pre"), "list_no", "emit", F.posexplode_outer("items").alias("item", "node_pre")).withColumn("item_no", F.col("item") + 1)
    if emits - {""}:
        values = nodes.select("msg_id", F.col("pre").alias("node_pre"), "attrs", "text", "pos")
        value = F.expr("CASE WHEN emit = 'text' THEN text WHEN emit = 'position' THEN CAST(pos AS STRING) WHEN emit LIKE 'attr:%' THEN attrs[substring(emit, 6)] END")
        flat = flat.join(values, ["msg_id", "node_pre"], "left").withColumn("item_value", value)
    else:
        flat = flat.withColumn("item_value", F.lit(None).cast("string"))
    return flat.select("msg_id", "query_id", F.col("group_no").cast("int"), "bound_pre", "list_no", F.col("item_no").cast("int"), "node_pre", "item_value")


def matches_only(nodes: DataFrame, catalog: Catalog, mode: str = "dictionary", lefts: str = "mask") -> DataFrame:
    """Filtering alone: which message matches which query."""
    model.prepare(nodes.sparkSession)
    t = catalog.tables(nodes.sparkSession)
    bound = left_sides(nodes, catalog, t, matching.match_paths(nodes, catalog, mode, carry=True, late=True), lefts)
    return bound.select("msg_id", "left_id").distinct().join(t["queries"], "left_id").select("msg_id", "query_id")


def factorised(nodes: DataFrame, catalog: Catalog, mode: str = "dictionary") -> tuple[DataFrame, DataFrame, DataFrame]:
    """What to store where queries by far outnumber left sides: left extracts, shared groups, and the return lists of
    the queries (`returns` of the catalog). Their join on left_id, then on the bound node, gives the extracts."""
    model.prepare(nodes.sparkSession)
    t = catalog.tables(nodes.sparkSession)
    stream = matching.match_paths(nodes, catalog, mode, carry=True, late=True)
    bound = left_sides(nodes, catalog, t, stream)
    return bound, _shared_groups(nodes, catalog, t, stream.drop("own"), bound), t["returns"]
