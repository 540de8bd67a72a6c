"""Extracts as nested groups, as text, and at their destination."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.lang.subscriptions import Subscription


def to_groups(extracts: DataFrame) -> DataFrame:
    """msg_id, query_id and groups: one for each bound node, with one list of nodes for each return path, in order."""
    item = F.when(F.col("item_no").isNotNull(), F.struct("item_no", "node_pre", "item_value"))
    lists = extracts.groupBy("msg_id", "query_id", "group_no", "bound_pre", "list_no").agg(F.array_sort(F.collect_list(item)).alias("items"))
    groups = lists.groupBy("msg_id", "query_id", "group_no", "bound_pre").agg(F.array_sort(F.collect_list(F.struct("list_no", "items"))).alias("lists"))
    return groups.groupBy("msg_id", "query_id").agg(F.array_sort(F.collect_list(F.struct("group_no", "bound_pre", "lists"))).alias("groups"))


def to_rows(groups: DataFrame) -> DataFrame:
    """The inverse of to_groups."""
    g = groups.select("msg_id", "query_id", F.explode("groups").alias("g")).select("msg_id", "query_id", "g.group_no", "g.bound_pre", F.explode("g.lists").alias("l"))
    i = g.select("msg_id", "query_id", "group_no", "bound_pre", "l.list_no", F.explode_outer("l.items").alias("i"))
    return i.select("msg_id", "query_id", "group_no", "bound_pre", "list_no", "i.item_no", "i.node_pre", "i.item_value")


def to_text(extracts: DataFrame) -> DataFrame:
    """msg_id, query_id and the whole extract as text: group, bound node, list, item and node of each row, in order."""
    part = F.struct("group_no", "list_no", F.coalesce("item_no", F.lit(0)).alias("item_no"), "bound_pre", F.coalesce("node_pre", F.lit(0)).alias("node_pre"))
    shown = F.transform(F.array_sort(F.collect_list(part)), lambda x: F.concat_ws(":", x["group_no"], x["bound_pre"], x["list_no"], x["item_no"], x["node_pre"]))
    return extracts.groupBy("msg_id", "query_id").agg(F.array_join(shown, ",").alias("extract"))


def serialised(nodes: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
    """msg_id, pre and xml of every node, or of the wanted ones (msg_id, pre), with its whole subtree: tokens of the nodes
    within, in order. A node makes tokens only for those of its ancestors that are wanted."""
    esc = "replace(replace(replace({}, '&', '&amp;'), '<', '&lt;'), '\"', '&quot;')"
    shown = "array_join(transform(array_sort(map_keys(attrs)), k -> concat(' ', k, '=\"', " + esc.format("coalesce(attrs[k], '')") + ", '\"')), '')"
    start = f"struct(pre AS place, 0 AS turn, 0 AS up, concat('<', label, coalesce({shown}, ''), '>', {esc.format("coalesce(text, '')")}) AS token)"
    # An end tag stands after the last node within; of several there, that of the deepest node comes first.
    stop = "struct(`end` AS place, 1 AS turn, -level AS up, concat('</', label, '>') AS token)"
    rows = nodes.select("*", F.explode("ancestors").alias("top"))
    if wanted is not None:
        rows = rows.join(wanted.select("msg_id", F.col("pre").alias("top")).distinct(), ["msg_id", "top"], "left_semi")
    rows = rows.selectExpr("msg_id", "top", f"array({start}, {stop}) AS tokens")
    return rows.groupBy("msg_id", "top").agg(F.expr("array_join(transform(array_sort(flatten(collect_list(tokens))), y -> y.token), '')").alias("xml")).withColumnRenamed("top", "pre")


def render(extracts: DataFrame, nodes: DataFrame, subs: dict[int, Subscription]) -> DataFrame:
    """msg_id, query_id and xml: the extract within the constant tags of its subscription."""
    spark = extracts.sparkSession
    tags = [(q, j, s.tag, t) for q, s in subs.items() for j, t in enumerate(s.tags or ("item",) * len(s.returns), 1)]
    table = spark.createDataFrame(tags, "query_id bigint, list_no int, tag string, list_tag string")
    wanted = extracts.filter("node_pre IS NOT NULL").select("msg_id", F.col("node_pre").alias("pre"))
    text = serialised(nodes, wanted).withColumnRenamed("pre", "node_pre")
    items = extracts.join(table, ["query_id", "list_no"]).join(text, ["msg_id", "node_pre"], "left")
    lists = items.groupBy("msg_id", "query_id", "tag", "group_no", "list_no", "list_tag").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("item_no", F.coalesce("item_value", "xml").alias("x")))), lambda i: i["x"]), "").alias("x"))
    wrap = F.concat(F.lit("<"), F.col("list_tag"), F.lit(">"), F.col("x"), F.lit("</"), F.col("list_tag"), F.lit(">"))
    whole = lists.groupBy("msg_id", "query_id", "tag").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("group_no", "list_no", wrap.alias("x")))), lambda i: i["x"]), "").alias("x"))
    return whole.select("msg_id", "query_id", F.concat(F.lit("<"), F.col("tag"), F.lit(">"), F.col("x"), F.lit("</"), F.col("tag"), F.lit(">")).alias("xml"))


def deliver(df: DataFrame, path: str, form: str = "parquet", by: str | None = "query_id", mode: str = "append") -> None:
    """Write to a destination, in a folder for each subscriber if asked for. Formats: what Spark writes (parquet, json,
    csv, orc), `text` of one string column, and `xml` with one <extract> for each row."""
    if form == "xml":
        writer = df.write.format("xml").option("rootTag", "extracts").option("rowTag", "extract").mode(mode)
    else:
        writer = df.write.format(form).mode(mode)
    (writer.partitionBy(by) if by else writer).save(path)


def route(extracts: DataFrame, subscribers: DataFrame) -> DataFrame:
    """Content-based routing: extracts with the subscriber (query_id, subscriber) they go to; a query may have many."""
    return extracts.join(subscribers, "query_id")


def idle_subscriptions(queries: DataFrame, extracts: DataFrame) -> DataFrame:
    """Queries (query_id) that no message matched."""
    return queries.select("query_id").distinct().join(extracts.select("query_id").distinct(), "query_id", "left_anti")


def moving_deliveries(extracts: DataFrame, k: int) -> DataFrame:
    """For each query and message that it matched, the nodes shown in the last k such messages."""
    each = extracts.groupBy("query_id", "msg_id").agg(F.count("node_pre").alias("n_nodes"))
    by = Window.partitionBy("query_id").orderBy("msg_id")
    return each.select("query_id", "msg_id", "n_nodes", F.sum("n_nodes").over(by.rowsBetween(1 - k, 0)).alias("last_k"), F.dense_rank().over(Window.partitionBy("query_id").orderBy(F.desc("n_nodes"))).alias("rank"))


def first_groups(extracts: DataFrame, k: int) -> DataFrame:
    """The first k groups of every extract. The limit is the feature."""
    return extracts.filter(F.col("group_no") <= k)


def share_difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that one of two results has and the other lacks, and in which (`only_in`: a or b), by multiplicity."""
    return a.exceptAll(b).withColumn("only_in", F.lit("a")).unionByName(b.exceptAll(a).withColumn("only_in", F.lit("b")))


def approx_stats(nodes: DataFrame) -> DataFrame:
    """By label: nodes, about how many messages have it, and about how large its middle subtree is."""
    size = F.col("end") - F.col("pre") + 1
    return nodes.groupBy("label").agg(F.count("*").alias("n_nodes"), F.approx_count_distinct("msg_id").alias("about_messages"), F.percentile_approx(size, 0.5).alias("middle_size"))


def message_size(nodes: DataFrame) -> DataFrame:
    """Messages, their elements, and the mean and greatest number of elements of a message."""
    each = nodes.groupBy("msg_id").agg(F.count("*").alias("n"))
    return each.agg(F.count("*").alias("n_messages"), F.sum("n").alias("n_elements"), F.expr("CAST(sum(n) div count(*) AS BIGINT)").alias("mean"), F.max("n").alias("greatest"))


def matches(extracts: DataFrame) -> DataFrame:
    """Pairs of message and query with at least one group, in all and by query."""
    return extracts.groupBy("query_id").agg(F.countDistinct("msg_id").alias("n_matches"))


def delivery_stats(extracts: DataFrame, by: str = "query_id") -> DataFrame:
    """Messages, groups and nodes shown."""
    return extracts.groupBy(by).agg(F.countDistinct("msg_id").alias("n_messages"), F.countDistinct("msg_id", "query_id", "bound_pre").alias("n_groups"), F.count("node_pre").alias("n_nodes"))


def delivery_rollup(extracts: DataFrame) -> DataFrame:
    """Nodes shown by query and list, with subtotals."""
    return extracts.rollup("query_id", "list_no").agg(F.count("node_pre").alias("n_nodes"), F.grouping_id().cast("int").alias("level"))


def delivery_cube(extracts: DataFrame) -> DataFrame:
    return extracts.cube("query_id", "list_no").agg(F.count("node_pre").alias("n_nodes"), F.grouping_id().cast("int").alias("level"))


def top_subscriptions(extracts: DataFrame, k: int) -> DataFrame:
    """The k queries with most groups; ties go to the smaller id. A report, hence the limit."""
    return extracts.groupBy("query_id").agg(F.countDistinct("msg_id", "bound_pre").alias("n_groups")).orderBy(F.desc("n_groups"), "query_id").limit(k)


def unmatched_messages(nodes: DataFrame, extracts: DataFrame) -> DataFrame:
    return nodes.select("msg_id").distinct().join(extracts.select("msg_id").distinct(), "msg_id", "left_anti")
