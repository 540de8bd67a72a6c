"""Trees from tables: each kind of element is one SELECT, and a path key orders them.

A key is the zero-padded ordinals from the root down, joined by dots, so that plain string order is document order and
a parent's key is its children's prefix. The same specification renders for Spark and, for oracles, for DuckDB.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast import model
from treecast.sources.markup import Rows

#: Levels up to which running windows find ancestors.
WINDOWED = 16

#: What the two dialects write differently: placeholders in specifications.
DIALECTS = {
    "spark": {
        "json_k": "get_json_object(props, '$.k')",
        "day": "datediff(CAST(ts AS DATE), DATE '2024-01-01')",
        "lines": "SELECT doc_id, lang, source, i, line FROM documents LATERAL VIEW posexplode(split(text, '\\n', -1)) t AS i, line",
    },
    "duckdb": {
        "json_k": "json_extract_string(props, '$.k')",
        "day": "date_diff('day', DATE '2024-01-01', CAST(ts AS DATE))",
        "lines": "SELECT doc_id, lang, source, unnest(range(len(ls))) AS i, unnest(ls) AS line FROM (SELECT doc_id, lang, source, string_split(text, chr(10)) AS ls FROM documents WHERE text IS NOT NULL)",
    },
}


@dataclass(frozen=True)
class Level:
    label: str
    source: str
    msg: str
    key: str
    attrs: dict[str, str] = field(default_factory=dict)
    text: str = "NULL"


@dataclass(frozen=True)
class TreeSpec:
    name: str
    tables: tuple[str, ...]
    #: None: as deep as the tables make it.
    depth: int | None
    levels: tuple[Level, ...]
    edges: tuple[tuple[str, str], ...]
    root: str
    #: Placeholders of this specification, by dialect.
    own: dict[str, dict[str, str]] = field(default_factory=dict)
    #: Messages are few and huge: they are numbered by ranges of keys, not message by message.
    huge: bool = False

    def sql(self, dialect: str) -> str:
        out = []
        for level in self.levels:
            pairs = [(k, f"CAST({v} AS STRING)") for k, v in level.attrs.items()]
            if dialect == "spark":
                attrs = f"map({', '.join(f"'{k}', {v}" for k, v in pairs)})" if pairs else "CAST(map() AS map<string,string>)"
            else:
                attrs = f"MAP([{', '.join(f"'{k}'" for k, _ in pairs)}]::VARCHAR[], [{', '.join(v for _, v in pairs)}]::VARCHAR[])"
            out.append(f"SELECT CAST({level.msg} AS BIGINT) AS msg_id, {level.key} AS key, '{level.label}' AS label, {attrs} AS attrs, CAST({level.text} AS STRING) AS text FROM ({level.source}) s")
        text = "\nUNION ALL ".join(out)
        for name, value in (self.own.get(dialect, {}) | DIALECTS[dialect]).items():
            text = text.replace("{" + name + "}", value)
        return text


def pad(x: str, width: int = 12) -> str:
    return f"lpad(CAST({x} AS STRING), {width}, '0')"


def div(x: str, by: int) -> str:
    return f"CAST(floor(({x}) / {by}) AS BIGINT)"


def order_feed(v: int = 10, feed_size: int = 10, repeats: int | None = None) -> TreeSpec:
    """Feeds of orders with customer, priority and line items: no label recurs. An order keeps all its line items unless
    an experiment sets repeats."""
    feed = div("o_orderkey", feed_size)
    order = "'0.' || " + pad("o_orderkey")
    lines = """SELECT * FROM (SELECT l.*, o_orderkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax,
      l_returnflag, l_linestatus, l_shipdate) AS rn FROM lineitem l JOIN orders ON l_orderkey = o_orderkey) r WHERE {repeats}""".format(repeats="true" if repeats is None else f"rn <= {repeats}")
    line = order + " || '.3' || " + pad("rn")
    return TreeSpec(
        "order_feed",
        ("orders", "lineitem", "customer", "part", "supplier"),
        4,
        (
            Level("feed", f"SELECT DISTINCT {feed} AS f FROM orders", "f", "'0'", {"id": "f"}),
            Level("order", "SELECT * FROM orders", feed, order, {"key": "o_orderkey", "status": "o_orderstatus", "bucket": f"o_orderkey % {v}"}),
            Level("customer", "SELECT * FROM orders JOIN customer ON o_custkey = c_custkey", feed, order + " || '.1'", {"segment": "c_mktsegment"}, f"c_custkey % {v}"),
            Level("priority", "SELECT * FROM orders", feed, order + " || '.2'", {}, "o_orderpriority"),
            Level("lineitem", lines, feed, line, {"flag": "l_returnflag", "bucket": f"CAST(l_quantity AS INT) % {v}"}),
            Level("part", f"SELECT * FROM ({lines}) x JOIN part ON l_partkey = p_partkey", feed, line + " || '.1'", {"brand": "p_brand"}, f"p_partkey % {v}"),
            Level("supplier", f"SELECT * FROM ({lines}) x JOIN supplier ON l_suppkey = s_suppkey", feed, line + " || '.2'", {"nation": "s_nationkey"}, f"s_suppkey % {v}"),
        ),
        (("feed", "order"), ("order", "customer"), ("order", "priority"), ("order", "lineitem"), ("lineitem", "part"), ("lineitem", "supplier")),
        "feed",
    )


def outline(v: int = 10, top: int = 3, fan: int = 4, docs_per_message: int = 1) -> TreeSpec:
    """Documents as books of nested sections, one for each line: sections recur, as deep as the longest document makes
    them. The SQL for checking goes up twenty times, which is enough for any document where fan is 2 or more."""
    up = lambda x: div(f"{x} - {top}", fan)
    part = lambda x: "'.4' || " + pad(x, 12)
    book = "'0.' || " + pad("doc_id") if docs_per_message > 1 else "'0'"
    msg = div("doc_id", docs_per_message) if docs_per_message > 1 else "doc_id"
    steps = "32" if fan > 1 else "i"
    chained = f"aggregate(sequence(0, {steps}), named_struct('x', CAST(i AS BIGINT), 'k', ''), (a, n) -> IF(a.x < 0, a, named_struct('x', IF(a.x < {top}, -1L, {up('a.x')}), 'k', concat('.4', {pad('a.x')}, a.k))), a -> a.k)"
    numbered = "SELECT *, i AS x0 FROM ({lines}) l0"
    for n in range(1, 21):
        numbered = f"SELECT *, CASE WHEN x{n - 1} >= {top} THEN {up(f'x{n - 1}')} END AS x{n} FROM ({numbered}) l{n}"
    whole = " || ".join(f"coalesce({part(f'x{n}')}, '')" for n in range(20, -1, -1))
    own = {"spark": {"numbered": "{lines}", "section": f"{book} || {chained}"}, "duckdb": {"numbered": numbered, "section": f"{book} || {whole}"}}
    section = "{section}"
    lines = "SELECT * FROM ({numbered}) l"
    figures = lines + " WHERE length(line) % 3 = 0"
    levels = [
        Level("book", "SELECT d.doc_id, lang, source, quality, toxic FROM documents d LEFT JOIN labels b ON d.doc_id = b.doc_id", msg, book, {"id": "doc_id", "lang": "lang", "source": "source", "quality": "quality", "toxic": "toxic"}),
        Level("section", lines, msg, section, {"id": "i"}),
        Level("title", lines, msg, section + " || '.1'", {}, f"(length(line) * 7 + i) % {v}"),
        Level("p", lines, msg, section + " || '.2'", {}, "line"),
        Level("figure", figures, msg, section + " || '.3'", {"id": "i"}),
        Level("title", figures, msg, section + " || '.3.1'", {}, f"(length(line) + doc_id) % {v}"),
        Level("image", figures, msg, section + " || '.3.2'"),
    ]
    edges = [("book", "section"), ("section", "title"), ("section", "p"), ("section", "figure"), ("section", "section"), ("figure", "title"), ("figure", "image")]
    if docs_per_message > 1:
        levels.insert(0, Level("shelf", f"SELECT DISTINCT {msg} AS m FROM documents", "m", "'0'"))
        edges.append(("shelf", "book"))
    return TreeSpec("outline", ("documents", "labels"), None, tuple(levels), tuple(edges), "shelf" if docs_per_message > 1 else "book", own)


def reply_chain(depth: int | None = None) -> TreeSpec:
    """Conversations whose turns nest in one another: the deepest recursion, as deep as the longest conversation."""
    turns = "SELECT conv_id, role, text AS said, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS n FROM conversations"
    key = "'0' || repeat('.2', CAST(n AS INT))"
    return TreeSpec(
        "reply_chain",
        ("conversations",),
        depth,
        (
            Level("conversation", "SELECT DISTINCT conv_id FROM conversations", "conv_id", "'0'", {"id": "conv_id"}),
            Level("turn", turns, "conv_id", key, {"role": "role", "n": "n"}),
            Level("say", turns, "conv_id", key + " || '.1'", {}, "said"),
        ),
        (("conversation", "turn"), ("turn", "say"), ("turn", "turn")),
        "conversation",
    )


def activity(v: int = 10) -> TreeSpec:
    """Events by user and day: the streaming messages."""
    rows = "SELECT *, {day} AS d, row_number() OVER (PARTITION BY user_id, {day} ORDER BY ts, event_id) AS n FROM events"
    msg, event = "user_id * 100000 + d", "'0.' || " + pad("n", 8)
    return TreeSpec(
        "activity",
        ("events",),
        3,
        (
            Level("activity", "SELECT DISTINCT user_id, {day} AS d FROM events", msg, "'0'", {"user": "user_id"}),
            Level("event", rows, msg, event, {"type": "event_type", "k": "{json_k}"}),
            Level("amount", rows, msg, event + " || '.1'", {}, f"CAST(floor(value) AS BIGINT) % {v}"),
        ),
        (("activity", "event"), ("event", "amount")),
        "activity",
    )


def territory() -> TreeSpec:
    """Regions with all their customers and suppliers: few and huge messages."""
    nation = "'0.' || " + pad("n_nationkey", 4)
    return TreeSpec(
        "territory",
        ("region", "nation", "customer", "supplier"),
        3,
        (
            Level("region", "SELECT * FROM region", "r_regionkey", "'0'", {"name": "r_name"}),
            Level("nation", "SELECT * FROM nation", "n_regionkey", nation, {"name": "n_name"}),
            Level("customer", "SELECT * FROM customer JOIN nation ON c_nationkey = n_nationkey", "n_regionkey", nation + " || '.1' || " + pad("c_custkey"), {"segment": "c_mktsegment"}, "c_name"),
            Level("supplier", "SELECT * FROM supplier JOIN nation ON s_nationkey = n_nationkey", "n_regionkey", nation + " || '.2' || " + pad("s_suppkey"), {}, "s_name"),
        ),
        (("region", "nation"), ("nation", "customer"), ("nation", "supplier")),
        "region",
        huge=True,
    )


FAMILIES = {"order_feed": order_feed, "outline": outline, "reply_chain": reply_chain, "activity": activity, "territory": territory}


NODE_COLUMNS = ("msg_id", "pre", "end", "level", "parent", "label", "label_path", "ancestors", "pos", "attrs", "text")


def number_nodes(elements: DataFrame, depth: int | None, partitions: int | None = None, huge: bool = False) -> DataFrame:
    """Nodes from elements (msg_id, key, label, attrs, text). One shuffle by message (into `partitions`, if given); an
    ancestor at a level is the last node of that level so far, so running windows over one sort find them all, without
    a join. Where no depth is given, the deepest element is looked up first; beyond `WINDOWED` levels a stack walks each
    message instead, since a window for each level would cost shallow messages what the deepest needs. `huge`: few
    messages with very many nodes each, see number_huge."""
    level = F.size(F.split("key", "[.]"))
    if depth is None:
        depth = elements.agg(F.max(level)).first()[0] or 1
    if huge:
        return _number_huge(elements, depth, partitions)
    if partitions:
        elements = elements.repartition(partitions, "msg_id")
    if depth > WINDOWED:
        return elements.groupBy("msg_id").applyInArrow(_walk, model.NODE)
    order = Window.partitionBy("msg_id").orderBy("key")
    nodes = elements.withColumn("pre", F.row_number().over(order)).withColumn("level", level)
    so_far = order.rowsBetween(Window.unboundedPreceding, 0)
    nodes = nodes.withColumns(
        {f"a{i}": F.max(F.when(F.col("level") == i, F.col("pre"))).over(so_far) for i in range(1, depth + 1)}
        | {f"l{i}": F.last(F.when(F.col("level") == i, F.col("label")), ignorenulls=True).over(so_far) for i in range(1, depth + 1)}
    )
    # The subtree ends before the next node of the same level or a smaller one.
    after = Window.partitionBy("msg_id").orderBy(F.desc("pre")).rowsBetween(Window.unboundedPreceding, -1)
    nodes = _placed(nodes, depth).withColumns({f"e{i}": F.min(F.when(F.col("level") <= i, F.col("pre"))).over(after) for i in range(1, depth + 1)} | {"n": F.max("pre").over(Window.partitionBy("msg_id"))})
    nodes = _ended(nodes, depth)
    nodes = nodes.withColumn("pos", F.row_number().over(Window.partitionBy("msg_id", "parent", "label").orderBy("pre")))
    return nodes.select(*NODE_COLUMNS)


def _placed(nodes: DataFrame, depth: int) -> DataFrame:
    """ancestors, label_path and parent from a1.. and l1.., the last node and label of each level so far."""
    cut = lambda p: F.slice(F.array(*(f"{p}{i}" for i in range(1, depth + 1))), 1, F.col("level"))
    nodes = nodes.withColumns({"ancestors": cut("a"), "label_path": F.array_join(cut("l"), "/")}).drop(*(f"{p}{i}" for p in "al" for i in range(1, depth + 1)))
    return nodes.withColumn("parent", F.expr("IF(level > 1, ancestors[level - 2], 0)"))


def _ended(nodes: DataFrame, depth: int) -> DataFrame:
    """end from e1.., the next node of each level or a smaller one, and n, the nodes of the message."""
    end = F.coalesce(F.element_at(F.array(*(f"e{i}" for i in range(1, depth + 1))), F.col("level")) - 1, F.col("n")).cast("int")
    return nodes.withColumn("end", end)


def _walk(table: pa.Table) -> pa.Table:
    """The nodes of one message, however deep, with a stack."""
    table = table.sort_by("key")
    rows = Rows()
    msg = table["msg_id"][0].as_py()
    for key, label, attrs, text in zip(table["key"].to_pylist(), table["label"].to_pylist(), table["attrs"].to_pylist(), table["text"].to_pylist(), strict=True):
        rows.close_to(key.count("."))
        rows.open(label, attrs, text)
    rows.close_to(0)
    return pa.Table.from_batches([rows.batch(msg)])


def _number_huge(elements: DataFrame, depth: int, partitions: int | None) -> DataFrame:
    """The same for messages of any size: a message is cut into ranges of keys, each numbered by itself; what a range
    needs of those before it (how many nodes, the last node of each level) and after it (the next node of each level) is
    a row for each range and message, from running windows over these few rows."""
    spark = elements.sparkSession
    parts = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranges = elements.repartitionByRange(parts, "msg_id", "key").sortWithinPartitions("msg_id", "key")
    # Kept, since ranges are drawn from a sample and a second run might draw others.
    rows = model.stored(ranges.select("*", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().alias("i"), F.size(F.split("key", "[.]")).alias("level")), "ranges")
    before = Window.partitionBy("msg_id").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    behind = Window.partitionBy("msg_id").orderBy("part").rowsBetween(1, Window.unboundedFollowing)
    heads = rows.groupBy("part", "msg_id").agg(F.min("i").alias("first"), F.count("*").alias("held"))
    heads = heads.select("part", "msg_id", "first", F.coalesce(F.sum("held").over(before), F.lit(0)).alias("offset"), F.sum("held").over(Window.partitionBy("msg_id")).alias("n"))
    rows = rows.join(heads, ["part", "msg_id"]).withColumn("pre", F.expr("CAST(i - first + 1 + offset AS INT)")).drop("i", "first", "offset", "key")
    here = lambda l: F.when(F.col("level") == l, F.struct("pre", "label"))
    under = lambda l: F.when(F.col("level") <= l, F.col("pre"))
    levels = range(1, depth + 1)
    carried = rows.groupBy("part", "msg_id").agg(*(F.max(here(i)).alias(f"b{i}") for i in levels), *(F.min(under(i)).alias(f"f{i}") for i in levels))
    carried = carried.select("part", "msg_id", *(F.max(f"b{i}").over(before).alias(f"b{i}") for i in levels), *(F.min(f"f{i}").over(behind).alias(f"f{i}") for i in levels))
    own = Window.partitionBy("part", "msg_id").orderBy("pre")
    so_far, after = own.rowsBetween(Window.unboundedPreceding, 0), own.rowsBetween(1, Window.unboundedFollowing)
    nodes = rows.withColumns({f"c{i}": F.max(here(i)).over(so_far) for i in levels} | {f"d{i}": F.min(under(i)).over(after) for i in levels}).join(carried, ["part", "msg_id"])
    last = lambda i: F.coalesce(f"c{i}", f"b{i}")
    nodes = nodes.select("part", "msg_id", "pre", "level", "label", "attrs", "text", "n", *(x for i in levels for x in (last(i)["pre"].alias(f"a{i}"), last(i)["label"].alias(f"l{i}"), F.coalesce(f"d{i}", f"f{i}").alias(f"e{i}"))))
    nodes = _ended(_placed(nodes, depth), depth).drop("n", *(f"e{i}" for i in levels))
    # Siblings of a label before this range: rows only where a parent's children lie in several ranges.
    kin = ["msg_id", "parent", "label"]
    earlier = nodes.groupBy("part", *kin).agg(F.count("*").alias("held"))
    earlier = earlier.withColumn("earlier", F.sum("held").over(Window.partitionBy(*kin).orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).filter("earlier IS NOT NULL").drop("held")
    nodes = nodes.withColumn("pos", F.row_number().over(Window.partitionBy("part", *kin).orderBy("pre"))).join(earlier, ["part", *kin], "left")
    return nodes.withColumn("pos", F.expr("CAST(pos + coalesce(earlier, 0) AS INT)")).select(*NODE_COLUMNS)


def build(spark: SparkSession, sf_dir: str, spec: TreeSpec, partitions: int | None = None) -> DataFrame:
    """The nodes of a family over the given tables."""
    return number_nodes(elements(spark, sf_dir, spec), spec.depth, partitions, spec.huge)


def elements(spark: SparkSession, sf_dir: str, spec: TreeSpec) -> DataFrame:
    """msg_id, key, label, attrs and text of a family's elements, not numbered yet."""
    for t in spec.tables:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)
    return spark.sql(spec.sql("spark"))


def duckdb_nodes(spec: TreeSpec) -> str:
    """Common table expressions el and n, the nodes, for DuckDB."""
    return f"""el AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY msg_id ORDER BY key) AS pre, len(string_split(key, '.')) AS level,
  CASE WHEN key LIKE '%.%' THEN regexp_replace(key, '[.][^.]*$', '') END AS up FROM ({spec.sql('duckdb')}) e),
en AS MATERIALIZED (SELECT a.msg_id, a.key, max(d.pre) AS "end" FROM (SELECT msg_id, pre, unnest([array_to_string(string_split(key, '.')[1:i], '.') FOR i IN range(1, level + 1)]) AS key FROM el) d
  JOIN el a ON a.msg_id = d.msg_id AND a.key = d.key GROUP BY a.msg_id, a.key),
n AS MATERIALIZED (SELECT el.msg_id, el.pre::INT AS pre, "end"::INT AS "end", el.level::INT AS level, coalesce(p.pre, 0)::INT AS parent, el.label, el.attrs, el.text,
  row_number() OVER (PARTITION BY el.msg_id, p.pre, el.label ORDER BY el.pre)::INT AS pos FROM el JOIN en ON en.msg_id = el.msg_id AND en.key = el.key LEFT JOIN el p ON p.msg_id = el.msg_id AND p.key = el.up)"""
