"""Families of messages over the given tables: nodes, element graph, and SQL for checking, by name."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treecast import model
from treecast.grammar import ElementGraph
from treecast.sources import levels, markup

NAMES = (*levels.FAMILIES, "page_tree")
_KEPT: dict[tuple, DataFrame] = {}


def spec(family: str, v: int = 10, **knobs) -> levels.TreeSpec:
    """v: how many different values texts and buckets have."""
    make = levels.FAMILIES[family]
    return make(v, **knobs) if family in ("order_feed", "outline", "activity") else make(**knobs)


def graph(family: str, **knobs) -> ElementGraph:
    if family == "page_tree":
        return ElementGraph(markup.PAGE_EDGES, ["html"])
    own = spec(family, **knobs)
    return ElementGraph(own.edges, [own.root])


def nodes(spark: SparkSession, sf_dir: str, family: str, v: int = 10, level_cut: int | None = None, partitions: int | None = None, **knobs) -> DataFrame:
    """The nodes of a family; level_cut: nothing below this level."""
    if family == "page_tree":
        made = markup.html_to_nodes(spark.read.parquet(f"{sf_dir}/pages.parquet"), "html", "page_id")
    else:
        made = levels.build(spark, sf_dir, spec(family, v, **knobs), partitions)
    return made.filter(f"level <= {level_cut}") if level_cut else made


def kept(spark: SparkSession, sf_dir: str, family: str, v: int = 10, **knobs) -> DataFrame:
    """The same as a table bucketed by message, written once in a session however many queries read it."""
    v = v if family in ("order_feed", "outline", "activity") else 0
    key = (spark.sparkContext.applicationId, sf_dir, family, v, tuple(sorted(knobs.items())))
    if key not in _KEPT:
        n = int(spark.conf.get("spark.sql.shuffle.partitions"))
        whole = family not in ("page_tree", "territory")
        _KEPT[key] = model.kept(nodes(spark, sf_dir, family, v, partitions=n if whole else None, **knobs), n, clustered=whole)
    return _KEPT[key]


def sql(family: str, v: int = 10, **knobs) -> str:
    """Common table expressions that end in n, the nodes, for DuckDB."""
    return markup.page_tree_sql() if family == "page_tree" else levels.duckdb_nodes(spec(family, v, **knobs))
