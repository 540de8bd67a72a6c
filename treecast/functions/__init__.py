"""Functions for SQL and DataFrames: values, lists, matching as a table function, and the views of a session."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf

from treecast.automaton import Automaton
from treecast.lang.paths import parse_path
from treecast.sources.markup import read_xml


@arrow_udf(T.DoubleType())
def text_number(text: pa.Array) -> pa.Array:
    """The number that a text reads as, in the way tests compare values; null where it reads as none."""
    trimmed = pc.utf8_trim_whitespace(text)
    fits = pc.match_substring_regex(trimmed, r"^[+-]?([0-9]+\.?[0-9]*|\.[0-9]+)([eE][+-]?[0-9]+)?$")
    return pc.cast(pc.if_else(fits, trimmed, None), pa.float64())


@pandas_udf(T.ArrayType(T.IntegerType()))
def group_lists(node: pd.Series) -> list[int]:
    """Aggregate: the different nodes of a group in document order. F.array_sort(F.collect_set(...)) does the same
    within the JVM; this is for windows and frames that it can't be used in."""
    return sorted(set(node.dropna().astype(int)))


@udtf(returnType=T.StructType([T.StructField("path", T.StringType()), T.StructField("last", T.IntegerType()), T.StructField("fields", T.ArrayType(T.IntegerType()))]))
class treecast_match:  # noqa: N801 (named as SQL calls it)
    """treecast_match(xml, paths): the tuples of each path (separated by spaces) in one XML message."""

    def eval(self, xml: str, paths: str) -> Iterator[tuple[str, int, list[int]]]:
        if not xml or not paths:
            return
        own = {i: p for i, p in enumerate(paths.split())}
        machine = Automaton.build({i: parse_path(p) for i, p in own.items()})
        for row in read_xml(xml).rows:
            for i, at in machine.run(row[5].split("/")):
                yield own[i], row[0], [row[6][level - 1] for level in at]


def props_to_attrs(props: str | Column) -> Column:
    """A JSON object as attributes: its members by name, values as text."""
    return F.from_json(F.col(props) if isinstance(props, str) else props, "map<string,string>")


def register(spark: SparkSession) -> None:
    """Make the functions known to SQL."""
    spark.udf.register("text_number", text_number)
    spark.udtf.register("treecast_match", treecast_match)


def register_views(nodes: DataFrame | None = None, streams: DataFrame | None = None, extracts: DataFrame | None = None, prefix: str = "treecast_") -> list[str]:
    """Temporary views treecast_nodes, treecast_streams and treecast_extracts, of those that are given."""
    made = []
    for name, df in (("nodes", nodes), ("streams", streams), ("extracts", extracts)):
        if df is not None:
            df.createOrReplaceTempView(prefix + name)
            made.append(prefix + name)
    return made
