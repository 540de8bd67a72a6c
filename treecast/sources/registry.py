"""Subscriptions from files and tables."""

from __future__ import annotations

import json
from collections.abc import Iterable

from pyspark.sql import DataFrame

from treecast.lang.subscriptions import Subscription, parse_subscription


def load_subscriptions(rows: DataFrame | Iterable[str], extensions: bool = False) -> dict[int, Subscription]:
    """Subscriptions by id: from a table (query_id, text), or from lines that are JSON objects of the same members or
    bare subscriptions, which are numbered as they come. A catalog lives on the driver, so the table is collected."""
    if isinstance(rows, DataFrame):
        return {r["query_id"]: parse_subscription(r["text"], extensions) for r in rows.select("query_id", "text").collect()}
    out: dict[int, Subscription] = {}
    for line in rows:
        if not (line := line.strip()):
            continue
        if line.startswith("{"):
            row = json.loads(line)
            out[int(row["query_id"])] = parse_subscription(row["text"], extensions)
        else:
            out[max(out, default=0) + 1] = parse_subscription(line, extensions)
    return out
