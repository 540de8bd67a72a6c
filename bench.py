"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Sizes are those of the experiments: 5,000 subscriptions on flat messages, 10,000 and 20,000 on recursive ones. The plan
(plan_*) runs over every message of the tables, results to a sink that drops them, after a first run over a part that is
not counted; per_message_ms is the time of all subscriptions together for one message, nodes stored (parsing excluded).
The kernel (kernel_*), which counts and times single operators, runs over about $BENCH_MESSAGES messages (200, as the
experiments do), dealt over all cores; its per_message_ms is the time in one thread. BENCH_Q_FLAT and BENCH_Q_REC set
other sizes."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
MESSAGES = int(os.environ.get("BENCH_MESSAGES", "200"))


def session() -> SparkSession:
    return (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "10g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.warehouse.dir", "/tmp/treecast-warehouse")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )


def timed(df) -> float:
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def main() -> None:
    from treecast import model, plans, share, sources
    from treecast.workload import experiments, subscriptions

    spark = session()
    spark.sparkContext.setLogLevel("ERROR")
    parts = 2 * int(CPUS)
    seconds: dict[str, float] = {}
    per_message: dict[str, float] = {}
    work: dict[str, dict[str, float]] = {}
    plan_counts: dict[str, dict[str, int]] = {}
    q_flat, q_rec = int(os.environ.get("BENCH_Q_FLAT", experiments.Q_FLAT)), int(os.environ.get("BENCH_Q_REC", experiments.Q_REC))
    ways = (("none", "per_query"), ("query", "per_query"), ("grammar", "per_query"), ("grammar", "shared"))
    for family, d1, sizes in (("order_feed", 2, (q_flat,)), ("outline", 3, (q_rec, 2 * q_rec))):
        began = time.time()
        nodes = model.kept(sources.nodes(spark, SF, family, 100, partitions=parts), parts, clustered=True)
        seconds[f"nodes_{family}"] = time.time() - began
        n = nodes.select("msg_id").distinct().count()
        some = model.kept(nodes.filter(f"msg_id % {max(1, n // MESSAGES)} = 0"), parts)
        m = some.select("msg_id").distinct().count()
        every = subscriptions(sources.graph(family), sizes[-1], d1=d1, v=100)
        for q in sizes:
            subs = dict(enumerate(every[:q], 1))
            for opt, post in ways if q == sizes[0] else ways[2:]:
                catalog = experiments.catalog(family, subs, "for_where_return", opt, post)
                if q == sizes[0]:
                    plan_counts[f"{family}_{q}_{opt}"] = {f"{o}_{how}": k for (o, how), k in catalog.profile().items()}
                if post == "shared" and q == sizes[0]:
                    timed(plans.run(some, catalog))
                    seconds[f"plan_shared_{family}"] = timed(plans.run(nodes, catalog))
                    per_message[f"plan_shared_{family}_{q}"] = 1000 * seconds[f"plan_shared_{family}"] / n
                name = f"kernel_{post}_{opt}_{family}_{q}"
                began = time.time()
                rows = {(r["what"], r["name"]): r["value"] for r in share.profile(some, catalog).collect()}
                seconds[name] = time.time() - began
                per_message[name] = rows["ms", "total"] / m
                work[name] = {(k if what == "work" else f"ms_{k}"): round(v / m, 2) for (what, k), v in rows.items()}
    total = sum(seconds.values())
    short = lambda d: {k: round(v, 2) for k, v in d.items()}
    print(json.dumps({"metric": "treecast_headline", "value": round(total, 2), "unit": "sec", "queries": short(seconds), "sf": os.path.basename(SF.rstrip("/")), "per_message_ms": short(per_message), "per_message_work": work, "plans": plan_counts, "spark": spark.version, "cpus": CPUS}))


if __name__ == "__main__":
    main()
