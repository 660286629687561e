"""Headline queries of the closure engine, timed. Prints one JSON line.

Names say what they stand for: ``full_*`` the engines on six random relations, ``ds_*`` a selective question over
3, 5 and 8 fragments, all fragments side by side (``many``) or one after another (``one``), and the same question
without fragments (``whole``). Short ones are the best of three runs, warm.
"""

from __future__ import annotations

import json
import os
import sys

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    os.environ["PYTHONPATH"] = os.path.dirname(os.path.abspath(__file__)) + os.pathsep + os.environ.get("PYTHONPATH", "")
    from pyspark.sql import SparkSession

    conf = {"spark.sql.shuffle.partitions": CPUS, "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": "16g", "spark.sql.adaptive.coalescePartitions.enabled": "true"}
    spark = SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from fragclosure import catalog
    from fragclosure.functions.algebra import BOOLEAN, MINCOST
    from fragclosure.measures import timed
    from fragclosure.operators import closure as cl
    from fragclosure.operators.ds import ds_central, ds_connection, ds_min_cost
    from fragclosure.sources.graphs import NETWORKS, RELATIONS, random_relation
    from fragclosure.store import stored

    found: dict[str, float] = {}

    def clock(name: str, f, runs: int = 1) -> None:
        try:
            found[name] = round(timed(f, runs)[0], 3)
        except Exception as e:  # one that fails must not hide the others
            print(f"{name}: {e}", file=sys.stderr)

    relations = {n: stored(random_relation(*p).df(spark, SF)) for n, p in RELATIONS.items()}
    for engine in ("smart_delta", "power_split_2", "filtered_powers_7"):
        cl.ENGINES[engine](relations["R50-1"]).df.count()  # compile once
    for name, e in relations.items():
        for engine in ("smart_delta", "power_split_2", "filtered_powers_7"):
            if (name, engine) != ("R100-2", "filtered_powers_7"):  # which the published table leaves out too
                clock(f"full_{engine}_{name}", lambda e=e, engine=engine: cl.ENGINES[engine](e).df)
    for f, name in ((3, "net3b"), (5, "net5b"), (8, "sized8")):
        fg, a, b = catalog.net(spark, SF, name)
        clock(f"complement_{f}", lambda fg=fg: fg.complement(BOOLEAN))
        fg.complement(MINCOST)
        clock(f"ds_many_{f}", lambda fg=fg, a=a, b=b: ds_connection(fg, a, b), 3)
        clock(f"ds_one_{f}", lambda fg=fg, a=a, b=b: ds_central(fg, a, b), 2)
        clock(f"ds_cost_{f}", lambda fg=fg, a=a, b=b: ds_min_cost(fg, a, b), 2)
        e = stored(NETWORKS[name][0].df(spark, SF).drop("frag"))
        clock(f"whole_{f}", lambda e=e, a=a, b=b: cl.connection(e, a, b))
    for q in ("ds_min_cost_region", "ds_bom_hierarchy", "update_stream_final", "doc_components", "disconnection_sets"):
        clock(q, lambda q=q: catalog.QUERIES[q](spark, SF))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sf": SF.rstrip("/").rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
