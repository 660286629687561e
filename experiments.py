"""One processor against many, and what processors do: prints a JSON line for each run.

Each run is a Spark session of its own, ``local[1]`` or ``local[n]``, with its event log on; activity is read from the log
of that run alone. ``python experiments.py [sf_dir] [n]``.
"""

from __future__ import annotations

import glob
import json
import os
import subprocess
import sys
import tempfile

SF = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"
MANY = int(sys.argv[2]) if len(sys.argv) > 2 else 8


def run(what: str, cpus: int, log: str) -> None:
    """One session: warm up, then the timed run between two marks in its event log."""
    from pyspark.sql import SparkSession

    conf = {"spark.sql.shuffle.partitions": str(MANY), "spark.ui.enabled": "false", "spark.driver.memory": "8g", "spark.eventLog.enabled": "true", "spark.eventLog.dir": f"file://{log}", "spark.eventLog.rolling.enabled": "false", "spark.eventLog.compress": "false"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    import time

    from fragclosure import catalog
    from fragclosure.functions.algebra import BOOLEAN
    from fragclosure.measures import timed
    from fragclosure.operators import closure as cl
    from fragclosure.operators.ds import ds_connection
    from fragclosure.sources.graphs import random_relation
    from fragclosure.store import stored

    if what == "lanes":
        e = stored(random_relation(50, 2).df(spark, SF))
        f = lambda: cl.filtered_powers(e).df
    else:
        fg, a, b = catalog.net(spark, SF, {"3": "net3b", "5": "net5b", "8": "sized8"}[what])
        fg.complement(BOOLEAN)
        f = lambda: ds_connection(fg, a, b)
    f().count()
    spark.sparkContext.setLocalProperty("spark.job.description", "timed")
    began = int(time.time() * 1000)
    seconds, _ = timed(f, 3)
    print(json.dumps({"began": began, "ended": int(time.time() * 1000), "seconds": round(seconds, 3)}), flush=True)
    spark.stop()


def main() -> None:
    here = os.path.dirname(os.path.abspath(__file__))
    env = {**os.environ, "PYTHONPATH": here + os.pathsep + os.environ.get("PYTHONPATH", "")}
    found = {}
    for what in ("3", "5", "8", "lanes"):
        for cpus in (1, MANY):
            log = tempfile.mkdtemp()
            done = subprocess.run([sys.executable, __file__, SF, str(MANY), what, str(cpus), log], capture_output=True, text=True, env=env, cwd=here)
            if done.returncode:
                print(done.stderr[-2000:], file=sys.stderr)
                continue
            said = json.loads(done.stdout.strip().splitlines()[-1])
            found[what, cpus] = said, glob.glob(f"{log}/*")[0]
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from fragclosure import measures

    spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for (what, cpus), (said, log) in found.items():
        tasks = measures.activity(spark, log).where((F.col("start") >= said["began"]) & (F.col("end") <= said["ended"])).cache()
        p = measures.parallelism(tasks, cpus).first()
        ops = {r.op: r.s for r in tasks.groupBy("op").agg(F.round(F.sum(F.col("end") - F.col("start")) / 1000, 2).alias("s")).collect()}
        print(json.dumps({"run": what, "processors": cpus, "seconds": said["seconds"], "mean_busy": round(p.mean_busy, 3), "share_all_busy": round(p.share_all_busy, 3), "share_waiting": round(p.share_waiting, 3), "task_seconds": ops}))
    for what in ("3", "5", "8", "lanes"):
        if (what, 1) in found and (what, MANY) in found:
            print(json.dumps({"run": what, **{k: round(v, 3) for k, v in measures.speedup(found[what, 1][0]["seconds"], found[what, MANY][0]["seconds"], MANY).items()}}))


if __name__ == "__main__":
    run(sys.argv[3], int(sys.argv[4]), sys.argv[5]) if len(sys.argv) > 3 else main()
