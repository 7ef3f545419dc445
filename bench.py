"""Headline runs: one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the cores; BENCH_FULL=1 adds the whole grid.

Memory is measured in a JVM of its own for each run, over 100,000 facts at sf0.1: what the run needs beyond the idle engine (or
beyond the idle client). The relational variant runs where its joined rows stay below a limit, on a tenth of the facts where the
name ends in _tenth; what stays out is listed with its joined rows.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

import numpy as np  # noqa: E402, F401  before the thread setting below
from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from relinfer import workloads as W  # noqa: E402, N812
from relinfer.metrics import idle_mb, measure  # noqa: E402
from relinfer.operators.api import infer  # noqa: E402
from relinfer.plans.cost import relational_rows  # noqa: E402
from relinfer.plans.models import make_dense, make_lstm  # noqa: E402
from relinfer.sources.facts import discard  # noqa: E402

DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
FULL = os.environ.get("BENCH_FULL") == "1"
#: Joined rows up to which the relational variant runs here, in the memory bench, and up to which a run is repeated.
RELATIONAL, RELATIONAL_MEMORY, REPEATED = 2 * 10**8, 4 * 10**8, 2 * 10**7
MEMORY = [("dense", 32, 4), ("dense", 128, 4), ("dense", 512, 4), ("lstm", 128, 0)]
SERIES = ["s0", "s1", "s2"]
#: Seconds after which no further run begins; what is left out is listed. BENCH_FULL=1 has no limit.
SECONDS = float(os.environ.get("BENCH_SECONDS", "inf" if FULL else "420"))
BEGAN = time.monotonic()


def late(share: float = 1.0) -> bool:
    return time.monotonic() - BEGAN > SECONDS * share


def session(memory: str) -> SparkSession:
    os.environ.setdefault("OMP_NUM_THREADS", "1")  # for the workers: tasks fill the cores already; this process has its threads
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.driver.memory", memory)
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def one_memory(kind: str, width: int, depth: int, variant: str) -> None:
    """In a process of its own: seconds, and memory beyond the idle one, of one run of one variant."""
    from relinfer.operators.client import client_pandas

    spark = session("1g")
    if kind == "dense":
        facts, model, inputs, key = W.events_memory(spark, DIR), make_dense(width, depth), W.FEATURES, "event_id"
    else:
        facts, model, inputs, key = W.sine_series(spark, DIR), make_lstm(width), SERIES, "event_id"
    facts = facts.repartition(12).cache()
    rows = facts.count()
    discard(facts.mapInArrow(lambda batches: batches, facts.schema))  # workers are there before the run
    whose = "client" if variant == "client" else "engine"
    if variant == "client":
        facts.limit(10).toPandas()
        action = lambda: client_pandas(facts.select(*inputs), model, inputs)
    else:
        action = lambda: discard(infer(facts, model, inputs, variant=variant, ids=[key], payload=[]))
    spark.sparkContext._jvm.System.gc()
    time.sleep(0.5)
    idle = idle_mb(whose)
    run = measure(action, whose)
    print("MEMORY", json.dumps({"rows": rows, "seconds": round(run.seconds, 3), "idle_mb": round(idle, 1), "beyond_idle_mb": round(max(0.0, run.peak_mb - idle), 1)}), flush=True)
    spark.stop()


def memory_bench(rows: int) -> tuple[dict, list[str]]:
    found, out = {}, []
    for kind, width, depth in MEMORY:
        model = make_dense(width, depth) if kind == "dense" else make_lstm(width)
        for v in ("native", "runtime", "client", "relational"):
            name = f"{kind}_{width}_{depth}_{v}" if depth else f"{kind}_{width}_{v}"
            if v == "relational" and (n := relational_rows(model.spec, rows)["joined_rows"]) > RELATIONAL_MEMORY:
                out.append(f"memory_{name}: {n:.2g} joined rows")
                continue
            if late():
                out.append(f"memory_{name}: time")
                continue
            said = subprocess.run([sys.executable, os.path.abspath(__file__), "--memory", kind, str(width), str(depth), v], capture_output=True, text=True, timeout=300)
            found[name] = json.loads(said.stdout.rpartition("MEMORY ")[2] or "null")
    return found, out


def main() -> None:
    spark = session("16g")
    facts = W.lineitem_minmax(spark, DIR).withColumn("rid", F.monotonically_increasing_id()).repartition(12).cache()
    series = W.sine_series(spark, DIR).repartition(12).cache()
    n, n_series = facts.count(), series.count()
    times: dict[str, float] = {}
    skipped: list[str] = []

    def run(name: str, df, model, inputs: list[str], variant: str, key: str, rows: int, **options) -> None:
        if late(0.6):
            skipped.append(f"{name}: time")
            return
        joined = relational_rows(model.spec, rows)["joined_rows"] if variant == "relational" else 0
        if joined > RELATIONAL:
            if not name.endswith("_tenth"):
                run(f"{name}_tenth", df.where(F.col(key) % 10 == 0), model, inputs, variant, key, rows // 10, **options)
            else:
                skipped.append(f"{name}: {joined:.2g} joined rows")
            return

        def once() -> None:
            if variant == "client":
                from relinfer.operators.client import client_pandas

                client_pandas(df.select(*inputs), model, inputs, **options)
            else:
                discard(infer(df, model, inputs, variant=variant, ids=[key], payload=[], **options))

        if joined <= REPEATED:
            once()
        times[name] = round(min(measure(once).seconds for _ in range(2 if joined <= REPEATED else 1)), 3)

    grid = [(w, d) for w in (32, 128, 512) for d in (2, 4, 8)] if FULL else [(8, 2), (32, 2), (32, 4), (128, 4), (512, 4)]
    variants = ("native", "runtime", "udf", "client", "relational", "expr")
    for w, d in grid:
        for v in variants:
            if v == "expr" and w > 32:
                continue
            if v == "expr" and w == 32 and d > 2:
                continue
            run(f"dense_{w}_{d}_{v}", facts, make_dense(w, d), W.FEATURES, v, "rid", n)
    for w in (32, 128, 512) if FULL else (32, 128):
        for v in ("native", "runtime", "udf", "client", "relational"):
            run(f"lstm_{w}_{v}", series, make_lstm(w), SERIES, v, "event_id", n_series)
    # aggregation behind inference: inside the engine, by a function, and at the client
    from relinfer.operators.client import client_pipeline

    keyed = facts.withColumn("g", F.col("rid") % 7)
    for w in (32, 512):
        m = make_dense(w, 4)
        for v in ("native", "runtime", "udf"):
            times[f"dense_{w}_4_{v}_then_agg"] = round(measure(lambda m=m, v=v: infer(keyed, m, W.FEATURES, variant=v).groupBy("g").agg(F.avg("prediction")).collect()).seconds, 3)
        times[f"dense_{w}_4_client_then_agg"] = round(measure(lambda m=m: client_pipeline(keyed.select("g", *W.FEATURES), m, W.FEATURES, ["g"])).seconds, 3)
    spark.stop()
    memory, more = memory_bench(n_series)
    skipped += more
    print(json.dumps({"metric": "inference_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "rows": n, "memory": memory, "not_run": skipped, "sf": DIR.rpartition("sf")[2]}))


if __name__ == "__main__":
    if sys.argv[1:2] == ["--memory"]:
        one_memory(sys.argv[2], int(sys.argv[3]), int(sys.argv[4]), sys.argv[5])
    else:
        main()
