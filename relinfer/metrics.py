"""Measures of runs: time, memory, transport, sizes, scaling and agreement."""

from __future__ import annotations

import os
import threading
import time
from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators.api import infer
from .operators.client import client_pandas
from .plans.cost import EXPR_EDGES, relational_rows
from .plans.models import Model
from .plans.spec import ModelSpec, edge_count
from .sources.facts import discard


@dataclass
class Run:
    seconds: float
    peak_mb: float
    extra: dict = field(default_factory=dict)


def _held_mb(pids: list[int]) -> float:
    """Memory without files, in which pages that processes share count once."""
    total = 0
    for p in pids:
        try:
            with open(f"/proc/{p}/smaps_rollup") as f:
                total += sum(int(line.split()[1]) for line in f if line.startswith(("Pss_Anon:", "Pss_Shmem:")))
        except OSError:
            pass
    return total / 1024


def _whose(whose: str) -> list[int]:
    me = os.getpid()
    return [me] if whose == "client" else [p for p in _family(me) if p != me]


def idle_mb(whose: str = "engine") -> float:
    return _held_mb(_whose(whose))


def _family(pid: int) -> list[int]:
    out, todo = [], [pid]
    while todo:
        p = todo.pop()
        out.append(p)
        try:
            for t in os.listdir(f"/proc/{p}/task"):
                with open(f"/proc/{p}/task/{t}/children") as f:
                    todo += map(int, f.read().split())
        except OSError:
            pass
    return out


def measure(action: Callable[[], object], whose: str = "engine") -> Run:
    """Seconds and peak memory of an action, with what its processes held before (see `idle_mb`). whose: `engine` (the JVM and its Python workers) or `client` (this process)."""
    peak, stop = [0.0], threading.Event()

    def watch() -> None:
        while not stop.is_set():
            peak[0] = max(peak[0], _held_mb(_whose(whose)))
            time.sleep(0.01)

    t = threading.Thread(target=watch, daemon=True)
    t.start()
    began = time.perf_counter()
    action()
    seconds = time.perf_counter() - began
    stop.set()
    t.join()
    return Run(seconds, peak[0])


def scoring_time(df: DataFrame, whose: str = "engine") -> Run:
    """All rows of a scored frame, none kept."""
    return measure(lambda: discard(df), whose)


def transport_bytes(rows: int, n_inputs: int, n_outputs: int, width: int = 8) -> int:
    """What a client moves: inputs out, predictions back."""
    return width * rows * (n_inputs + n_outputs)


def slope(x: list[float], y: list[float]) -> float:
    """Exponent of growth: the slope of log y over log x."""
    return float(np.polyfit(np.log(x), np.log(y), 1)[0])


def sweep(facts: DataFrame, key: str, inputs: list[str], models: list[Model], rows: list[int], variants: list[str], joined: int = 10**7) -> list[tuple[ModelSpec, int, str, float]]:
    """(spec, rows, variant, seconds) of scoring the first `rows` keys, for `calibrate` and for growth with each parameter. Each first run is
    a warm-up. The relational variant is left out beyond so many joined rows, expressions where they would be unrolled too far."""
    out = []
    for n in rows:
        some = facts.where(F.col(key) < n).select(key, *inputs).repartition(12).cache()
        count = some.count()
        for m in models:
            for v in variants:
                if v == "relational" and relational_rows(m.spec, count)["joined_rows"] > joined or v == "expr" and edge_count(m.spec) > EXPR_EDGES:
                    continue
                once = (lambda m=m: client_pandas(some, m, inputs)) if v == "client" else (lambda m=m, v=v: discard(infer(some, m, inputs, variant=v, ids=[key], payload=[])))
                once()
                began = time.perf_counter()
                once()
                out.append((m.spec, count, v, time.perf_counter() - began))
        some.unpersist()
    return out


def agreement(a: DataFrame, b: DataFrame, ids: list[str], column: str = "prediction", tolerance: float = 1e-5) -> DataFrame:
    """One row: rows of both, largest absolute and relative difference, rows beyond the tolerance, rows that one side lacks."""
    j = a.select(*ids, F.col(column).alias("x"), F.lit(1).alias("in_a")).join(b.select(*ids, F.col(column).alias("y"), F.lit(1).alias("in_b")), ids, "full")
    d = F.abs(F.col("x") - F.col("y"))
    beyond = (d > tolerance) | (F.col("x").isNull() != F.col("y").isNull())
    return j.agg(
        F.count("*").alias("rows"), F.max(d).alias("max_abs"), F.max(F.try_divide(d, F.greatest(F.abs("x"), F.abs("y")))).alias("max_rel"),
        F.sum(F.coalesce(beyond, F.lit(False)).cast("long")).alias("beyond"), F.sum((F.col("in_a").isNull() | F.col("in_b").isNull()).cast("long")).alias("lacking"),
    )


def model_table_size(spec: ModelSpec) -> dict[str, int]:
    """Rows, columns and bytes of both encodings of the edge table."""
    n = edge_count(spec)
    return {"rows": n, "columns_pair": 16, "columns_unique": 14, "bytes_pair": 64 * n, "bytes_unique": 56 * n}


def joined_rows(df: DataFrame) -> int:
    """Rows that the joins of an executed frame put out, from Spark's own counters."""
    df._jdf.queryExecution().executedPlan()
    total, todo = 0, [df._jdf.queryExecution().executedPlan()]
    while todo:
        p = todo.pop()
        name = p.nodeName()
        if name == "AdaptiveSparkPlan":
            todo.append(p.executedPlan())
            continue
        if name.endswith("QueryStage"):
            todo.append(p.plan())
            continue
        if "Join" in name or "CartesianProduct" in name:
            m = p.metrics().get("numOutputRows")
            total += m.get().value() if m.isDefined() else 0
        kids = p.children()
        todo += [kids.apply(k) for k in range(kids.size())]
    return total
