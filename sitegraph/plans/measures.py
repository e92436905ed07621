"""Cost and accuracy measures."""

from __future__ import annotations

import re
import threading
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sitegraph.operators.windows import operations_per_slide


def timed(df: DataFrame) -> float:
    """Seconds to compute every row, results discarded."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def speedup(baseline: float, optimized: float) -> float:
    return baseline / max(optimized, 1e-9)


def sequence_error(approx: DataFrame, exact: DataFrame, keys: list[str]) -> DataFrame:
    """missed, spurious and matched observations of ``approx`` against ``exact`` (both counted by n_obs)."""
    a, e = approx.select(*keys, F.col("n_obs").alias("a")), exact.select(*keys, F.col("n_obs").alias("e"))
    j = a.join(e, keys, "full_outer").select(F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("e", F.lit(0)).alias("e"))
    return j.agg(F.sum(F.greatest(F.col("e") - F.col("a"), F.lit(0))).alias("missed"), F.sum(F.greatest(F.col("a") - F.col("e"), F.lit(0))).alias("spurious"), F.sum(F.least("a", "e")).alias("matched"))


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def run_within(spark: SparkSession, make: Callable[[], DataFrame], seconds: float) -> dict:
    """Completion of one run: status ``completed``, ``timeout`` (its jobs are cancelled) or ``invalid`` (it refuses its arguments), and seconds."""
    sc, tag = spark.sparkContext, f"run-{uuid.uuid4().hex}"
    late = threading.Event()

    def stop() -> None:
        late.set()
        sc.cancelJobsWithTag(tag)

    timer = threading.Timer(seconds, stop)
    began = time.perf_counter()
    sc.addJobTag(tag)
    timer.start()
    try:
        df = make()
        if late.is_set():
            raise TimeoutError
        timed(df)
        status = "completed"
    except ValueError:
        status = "invalid"
    except Exception:
        if not late.is_set():
            raise
        status = "timeout"
    finally:
        timer.cancel()
        sc.removeJobTag(tag)
    return {"status": status, "seconds": round(time.perf_counter() - began, 3)}


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def plan_stats(df: DataFrame) -> dict[str, int]:
    """Nodes of the physical plan by kind."""
    t = plan_text(df)
    count = lambda p: len(re.findall(p, t))
    return {"exchanges": count(r"(?<!Broadcast)(?<!Reused)\bExchange "), "broadcasts": count(r"BroadcastExchange"), "joins": count(r"(?:SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin|BroadcastNestedLoopJoin|CartesianProduct)\b"), "python": count(r"(?:MapInArrow|MapInPandas|FlatMapGroupsInPandas|ArrowEvalPython|BatchEvalPython)\b")}


def logical_nodes(df: DataFrame, kind: str) -> int:
    """Nodes of a kind (Join, Aggregate, ...) in the plan as written, before any optimisation."""
    return len(re.findall(rf"(?m)^[\s:+\-]*{kind}\b", df._jdf.queryExecution().analyzed().toString()))


def shuffled_mb(spark: SparkSession) -> float:
    """MB that the executors have written to shuffles so far; the difference of two readings is what ran between them."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    e = sc.statusStore().executorList(True)
    return sum(e.apply(k).totalShuffleWrite() for k in range(e.size())) / 1e6


def state_rows(progress: list) -> int:
    """Largest number of rows that the state of a stream held, by its progress reports."""
    return max((sum(o["numRowsTotal"] for o in p["stateOperators"]) for p in progress), default=0)


def joins_per_broadcast(df: DataFrame, rounds: int = 1) -> int:
    """Joins that carry messages to their targets, counted in the plan of a step, times the rounds that it took."""
    return logical_nodes(df, "Join") * rounds


def throughput(records: int, seconds: float) -> float:
    return records / max(seconds, 1e-9)


__all__ = ["joins_per_broadcast", "logical_nodes", "operations_per_slide", "plan_stats", "plan_text", "run_within", "same_rows", "sequence_error", "shuffled_mb", "speedup", "state_rows", "throughput", "timed"]
