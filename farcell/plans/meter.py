"""Cost and accuracy measures: CPU without input, page accesses, totals, summaries, predictors."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

RUN = "run string, algo string, qid long, cpu_ms double, pages long, wall_ms double, rows long"


class Meter:
    """Collects a row a query. cpu_ms is the driver's process time plus the executors' CPU time of the query's stages."""

    def __init__(self, spark: SparkSession):
        self.spark, self.rows = spark, []

    def _executor_cpu(self) -> float:
        context = self.spark.sparkContext
        stages = context._jsc.sc().statusStore().stageList(None, False, False, context._gateway.new_array(context._jvm.double, 0), None)
        return sum(stages.apply(i).executorCpuTime() for i in range(stages.size())) / 1e6

    def run(self, name: str, algo: str, qid: int, query: Callable[[], tuple[DataFrame, int]]) -> int:
        """query gives (answer, pages touched); the answer is counted."""
        try:
            before = self._executor_cpu()
        except Exception:  # the status store is not part of the public interface: fall back to driver time
            before = None
        cpu, wall = time.process_time(), time.perf_counter()
        frame, pages = query()
        rows = frame.count()
        wall, cpu = (time.perf_counter() - wall) * 1e3, (time.process_time() - cpu) * 1e3
        if before is not None:
            cpu += self._executor_cpu() - before
        self.rows.append((name, algo, qid, float(cpu), int(pages), float(wall), rows))
        return rows

    def frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, RUN)


def summary(runs: DataFrame) -> DataFrame:
    """Means a query, with the 5 and 95 percent points of pages."""
    return runs.groupBy("run", "algo").agg(
        F.count(F.lit(1)).alias("queries"), F.round(F.avg("cpu_ms"), 3).alias("cpu_ms"), F.round(F.avg("pages"), 3).alias("pages"),
        F.percentile("pages", 0.05).alias("p05"), F.percentile("pages", 0.95).alias("p95"),
    )


def total(runs: DataFrame, ms_per_page: float = 5.0) -> DataFrame:
    return runs.withColumn("total_ms", F.col("cpu_ms") + F.col("pages") * ms_per_page)


def gain(slow: float, fast: float) -> float:
    """Orders of magnitude between two costs."""
    return math.log10(slow / max(fast, 1e-9))


def predict_io(kind: str, n: int, m: int = 1, b: int = 170, memory: int = 1000) -> float:
    """Page accesses that the stated bounds give."""
    if kind == "mono_brute":
        return n * n / b
    if kind == "bi_brute":
        return n / b
    if kind == "bi_brute_disk":
        return m * n / b
    if kind == "hull":
        return n / b * max(1.0, math.log(max(2.0, n / (memory * b)), memory))
    raise ValueError(kind)
