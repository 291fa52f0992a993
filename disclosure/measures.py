"""Cost and conformance measures."""

from __future__ import annotations

import math
import time
from statistics import mean

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.lineage import _list, _name


def run(df: DataFrame) -> None:
    """Execute a whole query and throw the result away."""
    df.write.format("noop").mode("overwrite").save()


def elapsed(df: DataFrame, runs: int = 6, drop: int = 1, sink: str = "noop") -> float:
    """Mean seconds of the runs after the first `drop` (G1)."""
    took = []
    for _ in range(runs):
        at = time.perf_counter()
        run(df) if sink == "noop" else df.collect()
        took.append(time.perf_counter() - at)
    return mean(took[drop:])


def _stages(spark: SparkSession) -> dict[tuple[int, int], tuple[float, int, int, int]]:
    store = spark.sparkContext._jsc.sc().statusStore()
    out = {}
    gateway = spark.sparkContext._gateway
    listed = store.stageList(gateway.jvm.java.util.ArrayList(), False, False, gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList())
    for i in range(listed.size()):
        s = listed.apply(i)
        out[(s.stageId(), s.attemptId())] = (s.executorCpuTime() / 1e9, s.inputRecords(), s.inputBytes(), s.shuffleWriteBytes())
    return out


def io(df: DataFrame) -> dict[str, float]:
    """CPU seconds of the executors, records and bytes read, and bytes shuffled by one run."""
    spark = df.sparkSession
    before = _stages(spark)
    run(df)
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(10_000)
    new = [v for k, v in _stages(spark).items() if k not in before]
    return {name: sum(v[i] for v in new) for i, name in enumerate(("cpu_s", "records_read", "bytes_read", "shuffle_bytes"))}


def cpu_seconds(df: DataFrame) -> float:
    return io(df)["cpu_s"]


def rewrite_ms(session, text: str, app: str, fresh: bool = True) -> float:
    """Driver milliseconds from query text to the analysed plan over protected tables; no job runs."""
    if fresh:
        session.close()
    at = time.perf_counter()
    session.sql(text, app=app)
    return (time.perf_counter() - at) * 1000


def overhead(protected: float, plain: float) -> float:
    """Ratio of protected to plain time."""
    return protected / plain if plain else math.inf


def selectivity(df: DataFrame, test: Column) -> float:
    """Share of rows for which a test is true."""
    return df.agg(F.avg(F.when(test, 1.0).otherwise(0.0))).first()[0] or 0.0


def effective_selectivity(shares: list[float]) -> float:
    """Share of rows with some visible category, if categories are independent."""
    return 1 - math.prod(1 - s for s in shares)


def joins_in_plan(df: DataFrame) -> int:
    """Join nodes of the optimised plan."""

    def count(node) -> int:
        return (_name(node) == "Join") + sum(count(c) for c in _list(node.children()))

    return count(df._jdf.queryExecution().optimizedPlan())


def bytes_of(spark: SparkSession, path: str) -> int:
    """Stored bytes of a path."""
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(target).getLength()


def leak_report(df: DataFrame, truth: DataFrame) -> dict[str, int]:
    """Rows shown that the definition does not have, and rows missing; both must be 0."""
    return {"leaked": df.exceptAll(truth).count(), "suppressed": truth.exceptAll(df).count()}


def physical_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()
