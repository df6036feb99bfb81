"""What a plan costs: wall time, shuffled bytes, rows read and written, and the pairs that a join verifies."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairforge.operators import simjoin


def stage_totals(spark: SparkSession) -> dict[str, int]:
    """Sums over the stages that this application still remembers: tasks, input rows, shuffled and spilled bytes, executor CPU in ns."""
    jvm, sc = spark.sparkContext._jvm, spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(10_000)
    none = spark.sparkContext._gateway.new_array(jvm.double, 0)
    stages = sc.statusStore().stageList(None, False, False, none, jvm.java.util.ArrayList())
    out = dict.fromkeys(("tasks", "input_rows", "shuffle_write_bytes", "shuffle_read_bytes", "spill_bytes", "cpu_ns"), 0)
    for i in range(stages.length()):
        s = stages.apply(i)
        for k, v in zip(out, (s.numCompleteTasks(), s.inputRecords(), s.shuffleWriteBytes(), s.shuffleReadBytes(), s.diskBytesSpilled(), s.executorCpuTime())):
            out[k] += v
    return out


def measure(spark: SparkSession, build: Callable[[], DataFrame]) -> dict[str, float]:
    """Builds a plan, runs it without keeping the result, and returns wall_s, rows_out and the totals of its stages."""
    before, at = stage_totals(spark), time.time()
    n = build().count()
    wall = time.time() - at
    after = stage_totals(spark)
    return {"wall_s": wall, "rows_out": n} | {k: max(0, after[k] - before[k]) for k in after}


def verified_pairs(lt: DataFrame, rt: DataFrame, ks: Sequence[int]) -> DataFrame:
    """k, n_verified (pairs whose exact overlap is computed), n_pairs (those that pass) of the prefix join of ordered token sets at each threshold."""
    out = None
    for k in ks:
        one = simjoin.overlap_verified(lt, rt, k).agg(F.count("*").alias("n_verified"), F.count_if(F.col("shared") >= k).alias("n_pairs")).select(F.lit(k).cast("long").alias("k"), "n_verified", "n_pairs")
        out = one if out is None else out.unionByName(one)
    return out
