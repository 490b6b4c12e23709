"""Wall time and processor time of a join's phases, from the status store; speed-ups between configurations."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from statistics import mean, pstdev

from pyspark.sql import DataFrame, SparkSession

from skewjoin.operators.joins import ALL_CONFIGS, JoinSpec, divided, entries, hash_join, sized
from skewjoin.operators.sizes import Size, size_of
from skewjoin.sources.tables import drain


def group_totals(spark: SparkSession, group: str) -> dict[str, int]:
    """Sums over the stages of one job group: processor nanoseconds and bytes written to shuffles.

    The listener bus is drained first, and only this group's stages are asked for: sums over all stages would shrink when
    the status store forgets old ones, and a walk through all of them takes longer than a short run.
    """
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    store, ids = sc.statusStore(), set()
    for job in spark.sparkContext.statusTracker().getJobIdsForGroup(group):
        stages = store.job(job).stageIds()
        ids |= {stages.apply(i) for i in range(stages.size())}
    gateway = spark.sparkContext._gateway
    no_quantiles, any_task = gateway.new_array(gateway.jvm.double, 0), gateway.jvm.java.util.ArrayList()
    out = {"cpu_ns": 0, "shuffle_bytes": 0}
    for stage in ids:
        attempts = store.stageData(stage, False, any_task, False, no_quantiles)
        for i in range(attempts.size()):
            out["cpu_ns"] += attempts.apply(i).executorCpuTime()
            out["shuffle_bytes"] += attempts.apply(i).shuffleWriteBytes()
    return out


def timed(spark: SparkSession, df: DataFrame) -> dict[str, float]:
    """Wall time, processor time and shuffled bytes of running df to its end."""
    sc, group = spark.sparkContext, f"timed-{uuid.uuid4().hex}"
    before = {k: sc.getLocalProperty(k) for k in ("spark.jobGroup.id", "spark.job.description", "spark.job.interruptOnCancel")}
    sc.setJobGroup(group, "timed")
    try:
        t = time.perf_counter()
        drain(df)
        wall = time.perf_counter() - t
    finally:
        for k, v in before.items():
            sc.setLocalProperty(k, v)
    return {"wall_ms": wall * 1000, **group_totals(spark, group)}


def repeated(spark: SparkSession, make: Callable[[], DataFrame], times: int = 3) -> dict[str, float]:
    """Mean, least and spread of the wall milliseconds of several runs of a fresh plan."""
    return averaged([timed(spark, make())["wall_ms"] for _ in range(times)])


def phases(spark: SparkSession, build: DataFrame, probe: DataFrame, config: str, on: str = "k", parts: int = 16, output: str = "count", sizes: tuple[Size | None, Size | None] = (None, None), **more) -> list[dict]:
    """partition, build and total of a configuration, each run to the end by itself; probe is total less build.

    Spark runs a build inside the join, so phases are measured as prefixes of the plan, not inside one run. Private
    partitions have no separate partition phase: their fragments are the partial aggregates of the build. Further
    arguments are hash_join's, as `times` for a probe that is counted already. sizes: the build's and what hash_join takes
    for it, where several configurations ask for them.
    """
    partitioning, store = ALL_CONFIGS[config]
    values = [c for c in build.columns if c != on]
    spec = sized(JoinSpec(on, store=store, partitioning=partitioning, parts=parts), sizes[0] or size_of(build))
    out = []
    if partitioning in ("latched", "radix"):
        out.append({"phase": "partition", **timed(spark, divided(build, probe, spec)[0])})
    dealt, _, cols = divided(build, probe, spec)
    out.append({"phase": "build", **timed(spark, dealt if store == "chain" else entries(dealt, [*cols, on], spec, values))})
    out.append({"phase": "total", **timed(spark, hash_join(build, probe, on, store=store, partitioning=partitioning, output=output, parts=parts, size=sizes[1], **more))})
    return [{"config": config, **row} for row in out]


def averaged(runs: list[float]) -> dict[str, float]:
    return {"mean": mean(runs), "min": min(runs), "sd": pstdev(runs)}


def speedup(base: float, other: float) -> float:
    return base / other if other else float("inf")


def shuffle_penalty(ordered: dict[str, float], shuffled: dict[str, float], measure: str = "wall_ms") -> float:
    """How many times a measure of the shuffled run exceeds that of the ordered one."""
    return shuffled[measure] / ordered[measure] if ordered[measure] else float("inf")
