"""What a query costs Spark: files and rows scanned, exchanges, bytes shuffled and spilled, and how evenly rows lie in tasks."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class PlanCosts:
    """Figures of one run; a task that ran again counts twice in all but `exchanges`."""

    rows: int
    scanned_files: int
    scanned_bytes: int
    scanned_rows: int
    kept_rows: int
    exchanges: int
    shuffled_bytes: int
    spilled_bytes: int


def _operators(plan) -> Iterator:
    """The plan's operators as they ran, below adaptive and query-stage wrappers; a reused exchange counts where it first stands."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        yield from _operators(plan.executedPlan())
    elif kind.endswith("QueryStageExec"):
        yield from _operators(plan.plan())
    elif kind != "ReusedExchangeExec":
        yield kind, plan
        children = plan.children()
        for i in range(children.size()):
            yield from _operators(children.apply(i))


def _metric(plan, name: str) -> int:
    found = plan.metrics().get(name)
    return int(found.get().value()) if found.isDefined() else 0


def plan_costs(df: DataFrame) -> PlanCosts:
    """Run `df` to its end, keep no row, and read the figures off the plan that ran.

    `scanned_rows` are those of the row groups and pages that the scan could not rule out by their statistics and bloom filters; `kept_rows` pass
    the filters right above the scans.
    """
    execution = df._jdf.queryExecution()
    rows = execution.toRdd().count()
    ran = list(_operators(execution.executedPlan()))

    def total(metric: str, *kinds: str) -> int:
        return sum(_metric(p, metric) for kind, p in ran if kind in kinds or not kinds)

    scan = "FileSourceScanExec"
    kept = 0
    for i, (kind, _) in enumerate(ran):
        if kind == scan:
            above = next((p for k, p in reversed(ran[max(i - 4, 0) : i]) if k == "FilterExec"), None)
            kept += _metric(above, "numOutputRows") if above is not None else _metric(ran[i][1], "numOutputRows")
    return PlanCosts(
        rows, total("numFiles", scan), total("filesSize", scan), total("numOutputRows", scan), kept,
        sum(kind in ("ShuffleExchangeExec", "BroadcastExchangeExec") for kind, _ in ran), total("shuffleBytesWritten", "ShuffleExchangeExec"), total("spillSize"),
    )


def task_skew(df: DataFrame) -> DataFrame:
    """One row: tasks with rows, rows of the fullest task, and of the median one."""
    each = df.groupBy(F.spark_partition_id().alias("task")).agg(F.count("*").alias("rows"))
    return each.agg(F.count("*").alias("tasks"), F.max("rows").alias("fullest"), F.percentile("rows", F.lit(0.5)).alias("median"))
