"""What a plan does: its text, and the counts of the nodes that move or rebuild data."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def formatted(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def nodes(df: DataFrame) -> Counter:
    """Physical operators by name, before adaptive changes."""
    text = df._jdf.queryExecution().sparkPlan().toString()
    return Counter(m for m in re.findall(r"^[\s:+\-|]*(?:\*\(\d+\) )?([A-Za-z]+)", text, re.M))


def moved(df: DataFrame) -> dict[str, int]:
    """Runs a plan and adds up what its nodes told: bytes shuffled and broadcast, bytes spilled, rows of the result."""
    execution = df._jdf.queryExecution()
    out = {"rows": execution.toRdd().count(), "shuffled": 0, "broadcast": 0, "spilled": 0}
    seen = set()

    def walk(node) -> None:
        kind = node.getClass().getSimpleName()
        if node.id() in seen:
            return
        seen.add(node.id())
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        metrics = node.metrics()
        for name, total in (("shuffleBytesWritten", "shuffled"), ("spillSize", "spilled")):
            if metrics.contains(name):
                out[total] += max(0, metrics.apply(name).value())
        if kind == "BroadcastExchangeExec":
            out["broadcast"] += metrics.apply("dataSize").value()
        children = node.children()
        for k in range(children.size()):
            walk(children.apply(k))

    walk(execution.executedPlan())
    return out
