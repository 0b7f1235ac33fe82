"""What a query really read, from its executed plan; and partition balance."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def scan_metrics(df: DataFrame) -> dict[str, int]:
    """Run df and sum its file scans' rows, files and bytes (rows after pruning of files and row groups, before filters)."""
    execution = df._jdf.queryExecution()
    execution.toRdd().count()  # the plan itself, so that its metrics are filled
    out = {"numOutputRows": 0, "numFiles": 0, "filesSize": 0}
    todo = [execution.executedPlan()]
    while todo:
        node = todo.pop()
        name = node.nodeName()
        if name.startswith("AdaptiveSparkPlan"):
            todo.append(node.executedPlan())
            continue
        if hasattr(node, "plan") and name.endswith("QueryStage"):
            todo.append(node.plan())
            continue
        if name.startswith("Scan"):
            metrics = node.metrics()
            for k in out:
                found = metrics.get(k)
                if found.isDefined():
                    out[k] += int(found.get().value())
        children = node.children()
        todo += [children.apply(i) for i in range(children.size())]
    return out


def balance(leaves: DataFrame) -> DataFrame:
    """Largest, mean, smallest and standard deviation of leaves' points (n_points)."""
    return leaves.agg(F.max("n_points").alias("largest"), F.avg("n_points").alias("mean"), F.min("n_points").alias("smallest"), F.stddev_pop("n_points").alias("deviation"))
