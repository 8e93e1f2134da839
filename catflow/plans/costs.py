"""Costs of a plan as numbers: what is scanned, moved and broadcast."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def plan_costs(df: DataFrame, run: bool = True) -> DataFrame:
    """node, times: how often each costly kind of node stands in the plan (after adaptive planning, if run)."""
    if run:
        df.write.format("noop").mode("overwrite").save()
    text = df._jdf.queryExecution().executedPlan().toString()
    kinds = ("Scan parquet", "Exchange", "BroadcastExchange", "BroadcastHashJoin", "SortMergeJoin", "ShuffledHashJoin", "HashAggregate", "Generate", "MapInArrow", "WholeStageCodegen")
    found = [(k, len(re.findall(rf"(?<![A-Za-z]){k}(?![A-Za-z])", text))) for k in kinds]
    return df.sparkSession.createDataFrame(found, "node string, times int")
