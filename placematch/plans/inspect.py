"""What a plan does, read from its text: joins, exchanges, pushed filters, columns read."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame


def formatted(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def summary(df: DataFrame) -> dict:
    """Counts of operators, and the scans' columns and pushed filters."""
    text = formatted(df)
    tree = text.split("\n\n\n")[0]
    nodes = Counter(re.findall(r"\b(BroadcastHashJoin|SortMergeJoin|ShuffledHashJoin|BroadcastNestedLoopJoin|CartesianProduct|Exchange|BroadcastExchange|Window|HashAggregate|Sort|MapInArrow|ArrowEvalPython|Generate|Scan parquet)\b", tree))
    return {"nodes": dict(nodes), "read": re.findall(r"ReadSchema: struct<(.*?)>\n", text), "pushed": re.findall(r"PushedFilters: \[(.*?)\]", text)}
