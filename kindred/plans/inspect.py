"""What a plan must show: used by tests and when iterating on a query."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def has_slot_equi_join(df: DataFrame) -> bool:
    """slot is among the keys of an equi-join and no nested loop stands in for it."""
    plan = text(df)
    keys = re.findall(r"Left keys \[\d+\]: \[([^\]]*)\]", plan)
    return any("slot" in k for k in keys) and "NestedLoop" not in plan and "CartesianProduct" not in plan


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"^\(\d+\) Exchange", text(df), re.M))


def runs_python(df: DataFrame) -> bool:
    return bool(re.search(r"Python|Pandas|Arrow(?!Eval$)", text(df)))
