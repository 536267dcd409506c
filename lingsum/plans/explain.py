"""Facts of a physical plan that tests assert."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def explain_facts(df: DataFrame) -> dict:
    text = plan_text(df)
    head = text.split("\n\n")[0]
    return {
        "exchanges": len(re.findall(r"\bExchange\b", head)),
        "broadcasts": len(re.findall(r"BroadcastExchange", head)),
        "python": len(re.findall(r"Python|Pandas|Arrow", head)),
        "nested_loops": len(re.findall(r"NestedLoop|CartesianProduct", head)),
        "pushed": re.findall(r"PushedFilters: \[(.*?)\]", text),
        "read": re.findall(r"ReadSchema: (.*)", text),
    }
