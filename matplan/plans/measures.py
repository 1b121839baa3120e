"""Cost measures read off a physical plan: passes over the input, rounds of communication, operators."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame

_NODE = re.compile(r"^[\s:+\-]*(?:\*\(\d+\) ?)?([A-Z]\w+)", re.M)
SCANS, PYTHON = ("FileScan", "BatchScan", "Range", "LocalTableScan"), ("MapInArrow", "MapInPandas", "FlatMapGroupsInArrow", "FlatMapGroupsInPandas", "ArrowEvalPython", "BatchEvalPython")


def plan_measures(df: DataFrame) -> dict[str, int]:
    """scans, exchanges (shuffles), broadcasts, python (Python steps), operators. A finished adaptive plan counts as it
    ran; one not yet run counts as planned, where a scan used twice counts twice."""
    text = df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    found = Counter(_NODE.findall(text))
    pick = lambda names: sum(found[k] for k in names)
    return {"scans": pick(SCANS), "exchanges": found["Exchange"], "broadcasts": found["BroadcastExchange"], "python": pick(PYTHON), "operators": sum(found.values()) - found["AdaptiveSparkPlan"]}
