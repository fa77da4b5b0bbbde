"""What a plan holds: operators, pushed filters, columns read."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> dict[str, int]:
    out: dict[str, int] = {}
    for name in re.findall(r"^[\s:+|*()\d-]*([A-Z][A-Za-z]+)", physical(df), re.M):
        out[name] = out.get(name, 0) + 1
    return out
