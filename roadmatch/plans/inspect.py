"""What a plan will do: used by tests and the bench to hold plans to their promises."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> dict[str, int]:
    """How often each kind of operator occurs in the physical plan."""
    out: dict[str, int] = {}
    for name in re.findall(r"^[\s:|+\-*]*(?:\(\d+\)\s*)?([A-Z][A-Za-z]+)", physical(df), re.M):
        out[name] = out.get(name, 0) + 1
    return out


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", physical(df))
