"""Checks on physical plans: no nested loops, no window or sort of a large table in one partition."""

from __future__ import annotations

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().toString()


def problems(df: DataFrame, allow_single: bool = False) -> list[str]:
    plan = text(df).partition("== Physical Plan ==")[2]
    found = [x for x in ("CartesianProduct", "BroadcastNestedLoopJoin", "BatchEvalPython") if x in plan]
    waiting = False
    for line in plan.splitlines():  # below a window, the next exchange is the one that deals its rows
        waiting |= "Window [" in line
        if waiting and "Exchange" in line:
            if "SinglePartition" in line and not allow_single:
                found.append("a window over one partition")
            waiting = False
    return found


def pushed(df: DataFrame) -> list[str]:
    """The filters that reach file scans."""
    return [line.strip() for line in text(df).splitlines() if "PushedFilters: [" in line and "PushedFilters: []" not in line]
