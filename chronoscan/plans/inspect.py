"""What a plan contains, for tests and for reading before a large run."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def operators(df: DataFrame) -> dict[str, int]:
    """How often each physical operator occurs."""
    out: dict[str, int] = {}
    for name in re.findall(r"^[\s:+|*()\d-]*([A-Z]\w+)", text(df), re.M):
        out[name] = out.get(name, 0) + 1
    return out


def warnings(df: DataFrame) -> list[str]:
    """Shapes that do not scale: cross products, windows over everything, unsplit Python rows."""
    plan = text(df)
    found = [w for w in ("CartesianProduct", "BatchEvalPython") if w in plan]
    if re.search(r"Window \[.*\], \[[^\[\]]*(ASC|DESC)[^\[\]]*\]\s*$", plan, re.M) and "SinglePartition" in plan:
        found.append("window in a single partition")
    return found


def scanned_columns(df: DataFrame) -> list[str]:
    """ReadSchema of each scan."""
    return re.findall(r"ReadSchema: struct<([^>]*)>", text(df))
