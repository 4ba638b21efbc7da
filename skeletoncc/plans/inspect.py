"""Look at physical plans from tests and benches."""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame

NODE = re.compile(r"^[\s:+\-*()0-9]*([A-Z][A-Za-z]+)", re.MULTILINE)


def plan_text(df: DataFrame) -> str:
    """The executed plan as text."""
    return df._jdf.queryExecution().executedPlan().toString()


def plan_counts(df: DataFrame) -> Counter:
    """How often each physical operator occurs."""
    return Counter(NODE.findall(plan_text(df)))
