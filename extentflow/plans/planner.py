"""Strategy choice from the spec and the aggregates alone, and checks of physical plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from ..operators import aggregates as A
from ..spec import WindowSpec

FEW = 8  # copies of a row that are cheaper than a second shuffle
PANE_RATIO = 4096  # panes of an extent above which a pane table shares nothing


def choose(spec: WindowSpec, aggs: list[A.Agg]) -> str:
    """Few copies: the rows form. Else marks for sums and counts, blocks of panes for extremes, pane histograms for medians, panes for mixtures."""
    from ..operators.fold import ROWS_LIMIT, pane_width

    if any(a.kind in A.HOLISTIC for a in aggs):
        return "holistic"
    copies = -(-spec.range_ // spec.slide)
    if copies <= FEW:
        return "rows"
    if all(a.kind in A.INVERTIBLE for a in aggs):
        return "delta"
    if all(a.kind in A.EXTREME for a in aggs):
        return "blocks"
    return "pane" if spec.range_ // pane_width(spec) <= PANE_RATIO or copies > ROWS_LIMIT else "range"


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def faults(df: DataFrame) -> list[str]:
    """What a plan should not have at scale."""
    text = physical(df)
    found = [w for w in ("CartesianProduct", "BroadcastNestedLoopJoin") if w in text]
    # A window in one partition is a fault unless it orders totals of totals (operators.scan), one row for each FAN chunks.
    if any("_super#" not in order for order in re.findall(r"Window \[.*?\].*?(\[[^\[\]]*\])\s*\n.*Sort \[.*\n.*Exchange SinglePartition", text)):
        found.append("single-partition window")
    return found
