"""The window clause as text: SELECT ... FROM table [RANGE ... SLIDE ... WATTR | RATTR/SATTR ... PATTR ...] [WHERE ...] [GROUP BY ...].

Only this clause and a flat select list are parsed; conditions are passed to the engine as they are.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from . import spec as S
from .operators import aggregates as A
from .operators.cells import edge_fold
from .operators.fold import fold

_QUERY = re.compile(r"\s*SELECT\s+(?P<items>.+?)\s+FROM\s+(?P<table>\w+)\s*\[(?P<clause>[^\]]+)\](?:\s+WHERE\s+(?P<where>.+?))?(?:\s+GROUP\s+BY\s+(?P<group>[\w\s,]+?))?\s*;?\s*", re.I | re.S)
_CALL = re.compile(r"(max|min|sum|avg|count|median|stddev_pop)\s*\(\s*(\*|\w+)\s*\)(?:\s+AS\s+(\w+))?", re.I)


def _unquoted(text: str) -> str:
    return re.sub(r"\s+", " ", text.strip())


def parse_clause(clause: str) -> S.WindowSpec:
    found = dict((k.upper(), _unquoted(v)) for k, v in re.findall(r"\b(RANGE|SLIDE|WATTR|RATTR|SATTR|PATTR)\s+(.+?)(?=\s+(?:RANGE|SLIDE|WATTR|RATTR|SATTR|PATTR)\b|$)", clause.strip(), re.I | re.S))
    if "SLIDE" not in found:
        raise ValueError("the clause needs SLIDE")
    size = S.length(found["RANGE"]) if "RANGE" in found else None
    if "WATTR" in found:
        if size is None:
            return S.landmark(found["SLIDE"], found["WATTR"])
        if "PATTR" in found:
            return S.sliding(size, found["SLIDE"], found["WATTR"], pattr=found["PATTR"], rows="row" in found["SLIDE"].lower())
        return S.sliding(size, found["SLIDE"], found["WATTR"])
    if "RATTR" not in found or "SATTR" not in found or size is None:
        raise ValueError("the clause needs WATTR, or RANGE with RATTR and SATTR")
    n = S.length(found["SLIDE"])
    rank = re.sub(r"\s", "", found["SATTR"])
    if n == 1 and not rank.lower().startswith("rank("):
        return S.per_row(size, found["RATTR"], found.get("PATTR"))
    return S.every_n(size, found["RATTR"], n, rank)


def run_text(text: str, tables: dict[str, DataFrame], strategy: str = "auto") -> DataFrame:
    parsed = _QUERY.fullmatch(text)
    if not parsed or parsed["table"] not in tables:
        raise ValueError("not a windowed query over a known table")
    df = tables[parsed["table"]]
    if parsed["where"]:
        df = df.where(parsed["where"])
    keys = [k.strip() for k in parsed["group"].split(",")] if parsed["group"] else []
    aggs, plain = [], []
    for item in re.split(r",(?![^(]*\))", parsed["items"]):
        call = _CALL.fullmatch(item.strip())
        if call:
            kind, column = call[1].lower(), None if call[2] == "*" else call[2]
            aggs.append(A.Agg(kind, column, call[3] or f"{kind}_{column or 'all'}"))
        else:
            plain.append(item.strip())
    spec = parse_clause(parsed["clause"])
    if spec.kind in (S.PER_ROW, S.EVERY_ROWS, S.EVERY_RANKS):
        return edge_fold(df, spec, aggs, strategy, with_rows=[p for p in plain if p not in keys] or None)
    return fold(df, spec, aggs, keys, strategy)
