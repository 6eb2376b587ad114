"""Stateful stream processors: per-key closers, cells, partition counters and the buffering baseline.

Input rows are keyed like the data; a closer is a row whose ``bound`` is not null and promises for its key that no later row has a
smaller attribute. A closer for all keys is sent once to each key. State is small by construction: partials of open ids, cells of open steps, one
counter, or (the baseline) the rows of the last R.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators.cells import CellFold, add_value
from ..spec import EVERY_RANKS, PER_ROW, WindowSpec

OUT = "key string, wid long, n long, s long, lo long, hi long"
PARTIAL = "n long, s long, lo long, hi long"


def _rows(frames: Iterator[pd.DataFrame]):
    """Rows of a batch of one key in arrival order: (x, v, bound, number)."""
    whole = pd.concat(list(frames)).sort_values("pos", kind="stable")
    none = lambda v: None if v is None or v != v else int(v)
    for x, v, b, p in zip(whole["x"].tolist(), whole["v"].tolist(), whole["bound"].tolist(), whole["pos"].tolist(), strict=True):
        yield none(x), none(v), none(b), int(p)


def _out(key: str, rows: list[tuple]) -> pd.DataFrame:
    frame = pd.DataFrame(rows, columns=["wid", "n", "s", "lo", "hi"]).astype("Int64")
    frame.insert(0, "key", key)
    return frame


class _Processor(StatefulProcessor):
    def __init__(self, spec: WindowSpec):
        self.spec = spec

    def close(self) -> None:
        pass


class KeyedCloserProcessor(_Processor):
    """Partials of the open ids of a key; a closer emits and purges those it closes. Late rows only count for open ids."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.partials = handle.getMapState("partials", "wid long", PARTIAL)
        self.closed = handle.getValueState("closed", "wid long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        s = self.spec
        closed = self.closed.get()[0] if self.closed.exists() else 0
        live = {k[0]: tuple(v) for k, v in self.partials.iterator()}
        before, out = set(live), []
        for x, v, bound, _ in _rows(rows):
            if bound is not None:
                now = max(closed, (bound - (s.origin or 0)) // s.slide)
                out += [(w, *live.pop(w)) for w in sorted(live) if w < now]
                closed = now
            elif x is not None:
                at = x - (s.origin or 0)
                for w in range(max(closed, at // s.slide), (at + s.range_) // s.slide):
                    live[w] = add_value(live.get(w, (0, 0, None, None)), v)
        for w in before - set(live):
            self.partials.removeKey((w,))
        for w, p in live.items():
            self.partials.updateValue((w,), p)
        self.closed.update((closed,))
        if out:
            yield _out(str(key[0]), out)


class CellProcessor(_Processor):
    """Cells of a key (``operators.cells.CellFold``) kept between batches as one sorted list."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.cells = handle.getListState("cells", "wid long, n long, s long, lo long, hi long, numbers array<long>, start boolean")
        self.rest = handle.getValueState("rest", "n long, s long, lo long, hi long, passed long, bound long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        spec = self.spec
        fold = CellFold(spec.range_, 1 if spec.kind == PER_ROW else spec.slide, spec.kind == EVERY_RANKS, spec.base)
        if self.rest.exists():
            n, s, lo, hi, fold.passed, fold.bound = self.rest.get()
            fold.carry = (n, s, lo, hi)
            for w, n, s, lo, hi, numbers, start in self.cells.get():
                fold.at.append(w)
                fold.value[w] = (n, s, lo, hi)
                if start:
                    fold.rows[w] = list(numbers)
        out = []
        for x, v, bound, number in _rows(rows):
            if bound is not None:
                out += [(w, *p) for w, p in fold.close(bound)]
            elif x is not None:
                fold.row(x, v, number)
        self.cells.put([(w, *fold.value[w], fold.rows.get(w, []), w in fold.rows) for w in fold.at])
        self.rest.update((*fold.carry, fold.passed, fold.bound))
        if out:
            yield _out(str(key[0]), out)


class CounterProcessor(_Processor):
    """Arrival numbers inside a key: one counter. Emits pos, x, v and the row's id range."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        n, got, s = (self.count.get()[0] if self.count.exists() else 0), [], self.spec
        for x, _, bound, pos in _rows(rows):
            if bound is None and x is not None:
                got.append((str(key[0]), pos, n // s.slide, (n + s.range_) // s.slide - 1))
                n += 1
        self.count.update((n,))
        if got:
            yield pd.DataFrame(got, columns=["key", "pos", "lo", "hi"])


class BufferingProcessor(_Processor):
    """The baseline: rows are kept until the bound passes their last extent, and each extent is computed from its rows when it closes."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.rows = handle.getListState("rows", "x long, v long")
        self.closed = handle.getValueState("closed", "wid long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        s = self.spec
        closed = self.closed.get()[0] if self.closed.exists() else 0
        held = [tuple(r) for r in self.rows.get()] if self.rows.exists() else []
        out = []
        for x, v, bound, _ in _rows(rows):
            if bound is None:
                if x is not None and (x + s.range_) // s.slide - 1 >= closed:
                    held.append((x, v))
                continue
            now = max(closed, bound // s.slide)
            for w in range(closed, now):
                inside = [r for r in held if (w + 1) * s.slide - s.range_ <= r[0] < (w + 1) * s.slide]
                if inside:
                    p = (0, 0, None, None)
                    for _, u in inside:
                        p = add_value(p, u)
                    out.append((w, *p))
            closed = now
            held = [r for r in held if (r[0] + s.range_) // s.slide - 1 >= closed]
        self.rows.put(held)
        self.closed.update((closed,))
        if out:
            yield _out(str(key[0]), out)


def keyed(stream: DataFrame, processor: _Processor, schema: str = OUT) -> DataFrame:
    """``stream`` has key (string), pos, x, v and bound."""
    return stream.groupBy("key").transformWithStateInPandas(statefulProcessor=processor, outputStructType=schema, outputMode="Append", timeMode="None")


def messages(rows: DataFrame, closers: DataFrame) -> DataFrame:
    """Rows (key, pos, x, v) and closers (key, pos, bound) as one in-band input; a closer at a position comes before the row there."""
    none = F.lit(None).cast("long")
    a = rows.select("key", (F.col("pos") * 2 + 1).alias("pos"), "x", "v", none.alias("bound"))
    return a.unionByName(closers.select("key", (F.col("pos") * 2).alias("pos"), none.alias("x"), none.alias("v"), "bound"))
