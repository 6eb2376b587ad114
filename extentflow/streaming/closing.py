"""Streams that make their own closers: generators of bounds in state, and a fold under a disorder policy with the lost rows counted.

A generator knows what ``operators.closers`` knows of recorded arrivals, one row at a time. ``ClosingFold`` is the operator behind it: a row counts for the
ids its policy allows under the bound before it; when the bound behind it has risen, the ids it closes are sent out and purged. A key is a sub-stream with
its own order: one key takes part in one task at a time, so a promise over the whole stream has one key, and a stream of many sources should close by
source first and take the least of their bounds (*all_sources*).
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators.cells import add_value
from ..spec import WindowSpec

KINDS = ("ordered", "slack", "slack_rows", "step", "block", "heartbeat", "all_sources")
OUT = "key string, kind string, wid long, n long, s long, lo long, hi long, emit_pos long"


@dataclass
class Generator:
    """Bounds from what has come: the greatest x (*ordered*); ``amount`` behind it (*slack*); the (amount + 1)-th greatest (*slack_rows*); its last multiple
    of ``amount`` (*step*); the start of the arriving row's block of ``amount`` (*block*); the greatest x at every ``amount``-th arrival (*heartbeat*); the least of
    the greatest x of ``amount`` sources once all were seen (*all_sources*)."""

    kind: str
    amount: int = 0
    greatest: int | None = None
    told: int | None = None  # what a block or a heartbeat has told
    heap: list[int] = field(default_factory=list)
    sources: dict[str, int] = field(default_factory=dict)

    def before(self, x: int, pos: int) -> None:
        """What is told ahead of an arrival."""
        if self.kind == "block":
            self.told = x // self.amount * self.amount
        elif self.kind == "heartbeat" and pos % self.amount == 0:
            self.told = self.greatest

    def add(self, x: int, source: str | None = None) -> None:
        self.greatest = x if self.greatest is None else max(x, self.greatest)
        if self.kind == "slack_rows":
            heapq.heappush(self.heap, x)
            if len(self.heap) > self.amount + 1:
                heapq.heappop(self.heap)
        elif self.kind == "all_sources":
            self.sources[str(source)] = max(x, self.sources.get(str(source), x))

    def bound(self) -> int | None:
        if self.kind in ("block", "heartbeat"):
            return self.told
        if self.kind == "slack_rows":
            return self.heap[0] if len(self.heap) > self.amount else None
        if self.kind == "all_sources":
            return min(self.sources.values()) if len(self.sources) >= self.amount else None
        if self.greatest is None:
            return None
        return {"ordered": self.greatest, "slack": self.greatest - self.amount, "step": self.greatest // max(self.amount, 1) * max(self.amount, 1)}[self.kind]


@dataclass
class ClosingFold:
    """(count, sum, min, max) of the open ids of one key under a policy."""

    spec: WindowSpec
    policy: str
    bounds: Generator
    live: dict[int, tuple] = field(default_factory=dict)
    closed: int = 0
    rows_lost: int = 0
    pairs_lost: int = 0

    def _closed(self, bound: int | None) -> int:
        return 0 if bound is None else max(0, (bound - (self.spec.origin or 0)) // self.spec.slide)

    def row(self, x: int, v: int | None, pos: int, source: str | None = None) -> list[tuple]:
        """Take one row; the (wid, partial) it closes."""
        self.bounds.before(x, pos)
        bound = self.bounds.bound()
        at, closed = x - (self.spec.origin or 0), self._closed(bound)
        first, behind = at // self.spec.slide, (at + self.spec.range_) // self.spec.slide
        lo = first
        if (self.policy == "strict" and bound is not None and x < bound) or (self.policy == "consistent" and first < closed):
            lo = behind
        elif self.policy == "generous":
            lo = min(max(first, closed), behind)
        self.rows_lost += lo == behind and first < behind
        self.pairs_lost += lo - first
        for w in range(lo, behind):
            self.live[w] = add_value(self.live.get(w, (0, 0, None, None)), v)
        self.bounds.add(x, source)
        now = max(self.closed, closed, self._closed(self.bounds.bound()))
        out = [(w, self.live.pop(w)) for w in sorted(w for w in self.live if w < now)] if now > self.closed else []
        self.closed = now
        return out


class ClosingProcessor(StatefulProcessor):
    """``ClosingFold`` for each key, between batches in state: open partials, the generator, and the rows and (row, id) pairs lost so far.

    With ``policy`` None the key's name before the first ``|`` is its policy. Output rows: *extent* (wid, n, s, lo, hi, emit_pos), and after a batch that lost
    any, *lost* (n: rows, s: pairs, both since the start).
    """

    def __init__(self, spec: WindowSpec, kind: str, amount: int = 0, policy: str | None = "generous"):
        if kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        self.spec, self.kind, self.amount, self.policy = spec, kind, amount, policy

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.partials = handle.getMapState("partials", "wid long", "n long, s long, lo long, hi long")
        self.sources = handle.getMapState("sources", "source string", "x long")
        self.rest = handle.getValueState("rest", "greatest long, told long, heap array<long>, closed long, rows_lost long, pairs_lost long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        name = str(key[0])
        fold = ClosingFold(self.spec, self.policy or name.split("|")[0], Generator(self.kind, self.amount))
        if self.rest.exists():
            fold.bounds.greatest, fold.bounds.told, heap, fold.closed, fold.rows_lost, fold.pairs_lost = self.rest.get()
            fold.bounds.heap = list(heap)
            fold.bounds.sources = {k[0]: v[0] for k, v in self.sources.iterator()}
            fold.live = {k[0]: tuple(v) for k, v in self.partials.iterator()}
        before, known, lost, out = set(fold.live), dict(fold.bounds.sources), fold.pairs_lost, []
        whole = pd.concat(list(rows)).sort_values("pos", kind="stable")
        source = whole["source"].tolist() if "source" in whole else [None] * len(whole)
        for x, v, pos, s in zip(whole["x"].tolist(), whole["v"].tolist(), whole["pos"].tolist(), source, strict=True):
            if x is not None and x == x:
                out += [(name, "extent", w, *p, int(pos)) for w, p in fold.row(int(x), None if v is None or v != v else int(v), int(pos), s)]
        for w in before - set(fold.live):
            self.partials.removeKey((w,))
        for w, p in fold.live.items():
            self.partials.updateValue((w,), p)
        for s, x in fold.bounds.sources.items():
            if known.get(s) != x:
                self.sources.updateValue((s,), (x,))
        self.rest.update((fold.bounds.greatest, fold.bounds.told, fold.bounds.heap, fold.closed, fold.rows_lost, fold.pairs_lost))
        if fold.pairs_lost > lost:
            out.append((name, "lost", None, fold.rows_lost, fold.pairs_lost, None, None, None))
        if out:
            frame = pd.DataFrame(out, columns=["key", "kind", "wid", "n", "s", "lo", "hi", "emit_pos"])
            yield frame.astype(dict.fromkeys(["wid", "n", "s", "lo", "hi", "emit_pos"], "Int64"))

    def close(self) -> None:
        pass


def closing(stream: DataFrame, processor: ClosingProcessor) -> DataFrame:
    """``stream`` has key (string), pos, x, v and, for *all_sources*, source."""
    return stream.groupBy("key").transformWithStateInPandas(statefulProcessor=processor, outputStructType=OUT, outputMode="Append", timeMode="None")


def lost_at_end(table: DataFrame) -> DataFrame:
    """(key, rows_lost, pairs_lost): the last counts of each key that lost any."""
    from pyspark.sql import functions as F

    return table.where("kind = 'lost'").groupBy("key").agg(F.max("n").alias("rows_lost"), F.max("s").alias("pairs_lost"))
