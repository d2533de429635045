"""What a run returns, and the loop's common parts."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from lazylink.model import ANSWER, TRACE
from lazylink.plans.lists import Lists
from lazylink.plans.packed import Rows

#: Least and most links between two looks at the stop test when the batch is left to the loop: a request keeps some slots
#: busy, and no more than a few hundred links are made that may turn out not to be needed.
LEAST_AT_ONCE, MOST_AT_ONCE = 8, 256


@dataclass
class Run:
    """An answer with the trace that the measures are taken from. `partial` marks a run that hit its limit.

    calls: mentions that were linked for the answer; a linker that costs nothing may have been asked for more in
    advance, any other one for just these."""

    method: str
    entities: list[str]
    rows: list[tuple]
    calls: int
    trace: list[tuple] | Rows = field(default_factory=list)
    seconds: dict[str, float] = field(default_factory=dict)
    sampled: int = 0
    validations: int = 0
    partial: bool = False
    alpha: float | None = None
    necessary: int | None = None
    feed: object = None

    def answer(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(*r, self.partial) for r in self.rows], ANSWER)

    def trace_frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.trace.table() if isinstance(self.trace, Rows) else self.trace, TRACE)


@dataclass
class Limits:
    """Bounds of one run: links, and seconds of wall clock for those who ask for them."""

    calls: float = float("inf")
    seconds: float = float("inf")
    started: float = field(default_factory=time.monotonic)

    def reached(self, calls: int) -> bool:
        return calls >= self.calls or time.monotonic() - self.started > self.seconds


class Clock:
    """Seconds spent in each part of the loop."""

    def __init__(self) -> None:
        self.spent: dict[str, float] = {}

    def __call__(self, part: str, since: float) -> float:
        now = time.perf_counter()
        self.spent[part] = self.spent.get(part, 0.0) + now - since
        return now


def answer_rows(lists: Lists, chosen: np.ndarray, method: str, p_hat: dict[int, float] | None = None, lcb: dict[int, float] | None = None) -> list[tuple]:
    get = lambda d, i: None if d is None else float(d.get(int(i), 0.0))
    return [(lists.entities[i], int(lists.a[i]), int(lists.b[i]), float(lists.mu[i]), get(p_hat, i), get(lcb, i), method) for i in chosen]


def most_likely_signature(lists: Lists, entity: int) -> int | None:
    """The open signature in the entity's list with the largest probability of meaning it."""
    own = lists.signatures(entity)
    still = lists.n_open[own] > 0
    at = int(still.argmax()) if len(own) else 0
    return int(own[at]) if len(own) and still[at] else None


def at_once(batch: int | str, needed: float) -> int:
    """Links until the next look. Left to the loop ('auto'), a quarter of the links that are still expected."""
    return int(min(MOST_AT_ONCE, max(LEAST_AT_ONCE, needed / 4))) if batch == "auto" else int(batch)


def link_all(lists: Lists, feed, picks: list[int]) -> int:
    """Links one mention for each pick that still has one, all in one request to the feed; returns how many."""
    left, taken = {}, []
    for s in picks:
        left[s] = left.get(s, int(lists.n_open[s])) - 1
        if left[s] >= 0:
            taken.append(s)
    for s, winner in zip(taken, feed.take(taken), strict=True):
        lists.link(s, winner)
    return len(taken)
