"""The certain family: links mentions until interval counters prove the answer."""

from __future__ import annotations

import time

import numpy as np

from lazylink.model import TRACE
from lazylink.plans.ahead import Ahead
from lazylink.plans.lists import Lists
from lazylink.plans.packed import Rows
from lazylink.plans.run import Clock, Limits, Run, answer_rows, at_once, link_all, most_likely_signature
from lazylink.plans.whatif import Gains, wanted_signatures

POLICIES = ("greedy", "benefit", "raise", "lower", "random")


class Tails:
    """The least probable open signature of each list, looked for again only when it has no open mention left."""

    def __init__(self, lists: Lists):
        self.lists, size = lists, len(lists.entities)
        self.sig, self.p, self.fresh = np.zeros(size, np.int64), np.zeros(size), np.zeros(size, bool)

    def least(self, which: np.ndarray) -> int | None:
        """The least probable signature of these lists, which have open mentions; ties by the smaller number."""
        for e in which[~self.fresh[which] | (self.lists.n_open[self.sig[which]] == 0)]:
            self.sig[e] = self.lists.open_signatures(e)[-1]
            self.p[e], self.fresh[e] = self.lists.p_of(self.sig[e], e), True
        if not len(which):
            return None
        p = self.p[which]
        return int(self.sig[which[p == p.min()]].min())


def rival_of(high: np.ndarray, k: int) -> float:
    """The upper bound that follows the k largest ones; 0 if there is none."""
    return float(np.partition(high, len(high) - k - 1)[len(high) - k - 1]) if len(high) > k else 0.0


def enl(lists: Lists, order: np.ndarray, k: int) -> float:
    """Links that the first k lists need at least until no other list can pass them."""
    rival = lists.high[order[k]] if len(order) > k else 0.0
    return float(np.maximum(rival - lists.low[order[:k]], 0).sum())


def certain_topk(lists: Lists, feed, k: int, policy: str = "benefit", batch: int | str = 1, strict: bool = False, limits: Limits | None = None, seed: int = 5) -> Run:
    """Links until the first k lists by upper counter each have as many sure mentions as the next list can have.

    greedy   the most probable mention of the first list that is not settled
    raise    the most probable mention of all first k lists that are not settled
    lower    the least probable mention of the lists after them that can still reach the first k
    random   any mention of a list that is still in play
    benefit  the mention whose link is expected to lower the number of links still needed (ENL) most; when no link is,
             the greedy one
    With `batch` b, that many picks are linked between two looks at the stop test; 'auto' follows ENL.
    """
    if policy not in POLICIES:
        raise ValueError(f"unknown policy {policy}")
    limits, clock, calls, trace = limits or Limits(), Clock(), 0, Rows(TRACE)
    draw, gains, partial, size = np.random.default_rng(seed), Gains(lists), False, len(lists.entities)
    tails = Tails(lists) if policy == "lower" else None
    ahead = Ahead.of(lists, feed, k) if policy == "greedy" and batch == 1 else None
    name = "random" if policy == "random" else f"certain_{policy}"
    while True:
        now = time.perf_counter()
        low, high = lists.low, lists.high
        first = lists.first(high, low, max(2 * k, k + 1))
        needed = enl_of(low, high, first, k)
        now = clock("stop test", now)
        if needed == 0 or size <= k:
            break
        if limits.reached(calls):
            partial = True
            break
        if ahead and (n := ahead.take(counters, True, limits.calls - calls)):
            clock("pick", now)
            trace.extend((np.arange(len(trace) + 1, len(trace) + n + 1), name, "link", np.arange(calls + 1, calls + n + 1), 0, False, False, None, None), n)
            calls += n
            continue
        picks = choose(lists, low, high, first, k, policy, needed, at_once(batch, needed), strict, draw, gains, tails)
        now = clock("pick", now)
        calls += link_all(lists, feed, picks)
        clock("link", now)
        trace.append((len(trace) + 1, name, "link", calls, 0, False, False, None, None))
    first = first[:k]
    return Run(name, [lists.entities[i] for i in first], answer_rows(lists, first, name), calls, trace, clock.spent, partial=partial, feed=feed)


def counters(mu: np.ndarray, var: np.ndarray, a: np.ndarray, b: np.ndarray, shift: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return a + shift, b + shift


def enl_of(low: np.ndarray, high: np.ndarray, first: np.ndarray, k: int) -> float:
    rival = high[first[k]] if len(first) > k else 0.0
    return float(np.maximum(rival - low[first[:k]], 0).sum())


def choose(lists: Lists, low: np.ndarray, high: np.ndarray, first: np.ndarray, k: int, policy: str, needed: float, batch: int, strict: bool, draw: np.random.Generator, gains: Gains, tails: Tails | None = None) -> list[int]:
    """The signatures whose next mentions are to be linked."""
    rival = high[first[k]]
    top = first[:k]
    unsettled = top[(low[top] < rival) & (lists.o[top] > 0)]

    def reaching() -> np.ndarray:
        """Lists after the first k that can still reach them."""
        can = (high > np.partition(low, -k)[-k]) & (lists.o > 0)
        can[top] = False
        return np.flatnonzero(can)

    def chasing() -> np.ndarray:
        """The same in the order of the lists."""
        which = reaching()
        return which[np.lexsort((which, -low[which], -high[which]))]

    if policy == "random":
        mark, playing = np.zeros(len(lists.surfaces), bool), np.zeros(len(low), bool)
        playing[unsettled] = playing[reaching()] = True
        mark[lists.own_sig[np.repeat(playing, np.diff(lists.own_start))]] = True
        sigs = np.flatnonzero(mark & (lists.n_open > 0))
        share = lists.n_open[sigs] / lists.n_open[sigs].sum()
        return draw.choice(sigs, size=batch, p=share).tolist()
    if policy == "benefit":
        near = first[: 2 * k]
        settled = np.zeros(len(near), bool)
        settled[:k] = low[top] >= rival
        sigs = wanted_signatures(lists, near, settled, strict)
        if picks := best(lists, sigs, gains(sigs, k, needed, None, high, low, rival), batch):
            return picks
    extreme = []
    if policy == "raise":
        extreme = [(-lists.p_of(s, e), s) for e in unsettled if (s := most_likely_signature(lists, e)) is not None]
    elif policy == "lower":
        if (s := (tails or Tails(lists)).least(reaching())) is not None:
            return [s] * batch
    if extreme:
        return [int(min(extreme)[1])] * batch
    for e in unsettled:
        if (s := most_likely_signature(lists, e)) is not None:
            return [s] * batch
    for e in chasing():
        if (s := most_likely_signature(lists, e)) is not None:
            return [s] * batch
    return [int(np.flatnonzero(lists.n_open > 0)[0])]


def best(lists: Lists, sigs: np.ndarray, score: np.ndarray, batch: int) -> list[int]:
    """The signatures of positive score, best first; ties by the more probable candidate, then the smaller number."""
    if not len(sigs) or (most := score.max()) <= 1e-12:
        return []
    some = np.flatnonzero(score >= most if batch == 1 else score > 1e-12)
    if len(some) == 1:
        return [int(sigs[some[0]])]
    likely = np.array([lists.candidates(s)[1].max() for s in sigs[some]])
    return sigs[some[np.lexsort((sigs[some], -likely, -score[some]))]][:batch].tolist()
