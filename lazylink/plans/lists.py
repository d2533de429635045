"""The planner's compact state: entity lists over signatures.

All mentions of one surface have the same candidates with the same probabilities, so the planner keeps one signature
for each surface of the category, with the number of its open mentions, and never a row for each mention. Its size is
that of the dictionary's slice for the category. Up to `MOST_PAIRS` pairs of surface and entity it is kept as flat
arrays on the driver; beyond, `plans/cluster.py` keeps it as tables.
"""

from __future__ import annotations

from dataclasses import dataclass, field, fields, replace

import numpy as np
from pyspark.sql import DataFrame

MOST_PAIRS = 5_000_000


class TooManyPairs(ValueError):
    """The category's slice of the dictionary is too large for the driver."""


@dataclass
class Lists:
    entities: list[str]  # in ascending id order
    surfaces: list[str]
    start: np.ndarray  # candidates of signature s lie at start[s] to before start[s + 1]
    ent: np.ndarray
    p: np.ndarray
    own_start: np.ndarray  # signatures of entity e lie at own_start[e] to before own_start[e + 1], most probable first
    own_sig: np.ndarray
    other: np.ndarray  # for each signature the probability of none of its candidates
    n_open: np.ndarray  # for each signature
    a: np.ndarray  # linked mentions of each entity
    b: np.ndarray  # linked and open mentions
    o: np.ndarray  # open mentions
    mu: np.ndarray
    var: np.ndarray
    shift: np.ndarray  # parts of one mention that settle ties in the canonical policy, else 0
    canonical: bool = False
    open_mentions: int = 0
    known: dict = field(default_factory=dict)  # signatures of groups of lists that were asked for

    @classmethod
    def load(cls, surfaces: DataFrame, folded: DataFrame, canonical: bool = False) -> Lists:
        """From surface counts (surface, n_open) and the folded dictionary (surface, entity_id, p)."""
        rows = folded.join(surfaces, "surface").select("surface", "entity_id", "p", "n_open").limit(MOST_PAIRS + 1).toArrow()
        if rows.num_rows > MOST_PAIRS:
            raise TooManyPairs(f"the category has more than {MOST_PAIRS} pairs of surface and entity")
        surface, entity = (rows.column(c).combine_chunks().dictionary_encode() for c in ("surface", "entity_id"))
        return cls.build(surface.dictionary.to_pylist(), surface.indices.to_numpy(), entity.dictionary.to_pylist(), entity.indices.to_numpy(), rows.column("p").to_numpy(), rows.column("n_open").to_numpy(), canonical)

    @classmethod
    def of(cls, rows: list[tuple[str, str, float, int]], canonical: bool = False) -> Lists:
        """From pairs (surface, entity, probability, open mentions of the surface)."""
        names, entities = sorted({r[0] for r in rows}), sorted({r[1] for r in rows})
        sig, at = {s: i for i, s in enumerate(names)}, {e: i for i, e in enumerate(entities)}
        return cls.build(names, np.array([sig[r[0]] for r in rows], np.int64), entities, np.array([at[r[1]] for r in rows], np.int64), np.array([r[2] for r in rows], float), np.array([r[3] for r in rows], np.int64), canonical)

    @classmethod
    def build(cls, names: list[str], sig: np.ndarray, entities: list[str], ent: np.ndarray, p: np.ndarray, n: np.ndarray, canonical: bool) -> Lists:
        """Numbers surfaces and entities by their order and lays the pairs out by signature and by entity."""

        def numbered(values: list[str], at: np.ndarray) -> tuple[list[str], np.ndarray]:
            order = sorted(range(len(values)), key=values.__getitem__)
            place = np.empty(len(values), np.int64)
            place[order] = np.arange(len(values))
            return [values[i] for i in order], place[at]

        names, sig = numbered(names, sig)
        entities, ent = numbered(entities, ent)
        order = np.lexsort((ent, sig))
        sig, ent, p, n = sig[order], ent[order], np.asarray(p, float)[order], np.asarray(n, np.int64)[order]
        n_open = np.zeros(len(names), np.int64)
        n_open[sig] = n
        start = np.searchsorted(sig, np.arange(len(names) + 1))
        by_entity = np.lexsort((sig, -p, ent))
        size = len(entities)
        sums = lambda w: np.bincount(ent, w, size).astype(float)
        other = np.maximum(1 - np.bincount(sig, p, len(names)), 0.0)
        shift = (size - np.arange(size)) / (2 * size) if canonical and size else np.zeros(size)
        return cls(entities, names, start, ent, p, np.searchsorted(ent[by_entity], np.arange(size + 1)), sig[by_entity], other, n_open, np.zeros(size), sums(n), sums(n), sums(n * p), sums(n * p * (1 - p)), shift, canonical, int(n_open.sum()))

    def copy(self) -> Lists:
        """With own counters; what never changes is shared."""
        return replace(self, known={}, **{f.name: getattr(self, f.name).copy() for f in fields(self) if f.name in ("n_open", "a", "b", "o", "mu", "var")})

    def candidates(self, sig: int) -> tuple[np.ndarray, np.ndarray]:
        at = slice(self.start[sig], self.start[sig + 1])
        return self.ent[at], self.p[at]

    def p_of(self, sig: int, entity: int) -> float:
        """The probability that a mention of the signature means the entity."""
        e, p = self.candidates(sig)
        return float(p[np.searchsorted(e, entity)])

    def signatures(self, entity: int) -> np.ndarray:
        """Signatures with the entity among their candidates, most probable first."""
        return self.own_sig[self.own_start[entity] : self.own_start[entity + 1]]

    def signatures_of(self, entities: np.ndarray) -> np.ndarray:
        """Signatures with any of the entities among their candidates, in order."""
        key = entities.tobytes()
        if key not in self.known:
            if len(self.known) > 10_000:
                self.known.clear()
            self.known[key] = np.unique(np.concatenate([np.zeros(0, np.int64), *[self.signatures(e) for e in entities]]))
        return self.known[key]

    def open_signatures(self, entity: int) -> np.ndarray:
        own = self.signatures(entity)
        return own[self.n_open[own] > 0]

    @property
    def low(self) -> np.ndarray:
        return self.a + self.shift

    @property
    def high(self) -> np.ndarray:
        return self.b + self.shift

    def link(self, sig: int, winner: int) -> None:
        """One mention of the signature turns out to mean entity `winner`, or none of its candidates (-1)."""
        e, p = self.candidates(sig)
        self.n_open[sig] -= 1
        self.open_mentions -= 1
        won = e == winner
        left = self.o[e] - 1
        self.o[e] = left
        self.a[e] += won
        self.b[e] -= ~won
        self.mu[e] += won - p
        self.var[e] = np.where(left > 0, np.maximum(self.var[e] - p * (1 - p), 0), 0)

    def order(self, high: np.ndarray, low: np.ndarray) -> np.ndarray:
        """Lists by descending `high`, then `low`, then id."""
        return np.lexsort((np.arange(len(high)), -low, -high))

    def first(self, high: np.ndarray, low: np.ndarray, most: int) -> np.ndarray:
        """The first `most` lists of `order`, without sorting the others."""
        if most >= len(high):
            return self.order(high, low)
        cut = len(high) - most
        near = (high >= np.partition(high, cut)[cut]).nonzero()[0]
        return near[np.lexsort((-low[near], -high[near]))][:most]
