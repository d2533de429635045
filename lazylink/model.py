"""Schemas and parameters."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

OTHER = "OTHER"

POST = "post_id long, author string, text string, ts timestamp, place string, lang string"
MENTION = "mention_id long, post_id long, ord int, surface string"
CANDIDATE = "mention_id long, entity_id string, p double"
DICTIONARY = "surface string, entity_id string, p double"
CATEGORY_EDGE = "child string, parent string"
LEDGER = "mention_id long, raw_entity string, score double, linked_entity string, round int, calls int"
TRACE = "round int, method string, phase string, el_calls long, sampled_mentions long, filter_pass boolean, mc_pass boolean, alpha double, ms double"
ANSWER = "entity_id string, mn long, mx long, mu double, p_hat double, lcb double, method string, partial boolean"


@dataclass(frozen=True)
class TopKQuery:
    """The k entities of a category that are mentioned most; `tau` and `worlds` matter to the likely family only.

    `tie_policy`: 'any' stops as soon as some k entities are a valid answer; 'canonical' goes on until ties at the
    boundary are settled by the smaller entity id, so that there is one answer.
    """

    k: int
    category: str
    tau: float = 0.95
    worlds: int = 10_000
    tie_policy: str = "any"

    def __post_init__(self) -> None:
        if self.k < 1:
            raise ValueError("k must be positive")
        if not 0 < self.tau < 1:
            raise ValueError("tau must lie between 0 and 1")
        if self.worlds < 1:
            raise ValueError("at least one world is needed")
        if self.tie_policy not in ("any", "canonical"):
            raise ValueError(f"unknown tie policy {self.tie_policy}")


@dataclass(frozen=True)
class Corpus:
    """Mentions, what their surfaces may mean, and which categories entities belong to.

    mentions: mention_id, post_id, surface, and what the linker needs (truth and score in the experiments).
    dictionary: surface, entity_id, p. members: entity_id, category (the lowest ones). edges: child, parent.
    """

    name: str
    mentions: DataFrame
    dictionary: DataFrame
    members: DataFrame
    edges: DataFrame


#: Adds raw_entity and score to mentions; the engine keeps an entity only from a score of 1/2 on. An attribute `free`
#: says that calls cost nothing, so that mentions may be linked before they are picked.
Linker = Callable[[DataFrame], DataFrame]

#: Finds the mentions of posts (post_id, tokens): post_id, ord and surface, the surfaces being those of a dictionary.
Lookup = Callable[[DataFrame], DataFrame]


def invalid_candidates(candidates: DataFrame, tolerance: float = 1e-9) -> DataFrame:
    """Mentions whose probabilities leave [0, 1] or sum to more than 1; what is missing to 1 counts as OTHER."""
    sums = candidates.groupBy("mention_id").agg(F.sum("p").alias("total"), F.min("p").alias("low"), F.max("p").alias("high"))
    return sums.filter((F.col("total") > 1 + tolerance) | (F.col("low") < 0) | (F.col("high") > 1))


def validate_candidates(candidates: DataFrame) -> DataFrame:
    """Raises if some mention's probabilities are no distribution."""
    if bad := invalid_candidates(candidates).limit(1).collect():
        raise ValueError(f"candidate probabilities of mention {bad[0]['mention_id']} sum to {bad[0]['total']}")
    return candidates
