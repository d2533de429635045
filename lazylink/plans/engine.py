"""From a corpus and a question to an answer: fold, count, load the planner, run, and the baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lazylink.model import OTHER, Corpus, Linker, TopKQuery
from lazylink.operators import candidates as cand
from lazylink.operators import state
from lazylink.operators.linking import truth_linker
from lazylink.plans.certain import certain_topk
from lazylink.plans.cluster import cluster_topk
from lazylink.plans.feed import Feed
from lazylink.plans.likely import likely_topk
from lazylink.plans.lists import Lists, TooManyPairs
from lazylink.plans.run import Run


def prepare(corpus: Corpus, query: TopKQuery, linker: Linker = truth_linker, noise: float = 0.0, block: int = 4096, ledger_path: str | None = None) -> tuple[Lists, Feed]:
    """Folds the dictionary to the category, counts the mentions of its surfaces, loads the planner. One pass over the
    mentions is a partial count by surface; the feed scans for mentions when the planner picks some."""
    corpus = noisy(corpus, noise)
    folded = cand.fold_dictionary(corpus, query.category)
    lists = Lists.load(cand.surface_counts(corpus.mentions, folded), folded, query.tie_policy == "canonical")
    return lists, Feed(corpus.mentions, lists, linker, block, ledger_path=ledger_path)


def noisy(corpus: Corpus, level: float) -> Corpus:
    return Corpus(corpus.name, corpus.mentions, cand.add_noise(corpus.dictionary, level), corpus.members, corpus.edges) if level else corpus


METHODS = {
    "certain_greedy": {"policy": "greedy"},
    "certain_benefit": {"policy": "benefit"},
    "certain_raise": {"policy": "raise"},
    "certain_lower": {"policy": "lower"},
    "random": {"policy": "random"},
    "likely_benefit": {"policy": "benefit"},
    "likely_greedy": {"policy": "greedy"},
    "no_filter": {"policy": "benefit", "use_filter": False},
    "no_reuse": {"policy": "benefit", "reuse": False, "lazy": False},
    "fixed_batch": {"policy": "benefit", "use_filter": False, "batch": 32},
}


def is_certain(method: str) -> bool:
    return method.startswith("certain") or method == "random"


def plan(lists: Lists, feed, query: TopKQuery, method: str = "likely_benefit", **options) -> Run:
    """One of METHODS on loaded lists; nothing here needs Spark but the feed."""
    settings = METHODS[method] | options
    if is_certain(method):
        return certain_topk(lists, feed, query.k, **settings)
    return likely_topk(lists, feed, query.k, query.tau, query.worlds, name=method, **settings)


def run(corpus: Corpus, query: TopKQuery, method: str = "likely_benefit", linker: Linker = truth_linker, noise: float = 0.0, prepared: tuple | None = None, block: int = 4096, ledger_path: str | None = None, **options) -> Run:
    """Answers the query by one of METHODS. The linker sees a mention when it is picked, `block` only says how many
    mentions a scan brings to the driver. A category too large for the driver is planned on the cluster."""
    try:
        lists, feed = prepared or prepare(corpus, query, linker, noise, block, ledger_path)
    except TooManyPairs:
        return cluster_topk(noisy(corpus, noise), query, linker, likely=not is_certain(method))
    if not is_certain(method) and "costs" not in options and not getattr(linker, "free", False):
        options["costs"] = "measured"
    return plan(lists, feed, query, method, **options)


def exact_counts(corpus: Corpus, category: str, linker: Linker = truth_linker) -> DataFrame:
    """entity_id, n: what linking everything gives for the category; the truth that answers are measured against.

    Only mentions with a candidate in the category are linked and an entity outside a mention's candidates is OTHER,
    as in the planner. One linker pass and one partial count.
    """
    folded = cand.fold_dictionary(corpus, category)
    touched = corpus.mentions.join(folded.select("surface").distinct(), "surface", "left_semi")
    linked = linker(touched).select("mention_id", "surface", "raw_entity", "score")
    keep = F.col("raw_entity").isNotNull() & (F.col("score") >= 0.5)
    rows = linked.withColumn("linked_entity", F.when(keep, F.col("raw_entity")).otherwise(F.lit(OTHER)))
    inside = rows.join(folded.select("surface", F.col("entity_id").alias("linked_entity")), ["surface", "linked_entity"], "left_semi")
    return inside.groupBy(F.col("linked_entity").alias("entity_id")).agg(F.count(F.lit(1)).alias("n"))


def link_all(corpus: Corpus, query: TopKQuery, linker: Linker = truth_linker) -> DataFrame:
    """Baseline: link everything, then the k entities of most mentions; ties by the smaller id."""
    return exact_counts(corpus, query.category, linker).orderBy(F.col("n").desc(), "entity_id").limit(query.k)


def initial_state(corpus: Corpus, category: str) -> DataFrame:
    folded = cand.fold_dictionary(corpus, category)
    return state.initial(cand.surface_counts(corpus.mentions, folded), folded)


def spread_all(corpus: Corpus, query: TopKQuery) -> DataFrame:
    """Baseline without linking: every candidate is credited with the mention."""
    return initial_state(corpus, query.category).orderBy(F.col("mx").desc(), "entity_id").limit(query.k).select("entity_id", F.col("mx").alias("n"))


def mean_rank(corpus: Corpus, query: TopKQuery) -> DataFrame:
    """Baseline without linking: the k largest expected counts."""
    top = initial_state(corpus, query.category).withColumn("mu", F.round("mu", 6))
    return top.orderBy(F.col("mu").desc(), "entity_id").limit(query.k).select("entity_id", "mu")
