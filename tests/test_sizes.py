"""What the planner keeps for a mention, and plans that must not grow with the mentions."""

import pytest

from lazylink.operators import linking
from lazylink.plans import engine
from lazylink.plans.experiments import Prepared
from lazylink.model import TopKQuery
from lazylink.sources import corpora, tables


def test_replay_takes_a_byte_for_a_mention_and_is_shared(spark, small):
    corpus = corpora.wordsense(spark, small)
    loaded = Prepared.load(corpus, {"fr": "low", "en": "low", "all_words": "top"})
    codes = loaded[0].replay.codes
    assert codes.itemsize == 1 and all(p.replay.codes is codes for p in loaded)
    for p in loaded:
        exact = {r["entity_id"]: r["n"] for r in engine.exact_counts(corpus, p.category).collect()}
        assert {e: int(n) for e, n in zip(p.lists.entities, p.counts, strict=True) if n} == exact
        lists, feed = engine.prepare(corpus, TopKQuery(1, p.category), linking.truth_linker)
        for s in range(0, len(lists.surfaces), 200):
            n = int(lists.n_open[s])
            assert feed.take([s] * n) == p.replay.copy().take([s] * n)


def test_dearest_line_of_a_tie_is_the_least_order(spark, tmp_path):
    from lazylink.operators.relational import QUERIES
    from lazylink.sources.tables import NAMES

    rows = [(9, "A", 5.0, 7.0), (3, "A", 5.0, 7.0), (6, "A", 5.0, 7.0), (1, "A", 5.0, 2.0)]
    for name in NAMES:
        spark.createDataFrame(rows, "l_orderkey long, l_returnflag string, l_quantity double, l_extendedprice double").coalesce(1).write.parquet(f"{tmp_path}/{name}.parquet")
    assert [r["dearest"] for r in QUERIES["op_agg_conditional"][0](spark, str(tmp_path)).collect()] == [3]


@pytest.mark.parametrize(("name", "table"), [("category_closure", "part"), ("cost_curve", "lineitem"), ("maintain_equals_resample", "lineitem"), ("e9_micro_costs", "lineitem"), ("k12_calibration", "lineitem"), ("k12_calibration_holds", "lineitem"), ("e10_worked_calls", "customer"), ("e10_worked_example", "customer"), ("filter_quality", "events"), ("op_data_source", "orders")])
def test_query_reads_its_table(spark, small, monkeypatch, name, table):
    from lazylink import queries
    from lazylink.operators import relational
    from lazylink.sources import corpora as built

    read = set()

    def load(session, sf_dir, wanted):
        read.add(wanted)
        return tables.load(session, sf_dir, wanted)

    monkeypatch.setattr(queries, "load", load)
    monkeypatch.setattr(relational, "load", load)
    monkeypatch.setattr(built, "load", load)
    assert queries.QUERIES[name](spark, small).count() > 0 and table in read
