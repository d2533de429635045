"""What the physical plans must show."""

from pyspark.sql import functions as F

from lazylink import queries
from lazylink.model import TopKQuery
from lazylink.operators import candidates as cand
from lazylink.operators import worlds
from lazylink.plans import engine
from lazylink.sources import corpora
from lazylink.sources.tables import load
from lazylink.streaming import folders


def plan(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_scans_are_pushed_and_pruned(spark, small):
    text = plan(load(spark, small, "lineitem").filter("l_quantity >= 45").select("l_partkey", "l_quantity"))
    assert "GreaterThanOrEqual(l_quantity,45" in text and "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in text


def test_state_counts_before_it_joins(spark, small):
    c = corpora.catalogue(spark, small)
    text = plan(engine.initial_state(c, "gear"))
    assert "partial_count(1)" in text and "BroadcastHashJoin" in text and "CartesianProduct" not in text
    assert "l_extendedprice" not in text  # columns of the mention's id are not read for counting


def test_worlds_rank_with_group_limit(spark, small):
    counts = spark.range(1000).select((F.col("id") % 7).cast("string").alias("entity_id"), (F.col("id") % 13).alias("world"), F.col("id").alias("n"))
    assert "WindowGroupLimit" in plan(worlds.winners(counts, 3))


def test_top_k_is_not_a_sort(spark, small):
    assert "TakeOrderedAndProject" in plan(engine.link_all(corpora.catalogue(spark, small), TopKQuery(5, "gear")))


def test_fold_is_a_semi_join_on_the_dictionary(spark, small):
    assert "LeftSemi" in plan(cand.fold_dictionary(corpora.catalogue(spark, small), "gear"))


def test_bucketed_tables_join_without_moving_rows(spark, small):
    from lazylink.queries import QUERIES

    text = plan(QUERIES["op_sink_bucketed"](spark, small))
    assert "SortMergeJoin" in text and "Exchange" not in text.split("Initial Plan")[-1]


def test_filter_reads_the_state_once_for_all_confidences(spark, small):
    from lazylink.operators import stopping

    state = engine.initial_state(corpora.catalogue(spark, small), "gear")
    one, many = (plan(stopping.filter_tests(state, 3, alphas, 100)).count("Scan parquet") for alphas in ([0.9], [0.5, 0.7, 0.8, 0.9, 0.95]))
    assert one == many


def test_links_are_summed_before_the_dictionary_is_joined(spark, small):
    from lazylink.operators import state

    folded = cand.fold_dictionary(corpora.catalogue(spark, small), "gear")
    links = corpora.catalogue(spark, small).mentions.select("surface", F.col("truth").alias("linked_entity"))
    text = plan(state.deltas_by_surface(links, folded))
    assert "partial_count(1)" in text and "md5" not in text


def test_worlds_are_drawn_once_for_a_mention(spark, small):
    cands = spark.createDataFrame([(m, e, 0.2) for m in range(5) for e in "abc"], "mention_id long, entity_id string, p double")
    text = plan(worlds.draw(cands, 10, 1))
    assert text.count("Generate (") == 1 and "Window" not in text


def test_context_is_counted_once_for_a_post(spark, small, monkeypatch):
    """Texts are moved once; no words of posts or articles travel with mentions."""
    plan = queries.QUERIES["el_context"](spark, small)._jdf.queryExecution().executedPlan().toString()
    # both uses of the moved texts have the same exchange, which is made once at run time
    assert plan.count("hashpartitioning(post_id") == 2 and "array_intersect" not in plan and "hashpartitioning(mention_id" not in plan
    monkeypatch.setattr(folders, "MOST_SENT", 0)
    want = {tuple(r) for r in queries.QUERIES["el_context"](spark, small).collect()}
    monkeypatch.undo()
    assert want and {tuple(r) for r in queries.QUERIES["el_context"](spark, small).collect()} == want


def test_draws_by_surface_are_the_draws_of_mentions(spark, monkeypatch):
    """Also of repeated mentions, of surfaces whose shares sum to 1 or not, and of a certain one; nothing is packed for a mention."""
    folded = spark.createDataFrame([("s", "a", 0.25), ("s", "b", 0.5), ("t", "b", 0.1), ("t", "c", 0.2), ("t", "a", 0.7), ("u", "c", 1.0), ("v", "a", 0.0), ("v", "d", 0.3)], "surface string, entity_id string, p double")
    mentions = spark.createDataFrame([(m, "stuv"[m % 4]) for m in range(200)] + [(m, "stuv"[m % 4]) for m in range(40)] * 2, "mention_id long, surface string")
    want = {tuple(r) for r in worlds.world_counts(worlds.draw(cand.candidates(mentions, folded), 30, 9)).collect()}
    got = worlds.counts_by_surface(mentions, folded, 30, 9)
    assert {tuple(r) for r in got.collect()} == want and plan(got).lower().count("collect_list") == 0
    monkeypatch.setattr(folders, "MOST_SENT", 0)
    monkeypatch.setattr(worlds, "FEW", 0)
    assert {tuple(r) for r in worlds.counts_by_surface(mentions, folded, 30, 9).collect()} == want
