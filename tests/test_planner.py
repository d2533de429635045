"""The worked question, invariants of the entity lists, and the planner's families."""

from itertools import product

import numpy as np
import pytest

from lazylink.functions.normal import critical, lower_bound
from lazylink.model import Corpus, TopKQuery, validate_candidates
from lazylink.operators import candidates as cand
from lazylink.operators import linking, lookup, metrics, state, worlds
from lazylink.plans import certain, engine, likely
from lazylink.plans.cost import CostModel, Costs, choose_alpha
from lazylink.plans.lists import Lists
from lazylink.plans.run import Limits
from lazylink.plans.whatif import enl_rows, gains
from lazylink.sources import corpora
from lazylink.sources.corpora import WORKED

TRUTH = {m: t for m, _, _, t in WORKED}


def worked_lists():
    return Lists.of([(f"m{m:02d}", e, p, 1) for m, _, cands, _ in WORKED for e, p in cands.items()])


class Given:
    """A feed over known outcomes of each signature, one after another."""

    def __init__(self, outcomes):
        self.outcomes, self.calls = [list(o) for o in outcomes], 0

    def take(self, sigs):
        self.calls += len(sigs)
        return [self.outcomes[s].pop(0) for s in sigs]


def worked_feed(lists):
    at = {e: i for i, e in enumerate(lists.entities)}
    return Given([[at.get(TRUTH[int(s[1:])], -1)] for s in lists.surfaces])


def test_worked_numbers():
    lists = worked_lists()
    order = lists.order(lists.high, lists.low)
    assert sorted(lists.b.tolist(), reverse=True) == [4, 4, 3, 2, 1, 1, 1]
    assert certain.enl(lists, order, 2) == 6
    assert lists.first(lists.high, lists.low, 3).tolist() == order[:3].tolist()
    expected = [0.70, 0.82, 0.84, 0.55, 0.80, 0.60, 1.00, 0, 0, 0, 0, 0]
    assert gains(lists, list(range(12)), 2, 6.0, None) == pytest.approx(expected)
    needed = [likely.enc(lists, 2, a) for a in (0.5, 0.7, 0.8, 0.9, 0.95, 0.99)]
    assert needed == pytest.approx([0.0544, 1.4252, 3.2681, 6.2378, 8.8136, 12], abs=1e-4)
    low, high = likely.bounds(lists, 1.96)
    at = {e: i for i, e in enumerate(lists.entities)}
    assert (low[at["newer"]], high[at["newer"]]) == pytest.approx((0.6994, 4.3606), abs=1e-4)
    assert (low[at["third"]], high[at["third"]]) == pytest.approx((0.1601, 3.4399), abs=1e-4)


def test_worked_links_prove_the_answer():
    lists = worked_lists()
    feed = worked_feed(lists)
    for m in (1, 3, 5, 6):
        s = lists.surfaces.index(f"m{m:02d}")
        lists.link(s, *feed.take([s]))
    at = {e: i for i, e in enumerate(lists.entities)}
    assert [(lists.a[at[e]], lists.b[at[e]]) for e in ("newer", "third")] == [(2, 4), (2, 3)]
    assert lists.b[at["older"]] == 2 and lists.b[at["fourth"]] == 2
    assert certain.enl(lists, lists.order(lists.high, lists.low), 2) == 0


def test_update_moves_moments():
    lists = worked_lists()
    at = {e: i for i, e in enumerate(lists.entities)}
    before = lists.mu.copy(), lists.var.copy()
    lists.link(lists.surfaces.index("m01"), at["newer"])
    assert lists.mu[at["newer"]] - before[0][at["newer"]] == pytest.approx(0.4)
    assert lists.var[at["newer"]] - before[1][at["newer"]] == pytest.approx(-0.24)
    assert lists.mu[at["older"]] - before[0][at["older"]] == pytest.approx(-0.1)
    assert lists.var[at["older"]] - before[1][at["older"]] == pytest.approx(-0.09)


def test_costs_and_critical_value():
    lists = worked_lists()
    model = CostModel(Costs(44, 10, 5, 12), lambda a: likely.enc(lists, 2, a))
    assert model.single(0.9) == pytest.approx(337.087, abs=1e-3)
    assert model.expected([0.9]) == pytest.approx(362.440, abs=1e-3)
    assert model.single(1.0) == 528
    assert choose_alpha(model, 0.9, 5) == 0.9
    assert choose_alpha(model, 0.5, 5, "single") == 0.75
    with pytest.raises(ValueError):
        choose_alpha(model, 0.9, 5, "other")


def test_chain_weights_sum_to_one():
    model = CostModel(Costs(0, 0, 1, 10), lambda a: 0.0)
    # each validation costs 1: the first step is always paid, later ones with what is left of the chance
    assert model.expected([0.5, 0.8]) == pytest.approx(0.5 * 1 + 0.3 * 2 + 0.2 * 2)


def test_enl_against_plain_sorting():
    draw = np.random.default_rng(3)
    low, high = draw.integers(0, 5, (50, 9)).astype(float), draw.integers(5, 9, (50, 9)).astype(float)
    for row in range(50):
        order = sorted(range(9), key=lambda i: (-high[row, i], -low[row, i]))
        want = sum(max(0, high[row, order[3]] - low[row, i]) for i in order[:3])
        assert enl_rows(low[row : row + 1], high[row : row + 1], 3)[0] == want


def random_lists(seed, signatures=8, entities=6, most=5, canonical=False):
    draw = np.random.default_rng(seed)
    rows, outcomes = [], []
    for s in range(signatures):
        chosen = draw.choice(entities, size=draw.integers(1, 4), replace=False)
        p = draw.dirichlet(np.ones(len(chosen) + 1))[: len(chosen)]
        n = int(draw.integers(1, most))
        rows += [(f"s{s}", f"e{e}", float(q), n) for e, q in zip(chosen, p, strict=True)]
        outcomes.append((chosen, p, n))
    lists = Lists.of(rows, canonical)
    at = {e: i for i, e in enumerate(lists.entities)}
    truth = [[int(t) if t < 0 else at[f"e{t}"] for t in draw.choice(np.append(c, -1), p=np.append(p, max(0, 1 - p.sum())), size=n)] for c, p, n in outcomes]
    return lists, truth


@pytest.mark.parametrize("policy", certain.POLICIES)
@pytest.mark.parametrize("batch", [1, 3])
def test_certain_answers_are_valid(policy, batch):
    for seed in range(12):
        lists, truth = random_lists(seed)
        counts = np.bincount([t for ts in truth for t in ts if t >= 0], minlength=len(lists.entities))
        total = lists.open_mentions
        run = certain.certain_topk(lists, Given(truth), 2, policy, batch)
        chosen = [lists.entities.index(e) for e in run.entities]
        rest = [counts[i] for i in range(len(counts)) if i not in chosen]
        assert len(chosen) == 2 and min(counts[chosen]) >= max(rest, default=0)
        assert run.calls <= total and not run.partial
        assert (lists.a <= counts).all() and (counts <= lists.b).all()
        assert (lists.a <= lists.mu + 1e-9).all() and (lists.mu <= lists.b + 1e-9).all() and (lists.var >= 0).all()


def test_canonical_answer_is_unique():
    for seed in range(10):
        lists, truth = random_lists(seed, canonical=True)
        counts = np.bincount([t for ts in truth for t in ts if t >= 0], minlength=len(lists.entities))
        for policy in certain.POLICIES:
            run = certain.certain_topk(lists.copy(), Given(truth), 2, policy)
            want = sorted(range(len(counts)), key=lambda i: (-counts[i], lists.entities[i]))[:2]
            assert sorted(run.entities) == sorted(lists.entities[i] for i in want)


@pytest.mark.parametrize("options", [{}, {"policy": "greedy"}, {"use_filter": False}, {"reuse": False, "lazy": False}, {"use_filter": False, "batch": 4}, {"bonferroni": True, "clamp": True}, {"batch": "auto"}, {"costs": "measured"}, {"bound": "wilson", "sided": "one"}])
def test_likely_runs_end(options):
    for seed in range(5):
        lists, truth = random_lists(seed)
        run = likely.likely_topk(lists, Given(truth), 2, 0.9, 300, **options)
        assert len(run.entities) == 2 and not run.partial
        assert all(row[5] is None or row[5] > 0.9 or run.trace[-1][5] for row in run.rows)


@pytest.mark.parametrize("less", [1, 3, 7, 25, 40])
def test_links_take_their_own_draws_back(less):
    """What is left of a signature's worlds is distributed as if only the open mentions had been drawn."""
    p, n, worlds_n = np.array([0.5, 0.2, 0.05]), 40, 20_000
    before = likely.drawn_counts(p, 0.25, n, worlds_n, np.random.default_rng(1))
    after = likely.without(before, n, less, np.random.default_rng(2))
    assert (after <= before).all() and (after >= 0).all() and (after.sum(axis=1) == n - less).all()
    share = np.append(p, 0.25)
    mean, var = (n - less) * share, (n - less) * share * (1 - share)
    assert np.abs(after.mean(axis=0) - mean).max() <= 5 * (var.max() / worlds_n) ** 0.5 + 1e-9
    assert np.abs(after.var(axis=0) - var).max() <= 0.06 * var.max() + 1e-9
    covariance = np.cov(after[:, 0], after[:, 1])[0, 1] if less < n else 0.0
    assert covariance == pytest.approx(-(n - less) * 0.5 * 0.2, abs=0.12)


def test_a_link_draws_nothing_again():
    lists, truth = random_lists(4, most=8)
    store = likely.WorldStore(lists, 200, 1)
    store.refresh(range(len(lists.surfaces)))
    drawn, total = store.drawn, lists.open_mentions
    assert drawn == total
    feed = Given(truth)
    for s in range(len(lists.surfaces)):
        before = {e: store.column(int(e)).copy() for e in lists.candidates(s)[0]}
        lists.link(s, *feed.take([s]))
        store.refresh([s])
        gone = sum(before[e] - store.column(int(e)) for e in lists.candidates(s)[0])
        assert set(np.unique(gone).tolist()) <= {0, 1}
    assert store.drawn == drawn
    fresh = likely.WorldStore(lists, 200, 1, reuse=False)
    for _ in range(3):
        fresh.counts(lists.order(lists.mu, lists.mu), 2, False)
    assert fresh.drawn == 3 * lists.open_mentions


def test_lazy_worlds_decide_alike():
    for seed in range(6):
        lists, _ = random_lists(seed, most=9)
        order = lists.order(lists.mu, lists.mu)
        full = likely.verify(likely.WorldStore(lists, 400, 2), order, 2, 0.9, 1.96, False, "wald")
        lazy = likely.verify(likely.WorldStore(lists, 400, 2), order, 2, 0.9, 1.96, True, "wald")
        assert full[1] == lazy[1] and full[0] == lazy[0]


def test_thresholds_of_the_bound():
    z = critical(0.95)
    assert lower_bound(0.9541, 10_000, z) < 0.95 + 1e-4 and lower_bound(0.95411, 10_000, z) > 0.95
    assert lower_bound(1.0, 100, z) == 1.0 and lower_bound(1.0, 100, z, "wilson") < 1.0
    assert critical(1.0) == float("inf")


def test_edges():
    few = Lists.of([("s", "a", 0.5, 3)])
    run = certain.certain_topk(few, Given([[0, 0, 0]]), 2, "greedy")
    assert run.entities == ["a"] and run.calls == 0
    nothing = Lists.of([])
    assert certain.certain_topk(nothing, Given([]), 1, "benefit").entities == []
    assert likely.likely_topk(nothing, Given([]), 1).entities == []
    sure = Lists.of([("s", "a", 1.0, 5), ("t", "b", 1.0, 3), ("u", "c", 1.0, 1)])
    assert likely.likely_topk(sure, Given([]), 1, worlds=50).calls == 0
    with pytest.raises(ValueError):
        TopKQuery(0, "x")
    with pytest.raises(ValueError):
        TopKQuery(1, "x", tau=1.0)


def test_limits_flag_partial_answers():
    lists, truth = random_lists(1, 12, 6, 9)
    run = certain.certain_topk(lists, Given(truth), 2, "greedy", limits=Limits(calls=1))
    assert run.partial and run.calls == 1
    lists, truth = random_lists(1, 12, 6, 9)
    assert likely.likely_topk(lists, Given(truth), 2, 0.99, 300, limits=Limits(calls=0)).partial


def test_a_settled_list_does_not_block():
    # every open mention of the unsettled list is shared with a settled one
    lists = Lists.of([("x", "a", 1.0, 5), ("y", "a", 0.5, 2), ("y", "b", 0.5, 2), ("z", "c", 0.9, 1)])
    run = certain.certain_topk(lists, Given([[0] * 5, [1, 1], [-1]]), 2, "benefit")
    assert not run.partial and set(run.entities) == {"a", "b"}


def test_exact_chances(spark):
    c = corpora.worked(spark)
    cands = cand.candidates(c.mentions, cand.fold_dictionary(c, "films"))
    tkp = {r["entity_id"]: r["tkp"] for r in worlds.exact_win_chances(cands, 2).collect()}
    want = {"newer": 0.961, "third": 0.899, "fourth": 0.343, "sequel": 0.182, "older": 0.171, "star": 0.146, "prize": 0.075}
    assert tkp == pytest.approx(want, abs=6e-4)
    # plain enumeration agrees
    choices = [[*c.items(), (None, 1 - sum(c.values()))] for _, _, c, _ in WORKED]
    plain = dict.fromkeys(want, 0.0)
    for world in product(*choices):
        weight = float(np.prod([p for _, p in world]))
        counts = {e: sum(1 for x, _ in world if x == e) for e in plain}
        cut = sorted(counts.values(), reverse=True)[1]
        for e, n in counts.items():
            plain[e] += weight * (n >= cut)
    assert tkp == pytest.approx(plain, abs=1e-9)
    sampled = {r["entity_id"]: r["p_hat"] for r in worlds.win_shares(worlds.world_counts(worlds.draw(cands, 800, 1)), 2, 800, 0.9).collect()}
    for e in ("newer", "third"):
        assert abs(sampled[e] - plain[e]) < 4 * (plain[e] * (1 - plain[e]) / 800) ** 0.5 + 0.02


def test_likely_guarantee_over_drawn_truths(spark, small):
    from lazylink.plans.experiments import calibration

    row = calibration(spark, small, 50, 0.9).first()
    assert row["member_rate"] >= 0.9 - 0.06


def test_invalid_candidates_raise(spark):
    bad = spark.createDataFrame([(1, "a", 0.7), (1, "b", 0.5)], "mention_id long, entity_id string, p double")
    with pytest.raises(ValueError):
        validate_candidates(bad)


def test_outside_entity_counts_as_other(spark):
    c = corpora.worked(spark)
    odd = Corpus(c.name, c.mentions.replace({"newer": "unheard of"}, subset=["truth"]), c.dictionary, c.members, c.edges)
    assert "newer" not in {r["entity_id"] for r in engine.exact_counts(odd, "films").collect()}
    assert engine.run(odd, TopKQuery(2, "films"), "certain_greedy").calls > 0


def test_batched_linker_and_ledger(spark):
    mentions = corpora.worked(spark).mentions
    linker = linking.batched_linker(lambda b: (b["truth"].tolist(), b["score"].tolist()), ["truth", "score"])
    first = linking.link(mentions.filter("mention_id <= 5"), None, linker, 1).cache()
    second = linking.link(mentions, first, linker, 2)
    assert first.count() == 5 and second.count() == 7
    assert {r["mention_id"]: r["linked_entity"] for r in first.union(second).collect()} == TRUTH
    half = linking.link(mentions, None, linker, 1, threshold=0.95)
    assert {r["linked_entity"] for r in half.collect()} == {"OTHER"}


def test_incremental_state_equals_rebuilt(spark):
    c = corpora.worked(spark)
    folded = cand.fold_dictionary(c, "films")
    cands = cand.candidates(c.mentions, folded)
    links = state.accepted(linking.truth_linker(c.mentions)).filter("mention_id % 2 = 0")
    start = state.initial(cand.surface_counts(c.mentions, folded), folded)
    rows = lambda d: {r["entity_id"]: tuple(round(float(x), 9) for x in r[1:]) for r in d.collect()}
    assert rows(state.apply(start, state.deltas(links, cands))) == rows(state.rebuild(cands, links))


def test_noise_stays_a_distribution(spark):
    c = corpora.worked(spark)
    noisy = {(r["surface"], r["entity_id"]): r["p"] for r in cand.add_noise(c.dictionary).collect()}
    for m, _, cands, _ in WORKED:
        own = {e: noisy[f"m{m:02d}", e] for e in cands}
        assert sum(own.values()) <= 1 + 1e-9
        assert all(0.9 / 1.1 - 1e-9 <= own[e] / p <= 1.1 / 0.9 + 1e-9 for e, p in cands.items())


def test_longest_match_against_a_scan(spark):
    surfaces = ["new york", "york", "new", "york city hall", "a b c"]
    posts = ["i love new york city hall", "york new york", "", "a b a b c new", "new new york"]
    frame = spark.createDataFrame(list(enumerate(posts)), "post_id long, text string")
    got = lookup.longest_match(lookup.normalise(frame, stop_words=[]), spark.createDataFrame([(s,) for s in surfaces], "surface string"), 3)
    found = {}
    for r in got.orderBy("post_id", "ord").collect():
        found.setdefault(r["post_id"], []).append(r["surface"])
    want = {}
    for i, text in enumerate(posts):
        tokens, at = text.split(), 0
        while at < len(tokens):
            n = next((n for n in (3, 2, 1) if at + n <= len(tokens) and " ".join(tokens[at : at + n]) in surfaces), 0)
            if n:
                want.setdefault(i, []).append(" ".join(tokens[at : at + n]))
            at += n or 1
    assert found == want


def test_quality_measures(spark):
    counts = spark.createDataFrame([("a", 5), ("b", 4), ("c", 4), ("d", 1)], "entity_id string, n long")
    answer = spark.createDataFrame([("a",), ("c",), ("d",), ("zzz",)], "entity_id string")
    row = metrics.quality(answer, counts, 2).first()
    assert row["precision"] == 0.5  # a and c (tied at rank 2) are right
    assert row["rank_distance"] == (2 + 3) / 2


def test_closure_and_members(spark, small):
    c = corpora.handles(spark, small)
    assert cand.members_of(c, "world").count() == c.members.select("entity_id").distinct().count()
    assert cand.members_of(c, "no such category").count() == 0
    lists, _ = engine.prepare(c, TopKQuery(1, "no such category"))
    assert lists.open_mentions == 0


def test_feed_hands_out_each_mention_once(spark, small):
    c = corpora.places(spark, small)
    for linker in (linking.truth_linker, linking.CountingLinker(linking.truth_linker)):
        lists, feed = engine.prepare(c, TopKQuery(3, "world"), linker, block=50)
        n = int(lists.n_open[0])
        for first in range(0, n, 300):
            feed.take([0] * min(300, n - first))
        assert len({r[0] for r in feed.handed}) == n == feed.calls and feed.fetches > 1
        with pytest.raises(LookupError):
            feed.take([0])
        if not getattr(linker, "free", False):
            assert linker.rows == len(linker.ids) == feed.seen == n


@pytest.mark.parametrize(("name", "category", "method", "k"), [("wordsense", "fr", "likely_benefit", 3), ("catalogue", "gear", "likely_greedy", 1), ("places", "ASIA", "certain_benefit", 1), ("places", "world", "random", 2)])
def test_a_paid_linker_sees_only_what_is_picked(spark, small, name, category, method, k):
    linker = linking.CountingLinker(linking.truth_linker)
    run = engine.run(corpora.build(spark, small, name), TopKQuery(k, category, worlds=500), method, linker=linker, batch="auto")
    everything = int(run.feed.total.sum())
    assert run.calls == linker.rows == len(linker.ids) == run.feed.seen
    assert {r["mention_id"] for r in run.feed.ledger().collect()} == linker.ids
    assert run.calls < everything


def test_free_and_paid_linkers_give_the_same_run(spark, small):
    c = corpora.catalogue(spark, small)
    for method in ("certain_greedy", "likely_greedy"):
        runs = [engine.run(c, TopKQuery(1, "gear", worlds=300), method, linker=linker, batch=16, **({"costs": "model"} if method.startswith("likely") else {})) for linker in (linking.truth_linker, linking.CountingLinker(linking.truth_linker))]
        assert runs[0].entities == runs[1].entities and runs[0].calls == runs[1].calls
        assert runs[0].feed.handed == runs[1].feed.handed


def test_replay_hands_out_what_the_feed_does(spark, small):
    from lazylink.plans.feed import Replay

    c = corpora.catalogue(spark, small)
    lists, feed = engine.prepare(c, TopKQuery(1, "gear"))
    replay = Replay.load(c.mentions, lists, linking.truth_linker)
    for s in range(len(lists.surfaces)):
        n = int(lists.n_open[s])
        assert feed.take([s] * n) == replay.take([s] * n)


def test_ledger_in_storage(spark, small, tmp_path, monkeypatch):
    from lazylink.plans import feed as feeds

    monkeypatch.setattr(feeds, "WRITTEN_AT", 100)
    lists, feed = engine.prepare(corpora.places(spark, small), TopKQuery(3, "world"), ledger_path=str(tmp_path / "ledger"))
    feed.take([0] * 250)
    feed.take([1] * 30)
    assert len(feed.handed) == 30
    rows = feed.ledger().collect()
    assert len({r["mention_id"] for r in rows}) == 280 and sorted(r["round"] for r in rows) == list(range(1, 281))


def test_too_many_pairs_are_planned_on_the_cluster(spark, small, monkeypatch):
    from lazylink.plans import lists as compact

    monkeypatch.setattr(compact, "MOST_PAIRS", 3)
    c = corpora.places(spark, small)
    counts = {r["entity_id"]: r["n"] for r in engine.exact_counts(c, "world").collect()}
    want = sorted(counts, key=lambda e: (-counts[e], e))[:3]
    linker = linking.CountingLinker(linking.truth_linker)
    run = engine.run(c, TopKQuery(3, "world", tie_policy="canonical"), "certain_greedy", linker=linker)
    assert run.method == "cluster_certain" and sorted(run.entities) == sorted(want)
    assert run.calls == linker.rows == len(linker.ids)
    run = engine.run(c, TopKQuery(1, "world", worlds=500), "likely_greedy")
    assert run.method == "cluster_likely" and counts[run.entities[0]] == max(counts.values()) and run.calls < sum(counts.values())


def test_gains_against_plain_what_ifs():
    """Every outcome linked on a copy of the lists, and ENL and ENC taken anew."""
    for seed in range(6):
        lists, _ = random_lists(seed, 10, 7, 6, canonical=bool(seed % 2))
        k = 2
        for x, effort in ((None, lambda c: certain.enl(c, c.order(c.high, c.low), k)), (1.3, lambda c: likely.enc_of(c, *likely.bounds(c, 1.3), k))):
            now = effort(lists)
            got = gains(lists, list(range(len(lists.surfaces))), k, now, x)
            for s in range(len(lists.surfaces)):
                e, p = lists.candidates(s)
                expected = 0.0
                for winner, share in [*zip(e.tolist(), p.tolist(), strict=True), (-1, float(lists.other[s]))]:
                    after = lists.copy()
                    after.link(s, winner)
                    expected += share * effort(after)
                assert got[s] == pytest.approx(now - expected, abs=1e-6)


def test_closure_ends_on_cycles(spark):
    edges = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a"), ("x", "a")], "child string, parent string")
    got = {(r["ancestor"], r["descendant"]) for r in cand.closure(edges).collect()}
    assert got == {(p, c) for p in "abc" for c in "abcx"}


def test_saving_ratios(spark):
    rows = [("c", "g", 1, "random", 50, 100), ("c", "g", 1, "likely", 0, 100), ("c", "g", 2, "likely", 20, 100)]
    got = {(r["k"], r["method"]): (r["of_all"], r["of_random"]) for r in metrics.saving(spark.createDataFrame(rows, "corpus string, category string, k int, method string, calls long, mentions long")).collect()}
    assert got == {(1, "random"): (2.0, 1.0), (1, "likely"): (100.0, 50.0), (2, "likely"): (5.0, None)}


def test_measured_costs_follow_the_lists():
    from lazylink.plans.cost import measured, modelled

    lists, _ = random_lists(3, most=50)
    link, draw, look = measured(lists, 1000, link_ms=7.0)
    assert link == 7.0 and draw > 0 and look > 0
    assert modelled(10_000) == (44.0, 3.13, 50.0) and modelled(1000)[1] == pytest.approx(0.313)


def test_rows_of_a_run_are_packed():
    """Ledger and trace read back as they were, nulls too, and take less than 50 bytes a link on the driver."""
    import tracemalloc

    from lazylink.model import LEDGER, TRACE
    from lazylink.plans.packed import Rows

    some = [(7, None, 0.0, "OTHER", 1, 1), (8, "a", 0.9, "a", 2, 1), (9, "b", None, "OTHER", 3, 1), (1 << 60, "a", 0.9, "a", 4, 1)]
    for rows in (some, some[2:], some[1:2], []):
        packed = Rows(LEDGER)
        for r in rows:
            packed.append(r)
        assert list(packed) == rows == [tuple(r.values()) for r in packed.table().to_pylist()] and packed == rows
    looks = [(1, "x", "filter", 0, 0, False, False, None, None), (2, "x", "validate", 1, 5, True, False, 0.9, None)]
    trace = Rows(TRACE)
    for r in looks:
        trace.append(r)
    assert trace[-1] == looks[-1] and [tuple(r.values()) for r in trace.table().to_pylist()] == looks
    tracemalloc.start()
    ledger, trace, n = Rows(LEDGER), Rows(TRACE), 100_000
    for i in range(n):
        entity = f"e{i % 50}"
        ledger.append((i << 30, entity, 0.9 if i % 3 else 0.3, entity if i % 3 else "OTHER", i + 1, 1))
        trace.append((i + 1, "certain_raise", "link", i + 1, 0, False, False, None, None))
    used = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert used < 50 * n


def test_lower_looks_for_a_lists_signature_once(monkeypatch):
    """The picks are those of a search over all lists that can still reach the first ones, without one for each link."""
    draw = np.random.default_rng(3)
    rows = []
    for s in range(12):
        p = draw.dirichlet(np.ones(6))[:5].round(2)
        rows += [(f"s{s:02d}", f"e{e}", float(p[i]), 15) for i, e in enumerate(draw.choice(20, 5, replace=False))]
    searched, picked = [], []

    class Feed:
        def take(self, sigs):
            e, _ = lists.candidates(sigs[0])
            picked.append(sigs[0])
            return [int(e[draw.integers(len(e))])]

    least = certain.Tails.least

    def checked(tails, which):
        got = least(tails, which)
        own = [(lists.p_of(o[-1], e), o[-1]) for e in which if len(o := Lists.of_open(lists, e))]
        assert got == (min(own)[1] if own else None)
        return got

    lists = Lists.of(rows, True)
    monkeypatch.setattr(Lists, "of_open", lambda lists, e: (own := lists.signatures(e))[lists.n_open[own] > 0], raising=False)
    asked = Lists.open_signatures
    monkeypatch.setattr(Lists, "open_signatures", lambda lists, e: searched.append(e) or asked(lists, e))
    monkeypatch.setattr(certain.Tails, "least", checked)
    run = certain.certain_topk(lists, Feed(), 3, "lower")
    assert run.calls == len(picked) > 60 and len(searched) <= len(rows) + 20


def test_cluster_links_what_is_needed_in_one_round(spark, small):
    """Rounds follow the gap, not the batch, and the answer is the proven one, with no more links than there are mentions."""
    from lazylink.plans.cluster import cluster_topk

    corpus, query = corpora.places(spark, small), TopKQuery(3, "world", tie_policy="canonical")
    run = cluster_topk(corpus, query, linking.truth_linker, batch=128)
    assert run.entities == [r["entity_id"] for r in engine.link_all(corpus, query).collect()]
    assert 128 * len(run.trace) < run.calls <= corpus.mentions.count()
    cut = cluster_topk(corpus, query, linking.truth_linker, batch=128, limits=Limits(calls=300))
    assert cut.partial and cut.calls == 300


def replayed(seed, signatures, most, canonical, share=1.0):
    """Lists of one signature each, and known outcomes."""
    from lazylink.plans.feed import Replay

    draw, rows, outcomes, size = np.random.default_rng(seed), [], [], 5
    for s in range(signatures):
        p, n = draw.dirichlet(np.full(size + 1, share))[:size], int(draw.integers(1, most))
        rows += [(f"s{s:02d}", f"e{s:02d}.{c}", float(p[c]), n) for c in range(size)]
        outcomes.append(draw.choice(np.append(np.arange(size), -1), size=n, p=np.append(p, max(0, 1 - p.sum()))))
    lists = Lists.of(rows, canonical)
    ends = np.concatenate([[0], np.cumsum(lists.n_open)])
    return lists, Replay(np.concatenate(outcomes).astype(np.int8), ends, lists.start[:-1], np.arange(signatures), lists.ent)


class Untold:
    """A feed that tells nothing in advance."""

    def __init__(self, feed):
        self.take = feed.take


@pytest.mark.parametrize("canonical", [False, True])
@pytest.mark.parametrize("family", ["certain", "likely", "clamped"])
def test_steps_ahead_are_the_steps_of_the_loop(family, canonical):
    """Links, looks, counters and moments are equal to the last bit."""
    for seed in range(12):
        lists, replay = replayed(seed, 2 + seed % 7, 30 + 60 * (seed % 4), canonical, (0.3, 1, 50)[seed % 3])
        ends = []
        for feed in (Untold(replay.copy()), replay.copy()):
            own = lists.copy()
            run = certain.certain_topk(own, feed, 1 + seed % 4, "greedy") if family == "certain" else likely.likely_topk(own, feed, 1 + seed % 4, 0.9, 200, "greedy", clamp=family == "clamped")
            ends.append((run.entities, run.rows, run.calls, run.validations, run.sampled, list(run.trace), own.n_open.tolist(), own.open_mentions, *(getattr(own, n).tolist() for n in ("a", "b", "o", "mu", "var"))))
        assert ends[0] == ends[1]


def test_a_limit_holds_for_steps_ahead():
    lists, replay = replayed(1, 5, 2000, True)
    run = certain.certain_topk(lists, replay.copy(), 3, "greedy", limits=Limits(calls=777))
    assert run.partial and run.calls == 777 == len(run.trace)


@pytest.mark.parametrize("method", ["certain_greedy", "likely_greedy"])
def test_greedy_runs_look_ahead_where_linking_costs_nothing(spark, small, monkeypatch, method):
    """Not one pass through the loop for each link, and not one scan for each range of the mentions."""
    steps = []
    family = certain if method == "certain_greedy" else likely
    monkeypatch.setattr(family, "link_all", lambda lists, feed, picks, link=family.link_all: steps.append(len(picks)) or link(lists, feed, picks))
    run = engine.run(corpora.places(spark, small), TopKQuery(3, "world", worlds=300, tie_policy="canonical"), method, block=16)
    assert run.calls > 1000 and len(steps) < run.calls / 20 and run.feed.fetches <= 3
    rows = run.feed.ledger().collect()
    assert len({r["mention_id"] for r in rows}) == run.calls == len(run.feed.handed) and sorted(r["round"] for r in rows) == list(range(1, run.calls + 1))


def test_rows_are_added_many_at_once():
    from lazylink.model import TRACE
    from lazylink.plans.packed import Rows

    one, many, at = Rows(TRACE), Rows(TRACE), 0
    for n, phase, alpha in [(1, "link", None), (4, "link", None), (3, "filter", 0.9), (0, "filter", 0.9), (2, "filter", None)]:
        for i in range(at + 1, at + n + 1):
            one.append((i, "x", phase, 2 * i, 0, False, i == 3 and n == 1, alpha, None))
        many.extend((np.arange(at + 1, at + n + 1), "x", phase, 2 * np.arange(at + 1, at + n + 1), 0, False, False, alpha, None), n)
        at += n
    assert one == many and one.table().equals(many.table())


def test_likely_answer_takes_its_links_many_at_once(spark, small, monkeypatch):
    from lazylink import queries

    steps, runs = [], []
    monkeypatch.setattr(likely, "link_all", lambda lists, feed, picks, link=likely.link_all: steps.append(len(picks)) or link(lists, feed, picks))
    monkeypatch.setattr(queries.engine, "run", lambda *of, run=engine.run, **options: runs.append(run(*of, **options)) or runs[-1])
    assert queries.QUERIES["likely_answer"](spark, small).count() == 5
    assert len(steps) <= max(1, runs[0].calls / 20) and runs[0].calls > 100


def test_calibration_looks_ahead_and_keeps_what_it_drew():
    """Drawn truths are handed out many at once: the same run as one by one, and every mention counts once."""
    from lazylink.plans import experiments

    lists = Lists.of([(f"r{r}", f"n{r}{j}", 0.2, 2000) for r in range(3) for j in range(5)])
    runs = []
    for ahead in (True, False):
        own = lists.copy()
        feed = experiments.Drawn(own, 4)
        feed.free = ahead
        takes, plain = [], feed.take
        feed.take = lambda sigs: (takes.append(len(sigs)), plain(sigs))[1]
        run = likely.likely_topk(own, feed, 2, 0.9, 500, "greedy", seed=4)
        counts = feed.counts()
        assert feed.calls == run.calls == 6000 - own.open_mentions and counts.sum() <= 6000 and (counts >= own.a).all() and (counts <= own.b).all()
        runs.append((run.entities, run.calls, run.validations, counts.tolist()))
        assert run.calls > 500 and (len(takes) < run.calls / 4) == ahead
    assert runs[0] == runs[1]
    drawn = experiments.Drawn(lists.copy(), 1)
    total = sum(experiments.Drawn(lists.copy(), seed).counts() for seed in range(50)) / 50
    assert abs(total - 400).max() < 15 and (drawn.coming(0, 10) == drawn.take([0] * 10)).all()


@pytest.mark.parametrize("cells", [50, 8_000_000])
def test_worlds_that_are_not_kept_are_held_in_blocks(monkeypatch, cells):
    """The same chances as from all worlds at once, and no more counts than a block has."""
    monkeypatch.setattr(likely, "CELLS", cells)
    lists = Lists.of([(f"s{s}", f"e{e}", 0.1 + 0.08 * ((s + e) % 5), 30 + s) for s in range(6) for e in range(s, s + 3)])
    lists.link(0, 0)
    order, k = lists.order(lists.mu, lists.mu), 2
    whole = likely.WorldStore(lists, 300, 3, reuse=False)
    at, counts = whole.counts(order, k, False)
    cut = np.sort(counts, axis=1)[:, -k]
    store, seen, plain = likely.WorldStore(lists, 300, 3, reuse=False), [], np.partition
    monkeypatch.setattr(likely.np, "partition", lambda v, *rest, **named: (seen.append(v.size), plain(v, *rest, **named))[1])
    _, p_hat, _ = likely.verify(store, order, k, 0.9, 1.96, False, "wald")
    assert p_hat == {int(e): float((counts[:, j] >= cut).mean()) for j, e in enumerate(at[:k])}
    assert store.drawn == whole.drawn and not store.columns and not store.parts
    assert max(seen) <= max(cells, len(order)) and sum(seen) == 300 * len(order)


@pytest.mark.parametrize("k", [1, 5])
def test_looks_ahead_stay_few_and_small_over_many_lists(monkeypatch, k):
    """Thousands of lists, nearly all without a link: one that takes all steps is not looked at every 32 links, and the
    matrix of a check does not hold all lists. The run is that of single steps."""
    from lazylink.plans import ahead, experiments

    lists = Lists.of([(f"s{i:04d}", f"e{i:04d}", 0.3, 1 + (30_000 if i < 8 else 5000) // (1 + i)) for i in range(3000)])
    widths, plain = [], np.lexsort
    monkeypatch.setattr(ahead.np, "lexsort", lambda keys, axis=-1: (widths.append(keys[0].shape[1]) if np.ndim(keys[0]) == 2 else None, plain(keys, axis=axis))[1])
    runs = []
    for free in (True, False):
        own = lists.copy()
        feed = experiments.Drawn(own, 2)
        feed.free = free
        run = certain.certain_topk(own, feed, k, "greedy", limits=Limits(calls=12_000))
        runs.append((run.entities, run.calls, own.a.tolist(), own.n_open.tolist()))
    assert runs[0] == runs[1] and runs[0][1] > 5000
    assert 0 < len(widths) < runs[0][1] / 100 and max(widths) < 300


def test_random_picks_do_not_go_through_lists_one_by_one(monkeypatch):
    """Lists in play are marked all at once; the picks are those of marking them one by one."""
    from lazylink.plans import experiments

    lists = Lists.of([(f"s{i % 40:02d}", f"e{i:03d}", 0.3, 9 + i % 40) for i in range(120)])
    own, asked = lists.copy(), []
    low, high = own.low, own.high
    first = own.first(high, low, 4)
    want = np.random.default_rng(5)
    playing = [e for e in range(120) if own.o[e] > 0 and (e not in first[:2] or low[e] < high[first[2]])]
    sigs = np.unique(np.concatenate([own.signatures(e) for e in playing]))
    expected = want.choice(sigs, size=7, p=own.n_open[sigs] / own.n_open[sigs].sum()).tolist()
    monkeypatch.setattr(Lists, "signatures", lambda self, e, plain=Lists.signatures: (asked.append(e), plain(self, e))[1])
    assert certain.choose(own, low, high, first, 2, "random", 9.0, 7, False, np.random.default_rng(5), None) == expected
    run = certain.certain_topk(own, experiments.Drawn(own, 1), 2, "random")
    assert run.calls > 100 and not asked
