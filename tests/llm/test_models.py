"""Both classifiers: accuracy on held-out rows, and that only texts and training labels matter."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lazylink.llm import ranking, toxicity
from lazylink.llm.common import crc32_text
from tests.llm import brute


@pytest.fixture(scope="module")
def tables(spark):
    path = "/root/testdata/sf0.1"
    return spark.read.parquet(f"{path}/documents.parquet"), spark.read.parquet(f"{path}/labels.parquet")


def held_out(scored, labels, label):
    rows = scored.filter("held_out").join(labels, "doc_id").select("predicted", label).collect()
    right = sum(r["predicted"] == r[label] for r in rows) / len(rows)
    positive = [r["predicted"] for r in rows if r[label] == 1]
    return right, sum(positive) / len(positive)


def test_toxicity_accuracy(tables):
    docs, labels = tables
    right, found = held_out(toxicity.classify(docs, labels), labels, "toxic")
    assert right > 0.93 and found > 0.6


def test_quality_accuracy(tables):
    docs, labels = tables
    right, found = held_out(ranking.classify(docs, labels), labels, "quality")
    assert right > 0.98 and found > 0.98


@pytest.mark.parametrize(("operator", "mod", "held", "label"), [(toxicity, 5, 0, "toxic"), (ranking, 3, 1, "quality")])
def test_awkward_rows(spark, operator, mod, held, label):
    labels = spark.createDataFrame([(i, i % 2, i % 3 == 0 and 1 or 0) for i in range(1, 19)] + [(1, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    docs = brute.awkward(spark)
    rows = operator.classify(docs, labels).collect()
    assert len(rows) == len(brute.AWKWARD)
    assert all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5) and r["held_out"] == (crc32_text(r["doc_id"]) % mod == held) for r in rows)
    # held-out labels, languages and sources change nothing
    other = labels.withColumn(label, F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % mod == held, 1 - F.col(label)).otherwise(F.col(label)))
    again = operator.classify(docs.withColumns({"lang": F.lit("zz"), "source": F.lit("s")}), other).collect()
    key = lambda r: (str(r["doc_id"]), r["score"])
    assert [r["score"] for r in sorted(rows, key=key)] == pytest.approx([r["score"] for r in sorted(again, key=key)])
    assert operator.classify(brute.empty(spark), labels).count() == 0
    assert operator.classify(docs, labels.limit(0)).count() == len(brute.AWKWARD)


def plain_grams(text):
    data = text.encode().lower()
    return {data[i : i + n] for n in toxicity.SIZES for i in range(len(data) - n + 1)}


def as_number(gram):
    return (len(gram) << 56) | int.from_bytes(gram, "big")


def logistic_optimum(x, label, weight, penalty):
    """Newton's method on weighted logistic loss with a bias that is not penalised."""
    x = np.hstack([x, np.ones((len(x), 1))])
    keep, w = np.append(np.full(x.shape[1] - 1, penalty), 1e-9), np.zeros(x.shape[1])
    for _ in range(60):
        p = 1 / (1 + np.exp(-(x @ w)))
        gradient = x.T @ (weight * (p - label)) + keep * w
        w -= np.linalg.solve((x * (weight * p * (1 - p))[:, None]).T @ x + np.diag(keep), gradient)
    return w


def test_toxicity_features_are_the_plain_ones(spark):
    """Chosen n-grams and their counts' ratios against sets of substrings, and scores against Newton's method."""
    draw = random.Random(6)
    words = ["".join(draw.choice("abcdefgh") for _ in range(draw.randint(3, 6))) for _ in range(60)]
    rows = []
    for i in range(1, 401):
        toxic = draw.random() < 0.4
        text = [draw.choice(words) for _ in range(12)] + [draw.choice(["Vile", "grim"])] * (draw.random() < (0.8 if toxic else 0.15))
        draw.shuffle(text)
        rows.append((i, " ".join(text), int(toxic)))
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, t) for i, _, t in rows], "doc_id long, toxic int")
    training = toxicity.Training(features=300, least_documents=8, rounds=3000)
    model = toxicity.fit(docs, labels, training=training)
    own = [(t, y) for i, t, y in rows if crc32_text(i) % 5 != 0]
    n = sum(y for _, y in own), sum(1 - y for _, y in own)
    counts = {}
    for t, y in own:
        for g in plain_grams(t):
            counts.setdefault(g, [0, 0])[1 - y] += 1

    def contrast(c):
        share = sum(c) / sum(n)
        return abs(c[0] / n[0] - c[1] / n[1]) / max(share * (1 - share), 1e-9) ** 0.5

    frequent = [g for g, c in counts.items() if sum(c) >= 8]
    best = sorted(frequent, key=lambda g: -contrast(counts[g]))
    chosen = set(model.chosen.tolist())
    assert {as_number(g) for g in best[:200]} <= chosen <= {as_number(g) for g in frequent}
    grams = [g for g in frequent if as_number(g) in chosen]
    smooth = np.array([[c + 1 for c in counts[g]] for g in grams], float)
    ratio = np.log(smooth[:, 0] / smooth[:, 0].sum()) - np.log(smooth[:, 1] / smooth[:, 1].sum())
    present = np.array([[g in s for g in grams] for s in (plain_grams(t) for t, _ in own)], float)
    label = np.array([y for _, y in own], float)
    scale = 1 / np.sqrt(max(1.0, present.sum() / len(own)))
    weight = np.where(label == 1, 0.5 / n[0], 0.5 / n[1])
    w = logistic_optimum(present * ratio * scale, label, weight, training.penalty / len(grams))
    texts = [t for _, t, _ in rows]
    want = 1 / (1 + np.exp(-(np.array([[g in s for g in grams] for s in map(plain_grams, texts)], float) @ (w[:-1] * ratio * scale) + w[-1])))
    got = model.scores([t.encode() for t in texts], toxicity.Lookup(model.chosen))
    assert np.corrcoef(got, want)[0, 1] > 0.99 and np.mean((got >= 0.5) == (want >= 0.5)) > 0.97


def test_toxicity_regression_reaches_the_optimum():
    draw = np.random.default_rng(2)
    places = [np.flatnonzero(draw.random(12) < 0.3) for _ in range(400)]
    ratio = draw.normal(size=12)
    label = (np.array([ratio[p].sum() for p in places]) + draw.normal(size=400) * 2 > 0).astype(float)
    training = toxicity.Training(rounds=4000, penalty=0.05)
    weights, bias = toxicity.regress(places, label, ratio, training)
    x = np.array([[i in p for i in range(12)] for p in places], float)
    scale = ratio / np.sqrt(max(1.0, x.sum() / 400))
    weight = np.where(label == 1, 0.5 / label.sum(), 0.5 / (1 - label).sum())
    want = logistic_optimum(x * scale, label, weight, training.penalty / 12)
    assert weights == pytest.approx(want[:-1] * scale, abs=0.02) and bias == pytest.approx(want[-1], abs=0.02)


def test_ranking_reaches_the_optimum():
    """Weights of the pairs' logistic loss against Newton's method on all differences."""
    draw = np.random.default_rng(4)
    truth, x = draw.normal(size=5), draw.normal(size=(300, 5))
    first, second = draw.integers(0, 300, (2, 20_000))
    wins = draw.random(20_000) < 1 / (1 + np.exp(-(x[first] - x[second]) @ truth))
    better, worse = np.where(wins, first, second), np.where(wins, second, first)
    training = ranking.Training(rounds=2000, penalty=1e-3)
    got = ranking.bradley_terry(x, better, worse, training)
    d, w = x[better] - x[worse], np.zeros(5)
    for _ in range(40):
        p = 1 / (1 + np.exp(d @ w))
        gradient = -d.T @ p / len(d) + training.penalty * w
        w -= np.linalg.solve((d * (p * (1 - p))[:, None]).T @ d / len(d) + training.penalty * np.eye(5), gradient)
    assert got == pytest.approx(w, abs=0.02)
    assert got == pytest.approx(truth, abs=0.15)


def test_ranking_learns_from_all_pairs_of_all_documents(spark):
    """Mean, scale, weights and threshold against plain sums over all training documents and all their pairs."""
    draw = random.Random(8)
    word = lambda good: draw.choice(["stone", "river", "Garden", "letter."] if draw.random() < (0.6 if good else 0.45) else ["GO!!", "42", "| -", "x" * 45])
    rows = [(i, " ".join(word(i % 3) for _ in range(draw.randint(1, 30))), int(i % 3 > 0)) for i in range(1, 451)]
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string").repartition(3)
    labels = spark.createDataFrame([(i, q) for i, _, q in rows], "doc_id long, quality int")
    training = ranking.Training(penalty=1e-3)
    model = ranking.fit(ranking.described(docs), labels, training=training)
    own = [(ranking.features(t.encode()), q) for i, t, q in rows if crc32_text(i) % 3 != 1]
    plain, good = np.array([f for f, _ in own]), np.array([q for _, q in own], bool)
    assert model.mean == pytest.approx(plain.mean(axis=0)) and model.scale == pytest.approx(np.maximum(plain.std(axis=0), 1e-3))
    x = ranking.expanded((plain - model.mean) / model.scale)
    d = (x[good][:, None] - x[~good]).reshape(-1, x.shape[1])
    w = np.zeros(x.shape[1])
    for _ in range(30):
        p = 1 / (1 + np.exp(d @ w))
        w -= np.linalg.solve((d * (p * (1 - p))[:, None]).T @ d / len(d) + training.penalty * np.eye(len(w)), -d.T @ p / len(d) + training.penalty * w)
    unit = 4 / (np.median(x[good] @ w) - np.quantile(x @ w, (~good).mean()))
    assert model.weights == pytest.approx(w * unit, abs=0.01) and model.threshold == pytest.approx(np.quantile(x @ model.weights, (~good).mean()), abs=1e-6)


def test_ranking_quantiles_of_copies(spark, monkeypatch):
    """Scores in finer and finer bins, also where more documents share a score than are brought to the driver."""
    monkeypatch.setattr(ranking, "FEW", 4)
    values = [0.5] * 40 + [i / 7 for i in range(30)]
    rows = spark.createDataFrame([(i % 2, [v] + [0.0] * 15) for i, v in enumerate(values)], "label int, features array<double>")
    docs, w = ranking.Documents(rows, np.zeros(16), np.ones(16)), np.append([1.0], np.zeros(31))
    got = [docs.quantile(w, q, len(values)) for q in (0.0, 0.3, 0.9, 1.0)]
    assert got == pytest.approx(np.quantile(values, [0.0, 0.3, 0.9, 1.0]), abs=1e-6)
    assert docs.quantile(w, 0.5, 35, better_only=True) == pytest.approx(np.quantile(values[1::2], 0.5), abs=1e-6)


@pytest.mark.parametrize("text", ["One two two\nthree\nthree | x | y!", "Été 12 €\n\n a a a", "x" * 50, "| - |\n| a | b |"])
def test_ranking_features_are_the_plain_ones(text):
    data, words = text.encode(), text.encode().split()
    of = lambda chars: (sum(b in chars for b in data) / len(data)) ** 0.5
    lines = [x for x in data.split(b"\n") if x.strip()]
    letters = lambda w: any(b > 127 or chr(b).isalnum() for b in w)
    n = len(words)
    want = [of(range(97, 123)), of(range(65, 91)), of(b"0123456789"), of(b" \t\n\x0b\x0c\r"), of(b".,;:?'\"()-"), of(b"!"), of(b"#*$%&|<>@^~=+_{}[]\\/`"), of(range(128, 256))]
    want += [np.log1p(n), np.log1p(sum(map(len, words)) / n), (len(set(words)) / n) ** 0.5, (sum(a == b for a, b in zip(words, words[1:], strict=False)) / n) ** 0.5]
    want += [(1 - len(set(lines)) / len(lines)) ** 0.5, (len(lines) / n) ** 0.5, (sum(not letters(w) for w in words) / n) ** 0.5, float(max(map(len, words)) > 40)]
    assert ranking.features(data) == pytest.approx(want)


def test_ranking_on_other_prose(spark):
    """Whole sentences against shouted, repeated, tabled and encoded text, none of it like the given tables."""
    draw = random.Random(3)
    nouns, verbs = "river stone teacher garden winter letter engine harbour".split(), "follows paints carries forgets repairs".split()
    sentence = lambda: f"The {draw.choice(nouns)} {draw.choice(verbs)} a {draw.choice(nouns)} near the {draw.choice(nouns)}."
    good = lambda: " ".join(sentence() for _ in range(draw.randint(6, 20)))
    junk = [
        lambda: " ".join(draw.choice(nouns).upper() + "!!!" for _ in range(60)),
        lambda: "\n".join([sentence()] * 15),
        lambda: "\n".join(" | ".join(str(draw.randint(1, 99)) for _ in range(6)) for _ in range(12)),
        lambda: " ".join("".join(draw.choice("0123456789abcdef") for _ in range(64)) for _ in range(10)),
    ]
    rows = [(i, good() if i % 2 else draw.choice(junk)(), i % 2) for i in range(1, 601)]
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, q) for i, _, q in rows], "doc_id long, quality int")
    scored = {r["doc_id"]: r for r in ranking.classify(docs, labels).collect()}
    held = [(scored[i], q) for i, _, q in rows if scored[i]["held_out"]]
    assert len(held) > 100 and np.mean([r["predicted"] == q for r, q in held]) > 0.97
