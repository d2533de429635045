"""Each operator against its plain version, on awkward and on given documents."""

import random
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from lazylink.llm import bpe, exact_dedup, mixing, quality_rules, simhash, suffix_dedup, token_store, url_rules
from lazylink.llm.queries import ORACLE_SQL, QUERIES, URL_RULES, tokenizer_path
from tests.compare import normal
from tests.llm import brute

ROWS = [(i, t) for i, t, _, _ in brute.AWKWARD]


@pytest.fixture(scope="module")
def given(spark, small):
    return [(r["doc_id"], r["text"], r["lang"], r["source"]) for r in spark.read.parquet(f"{small}/documents.parquet").collect()]


@pytest.fixture(scope="module")
def twins(small):
    import os

    import duckdb

    con = duckdb.connect()
    for name in os.listdir(small):
        con.sql(f"CREATE VIEW {name.split('.')[0]} AS SELECT * FROM '{small}/{name}'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_sql_twin(spark, small, twins, name):
    assert normal(QUERIES[name](spark, small).toPandas()) == normal(twins.sql(ORACLE_SQL[name]).df())


# --- 1 byte-level BPE ---------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def reference_bpe():
    import base64

    from lazylink import _tokenizer_assets
    import tiktoken

    with open(tokenizer_path("byte_bpe_50k.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_documents(spark, reference_bpe, given):
    def check(df, rows):
        got = brute.ordered(bpe.encode_documents(df, tokenizer_path("byte_bpe_50k.tiktoken")).collect())
        want = []
        for i, t in rows:
            ids = reference_bpe.encode_ordinary(t or "")
            want.append((i, len(ids), brute.sha(" ".join(map(str, ids))), brute.sha(t or "")))
        assert got == brute.ordered(want)

    check(brute.awkward(spark), ROWS)
    check(spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given])
    assert bpe.encode_documents(brute.empty(spark), tokenizer_path("byte_bpe_50k.tiktoken"), with_ids=True).count() == 0


def test_bpe_long_and_odd_pieces(reference_bpe):
    from lazylink import _tokenizer_assets

    draw = random.Random(5)
    encoder = bpe.TextEncoder(bpe.ByteBpe.from_file(tokenizer_path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN)
    texts = ["a" * n for n in (1, 2, 255, 256, 257, 5000)] + ["ab" * 400, "'s't'll", " \n\n \t", "<|endoftext|>", "\x00\x01"]
    texts += ["".join(draw.choice("abcde ") for _ in range(400)) for _ in range(20)]
    texts += ["".join(chr(draw.randint(1, 0x2FFF)) for _ in range(300)) for _ in range(20)]
    for text, (ids, shown) in zip(texts, encoder.encode_batch(texts), strict=True):
        assert ids.tolist() == reference_bpe.encode_ordinary(text)
        assert shown == " ".join(map(str, ids)) and encoder.bpe.decode(ids.tolist()) == text.encode()


def test_bpe_merges_leftmost_least_rank_first():
    ranks = {bytes([b]): b for b in range(256)} | {b"ab": 256, b"bc": 257, b"abc": 258, b"cd": 259}
    own = bpe.ByteBpe(ranks)
    assert own.encode_pieces([b"abcd", b"bcd", b"aabb", b"", b"x"]) == [[258, 100], [257, 100], [97, 256, 98], [], [120]]


# --- 2 near-duplicates --------------------------------------------------------------------------------------------


@pytest.mark.parametrize("size", [3, 5])
def test_near_components(spark, given, size):
    for df, rows in ((brute.awkward(spark), ROWS), (spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given])):
        fps = [brute.fingerprint(t, size) for _, t in rows]
        roots = brute.components(fps, [i for i, _ in rows])
        want = [(i, f - (1 << 64) if f >> 63 else f, r) for (i, _), f, r in zip(rows, fps, roots, strict=True)]
        assert brute.ordered(simhash.near_components(df, size).collect()) == brute.ordered(want)
    assert simhash.near_components(brute.empty(spark)).count() == 0


@pytest.mark.parametrize("paired", [32, 2])
def test_links_connect_all_within_two_bits(spark, monkeypatch, paired):
    """Also where all keys count as crowded, and over chains of links."""
    monkeypatch.setattr(simhash, "PAIRED", paired)
    draw = random.Random(paired)
    fps = set()
    for _ in range(12):
        f = draw.getrandbits(64)
        for _ in range(draw.randint(1, 25)):
            fps.add(f)
            for b in draw.sample(range(64), draw.choice([1, 2, 3])):
                f ^= 1 << b
    base = draw.getrandbits(64)
    fps |= {base ^ (1 << a) ^ (1 << b) for a in range(0, 8) for b in range(40, 50)}
    fps = sorted(fps)
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    df = spark.createDataFrame([(f,) for f in signed], "fp long")
    roots = {r["node"]: r["root"] for r in simhash.components(simhash.links(df)).collect()}
    got = {}
    for f in signed:
        got.setdefault(roots.get(f, f), set()).add(f)
    plain = brute.components(fps, list(range(len(fps))))
    want = {}
    for f, r in zip(signed, plain, strict=True):
        want.setdefault(r, set()).add(f)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))
    assert all(root == min(members) for root, members in got.items())


def test_drop_near_duplicates_keeps_the_smallest(spark):
    kept = simhash.drop_near_duplicates(brute.awkward(spark))
    ids = [r["doc_id"] for r in kept.select("doc_id").collect()]
    assert kept.columns == brute.awkward(spark).columns and 1 in ids and 2 not in ids and ids.count(None) == 1


@pytest.mark.parametrize("paired", [32, 2])
def test_similar_texts_are_found(spark, monkeypatch, paired):
    """Copies with one word in thirty changed, or one in eight, and unrelated texts that share a passage."""
    monkeypatch.setattr(simhash, "PAIRED", paired)
    draw = random.Random(4)
    word = lambda: "".join(draw.choice("abcdefghij") for _ in range(6))
    texts, group = [], []
    shared = " ".join(word() for _ in range(12))
    for g in range(40):
        base = [word() for _ in range(300)]
        for _ in range(draw.choice([1, 1, 2, 6])):
            copy = list(base)
            for i in draw.sample(range(300), draw.choice([0, 1, 4])):
                copy[i] = word()
            texts.append(" ".join([shared, *copy]))
            group.append(g)
        texts.append(" ".join([shared, *[w if draw.random() > 0.12 else word() for w in base]]))
        group.append(1000 + g)
    want, close = brute.similar_components(texts, list(range(len(texts))))
    assert want == [min(j for j, h in enumerate(group) if h == g) for g in group]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_components(df).collect()}
    assert [got[i] for i in range(len(texts))] == want


def changed(words, at, word):
    """The words with those at the places `at` replaced."""
    copy = list(words)
    for i in at:
        copy[i] = word()
    return copy


@pytest.mark.parametrize("block", [1024, 16])
def test_similar_texts_are_found_in_crowded_bands(spark, monkeypatch, block):
    """Copies that are similar to one text alone, whose id is not the least; and pairs among texts with one long passage."""
    monkeypatch.setattr(simhash, "BLOCK", block)
    draw = random.Random(9)
    word = lambda: "".join(draw.choice("abcdefghij") for _ in range(8))
    hub = [word() for _ in range(404)]
    texts = [changed(hub, [10 * i + draw.randrange(3) for i in draw.sample(range(40), 7)], word) for _ in range(150)] + [hub]
    passage = [word() for _ in range(240)]
    for _ in range(60):
        one = passage + [word() for _ in range(100)]
        texts += [one, changed(one, [draw.randrange(250, 330), 5], word)]
    texts = [" ".join(t) for t in texts]
    want, _ = brute.similar_components(texts, list(range(len(texts))))
    assert want[:151] == [0] * 151 and len(set(want)) == 61
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_components(df).collect()}
    assert [got[i] for i in range(len(texts))] == want


def test_repeats_do_not_part_similar_texts(spark):
    """One body, with a passage of ten shingles once or many times: fingerprints are far apart, the sets of shingles are not."""
    draw = random.Random(12)
    word = lambda: "".join(draw.choice("abcdefghij") for _ in range(8))
    texts, far = [], 0
    for g in range(60):
        body, passage = [word() for _ in range(550)], [word() for _ in range(10)]
        pair = [" ".join(body + passage * n) for n in (1, 20 + g % 26)]
        far += (brute.fingerprint(pair[0], 5) ^ brute.fingerprint(pair[1], 5)).bit_count() > 24
        texts += pair
    assert far > 3
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_components(df).collect()}
    assert [got[i] for i in range(len(texts))] == [i - i % 2 for i in range(len(texts))]


def test_near_stage_links_fingerprints_within_two_bits(spark):
    """Passages repeated many times with an end of their own: fingerprints agree, the sets of shingles share about half."""
    draw = random.Random(31)
    word = lambda: "".join(draw.choice("abcdefghij") for _ in range(8))
    texts = []
    for _ in range(20):
        passage = [word() for _ in range(9)]
        texts += [" ".join(passage * 30 + [word() for _ in range(3)]) for _ in range(3)]
    ids = list(range(len(texts)))
    similar, _ = brute.similar_components(texts, ids)
    assert similar == ids
    near = brute.components([brute.fingerprint(t, 5) for t in texts], ids)
    assert near == [i - i % 3 for i in ids]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in simhash.drop_near_duplicates(df).collect()) == ids[::3]
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_components(df, chains=True).collect()}
    assert [got[i] for i in ids] == near


def test_pairs_with_unlucky_sketches_are_found(spark):
    """Pairs of similarity 0.8: the first two share none of the first eight bands, the others are estimated below 0.66."""
    texts, shares = [], []
    for seed in (3303, 4766, 2014, 3567):
        base = [f"w{seed}x{i}" for i in range(94)]
        copy = [*base[:30], f"y{seed}", *base[31:60], f"z{seed}", *base[61:]]
        texts += [" ".join(base), " ".join(copy)]
        x, y = (np.frombuffer(simhash.sketch(simhash.shingle_hashes(t.encode(), 5)), "<u2") for t in texts[-2:])
        shares.append(((x == y).reshape(-1, 2).all(axis=1)[:8].any(), (x == y).mean() < 0.66))
    assert shares[:2] == [(False, False)] * 2 and all(low for _, low in shares[2:])
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_components(df).collect()}
    assert [got[i] for i in range(len(texts))] == [i - i % 2 for i in range(len(texts))]


# --- 3 quality rules ----------------------------------------------------------------------------------------------


def test_base_counts(spark, given):
    names = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
    for df, rows in ((brute.awkward(spark), ROWS), (spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given])):
        got = quality_rules.judge(df)
        assert brute.ordered(got.select(*names).collect()) == brute.ordered((i, *brute.base_counts(t)) for i, t in rows)
        assert got.filter("base_failed and kept").count() == 0
    assert quality_rules.judge(brute.empty(spark)).count() == 0
    assert quality_rules.judge(brute.awkward(spark).drop("lang")).count() == len(ROWS)


def test_divergence_verdicts(spark):
    prose = [(i, " ".join(random.Random(i).sample((brute.PROSE * 6 if i % 2 else brute.FRENCH * 6).split(), 100)), "en" if i % 2 else "fr", "a") for i in range(40)]
    junk = [(100, " ".join(f"zx{i}qv***" for i in range(120)), "en", "a"), (101, " ".join(f"ZX{i}" for i in range(120)), "fr", "a")]
    short = [(102, " ".join(f"zx{i}qv" for i in range(60)), "en", "a")]
    rows = quality_rules.judge(spark.createDataFrame(prose + junk + short, brute.SCHEMA)).collect()
    verdict = {r["doc_id"]: r["kept"] for r in rows}
    assert all(verdict[i] for i, *_ in prose) and not verdict[100] and not verdict[101]
    assert verdict[102] or next(r for r in rows if r["doc_id"] == 102)["char_distance"] > 0.28  # too few words for the word histogram


def test_distance_is_that_of_jensen_and_shannon(spark):
    p, q = [3, 0, 5, 2], [1, 4, 0, 5]
    row = spark.createDataFrame([(p, q)], "p array<long>, q array<long>").select(quality_rules.js_distance(F.col("p"), F.col("q")).alias("d")).first()
    a, b = np.array(p) / 10, np.array(q) / 10
    m = (a + b) / 2
    half = lambda x: sum(v * np.log2(v / w) for v, w in zip(x, m, strict=True) if v > 0) / 2
    assert row["d"] == pytest.approx((half(a) + half(b)) ** 0.5)


# --- 5 mixing -----------------------------------------------------------------------------------------------------


def check_mix(df, rows):
    size = lambda t: len(brute.words(t))
    sizes = {}
    for _, t, s in rows:
        sizes[s] = sizes.get(s, 0) + size(t)
    want = brute.targets(sizes)
    got = {}
    for r in mixing.mix(df).collect():
        assert r["size"] == size(r["text"]) and r["source_size"] == sizes[r["source"]]
        assert r["target"] == pytest.approx(want[r["source"]])
        rate = r["target"] / r["source_size"] if r["source_size"] else 0
        assert r["copies"] == (int(rate) + (brute.unit_hash(17, r["doc_id"]) < rate - int(rate)) if r["source_size"] else 0)
        assert r["copies"] <= 3
        got[r["source"]] = got.get(r["source"], 0) + r["size"] * r["copies"]
    assert sum(want.values()) == pytest.approx(sum(sizes.values()))
    return got, want


def test_mix(spark, given):
    check_mix(brute.awkward(spark), [(i, t, s) for i, t, _, s in brute.AWKWARD])
    check_mix(spark.createDataFrame(given, brute.SCHEMA), [(i, t, s) for i, t, _, s in given])
    assert mixing.mix(brute.empty(spark)).count() == 0
    assert mixing.mix(brute.awkward(spark).withColumn("source", F.lit(None).cast("string"))).agg(F.max("copies")).first()[0] == 1


def test_mix_comes_near_its_targets(spark):
    draw = random.Random(2)
    rows = [(i, "w " * draw.randint(1, 40), "en", draw.choice("aaaaaabcde")) for i in range(4000)]
    got, want = check_mix(spark.createDataFrame(rows, brute.SCHEMA), [(i, t, s) for i, t, _, s in rows])
    assert all(abs(got[s] - want[s]) < 0.08 * want[s] for s in want)


def test_copies_are_emitted(spark):
    mixed = mixing.mix(brute.awkward(spark, extra=False))
    out = mixing.mixture(brute.awkward(spark, extra=False))
    assert out.columns == ["doc_id", "text", "lang", "source"] and out.count() == mixed.agg(F.sum("copies")).first()[0]


#: Columns that the operators use names of, and one with a dot.
CLASHING = ("size", "source_size", "target", "copies", "turn", "mix_source", "kept", "n_words", "words", "body", "row", "rank", "sketch", "component_id", "fp", "a.b", "@size", "key")


@pytest.mark.parametrize("stage", [mixing.mixture, quality_rules.kept_rows, exact_dedup.drop_duplicates, simhash.drop_near_duplicates])
def test_columns_of_any_name_pass_unchanged(spark, given, stage):
    plain = spark.createDataFrame(given, brute.SCHEMA)
    with_own = plain
    for name in CLASHING:
        with_own = with_own.withColumn(name, F.lit(f"own {name}"))
    out = stage(with_own)
    assert out.columns == with_own.columns
    rows = out.collect()
    assert rows and all(r[n] == f"own {n}" for r in rows for n in CLASHING)
    assert brute.ordered(tuple(r)[:4] for r in rows) == brute.ordered(stage(plain).collect())


# --- 6 packed tokens ----------------------------------------------------------------------------------------------


def test_packed_tokens(spark, given, tmp_path):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokenizer_path("word_bpe_49k.json"))
    marked = [(i, f"{a} {m} {b}{m}") for i, (a, m, b) in enumerate([("hi", "<|endoftext|>", "x"), ("", "<|startoftext|>", ""), ("A", "<|ENDOFTEXT|>", "b."), ("é", "<|endof text|>", "<|"), ("", "<|endoftext|", "")])]
    frame = spark.createDataFrame(marked, "doc_id long, text string")
    for n, (df, rows) in enumerate(((brute.awkward(spark), ROWS), (spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given]), (frame, marked))):
        path = str(tmp_path / str(n))
        token_store.write_tokens(df, path, tokenizer_path("word_bpe_49k.json"), partitions=3)
        want, start = [], 0
        for i, t in sorted(rows, key=lambda r: (r[0] is not None, r[0], (r[1] or "").encode())):
            ids = [*library.encode(t or "", add_special_tokens=False).ids, 2]
            want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
            start += len(ids)
        assert brute.ordered(token_store.read_tokens(spark, path).collect()) == brute.ordered(want)
    token_store.write_tokens(brute.empty(spark), str(tmp_path / "none"), tokenizer_path("word_bpe_49k.json"))
    assert token_store.read_tokens(spark, str(tmp_path / "none")).count() == 0


def test_words_encode_as_whole_texts():
    from tokenizers import Tokenizer

    own, library = token_store.WordEncoder(tokenizer_path("word_bpe_49k.json")), Tokenizer.from_file(tokenizer_path("word_bpe_49k.json"))
    assert own.by_words
    draw = random.Random(1)
    texts = ["end <|endoftext|> next", "<|ENDOFTEXT|>", "<|startoftext|><|endoftext|>", "", "a\x00b \x00 c", "ΑΣ ΑΣ. ΣΑΣ", "é ́x y z\x85w \x1c a", "abc.'s x1.5%.. ...! I'LL", "A1b2 $$$!!!" * 20, "İstanbul ŉ ǆ"]
    texts += ["".join(draw.choice("ab '.,sŚé1\x00\t") for _ in range(500)) for _ in range(40)]
    texts += ["".join(chr(draw.randint(1, 0x2FFF)) for _ in range(300)) for _ in range(20)]
    for text in texts:
        assert own.encode_batch([text.encode()], None)[0].tolist() == library.encode(text, add_special_tokens=False).ids
    together = own.encode_batch([t.encode() for t in texts], 2)
    assert [x.tolist() for x in together] == [[*library.encode(t, add_special_tokens=False).ids, 2] for t in texts]


def test_other_tokenizers_encode_whole_texts():
    from tokenizers import Tokenizer

    own, library = token_store.WordEncoder(tokenizer_path("byte_bpe_50k.json")), Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    texts = ["", "Two  Words\n\n", "a<|endoftext|>b", "ÉTÉ 12345"]
    assert not own.by_words
    assert [x.tolist() for x in own.encode_batch([t.encode() for t in texts], None)] == [library.encode(t, add_special_tokens=False).ids for t in texts]


@pytest.mark.parametrize("bits", [1, 5, 16, 17, 32])
def test_bit_packing(bits):
    draw = random.Random(bits)
    ids = np.array([draw.getrandbits(bits) for _ in range(1003)], np.uint32)
    assert (token_store.unpack(token_store.pack(ids, bits), bits, len(ids)) == ids).all()
    parts = [ids[:10], ids[:0], ids[10:900], ids[900:]]
    segment = token_store.Segment(token_store.write_segment([5, None, -3, 7], parts, bits, block=64))
    assert segment.doc_ids == [5, None, -3, 7]
    assert all((segment.document(i) == p).all() for i, p in enumerate(parts))
    assert (segment.ids(100, 333) == ids[100:333]).all()
    if bits < 32:
        with pytest.raises(ValueError):
            token_store.pack(np.array([1 << bits], np.uint32), bits)


# --- 7 exact duplicates -------------------------------------------------------------------------------------------


def test_exact_groups(spark, given):
    for df, rows in ((brute.awkward(spark), ROWS), (spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given])):
        assert brute.ordered(exact_dedup.exact_groups(df).collect()) == brute.ordered(brute.exact_groups(rows))
    assert exact_dedup.exact_groups(brute.empty(spark)).count() == 0


def test_drop_duplicates_keeps_rows_whole(spark):
    kept = exact_dedup.drop_duplicates(brute.awkward(spark))
    bodies = {brute.SPACE.sub(" ", t or "") for _, t in ROWS}
    assert kept.columns == brute.awkward(spark).columns and kept.count() == len(bodies)
    assert {r["doc_id"] for r in kept.collect()} == {k for _, k, *_ in brute.exact_groups(ROWS)}


# --- 8 URL rules --------------------------------------------------------------------------------------------------

URLS = [None, "", "no scheme", "http://", "http://EXAMPLE.org/es/1", "https://a.example.org/en/1?x#y", "http://notexample.org/es/", "http://example.org", "http://x.com/fr/a", "http://x.com/de/", "http://com/de/x", "ftp://a.b.org:80/es/?q", "http://a..org/", "http://x.net/de/", "http://example.org/en/2://x.com/de/", "x" * 5000 + "://y.org/z", "http://y.com/" + "d" * 3000]


def url_verdict(url, rules, default="allow"):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        host = __import__("re").split(r"[/?#]", rest, maxsplit=1)[0]
        path = __import__("re").split(r"[?#]", rest[len(host) :], maxsplit=1)[0]
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    fits = []
    for action, rule in rules:
        h, p = rule.split("/", 1)
        if (host == h or host.endswith("." + h)) and path.startswith("/" + p):
            fits.append((-len(rule), action != "block", rule, action))
    best = min(fits, default=None)
    return host, path, best and best[2], best[3] if best else default


def test_hosts_of_many_labels_cost_no_more(spark):
    import time

    rows = [(i, "http://" + f"l{i}." * 20_000 + host + "/es/") for i, host in enumerate(["example.org", "x.net", "com"])]
    pages, rules = spark.createDataFrame(rows, "page_id long, url string"), url_rules.rule_table(spark, URL_RULES)
    url_rules.judge(pages.limit(1), rules).collect()
    begin = time.monotonic()
    assert {r["page_id"]: r["rule"] for r in url_rules.judge(pages, rules).collect()} == {0: "example.org/es/", 1: None, 2: None}
    assert time.monotonic() - begin < 5


@pytest.mark.parametrize("broadcast", [100_000, 0])
def test_url_rules(spark, monkeypatch, broadcast):
    monkeypatch.setattr(url_rules, "BROADCAST_RULES", broadcast)
    rows = [(i, u) for i, u in enumerate(URLS)] + [(0, URLS[0]), (4, URLS[4]), (None, URLS[5])]
    more = [*URL_RULES, ("block", "org/es/"), ("allow", "b.org:80/"), ("block", "com/d"), ("block", "y.com/ddd")]
    for rules in (URL_RULES, more):
        pages = spark.createDataFrame(rows, "page_id long, url string").withColumn("rule", F.lit("x"))
        got = url_rules.judge(pages, url_rules.rule_table(spark, rules)).collect()
        assert brute.ordered(got) == brute.ordered((i, *url_verdict(u, rules)) for i, u in rows)
    assert url_rules.judge(spark.createDataFrame([], "page_id long, url string"), url_rules.rule_table(spark, URL_RULES)).count() == 0


# --- 10 repeated byte strings -------------------------------------------------------------------------------------


def made_documents():
    draw = random.Random(3)
    passages = ["".join(draw.choice("abcd ") for _ in range(60)) for _ in range(15)]
    line = "the same very common line in many of the documents!"
    rows = []
    for i in range(250):
        t = "".join(draw.choice("abcdefgh ") for _ in range(draw.randint(0, 80)))
        for _ in range(draw.randint(0, 4)):
            t += draw.choice([draw.choice(passages), line, line[:45], "a" * draw.randint(1, 300), "ab" * 40, "".join(draw.choice("xyz") for _ in range(30))])
        rows.append((i, t))
    return [*rows, (5, rows[9][1]), (5, rows[5][1]), (None, rows[3][1]), (None, None), (900, ""), (902, "x" * 49), (903, "x" * 50), (904, "y" + "x" * 50)]


@pytest.mark.parametrize("crowded", [256, 1, 3])
def test_repeats(spark, crowded):
    rows = made_documents()
    got = suffix_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), crowded=crowded).collect()
    assert brute.ordered(got) == brute.ordered(brute.repeats(rows))


def test_repeats_on_awkward_and_given(spark, given):
    for df, rows in ((brute.awkward(spark), ROWS), (spark.createDataFrame(given, brute.SCHEMA), [r[:2] for r in given])):
        assert brute.ordered(suffix_dedup.remove_repeats(df).collect()) == brute.ordered(brute.repeats(rows))
    assert suffix_dedup.remove_repeats(brute.empty(spark)).count() == 0
    kept = suffix_dedup.remove_repeats(brute.awkward(spark), with_text=True)
    assert all(brute.sha(bytes(r["kept"])) == r["kept_sha256"] for r in kept.collect())


def test_repeats_in_more_buckets_than_partitions(spark):
    """Buckets of a large table get partitions of their own; texts and phrases are still shuffled once."""
    rows = made_documents()
    found = suffix_dedup.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), partitions=9)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("RepartitionByExpression [key") == 7
    assert brute.ordered(found.collect()) == brute.ordered(brute.repeats(rows))
    executed = found._jdf.queryExecution().executedPlan().toString()
    assert "ReusedExchange" in executed


def test_texts_are_sent_packed():
    """Each text comes back from its bucket; prose takes less than half of its bytes on the way."""
    draw = random.Random(12)
    words = ["".join(draw.choice("abcdefghij") for _ in range(draw.randint(2, 9))) for _ in range(500)]
    texts = [None, "", *[" ".join(draw.choice(words) for _ in range(200)) for _ in range(600)]]
    ids = [None, -5, *range(600)]
    batches = [pa.RecordBatch.from_arrays([pa.array(ids[a : a + 100], pa.int64()), pa.array(texts[a : a + 100])], names=["doc_id", "text"]) for a in range(0, len(ids), 100)]
    sent = pa.Table.from_batches(list(suffix_dedup.pack_task(3)(iter(batches))))
    got = [(k, *d) for k in range(3) for d in suffix_dedup.documents_of(sent.filter(pa.array([x == k for x in sent.column("key").to_pylist()])))]
    want = {(suffix_dedup.LAST_ID if i is None else i): (t or "").encode() for i, t in zip(ids, texts, strict=True)}
    assert {i: t for _, i, _, t in got} == want and len(got) == len(ids)
    assert all(k == suffix_dedup.document_bucket(np.int64(i), 3) and c == zlib.crc32(t) for k, i, c, t in got)
    assert 2 * sum(len(x) for x in sent.column("blob").to_pylist()) < sum(map(len, want.values()))


def test_long_texts_are_parsed_in_stretches(spark, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "STRETCH", 100)
    both = suffix_dedup.rollings()
    draw = random.Random(8)
    text = "".join(draw.choice("ab") for _ in range(1000)).encode()
    p = suffix_dedup.parse([text, text[:49], text], both)
    for row in (0, 2):
        own = sorted(zip(p.place[p.row == row], p.windows[p.row == row], strict=True))
        covered = [w for at, n in own for w in range(at, at + n)]
        assert covered == list(range(len(text) - 49))


def test_parse_gives_equal_windows_equal_triggers():
    both = suffix_dedup.rollings()
    draw = random.Random(9)
    shared = "".join(draw.choice("abcdef ") for _ in range(80)).encode()
    texts = [b"x" * 7 + shared + b"yz", b"other words before it, " + shared, shared]
    p = suffix_dedup.parse(texts, both)
    of = {}
    for row in range(3):
        for i in np.flatnonzero(p.row == row):
            for w in range(p.place[i], p.place[i] + p.windows[i]):
                of.setdefault(texts[row][w : w + 50], set()).add(int(p.trigger[i]))
    assert all(len(v) == 1 for v in of.values())


def test_suffix_buckets_follow_the_bytes_of_texts(spark, tmp_path):
    """Not those of the files, which are compressed."""
    path = str(tmp_path / "docs.parquet")
    spark.createDataFrame([(i, "one and the same words " * 2000, "en", "a") for i in range(40)], brute.SCHEMA).write.parquet(path)
    assert suffix_dedup.table_bytes(spark.read.parquet(path).select("doc_id", "text")) == 40 * 23 * 2000


@pytest.mark.parametrize("at_once", [64, 1 << 18])
def test_crowded_triggers_are_sorted_in_bounded_pieces(monkeypatch, at_once):
    """The steps one after another in this process: as many windows at once as `SORTED` and one text say, the same results."""
    monkeypatch.setattr(suffix_dedup, "SORTED", at_once)
    seen, plain = [], suffix_dedup.corpus_order
    monkeypatch.setattr(suffix_dedup, "corpus_order", lambda data, starts, ids: (seen.append(len(starts)), plain(data, starts, ids))[1])
    draw = random.Random(5)
    word = lambda: "".join(draw.choice("abc") for _ in range(5))
    line = " ".join(word() for _ in range(14))
    rows = [(i, f"{word()} {line} {word() if i % 3 else 'same tail of some words here'} {word()}") for i in range(60)]
    rows += [(7, rows[7][1]), (None, rows[9][1])]
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array([i for i, _ in rows], pa.int64()), "text": [t for _, t in rows]})
    n, empty = 3, suffix_dedup.rows_of([])

    def by_key(tables):
        table = pa.concat_tables([pa.Table.from_batches([empty]), *tables])
        return {k: table.filter(pa.array([x == k for x in table.column("key").to_pylist()])) for k in set(table.column("key").to_pylist())}

    both = lambda x, y: ((x.get(k, pa.Table.from_batches([empty])), y.get(k, pa.Table.from_batches([empty]))) for k in {*x, *y})
    parsed = by_key([pa.Table.from_batches(suffix_dedup.parse_task(n, n, 4)(iter([batch])))])
    first = [suffix_dedup.meet_task(n, 4)(t) for t in parsed.values()]
    texts = by_key([pa.Table.from_batches(suffix_dedup.pack_task(n)(iter([batch])))])
    opened = by_key([suffix_dedup.open_task(n, n)(*t) for t in both(texts, by_key(first))])
    second = [suffix_dedup.order_task(n)(t) for t in opened.values()]
    got = [tuple(r.values()) for t in both(texts, by_key(first + second)) for r in suffix_dedup.cut_task(False)(*t).to_pylist()]
    assert brute.ordered(got) == brute.ordered(brute.repeats(rows))
    assert max(seen) > 64 if at_once > 64 else max(seen) <= 4 * 64
