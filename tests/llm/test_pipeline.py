"""The pipeline against a plain version of its stages."""

import pytest

import corpus_pipeline
from lazylink.llm import quality_rules
from lazylink.llm.queries import tokenizer_path
from tests.llm import brute


def plain(rows, kept_by_quality, encode):
    """rows: (doc_id, text, lang, source, n_chars)."""
    rows = [r for r in rows if r[0] in kept_by_quality]
    best = {}
    for r in rows:
        body = brute.SPACE.sub(" ", r[1] or "")
        if body not in best or r[0] < best[body][0]:
            best[body] = r
    rows = list(best.values())
    roots, _ = brute.similar_components([r[1] for r in rows], [r[0] for r in rows])
    rows = [r for r, root in zip(rows, roots, strict=True) if r[0] == root]
    sizes = {}
    for r in rows:
        sizes[r[3]] = sizes.get(r[3], 0) + len(brute.words(r[1]))
    targets = brute.targets(sizes)
    out = []
    for r in rows:
        rate = targets[r[3]] / sizes[r[3]] if sizes[r[3]] else 0
        copies = int(rate) + (brute.unit_hash(17, r[0]) < rate - int(rate)) if sizes[r[3]] else 0
        ids = encode(r[1] or "")
        out += [(r[0], len(ids), brute.sha(" ".join(map(str, ids))), brute.sha(r[1] or ""))] * copies
    return out


def test_pipeline(spark, small):
    import base64

    from lazylink import _tokenizer_assets
    import tiktoken

    with open(tokenizer_path("byte_bpe_50k.tiktoken"), "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    encoding = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = [tuple(r) for r in docs.select("doc_id", "text", "lang", "source", "n_chars").collect()]
    kept = {r["doc_id"] for r in quality_rules.judge(docs).filter("kept").select("doc_id").collect()}
    got = corpus_pipeline.run(spark, small).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256").collect()
    assert brute.ordered(got) == brute.ordered(plain(rows, kept, encoding.encode_ordinary))
    assert len({r["doc_id"] for r in got}) < len(rows)


@pytest.mark.parametrize("number", range(len(corpus_pipeline.STAGES)))
def test_stages_take_awkward_and_empty_tables(spark, small, number):
    name, stage = corpus_pipeline.STAGES[number]
    out = stage(spark, brute.awkward(spark), small)
    assert out.count() >= 0
    if number < len(corpus_pipeline.STAGES) - 1:
        assert out.columns == brute.awkward(spark).columns
    assert stage(spark, brute.empty(spark), small).count() == 0
