"""The queries opN_<name> over the given tables, and their SQL twins where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lazylink.llm import bpe, exact_dedup, mixing, quality_rules, ranking, simhash, suffix_dedup, token_store, toxicity, url_rules
from lazylink.llm.common import scratch, table

URL_RULES = [("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/")]


def tokenizer_path(name: str) -> str:
    """Where the public tokenizer files lie; imported here, so that other queries do without them."""
    from lazylink import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(table(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.tiktoken"))


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_components(table(spark, sf_dir, "documents"), shingle=3)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    return quality_rules.judge(docs, carry=["doc_id"]).drop("char_distance", "word_distance")


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return mixed.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def op6_packed_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "tokens")
    token_store.write_tokens(table(spark, sf_dir, "documents"), path, tokenizer_path("word_bpe_49k.json"))
    return token_store.read_tokens(spark, path)


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"))


def op8_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge(table(spark, sf_dir, "pages"), url_rules.rule_table(spark, URL_RULES))


def op9_quality_ranking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ranking.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_byte_bpe, op2_simhash, op3_quality_rules, op4_toxicity, op5_mix_sources, op6_packed_tokens, op7_exact_dedup, op8_url_rules, op9_quality_ranking, op10_suffix_dedup)}


def js_sql(p: str, q: str) -> str:
    """Jensen-Shannon distance, base 2, of two lists of counts."""
    x, y = f"({p}[i] / list_sum({p}))", f"({q}[i] / list_sum({q}))"
    half = lambda a: f"(CASE WHEN {a} > 0 THEN {a} * log2({a} / (({x} + {y}) / 2)) ELSE 0 END)"
    return f"(CASE WHEN list_sum({p}) > 0 AND list_sum({q}) > 0 THEN sqrt(greatest(0, list_sum(list_transform(range(1, len({p}) + 1), lambda i: ({half(x)} + {half(y)}) / 2)))) END)"


def quality_sql(rule: quality_rules.DivergenceRule = quality_rules.DivergenceRule()) -> str:
    """The quality rules in SQL: base counts, references as sums over all documents, distances to the nearest one."""
    space, langs = "\\x20\\x09-\\x0D", list(quality_rules.COMMON_WORDS)
    kept = lambda other: f"length(regexp_replace(body, '{other}', '', 'g'))"
    count = lambda w: f"len(list_filter(w, lambda x: x = '{w}'))"
    hist = lambda x, n, get: "[" + ", ".join(map(get, quality_rules.COMMON_WORDS[x])) + f", {n} - (" + " + ".join(map(get, quality_rules.COMMON_WORDS[x])) + ")]"
    at = lambda t: lambda w: f"{t}listed[{quality_rules.LISTED.index(w) + 1}]"
    sums = ", ".join(f"sum(chars[{i}])" for i in range(1, 8))
    listed = ", ".join(f"sum(listed[{i}])" for i in range(1, len(quality_rules.LISTED) + 1))
    bare = "[" + ", ".join("0" for _ in range(10)) + ", 1]"
    refs = ", ".join(f"(SELECT chars FROM refs WHERE lang = '{x}') AS char_{x}, (SELECT {hist(x, 'n', at(''))} FROM refs WHERE lang = '{x}') AS word_{x}" for x in langs)
    char_d = "least(" + ", ".join(js_sql("chars", f"char_{x}") for x in langs) + ")"
    word_d = "least(" + ", ".join(f"{js_sql(f'hist_{x}', f'word_{x}')} / nullif({js_sql('bare', f'word_{x}')}, 0)" for x in langs) + ")"
    return f"""
        WITH d AS (SELECT row_number() OVER () AS rid, doc_id, lang, coalesce(text, '') AS body, regexp_extract_all(coalesce(text, ''), '[^{space}]+') AS w FROM documents),
        windows AS (SELECT rid, i, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS s FROM (SELECT rid, w, unnest(range(1, len(w) - 1)) AS i FROM d)),
        twice AS (SELECT rid, s FROM windows GROUP BY rid, s HAVING count(*) > 1),
        covered AS (SELECT rid, count(DISTINCT i + k) AS n FROM windows JOIN twice USING (rid, s), range(0, 3) t(k) GROUP BY rid),
        base AS (
          SELECT d.rid, doc_id, lang, body, len(w)::BIGINT AS n_words, length(array_to_string(w, '')) AS word_chars, {kept('[^#*$%&|<>]+')} AS n_symbols,
            list_filter(string_split(body, chr(10)), lambda x: regexp_matches(x, '[^{space}]')) AS lines, coalesce(c.n, 0) AS n_repeat_words,
            [{", ".join(count(w) for w in quality_rules.LISTED)}] AS listed
          FROM d LEFT JOIN covered c USING (rid)),
        counted AS (
          SELECT *, [{kept('[^a-z]+')}, {kept('[^A-Z]+')}, {kept('[^0-9]+')}, length(body) - word_chars, n_symbols, {kept('[\\x00-\\x7F]+')}] AS six FROM base),
        featured AS (SELECT *, list_append(six, length(body) - list_sum(six)) AS chars FROM counted),
        refs AS (SELECT lang, sum(n_words) AS n, [{sums}] AS chars, [{listed}] AS listed FROM featured WHERE lang IN ({", ".join(repr(x) for x in langs)}) GROUP BY lang),
        one AS (SELECT {refs}, {bare} AS bare),
        joined AS (SELECT *, {", ".join(f"{hist(x, 'n_words', at(''))} AS hist_{x}" for x in langs)} FROM featured, one),
        judged AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, {char_d} AS char_distance, {word_d} AS word_distance FROM joined)
        SELECT doc_id, n_words, word_chars, n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, n_repeat_words, base_failed,
          NOT base_failed AND NOT coalesce(length(body) >= {rule.min_chars} AND char_distance > {rule.char_limit}, false)
            AND NOT coalesce(n_words >= {rule.min_words} AND word_distance > {rule.word_limit}, false) AS kept
        FROM judged"""


ORACLE_SQL = {
    "op3_quality_rules": quality_sql(),
    "op5_mix_sources": """
        WITH sized AS (
          SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS size
          FROM documents),
        sums AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
        weighed AS (SELECT *, 1 + (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 AS weight, 3 * source_size AS most FROM sums),
        ordered AS (
          SELECT *,
            sum(source_size) OVER () - coalesce(sum(most) OVER (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
            sum(weight) OVER () - coalesce(sum(weight) OVER (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest_weight
          FROM weighed),
        level AS (SELECT min(rest::DOUBLE / rest_weight) AS share FROM ordered WHERE rest * weight <= most * rest_weight),
        free AS (SELECT arg_min(rest, most / weight) AS rest, arg_min(rest_weight, most / weight) AS rest_weight FROM ordered WHERE rest * weight <= most * rest_weight),
        targets AS (
          SELECT o.source, o.source_size,
            CASE WHEN o.rest * o.weight > o.most * o.rest_weight THEN o.most::DOUBLE ELSE (f.rest * o.weight)::DOUBLE / f.rest_weight::DOUBLE END AS target
          FROM ordered o, free f),
        rated AS (
          SELECT d.doc_id, d.size, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0 END AS rate,
            ('0x' || substr(md5('17:' || coalesce(d.doc_id::VARCHAR, 'null')), 1, 13))::BIGINT / pow(2, 52) AS u
          FROM sized d JOIN targets t ON d.source IS NOT DISTINCT FROM t.source)
        SELECT doc_id, size::BIGINT AS size, source_size, target,
          (size * (floor(rate)::BIGINT + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END))::BIGINT AS taken
        FROM rated""",
    "op7_exact_dedup": """
        WITH bodies AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', ' ', 'g') AS body FROM documents)
        SELECT doc_id, min(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
          doc_id IS NOT DISTINCT FROM min(doc_id) OVER g AS kept, sha256(body) AS text_sha256
        FROM bodies WINDOW g AS (PARTITION BY body)""",
    "op8_url_rules": """
        WITH rules(action, rule) AS (VALUES ('allow', 'org/'), ('block', 'example.org/es/'), ('block', 'example.org/en/1'), ('allow', 'com/fr/'), ('block', 'com/de/')),
        split AS (SELECT action, rule, split_part(rule, '/', 1) AS rule_host, substr(rule, instr(rule, '/')) AS rule_path FROM rules),
        rest AS (SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
        parts AS (
          SELECT row_number() OVER () AS n, page_id,
            translate(regexp_extract(rest, '(?s)^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
            regexp_extract(rest, '(?s)^[^/?#]*([^?#]*)', 1) AS path
          FROM rest),
        fits AS (
          SELECT n, arg_max(rule, length(rule)) AS rule, arg_max(action, length(rule)) AS action
          FROM parts JOIN split ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)
          GROUP BY n)
        SELECT page_id, host, path, rule, coalesce(action, 'allow') AS verdict FROM parts LEFT JOIN fits USING (n)""",
}
