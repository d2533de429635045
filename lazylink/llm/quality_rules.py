"""Rule-based quality filter: base counts, then divergence of character and common-word histograms. Native only."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lazylink.llm.common import let, scratch, words

# Ten very common words of each reference language.
COMMON_WORDS = {
    "en": ["the", "of", "and", "to", "in", "is", "that", "for", "it", "as"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "du", "une"],
    "de": ["der", "die", "und", "in", "den", "von", "zu", "das", "mit", "ist"],
    "es": ["de", "la", "que", "el", "en", "y", "los", "se", "del", "las"],
}
#: So many repeated windows are looked for one by one; beyond, the windows are sorted.
FEW = 24
LISTED = sorted({w for ws in COMMON_WORDS.values() for w in ws})


@dataclass(frozen=True)
class DivergenceRule:
    """Limits of the Jensen-Shannon distances (base 2) to the nearest reference language, and the guards: texts with
    fewer characters or words are too short for a histogram to mean anything and pass. The word limit is a share of
    the distance that a text without any common word has, which depends on how usual these words are in the corpus."""

    char_limit: float = 0.28
    word_limit: float = 0.85
    min_chars: int = 200
    min_words: int = 100


def base_counts(text: Column) -> dict[str, Column]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words from `text` (no null) and the column `words`.

    Windows of three words are compared by 64-bit hashes within one text (in a text of a million words two different
    windows share one with a chance of 3 in 100 million)."""
    tokens, n = F.col("words"), F.size("words")
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    starts = F.when(n >= 3, F.sequence(F.lit(0), n - 3)).otherwise(F.array().cast("array<int>"))
    hashes = F.transform(starts, lambda i: F.xxhash64(tokens[i], tokens[i + 1], tokens[i + 2]))

    def few(h: Column, twice: Column) -> Column:
        """Words under the windows whose hash is one of a few."""
        places = F.filter(F.transform(h, lambda x, i: F.when(F.array_contains(twice, x), i)), lambda i: i.isNotNull())
        return covered(places)

    def many(h: Column) -> Column:
        """The same by sorting all windows with their places, where a look at each of many hashes would be slow."""
        ordered = F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        same = lambda x, y: F.coalesce(x["h"] == y["h"], F.lit(False))
        return let(ordered, lambda o: covered(F.transform(F.filter(o, lambda x, j: same(x, F.get(o, j - 1)) | same(x, F.get(o, j + 1))), lambda x: x["i"])))

    def covered(places: Column) -> Column:
        return F.size(F.array_distinct(F.flatten(F.transform(places, lambda i: F.array(i, i + 1, i + 2)))))

    def repeats(h: Column) -> Column:
        twice = let(F.sort_array(h), lambda o: F.array_distinct(F.filter(o, lambda x, j: x == F.get(o, j - 1))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(let(twice, lambda t: F.when(F.size(t) <= FEW, few(h, t)).otherwise(many(h))))

    repeated = let(hashes, repeats)
    return {
        "n_words": n.cast("long"),
        "word_chars": F.length(F.array_join(tokens, "")).cast("long"),
        "n_symbols": F.length(F.regexp_replace(text, "[^#*$%&|<>]+", "")).cast("long"),
        "n_dup_lines": let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long"),
        "n_repeat_words": repeated.cast("long"),
    }


def tokenised(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds `words` and `body` (the text, empty for null)."""
    docs = docs.withColumn("body", F.coalesce(F.col(text_col), F.lit("")))
    return docs.withColumn("words", words(F.col("body")))


def char_histogram(text: Column, word_chars: Column, n_symbols: Column) -> Column:
    """Characters by class: a-z, A-Z, digits, ASCII white space, symbols, beyond ASCII, all others."""
    kept = lambda other: F.length(F.regexp_replace(text, other, "")).cast("long")
    parts = [kept("[^a-z]+"), kept("[^A-Z]+"), kept("[^0-9]+"), F.length(text) - word_chars, n_symbols, kept(r"[\x00-\x7F]+")]
    return let(F.array(*[p.cast("long") for p in parts]), lambda a: F.concat(a, F.array(F.length(text) - F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x))))


def listed_counts(tokens: Column) -> Column:
    """How often each of `LISTED` is a word, in that order."""
    found = F.concat(F.lit(" "), F.array_join(F.filter(tokens, lambda w: w.isin(LISTED)), "  "), F.lit(" "))
    size = lambda w: len(f" {w} ".encode())
    return let(found, lambda s: F.array(*[((F.octet_length(s) - F.octet_length(F.replace(s, F.lit(f" {w} "), F.lit("")))) / size(w)).cast("long") for w in LISTED]))


def word_histogram(listed: Column, n_words: Column, language: str) -> Column:
    """Counts of the language's common words, then of all other words."""
    own = F.array(*[listed[LISTED.index(w)] for w in COMMON_WORDS[language]])
    return let(own, lambda a: F.concat(a, F.array(n_words - F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x))))


def bare_histogram(language: str) -> Column:
    """The histogram of a text without any of the language's common words."""
    return F.array(*[F.lit(x).cast("long") for x in [0] * len(COMMON_WORDS[language]) + [1]])


def js_distance(p: Column, q: Column) -> Column:
    """Square root of the Jensen-Shannon divergence, base 2, of two arrays of counts; null if one is all zero."""
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    part = lambda x, m: F.when(x > 0, x * F.log2(x / m)).otherwise(F.lit(0.0))

    def divergence(x: Column, y: Column) -> Column:
        return (part(x, (x + y) / 2) + part(y, (x + y) / 2)) / 2

    share = lambda a: let(total(a), lambda t: F.transform(a, lambda x: x / t))
    summed = let(share(p), lambda a: let(share(q), lambda b: total(F.zip_with(a, b, divergence))))
    return F.when((total(p) > 0) & (total(q) > 0), F.sqrt(F.greatest(summed, F.lit(0.0))))


def language_references(docs: DataFrame, text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """One row: for each language the summed histograms `char_<lang>` and `word_<lang>` of all documents marked so.

    Partial sums leave each task, so the corpus is reduced to a row of fixed size.
    """
    rows = tokenised(docs.select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text")).filter(F.col("lang").isin(list(COMMON_WORDS))))
    n_symbols = F.length(F.regexp_replace(F.col("body"), "[^#*$%&|<>]+", ""))
    rows = rows.select("lang", F.size("words").cast("long").alias("n"), char_histogram(F.col("body"), F.length(F.array_join("words", "")), n_symbols).alias("chars"), listed_counts(F.col("words")).alias("listed"))
    return summed_references(rows)


def summed_references(rows: DataFrame) -> DataFrame:
    """The references from lang, n (words), chars and listed of each document."""
    rows = rows.groupBy("lang").agg(F.sum("n").alias("n"), *[F.sum(F.col("chars")[i]).alias(f"c{i}") for i in range(7)], *[F.sum(F.col("listed")[i]).alias(f"w{i}") for i in range(len(LISTED))])
    rows = rows.select("lang", "n", F.array(*[f"c{i}" for i in range(7)]).alias("chars"), F.array(*[f"w{i}" for i in range(len(LISTED))]).alias("listed"))
    out = []
    for x in COMMON_WORDS:
        own = F.col("lang") == x
        out += [F.first(F.when(own, F.col("chars")), True).alias(f"char_{x}"), F.first(F.when(own, word_histogram(F.col("listed"), F.col("n"), x)), True).alias(f"word_{x}")]
    return rows.agg(*out)


def featured(docs: DataFrame, own: list[str], text_col: str) -> DataFrame:
    """@row (the columns `own`), the base counts and both histograms of every row, computed once for each."""
    packed = docs.select(F.struct(F.lit(0).alias("@"), *[F.col(f"`{c}`") for c in own]).alias("@row"), F.col(f"`{text_col}`").alias("@text"))
    rows = tokenised(packed, "@text")
    counts = base_counts(F.col("body"))
    rows = rows.select("@row", "body", "words", *[v.alias(f"@{k}") for k, v in counts.items()])
    chars = char_histogram(F.col("body"), F.col("@word_chars"), F.col("@n_symbols"))
    features = F.struct(*[F.col(f"@{k}").alias(f"@{k}") for k in counts], F.length("body").alias("@n_chars"), listed_counts(F.col("words")).alias("@listed"), chars.alias("@chars"))
    # a generator keeps later filters from being pushed down, which would compute all this once for each mention
    return rows.select("@row", F.explode(F.array(features)).alias("@f")).select("@row", "@f.*")


def judged(docs: DataFrame, own: list[str], references: DataFrame | None, rule: DivergenceRule, text_col: str) -> DataFrame:
    """@row (the columns `own`), and all that `judge` adds, each name after an @.

    The references are sums over all texts. Where `own` leaves the text out, the features are small and are written to
    the shared folder, so that no text is read twice; else the texts are read again, since writing them out would cost
    more disk than the counts for the references cost time."""
    own = [*own, *({"lang"} - set(own))]
    rows = featured(docs, own, text_col)
    if references is None and text_col not in own:
        path = scratch(docs.sparkSession, "features")
        rows.withColumn("@lang", F.col("@row").getField("lang")).write.parquet(path)
        rows = docs.sparkSession.read.parquet(path)
        known = rows.select(F.col("@lang").alias("lang"), F.col("@n_words").alias("n"), F.col("@chars").alias("chars"), F.col("@listed").alias("listed"))
        references = summed_references(known.filter(F.col("lang").isin(list(COMMON_WORDS))))
    elif references is None:
        references = language_references(docs, text_col)
    rows = rows.join(F.broadcast(references), F.lit(True), "left")
    char_d = F.least(*[js_distance(F.col("@chars"), F.col(f"char_{x}")) for x in COMMON_WORDS])
    # a reference without common words says nothing about words
    word_d = F.least(*[F.try_divide(js_distance(word_histogram(F.col("@listed"), F.col("@n_words"), x), F.col(f"word_{x}")), js_distance(bare_histogram(x), F.col(f"word_{x}"))) for x in COMMON_WORDS])
    rows = rows.withColumns({"@char_distance": char_d, "@word_distance": word_d})
    failed = (F.col("@n_words") < 50) | (100 * F.col("@n_repeat_words") > 50 * F.col("@n_words"))
    far_chars = (F.col("@n_chars") >= rule.min_chars) & (F.col("@char_distance") > rule.char_limit)
    far_words = (F.col("@n_words") >= rule.min_words) & (F.col("@word_distance") > rule.word_limit)
    kept = ~failed & ~F.coalesce(far_chars, F.lit(False)) & ~F.coalesce(far_words, F.lit(False))
    return rows.withColumns({"@base_failed": failed, "@kept": kept})


def with_lang(docs: DataFrame) -> DataFrame:
    return docs if "lang" in docs.columns else docs.withColumn("lang", F.lit(None).cast("string"))


def judge(docs: DataFrame, references: DataFrame | None = None, rule: DivergenceRule = DivergenceRule(), text_col: str = "text", carry: list[str] | None = None) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, char_distance, word_distance and
    kept to each row of `docs`, or to the columns `carry` of it; columns of these names are replaced, others pass through.

    base_failed: fewer than 50 words, or more than half of the words inside 3-word windows that come twice or more.
    Otherwise a text is kept unless a histogram is further from every reference language than the rule allows
    (word_distance is that share of the distance of a text without common words); texts
    under the guards, and a corpus without any reference, pass. The references are those of all of `docs` by its
    column `lang`, unless given; the nearest language counts, so a wrong or null `lang` does no harm.

    Null text is empty: no words, base_failed, distances null. Ties, repeated rows and null ids are judged row by row.
    An empty table gives no rows. Everything about a row is computed within the row; nothing is shuffled but the sums
    for the references, whose single row of fixed size is broadcast.
    """
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "char_distance", "word_distance", "kept"]
    own = [c for c in (with_lang(docs).columns if carry is None else carry) if c not in names]
    rows = judged(with_lang(docs), own, references, rule, text_col)
    return rows.select(*[F.col("@row").getField(c).alias(c) for c in own], *[F.col(f"@{n}").alias(n) for n in names])


def kept_rows(docs: DataFrame, references: DataFrame | None = None, rule: DivergenceRule = DivergenceRule(), text_col: str = "text") -> DataFrame:
    """The rows of `docs` that `judge` keeps, with just their own columns, whatever these are called."""
    rows = judged(with_lang(docs), docs.columns, references, rule, text_col).filter(F.col("@kept"))
    return rows.select(*[F.col("@row").getField(c).alias(c) for c in docs.columns])
