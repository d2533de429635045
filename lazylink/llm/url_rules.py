"""Block and allow rules for URLs, matched by hashed host-suffix and path-prefix expressions. Native only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: A rule table of at most so many rows is broadcast; a larger one is joined by a shuffle on the hash prefix.
BROADCAST_RULES = 100_000


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host: after the first `://` up to `/`, `?`, `#` or the end, A-Z in lower case. Path: then up to `?`, `#` or the
    end. Null, or no `://`: both empty."""
    whole = F.coalesce(url, F.lit(""))
    at = F.instr(whole, "://")
    rest = F.when(at > 0, F.substr(whole, at + 3, F.length(whole))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    return F.translate(host, UPPER, LOWER), path


def rule_table(spark: SparkSession, rules: list[tuple[str, str]]) -> DataFrame:
    """Rules from pairs of action (allow or block) and `host/path`, as literals; long lists come as a table through
    `keyed_rules`."""
    rows = F.array(*[F.struct(F.lit(action).alias("action"), F.lit(rule).alias("rule")) for action, rule in rules])
    return keyed_rules(spark.range(1).select(F.inline(rows)))


def keyed_rules(rules: DataFrame) -> DataFrame:
    """Digest, hash prefix, labels of the host and characters of the path of each rule (action, rule)."""
    digest, slash = F.sha2(F.col("rule").cast("binary"), 256), F.instr("rule", "/")
    host = F.substr(F.col("rule"), F.lit(1), slash - 1)
    return rules.select("action", "rule", digest.alias("rule_digest"), short_prefix(digest).alias("rule_prefix"), label_count(host).alias("labels"), (F.length("rule") - slash + 1).alias("path_length"))


def label_count(host: Column) -> Column:
    """How many labels a host has: one more than its dots."""
    return F.length(host) - F.length(F.replace(host, F.lit("."), F.lit(""))) + 1


def short_prefix(digest: Column) -> Column:
    """The first 32 bits of a hexadecimal digest."""
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def judge(pages: DataFrame, rules: DataFrame, default: str = "allow", id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule and verdict of every row of `pages`.

    A URL expands into those suffixes of its host, beginning after a dot or at its start, and those prefixes of its path
    that some rule's shape asks for: so many labels, so many characters of path. The expressions' digests meet the rules
    on their first 32 bits; the whole digest confirms. The longest rule wins, at equal length block before allow, then
    the smaller rule text. Without a rule the verdict is `default`.

    Null URLs and those without `://` have empty host and path and no rule. Rows with the same id and URL are judged
    once and returned as often as they came. Other columns are not read. An empty table gives no rows. However many
    labels a host has, it yields no more expressions than the rules have shapes. Expansion, join and the choice are one
    pass over distinct (id, URL) pairs; the rule table is broadcast only while it has at most `BROADCAST_RULES` rows,
    and beyond that shuffled on the hash prefix, where AQE splits hot ones.
    """
    rows = pages.groupBy(F.col(id_col).alias("page_id"), F.col(url_col).alias("url")).agg(F.count(F.lit(1)).alias("repeats"))
    host, path = host_and_path(F.col("url"))
    rows = rows.select("page_id", "url", "repeats", host.alias("host"), path.alias("path"))
    # one row: label counts and path lengths of the rules, at most as many as there are rules
    shapes = rules.agg(F.collect_set(F.struct("labels", "path_length")).alias("shapes"))
    small = rules.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES
    wide = rows.filter(F.col("path") != "").join(F.broadcast(shapes), F.lit(True))
    wide = wide.select("page_id", "url", "host", "path", F.explode(F.filter("shapes", lambda x: (x["path_length"] <= F.length("path")) & (x["labels"] <= label_count(F.col("host"))))).alias("shape"))
    expression = F.concat(F.expr("substring_index(host, '.', -shape.labels)"), F.substr(F.col("path"), F.lit(1), F.col("shape.path_length")))
    digest = F.sha2(expression.cast("binary"), 256)
    exploded = wide.select("page_id", "url", digest.alias("digest"), short_prefix(digest).alias("prefix"))
    found = exploded.join(F.broadcast(rules) if small else rules, (exploded.prefix == rules.rule_prefix) & (exploded.digest == rules.rule_digest))
    rank = F.struct(-F.length("rule"), F.when(F.col("action") == "block", 0).otherwise(1), F.col("rule"))
    best = found.groupBy("page_id", "url").agg(F.min_by(F.struct("rule", "action"), rank).alias("best"))
    best = best.select(F.col("page_id").alias("best_id"), F.col("url").alias("best_url"), "best")
    judged = rows.join(best, rows.page_id.eqNullSafe(best.best_id) & rows.url.eqNullSafe(best.best_url), "left")
    out = judged.select("page_id", "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.action", F.lit(default)).alias("verdict"), F.explode(F.array_repeat(F.lit(1), F.col("repeats").cast("int"))).alias("turn"))
    return out.drop("turn")
