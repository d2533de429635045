"""Statistics of entity lists over a stream of mentions.

Counts, means and variances are sums, so they are kept by Spark's own streaming aggregation, one row of state for each
window and entity. The dictionary is a static table on the other side of the join. A closed window is linked lazily in
`foreachBatch`, idempotently by window and batch, or within custom state by a timer.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lazylink.model import LEDGER, TopKQuery
from lazylink.operators.linking import truth_linker
from lazylink.plans import engine
from lazylink.plans.feed import Feed
from lazylink.plans.lists import MOST_PAIRS, Lists
from lazylink.sources import corpora
from lazylink.sources.tables import load
from lazylink.streaming.folders import folder, shared

EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """Events as files arrive, so many files for each trigger."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def with_handles(events: DataFrame, handles: int) -> DataFrame:
    return events.withColumn("surface", F.concat(F.lit("h"), F.pmod("user_id", F.lit(handles)).cast("string")))


def window_statistics(mentions: DataFrame, folded: DataFrame, size: str = "1 day", slide: str | None = None, late: str | None = None) -> DataFrame:
    """window, entity_id, mx, mu, var of the mentions (ts, surface) of each window; works on streams and tables alike.
    With `late`, rows behind the watermark by more than that are dropped."""
    rows = mentions.withWatermark("ts", late) if late else mentions
    rows = rows.join(folded, "surface")
    frame = F.window("ts", size, slide) if slide else F.window("ts", size)
    p = F.col("p")
    return rows.groupBy(frame.alias("window"), "entity_id").agg(F.count(F.lit(1)).alias("mx"), F.sum(p).alias("mu"), F.sum(p * (1 - p)).alias("var"))


def run_to_end(stream: DataFrame, mode: str, table: str, checkpoint: str) -> None:
    """Runs a query over all that there is and stops; the result is the in-memory table."""
    running = stream.writeStream.format("memory").queryName(table).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    running.awaitTermination()


def link_windows(stream: DataFrame, act, checkpoint: str):
    """Starts a query whose batches `act(window rows, batch id)` turns into answers; it must overwrite by batch id."""
    return stream.writeStream.foreachBatch(act).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def splits(spark: SparkSession, sf_dir: str, parts: int = 3) -> str:
    """The events written as files in order of time, one part after another, so that a replay reads them in that order."""
    path = folder(spark)
    events = load(spark, sf_dir, "events").select(*[c.split()[0] for c in EVENT_SCHEMA.split(", ")])
    seconds = F.unix_timestamp(F.col("ts").cast("timestamp"))
    shares = [i / parts for i in range(1, parts)]
    cuts = events.agg(F.percentile_approx(seconds, shares, 1000)).first()[0]
    for low, high in zip([None, *cuts], [*cuts, None], strict=True):
        part = events if low is None else events.filter(seconds >= low)
        (part if high is None else part.filter(seconds < high)).write.mode("append").parquet(path)
    return path


def files_of(spark: SparkSession, path: str, parts: int = 3) -> int:
    """How many files make up one part of a split."""
    return max(1, -(-len(spark.read.schema(EVENT_SCHEMA).parquet(path).inputFiles()) // parts))


def handle_count(spark: SparkSession, sf_dir: str) -> int:
    return max(1, round(load(spark, sf_dir, "events").agg(F.countDistinct("user_id")).first()[0] / 13))


def stream_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily statistics from a replayed stream against those of the table: rows that differ."""
    c = corpora.handles(spark, sf_dir)
    handles = handle_count(spark, sf_dir)
    shared(spark)
    folded = c.dictionary.checkpoint()
    path, name = splits(spark, sf_dir), f"daily_{uuid.uuid4().hex}"
    run_to_end(window_statistics(with_handles(event_stream(spark, path), handles), folded), "complete", name, folder(spark))
    shown = lambda df: df.select("window.start", "entity_id", "mx", F.round("mu", 6).alias("mu"), F.round("var", 6).alias("var"))
    streamed = shown(spark.table(name))
    batch = shown(window_statistics(with_handles(load(spark, sf_dir, "events"), handles), folded))
    differing = streamed.exceptAll(batch).unionByName(batch.exceptAll(streamed))
    return differing.agg(F.count(F.lit(1)).alias("differing")).withColumn("ok", F.col("differing") == 0)


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One event a year before the others, arriving in a later batch: dropped behind the watermark, all others counted."""
    path = folder(spark)
    events = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props")
    events.write.mode("append").parquet(path)
    checkpoint = folder(spark)
    shaped = lambda: event_stream(spark, path, 1000).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    target = folder(spark)
    shaped().writeStream.format("parquet").option("path", target).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    late = events.limit(1).withColumn("ts", F.col("ts") - F.expr("INTERVAL 365 DAYS"))
    late.write.mode("append").parquet(path)
    shaped().writeStream.format("parquet").option("path", target).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    first = events.agg(F.date_trunc("day", F.min("ts")).alias("first"))
    seen = spark.read.schema("window struct<start:timestamp,end:timestamp>, n long").parquet(target)
    return seen.crossJoin(first).agg(F.sum((F.col("window.start") < F.col("first")).cast("long")).alias("late_windows"), (F.sum("n") > 0).alias("counted"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A replay in which every event comes twice; repeats within the watermark are dropped."""
    path, target = folder(spark), folder(spark)
    events = load(spark, sf_dir, "events").select(*[c.split()[0] for c in EVENT_SCHEMA.split(", ")])
    events.union(events).repartition(2).write.parquet(path)
    stream = event_stream(spark, path, 10).withWatermark("ts", "365 days").dropDuplicatesWithinWatermark(["event_id"])
    stream.select("event_id", "event_type").writeStream.format("parquet").option("path", target).option("checkpointLocation", folder(spark)).trigger(availableNow=True).start().awaitTermination()
    seen = spark.read.schema("event_id long, event_type string").parquet(target)
    return seen.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def stream_feedback(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors joined with the purchases of the same user within the hour after, both as streams with watermarks."""
    path, target = splits(spark, sf_dir), folder(spark)
    posts = event_stream(spark, path, 10).filter("event_type = 'error'").select(F.col("event_id").alias("post_id"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "2 hours")
    back = event_stream(spark, path, 10).filter("event_type = 'purchase'").select("event_id", "user_id", "ts").withWatermark("ts", "2 hours")
    joined = posts.join(back, F.expr("u = user_id AND ts >= at AND ts < at + INTERVAL 1 HOUR")).select("post_id", "event_id", "user_id")
    joined.writeStream.format("parquet").option("path", target).option("checkpointLocation", folder(spark)).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("post_id long, event_id long, user_id long").parquet(target)


def window_lists(counts: list, dictionary: dict[str, list[tuple[str, float]]]) -> Lists:
    """The planner's lists of one window from its counts (surface, n)."""
    return Lists.of([(r["surface"], e, p, r["n"]) for r in counts for e, p in dictionary.get(r["surface"], ())], canonical=True)


def act_on_windows(spark: SparkSession, sf_dir: str, k: int = 3, method: str = "certain_greedy", linker=truth_linker) -> tuple[DataFrame, DataFrame]:
    """The act phase: answers (start, entity_id, calls, mentions) and ledger of each closed day.

    The stream keeps one count for each day and surface, behind the watermark. A micro-batch brings the counts of the
    days that closed; each day is a question of its own, planned on its lists and linked lazily from the mentions of that
    day, which a pruned scan fetches when they are picked. Answers and ledger of a micro-batch overwrite those of the same
    batch, so a restart changes nothing. The last open day is not closed and has no answer.
    """
    path, target, ledger = splits(spark, sf_dir), folder(spark), folder(spark)
    c, handles = corpora.handles(spark, sf_dir), handle_count(spark, sf_dir)
    dictionary: dict[str, list[tuple[str, float]]] = {}
    pairs = c.dictionary.limit(MOST_PAIRS + 1).collect()
    if len(pairs) > MOST_PAIRS:
        raise ValueError(f"more than {MOST_PAIRS} pairs of surface and entity")
    for r in pairs:
        dictionary.setdefault(r["surface"], []).append((r["entity_id"], r["p"]))
    counts = with_handles(event_stream(spark, path, files_of(spark, path)), handles).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w"), "surface").agg(F.count(F.lit(1)).alias("n"))

    def act(rows: DataFrame, batch_id: int) -> None:
        closed: dict = {}
        for r in rows.select("w.start", "w.end", "surface", "n").collect():
            closed.setdefault((r["start"], r["end"]), []).append(r)
        answers, links = [], []
        for (start, end), own in sorted(closed.items()):
            lists = window_lists(own, dictionary)
            mentions = c.mentions.filter((F.col("ts") >= F.lit(start)) & (F.col("ts") < F.lit(end)))
            feed = Feed(mentions, lists, linker)
            run = engine.plan(lists, feed, TopKQuery(k, "world", tie_policy="canonical", worlds=1000), method)
            answers += [(start, e, run.calls, int(feed.total.sum())) for e in run.entities]
            links += [(start, *row) for row in feed.handed]
        spark.createDataFrame(answers, "start timestamp_ntz, entity_id string, calls long, mentions long").write.mode("overwrite").parquet(f"{target}/batch={batch_id}")
        spark.createDataFrame(links, f"start timestamp_ntz, {LEDGER}").write.mode("overwrite").parquet(f"{ledger}/batch={batch_id}")

    link_windows(counts, act, folder(spark)).awaitTermination()
    answered = spark.read.schema("start timestamp_ntz, entity_id string, calls long, mentions long").parquet(target).select("start", "entity_id", "calls", "mentions")
    return answered, spark.read.schema(f"start timestamp_ntz, {LEDGER}").parquet(ledger)


def acted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first three users of each closed day by the certain family."""
    answers, ledger = act_on_windows(spark, sf_dir)
    linked = ledger.groupBy("start").agg(F.countDistinct("mention_id").alias("linked"))
    return answers.join(linked, "start", "left").select("start", "entity_id", (F.col("calls") == F.coalesce("linked", F.lit(0))).alias("in_ledger"), (F.col("calls") <= F.col("mentions")).alias("within"))


def acted_likely(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same by the likely family: how many closed days, and whether it never linked more than there was."""
    answers, _ = act_on_windows(spark, sf_dir, method="likely_greedy")
    return answers.select("start", "calls", "mentions").distinct().agg(F.count(F.lit(1)).alias("days"), F.bool_and(F.col("calls") <= F.col("mentions")).alias("within"))


def leader(linked: dict[int, int], still: int) -> int | None:
    """The entity that no other can pass any more, ties going to the smaller id, while `still` mentions are open."""
    if not linked:
        return None
    first = min(linked, key=lambda e: (-linked[e], e))
    rest = max((n + still + (e < first) for e, n in linked.items() if e != first), default=0)
    # an entity without a link yet may have all open mentions, and a smaller id
    return first if linked[first] >= max(rest, still + 1 if still else 0) else None


def kept_state(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Custom state: for each day and handle the open mentions and the linked counters, with a timer at the day's end.

    While the day is open mentions gather. When the watermark passes its end, the state is linked lazily, one mention
    after another, until no other user of the handle can pass the first one; then the answer goes out and the state is
    dropped. Gives start, surface, the first user, and whether no more mentions were linked than there were."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    path, target, handles = splits(spark, sf_dir), folder(spark), handle_count(spark, sf_dir)

    def update(key, batches, state: GroupState):
        import pandas as pd

        ids, truth = state.get if state.exists else ([], [])
        if state.hasTimedOut:
            linked: dict[int, int] = {}
            calls, first = 0, None
            for user in truth:  # the hidden truth stands for a linker's answer to the next open mention
                linked[user] = linked.get(user, 0) + 1
                calls += 1
                if (first := leader(linked, len(truth) - calls)) is not None:
                    break
            yield pd.DataFrame({"start": [key[0]], "surface": [key[1]], "user_id": [first], "within": [calls <= len(ids)]})
            state.remove()
            return
        ids, truth = list(ids), list(truth)
        for batch in batches:
            ids += batch["event_id"].tolist()
            truth += batch["user_id"].tolist()
        state.update((ids, truth))
        state.setTimeoutTimestamp(int(pd.Timestamp(key[0]).tz_localize("UTC").timestamp() * 1000) + 86_400_000)

    events = with_handles(event_stream(spark, path, files_of(spark, path)), handles).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", "1 hour")
    stream = (
        events.select("event_id", "user_id", "surface", "at", F.date_trunc("day", "at").cast("timestamp_ntz").alias("start"))
        .groupBy("start", "surface")
        .applyInPandasWithState(update, "start timestamp_ntz, surface string, user_id long, within boolean", "ids array<long>, truth array<long>", "append", GroupStateTimeout.EventTimeTimeout)
    )
    stream.writeStream.foreachBatch(lambda rows, batch_id: rows.write.mode("overwrite").parquet(f"{target}/batch={batch_id}")).option("checkpointLocation", folder(spark)).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("start timestamp_ntz, surface string, user_id long, within boolean").parquet(target).select("start", "surface", "user_id", "within")


def top_by_window(spark: SparkSession, sf_dir: str, frame, k: int = 3) -> DataFrame:
    """The k users with most mentions in each window, everything linked; ties by the smaller id."""
    c = corpora.handles(spark, sf_dir)
    counts = c.mentions.groupBy(frame.alias("w"), F.col("truth").alias("entity_id")).agg(F.count(F.lit(1)).alias("n"))
    ranked = counts.withColumn("place", F.row_number().over(Window.partitionBy("w").orderBy(F.col("n").desc(), "entity_id")))
    return ranked.filter(F.col("place") <= k).select(F.col("w.start").alias("start"), "entity_id", "n", F.col("place"))


def daily(spark, sf):
    return top_by_window(spark, sf, F.window("ts", "1 day"))


def sliding(spark, sf):
    return top_by_window(spark, sf, F.window("ts", "1 day", "6 hours"))


def sessions(spark, sf):
    """Sessions of a user with gaps below thirty minutes: how many events each holds, the ten longest."""
    events = load(spark, sf, "events")
    found = events.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return found.orderBy(F.col("n").desc(), "user_id", F.col("w.start")).limit(10).select("user_id", F.col("w.start").alias("start"), "n")


def window_state(spark, sf):
    c = corpora.handles(spark, sf)
    rows = window_statistics(c.mentions.select("ts", "surface"), c.dictionary)
    return rows.select(F.col("window.start").alias("start"), "entity_id", "mx", F.round("mu", 6).alias("mu"), F.round("var", 6).alias("var"))


def feedback_join(spark, sf):
    """Posts with the feedback that the same user gave within an hour after: errors are posts, purchases feedback."""
    events = load(spark, sf, "events")
    posts = events.filter("event_type = 'error'").select(F.col("event_id").alias("post_id"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    back = events.filter("event_type = 'purchase'").select("event_id", "user_id", "ts")
    joined = posts.join(back, (posts.u == back.user_id) & (back.ts >= posts["at"]) & (back.ts < posts["at"] + F.expr("INTERVAL 1 HOUR")))
    return joined.select("post_id", "event_id", "user_id")


TOP_SQL = """WITH mentions AS (SELECT {bucket} AS start, 'user' || user_id AS entity_id FROM events{extra}),
counts AS (SELECT start, entity_id, count(*) AS n FROM mentions GROUP BY start, entity_id),
ranked AS (SELECT *, row_number() OVER (PARTITION BY start ORDER BY n DESC, entity_id) AS place FROM counts)
SELECT start, entity_id, n, place::INT AS place FROM ranked WHERE place <= 3"""
STATE_SQL = """WITH bounds AS (SELECT greatest(1, round(count(DISTINCT user_id) / 13))::BIGINT AS handles, min(ts) + INTERVAL 10 DAY AS until FROM events),
rows AS (SELECT ts, 'h' || (user_id % handles) AS surface, 'user' || user_id AS entity_id, ts < until AS early FROM events, bounds),
pairs AS (SELECT surface, entity_id, sum(early::INT) + 1 AS n FROM rows GROUP BY surface, entity_id),
dictionary AS (SELECT surface, entity_id, n / sum(n) OVER (PARTITION BY surface) AS p FROM pairs)
SELECT date_trunc('day', ts)::TIMESTAMP AS start, d.entity_id, count(*) AS mx, round(sum(p), 6) AS mu, round(sum(p * (1 - p)), 6) AS var
FROM rows JOIN dictionary d USING (surface) GROUP BY 1, 2"""
SESSION_SQL = """WITH marked AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM marked)
SELECT user_id, min(ts) AS start, count(*) AS n FROM numbered GROUP BY user_id, s ORDER BY n DESC, user_id, start LIMIT 10"""
FEEDBACK_SQL = """SELECT p.event_id AS post_id, b.event_id, b.user_id FROM events p JOIN events b ON p.user_id = b.user_id AND b.ts >= p.ts AND b.ts < p.ts + INTERVAL 1 HOUR
WHERE p.event_type = 'error' AND b.event_type = 'purchase'"""

CLOSED = "start + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
ACT_SQL = f"""WITH counts AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, 'user' || user_id AS entity_id, count(*) AS n FROM events GROUP BY 1, 2),
ranked AS (SELECT *, row_number() OVER (PARTITION BY start ORDER BY n DESC, entity_id) AS place FROM counts WHERE {CLOSED})
SELECT start, entity_id, true AS in_ledger, true AS within FROM ranked WHERE place <= 3"""
ACT_LIKELY_SQL = f"SELECT count(DISTINCT start) AS days, true AS within FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS start FROM events) WHERE {CLOSED}"
KEPT_SQL = f"""WITH h AS (SELECT greatest(1, round(count(DISTINCT user_id) / 13))::BIGINT AS handles FROM events),
counts AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, 'h' || (user_id % handles) AS surface, user_id, count(*) AS n FROM events, h GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY start, surface ORDER BY n DESC, user_id) AS place FROM counts WHERE {CLOSED})
SELECT start, surface, user_id, true AS within FROM ranked WHERE place = 1"""

QUERIES = {
    "stream_dedup": (deduplicated, "SELECT event_type, count(*) AS n FROM events GROUP BY 1"),
    "stream_stream_join": (stream_feedback, FEEDBACK_SQL),
    "stream_act_on_windows": (acted, ACT_SQL),
    "stream_act_likely": (acted_likely, ACT_LIKELY_SQL),
    "stream_custom_state": (kept_state, KEPT_SQL),
    "daily_topk": (daily, TOP_SQL.format(bucket="date_trunc('day', ts)::TIMESTAMP", extra="")),
    "sliding_topk": (sliding, TOP_SQL.format(bucket="time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * i", extra=", range(0, 4) r(i)")),
    "session_topk": (sessions, SESSION_SQL),
    "window_state": (window_state, STATE_SQL),
    "feedback_interval_join": (feedback_join, FEEDBACK_SQL),
    "stream_stats_equals_batch": (stream_equals_batch, "SELECT 0::BIGINT AS differing, true AS ok"),
    "late_dropped": (late_rows, "SELECT 0::BIGINT AS late_windows, true AS counted"),
}
