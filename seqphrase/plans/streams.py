"""Streaming queries and their batch twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from seqphrase.functions import chars
from seqphrase.operators import surface
from seqphrase.operators.surface import T_SQL
from seqphrase.registry import query
from seqphrase.sources.tables import stream_table
from seqphrase.streaming import corrections, events

_TUMBLING = "SELECT date_trunc('day', ts)::TIMESTAMP AS start, (date_trunc('day', ts) + INTERVAL 1 DAY)::TIMESTAMP AS \"end\", event_type, count(*) AS cnt, round(sum(value), 2) AS value FROM events GROUP BY ALL"
_SLIDING = """SELECT s::TIMESTAMP AS start, (s + INTERVAL 2 DAYS)::TIMESTAMP AS "end", event_type, count(*) AS cnt, round(sum(value), 2) AS value
FROM (SELECT event_type, value, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY ALL"""
_SESSION = """WITH a AS (SELECT *, CASE WHEN ts >= lag(ts) OVER u + INTERVAL 6 HOURS OR lag(ts) OVER u IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW u AS (PARTITION BY user_id ORDER BY ts)),
b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM a)
SELECT min(ts) AS start, max(ts) + INTERVAL 6 HOURS AS "end", user_id, count(*) AS cnt FROM b GROUP BY user_id, k"""

_LATE = """WITH s AS (SELECT min(epoch_us(ts)) AS lo, max(epoch_us(ts)) AS hi FROM events),
a AS (SELECT event_type, ts, least((epoch_us(ts) - lo) * 6 // (hi - lo + 1), 5) + (event_id % 20 = 0)::INT AS slot FROM events, s),
m AS (SELECT slot, max(ts) AS top FROM a GROUP BY slot),
w AS (SELECT slot, max(top) OVER (ORDER BY slot ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - INTERVAL 1 HOUR AS mark FROM m),
l AS (SELECT event_type, coalesce(date_trunc('day', ts) + INTERVAL 1 DAY <= mark, false) AS late FROM a JOIN w USING (slot))
SELECT event_type, count(*) AS "rows", count(*) FILTER (NOT late) AS seen, count(*) FILTER (late) AS late FROM l GROUP BY event_type"""


@query(_TUMBLING)
def events_tumbling(spark, sf_dir):
    return events.tumbling(events.event_batch(spark, sf_dir))


@query(_SLIDING)
def events_sliding(spark, sf_dir):
    return events.sliding(events.event_batch(spark, sf_dir))


@query(_SESSION)
def events_session(spark, sf_dir):
    return events.sessions(events.event_batch(spark, sf_dir))


@query(_TUMBLING)
def stream_tumbling(spark, sf_dir):
    """The stream's result equals the batch twin."""
    return events.run_to_end(events.tumbling(events.event_stream(spark, sf_dir).withWatermark("ts", "1 hour")), "complete")


@query("SELECT count(*) AS events, count(DISTINCT event_id) AS ids FROM events")
def stream_dedup(spark, sf_dir):
    rows = events.run_to_end(events.distinct_events(events.event_stream(spark, sf_dir)))
    return rows.agg(F.count(F.lit(1)).alias("events"), F.countDistinct("event_id").alias("ids"))


@query()
def stream_session(spark, sf_dir):
    """Sessions that the watermark has closed; the last ones of the stream stay open."""
    return events.run_to_end(events.sessions(events.event_stream(spark, sf_dir).withWatermark("ts", "1 hour")))


@query(_LATE)
def stream_late_rows(spark, sf_dir):
    """Rows per type and how many of them a daily count drops as later than its watermark.

    Events arrive in six slots of equal time; every 20th event is held back by one slot. A row is late when
    its day ended before the greatest time of all earlier slots, less an hour. One last row, ten days on, closes all days.
    """
    given = events.event_batch(spark, sf_dir).select("event_id", "ts", "event_type", "value")
    span = F.broadcast(given.agg(F.min(F.unix_micros("ts")).alias("lo"), F.max(F.unix_micros("ts")).alias("hi")))
    slot = F.expr("least((unix_micros(ts) - lo) * 6 div (hi - lo + 1), 5)")
    arrived = given.crossJoin(span).withColumn("slot", (slot + F.when(F.col("event_id") % 20 == 0, 1).otherwise(0)).cast("int")).drop("lo", "hi")
    last = span.where("hi is not null").select(F.lit(-1).cast(given.schema["event_id"].dataType).alias("event_id"), F.timestamp_micros(F.col("hi") + 10 * 86_400_000_000).alias("ts"), F.lit("").alias("event_type"), F.lit(0.0).alias("value"), F.lit(7).alias("slot"))
    seen = events.replayed(arrived.unionByName(last), "slot", 8, lambda stream: events.tumbling(stream.withWatermark("ts", "1 hour")))
    kept = seen.groupBy("event_type").agg(F.sum("cnt").alias("seen"))
    every = given.groupBy("event_type").agg(F.count(F.lit(1)).alias("rows"))
    seen_or_none = F.coalesce("seen", F.lit(0))
    return every.join(kept, "event_type", "left").select("event_type", "rows", seen_or_none.alias("seen"), (F.col("rows") - seen_or_none).alias("late"))


@query(f"""WITH {T_SQL}, v AS (SELECT w AS word FROM w WHERE split = 'train' GROUP BY w)
SELECT doc_id, count(*) AS tokens, sum((word IS NULL)::INT)::BIGINT AS oov FROM w LEFT JOIN v ON w = word GROUP BY doc_id""")
def stream_oov(spark, sf_dir):
    """Unknown words per document by a stream-static join with the lexicon; each micro-batch sums its own documents."""
    docs = stream_table(spark, sf_dir, "documents")
    lexicon = surface.surface_corpus(spark, sf_dir).where("split = 'train'").select(F.explode("words").alias("w")).distinct().withColumn("known", F.lit(1))
    words = docs.select("doc_id", F.explode(chars.tokens(F.coalesce("text", F.lit("")))).alias("w"))
    rows = events.run_to_end(words.join(lexicon, "w", "left").select("doc_id", F.col("known").isNull().cast("int").alias("missing")))
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("tokens"), F.sum("missing").alias("oov"))


@query("SELECT (user_id % 997) AS sent_id, max(event_id) AS version, arg_max(event_type || ':' || event_id, event_id) AS text FROM events GROUP BY 1")
def stream_corrections(spark, sf_dir):
    stream = corrections.as_corrections(events.event_stream(spark, sf_dir))
    rows = events.run_to_end(corrections.apply_corrections(stream), "update")
    return corrections.latest_batch(rows)
