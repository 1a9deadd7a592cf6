"""Queries of the surrounding relational surface: joins, as-of, windows, cubes, sketches, JSON, events, pages."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from seqphrase.functions import chars
from seqphrase.operators import surface
from seqphrase.operators.surface import T_SQL
from seqphrase.registry import query
from seqphrase.sources.tables import table

_JOIN_SQL = "SELECT s.strategy, o_orderpriority AS priority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey CROSS JOIN (SELECT unnest(['broadcast', 'merge', 'shuffle_hash']) AS strategy) s GROUP BY ALL"


@query(_JOIN_SQL)
def join_strategies(spark, sf_dir):
    """The same join by three strategies; the broadcast is asked for only where the side is small."""
    lines, orders = table(spark, sf_dir, "lineitem").select("l_orderkey"), table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    small = orders.count() <= 5_000_000
    out = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        side = orders if hint == "broadcast" and not small else orders.hint(hint)
        part = lines.join(side, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.lit(hint).alias("strategy"), F.col("o_orderpriority").alias("priority")).agg(F.count(F.lit(1)).alias("n"))
        out = part if out is None else out.unionByName(part)
    return out


@query("""SELECT event_id, user_id, (SELECT max(p.ts) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND p.ts < e.ts) AS last_purchase FROM events e WHERE event_type <> 'purchase'""")
def events_asof(spark, sf_dir):
    """Time of the user's last purchase strictly before each other event: one sorted pass, no range join."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    # Ties in time must not count as before: purchases are seen from the next distinct time on.
    per_time = events.groupBy("user_id", "ts").agg(F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).alias("bought"))
    ordered = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    last = per_time.select("user_id", "ts", F.last("bought", ignorenulls=True).over(ordered).alias("last_purchase"))
    del before
    return events.where("event_type <> 'purchase'").join(last, ["user_id", "ts"]).select("event_id", "user_id", "last_purchase")


@query("SELECT lang, source, sum(length(text))::BIGINT AS chars, count(*) AS docs FROM documents GROUP BY ROLLUP (lang, source)")
def chars_rollup(spark, sf_dir):
    return table(spark, sf_dir, "documents").rollup("lang", "source").agg(F.sum(F.length("text")).alias("chars"), F.count(F.lit(1)).alias("docs"))


@query("SELECT lang, source, sum(length(text))::BIGINT AS chars, count(*) AS docs FROM documents GROUP BY CUBE (lang, source)")
def chars_cube(spark, sf_dir):
    return table(spark, sf_dir, "documents").cube("lang", "source").agg(F.sum(F.length("text")).alias("chars"), F.count(F.lit(1)).alias("docs"))


@query(f"WITH {T_SQL}, c AS (SELECT lang, w AS word, count(*) AS cnt FROM w GROUP BY ALL) SELECT lang, word, cnt, (row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, word))::INTEGER AS rank FROM c QUALIFY rank <= 20")
def top_words_per_lang(spark, sf_dir):
    counted = surface.ngram_counts(surface.surface_corpus(spark, sf_dir), 1, ["lang"]).withColumnRenamed("w1", "word")
    return surface.ranked(counted, ["lang"], [F.desc("cnt"), "word"]).where("rank <= 20")


@query("""SELECT source, docs, (rank() OVER o)::INTEGER AS rank, (dense_rank() OVER o)::INTEGER AS dense, (ntile(4) OVER (ORDER BY docs DESC, source))::INTEGER AS quarter, round(docs / sum(docs) OVER (), 6) AS share
FROM (SELECT source, count(*) AS docs FROM documents GROUP BY source) WINDOW o AS (ORDER BY docs DESC)""")
def ranks_all(spark, sf_dir):
    counted = table(spark, sf_dir, "documents").groupBy("source").agg(F.count(F.lit(1)).alias("docs"))  # one row a source
    by_docs = Window.orderBy(F.desc("docs"))
    return counted.select("source", "docs", F.rank().over(by_docs).alias("rank"), F.dense_rank().over(by_docs).alias("dense"), F.ntile(4).over(Window.orderBy(F.desc("docs"), "source")).alias("quarter"), F.round(F.col("docs") / F.sum("docs").over(Window.partitionBy(F.lit(1))), 6).alias("share"))


@query("""WITH d AS (SELECT event_type, ts::DATE AS day, count(*) AS n FROM events GROUP BY ALL)
SELECT event_type, day, n, (sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAYS PRECEDING AND CURRENT ROW))::BIGINT AS week FROM d""")
def day_range_sum(spark, sf_dir):
    daily = table(spark, sf_dir, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    week = Window.partitionBy("event_type").orderBy(F.datediff("day", F.lit("1970-01-01"))).rangeBetween(-6, 0)
    return daily.select("event_type", "day", "n", F.sum("n").over(week).alias("week"))


@query()
def approx_types(spark, sf_dir):
    """Distinct words per language by two sketches, and the median document length."""
    words = surface.surface_corpus(spark, sf_dir)
    types = words.select("lang", F.explode("words").alias("w")).groupBy("lang").agg(F.approx_count_distinct("w", 0.02).alias("est"), F.hll_sketch_estimate(F.hll_sketch_agg("w")).alias("hll"))
    return types.join(words.groupBy("lang").agg(F.percentile_approx(F.size("words"), 0.5).alias("median_words")), "lang")


@query("SELECT (props::JSON ->> 'k')::INTEGER AS k, event_type, count(*) AS cnt FROM events GROUP BY ALL")
def events_json(spark, sf_dir):
    parsed = F.from_json("props", "k int")["k"]
    return table(spark, sf_dir, "events").groupBy(parsed.alias("k"), "event_type").agg(F.count(F.lit(1)).alias("cnt"))


@query("""WITH s AS (SELECT event_type AS tag, coalesce(lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id), '<s>') AS prev FROM events)
SELECT prev, tag, count(*) AS cnt FROM s GROUP BY ALL""")
def events_hmm(spark, sf_dir):
    """Label transitions of the generic sequences that users' events make."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = table(spark, sf_dir, "events").select(F.col("event_type").alias("tag"), F.coalesce(F.lag("event_type").over(before), F.lit("<s>")).alias("prev"))
    return rows.groupBy("prev", "tag").agg(F.count(F.lit(1)).alias("cnt"))


_STRIP = r"(?s)<script.*?</script>|<style.*?</style>|<[^>]*>"


@query(f"""WITH p AS (SELECT page_id, regexp_replace(html, '{_STRIP}', ' ', 'g') AS text FROM pages)
SELECT page_id, length(text) AS n_chars, len(regexp_extract_all(text, '{chars.TOKEN}'))::BIGINT AS n_tokens FROM p""")
def html_text(spark, sf_dir):
    """Plain text of pages for the open-text front end: markup becomes blanks."""
    text = F.regexp_replace("html", _STRIP, " ")
    return table(spark, sf_dir, "pages").select("page_id", F.length(text).cast("bigint").alias("n_chars"), F.size(chars.tokens(text)).cast("bigint").alias("n_tokens"))


@query("""WITH p AS (SELECT user_id, list(event_type ORDER BY ts, event_id) AS types FROM events GROUP BY user_id)
SELECT user_id, len(types)::INTEGER AS n, array_to_string(list_distinct(types).list_sort(), ',') AS kinds FROM p""")
def events_sequences(spark, sf_dir):
    rows = table(spark, sf_dir, "events").groupBy("user_id").agg(F.count(F.lit(1)).cast("int").alias("n"), F.array_join(F.array_sort(F.collect_set("event_type")), ",").alias("kinds"))
    return rows


@query("SELECT (label)::INTEGER AS label, count(*) AS n, max(len(embedding))::INTEGER AS width FROM embeddings GROUP BY label")
def scan_embeddings(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.max(F.size("embedding")).alias("width"))


@query("SELECT n_name, count(*) AS suppliers, round(sum(s_acctbal), 2) AS balance FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def scan_suppliers(spark, sf_dir):
    joined = table(spark, sf_dir, "supplier").join(table(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return joined.groupBy("n_name").agg(F.count(F.lit(1)).alias("suppliers"), F.round(F.sum("s_acctbal"), 2).alias("balance"))
