"""Measures: segmentation, tagging, phrases and brackets. Counts first, ratios from counts, rounding last.

Gold and predicted spans of a sentence stand in one row, so matching needs no shuffle; spans count
with their multiplicity. Ratios over zero are null.
"""

from __future__ import annotations

import time

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F


def keys(spans: Column) -> Column:
    return F.transform(spans, lambda s: F.concat_ws(":", s["type"], s["start"].cast("string"), s["end"].cast("string")))


def matched(gold: Column, pred: Column) -> Column:
    """Items that two arrays share, counted with multiplicity."""
    times = lambda xs, x: F.size(F.filter(xs, lambda y: y == x))
    return F.aggregate(F.array_distinct(gold), F.lit(0), lambda n, x: n + F.least(times(gold, x), times(pred, x)))


def ratio(num: Column, den: Column, digits: int = 6) -> Column:
    return F.round(F.when(den != 0, num / den), digits)


def prf(df: DataFrame, tp: str = "tp", gold: str = "gold", pred: str = "pred") -> DataFrame:
    """Adds p, r, f from counts."""
    p, r = F.col(tp) / F.when(F.col(pred) != 0, F.col(pred)), F.col(tp) / F.when(F.col(gold) != 0, F.col(gold))
    return df.withColumn("p", F.round(p, 6)).withColumn("r", F.round(r, 6)).withColumn("f", F.round(2.0 * F.col(tp) / F.when(F.col(gold) + F.col(pred) != 0, F.col(gold) + F.col(pred)), 6))


def word_spans(words: Column) -> Column:
    """``start:end`` keys of the words of a segmentation."""
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))
    return F.aggregate(words, zero, lambda a, w: F.struct((a["at"] + F.length(w)).alias("at"), F.array_append(a["out"], F.concat_ws(":", a["at"].cast("string"), (a["at"] + F.length(w)).cast("string"))).alias("out")), lambda a: a["out"])


def segmentation_prf(df: DataFrame, gold: str, pred: str, by: list[str]) -> DataFrame:
    """Word intervals that match exactly; ``gap`` is the difference of precision and recall."""
    spans = df.select(*by, word_spans(F.col(gold)).alias("g"), word_spans(F.col(pred)).alias("p"))
    counted = spans.select(*by, F.size(F.array_intersect("g", "p")).alias("tp"), F.size("g").alias("gold"), F.size("p").alias("pred"))
    total = counted.groupBy(*by).agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")])
    return prf(total).withColumn("gap", F.round(F.abs(F.col("tp") / F.col("pred") - F.col("tp") / F.col("gold")), 6))


def by_type(df: DataFrame, gold: str, pred: str, types: list[str], keep: list[str]) -> DataFrame:
    """Explodes (type, tp, gold, pred) per row and type, from arrays of spans in one row."""
    of = lambda spans, t: F.filter(keys(F.col(spans)), lambda k: F.split_part(k, F.lit(":"), F.lit(1)) == t)
    cells = F.array(*[F.struct(F.lit(t).alias("type"), matched(of(gold, t), of(pred, t)).alias("tp"), F.size(of(gold, t)).alias("gold"), F.size(of(pred, t)).alias("pred")) for t in types])
    return df.select(*keep, F.inline_outer(cells)).where("gold > 0 or pred > 0")


def phrase_prf(df: DataFrame, gold: str, pred: str, types: list[str]) -> DataFrame:
    """One row per type and one for ``total``."""
    total = by_type(df, gold, pred, types, []).rollup("type").agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")])
    return prf(total.withColumn("type", F.coalesce("type", F.lit("total"))))


def bracket_micro(df: DataFrame, gold: str, pred: str, by: list[str] | None = None) -> DataFrame:
    counted = df.select(*(by or []), matched(keys(F.col(gold)), keys(F.col(pred))).alias("tp"), F.size(gold).alias("gold"), F.size(pred).alias("pred"))
    return prf(counted.groupBy(*(by or [])).agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")]))


def bracket_macro(df: DataFrame, gold: str, pred: str, by: str = "sentence", types: list[str] | None = None) -> DataFrame:
    """Mean precision and recall over sentences or over types; f is their harmonic mean."""
    if by == "sentence":
        parts = df.select(matched(keys(F.col(gold)), keys(F.col(pred))).alias("tp"), F.size(gold).alias("gold"), F.size(pred).alias("pred"))
    else:
        parts = by_type(df, gold, pred, types or [], []).groupBy("type").agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")])
    mean = parts.agg(F.avg(F.when(F.col("pred") > 0, F.col("tp") / F.col("pred"))).alias("p"), F.avg(F.when(F.col("gold") > 0, F.col("tp") / F.col("gold"))).alias("r"))
    return mean.select(F.round("p", 6).alias("p"), F.round("r", 6).alias("r"), F.round(2 * F.col("p") * F.col("r") / (F.col("p") + F.col("r")), 6).alias("f"))


def char_spans(spans: Column, forms: Column) -> Column:
    """Spans over tokens as spans over characters, so that tokenisations can be compared."""
    upto = lambda n: F.aggregate(F.slice(forms, 1, n), F.lit(0), lambda a, w: a + F.length(w))
    return F.transform(spans, lambda s: F.struct(s["type"].alias("type"), upto(s["start"]).alias("start"), upto(s["end"]).alias("end")))


def recall_by(df: DataFrame, gold: str, pred: str, by: list[str]) -> DataFrame:
    """by..., tag, tokens, correct, recall over rows with one gold and one predicted tag."""
    hit = (F.col(gold) == F.col(pred)).cast("int")
    return df.groupBy(*by, F.col(gold).alias("tag")).agg(F.count(F.lit(1)).alias("tokens"), F.sum(hit).alias("correct"), F.round(F.avg(hit), 6).alias("recall"))


def tagged_words_prf(df: DataFrame, gold: str, gold_tags: str, pred: str, pred_tags: str, by: list[str]) -> DataFrame:
    """Predicted words that have both the interval and the tag of a gold word."""
    keyed = lambda words, tags: F.zip_with(word_spans(F.col(words)), F.col(tags), lambda s, t: F.concat_ws(":", s, t))
    spans = df.select(*by, keyed(gold, gold_tags).alias("g"), keyed(pred, pred_tags).alias("p"))
    counted = spans.select(*by, F.size(F.array_intersect("g", "p")).alias("tp"), F.size("g").alias("gold"), F.size("p").alias("pred"))
    return prf(counted.groupBy(*by).agg(*[F.sum(c).alias(c) for c in ("tp", "gold", "pred")]))


def run_metrics(df: DataFrame, counts: dict[str, Column], name: str) -> dict:
    """Runs ``df`` to its end once and observes ``counts`` on the way: {name, seconds, counts..., each a second}."""
    seen = Observation(name)
    began = time.time()
    df.observe(seen, *[c.alias(k) for k, c in counts.items()]).write.format("noop").mode("overwrite").save()
    seconds = time.time() - began
    found = {k: int(seen.get[k] or 0) for k in counts}
    return {"name": name, "seconds": round(seconds, 3), **found, **{f"{k}_per_second": round(v / seconds, 1) for k, v in found.items()}}


def phrase_recovery(df: DataFrame, gold: str, pred: str, types: list[str]) -> DataFrame:
    """type, truth, matched, ratio (percent, null without truth); a row for every type asked for."""
    found = by_type(df, gold, pred, types, []).groupBy("type").agg(F.sum("gold").alias("truth"), F.sum("tp").alias("matched"))
    wanted = df.sparkSession.createDataFrame([(t,) for t in types], "type string")
    out = wanted.join(found, "type", "left").select("type", F.coalesce("truth", F.lit(0)).alias("truth"), F.coalesce("matched", F.lit(0)).alias("matched"))
    return out.withColumn("ratio", F.round(100.0 * F.col("matched") / F.when(F.col("truth") != 0, F.col("truth")), 2))


def type_share(df: DataFrame, spans: str) -> DataFrame:
    """type, cnt, share of all spans."""
    counted = df.select(F.explode_outer(F.col(spans)).alias("s")).groupBy(F.col("s.type").alias("type")).agg(F.count(F.lit(1)).alias("cnt"))
    total = counted.agg(F.sum("cnt").alias("all"))  # one row
    return counted.crossJoin(F.broadcast(total)).select("type", "cnt", F.round(F.col("cnt") / F.col("all"), 6).alias("share"))


def edit_distance(a: list, b: list) -> int:
    """Least number of insertions, deletions and substitutions of items."""
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        left, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            left, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, left + (x != y))
    return row[-1]


def word_errors(df: DataFrame, ref: str, hyp: str, keep: list[str]) -> DataFrame:
    """Adds ``edits`` and ``n_ref`` from arrays of words; a null array is empty."""

    def run(batches):
        for b in batches:
            pairs = list(zip(b.column(0).to_pylist(), b.column(1).to_pylist()))
            edits = [edit_distance(r or [], h or []) for r, h in pairs]
            yield pa.RecordBatch.from_arrays([*b.columns[2:], pa.array(edits, pa.int64()), pa.array([len(r or []) for r, _ in pairs], pa.int64())], names=[*keep, "edits", "n_ref"])

    kinds = "".join(f"`{k}` {df.schema[k].dataType.simpleString()}, " for k in keep)
    return df.select(ref, hyp, *keep).mapInArrow(run, kinds + "edits bigint, n_ref bigint")


def word_error_rate(errors: DataFrame, by: list[str]) -> DataFrame:
    total = errors.groupBy(*by).agg(F.sum("edits").alias("edits"), F.sum("n_ref").alias("words"))
    return total.withColumn("wer", ratio(F.col("edits"), F.col("words")))


def relative_reduction(before: float, after: float) -> float | None:
    """Share of the errors that went."""
    return None if not before else (before - after) / before
