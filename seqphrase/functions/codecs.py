"""Tag codecs: words to position tags and back, phrase spans to inside-outside-begin tags and back.

Arrays in, arrays out, all built-in functions. Empty arrays give empty arrays, null gives null.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Tag inventories.
POSITION_TAGS = ["B1", "B2", "B3", "M", "E", "S"]
PHRASE_TYPES = ["ADVP", "GP", "NP", "PP", "S", "VP", "XDE"]
SCHEMES = ("six", "four", "two")


def word_tags(n: Column, scheme: str = "six") -> Column:
    """Tags of one word of ``n`` characters."""
    spread = lambda heads, body: F.concat(F.slice(F.array(*map(F.lit, heads)), 1, F.least(n - 1, F.lit(len(heads)))), F.array_repeat(F.lit(body), F.greatest(n - 1 - len(heads), F.lit(0)).cast("int")), F.array(F.lit("E")))
    if scheme == "six":
        return F.when(n == 1, F.array(F.lit("S"))).otherwise(spread(["B1", "B2", "B3"], "M"))
    if scheme == "four":
        return F.when(n == 1, F.array(F.lit("S"))).otherwise(spread(["B"], "M"))
    if scheme == "two":
        return F.concat(F.array(F.lit("B")), F.array_repeat(F.lit("I"), (n - 1).cast("int")))
    raise ValueError(f"scheme must be one of {SCHEMES}")


def encode_tags(words: Column, scheme: str = "six") -> Column:
    return F.flatten(F.transform(words, lambda w: word_tags(F.length(w), scheme)))


def decode_tags(chars: Column, tags: Column) -> Column:
    """Words of a tag sequence; a word ends after E or S and before any opening tag, whatever the order."""
    opens = lambda t: t.isin("B1", "B", "S")
    closes = lambda t: t.isin("E", "S")
    start = F.struct(F.array().cast("array<string>").alias("done"), F.lit("").alias("open"))

    def add(acc, x):
        cut = opens(x["t"]) & (acc["open"] != "")
        done = F.when(cut, F.array_append(acc["done"], acc["open"])).otherwise(acc["done"])
        word = F.when(cut, x["c"]).otherwise(F.concat(acc["open"], x["c"]))
        return F.when(closes(x["t"]), F.struct(F.array_append(done, word).alias("done"), F.lit("").alias("open"))).otherwise(F.struct(done.alias("done"), word.alias("open")))

    end = lambda acc: F.when(acc["open"] != "", F.array_append(acc["done"], acc["open"])).otherwise(acc["done"])
    return F.aggregate(F.zip_with(chars, tags, lambda c, t: F.struct(c.alias("c"), t.alias("t"))), start, add, end)


def spans_to_iob(spans: Column, n: Column, scheme: str = "IOB2") -> Column:
    """Tags of n tokens from disjoint spans (type, start, end), end exclusive."""

    def tag(i):
        hit = F.filter(spans, lambda s: (s["start"] <= i) & (i < s["end"]))
        s = F.element_at(hit, 1)
        if scheme == "IOB2":
            mark = F.when(s["start"] == i, "B-").otherwise("I-")
        else:
            mark = F.when(s["end"] - s["start"] == 1, "S-").when(s["start"] == i, "B-").when(s["end"] - 1 == i, "E-").otherwise("I-")
        return F.when(F.size(hit) == 0, F.lit("O")).otherwise(F.concat(mark, F.get(hit, F.lit(0))["type"]))

    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), tag)).otherwise(F.array().cast("array<string>"))


def iob_to_spans(tags: Column) -> Column:
    """Spans of IOB2 or IOBES tags; a stray I- or E- opens a span, a change of type closes one."""
    kind = "array<struct<type:string,start:int,end:int>>"
    start = F.struct(F.array().cast(kind).alias("done"), F.lit(None).cast("string").alias("type"), F.lit(0).alias("start"), F.lit(0).alias("i"))

    def close(acc):
        return F.when(acc["type"].isNotNull(), F.array_append(acc["done"], F.struct(acc["type"].alias("type"), acc["start"].alias("start"), acc["i"].alias("end")))).otherwise(acc["done"])

    def add(acc, t):
        kind = F.when(t != "O", F.substring(t, 3, 100))
        fresh = (t == "O") | t.startswith("B-") | t.startswith("S-") | acc["type"].isNull() | (acc["type"] != kind)
        return F.struct(F.when(fresh, close(acc)).otherwise(acc["done"]).alias("done"), F.when(fresh, kind).otherwise(acc["type"]).alias("type"), F.when(fresh, acc["i"]).otherwise(acc["start"]).alias("start"), (acc["i"] + 1).alias("i"))

    return F.aggregate(tags, start, add, close)


def merge_xp(spans: Column) -> Column:
    """ADVP and XDE count as one type XP."""
    return F.transform(spans, lambda s: F.struct(F.when(s["type"].isin("ADVP", "XDE"), "XP").otherwise(s["type"]).alias("type"), s["start"].alias("start"), s["end"].alias("end")))


def base_spans(spans: Column) -> Column:
    """Spans that contain no other span."""
    inside = lambda s, o: (s["start"] <= o["start"]) & (o["end"] <= s["end"]) & (o["end"] - o["start"] < s["end"] - s["start"])
    return F.filter(spans, lambda s: ~F.exists(spans, lambda o: inside(s, o)))


def show_spans(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["type"], s["start"].cast("string"), s["end"].cast("string"))), " ")


def parse_spans(text: Column) -> Column:
    """Spans from ``TYPE:start:end`` items joined by blanks."""
    item = lambda x: F.struct(F.split_part(x, F.lit(":"), F.lit(1)).alias("type"), F.split_part(x, F.lit(":"), F.lit(2)).cast("int").alias("start"), F.split_part(x, F.lit(":"), F.lit(3)).cast("int").alias("end"))
    return F.transform(F.filter(F.split(text, " "), lambda x: x != ""), item)


def parse_tokens(text: Column) -> Column:
    """Tokens from ``form/POS`` items joined by blanks."""
    return F.transform(F.split(text, " "), lambda x: F.struct(F.split_part(x, F.lit("/"), F.lit(1)).alias("form"), F.split_part(x, F.lit("/"), F.lit(2)).alias("pos")))


def show_tokens(tokens: Column) -> Column:
    return F.array_join(F.transform(tokens, lambda t: F.concat(t["form"], F.lit("/"), t["pos"])), " ")


def coarse_pos(pos: Column) -> Column:
    """Fold of the fine tags to 13 groups."""
    return F.when(pos.isin("DE", "SHI", "FW", "PM", "DM"), pos).otherwise(F.substring(pos, 1, 1))
