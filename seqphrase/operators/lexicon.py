"""Lexicon: words with their possible tags, lookups, covering words and maximum matching."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqphrase.operators.grammar import exploded

#: Most entries that are sent to every task; larger lexicons take the join form.
BROADCAST_ENTRIES = 500_000


def build_lexicon(tokens: DataFrame, min_count: int = 1, top: int | None = None) -> DataFrame:
    """word, len, pos (sorted set), cnt from rows (form, pos). ``top`` keeps the most frequent, ties by word."""
    lex = tokens.groupBy(F.col("form").alias("word")).agg(F.array_sort(F.collect_set("pos")).alias("pos"), F.count(F.lit(1)).alias("cnt")).where(F.col("cnt") >= min_count)
    lex = lex.select("word", F.length("word").alias("len"), "pos", "cnt", F.lit("system").alias("origin"))
    return lex.orderBy(F.desc("cnt"), "word").limit(top) if top else lex


def with_user_lexicon(system: DataFrame, user: DataFrame) -> DataFrame:
    """Union of entries: tags joined, origin ``user`` where the user has the word."""
    both = system.select("word", "len", "pos", "origin").unionByName(user.select("word", "len", "pos", "origin"))
    return both.groupBy("word").agg(F.first("len").alias("len"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("pos")))).alias("pos"), F.max("origin").alias("origin"))


def system_lexicon(corpus: DataFrame) -> DataFrame:
    """Lexicon of the grammar corpus' training part without the held-out names."""
    names = corpus.where(F.col("held").isin(0, 5)).select(F.col("person").alias("form")).distinct()
    # Counted before names are taken out: what meets the names are words, not the tokens of all sentences.
    counted = exploded(corpus.where("split = 'train'")).groupBy("form", "pos").count().join(names, "form", "left_anti")
    lex = counted.groupBy(F.col("form").alias("word")).agg(F.array_sort(F.collect_set("pos")).alias("pos"), F.sum("count").alias("cnt"))
    return lex.select("word", F.length("word").alias("len"), "pos", "cnt", F.lit("system").alias("origin"))


def user_lexicon(corpus: DataFrame) -> DataFrame:
    """Half of the held-out names, as a user would enter them."""
    names = corpus.where("held = 0").select(F.col("person").alias("word")).distinct()
    return names.select("word", F.length("word").alias("len"), F.array(F.lit("Nb")).alias("pos"), F.lit("user").alias("origin"))


def lexicon_pos(tokens: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Adds ``lpos`` (possible tags joined by _, X if unknown), ``fc`` and ``lc`` (edges of unknown words, else X)."""
    known = lexicon.select(F.col("word").alias("form"), F.array_join("pos", "_").alias("__lpos"))
    out = tokens.join(known, "form", "left").withColumn("lpos", F.coalesce("__lpos", F.lit("X"))).drop("__lpos")
    unknown = F.col("lpos") == "X"
    return out.withColumn("fc", F.when(unknown, F.left("form", F.lit(1))).otherwise("X")).withColumn("lc", F.when(unknown, F.right("form", F.lit(1))).otherwise("X"))


def entries(lexicon: DataFrame) -> frozenset[str] | None:
    """The words, if they are few enough to send; otherwise None."""
    rows = lexicon.select("word").limit(BROADCAST_ENTRIES + 1).toArrow()
    return frozenset(rows["word"].to_pylist()) if rows.num_rows <= BROADCAST_ENTRIES else None


def cover(text: str, words: frozenset[str], longest: int) -> list[tuple[int, int]]:
    """Per character the (length, start) of the longest lexicon word over it; smallest start on ties; (0, 0) if none."""
    best = [(0, 0)] * len(text)
    for s in range(len(text)):
        for n in range(min(longest, len(text) - s), 0, -1):
            if text[s : s + n] in words:
                for i in range(s, s + n):
                    if n > best[i][0]:
                        best[i] = (n, s)
    return best


def position_tag(n: int, k: int) -> str:
    """Tag of the k-th character of a word of n characters."""
    if n == 1:
        return "S"
    if k == n - 1:
        return "E"
    return ("B1", "B2", "B3")[k] if k < 3 else "M"


def cover_longest(sents: DataFrame, lexicon: DataFrame, id_col: str = "sent_id", text_col: str = "text") -> DataFrame:
    """id, ``wl`` (array of lengths), ``wt`` (array of position tags, X where nothing covers)."""
    words = entries(lexicon)
    if words is None:
        return cover_by_join(sents, lexicon, id_col, text_col)
    longest = max(map(len, words), default=0)

    def run(batches):
        for b in batches:
            found = [cover(t or "", words, longest) for t in b.column(1).to_pylist()]
            wl = [[n for n, _ in f] for f in found]
            wt = [[position_tag(n, i - s) if n else "X" for i, (n, s) in enumerate(f)] for f in found]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(wl, pa.list_(pa.int32())), pa.array(wt, pa.list_(pa.string()))], names=[id_col, "wl", "wt"])

    return sents.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {sents.schema[id_col].dataType.simpleString()}, wl array<int>, wt array<string>")


def hits_by_join(sents: DataFrame, lexicon: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """id, ``s`` (start from 0), ``len`` of every substring that is a word; ids must be unique and not null."""
    longest = lexicon.agg(F.max("len")).first()[0] or 1
    n = F.length(text_col)
    pieces = sents.where(n > 0).select(id_col, text_col, F.explode(F.sequence(F.lit(0), n - 1)).alias("s"))
    pieces = pieces.select(id_col, text_col, "s", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), n - F.col("s")))).alias("len"))
    return pieces.select(id_col, "s", "len", F.substring(F.col(text_col), F.col("s") + 1, F.col("len")).alias("word")).join(lexicon.select("word"), "word", "left_semi")


def cover_by_join(sents: DataFrame, lexicon: DataFrame, id_col: str = "sent_id", text_col: str = "text") -> DataFrame:
    """The same by an equi-join of substrings with the lexicon: for lexicons too large to send."""
    n = F.length(text_col)
    over = hits_by_join(sents, lexicon, id_col, text_col).select(id_col, "s", "len", F.explode(F.sequence(F.col("s"), F.col("s") + F.col("len") - 1)).alias("i"))
    best = over.groupBy(id_col, "i").agg(F.max(F.struct("len", (-F.col("s")).alias("neg"))).alias("m")).select(id_col, "i", F.col("m.len").alias("len"), (F.col("i") + F.col("m.neg")).alias("k"))
    tag = F.when(F.col("len") == 1, "S").when(F.col("k") == F.col("len") - 1, "E").when(F.col("k") < 3, F.concat(F.lit("B"), (F.col("k") + 1).cast("string"))).otherwise("M")
    per = best.groupBy(id_col).agg(F.map_from_entries(F.collect_list(F.struct("i", F.struct("len", tag.alias("tag"))))).alias("m"))
    joined = sents.select(id_col, n.alias("n")).join(per, id_col, "left")
    places = F.when(F.col("n") > 0, F.sequence(F.lit(0), F.col("n") - 1)).otherwise(F.array().cast("array<int>"))
    return joined.select(id_col, F.transform(places, lambda i: F.coalesce(F.col("m")[i]["len"], F.lit(0))).alias("wl"), F.transform(places, lambda i: F.coalesce(F.col("m")[i]["tag"], F.lit("X"))).alias("wt"))


def match_words(text: str, words: frozenset[str], longest: int, backward: bool = False) -> list[str]:
    """Greedy longest lexicon words from one end; a character that starts none stands alone."""
    out, at = [], len(text) if backward else 0
    while (at > 0) if backward else (at < len(text)):
        for n in range(min(longest, at if backward else len(text) - at), 1, -1):
            piece = text[at - n : at] if backward else text[at : at + n]
            if piece in words:
                break
        else:
            n, piece = 1, text[at - 1] if backward else text[at]
        out.append(piece)
        at += -n if backward else n
    return out[::-1] if backward else out


def match_by_join(sents: DataFrame, lexicon: DataFrame, direction: str, id_col: str, text_col: str) -> DataFrame:
    """The same with the longest word at each place from an equi-join: for lexicons too large to send."""
    backward = direction == "backward"
    place = F.col("s") + F.col("len") if backward else F.col("s")
    best = hits_by_join(sents, lexicon, id_col, text_col).groupBy(id_col, place.alias("i")).agg(F.max("len").alias("len"))
    per = best.groupBy(id_col).agg(F.map_from_entries(F.collect_list(F.struct("i", "len"))).alias("__m"))
    text = F.coalesce(F.col(text_col), F.lit(""))
    n = F.length(text)
    steps = F.sequence(n, F.lit(1)) if backward else F.sequence(F.lit(0), n - 1)
    start = F.struct((n if backward else F.lit(0)).alias("at"), F.array().cast("array<string>").alias("words"))

    def step(done, i):
        size = F.coalesce(F.col("__m")[i], F.lit(1))
        first = i - size if backward else i
        word = F.array(F.substring(text, first + 1, size))
        words = F.concat(word, done["words"]) if backward else F.concat(done["words"], word)
        return F.when(done["at"] == i, F.struct((first if backward else i + size).alias("at"), words.alias("words"))).otherwise(done)

    found = F.when(n > 0, F.aggregate(steps, start, step)["words"]).otherwise(F.array().cast("array<string>"))
    return sents.select(id_col, text_col).join(per, id_col, "left").select(id_col, found.alias("words"))


def max_match(sents: DataFrame, lexicon: DataFrame, direction: str = "forward", id_col: str = "sent_id", text_col: str = "text") -> DataFrame:
    """id, ``words``: the lexicon-only segmenter."""
    words = entries(lexicon)
    if words is None:
        return match_by_join(sents, lexicon, direction, id_col, text_col)
    longest = max(map(len, words), default=1)

    def run(batches):
        for b in batches:
            found = [match_words(t or "", words, longest, direction == "backward") for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(found, pa.list_(pa.string()))], names=[id_col, "words"])

    return sents.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {sents.schema[id_col].dataType.simpleString()}, words array<string>")


def reconcile(lexicon: DataFrame, always_split: DataFrame) -> DataFrame:
    """Lexicon without the words that the corpus always splits (column ``word``)."""
    return lexicon.join(always_split.select("word"), "word", "left_anti")
