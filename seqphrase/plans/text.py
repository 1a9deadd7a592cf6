"""Queries on sources, normalisation, characters, tokens, lexicons and codecs."""

from __future__ import annotations

from pyspark.sql import functions as F

from seqphrase.crf import templates
from seqphrase.functions import chars, codecs
from seqphrase.operators import grammar, lexicon, surface
from seqphrase.operators.grammar import G_SQL
from seqphrase.operators.surface import T_SQL
from seqphrase.registry import query
from seqphrase.sources import tables
from seqphrase.sources.tables import table


@query("SELECT lang, source, count(*) AS docs, sum(length(text))::BIGINT AS chars FROM documents GROUP BY ALL")
def scan_documents(spark, sf_dir):
    return table(spark, sf_dir, "documents").groupBy("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.length("text")).alias("chars"))


@query("SELECT role, count(*) AS n, sum(length(text))::BIGINT AS chars FROM conversations GROUP BY role")
def scan_jsonl(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations")
    path = tables.scratch(spark, "jsonl")
    tables.write_jsonl(turns, path)
    back = tables.read_jsonl(spark, path, "conv_id bigint, turn bigint, role string, text string")
    return back.groupBy("role").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("text")).alias("chars"))


@query("SELECT lang, count(*) AS docs, sum(length(text))::BIGINT AS chars FROM documents GROUP BY lang")
def sink_roundtrip(spark, sf_dir):
    path = tables.scratch(spark, "by-lang")
    tables.write_partitioned(table(spark, sf_dir, "documents"), path, "lang")
    return spark.read.parquet(path).groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.length("text")).alias("chars"))


@query("SELECT doc_id, length(text) AS n_chars FROM documents WHERE lang = 'de'")
def filter_lang(spark, sf_dir):
    return table(spark, sf_dir, "documents").where(F.col("lang") == "de").select("doc_id", F.length("text").cast("bigint").alias("n_chars"))


@query(f"WITH {T_SQL} SELECT doc_id, length(text) AS n_chars, len(words)::BIGINT AS n_tokens FROM t JOIN documents USING (doc_id)")
def project_chars(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return docs.select("doc_id", F.size(chars.characters(F.col("text"))).cast("bigint").alias("n_chars"), F.size(chars.tokens(F.col("text"))).cast("bigint").alias("n_tokens"))


@query(f"WITH {G_SQL} SELECT sent_id, plain AS text FROM g")
def normalize_variants(spark, sf_dir):
    return grammar.grammar_corpus(spark, sf_dir).select("sent_id", chars.fold_variants(F.col("text")).alias("text"))


@query("""SELECT 'documents' AS src, doc_id AS id, nfc_normalize(text) <> text AS changed FROM documents
UNION ALL SELECT 'conversations', conv_id * 1000 + turn, nfc_normalize(text) <> text FROM conversations""")
def nfc_text(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select(F.lit("documents").alias("src"), F.col("doc_id").alias("id"), "text")
    turns = table(spark, sf_dir, "conversations").select(F.lit("conversations").alias("src"), (F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "text")
    done = chars.normalize_text(docs.unionByName(turns), "text", variants={}, out="nfc")
    return done.select("src", "id", (F.col("nfc") != F.col("text")).alias("changed"))


@query("SELECT doc_id, len(regexp_extract_all(text, '[\\x{10000}-\\x{10FFFF}]'))::BIGINT AS astral, length(regexp_replace(text, '[\\x{10000}-\\x{10FFFF}]', '□', 'g')) AS n_chars FROM documents")
def bmp_gate(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return docs.select("doc_id", F.regexp_count("text", F.lit(r"[\x{10000}-\x{10FFFF}]")).cast("bigint").alias("astral"), F.length(chars.bmp_only(F.col("text"))).cast("bigint").alias("n_chars"))


@query(f"""WITH p AS (SELECT doc_id, unnest(x) AS piece, unnest(range(len(x))) AS s FROM (SELECT doc_id, regexp_extract_all(text, '{surface.SENTENCE}') AS x FROM documents)),
q AS (SELECT doc_id, s, len(regexp_extract_all(piece, '{chars.TOKEN}')) AS n FROM p),
r AS (SELECT doc_id, s, n, unnest(range(0, (n - 1) // 512 + 1)) AS k FROM q WHERE n > 0)
SELECT doc_id, s * 1000000 + k AS sent_no, least(512, n - 512 * k)::BIGINT AS n_tokens FROM r""")
def sentence_split(spark, sf_dir):
    pieces = surface.split_sentences(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return pieces.select("doc_id", F.col("sent_no").cast("bigint").alias("sent_no"), F.size("words").cast("bigint").alias("n_tokens"))


@query(f"""WITH {G_SQL}, c AS (SELECT 'g' AS src, unnest(string_split(text, '')) AS ch FROM g UNION ALL SELECT 'documents', unnest(string_split(text, '')) FROM documents)
SELECT src, ch, regexp_matches(ch, '^\\p{{Nd}}$') AS digit, regexp_matches(ch, '^\\p{{P}}$') AS punct, count(*) AS cnt FROM c WHERE ch <> '' GROUP BY ALL""")
def char_attrs(spark, sf_dir):
    g = grammar.grammar_corpus(spark, sf_dir).select(F.lit("g").alias("src"), F.explode(chars.characters(F.col("text"))).alias("ch"))
    docs = table(spark, sf_dir, "documents").select(F.lit("documents").alias("src"), F.explode(chars.characters(F.col("text"))).alias("ch"))
    counted = g.unionByName(docs).groupBy("src", "ch").agg(F.count(F.lit(1)).alias("cnt"))
    return counted.select("src", "ch", chars.is_digit(F.col("ch")).alias("digit"), chars.is_punct(F.col("ch")).alias("punct"), "cnt")


_RADICALS = ", ".join(f"({i}, {s})" for i, s in enumerate(chars.radical_starts(), 1))


@query(f"""WITH {G_SQL}, r AS (SELECT radical, first, coalesce(lead(first) OVER (ORDER BY radical), 40960) AS stop FROM (VALUES {_RADICALS}) v(radical, first)),
c AS (SELECT sent_id, unnest(range(1, length(plain) + 1)) AS i, unnest(string_split(plain, '')) AS ch FROM g),
d AS (SELECT c.*, coalesce(radical, 0) AS radical FROM c LEFT JOIN r ON ord(ch) >= first AND ord(ch) < stop),
e AS (SELECT *, radical > 0 AND radical = coalesce(lag(radical) OVER (PARTITION BY sent_id ORDER BY i), -1) AS same FROM d)
SELECT ch, radical::INTEGER AS radical, same AS same_as_previous, count(*) AS cnt FROM e GROUP BY ALL""")
def radical_range(spark, sf_dir):
    """Radicals by a range join with the 214 radical starts; the flag within the row, without a shuffle."""
    g = grammar.grammar_corpus(spark, sf_dir).select(chars.characters(F.col("words_str").substr(F.lit(1), F.lit(0))).alias("none"), chars.fold_variants(F.col("text")).alias("text"))
    distinct = g.select(F.explode(chars.characters(F.col("text"))).alias("ch")).distinct().withColumn("point", F.ascii("ch"))
    starts = chars.radical_starts()
    ranges = spark.createDataFrame([(i, s, e) for i, (s, e) in enumerate(zip(starts, [*starts[1:], 0xA000]), 1)], "radical int, first int, stop int")
    known = distinct.join(F.broadcast(ranges), (F.col("point") >= F.col("first")) & (F.col("point") < F.col("stop"))).select("ch", "radical")  # 214 rows
    table_of = F.map_from_entries(F.collect_list(F.struct("ch", "radical")))
    by_char = known.agg(table_of.alias("radicals"))  # one row a distinct character
    listed = g.crossJoin(F.broadcast(by_char)).select(F.transform(chars.characters(F.col("text")), lambda c: F.struct(c.alias("ch"), F.coalesce(F.col("radicals")[c], F.lit(0)).alias("radical"))).alias("cs"))
    flagged = listed.select(F.explode(F.arrays_zip(F.col("cs.ch").alias("ch"), F.col("cs.radical").alias("radical"), chars.same_radical(F.col("cs.radical")).alias("same_as_previous"))).alias("x"))
    return flagged.select("x.*").groupBy("ch", "radical", "same_as_previous").agg(F.count(F.lit(1)).alias("cnt"))


@query(f"WITH {T_SQL} SELECT doc_id, len(words)::BIGINT AS n_tokens, md5(array_to_string(words, ' ')) AS words_md5 FROM t")
def tokenize(spark, sf_dir):
    return surface.surface_corpus(spark, sf_dir).select("doc_id", F.size("words").cast("bigint").alias("n_tokens"), F.md5(F.array_join("words", " ")).alias("words_md5"))


@query(f"WITH {T_SQL} SELECT lang, w AS w1, count(*) AS cnt FROM w GROUP BY ALL")
def word_freq(spark, sf_dir):
    return surface.ngram_counts(surface.surface_corpus(spark, sf_dir), 1, ["lang"])


@query(f"WITH {T_SQL} SELECT lang, w AS w1, w_next AS w2, count(*) AS cnt FROM w2 WHERE w_next IS NOT NULL GROUP BY ALL")
def bigram_freq(spark, sf_dir):
    return surface.ngram_counts(surface.surface_corpus(spark, sf_dir), 2, ["lang"])


@query(f"WITH {T_SQL} SELECT word, cnt, (row_number() OVER (ORDER BY cnt DESC, word))::INTEGER AS rank FROM (SELECT w AS word, count(*) AS cnt FROM w GROUP BY w) ORDER BY cnt DESC, word LIMIT 1000")
def lexicon_topk(spark, sf_dir):
    top = surface.ngram_counts(surface.surface_corpus(spark, sf_dir), 1).withColumnRenamed("w1", "word").orderBy(F.desc("cnt"), "word").limit(1000)
    return surface.ranked(top, [], [F.desc("cnt"), "word"])


@query(f"WITH {T_SQL} SELECT lang, split, count(*) AS docs, sum(len(words))::BIGINT AS words FROM t GROUP BY ALL")
def split_counts(spark, sf_dir):
    return surface.surface_corpus(spark, sf_dir).groupBy("lang", "split").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.size("words")).alias("words"))


#: CTEs of the grammar corpus' tokens and its lexicons.
GTOK_SQL = f"""{G_SQL},
gt AS (SELECT sent_id, split, frame, i, split_part(item, '/', 1) AS form, split_part(item, '/', 2) AS pos FROM (SELECT sent_id, split, frame, unnest(x) AS item, unnest(range(len(x))) AS i FROM (SELECT *, string_split(words_str, ' ') AS x FROM g))),
names AS (SELECT DISTINCT person, held FROM g WHERE held IN (0, 5)),
lex AS (SELECT form AS word, list_sort(list(DISTINCT pos)) AS pos, count(*) AS cnt FROM gt WHERE split = 'train' AND form NOT IN (SELECT person FROM names) GROUP BY form)"""


@query(f"""WITH {GTOK_SQL}, u AS (SELECT DISTINCT person AS word FROM names WHERE held = 0),
b AS (SELECT word, unnest(pos) AS p, 'system' AS origin FROM lex UNION ALL SELECT word, 'Nb', 'user' FROM u)
SELECT word, length(word)::INTEGER AS len, array_to_string(list_sort(list(DISTINCT p)), '_') AS pos, max(origin) AS origin FROM b GROUP BY word""")
def lexicon_user(spark, sf_dir):
    g = grammar.grammar_corpus(spark, sf_dir)
    return lexicon.with_user_lexicon(lexicon.system_lexicon(g), lexicon.user_lexicon(g)).withColumn("pos", F.array_join("pos", "_"))


@query(f"""WITH {T_SQL}, l AS (SELECT DISTINCT lang, w FROM w)
SELECT 'de&en' AS op, count(*) AS n FROM (SELECT w FROM l WHERE lang = 'de' INTERSECT SELECT w FROM l WHERE lang = 'en')
UNION ALL SELECT 'fr-es', count(*) FROM (SELECT w FROM l WHERE lang = 'fr' EXCEPT SELECT w FROM l WHERE lang = 'es')
UNION ALL SELECT 'fr|es', count(*) FROM (SELECT w FROM l WHERE lang = 'fr' UNION SELECT w FROM l WHERE lang = 'es')""")
def lexicon_setops(spark, sf_dir):
    words = surface.surface_corpus(spark, sf_dir).select("lang", F.explode("words").alias("w")).distinct()
    of = {x: words.where(F.col("lang") == x).select("w") for x in ("de", "en", "fr", "es")}
    count = lambda name, df: df.agg(F.lit(name).alias("op"), F.count(F.lit(1)).alias("n"))
    return count("de&en", of["de"].intersect(of["en"])).unionByName(count("fr-es", of["fr"].exceptAll(of["es"]))).unionByName(count("fr|es", of["fr"].union(of["es"]).distinct()))


@query(f"WITH {GTOK_SQL} SELECT sent_id, i::INTEGER AS i, form, coalesce(array_to_string(lex.pos, '_'), 'X') AS lpos FROM gt LEFT JOIN lex ON form = word")
def lexicon_pos(spark, sf_dir):
    g = grammar.grammar_corpus(spark, sf_dir)
    return lexicon.lexicon_pos(grammar.exploded(g), lexicon.system_lexicon(g)).select("sent_id", "i", "form", "lpos")


@query(f"""WITH {GTOK_SQL} SELECT lpos, fc, lc, split, count(*) AS cnt FROM (
SELECT split, coalesce(array_to_string(lex.pos, '_'), 'X') AS lpos, CASE WHEN word IS NULL THEN left(form, 1) ELSE 'X' END AS fc, CASE WHEN word IS NULL THEN right(form, 1) ELSE 'X' END AS lc FROM gt LEFT JOIN lex ON form = word) GROUP BY ALL""")
def oov_edges(spark, sf_dir):
    g = grammar.grammar_corpus(spark, sf_dir)
    return lexicon.lexicon_pos(grammar.exploded(g), lexicon.system_lexicon(g)).groupBy("lpos", "fc", "lc", "split").agg(F.count(F.lit(1)).alias("cnt"))


@query(f"WITH {T_SQL} SELECT w AS word, count(*) AS cnt FROM w WHERE split = 'test' AND w NOT IN (SELECT w FROM w WHERE split = 'train') GROUP BY w")
def oov_words(spark, sf_dir):
    words = surface.surface_corpus(spark, sf_dir).select("split", F.explode("words").alias("word"))
    known = words.where("split = 'train'").select("word").distinct()
    return words.where("split = 'test'").join(known, "word", "left_anti").groupBy("word").agg(F.count(F.lit(1)).alias("cnt"))


_COVER_SQL = f"""{GTOK_SQL}, sub AS (SELECT sent_id, frame, s, s + n AS e, n FROM (SELECT sent_id, frame, plain, unnest(range(length(plain))) AS s FROM g), range(1, 9) r(n) WHERE s + n <= length(plain) AND substr(plain, s + 1, n) IN (SELECT word FROM lex)),
hit AS (SELECT sent_id, i, n, s, row_number() OVER (PARTITION BY sent_id, i ORDER BY n DESC, s) AS k FROM (SELECT sent_id, n, s, unnest(range(s, e)) AS i FROM sub)),
cov AS (SELECT p.sent_id, p.frame, p.i, coalesce(n, 0) AS wl, CASE WHEN n IS NULL THEN 'X' WHEN n = 1 THEN 'S' WHEN p.i - s = n - 1 THEN 'E' WHEN p.i - s < 3 THEN 'B' || (p.i - s + 1) ELSE 'M' END AS wt
  FROM (SELECT sent_id, frame, unnest(range(length(plain))) AS i FROM g) p LEFT JOIN hit h ON p.sent_id = h.sent_id AND p.i = h.i AND k = 1)"""


@query(f"WITH {_COVER_SQL} SELECT sent_id, string_agg(wl || wt, ' ' ORDER BY i) AS cover FROM cov GROUP BY sent_id")
def cover_longest(spark, sf_dir):
    g = grammar.grammar_corpus(spark, sf_dir)
    sents = g.select("sent_id", chars.fold_variants(F.col("text")).alias("text"))
    found = lexicon.cover_longest(sents, lexicon.system_lexicon(g))
    return found.select("sent_id", F.array_join(F.zip_with("wl", "wt", lambda a, b: F.concat(a.cast("string"), b)), " ").alias("cover"))


def _match_sql(backward: bool) -> str:
    piece = "substr(rest, length(rest) - n + 1, n)" if backward else "substr(rest, 1, n)"
    left = "substr(rest, 1, length(rest) - length(hit))" if backward else "substr(rest, length(hit) + 1)"
    put = "concat(hit, CASE WHEN words = '' THEN '' ELSE ' ' END, words)" if backward else "concat(words, CASE WHEN words = '' THEN '' ELSE ' ' END, hit)"
    return f"""WITH RECURSIVE {GTOK_SQL}, texts AS (SELECT DISTINCT plain FROM g), words AS MATERIALIZED (SELECT word FROM lex),
step AS (SELECT plain, plain AS rest, '' AS words FROM texts UNION ALL
  SELECT plain, {left} AS rest, {put} AS words FROM (SELECT plain, rest, words, arg_max(p, n) AS hit FROM (
    SELECT plain, rest, words, n, {piece} AS p FROM step, range(1, 9) r(n) WHERE n <= length(rest)) WHERE n = 1 OR p IN (SELECT word FROM words) GROUP BY plain, rest, words))
SELECT sent_id, step.words AS words FROM g JOIN step USING (plain) WHERE rest = ''"""


def _matched(spark, sf_dir, direction):
    g = grammar.grammar_corpus(spark, sf_dir)
    sents = g.select("sent_id", chars.fold_variants(F.col("text")).alias("text"))
    return lexicon.max_match(sents, lexicon.system_lexicon(g), direction).select("sent_id", F.array_join("words", " ").alias("words"))


@query(_match_sql(False))
def max_match_fwd(spark, sf_dir):
    return _matched(spark, sf_dir, "forward")


@query(_match_sql(True))
def max_match_bwd(spark, sf_dir):
    return _matched(spark, sf_dir, "backward")


_SIX = "CASE length(w) WHEN 1 THEN 'S' WHEN 2 THEN 'B1 E' WHEN 3 THEN 'B1 B2 E' ELSE 'B1 B2 B3 ' || repeat('M ', length(w) - 4) || 'E' END"
_FOUR = "CASE length(w) WHEN 1 THEN 'S' ELSE 'B ' || repeat('M ', length(w) - 2) || 'E' END"


@query(f"""WITH {T_SQL}, {GTOK_SQL} SELECT 'documents' AS src, CAST(doc_id AS VARCHAR) AS id, md5(string_agg({_SIX}, ' ' ORDER BY i)) AS tags FROM w GROUP BY doc_id
UNION ALL SELECT 'g', sent_id, md5(string_agg({_SIX.replace('(w)', '(form)')}, ' ' ORDER BY i)) FROM gt GROUP BY sent_id""")
def encode6(spark, sf_dir):
    docs = surface.surface_corpus(spark, sf_dir).where(F.size("words") > 0).select(F.lit("documents").alias("src"), F.col("doc_id").cast("string").alias("id"), "words")
    g = grammar.layers(grammar.grammar_corpus(spark, sf_dir)).select(F.lit("g").alias("src"), F.col("sent_id").alias("id"), F.col("words.form").alias("words"))
    return docs.unionByName(g).select("src", "id", F.md5(F.array_join(codecs.encode_tags(F.col("words")), " ")).alias("tags"))


@query(f"WITH {T_SQL} SELECT doc_id, md5(string_agg({_FOUR}, ' ' ORDER BY i)) AS tags FROM w GROUP BY doc_id")
def encode4(spark, sf_dir):
    docs = surface.surface_corpus(spark, sf_dir).where(F.size("words") > 0)
    return docs.select("doc_id", F.md5(F.array_join(codecs.encode_tags(F.col("words"), "four"), " ")).alias("tags"))


@query(f"WITH {GTOK_SQL} SELECT sent_id, string_agg(form, ' ' ORDER BY i) AS words FROM gt GROUP BY sent_id")
def decode6(spark, sf_dir):
    """Encoded and decoded again from characters and tags alone."""
    g = grammar.layers(grammar.grammar_corpus(spark, sf_dir)).select("sent_id", F.col("words.form").alias("w"))
    tagged = g.select("sent_id", chars.characters(F.array_join("w", "")).alias("c"), codecs.encode_tags(F.col("w")).alias("t"))
    return tagged.select("sent_id", F.array_join(codecs.decode_tags(F.col("c"), F.col("t")), " ").alias("words"))


def _features(spark, sf_dir, kind, part):
    from seqphrase.plans.models import chunk_items, segment_items, tag_items

    items = {"segment": segment_items, "tag": tag_items, "chunk": chunk_items}[kind](spark, sf_dir)
    return templates.feature_counts(items, "items", part)


_TAG_ROWS = f"""WITH {GTOK_SQL} {{}}"""


@query(f"""WITH {_COVER_SQL}, r AS (SELECT radical, first, coalesce(lead(first) OVER (ORDER BY radical), 40960) AS stop FROM (VALUES {_RADICALS}) v(radical, first)),
chs AS (SELECT sent_id, unnest(range(length(plain))) AS i, unnest(string_split(plain, '')) AS c FROM g),
cr AS (SELECT chs.*, coalesce(radical, 0) AS rad FROM chs LEFT JOIN r ON ord(c) >= first AND ord(c) < stop),
rows AS (SELECT cr.sent_id, cr.i, c, CAST(rad AS VARCHAR) AS b, CASE WHEN rad > 0 AND rad = coalesce(lag(rad) OVER (PARTITION BY cr.sent_id ORDER BY cr.i), -1) THEN '1' ELSE '0' END AS sb,
  CAST(wl AS VARCHAR) AS wl, wt, CASE WHEN regexp_matches(c, '^[\\p{{Nd}}{chars.NUMERALS}]$') THEN '1' ELSE '0' END AS d, CASE WHEN regexp_matches(c, '^\\p{{P}}$') THEN '1' ELSE '0' END AS pm FROM cr JOIN cov ON cr.sent_id = cov.sent_id AND cr.i = cov.i)
{templates.counts_sql('rows', templates.SEGMENT)}""")
def seg_features(spark, sf_dir):
    return _features(spark, sf_dir, "segment", templates.SEGMENT)


@query(f"""WITH {GTOK_SQL}, rows AS (SELECT sent_id, i, coalesce(array_to_string(lex.pos, '_'), 'X') AS lpos, CASE WHEN regexp_matches(form, '^\\p{{P}}') THEN left(form, 1) ELSE 'X' END AS pm, CAST(length(form) AS VARCHAR) AS wl,
  CASE WHEN word IS NULL THEN left(form, 1) ELSE 'X' END AS fc, CASE WHEN word IS NULL THEN right(form, 1) ELSE 'X' END AS lc FROM gt LEFT JOIN lex ON form = word)
{templates.counts_sql('rows', templates.TAG)}""")
def pos_features(spark, sf_dir):
    return _features(spark, sf_dir, "tag", templates.TAG)


_COARSE = "CASE WHEN pos IN ('DE', 'SHI', 'FW', 'PM', 'DM') THEN pos ELSE left(pos, 1) END"
#: CTE of the tokens after compound construction.
GTOK4_SQL = f"""{G_SQL},
g4 AS (SELECT sent_id, split, frame, i, split_part(item, '/', 1) AS form, split_part(item, '/', 2) AS pos FROM (SELECT sent_id, split, frame, unnest(x) AS item, unnest(range(len(x))) AS i FROM (SELECT *, string_split(tokens_str, ' ') AS x FROM g)))"""


@query(f"""WITH {GTOK4_SQL}, rows AS (SELECT sent_id, i, pos, {_COARSE} AS sp, CAST(length(form) AS VARCHAR) AS lw, left(form, 1) AS fc, right(form, 1) AS ec,
  CASE WHEN form = coalesce(lag(form) OVER s, '') THEN '1' ELSE '0' END AS sw1, CASE WHEN form = coalesce(lag(form, 2) OVER s, '') THEN '1' ELSE '0' END AS sw2 FROM g4 WINDOW s AS (PARTITION BY sent_id ORDER BY i))
{templates.counts_sql('rows', templates.CHUNK)}""")
def chunk_features(spark, sf_dir):
    return _features(spark, sf_dir, "chunk", templates.CHUNK)
