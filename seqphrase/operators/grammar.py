"""Grammar corpus: order lines verbalised as segmented, tagged and bracketed sentences.

Everything is a function of column values. The slots and frames below are text in the common
part of Spark's and DuckDB's SQL, so that one statement of the grammar serves the operator and
its oracle; ``div`` is the only word that differs.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from seqphrase.functions import codecs
from seqphrase.sources.tables import table


def pick(key: str, words: dict[str, str]) -> str:
    return f"CASE {key} " + " ".join(f"WHEN '{k}' THEN '{v}'" for k, v in words.items()) + " END"


def at(key: str, words: str) -> str:
    return "CASE " + key + " " + " ".join(f"WHEN {i} THEN '{w}'" for i, w in enumerate(words.split())) + " END"


def numeral(x: str) -> str:
    """Chinese numeral of 1 to 99."""
    digit = lambda d: f"substr('一二三四五六七八九', CAST({d} AS INT), 1)"
    tens, unit = f"(CAST({x} AS INT) div 10)", f"(CAST({x} AS INT) % 10)"
    return f"concat(CASE WHEN {tens} = 0 THEN '' WHEN {tens} = 1 THEN '十' ELSE concat({digit(tens)}, '十') END, CASE WHEN {unit} = 0 THEN '' ELSE {digit(unit)} END)"


# The word lists of the slots.
ADJECTIVES = {"blue": "藍色", "cold": "冰冷", "hot": "滾燙", "large": "大型", "new": "嶄新", "old": "老舊", "red": "紅色", "small": "小型"}
ADJECTIVE_TAGS = {"blue": "Na", "cold": "VH", "hot": "VH", "large": "A", "new": "VH", "old": "VH", "red": "Na", "small": "A"}
NOUNS = {"anvil": "鐵砧", "bolt": "螺栓", "gear": "齒輪", "gizmo": "小玩意", "plate": "鋼板", "ring": "墊圈", "rod": "拉桿", "widget": "零件"}
MEASURES = "個 件 箱 組"
VERBS = {"R": "退回", "A": "簽收", "N": "訂購"}
PRIORITIES = {"1-URGENT": "火速", "2-HIGH": "儘快", "3-MEDIUM": "照常", "4-NOT SPECIFIED": "隨時", "5-LOW": "慢慢"}
TRADES = {"AUTOMOBILE": "汽車", "BUILDING": "建築", "FURNITURE": "家具", "HOUSEHOLD": "家用", "MACHINERY": "機械"}
PLACES = {"AFRICA": "非洲", "AMERICA": "美洲", "ASIA": "亞洲", "EUROPE": "歐洲", "MIDDLE EAST": "中東"}
SURNAMES = "陳 林 黃 張 李 王 吳 劉 蔡 楊"
GIVEN_FIRST = "志 家 俊 建 文 淑 雅 美 怡 佳 宗 明 國 冠 宜 惠 秀 承 柏 育"
GIVEN_LAST = "豪 偉 宏 傑 翔 玲 芬 華 君 婷 霖 軒 德 賢 平 安 如 慧 芳 琪"
PATTERNS = ["半/Neqa 新/VH 半/Neqa 舊/VH", "一/Neu 進/VC 一/Neu 出/VC", "如/P 夢/Na 如/P 幻/VH", "看/VC 了/Di 看/VC 貨/Na", "乾/VH 乾/VH 淨/VH 淨/VH"]

SLOTS = {
    "adj": pick("split_part(p_name, ' ', 1)", ADJECTIVES),
    "adj_pos": pick("split_part(p_name, ' ', 1)", ADJECTIVE_TAGS),
    "noun": pick("split_part(p_name, ' ', 2)", NOUNS),
    "num": numeral("l_quantity"),
    "meas": at("p_size % 4", MEASURES),
    "verb": pick("l_returnflag", VERBS),
    "pri": pick("o_orderpriority", PRIORITIES),
    "trade": pick("c_mktsegment", TRADES),
    "place": pick("r_name", PLACES),
    "mon": f"concat({numeral('month(o_orderdate)')}, '月')",
    "person": f"concat({at('c_custkey % 10', SURNAMES)}, {at('(c_custkey div 10) % 20', GIVEN_FIRST)}, {at('(c_custkey div 200) % 20', GIVEN_LAST)})",
    "held": "(c_custkey + c_custkey div 10 + c_custkey div 200) % 10",
    "line": numeral("l_linenumber"),
    "sent_id": "concat(CAST(l_orderkey AS VARCHAR(20)), '-', CAST(l_linenumber AS VARCHAR(20)), '-', CAST(l_partkey AS VARCHAR(20)), '-', CAST(l_suppkey AS VARCHAR(20)), '-', CAST(CAST(l_quantity AS INT) AS VARCHAR(20)))",
    "split": "CASE WHEN l_orderkey % 10 = 0 THEN 'test' ELSE 'train' END",
    "frame": "CAST((l_orderkey * 7 + l_linenumber + l_partkey) % 8 AS INT)",
    "seeded": "(l_orderkey + l_partkey) % 50 = 0",
}


def items(*parts: str) -> str:
    """Concatenation of slot names (bare) and literal text (quoted)."""
    return "concat(" + ", ".join(parts) + ")"


PIECES = "CASE l_partkey % 5 " + " ".join(f"WHEN {i} THEN '{p}'" for i, p in enumerate(PATTERNS)) + " END"
WHOLE = "CASE l_partkey % 5 " + " ".join(f"WHEN {i} THEN '{''.join(x.split('/')[0] for x in p.split())}/VH'" for i, p in enumerate(PATTERNS)) + " END"
LONG4 = "l_suppkey % 3 = 0"
WORDS = [
    items("person", "'/Nb '", "verb", "'/VC 了/Di '", "num", "'/Neu '", "meas", "'/Nf '", "noun", "'/Na 。/PM'"),
    items("'在/P '", "mon", "'/Nd 裡/Ng ，/PM '", "person", "'/Nb '", "verb", "'/VC '", "adj", "'/'", "adj_pos", "' 的/DE '", "noun", "'/Na 。/PM'"),
    items("trade", "'/Na 業者/Na 非常/Dfa '", "pri", "'/D '", "verb", "'/VC '", "noun", "'/Na 。/PM'"),
    items("person", "'/Nb 說/VE 他/Nh 同意/VE 。/PM'"),
    items("noun", "'/Na 長/VH '", "num", "'/Neu 尺/Nf '", "line", f"CASE WHEN {LONG4} THEN '/Neu 寸/Nf 。/PM' ELSE '/Neu 。/PM' END"),
    items("person", "'/Nb '", "verb", "'/VC '", "num", "CASE l_linenumber % 3 WHEN 0 THEN '/Neu 餘/Neqb ' WHEN 1 THEN '/Neu ' ELSE '/Neu 大/VH ' END", "meas", "CASE l_linenumber % 3 WHEN 1 THEN '/Nf 半/Neqb ' ELSE '/Nf ' END", "noun", "'/Na 。/PM'"),
    items("'這/Nep '", "num", "'/Neu '", "meas", "'/Nf '", "noun", "CASE WHEN l_partkey % 2 = 0 THEN '/Na 就是/SHI' ELSE '/Na 就/D 是/SHI' END", "' 從/P '", "place", "'/Nc 來/VCL 的/DE 。/PM'"),
    items("person", "'/Nb '", "verb", "'/VC '", "noun", "'/Na ，/PM '", PIECES, "' 。/PM'"),
]
RAW = {
    1: items("'在/P '", "mon", "'/Nd 裡/Ng ，/PM '", "person", "'/Nb '", "verb", "'/VC '", "adj", "'的/'", "adj_pos", "' '", "noun", "'/Na 。/PM'"),
    2: items("trade", "'業者/Na 非常/Dfa '", "pri", "'/D '", "verb", "'/VC '", "noun", "'/Na 。/PM'"),
}
TOKENS = [
    items("person", "'/Nb '", "verb", "'/VC 了/Di '", "num", "meas", "'/DM '", "noun", "'/Na 。/PM'"),
    WORDS[1],
    WORDS[2],
    WORDS[3],
    items("noun", "'/Na 長/VH '", "num", "'尺'", f"CASE WHEN {LONG4} THEN '/DM ' ELSE '' END", "line", f"CASE WHEN {LONG4} THEN '寸/DM 。/PM' ELSE '/DM 。/PM' END"),
    items("person", "'/Nb '", "verb", "'/VC '", "num", "CASE l_linenumber % 3 WHEN 0 THEN '餘' WHEN 1 THEN '' ELSE '大' END", "meas", "CASE l_linenumber % 3 WHEN 1 THEN '半/DM ' ELSE '/DM ' END", "noun", "'/Na 。/PM'"),
    items("'這'", "num", "meas", "'/DM '", "noun", "CASE WHEN l_partkey % 2 = 0 THEN '/Na 就是/SHI' ELSE '/Na 就/D 是/SHI' END", "' 從/P '", "place", "'/Nc 來/VCL 的/DE 。/PM'"),
    items("person", "'/Nb '", "verb", "'/VC '", "noun", "'/Na ，/PM '", WHOLE, "' 。/PM'"),
]
FULL = [
    "'S:0:5 VP:1:5 NP:3:5'",
    "'S:0:9 PP:0:3 GP:1:3 VP:5:9 NP:6:9 XDE:6:8'",
    "'S:0:6 NP:0:2 ADVP:2:4 VP:4:6'",
    "'S:0:4 VP:1:4 S:2:4'",
    f"CASE WHEN {LONG4} THEN 'S:0:4 VP:1:4' ELSE 'S:0:3 VP:1:3' END",
    "'S:0:4 VP:1:4 NP:2:4'",
    "CASE WHEN l_partkey % 2 = 0 THEN 'S:0:7 NP:0:2 VP:2:7 PP:3:5' ELSE 'S:0:8 NP:0:2 VP:2:8 PP:4:6' END",
    "'S:0:3 VP:1:3'",
]
BASE = ["'NP:3:5'", "'GP:1:3 XDE:6:8'", "'NP:0:2 ADVP:2:4 VP:4:6'", "'S:2:4'", f"CASE WHEN {LONG4} THEN 'VP:1:4' ELSE 'VP:1:3' END", "'NP:2:4'", "CASE WHEN l_partkey % 2 = 0 THEN 'NP:0:2 PP:3:5' ELSE 'NP:0:2 PP:4:6' END", "'VP:1:3'"]


def by_frame(choices: list[str] | dict[int, str], rest: str | None = None) -> str:
    pairs = choices.items() if isinstance(choices, dict) else enumerate(choices)
    return "CASE frame " + " ".join(f"WHEN {i} THEN {c}" for i, c in pairs) + (f" ELSE {rest}" if rest else "") + " END"


DERIVED = {"words_str": by_frame(WORDS), "tokens_str": by_frame(TOKENS), "full_str": by_frame(FULL), "base_str": by_frame(BASE)}
RAW_STR = f"CASE WHEN seeded AND frame IN (1, 2) THEN {by_frame(RAW)} ELSE words_str END"
KEYS = ["sent_id", "split", "frame", "held", "seeded", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "c_custkey", "o_orderdate", "l_shipdate", "person"]


def duck(sql: str) -> str:
    return sql.replace(" div ", " // ")


#: CTEs that regenerate the corpus in DuckDB; the last one is ``g``.
G_SQL = duck(f"""gslots AS (SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, c_custkey, o_orderdate, l_shipdate, {", ".join(f"{e} AS {n}" for n, e in SLOTS.items())}
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
  JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
gwords AS (SELECT *, {", ".join(f"{e} AS {n}" for n, e in DERIVED.items())} FROM gslots),
graw AS (SELECT *, {RAW_STR} AS raw_str, regexp_replace(words_str, '/[A-Za-z]+ ?', '', 'g') AS plain FROM gwords),
g AS (SELECT *, CASE WHEN l_suppkey % 2 = 1 THEN translate(plain, '裡說', '裏説') ELSE plain END AS text FROM graw)""")


def grammar_corpus(spark: SparkSession, sf_dir: str, check_unique: bool = False, pick: Callable | None = None) -> DataFrame:
    """One sentence per order line: keys, ``text`` and the layers ``words_str``, ``raw_str``, ``tokens_str``, ``full_str``, ``base_str``.

    A star join: orders and order lines meet on the order key; the small tables are joined as
    Spark's size checks decide. Use ``layers`` for the layers as arrays. ``pick`` may choose or
    deal out order lines (with their ``sent_id`` and ``split``) before anything is verbalised.
    """
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_returnflag", "l_shipdate")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    place = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    buyers = table(spark, sf_dir, "customer").join(place, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "r_name")
    joined = li.join(table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_size"), F.col("l_partkey") == F.col("p_partkey")).join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(buyers, F.col("o_custkey") == F.col("c_custkey"))
    first = ["sent_id", "split"] if pick else []
    lines = pick(joined.select("*", *[F.expr(SLOTS[n]).alias(n) for n in first])) if pick else joined
    slots = lines.select("*", *[F.expr(e).alias(n) for n, e in SLOTS.items() if n not in first])
    worded = slots.select("*", *[F.expr(e).alias(n) for n, e in DERIVED.items()])
    plain = F.regexp_replace("words_str", r"/[A-Za-z]+ ?", "")
    text = F.when(F.col("l_suppkey") % 2 == 1, F.translate(plain, "裡說", "裏説")).otherwise(plain)
    out = worded.select(*KEYS, text.alias("text"), "words_str", F.expr(RAW_STR).alias("raw_str"), "tokens_str", "full_str", "base_str")
    if check_unique:
        twice = out.groupBy("sent_id").count().where("count > 1")
        if not twice.isEmpty():
            raise ValueError("sentence ids are not unique")
    return out


def layers(corpus: DataFrame) -> DataFrame:
    """The corpus with its layers as arrays: words, raw, tokens, full, base."""
    return corpus.select("sent_id", "split", "frame", "text", codecs.parse_tokens(F.col("words_str")).alias("words"), codecs.parse_tokens(F.col("raw_str")).alias("raw"), codecs.parse_tokens(F.col("tokens_str")).alias("tokens"), codecs.parse_spans(F.col("full_str")).alias("full"), codecs.parse_spans(F.col("base_str")).alias("base"))


def exploded(corpus: DataFrame, layer: str = "words_str") -> DataFrame:
    """sent_id, split, frame, i, form, pos: one row per token of a layer."""
    return corpus.select("sent_id", "split", "frame", F.posexplode_outer(F.split(layer, " ")).alias("i", "item")).select("sent_id", "split", "frame", "i", F.split_part("item", F.lit("/"), F.lit(1)).alias("form"), F.split_part("item", F.lit("/"), F.lit(2)).alias("pos"))


def system_entry() -> Column:
    """Whether a person's name is in the system lexicon."""
    return ~F.col("held").isin(0, 5)
