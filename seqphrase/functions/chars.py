"""Normalisation and character attributes as columns; only composition to NFC needs Python, and only for rows that may change."""

from __future__ import annotations

import unicodedata
from bisect import bisect_right
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import StringType

# Glyph variants and the form used in the lexicon, in pairs.
VARIANT_PAIRS = "裏裡 説說 爲為 羣群 牀床 峯峰 衆眾 線綫 啓啟 汚污 戸戶 强強 鶏雞 録錄 緑綠 産產 絶絕 税稅 脱脫 悦悅 鋭銳 閲閱 敎教 靑青 淸清 郞郎 黒黑 歩步 内內 冊册 尙尚 巻卷 徳德 恵惠 戻戾 毎每 溫温 真眞 硏研 祿禄 竝並 頽頹 髙高"
VARIANTS = {p[0]: p[1] for p in VARIANT_PAIRS.split() if p[0] != p[1]}
PLACEHOLDER = "□"
TOKEN = r"[\p{L}]+|[0-9]+|[^\p{L}0-9\s]"


@lru_cache(maxsize=1)
def unstable() -> str:
    """Pattern of every code point that NFC may change: by itself, by its combining class, or as the second of a composition."""
    second = set()
    for c in range(0x80, 0x30000):
        parts = unicodedata.decomposition(chr(c)).split()
        if len(parts) == 2 and not parts[0].startswith("<"):
            second.add(int(parts[1], 16))
    jamo = [*range(0x1161, 0x1176), *range(0x11A8, 0x11C3)]  # composed by rule
    seen = sorted({c for c in range(0x80, 0x30000) if not 0xD800 <= c < 0xE000 and (unicodedata.combining(chr(c)) or unicodedata.normalize("NFC", chr(c)) != chr(c))} | second | set(jamo))
    runs: list[list[int]] = []
    for c in seen:
        if runs and c == runs[-1][1] + 1:
            runs[-1][1] = c
        else:
            runs.append([c, c])
    # The last planes hold nothing but tags and private use today; combining marks there are taken by property.
    return "[" + "".join(f"\\x{{{a:X}}}-\\x{{{b:X}}}" for a, b in runs) + r"\p{M}]"


@pandas_udf(StringType())
def _nfc(text: pd.Series) -> pd.Series:
    return text.map(lambda t: None if t is None else unicodedata.normalize("NFC", t))


def fold_variants(col: Column, variants: dict[str, str] | None = None) -> Column:
    """One-to-one variants by ``translate``, longer ones by replacement."""
    variants = VARIANTS if variants is None else variants
    single = {k: v for k, v in variants.items() if len(k) == 1 and len(v) == 1}
    out = F.translate(col, "".join(single), "".join(single.values()))
    for k, v in variants.items():
        if k not in single:
            out = F.replace(out, F.lit(k), F.lit(v))
    return out


def normalize_text(df: DataFrame, col: str, variants: dict[str, str] | None = None, out: str | None = None) -> DataFrame:
    """NFC and variant folding. Rows without suspicious characters never reach Python; null stays null."""
    out = out or col
    suspect = F.col(col).rlike(unstable())
    # The gate empties clean rows before the Arrow call, so that their text is not sent.
    composed = df.withColumn("__gated", F.when(suspect, F.col(col))).withColumn("__nfc", _nfc("__gated"))
    return composed.withColumn(out, fold_variants(F.coalesce("__nfc", F.col(col)), variants)).drop("__gated", "__nfc")


def bmp_only(col: Column) -> Column:
    """Code points beyond plane 0 become a placeholder."""
    return F.regexp_replace(col, r"[\x{10000}-\x{10FFFF}]", PLACEHOLDER)


def characters(col: Column) -> Column:
    """Array of code points."""
    return F.filter(F.split(col, ""), lambda c: c != "")


def tokens(col: Column) -> Column:
    """Words, numbers and single marks of space-separated text."""
    return F.regexp_extract_all(col, F.lit(TOKEN), F.lit(0))


def sentences(col: Column) -> Column:
    """Pieces that end with . ! ? or a line break."""
    return F.filter(F.split(col, r"(?<=[.!?])|\n"), lambda s: F.trim(s) != "")


@lru_cache(maxsize=1)
def radical_starts() -> tuple[int, ...]:
    """First ideograph of each of the 214 radicals: the block is in radical order."""
    return tuple(ord(unicodedata.normalize("NFKC", chr(c))) for c in range(0x2F00, 0x2FD6))


def radical_id(ch: Column) -> Column:
    """Rank of the last radical start at or below the character; 0 outside the ideographs."""
    starts = F.array(*[F.lit(s) for s in radical_starts()])
    point = F.ascii(F.substring(ch, 1, 1))
    return F.when((point >= 0x4E00) & (point <= 0x9FFF), F.size(F.filter(starts, lambda s: s <= point))).otherwise(0)


def radicals(text: str) -> list[int]:
    """The same ranks by binary search, for passes that are in Python anyway."""
    starts = radical_starts()
    return [bisect_right(starts, ord(c)) if 0x4E00 <= ord(c) <= 0x9FFF else 0 for c in text]


def same_radical(radicals: Column) -> Column:
    """Whether each radical equals the one before (first: false)."""
    before = F.concat(F.array(F.lit(-1)), F.slice(radicals, 1, F.greatest(F.size(radicals) - 1, F.lit(0))))
    return F.zip_with(radicals, before, lambda a, b: (a == b) & (a > 0))


NUMERALS = "〇零一二三四五六七八九十百千萬億"


def is_digit(ch: Column, numerals: bool = False) -> Column:
    return ch.rlike(r"^[\p{Nd}" + (NUMERALS if numerals else "") + "]$")


def is_punct(ch: Column) -> Column:
    return ch.rlike(r"^\p{P}$")
