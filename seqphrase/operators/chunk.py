"""Phrase chunks by rule, and views of chunked sentences."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from seqphrase.functions import codecs

#: One letter per kind of tag; longer names first decide.
LETTERS = [("DM", "m"), ("DE", "e"), ("SHI", "s"), ("PM", "x"), ("Ng", "g"), ("Nf", "f"), ("Ne", "q"), ("N", "n"), ("V", "v"), ("A", "a"), ("P", "p"), ("D", "d"), ("C", "c")]
#: Runs of letters that form a phrase, tried in this order: pattern, then begin and inside letters.
RULES = [("ng", "GH"), ("[anv]e", "XY"), ("pn", "PQ"), ("mn", "AB"), ("nn", "AB"), ("dd", "CE"), ("vmm", "VWW"), ("vm", "VW"), ("vn", "VW")]
BEGIN = {"G": "GP", "X": "XDE", "P": "PP", "A": "NP", "C": "ADVP", "V": "VP"}
INSIDE = {"H": "GP", "Y": "XDE", "Q": "PP", "B": "NP", "E": "ADVP", "W": "VP"}


def letter(pos: Column) -> Column:
    out = F.lit("o")
    for prefix, code in reversed(LETTERS):
        out = F.when(pos.startswith(prefix), code).otherwise(out)
    return out


def chunk_letters(pos: Column) -> Column:
    """Letters of an array of tags after all rules."""
    text = F.array_join(F.transform(pos, letter), "")
    for pattern, marks in RULES:
        text = F.regexp_replace(text, pattern, marks)
    return text


def regex_chunker(pos: Column) -> Column:
    """Phrase spans of an array of tags, by rule alone."""
    tag = lambda x: F.when(x.isin(*BEGIN), F.concat(F.lit("B-"), F.element_at(F.create_map(*[F.lit(v) for kv in BEGIN.items() for v in kv]), x))).when(x.isin(*INSIDE), F.concat(F.lit("I-"), F.element_at(F.create_map(*[F.lit(v) for kv in INSIDE.items() for v in kv]), x))).otherwise("O")
    return codecs.iob_to_spans(F.transform(F.filter(F.split(chunk_letters(pos), ""), lambda x: x != ""), tag))


def _letter_sql() -> str:
    return "CASE " + " ".join(f"WHEN starts_with(pos, '{p}') THEN '{c}'" for p, c in LETTERS) + " ELSE 'o' END"


def _rules_sql(text: str) -> str:
    for pattern, marks in RULES:
        text = f"regexp_replace({text}, '{pattern}', '{marks}', 'g')"
    return text


#: CTEs ``rc`` (letters) and ``pred`` (sent_id, frame, type, s, e) over ``g4`` (tokens after compounds).
CHUNK_SQL = f"""rc AS (SELECT sent_id, frame, split, {_rules_sql(f"string_agg({_letter_sql()}, '' ORDER BY i)")} AS r FROM g4 GROUP BY sent_id, frame, split),
pl AS (SELECT sent_id, frame, split, r, unnest(range(length(r))) AS s FROM rc),
pred AS (SELECT sent_id, frame, split, CASE substr(r, s + 1, 1) {" ".join(f"WHEN '{k}' THEN '{v}'" for k, v in BEGIN.items())} END AS type, s,
  s + 1 + length(regexp_extract(substr(r, s + 2), '^[{"".join(INSIDE)}]*')) AS e FROM pl WHERE substr(r, s + 1, 1) IN ({", ".join(f"'{k}'" for k in BEGIN)}))"""


def render_brackets(tokens: Column, spans: Column) -> Column:
    """Text view: <TYPE>form(POS) ...</TYPE>; merged tokens show their parts in square brackets."""

    def show(t, i):
        inner = F.array_join(F.transform(t["parts"], lambda p: F.concat(p["form"], F.lit("["), p["pos"], F.lit("]"))), "")
        form = F.when(F.size(t["parts"]) > 0, inner).otherwise(t["form"])
        opens = F.array_join(F.transform(F.filter(spans, lambda s: s["start"] == i), lambda s: F.concat(F.lit("<"), s["type"], F.lit(">"))), "")
        shuts = F.array_join(F.transform(F.filter(spans, lambda s: s["end"] == i + 1), lambda s: F.concat(F.lit("</"), s["type"], F.lit(">"))), "")
        return F.concat(opens, form, F.lit("("), t["pos"], F.lit(")"), shuts)

    return F.array_join(F.transform(tokens, show), " ")
