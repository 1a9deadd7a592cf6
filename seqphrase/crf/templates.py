"""Feature templates: a name and the (field, offset) pairs whose values are joined.

The same list drives the array form (features of a sentence in one row, no shuffle), the window
form and the generated SQL.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Template = tuple[str, list[tuple[str, int]]]


def unigrams(field: str, offsets) -> list[Template]:
    return [(f"{field}[{o}]", [(field, o)]) for o in offsets]


def joined(*pairs: tuple[str, int]) -> Template:
    return ("|".join(f"{f}[{o}]" for f, o in pairs), list(pairs))


def run_of(field: str, *offsets: int) -> Template:
    return joined(*[(field, o) for o in offsets])


#: Segmentation: characters, radicals, lexicon cover, digits and marks.
SEGMENT: list[Template] = [
    *unigrams("c", (-1, 0, 1)), run_of("c", -1, 0), run_of("c", 0, 1), run_of("c", -1, 1),
    *unigrams("b", (-1, 0, 1)), *unigrams("sb", (0,)), *unigrams("wl", (0,)), *unigrams("wt", (0,)), joined(("wl", 0), ("wt", 0)), run_of("d", -1, 0, 1), *unigrams("pm", (0,)),
]
#: Tagging: mark, length, possible tags, first and last character of unknown words.
TAG: list[Template] = [
    *unigrams("lpos", range(-2, 3)), *[t for f in ("pm", "wl", "fc", "lc") for t in unigrams(f, (-1, 0, 1))],
    run_of("lpos", -1, 0), run_of("lpos", 0, 1), joined(("lpos", 0), ("wl", 0)), joined(("fc", 0), ("lc", 0)),
]


def _ngrams(field: str) -> list[Template]:
    return [*unigrams(field, range(-2, 3)), run_of(field, -2, -1, 0), run_of(field, 0, 1, 2), run_of(field, -1, 0, 1), run_of(field, -2, -1, 0, 1, 2)]


#: Chunking, in the five groups that ablation removes one by one; 29 templates.
CHUNK_GROUPS: dict[str, list[Template]] = {
    "g1": _ngrams("pos"),
    "g2": _ngrams("sp"),
    "g3": [joined(("pos", o), ("lw", o)) for o in (0, -1, 1)],
    "g4": [joined(("pos", o), (f, o)) for f, o in product(("fc", "ec"), (0, -1, 1))],
    "g5": [joined(("lw", 0), (f, 0)) for f in ("sw1", "sw2")],
}
CHUNK: list[Template] = [t for g in CHUNK_GROUPS.values() for t in g]
FIELDS = {"segment": ["c", "b", "sb", "wl", "wt", "d", "pm"], "tag": ["lpos", "pm", "wl", "fc", "lc"], "chunk": ["pos", "sp", "lw", "fc", "ec", "sw1", "sw2"]}


def without_fields(templates: list[Template], fields: set[str]) -> list[Template]:
    """Templates that use none of ``fields``: a source of features left out."""
    return [t for t in templates if not fields & {f for f, _ in t[1]}]


def without(group: str) -> list[Template]:
    return [t for g, ts in CHUNK_GROUPS.items() if g != group for t in ts]


def with_extra(templates: list[Template], fields: list[str], offsets=(-1, 0, 1)) -> list[Template]:
    """Templates of further fields of the caller's, such as lexical senses, behind the given ones. There are no such fields by default."""
    return [*templates, *[t for f in fields for t in unigrams(f, offsets)]]


def field_at(items: Column, i: Column, field: str, offset: int) -> Column:
    """Field of the item ``offset`` places on; edges are ``<s>`` and ``</s>``."""
    j = i + offset
    return F.when(j < 0, "<s>").when(j >= F.size(items), "</s>").otherwise(F.get(items, j)[field])


def extract(items: Column, templates: list[Template]) -> Column:
    """Per position, the values of all templates: array of array of strings."""
    value = lambda i, pairs: F.concat_ws("|", *[field_at(items, i, f, o) for f, o in pairs])
    return F.transform(F.sequence(F.lit(0), F.size(items) - 1), lambda i: F.array(*[value(i, pairs) for _, pairs in templates]))


def feature_ids(items: Column, templates: list[Template], bits: int) -> Column:
    """Per position, hashed feature ids below 2**bits: array of array of int."""
    hashed = lambda i, k, pairs: F.pmod(F.xxhash64(F.lit(k), *[field_at(items, i, f, o) for f, o in pairs]), F.lit(1 << bits)).cast("int")
    every = lambda i: F.array(*[hashed(i, k, pairs) for k, (_, pairs) in enumerate(templates)])
    return F.when(F.size(items) > 0, F.transform(F.sequence(F.lit(0), F.size(items) - 1), every)).otherwise(F.array().cast("array<array<int>>"))


def feature_counts(items: DataFrame, col: str, templates: list[Template]) -> DataFrame:
    """``template``, ``value``, ``cnt`` over all positions of all rows; counted in the tasks before the shuffle."""
    named = F.array(*[F.lit(n) for n, _ in templates])
    # Outer generators: for plain ones Spark infers a filter on the array's size and evaluates the whole expression again below the joins.
    rows = items.select(F.explode_outer(F.when(F.size(col) > 0, extract(F.col(col), templates))).alias("values")).where("values is not null")
    return rows.select(F.explode_outer(F.arrays_zip(named.alias("template"), F.col("values").alias("value"))).alias("x")).groupBy(F.col("x.template").alias("template"), F.col("x.value").alias("value")).agg(F.count(F.lit(1)).alias("cnt"))


def counts_sql(source: str, templates: list[Template]) -> str:
    """DuckDB query of the same counts over rows (sent_id, i, fields...) of ``source``, with window functions."""

    def value(pairs):
        cells = [f if o == 0 else f"coalesce({'lag' if o < 0 else 'lead'}({f}, {abs(o)}) OVER w, '{'<s>' if o < 0 else '</s>'}')" for f, o in pairs]
        return "concat_ws('|', " + ", ".join(cells) + ")"

    named = ", ".join(f"struct_pack(template := '{n}', value := {value(p)})" for n, p in templates)
    return f"SELECT x.template AS template, x.value AS value, count(*) AS cnt FROM (SELECT unnest([{named}]) AS x FROM {source} WINDOW w AS (PARTITION BY sent_id ORDER BY i)) GROUP BY ALL"
