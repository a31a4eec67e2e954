"""Licence scan: Dice coefficient over word bigrams, DataFrame functions only.

A text is normalised (ASCII letters lower-cased, all but ASCII letters and digits
to single spaces). Its units are compared, as sets of word bigrams, with licence
templates (``licence_texts``: notices and whole texts). Units are lines, blocks
(separated by blank lines), the whole text, and windows of a template's own
length: where one of a template's anchors (up to ``ANCHORS`` of its bigrams, one
from each of as many parts of it) stands, the window lies as the template would.
So a notice inside a longer line, or a text spread over several blocks, is
compared at its own size.

Dice = 2 common / (a + b) reaches ``LEAST`` only if the sizes differ by at most
the factor (2 - LEAST) / LEAST, so a template is listed under each size it can
match and an equi-join by size prunes the rest. Before that, texts and units
without any of the bigrams or words that a match must hold are left out. Templates
are a fixed list, so their sides are broadcast.

Each unit has its best template, and each finding is a licence of a document;
equal normalised units of a document count once. Nulls: a null text has no
finding; a null doc_id is carried. Rows with equal doc_ids are findings of one
document. Very long texts are scanned whole. Ties go to the template named first
by alphabet. Empty tables give empty results; columns other than doc_id and text
are ignored.
"""

from __future__ import annotations

import math
from collections import Counter

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankstream.llm.licence_texts import templates

LEAST = 0.8
ANCHORS = 3
#: Templates of fewer bigrams are sought by bigrams, others by words.
SHORT = 14
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def normalised(text: Column) -> Column:
    return F.trim(F.regexp_replace(F.translate(text, UPPER, LOWER), "[^a-z0-9]+", " "))


def bigrams(w: Column) -> Column:
    """The distinct pairs of neighbouring words; none for fewer than two words."""
    return F.array_distinct(F.when(F.size(w) >= 2, F.zip_with(F.slice(w, 1, F.size(w) - 1), F.slice(w, 2, F.size(w) - 1), lambda a, b: F.concat_ws(" ", a, b))).otherwise(F.array().cast("array<string>")))


def _words(text: str) -> list[str]:
    return "".join(c if c.isascii() and c.isalnum() else " " for c in text.lower()).split()


def _pairs(words: list[str]) -> list[str]:
    return [f"{a} {b}" for a, b in zip(words, words[1:], strict=False)]


def marks(listing: list[tuple[str, str, str]], least: float) -> list[str]:
    """Bigrams and words of which every unit that matches a template holds one.

    A match lacks at most the share 1 - (least / 2)(1 + least / (2 - least)) of
    a template's bigrams, so a set of bigrams, or words that touch as many, above
    that share cannot all be missing. Those sought already come first, then long
    ones, then those that touch most.
    """
    bodies = [_words(body) for _, _, body in listing]
    of = [{x: {x} for x in _pairs(w)} if len(set(_pairs(w))) < SHORT else {x: {p for p in _pairs(w) if x in p.split()} for x in w} for w in bodies]
    spread = Counter(x for parts in of for x in parts)
    out: set[str] = set()
    for words, parts in sorted(zip(bodies, of, strict=True), key=lambda x: len(x[0])):
        lacking = len(set(_pairs(words))) * (1 - least / 2 * (1 + least / (2 - least)))
        touched: set[str] = set()
        while len(touched) <= lacking + 1e-9:
            x = max(parts, key=lambda x: (bool(parts[x] - touched), x in out, min(len(x), 7), len(parts[x] - touched), spread[x], x))
            out.add(x)
            touched |= parts[x]
    # A word that is sought makes its bigrams needless.
    return sorted(x for x in out if not any(w in out for w in x.split() if w != x))


def anchors(listing: list[tuple[str, str, str]]) -> list[tuple[str, int, int]]:
    """Distinct (bigram, words before it, words of the template): the longest bigram of each part of each template."""
    out = set()
    for _, _, body in listing:
        words = _words(body)
        pairs = _pairs(words)
        parts = min(ANCHORS, len(pairs))
        for i in range(parts):
            span = range(i * len(pairs) // parts, (i + 1) * len(pairs) // parts)
            at = max(span, key=lambda j: (len(pairs[j]), -j))
            out.add((pairs[at], at, len(words)))
    return sorted(out)


def _marked(w: Column, held: list[str], listing: list[tuple[str, str, str]]) -> Column:
    """Whether a text's words hold one of the marks: by a hash of words first, of which each mark holds one, then by the marks themselves."""
    spread = Counter(x for _, _, body in listing for x in _words(body))
    first = sorted({min(m.split(), key=lambda x: (spread[x], -len(x), x)) for m in held})
    some = F.arrays_overlap(w, F.array(*[F.lit(x) for x in first]))

    def any_of(x):
        out = F.contains(x, F.lit(f" {held[0]} "))
        for m in held[1:]:
            out = out | F.contains(x, F.lit(f" {m} "))
        return out

    # The element of the one-row array is computed once for all marks.
    return F.when(some, F.exists(F.array(F.concat(F.lit(" "), F.array_join(w, " "), F.lit(" "))), any_of)).otherwise(False)


def _windows(w: Column, listing: list[tuple[str, str, str]]) -> Column:
    """The windows of a text's words at which an anchor puts a template."""
    by: dict[str, list[tuple[int, int]]] = {}
    for pair, before, size in anchors(listing):
        by.setdefault(pair, []).append((before, size))
    pairs = F.zip_with(F.slice(w, 1, F.size(w) - 1), F.slice(w, 2, F.size(w) - 1), lambda a, b: F.concat_ws(" ", a, b))
    spots = F.filter(F.transform(pairs, lambda x, i: F.struct(x.alias("pair"), i.alias("i"))), lambda s: s["pair"].isin(list(by)))
    table = F.create_map(*[x for pair, places in by.items() for x in (F.lit(pair), F.array(*[F.struct(F.lit(b).alias("before"), F.lit(n).alias("n")) for b, n in places]))])
    placed = F.flatten(F.transform(spots, lambda s: F.transform(F.element_at(table, s["pair"]), lambda a: F.struct((s["i"] - a["before"]).alias("first"), a["n"].alias("n")))))
    inside = F.filter(F.array_distinct(placed), lambda p: (p["first"] >= 0) & (p["first"] + p["n"] <= F.size(w)))
    return F.when(F.size(w) >= 2, F.transform(inside, lambda p: F.array_join(F.slice(w, p["first"] + 1, p["n"]), " "))).otherwise(F.array().cast("array<string>"))


def scan(documents: DataFrame, least: float = LEAST, listing: list[tuple[str, str, str]] | None = None) -> DataFrame:
    """(doc_id, licence, template, dice, units).

    Each distinct normalised unit has its best template; a document's row for a
    licence tells the best of them and how many units have it.
    """
    spark, listing = documents.sparkSession, listing or templates()
    listing = [x for x in listing if len(_words(x[2])) > 1]
    known = spark.createDataFrame(listing, "template string, licence string, body string").select("template", "licence", bigrams(F.split(normalised(F.col("body")), " ")).alias("t"))
    ratio = (2 - least) / least
    sizes = {template: len(set(_pairs(_words(body)))) for template, _, body in listing}
    fits = [(template, a) for template, b in sizes.items() for a in range(max(1, math.ceil(b / ratio - 1e-9)), math.floor(b * ratio + 1e-9) + 1)]
    fits = spark.createDataFrame(fits, "template string, a int")
    most, few = math.floor(max(sizes.values()) * ratio + 1e-9), max(1, math.ceil(min(sizes.values()) / ratio - 1e-9))
    held = marks(listing, least)
    words = lambda x: F.split(x, " ")
    docs = documents.select("doc_id", F.col("text").cast("string").alias("text")).where(_marked(words(normalised(F.col("text"))), held, listing))
    # A whole text or block of one line is that line.
    blocks, whole = F.split("text", r"\n[ \t\r]*\n"), F.array(F.col("text"))
    units = F.concat(F.split("text", "\n"), F.filter(blocks, lambda x: F.contains(x, F.lit("\n"))), F.when(F.size(blocks) > 1, whole).otherwise(F.array().cast("array<string>")))
    plain = F.transform(units, normalised)
    windows = F.flatten(F.transform(F.array(words(normalised(F.col("text")))), lambda w: _windows(w, listing)))
    each = docs.select("doc_id", F.explode(F.array_distinct(F.concat(plain, windows))).alias("unit")).where(_marked(words(F.col("unit")), held, listing))
    count = F.length("unit") - F.length(F.translate("unit", " ", "")) + 1
    # Repeated bigrams shrink a set, so only the lower bound holds for the count of words.
    each = each.where(count > few).withColumn("g", bigrams(F.split("unit", " "))).withColumn("a", F.size("g")).where((F.col("a") <= most) & (F.col("a") >= few))
    common = F.size(F.array_intersect("g", "t"))
    met = each.join(F.broadcast(fits), "a").join(F.broadcast(known), "template")
    found = met.withColumn("dice", 2.0 * common / (F.col("a") + F.size("t"))).where(F.col("dice") >= least)
    best = found.groupBy("doc_id", "unit").agg(F.min(F.struct((-F.col("dice")).alias("d"), "template", "licence")).alias("m"))
    top = best.groupBy("doc_id", F.col("m.licence").alias("licence")).agg(F.min(F.struct("m.d", "m.template")).alias("m"), F.count("*").alias("units"))
    return top.select("doc_id", "licence", "m.template", (-F.col("m.d")).alias("dice"), "units")


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join(str(x) if isinstance(x, int) else "'" + x.replace("'", "''") + "'" for x in r) + ")" for r in rows)


def scan_sql(table: str = "documents", least: float = LEAST) -> str:
    """The same findings in DuckDB's dialect."""
    normal = "trim(regexp_replace(translate({0}, '" + UPPER + "', '" + LOWER + "'), '[^a-z0-9]+', ' ', 'g'))"
    grams = "list_distinct(list_transform(range(1, len({0})), lambda i: {0}[i] || ' ' || {0}[i + 1]))"
    return f"""
with known as (select template, licence, string_split({normal.format('body')}, ' ') w from (values {_values(templates())}) v(template, licence, body)),
t as (select template, licence, {grams.format('w')} t from known),
docs as (select doc_id, text, string_split_regex(text, '\\n[ \\t\\r]*\\n') blocks, string_split({normal.format('text')}, ' ') w, row_number() over () place from {table} where text is not null),
unit as (select doc_id, {normal.format('u')} u from (select doc_id, unnest(string_split(text, chr(10)) || list_filter(blocks, lambda x: contains(x, chr(10))) || case when len(blocks) > 1 then [text] else [] end) u from docs)),
anchor as (select pair, before, n from (values {_values(anchors(templates()))}) v(pair, before, n)),
spot as (select place, unnest(range(1, len(w))) i from docs),
spots as (select distinct place, i - before as p0, n from (select place, i, w[i] || ' ' || w[i + 1] pair from spot join docs using (place)) join anchor using (pair)),
windows as (select doc_id, array_to_string(w[p0 : p0 + n - 1], ' ') u from spots join docs using (place) where p0 >= 1 and p0 + n - 1 <= len(w)),
words as (select distinct doc_id, u, string_split(u, ' ') w from (select * from unit union all select * from windows)),
g as (select doc_id, u, {grams.format('w')} g from words where len(w) >= 2),
found as (select doc_id, u, licence, template, 2.0::double * len(list_intersect(g, t)) / (len(g) + len(t)) dice from g join t on len(g) between len(t) * {least} / (2 - {least}) - 1e-9 and len(t) * (2 - {least}) / {least} + 1e-9),
best as (select distinct doc_id, u, licence, template, dice from found where dice >= {least} qualify row_number() over (partition by doc_id, u order by dice desc, template) = 1)
select doc_id, licence, arg_min(template, (-dice, template)) template, max(dice) dice, count(*) units from best group by doc_id, licence
"""
