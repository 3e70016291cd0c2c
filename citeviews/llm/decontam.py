"""Benchmark decontamination by templates, with DataFrame functions only.

A text becomes template words: one placeholder for each number literal, for
each run of capitalised words (a name) and for each unit, lower-cased words for
the rest.  A value that is written with more or fewer characters or words
("12" or "1,200.5", "Anna" or "Anna Maria Miller") is one placeholder, so texts
stay aligned.  Copies in other case have other names, or nothing but names;
both sides are therefore also compared in a plain form that has no names.

Windows of template words are hashed and joined with those of the benchmark.
Windows of one item that agree on their place (up to ``drift`` words, so that a
word more or less doesn't tear a match) are one match.  It counts if it has as
many windows as ``run`` words in a row would have and if either ``run`` words in
a row are verbatim, whatever surrounds them, or the slots are filled
consistently: equal values in one text stand for equal values in the other,
both ways, over all places of the item where the templates agree (in the form
with names where that matches, else in the plain one).  Items with
fewer words than a window are windows of their own length, looked up in every
text in the plain form; if they have fewer than ``MEANT`` words that are no
placeholders, their slots must be verbatim too.

Rows: null and empty texts match nothing; rows that share an id are looked at
each, and repeated rows give the same finding once; a null id is an id like
others; a null or empty item matches nothing, and items that repeat are found
under each of their ids; a very long text is one row, its windows are streamed;
an empty table gives an empty result; other columns are not read, or, by
``clean``, kept whatever their names.  The windows of the benchmark are
broadcast if they are at most ``small`` (checked by a count); beyond that both
sides are shuffled by hash and a salt, which splits windows that very many
texts hold.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop, packed, same_text, staged

#: A parameter: words that become one placeholder, as measures do in benchmark questions.
UNITS = "km|cm|mm|kg|mg|lb|lbs|oz|ml|mph|kmh|hour|hours|minute|minutes|second|seconds|day|days|week|weeks|month|months|year|years|mile|miles|meter|meters|metre|metres|gram|grams|kilogram|kilograms|liter|liters|litre|litres|dollar|dollars|euro|euros|cent|cents|percent|degree|degrees|inch|inches|foot|feet|yard|yards"
#: Placeholders: characters of private use, which count as letters below.
NAME, NUMBER, UNIT = "", "", ""
_LETTER = r"[\p{L}\p{M}-]"
_NUMBER = r"\p{N}+(?:[.,]\p{N}+)*+"
_NAMES = rf"\p{{Lu}}(?<!{_LETTER}.){_LETTER}*+(?:[\s-]++\p{{Lu}}{_LETTER}*+)*+"
WINDOW, RUN, DRIFT, MEANT, SALTS, CELLS = 8, 13, 4, 3, 16, 1 << 20
PLAIN, NAMED = 0, 1


def _any_of(words: list[str]) -> str:
    """A pattern of all words that shares their beginnings, so that few ways are tried."""
    by: dict[str, list[str]] = {}
    for w in sorted(words):
        by.setdefault(w[:1], []).append(w[1:])
    parts = [c + _any_of(rest) for c, rest in by.items() if c]
    body = "|".join(parts)
    return "" if not parts else f"(?:{body}){'?' if '' in by else ''}" if len(parts) > 1 or "" in by else body


_UNITS = _any_of(UNITS.split("|"))


def _split(text, named: bool):
    """Words of a whole text with placeholders for numbers and, if ``named``, names; units stay words."""
    t = F.regexp_replace(F.concat(F.lit(" "), F.coalesce(text, F.lit(""))), _NUMBER, f" {NUMBER} ")
    if named:
        t = F.regexp_replace(t, _NAMES, f" {NAME} ")
    return F.split(F.lower(t), r"[^\p{L}\p{M}-]+")


def _with_unit(word):
    return F.when(word.isin(*UNITS.split("|")), UNIT).otherwise(word)


def template_words(text, named: bool = True):
    """Template words of a whole text; without ``named``, names stay lower-cased words.

    Empty words at both ends belong to no window: see ``_trimmed``.
    """
    return F.transform(_split(text, named), _with_unit)


def _trimmed(words, of=None):
    """Words, or what ``of`` has for each, without the empty ones that the split leaves at the ends."""
    n = F.size(words)
    first = F.when(F.get(words, F.lit(0)) == "", 1).otherwise(0)
    last = F.when((n > 1) & (F.get(words, n - 1) == ""), 1).otherwise(0)
    return F.slice(words if of is None else of, first + 1, n - first - last)


def raw_words(text, named: bool = True):
    """What stands in a text for each of its template words."""
    names = f"{_NAMES}|" if named else ""
    t = F.coalesce(text, F.lit(""))
    return F.regexp_extract_all(t if named else F.lower(t), F.lit(rf"({names}{_NUMBER}|{_LETTER}+)"), 1)


def typed(word, named: bool = True):
    """The template word of a raw word."""
    kind = F.when(word.rlike(r"^\p{N}"), NUMBER)
    if named:
        kind = kind.when(word.rlike(r"^\p{Lu}"), NAME)
    return kind.when(F.lower(word).rlike(f"^(?:{_UNITS})$"), UNIT).otherwise(F.lower(word))


def _beside(hashes, by: int, *tag):
    """Hash of each element with the one ``by`` places on."""
    n = F.greatest(F.size(hashes) - by, F.lit(0))
    return F.zip_with(F.slice(hashes, 1, n), F.slice(hashes, by + 1, n), lambda a, b: F.xxhash64(*tag, a, b))


def _hashes(form: str, width: int):
    """Hash of every window of ``width`` words: of two windows of a power of two, which overlap or meet."""
    half = 1 << max(0, (width - 1).bit_length() - 1)
    if width == 1:
        return F.transform(f"{form}1", lambda a: F.xxhash64(F.lit(1), a))
    return _beside(F.col(f"{form}{half}"), width - half, F.lit(width))


def windows(texts: DataFrame, ids: list[str], text: str, widths=(WINDOW,)) -> DataFrame:
    """(ids, form, wide, pos, hash) of every window: plain ones of all ``widths``, named ones of the full width.

    Each step is a column of its own that the next reads more than once, so that none is computed twice.
    """
    full = max(widths)
    forms = [(PLAIN, w, "_plain") for w in widths] + [(NAMED, full, "_named")]
    made = texts.select(*ids, _split(F.col(text), False).alias("_plain"), _split(F.col(text), True).alias("_named"))
    hashed = lambda c: _trimmed(F.col(c), F.transform(c, lambda w: F.xxhash64(_with_unit(w)))).alias(f"{c}1")
    made = made.select(*ids, hashed("_plain"), hashed("_named"))
    power = 1
    while 2 * power < full:
        made = made.select("*", *[_beside(F.col(f"{c}{power}"), power).alias(f"{c}{2 * power}") for c in ("_plain", "_named")])
        power *= 2
    each = F.array(*[F.struct(F.lit(form).alias("form"), F.lit(w).alias("wide"), _hashes(c, w).alias("hashes")) for form, w, c in forms])
    out = made.select(*ids, F.explode(each).alias("_f"))
    return out.select(*ids, F.col("_f.form").alias("_form"), F.col("_f.wide").alias("_wide"), F.posexplode("_f.hashes").alias("_pos", "_hash"))


def _items(bench: DataFrame, item: str, item_text: str, width: int) -> DataFrame:
    """(_ino, _item, _itext, _form, _n, _w, _meant): each item in each form it is looked up in."""
    rows = bench.select(F.col(item).alias("_item"), F.col(item_text).alias("_itext")).where(F.col("_itext").isNotNull()).distinct()
    rows = rows.withColumn("_ino", F.monotonically_increasing_id())
    forms = F.array(*[F.struct(F.lit(f).alias("form"), _trimmed(template_words(F.col("_itext"), f == NAMED)).alias("words")) for f in (PLAIN, NAMED)])
    rows = rows.select("_ino", "_item", "_itext", F.explode(forms).alias("_f")).select("_ino", "_item", "_itext", F.col("_f.form").alias("_form"), F.col("_f.words").alias("_iw"))
    rows = rows.withColumn("_n", F.size("_iw")).where((F.col("_n") >= width) | ((F.col("_form") == PLAIN) & (F.col("_n") > 0)))
    meant = F.size(F.filter("_iw", lambda w: ~w.isin(NUMBER, NAME, UNIT)))
    return staged(rows.select("_ino", "_item", "_itext", "_form", "_n", F.least("_n", F.lit(width)).alias("_w"), meant.alias("_meant")), "items")


def _places(docs: DataFrame, items: DataFrame, width: int, run: int, drift: int, small: int) -> DataFrame:
    """(_key, _same, _ino, _form, _near, _k, _at, _from, _to): enough windows of an item near one place."""
    widths = sorted(r["_w"] for r in items.select("_w").distinct().collect())  # at most ``width`` numbers
    of_items = windows(items.where(F.col("_form") == PLAIN), ["_ino"], "_itext", sorted({*widths, width}))
    known = items.select("_ino", "_form", "_n", F.col("_w").alias("_wide"))
    # Windows shorter than the full width only stand for items of just that length.
    of_items = of_items.join(known, ["_ino", "_form", "_wide"]).select("_ino", "_form", F.col("_pos").alias("_ipos"), "_hash", "_n", F.col("_wide").alias("_w"))
    of_items = staged(of_items, "item-windows")
    hit = windows(docs, ["_key", "_same"], "_text", sorted({*widths, width})).drop("_wide")
    if of_items.count() <= small:
        hit = hit.join(F.broadcast(of_items), ["_hash", "_form"])
    else:
        salted = of_items.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        hit = hit.withColumn("_salt", F.pmod(F.xxhash64("_key", "_pos"), F.lit(SALTS)).cast("int")).join(salted, ["_hash", "_form", "_salt"])
    at = (F.col("_pos") - F.col("_ipos")).alias("_at")
    lined = hit.groupBy("_key", "_same", "_ino", "_form", at).agg(F.collect_set("_ipos").alias("_set"), F.min("_ipos").alias("_from"), F.max("_ipos").alias("_to"), F.first("_n").alias("_n"), F.first("_w").alias("_w"))
    # Places up to ``drift`` apart share one of two cells.
    step = max(1, 2 * drift)
    cells = F.array(F.struct(F.lit(0).alias("k"), F.floor(F.col("_at") / step).alias("c")), F.struct(F.lit(1).alias("k"), F.floor((F.col("_at") + drift) / step).alias("c")))
    near = staged(lined.select("*", F.explode(cells).alias("_near")), "places")
    ids = ["_key", "_same", "_ino", "_form", "_near"]
    need = F.greatest(F.lit(1), F.least(F.lit(run), F.first("_n")) - F.first("_w") + 1)
    enough = near.groupBy(*ids).agg(F.size(F.array_distinct(F.flatten(F.collect_list("_set")))).alias("_k"), need.alias("_need"), F.min("_from").alias("_first"), F.max("_to").alias("_last")).where(F.col("_k") >= F.col("_need"))
    enough = enough.select(*[F.col(c).alias(f"e{c}") for c in ids], "_k", "_first", "_last")
    on = [F.col(c).eqNullSafe(F.col(f"e{c}")) if c == "_key" else F.col(c) == F.col(f"e{c}") for c in ids]
    out = staged(near.join(enough, on, "inner").select(*ids, "_k", "_at", "_from", "_to", "_first", "_last", "_w"), "matches")
    drop(near)
    return out


def _agreeing(places: DataFrame, docs: DataFrame, items: DataFrame, run: int) -> DataFrame:
    """Matches that are verbatim for ``run`` words or whose slots are filled consistently."""
    # Texts without a match stay where they are: a table of at most CELLS numbers tells most of them.
    cell = lambda key, same: F.pmod(F.xxhash64(key, same), F.lit(CELLS)).cast("int").alias("_cell")
    cells = staged(places.select(cell("_key", "_same")).distinct(), "cells")
    texts = docs.select(F.col("_key").alias("_dk"), F.col("_same").alias("_ds"), "_text", cell("_key", "_same")).join(F.broadcast(cells), "_cell", "left_semi")
    met = places.join(texts.hint("merge"), F.col("_key").eqNullSafe(F.col("_dk")) & (F.col("_same") == F.col("_ds")))
    both = met.join(items.select("_ino", "_form", "_item", "_itext", "_n", "_meant"), ["_ino", "_form"])
    # The ends of a match reach out to the ends of the item.
    low = F.when(F.col("_from") == F.col("_first"), F.greatest(F.lit(0), -F.col("_at"))).otherwise(F.col("_from"))
    high = F.when(F.col("_to") == F.col("_last"), F.col("_n")).otherwise(F.col("_to") + F.col("_w"))
    pick = lambda t: F.when(F.col("_form") == NAMED, raw_words(F.col(t), True)).otherwise(raw_words(F.col(t), False))
    both = both.withColumn("_lo", low).withColumn("_hi", high)
    lined = both.select(
        "_key", "_same", "_ino", "_form", "_near", "_k", "_item", "_n", "_w", "_meant", (F.col("_at") + F.col("_first")).alias("_start"),
        F.slice(pick("_itext"), F.col("_lo") + 1, F.col("_hi") - F.col("_lo")).alias("_b"),
        F.slice(pick("_text"), F.col("_at") + F.col("_lo") + 1, F.col("_hi") - F.col("_lo")).alias("_d"),
    )
    kind = lambda x: F.when(F.col("_form") == NAMED, typed(x, True)).otherwise(typed(x, False))
    z = F.arrays_zip("_b", "_d", F.transform("_b", kind).alias("_tb"), F.transform("_d", kind).alias("_td"))
    lined = lined.withColumn("_z", z)
    same = F.concat_ws("", F.transform("_z", lambda x: F.when(F.lower(x["_b"]) == F.lower(x["_d"]), "1").otherwise("0")))
    wanted = F.expr(f"repeat('1', least({run}, _n))")
    slots = F.filter("_z", lambda x: (x["_tb"] == x["_td"]) & x["_tb"].isin(NUMBER, NAME, UNIT))
    value = lambda x, t, v: F.concat(x[t], F.lit(" "), F.lower(x[v]))
    pairs = F.transform(slots, lambda x: F.struct(value(x, "_tb", "_b").alias("b"), value(x, "_td", "_d").alias("d")))
    lined = lined.select("_key", "_same", "_ino", "_form", "_near", "_k", "_item", "_n", "_w", "_meant", "_start", same.alias("_equal"), wanted.alias("_wanted"), pairs.alias("_pairs"))
    lined = lined.withColumn("_verbatim", F.expr("instr(_equal, _wanted) > 0"))
    joined = lined.groupBy("_key", "_same", "_ino", "_form", "_near").agg(
        F.first("_k").alias("_k"), F.first("_item", ignorenulls=False).alias("_item"), F.first("_n").alias("_n"), F.first("_w").alias("_w"), F.first("_meant").alias("_meant"),
        F.min("_start").alias("_start"), F.bool_or("_verbatim").alias("_verbatim"), F.array_distinct(F.flatten(F.collect_list("_pairs"))).alias("_pairs"),
    )
    field = lambda f: F.size(F.array_distinct(F.transform("_pairs", lambda x: x[f])))
    consistent = (field("b") == F.size("_pairs")) & (field("d") == F.size("_pairs")) & ((F.col("_n") > F.col("_w")) | (F.col("_meant") >= MEANT))
    judged = joined.select("_key", "_same", "_ino", "_form", "_item", "_k", "_start", "_verbatim", consistent.alias("_consistent"))
    # Names see more of a match than the plain form: where they contradict, it has no say.
    at_names = F.bool_or(F.col("_form") == NAMED)
    whole = judged.groupBy("_key", "_same", "_ino").agg(
        F.first("_item", ignorenulls=False).alias("_item"), F.max("_k").alias("_k"), F.min("_start").alias("_start"), F.bool_or("_verbatim").alias("_verbatim"),
        F.bool_or(F.col("_consistent") & (F.col("_form") == NAMED)).alias("_by_names"), (F.bool_or("_consistent") & ~at_names).alias("_by_words"),
    )
    return whole.where("_verbatim or _by_names or _by_words")


def _found(docs: DataFrame, bench: DataFrame, text: str, key: str, item: str, item_text: str, width: int, run: int, drift: int, small: int) -> DataFrame:
    rows = docs.select(F.col(key).alias("_key"), same_text(F.col(text)).alias("_same"), F.col(text).alias("_text")).where(F.col("_text").isNotNull())
    items = _items(bench, item, item_text, width)
    return _agreeing(_places(rows, items, width, run, drift, small), rows, items, run)


def find(docs: DataFrame, bench: DataFrame, text: str = "text", key: str = "doc_id", item: str = "item_id", item_text: str = "text", width: int = WINDOW, run: int = RUN, drift: int = DRIFT, small: int = 200_000) -> DataFrame:
    """(key, item, n_windows, start): which items a document holds, and where.

    ``n_windows`` counts the item's windows met in the best match, ``start`` the
    template words before the first one.
    """
    found = _found(docs, bench, text, key, item, item_text, width, run, drift, small)
    return found.groupBy(F.col("_key").alias(key), F.col("_item").alias(item)).agg(F.max("_k").cast("long").alias("n_windows"), F.min("_start").cast("long").alias("start"))


def clean(docs: DataFrame, bench: DataFrame, text: str = "text", key: str = "doc_id", item: str = "item_id", item_text: str = "text", width: int = WINDOW, run: int = RUN, drift: int = DRIFT, small: int = 200_000) -> DataFrame:
    """The documents that hold no benchmark item."""
    bad = staged(_found(docs, bench, text, key, item, item_text, width, run, drift, small).select(F.col("_key").alias("_bk"), F.col("_same").alias("_bs")).distinct(), "contaminated")
    rows = packed(docs, _key=F.col(key), _same=same_text(F.col(text)))
    return rows.join(bad, F.col("_key").eqNullSafe(F.col("_bk")) & (F.col("_same") == F.col("_bs")), "left_anti").select("_row.*")
