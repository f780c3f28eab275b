"""Benchmark decontamination by template windows; DataFrame functions only.

A text becomes a sequence of template tokens: words in lower case; numbers, names (capitalised words) and units
(behind a number, by dimension) become typed placeholders that remember the value they stand for. A capitalised word that opens an
item's sentence may be a name or a word: the item's windows are hashed with both. Windows of ``WINDOW``
template tokens are hashed and joined with the benchmark's windows. Where windows of an item meet windows of a document at
one offset, the values behind the placeholders are compared: a value of the item must stand for one value of the
document wherever it occurs (a question with other numbers and names), units must share their dimension; windows with a value that
stands for several are dropped. A window without any word counts only if the words that open its sentences are the same. An item
whose share of windows reaches ``MIN_SHARE`` contaminates the document: at one offset, or over all offsets together, where values are
compared across offsets too and windows with a value that stands for several are dropped. Windows of placeholders alone are no
evidence to look closer at a document, so such frequent windows make no candidates.

Result rows: doc_id, item_id, matched windows, the item's windows, their share, and whether slot values were changed. Defined
results: null and empty texts and items have no windows; an item shorter than the window has one window of all its
tokens; repeated rows of a document or of an item yield one row; an item_id with several texts stands for each of them, and its row has
the one of the largest share; items without item_id are items like others (one row, item_id null); documents without doc_id have
no row (the stage drops them if their text matches).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.llm.session_io import documents, fresh, once, stored

WINDOW = 8
MIN_SHARE = 0.5
#: The benchmark's windows are broadcast only if they are at most as many as this (16 MB of hashes and places).
BROADCAST_WINDOWS = 500_000

#: Unit spellings by dimension.
UNITS = {
    "length": "km|cm|mm|m|mi|miles?|metres?|meters?|kilomet(?:re|er)s?|feet|ft|inch(?:es)?|yards?",
    "mass": "kg|mg|g|lbs?|pounds?|grams?|kilograms?|tons?|tonnes?|ounces?|oz",
    "time": "hours?|hrs?|h|minutes?|mins?|seconds?|secs?|s|days?|weeks?|months?|years?",
    "money": "dollars?|euros?|cents?|usd|eur|pounds sterling",
    "volume": "litres?|liters?|l|ml|gallons?|cups?",
    "share": "percent|per cent",
}
_MARK = "¤"  # begins a placeholder; it is no letter or digit, so no word holds it


_MAYBE = f"{_MARK}maybe:"  # in items only: a capitalised word that opens a sentence
_CAPITAL = r"(\p{Lu}\p{Ll}[\p{L}\p{N}]*)"


def template(text: Column, item: bool = False) -> Column:
    """Array of template tokens. A placeholder is its mark, its type, a colon and the value in lower case."""
    plain = F.regexp_replace(F.coalesce(text, F.lit("")), _MARK, " ")
    opening = rf"(?<![\p{{L}}\p{{N}}])(?<![\p{{L}}\p{{N}}][.:]){_CAPITAL}"
    if item:
        # a capitalised word is surely a name if a letter, digit or comma stands before it in the same sentence
        inside = F.regexp_replace(plain, rf"(?<=[\p{{L}}\p{{N}},;][^\p{{L}}\p{{N}}.!?:\n]{{1,6}}){_CAPITAL}", f" {_MARK}name:$1")
        named = F.lower(F.regexp_replace(inside, opening, f" {_MAYBE}$1"))
    else:
        named = F.lower(F.regexp_replace(plain, opening, f" {_MARK}name:$1"))
    every_unit = "|".join(UNITS.values())
    units = F.regexp_replace(named, rf"(?<=[0-9])\s?({every_unit})(?![\p{{L}}\p{{N}}])", f" {_MARK}unit:$1")
    numbers = F.regexp_replace(units, r"(?<![\p{L}\p{N}:])([0-9]+(?:[.,][0-9]+)*)", f" {_MARK}number:$1")
    # each branch refers to the text once: nested conditions would multiply the expression
    ready = F.when(text.rlike("[0-9]"), numbers).otherwise(named)
    return F.array_remove(F.split(ready, rf"(?:[^\p{{L}}\p{{N}}{_MARK}:_.,]|[.,:_]+(?![\p{{L}}\p{{N}}]))+"), "")


def _kind(token: Column) -> Column:
    """What two tokens must have in common: the word, or the placeholder's type with a unit's dimension."""
    value = F.substring_index(token, ":", -1)
    unit = F.lit(f"{_MARK}unit")
    for dimension, spellings in UNITS.items():
        unit = F.when(value.rlike(f"^({spellings})$"), f"{_MARK}unit_{dimension}").otherwise(unit)
    special = F.when(token.startswith(f"{_MARK}unit:"), unit).otherwise(F.substring_index(token, ":", 1))
    return F.when(token.startswith(_MARK), special).otherwise(token)


def token_hashes(tokens: Column) -> Column:
    return F.transform(tokens, lambda t: F.xxhash64(_kind(t)))


def window_hashes(hashes: Column, width: int) -> Column:
    """One hash for each run of ``width`` tokens; empty if there are fewer."""
    def at(i: Column) -> Column:
        return F.xxhash64(*(F.get(hashes, i + k) for k in range(width)))

    return F.when(F.size(hashes) >= width, F.transform(F.sequence(F.lit(0), F.size(hashes) - width), at)).otherwise(F.array().cast("array<bigint>"))


def _items(benchmark: DataFrame) -> DataFrame:
    """item (a hash of its id and text), item_id, tokens, width and number of windows; one row per different item with words."""
    clean = benchmark.filter("text is not null").select("item_id", F.col("text").alias("item_text")).distinct()
    tokens = clean.select(F.xxhash64("item_id", "item_text").alias("item"), "item_id", template(F.col("item_text"), item=True).alias("item_tokens")).filter(F.size("item_tokens") > 0)
    width = F.least(F.size("item_tokens"), F.lit(WINDOW))
    return tokens.select("item", "item_id", "item_tokens", width.alias("width"), (F.size("item_tokens") - width + 1).alias("windows"))


def _windows(items: DataFrame, width: int) -> DataFrame:
    own = items.filter(F.col("width") == width)

    def choices(t: Column) -> Column:
        both = F.array(F.xxhash64(F.substring_index(t, ":", -1)), F.xxhash64(F.lit(f"{_MARK}name")))
        return F.when(t.startswith(_MAYBE), both).otherwise(F.array(F.xxhash64(_kind(t))))

    def longer(acc: Column, c: Column) -> Column:
        return F.flatten(F.transform(acc, lambda v: F.transform(c, lambda h: F.concat(v, F.array(h)))))

    placed = own.select("item", "item_tokens", F.transform("item_tokens", choices).alias("c"), F.explode(F.sequence(F.lit(0), F.col("windows") - 1)).alias("item_at"))
    worded = F.exists(F.slice("item_tokens", F.col("item_at") + 1, width), lambda t: ~t.startswith(_MARK) | t.startswith(_MAYBE))
    forms = placed.filter(worded).select("item", "item_at", F.explode(F.aggregate(F.slice("c", F.col("item_at") + 1, width), F.array(F.array().cast("array<bigint>")), longer)).alias("v"))
    return forms.select("item", "item_at", F.xxhash64(*(F.get("v", F.lit(k)) for k in range(width))).alias("h")).withColumn("width", F.lit(width))


def candidates(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, text_hash, item, shift, places): items that share windows with a document, by the distance of their places."""
    widths = sorted(r[0] for r in items.select("width").distinct().collect())  # WINDOW values at most
    if not widths:
        return docs.sparkSession.createDataFrame([], f"doc_id {dict(docs.dtypes)['doc_id']}, text_hash long, item long, shift int, places array<int>")
    wanted = None
    for w in widths:
        part = _windows(items, w)
        wanted = part if wanted is None else wanted.unionByName(part)
    bounded = wanted.count() <= BROADCAST_WINDOWS
    keys = wanted.select("h", "width").distinct()
    hashed = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), token_hashes(template(F.col("text"))).alias("hashes"))
    found = None
    for w in widths:
        rows = hashed.select("doc_id", "text_hash", F.posexplode(window_hashes(F.col("hashes"), w)).alias("doc_at", "h"))
        own = keys.filter(F.col("width") == w).select("h")
        hit = rows.join(F.broadcast(own) if bounded else own, "h", "left_semi").withColumn("width", F.lit(w))
        found = hit if found is None else found.unionByName(hit)
    met = found.join(F.broadcast(wanted) if bounded else wanted, ["h", "width"])
    return met.groupBy("doc_id", "text_hash", "item", (F.col("doc_at") - F.col("item_at")).alias("shift")).agg(F.collect_set("item_at").alias("places"))


def contaminated(docs: DataFrame, benchmark: DataFrame, min_share: float = MIN_SHARE) -> DataFrame:
    """(doc_id, text_hash, item_id, matched, windows, share, changed); one row per document and different item."""
    items = _items(benchmark)
    found = candidates(docs, items)
    sized = found.join(items.select("item", "windows", "width", "item_tokens"), "item")
    # an offset below the share may still add to others; an item out of reach with all its offsets is dropped here
    total = found.groupBy("doc_id", "text_hash", "item").agg(F.sum(F.size("places")).alias("all_places"))
    close = stored(_beside(sized, total).filter(F.col("all_places") >= min_share * F.col("windows")), "windows")
    texts = docs.select(F.col("doc_id").alias("_id"), F.xxhash64("text").alias("_hash"), "text")
    ids = close.select("doc_id", "text_hash").distinct()
    needed = texts.join(ids, (texts["_hash"] == ids["text_hash"]) & texts["_id"].eqNullSafe(ids["doc_id"]), "left_semi").select("_hash", "text")
    tokens = needed.groupBy("_hash").agg(F.min("text").alias("text")).select("_hash", template(F.col("text")).alias("doc_tokens"))
    aligned = close.join(tokens, close["text_hash"] == tokens["_hash"])
    covers = lambda p, at: (p <= at) & (at < p + F.col("width"))
    value = lambda t: F.substring_index(t, ":", -1)
    # slots covered by a matched window: place, type and value in the item, value in the document; an equal opening word is no slot
    described = F.transform("item_tokens", lambda t, i: F.struct(
        i.alias("at"), F.when(t.startswith(_MAYBE), F.concat(F.lit(f"{_MARK}name:"), value(t))).otherwise(t).alias("a"), F.get("doc_tokens", i + F.col("shift")).alias("b"), t.startswith(_MARK).alias("slot"), t.startswith(_MAYBE).alias("maybe")))
    slots = F.filter(described, lambda s: s["slot"] & ~(s["maybe"] & F.coalesce(value(s["a"]) == value(s["b"]), F.lit(False))) & F.exists("places", lambda p: covers(p, s["at"])))

    def sound(known: Column) -> Column:
        """Matched places without a value that stands for several, and the slots."""
        pairs = F.array_distinct(F.transform(known, lambda s: F.struct(s["a"].alias("a"), s["b"].alias("b"))))
        several = once(pairs, lambda ps: F.filter(F.array_distinct(F.transform(ps, lambda p: p["a"])), lambda a: F.size(F.filter(ps, lambda p: p["a"] == a)) > 1))
        bad = once(several, lambda names: F.filter(known, lambda s: F.array_contains(names, s["a"])))
        worded = lambda p: F.exists(F.slice("item_tokens", p + 1, F.col("width")), lambda t: ~t.startswith(_MARK))
        good = once(bad, lambda wrong: F.filter("places", lambda p: ~F.exists(wrong, lambda s: covers(p, s["at"])) & (worded(p) | ~F.exists(known, lambda s: s["maybe"] & covers(p, s["at"])))))
        return F.struct(good.alias("places"), known.alias("slots"))

    checked = aligned.select("doc_id", "text_hash", "item", "shift", "windows", "width", once(slots, sound).alias("s"))
    checked = checked.select("doc_id", "text_hash", "item", "shift", "windows", "width", "s.slots", F.col("s.places").alias("good"))
    of_window = F.filter("slots", lambda s: covers(F.col("place"), s["at"]))
    kept = checked.select("doc_id", "text_hash", "item", "shift", "windows", "width", "slots", F.explode("good").alias("place"))
    kept = stored(kept.select("doc_id", "text_hash", "item", "shift", "windows", "place", F.transform(of_window, lambda s: F.struct(s["a"].alias("a"), s["b"].alias("b"))).alias("bound")), "sound")
    name = ["doc_id", "text_hash", "item", "windows"]
    changed = F.max(F.exists("bound", lambda s: s["a"] != s["b"]))
    alone = kept.groupBy(*name, "shift").agg(F.count("*").alias("matched"), changed.alias("changed"))
    # over all offsets: a value that two offsets bind to different ones drops the windows that hold it
    images = kept.select(*name, F.explode("bound").alias("s")).groupBy(*name, "s.a").agg(F.min("s.b").alias("x"), F.max("s.b").alias("y")).filter("x <> y")
    torn = images.groupBy(*name).agg(F.collect_set("a").alias("torn"))
    k, t = kept.alias("k"), torn.alias("t")
    same = (F.col("k.text_hash") == F.col("t.text_hash")) & (F.col("k.item") == F.col("t.item")) & F.col("k.doc_id").eqNullSafe(F.col("t.doc_id"))
    free = k.join(t, same, "left").filter(F.col("t.torn").isNull() | ~F.exists("k.bound", lambda s: F.array_contains("t.torn", s["a"]))).select("k.*")
    both = free.groupBy(*name).agg(F.countDistinct("place").alias("matched"), changed.alias("changed"))
    best = alone.drop("shift").unionByName(both).groupBy(*name).agg(F.max(F.struct("matched", (~F.col("changed")).alias("plain"))).alias("m"))
    out = best.select(*name, F.col("m.matched").alias("matched"), (~F.col("m.plain")).alias("changed")).withColumn("share", F.col("matched") / F.col("windows")).filter(F.col("share") >= min_share)
    return out.join(items.select("item", "item_id"), "item").select("doc_id", "text_hash", "item_id", "matched", "windows", "share", "changed")


def _beside(left: DataFrame, total: DataFrame) -> DataFrame:
    t = total.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), F.col("item").alias("_i"), "all_places")
    return left.join(t, (left["text_hash"] == t["_t"]) & (left["item"] == t["_i"]) & left["doc_id"].eqNullSafe(t["_d"])).drop("_d", "_t", "_i")


def op1_decontam(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contaminated(documents(spark, sf_dir).select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
    best = found.filter("doc_id is not null").groupBy("doc_id", "item_id").agg(F.max(F.struct("share", F.col("matched").cast("long").alias("matched"), F.col("windows").cast("long").alias("windows"), "changed")).alias("m"))
    return best.select("doc_id", "item_id", "m.matched", "m.windows", "m.share", "m.changed")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Third pipeline stage: documents that hold a benchmark item go."""
    found = contaminated(docs.select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
    name = fresh("text_hash", docs)
    gone = found.select(F.col("text_hash").alias(name)).distinct()
    return docs.withColumn(name, F.xxhash64("text")).join(gone, name, "left_anti").select(*(F.col(f"`{c}`") for c in docs.columns))
