"""Personal data by patterns and by what terms tell about them; DataFrame functions only.

Base entities (e-mail and IP addresses, card and phone numbers) are found by patterns. The corpus then tells how strongly a term
reveals an entity: over all documents, df(t), df(e) and co(t, e) count those that hold the term, the entity, and both, however far
apart. With pointwise mutual information PMI = log(N co / (df(t) df(e))) and the entity's
information IC = log(N / df(e)), the disclosure PMI / IC is 1 where the term gives the entity away. Terms at
``GENERALISE`` or more are generalised to their type, at ``REMOVE`` or more removed, wherever they stand in the documents of that
entity; what fewer than ``MIN_DOCUMENTS`` documents hold together is no evidence and stays. Terms inside base entities don't count.

Defined results: null and empty texts have no spans; repeated rows count as documents and get the same spans; an entity that
every document holds discloses nothing; rows without doc_id are kept like others; only doc_id and text are read.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.llm.session_io import documents, fresh, once, stored

KINDS = ("email", "ip", "card", "phone")
#: Starts are anchored to the ends of matches or to the beginnings of runs, and repeats are possessive: the matches are those of the
#: plain patterns, without their quadratic or deep backtracking.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]+\.[0-9]+\.[0-9]+",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
_OCTET = "0*(?:[0-9]|[1-9][0-9]|1[0-9][0-9]|2[0-4][0-9]|25[0-5])"
_TERM = r"[\p{L}\p{N}]{3,}"
MIN_DOCUMENTS = 2
_RUN = 128  # matches whose places are summed up at once
_SALT = 16  # parts that the rows of one entity are dealt to
GENERALISE = 0.6
REMOVE = 0.9


def spans_of(text: Column, pattern: str) -> Column:
    """Array of (start, end, match), in code points, of a pattern's successive matches. Runs of ``_RUN`` of them are placed one by one, since
    a growing array is copied at each step."""
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)
    joined = F.arrays_zip(F.slice(between, 1, F.size(matches)).alias("gap"), matches.alias("match"))

    def sized(all_: Column) -> Column:
        runs = F.transform(F.sequence(F.lit(0), F.floor((F.size(all_) - 1) / _RUN).cast("int")), lambda i: F.slice(all_, i * _RUN + 1, _RUN))
        return F.transform(runs, lambda r: F.struct(r.alias("run"), F.aggregate(r, F.lit(0), lambda acc, x: acc + F.length(x["gap"]) + F.length(x["match"])).alias("size")))

    def placed(parts: Column) -> Column:
        begins = F.aggregate(parts, F.array(F.lit(0)), lambda acc, r: F.concat(acc, F.array(F.element_at(acc, -1) + r["size"])))
        return F.flatten(F.transform(F.arrays_zip(parts.alias("r"), F.slice(begins, 1, F.size(parts)).alias("at")), lambda z: _placed(z["r"]["run"], z["at"])))

    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")
    return once(joined, lambda j: F.when(F.size(j) > 0, once(sized(j), placed)).otherwise(empty))


def _placed(joined: Column, at: Column) -> Column:
    """(start, end, match) of (gap, match) that follow a place."""
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        end = start + F.length(x["match"])
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), x["match"].alias("match")))).alias("out"))

    return F.aggregate(joined, F.struct(at.alias("at"), empty.alias("out")), step, lambda acc: acc["out"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether the check digit fits: every second digit from the right counts double, nines cast out."""
    n = F.length(digits)

    def weighed(i: Column) -> Column:
        d = F.substring(digits, n - i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when(i % 2 == 1, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), lambda acc, i: acc + weighed(i)) % 10 == 0


def _valid(kind: str, match: Column) -> Column:
    if kind == "ip":
        return match.rlike(rf"^{_OCTET}(?:\.{_OCTET}){{3}}$")
    n = F.length(_digits(match))
    if kind == "card":
        return F.when(n.between(13, 19), luhn(_digits(match))).otherwise(False)
    if kind == "phone":
        return n.between(9, 15)
    return F.lit(True)


def _checked(kind: str) -> Callable[[Column], Column]:
    return lambda s: _valid(kind, s["match"])


def base_spans(text: Column) -> dict[str, Column]:
    """Valid base spans of each kind; a text without the kind's characters is passed over."""
    empty = F.array().cast("array<struct<start:int,end:int,match:string>>")
    needs = {"email": text.contains("@"), "ip": text.rlike(r"[0-9]\.[0-9]+\.[0-9]"), "card": text.rlike(r"[0-9][ -]?[0-9]"), "phone": text.contains("+")}
    return {k: F.coalesce(F.when(needs[k], F.filter(spans_of(text, PATTERNS[k]), _checked(k))), empty) for k in KINDS}


def found_in(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, email, ip, card, phone; where there are any, entities (their hashes) and words (the terms outside them, with places)."""
    named = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.coalesce("text", F.lit("")).alias("text"))
    spans = base_spans(F.col("text"))
    base = named.select("*", *(c.alias(k) for k, c in spans.items()))

    def hashed(kind: str) -> Callable[[Column], Column]:
        value = {"email": F.lower, "ip": lambda m: m}.get(kind, _digits)
        return lambda s: F.xxhash64(F.lit(kind), value(s["match"]))

    entities = F.array_distinct(F.concat(*(F.transform(k, hashed(k)) for k in KINDS)))
    some = F.size("email") + F.size("ip") + F.size("card") + F.size("phone") > 0
    covered = F.transform(F.concat(*KINDS), lambda s: F.struct(s["start"], s["end"]))
    both = F.struct(covered.alias("base"), spans_of(F.col("text"), _TERM).alias("words"))
    outside = lambda z: F.filter(z["words"], lambda t: ~F.exists(z["base"], lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"])))
    return base.select("doc_id", "text_hash", *KINDS, F.when(some, entities).alias("entities"), F.when(some, once(both, outside)).alias("words"))


def _term(match: Column) -> Column:
    return F.xxhash64(F.lower(match))


def _salted(rows: DataFrame) -> DataFrame:
    """Each row once for each part that its entity's documents are dealt to."""
    return rows.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(_SALT - 1))))


def _part() -> Column:
    return F.pmod(F.xxhash64("doc_id", "text_hash"), F.lit(_SALT)).cast("int").alias("part")


def entity_frequencies(found: DataFrame) -> DataFrame:
    """(entity, de) of the entities that enough documents hold."""
    return found.select(F.explode("entities").alias("entity")).groupBy("entity").agg(F.count("*").alias("de")).filter(F.col("de") >= MIN_DOCUMENTS)


def _together(found: DataFrame, frequencies: DataFrame) -> DataFrame:
    """doc_id, text_hash, part, term, entity: one row for each document, of all its terms and those entities that other documents hold too."""
    held = found.select("doc_id", "text_hash", F.explode("entities").alias("entity")).distinct().withColumn("part", _part())
    shared = held.join(_salted(frequencies.select("entity")), ["entity", "part"]).groupBy("doc_id", "text_hash").agg(F.collect_set("entity").alias("shared")).alias("s")
    rows = found.filter("entities is not null").select("doc_id", "text_hash", F.array_distinct(F.transform("words", lambda w: _term(w["match"]))).alias("terms")).alias("f")
    met = rows.join(shared, (F.col("f.text_hash") == F.col("s.text_hash")) & F.col("f.doc_id").eqNullSafe(F.col("s.doc_id"))).select("f.doc_id", "f.text_hash", "terms", "shared")
    return met.select("doc_id", "text_hash", "shared", F.explode("terms").alias("term")).select("doc_id", "text_hash", _part(), "term", F.explode("shared").alias("entity"))


def document_frequencies(docs: DataFrame) -> DataFrame:
    """(term, df) over all documents."""
    terms = F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), r"[^\p{L}\p{N}]+"))
    return docs.select(F.explode(terms).alias("w")).filter(F.length("w") >= 3).select(F.xxhash64("w").alias("term")).groupBy("term").agg(F.count("*").alias("df"))


def disclosures(docs: DataFrame, together: DataFrame, frequencies: DataFrame) -> DataFrame:
    """(term, entity, disclosure) of the pairs with enough evidence, at ``GENERALISE`` or more."""
    pairs = together.groupBy("term", "entity").agg(F.count("*").alias("co")).filter(F.col("co") >= MIN_DOCUMENTS)
    total = docs.count()
    joined = pairs.join(document_frequencies(docs), "term").join(frequencies, "entity")
    n = F.lit(float(max(total, 1)))
    pmi = F.log(n * F.col("co") / (F.col("df") * F.col("de")))
    information = F.log(n / F.col("de"))
    return joined.withColumn("disclosure", F.when(information > 0, pmi / information)).filter(F.col("disclosure") >= GENERALISE).select("term", "entity", "disclosure")


def all_spans(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, the four arrays of base spans, and terms: array of (start, end, match, disclosure); one row per document."""
    found = stored(found_in(docs), "entities")
    frequencies = stored(entity_frequencies(found), "frequencies")
    together = stored(_together(found, frequencies), "together")
    strong = stored(disclosures(docs, together, frequencies), "strong")
    hits = together.join(_salted(strong), ["term", "entity", "part"]).groupBy("doc_id", "text_hash", "term").agg(F.max("disclosure").alias("disclosure"))
    added = hits.groupBy("doc_id", "text_hash").agg(F.map_from_entries(F.collect_list(F.struct("term", "disclosure"))).alias("told"))
    left, right = found.drop("entities").alias("l"), added.alias("r")
    joined = left.join(right, (F.col("l.text_hash") == F.col("r.text_hash")) & F.col("l.doc_id").eqNullSafe(F.col("r.doc_id")), "left").select("l.*", "r.told")
    marked = F.transform("words", lambda w: F.struct(w["start"].alias("start"), w["end"].alias("end"), w["match"].alias("match"), F.try_element_at(F.col("told"), _term(w["match"])).alias("disclosure")))
    terms = F.when(F.col("told").isNotNull(), F.filter(marked, lambda t: t["disclosure"].isNotNull()))
    return joined.select("doc_id", "text_hash", *KINDS, F.coalesce(terms, F.array().cast("array<struct<start:int,end:int,match:string,disclosure:double>>")).alias("terms"))


def _named(kind: str) -> Column:
    return F.transform(kind if kind != "term" else "terms", lambda s: F.concat_ws(":", F.lit(kind), s["start"].cast("string"), s["end"].cast("string")))


def op9_pii_info(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = all_spans(documents(spark, sf_dir).select("doc_id", "text"))
    base = F.concat(*(_named(k) for k in KINDS))
    return rows.select(
        "doc_id",
        *(F.size(k).cast("long").alias(f"n_{k}") for k in KINDS),
        F.sha2(F.array_join(base, ",").cast("binary"), 256).alias("base_sha256"),
        F.array_join(F.concat(base, _named("term")), ",").alias("spans"),
    )


def _cover(spans: Column) -> Column:
    """Sorted spans with overlapping ones merged under the first one's placeholder, in runs of ``_RUN``: a growing array is copied at each step."""
    kind = "struct<start:int,end:int,put:string>"
    none = F.array().cast(f"array<{kind}>")

    def one(acc: Column, s: Column) -> Column:
        last = acc["last"]
        meets = F.coalesce(last["end"] > s["start"], F.lit(False))
        grown = F.struct(last["start"].alias("start"), F.greatest(last["end"], s["end"]).alias("end"), last["put"].alias("put"))
        done = F.when(meets | last.isNull(), acc["done"]).otherwise(F.concat(acc["done"], F.array(last)))
        return F.struct(done.alias("done"), F.when(meets, grown).otherwise(s).alias("last"))

    def run(acc: Column, part: Column) -> Column:
        inner = F.aggregate(part, F.struct(none.alias("done"), acc["last"].alias("last")), one)
        return once(inner, lambda i: F.struct(F.concat(acc["done"], i["done"]).alias("done"), i["last"].alias("last")))

    def merged(rows: Column) -> Column:
        parts = F.transform(F.sequence(F.lit(0), F.floor((F.size(rows) - 1) / _RUN).cast("int")), lambda i: F.slice(rows, i * _RUN + 1, _RUN))
        return F.aggregate(parts, F.struct(none.alias("done"), F.lit(None).cast(kind).alias("last")), run, lambda acc: F.concat(acc["done"], F.array(acc["last"])))

    return once(F.sort_array(spans), lambda rows: F.when(F.size(rows) > 0, merged(rows)).otherwise(none))


def sanitise(docs: DataFrame) -> DataFrame:
    """``docs`` with entities replaced by their kind, terms generalised or removed; n_chars, where present, follows the text."""
    rows = all_spans(docs.select("doc_id", "text"))

    def placed(kind: str) -> Callable[[Column], Column]:
        return lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lit(f"[{kind.upper()}]").alias("put"))

    base = F.concat(*(F.transform(k, placed(k)) for k in KINDS))
    kind = lambda m: F.when(m.rlike(r"^\p{N}+$"), "[NUMBER]").when(m.rlike(r"^\p{Lu}"), "[NAME]").otherwise("[TERM]")
    terms = F.transform("terms", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.when(s["disclosure"] >= REMOVE, "").otherwise(kind(s["match"])).alias("put")))
    h, cover_of, d, t = (fresh(f"pii_{x}", docs) for x in ("hash", "cover", "doc", "text_hash"))
    cover = rows.filter(F.size("email") + F.size("ip") + F.size("card") + F.size("phone") > 0).select(F.col("doc_id").alias(d), F.col("text_hash").alias(t), _cover(F.concat(base, terms)).alias(cover_of))
    cover = stored(cover.dropDuplicates([d, t]), "cover")
    hashed = docs.withColumn(h, F.xxhash64("text"))
    joined = hashed.join(cover, (hashed[h] == cover[t]) & hashed["doc_id"].eqNullSafe(cover[d]), "left")
    begin = lambda i: F.when(i > 0, F.get(cover_of, i - 1)["end"]).otherwise(0)
    parts = F.transform(cover_of, lambda s, i: F.concat(F.substring("text", begin(i) + 1, s["start"] - begin(i)), s["put"]))
    tail = F.element_at(cover_of, -1)["end"]
    text = F.when(F.col(cover_of).isNull(), F.col("text")).otherwise(F.concat(F.array_join(parts, ""), F.substring("text", tail + 1, F.length("text"))))
    out = joined.withColumn("text", text)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(dict(docs.dtypes)["n_chars"]))
    return out.select(*(F.col(f"`{c}`") for c in docs.columns))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Fourth pipeline stage: every document stays, without its personal data."""
    return sanitise(docs)
