"""Personal data: base patterns, and terms that would give a masked entity away.

All is DataFrame functions. Base matches come with their places: the pieces between matches and
the matches themselves, in turn, add up to the text, so places are running sums of lengths.

Disclosure: a protected entity is a base match, and also the group it belongs to: the domain of an
e-mail address, the first two parts of an ip, the issuer digits of a card, the first digits of a
phone. (The kind itself is not protected: the mask names it.) The words of a text (three letters or
more) may tell who is meant after masking. Over the whole corpus, with N rows and n(.) rows holding
a term, an entity, or both anywhere in the text,
    PMI(t; e) = log2(N n(t, e) / (n(t) n(e))),   IC(e) = log2(N / n(e)),
and PMI / IC is the share of the entity's information that the term gives: 1 if the term occurs
with no other. A term tells when the share is at least ``threshold`` with ``prior`` rows added to
n(t) that hold the entity by chance, so rare terms need more, and none is left out for being in one
text only. Telling terms are spans of kind ``term`` at all their places in every text with that
entity, but for those inside a base match; those of share 1 are removed, the others generalised.

Each pattern runs once over all texts. What is marked depends on the text alone, so it is found once
for each distinct text with an entity and joined back by digest; rows that can hold none (no digit
and no @) join nothing.

Defined results: a null text is empty and stays null; null ids are kept; repeated rows get equal
spans, since spans depend on texts only; a share equal to the threshold tells; very long texts are
read whole, and places are summed in blocks, so that their cost stays in proportion; an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from itemspark.session import cut

#: In the order of results. Possessive repeats don't recurse, whatever the length of a match; the
#: conditions in front keep long runs without a match linear, and change no match.
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
TERM = "term"
TERM_PATTERN = r"\p{L}{3,}"
_NEEDS = {"email": "@", "ip": ".", "phone": "+"}
_MENTION = "array<struct<start:int,end:int,value:string>>"


#: Matches whose places are summed in one go: a list is copied for each match it gets.
BLOCK = 256


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def located(text: Column, pattern: str, wanted: Callable[[Column], Column] | None = None) -> Column:
    """Matches of ``pattern``, or the ``wanted`` of them, with their places.

    The last gap has no match. Blocks of matches are placed from 0 and then moved.
    """
    parts = F.arrays_zip(F.split(text, pattern, -1).alias("gap"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("value"))
    start = F.struct(F.lit(0).alias("at"), F.array().cast(_MENTION).alias("out"))

    def step(s: Column, p: Column) -> Column:
        begin = s["at"] + F.char_length(p["gap"])
        end = begin + F.char_length(p["value"])
        out = F.concat(s["out"], F.array(F.struct(begin.alias("start"), end.alias("end"), p["value"].alias("value"))))
        keep = p["value"].isNotNull() & wanted(p["value"]) if wanted else p["value"].isNotNull()
        return F.struct(end.alias("at"), F.when(keep, out).otherwise(s["out"]).alias("out"))

    def moved(s: Column, w: Column) -> Column:
        here = F.transform(w["out"], lambda m: F.struct((m["start"] + s["at"]).alias("start"), (m["end"] + s["at"]).alias("end"), m["value"].alias("value")))
        return F.struct((s["at"] + w["at"]).alias("at"), F.concat(s["out"], F.array(here)).alias("out"))

    def whole(parts: Column) -> Column:
        last = F.floor((F.size(parts) - 1) / BLOCK).cast("int")
        blocks = F.transform(F.sequence(F.lit(0), last), lambda b: F.aggregate(F.slice(parts, b * BLOCK + 1, F.lit(BLOCK)), start, step))
        none = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{_MENTION}>").alias("out"))
        return F.aggregate(blocks, none, moved, lambda s: F.flatten(s["out"]))

    return _let(parts, whole)


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(value: Column) -> Column:
    digits = F.reverse(_digits(value))

    def add(s: Column, k: Column) -> Column:
        d = F.ascii(F.substring(digits, k, F.lit(1))) - 48
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return s + F.when(k % 2 == 0, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add) % 10 == 0


def _holds(kind: str, value: Column) -> Column:
    if kind == "ip":
        # a part of up to 255 has three digits at most after its leading zeros
        return F.forall(F.split(value, r"\."), lambda p: F.regexp_replace(p, "^0+", "").rlike("^(?:[0-9]{0,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    if kind == "card":
        return F.when(F.length(_digits(value)).between(16, 19), _luhn(value)).otherwise(False)
    if kind == "phone":
        return F.length(_digits(value)).between(8, 15)
    return F.lit(True)


def mentions(text: Column, kind: str) -> Column:
    found = located(text, PATTERNS[kind])
    valid = F.filter(found, lambda m: _holds(kind, m["value"])) if kind != "email" else found
    if kind in _NEEDS:
        return F.when(F.instr(text, _NEEDS[kind]) > 0, valid).otherwise(F.array().cast(_MENTION))
    return valid


def base(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, digest of the text, one array of mentions for each kind, and the text if there are any."""
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(F.col(doc_id).alias("doc_id"), body.alias("body"))
    found = rows.select("doc_id", F.md5("body").alias("digest"), *(mentions(F.col("body"), k).alias(k) for k in PATTERNS), "body")
    return found.withColumn("body", F.when(sum((F.size(k) for k in PATTERNS), F.lit(0)) > 0, F.col("body")))


def _each_kind(make: Callable[[str, Column], Column]) -> Column:
    """One array over the mentions of all kinds, in the order of PATTERNS."""

    def of(kind: str) -> Column:
        return F.transform(kind, lambda m: make(kind, m))

    return F.concat(*[of(k) for k in PATTERNS])


def _entities(kind: str, mention: Column) -> Column:
    """The literal entity and its group."""
    value = F.lower(mention["value"])
    group = {"email": F.substring_index(value, "@", -1), "ip": F.substring_index(value, ".", 2), "card": F.substring(_digits(value), 1, 6), "phone": F.substring(_digits(value), 1, 5)}[kind]
    # a phone written in several ways is one
    literal = F.concat(F.lit("+"), _digits(value)) if kind == "phone" else _digits(value) if kind == "card" else value
    return F.array(F.concat(F.lit(f"{kind}:"), literal), F.concat(F.lit(f"{kind}~"), group))


def _words(text: Column) -> Column:
    return F.array_distinct(F.transform(F.regexp_extract_all(text, F.lit(TERM_PATTERN), F.lit(0)), F.lower))


def _outside(body: Column) -> Column:
    """The text without its base matches."""
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    step = lambda s, m: F.struct(F.greatest(s["at"], m["end"]).alias("at"), F.concat(s["out"], F.lit(" "), F.substring(body, s["at"] + 1, m["start"] - s["at"])).alias("out"))
    every = F.array_sort(_each_kind(lambda kind, m: F.struct(m["start"].alias("start"), m["end"].alias("end"))))
    return F.aggregate(every, start, step, lambda s: F.concat(s["out"], F.lit(" "), F.substring(body, s["at"] + 1, F.lit(2**31 - 1))))


def disclosures(docs: DataFrame, found: DataFrame, *, text: str = "text", threshold: float = 0.8, prior: float = 2.0) -> tuple[DataFrame, DataFrame]:
    """(entity, term, share) of the telling terms, and the distinct texts with entities."""
    return _disclosures(docs, found, text, threshold, prior)[:2]


def _disclosures(docs: DataFrame, found: DataFrame, text: str = "text", threshold: float = 0.8, prior: float = 2.0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The same, and (digest, entities, term, held: it stands in the text as it is) of all terms that are seldom enough to tell."""
    spark = docs.sparkSession
    named = F.array_distinct(F.flatten(_each_kind(_entities)))
    texts = found.filter("body is not null").select("digest", "body", named.alias("entities"), *PATTERNS)
    texts = texts.groupBy("digest").agg(F.count("*").alias("rows"), *(F.first(c).alias(c) for c in ("body", "entities", *PATTERNS)))
    texts = cut(texts, "texts")
    held = texts.select(F.explode("entities").alias("entity"), "rows").groupBy("entity").agg(F.sum("rows").alias("n_entity"))
    total = float(found.count())

    def needed(n_entity: Column) -> Column:
        """Part of a term's rows, prior rows included, that must hold the entity."""
        return F.pow(n_entity / F.lit(total), F.lit(1 - threshold))

    # no term with more rows than this tells of any entity
    most = held.agg(F.max((F.col("n_entity") + prior) / needed(F.col("n_entity")))).first()[0]
    if most is None:
        none = spark.createDataFrame([], "digest string, entities array<string>, term string, held boolean")
        return spark.createDataFrame([], "entity string, term string, share double"), texts, none
    words = docs.select(F.explode(_words(F.col(f"`{text}`").cast("string"))).alias("term"))
    seen = words.groupBy("term").agg(F.count("*").alias("n_term")).filter(F.col("n_term") <= most)
    # a term that stands in base matches only counts, but there is nothing to mark; one row for each term of a text
    both = F.struct(_words(F.col("body")).alias("held"), _words(_outside(F.col("body"))).alias("open"))

    def listed(w: Column) -> Column:
        parts = ((F.array_intersect(w["held"], w["open"]), True, True), (F.array_except(w["held"], w["open"]), True, False), (F.array_except(w["open"], w["held"]), False, True))
        return F.array(*(F.struct(terms.alias("terms"), F.lit(inside).alias("held"), F.lit(free).alias("open")) for terms, inside, free in parts))

    own = texts.select("digest", F.explode(_let(both, listed)).alias("w")).select("digest", F.explode("w.terms").alias("term"), "w.held", "w.open")
    beside = own.join(seen.hint("merge"), "term").join(texts.select("digest", "rows", "entities").hint("merge"), "digest")
    beside = cut(beside.select("digest", "entities", "rows", "term", "held", "open", "n_term"), "beside")
    pairs = beside.select("term", "held", "open", "n_term", "rows", F.explode("entities").alias("entity")).groupBy("entity", "term").agg(F.first("n_term").alias("n_term"), F.sum(F.when(F.col("held"), F.col("rows"))).alias("together"), F.max("open").alias("open")).filter("open")
    rated = pairs.join(held.hint("merge"), "entity")
    chance = F.col("n_entity") / F.lit(total)
    information = F.log2(1 / chance)
    share = F.when(information > 0, F.log2(F.col("together") / F.col("n_term") / chance) / information).otherwise(0.0)
    tells = (information > 0) & ((F.col("together") + prior * chance) / (F.col("n_term") + prior) >= needed(F.col("n_entity")))
    return cut(rated.filter(tells).select("entity", "term", share.alias("share")), "disclosing").orderBy("entity", "term"), texts, beside


_SPAN = "array<struct<kind:string,start:int,end:int>>"


def marked(docs: DataFrame, found: DataFrame, **options) -> DataFrame:
    """For each distinct text with an entity: digest, body, its base spans, the telling terms
    apart from them (start, end, share), and all spans, base kinds as listed, then terms."""
    telling, texts, beside = _disclosures(docs, found, **options)
    # words of the text only, so that a domain's many terms aren't dealt to each of its texts; frequent ones tell nothing
    own = beside.filter("held").select("digest", F.explode("entities").alias("entity"), "term")
    hit = own.join(telling.hint("merge"), ["entity", "term"]).groupBy("digest", "term").agg(F.max("share").alias("share"))
    hit = hit.groupBy("digest").agg(F.map_from_entries(F.collect_list(F.struct("term", "share"))).alias("tell"))
    plain = _each_kind(lambda kind, m: F.struct(F.lit(kind).alias("kind"), m["start"].alias("start"), m["end"].alias("end")))
    at = located(F.col("body"), TERM_PATTERN, lambda w: F.map_contains_key("tell", F.lower(w)))
    terms = F.transform(at, lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.element_at("tell", F.lower(m["value"])).alias("share")))
    none = F.array().cast("array<struct<start:int,end:int,share:double>>")
    whole = texts.join(hit.hint("merge"), "digest", "left").select("digest", "body", plain.alias("base"), F.when(F.col("tell").isNull(), none).otherwise(terms).alias(TERM))
    apart = F.filter(TERM, lambda t: ~F.exists("base", lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"])))
    more = F.transform("apart", lambda t: F.struct(F.lit(TERM).alias("kind"), t["start"].alias("start"), t["end"].alias("end")))
    return whole.withColumn("apart", apart).withColumn("spans", F.concat("base", more).cast(_SPAN)).drop(TERM)


def _joined(spans: str) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat(s["kind"], F.lit(":"), s["start"].cast("string"), F.lit(":"), s["end"].cast("string"))))


def find(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """doc_id, counts of base kinds, base_sha256 and all spans as one string."""
    found = cut(base(docs, doc_id=doc_id, text=text), "mentions")
    spans = cut(marked(docs, found, text=text, **options).select("digest", _joined("base").alias("base"), _joined("spans").alias("spans")), "spans")
    short = found.select("doc_id", "digest", F.col("body").isNotNull().alias("some"), *(F.size(k).cast("long").alias(f"n_{k}") for k in PATTERNS))
    held = short.filter("some").join(spans, "digest")
    empty = short.filter("not some").withColumns({"base": F.lit(""), "spans": F.lit("")})
    return held.unionByName(empty).select(F.col("doc_id").alias(doc_id), *(f"n_{k}" for k in PATTERNS), F.sha2("base", 256).alias("base_sha256"), "spans")


def sanitise(docs: DataFrame, *, text: str = "text", **options) -> DataFrame:
    """``docs`` with entities and partly telling terms generalised, fully telling terms removed.

    Of overlapping spans the first counts.
    """
    found = cut(base(docs.withColumn("__none", F.lit(None).cast("long")), doc_id="__none", text=text), "mentions")
    put = lambda kind: F.concat(F.lit("<"), F.upper(kind), F.lit(">"))
    cuts = F.concat(
        F.transform("base", lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), put(s["kind"]).alias("put"))),
        F.transform("apart", lambda t: F.struct(t["start"].alias("start"), t["end"].alias("end"), F.when(t["share"] >= 1 - 1e-9, F.lit("")).otherwise(put(F.lit(TERM))).alias("put"))),
    )
    begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(s: Column, m: Column) -> Column:
        fresh = m["start"] >= s["at"]
        kept = F.substring(F.col("body"), s["at"] + 1, m["start"] - s["at"])
        return F.struct(F.greatest(s["at"], m["end"]).alias("at"), F.when(fresh, F.concat(s["out"], F.array(kept, m["put"]))).otherwise(s["out"]).alias("out"))

    rest = F.lit(2**31 - 1)
    clean = F.aggregate(F.array_sort(cuts), begin, step, lambda s: F.concat(F.concat_ws("", s["out"]), F.substring(F.col("body"), s["at"] + 1, rest)))
    # one row for each distinct text with an entity
    changed = cut(marked(docs, found, text=text, **options).select(F.col("digest").alias("__digest"), clean.alias("__clean")), "cleaned")
    body = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"), body.alias("__body"))
    # no kind is without a digit or an @
    able = F.col("__body").rlike("[0-9@]")
    joined = rows.filter(able).withColumn("__digest", F.md5("__body")).join(changed, "__digest", "left").select("__row", "__clean")
    whole = joined.unionByName(rows.filter(~able).select("__row", F.lit(None).cast("string").alias("__clean")))
    return whole.select(*(F.coalesce("__clean", F.col(f"__row.`{c}`").cast("string")).alias(c) if c == text else F.col(f"__row.`{c}`").alias(c) for c in docs.columns))
