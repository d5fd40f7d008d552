r"""Personal data and the terms that give it away.

Direct identifiers are found by pattern, kind by kind. Then information theory widens the net: the terms of the
documents that have an identifier are counted over the corpus, and a term whose pointwise mutual information with the
identifier reaches half of the identifier's own information content discloses it. Wherever it stands in a document that
has the identifier, it is removed as well:

    PMI(term; entity) >= 1/2 IC(entity)   <=>   N * c(term, entity)^2 >= c(term)^2 * c(entity)

with document counts c over all N documents. A pair must be seen in at least three documents.

The patterns are rewritten for Java's backtracking engine: possessive repeats, and starts only where a run begins, so
that no text takes more than linear time. Matches are the same, since a run that fails at its first character fails at
all later ones too.

Defined results: a null text counts as empty and has no spans; repeated rows are kept and equal texts have equal spans;
an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planpress.llm.names import unused
from planpress.session import stage

KINDS = ("email", "ip", "card", "phone")
# The patterns of the four kinds.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[ -]?[0-9])++",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
#: A text without this has no match of the kind.
NEEDS = {"email": "@", "ip": ".", "phone": "+"}
SUPPORT = 3
TERM = r"\p{L}{3,}"
#: Rows up to which a staged table is broadcast.
SMALL = 200_000
BLOCK = 256


def _let(value: Column, use) -> Column:
    """use(value), with value computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _before(steps: Column) -> Column:
    """Sums of the elements before each one; in two levels, so that long arrays aren't copied once per element."""

    def running(part: Column, start: Column) -> Column:
        zero = F.struct(start.alias("sum"), F.array().cast("array<bigint>").alias("out"))
        push = lambda a, x: F.struct((a["sum"] + x).alias("sum"), F.concat(a["out"], F.array(a["sum"])).alias("out"))
        return F.aggregate(part, zero, push, lambda a: a["out"])

    none = F.array().cast("array<bigint>")
    many = F.ceil(F.size(steps) / F.lit(BLOCK)).cast("int")
    cut = F.transform(F.sequence(F.lit(1), many), lambda i: F.slice(steps, (i - 1) * BLOCK + 1, BLOCK))

    def joined(parts: Column) -> Column:
        sums = F.transform(parts, lambda p: F.aggregate(p, F.lit(0).cast("bigint"), lambda a, x: a + x))
        return F.flatten(F.zip_with(parts, running(sums, F.lit(0).cast("bigint")), running))

    return F.when(F.size(steps) == 0, none).otherwise(_let(cut, joined))


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def _luhn(digits: Column) -> Column:
    twice = lambda d: F.when(d > 4, d * 2 - 9).otherwise(d * 2)
    number = lambda c, i: F.when(i % 2 == 1, twice(c.cast("int"))).otherwise(c.cast("int"))
    each = F.filter(F.split(F.reverse(digits), ""), lambda c: c != "")
    total = F.aggregate(F.transform(each, number), F.lit(0), lambda a, x: a + x)
    return total % 10 == 0


def valid(kind: str, match: Column) -> Column:
    """Whether a match of the pattern counts."""
    if kind == "ip":
        part = lambda p: F.length(F.regexp_replace(p, "^0+(?=.)", ""))
        low = lambda p: F.substring(F.concat(F.lit("000"), p), -3, 3).cast("int") <= 255
        return F.forall(F.split(match, r"\."), lambda p: F.when(part(p) <= 3, low(p)).otherwise(False))
    if kind == "card":
        return F.when(F.length(_digits(match)).between(13, 19), _luhn(_digits(match))).otherwise(False)
    if kind == "phone":
        return F.length(_digits(match)).between(9, 15)
    return F.lit(True)


def entity(kind: str, match: Column) -> Column:
    """What a match stands for, however it is written."""
    if kind == "email":
        return F.concat(F.lit("email:"), F.lower(match))
    return F.concat(F.lit(f"{kind}:"), match if kind == "ip" else _digits(match))


SPAN = "array<struct<kind:string,start:bigint,end:bigint,entity:string>>"
KEY = ["text_hash", "n_chars"]


def base_spans(text: Column, kind: str) -> Column:
    """The kind's spans, by start, with what they stand for."""
    pattern = F.lit(PATTERNS[kind])
    parts = F.struct(
        F.split(text, PATTERNS[kind], -1).alias("gaps"),
        F.regexp_extract_all(text, pattern, F.lit(0)).alias("hits"),
    )

    def placed(p: Column) -> Column:
        steps = F.zip_with(
            F.slice(p["gaps"], 1, F.size(p["hits"])),
            p["hits"],
            lambda g, h: (F.length(g) + F.length(h)).cast("bigint"),
        )
        starts = F.zip_with(_before(steps), F.slice(p["gaps"], 1, F.size(p["hits"])), lambda b, g: b + F.length(g))
        return _let(
            F.arrays_zip(
                starts.alias("start"),
                p["hits"].alias("hit"),
            ),
            lambda z: F.transform(
                F.filter(z, lambda x: valid(kind, x["hit"])),
                lambda x: F.struct(
                    F.lit(kind).alias("kind"),
                    x["start"].alias("start"),
                    (x["start"] + F.length(x["hit"])).alias("end"),
                    entity(kind, x["hit"]).alias("entity"),
                ),
            ),
        )

    none = F.array().cast(SPAN)
    found = F.when(F.size(F.regexp_extract_all(text, pattern, F.lit(0))) > 0, _let(parts, placed).cast(SPAN))
    if kind in NEEDS:
        return F.when(F.contains(text, F.lit(NEEDS[kind])), F.coalesce(found, none)).otherwise(none)
    return F.coalesce(found, none)


def _words(text: Column) -> Column:
    return F.array_distinct(F.transform(F.regexp_extract_all(text, F.lit(TERM), F.lit(0)), F.lower))


def places(text: Column, terms: Column) -> Column:
    """(start, end) of every occurrence of the terms."""
    parts = F.struct(F.split(text, TERM, -1).alias("gaps"), F.regexp_extract_all(text, F.lit(TERM), F.lit(0)).alias("hits"))

    def placed(p: Column) -> Column:
        gaps = F.slice(p["gaps"], 1, F.size(p["hits"]))
        steps = F.zip_with(gaps, p["hits"], lambda g, h: (F.length(g) + F.length(h)).cast("bigint"))
        every = F.zip_with(
            F.zip_with(_before(steps), gaps, lambda b, g: b + F.length(g)),
            p["hits"],
            lambda s, h: F.struct(F.lower(h).alias("term"), s.alias("start"), (s + F.length(h)).alias("end")),
        )
        return F.transform(
            F.filter(every, lambda t: F.array_contains(terms, t["term"])), lambda t: F.struct(t["start"].alias("start"), t["end"].alias("end"))
        )

    return _let(parts, placed)


def _joined(spans: Column) -> Column:
    return F.array_join(
        F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ","
    )


def _limited(df: DataFrame, small: int) -> DataFrame:
    """df, broadcast if it has few rows. df is staged, so counting reads a footer."""
    return F.broadcast(df) if df.count() <= small else df


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(F.xxhash64(text).alias("text_hash"), F.length(text).alias("n_chars"), text.alias("text"))


def disclosures(docs: DataFrame, found: DataFrame, support: int = SUPPORT, small: int = SMALL) -> DataFrame:
    """For each text that has some, by its key, the places of the terms that disclose one of its entities.

    Equal texts are counted as documents, but looked at once.
    """
    total = F.lit(float(found.count()))
    square = lambda c: F.col(c).cast("double") * F.col(c)
    each = found.where(F.size("spans") > 0).select(*KEY, F.explode(F.array_distinct(F.transform("spans", lambda s: s["entity"]))).alias("entity"))
    # A pair is in no more documents than its entity or its term: what is too rare for the support needs no pairs.
    often = stage(each.groupBy("entity").agg(F.count(F.lit(1)).alias("with_entity")).where(F.col("with_entity") >= support), "pii_entities")
    owned = stage(
        each.join(_limited(often, small), "entity").groupBy(*KEY, "entity", "with_entity").agg(F.count(F.lit(1)).alias("copies")), "pii_owned"
    )
    holders = stage(owned.select(*KEY).distinct(), "pii_holders")
    texts = stage(_keyed(docs).join(_limited(holders, small), KEY).groupBy(*KEY).agg(F.first("text").alias("text")), "pii_texts")
    terms = stage(texts.select(*KEY, F.explode(_words(F.col("text"))).alias("term")), "pii_terms")
    counted = (
        _keyed(docs)
        .select(F.explode(_words(F.col("text"))).alias("term"))
        .groupBy("term")
        .agg(F.count(F.lit(1)).alias("with_term"))
        .where(F.col("with_term") >= support)
        # An inner join: a semi join would be pushed below the counting, to every word.
        .join(_limited(stage(terms.select("term").distinct(), "pii_wanted"), small), "term")
    )
    inside = stage(terms.join(_limited(stage(counted, "pii_counted"), small), "term"), "pii_inside")
    pairs = stage(
        inside.join(owned, KEY)
        # both is at most with_entity
        .where(total * F.col("with_entity") >= square("with_term"))
        .groupBy("entity", "term", "with_entity", "with_term")
        .agg(F.sum("copies").alias("both"))
        .where((F.col("both") >= support) & (total * square("both") >= square("with_term") * F.col("with_entity")))
        .select("entity", "term"),
        "pii_disclosing",
    )
    marked = (
        inside.select(*KEY, "term")
        .join(owned.join(_limited(pairs, small), "entity").select(*KEY, "term").distinct(), [*KEY, "term"])
        .groupBy(*KEY)
        .agg(F.collect_set("term").alias("terms"))
    )
    return stage(texts.join(marked, KEY).select(*KEY, places(F.col("text"), F.col("terms")).alias("terms")), "pii_places")


def scan(docs: DataFrame) -> DataFrame:
    """Spans of the four kinds, per document, staged."""
    text = F.coalesce(F.col("text"), F.lit(""))
    by_kind = docs.select("doc_id", text.alias("text")).select(
        "doc_id",
        F.xxhash64("text").alias("text_hash"),
        F.length("text").alias("n_chars"),
        *[base_spans(F.col("text"), k).alias(k) for k in KINDS],
    )
    narrow = by_kind.select(
        "doc_id",
        "text_hash",
        "n_chars",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.concat(*KINDS).alias("spans"),
    )
    return stage(narrow, "pii_found")


def detect(docs: DataFrame, support: int = SUPPORT, small: int = SMALL) -> DataFrame:
    """Per document: counts by kind, the base spans' digest, all spans, and the spans as an array."""
    found = scan(docs)
    key = KEY
    extra = disclosures(docs, found, support, small)
    if (extra.agg(F.sum(F.size("terms"))).first()[0] or 0) <= small:
        extra = F.broadcast(extra)
    free = lambda t: ~F.exists("spans", lambda s: (s["start"] < t["end"]) & (t["start"] < s["end"]))
    named = F.transform(
        F.filter(F.coalesce("terms", F.array().cast("array<struct<start:bigint,end:bigint>>")), free),
        lambda t: F.struct(F.lit("term").alias("kind"), t["start"].alias("start"), t["end"].alias("end")),
    )
    base = F.transform("spans", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    return (
        found.join(extra, key, "left")
        .withColumn("base", base)
        .withColumn("all", F.concat("base", named))
        .select(
            "doc_id",
            *[f"n_{k}" for k in KINDS],
            F.sha2(_joined(F.col("base")), 256).alias("base_sha256"),
            _joined(F.col("all")).alias("spans"),
            *key,
            F.col("all").alias("span_list"),
        )
    )


def sanitise(docs: DataFrame, support: int = SUPPORT, small: int = SMALL) -> DataFrame:
    """docs with identifiers generalised to their kind, as in [EMAIL], and disclosing terms removed."""
    digest, length, digest2, length2, found, clean = unused(docs, "digest", "length", "digest_", "length_", "found", "clean")
    spans = detect(docs, support, small).where(F.size("span_list") > 0).groupBy("text_hash", "n_chars").agg(F.first("span_list")).toDF(digest2, length2, found)
    text = F.coalesce(F.col("text"), F.lit(""))
    keyed = docs.withColumns({digest: F.xxhash64(text), length: F.length(text)})
    joined = keyed.join(spans, (F.col(digest) == F.col(digest2)) & (F.col(length) == F.col(length2)), "left")
    order = F.array_sort(F.transform(found, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))
    zero = F.struct(F.lit("").alias("out"), F.lit(0).cast("bigint").alias("at"))
    tag = lambda s: F.when(s["kind"] == "term", F.lit("")).otherwise(F.concat(F.lit("["), F.upper(s["kind"]), F.lit("]")))
    cut = lambda a, b: F.call_function("substring", F.col("text"), (a + 1).cast("int"), F.greatest(b - a, F.lit(0)).cast("int"))
    step = lambda a, s: F.when(s["start"] < a["at"], a).otherwise(
        F.struct(F.concat(a["out"], cut(a["at"], s["start"]), tag(s)).alias("out"), s["end"].alias("at"))
    )
    done = lambda a: F.concat(a["out"], F.call_function("substring", F.col("text"), (a["at"] + 1).cast("int")))
    rest = F.when(F.size(found) > 0, F.aggregate(order, zero, step, done)).otherwise(F.col("text"))
    return joined.withColumn(clean, rest).select(*[F.col(clean).alias("text") if c == "text" else keyed[c] for c in docs.columns])
