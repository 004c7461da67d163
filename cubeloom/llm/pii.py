"""Personal data: patterns propose spans, checksums confirm them, nearby words adjust a score.

Only DataFrame functions are used.  A kind's matches and the text between them
come from the same pattern (extraction and splitting), so a span's place is a
sum of lengths, in code points.

Base kinds (email, ip, card, phone) are kept whatever their score.  Three more
are added where their score reaches ACCEPT: iban (mod-97 must confirm), national
(nine digits in groups of 3-2-4) and secret (a key or token: 20 characters or
more, letters and digits).  No checksum confirms the last two, so only a context
word near them carries the score over the bar.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pieces_of, scan, stretch

ACCEPT = 0.6
#: Code points before and after a span in which context words count.
NEAR = 48


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    #: A text without this holds no span.
    needs: str
    base: bool
    prior: float
    context: str


# Possessive forms and look-behinds match what the plain patterns match, in linear time.
KINDS = (
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", True, 0.9, r"(?i)\b(mail|e-mail|email|contact|write)\b"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", True, 0.7, r"(?i)\b(ip|host|server|address|login)\b"),
    Kind("card", r"[0-9]++(?:[ -][0-9]++)*+", "", True, 0.8, r"(?i)\b(card|visa|pay|credit|account)\b"),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", "+", True, 0.7, r"(?i)\b(phone|call|tel|mobile|fax)\b"),
    # Where one may begin; iban_in() says where it ends.
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z](?=[A-Z][0-9]{2}(?: ?[A-Z0-9]){11})", "", False, 0.7, r"(?i)\b(iban|bank|account|transfer)\b"),
    Kind("national", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", "-", False, 0.4, r"(?i)\b(ssn|social|security|national|identity|id)\b"),
    Kind("secret", r"(?<![A-Za-z0-9_-])[A-Za-z0-9_-]{20,}+", "", False, 0.4, r"(?i)\b(token|secret|key|apikey|password|passwd|credential|bearer|auth)\b"),
)

# Characters of an IBAN by country, without spaces.
IBAN_LENGTHS = {
    country: n
    for n, countries in {
        15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL",
        24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
    }.items()
    for country in countries.split()
}
_IBAN = r"^[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}(?![A-Za-z0-9])"
#: Code points that the pattern above can see: 34 characters, a space before each of the last 30, and what follows.
_IBAN_SEES = 65


def _digits(match: Column) -> Column:
    return F.regexp_replace(match, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn test."""
    n = F.length(digits)

    def weigh(d, i):
        d = d.cast("int")
        twice = d * 2
        return F.when((n - i) % 2 == 0, F.when(twice > 9, twice - 9).otherwise(twice)).otherwise(d)

    return F.aggregate(F.transform(F.split(digits, ""), weigh), F.lit(0), lambda a, x: a + x) % 10 == 0


def mod97(match: Column) -> Column:
    """Whether an IBAN's remainder is 1."""
    flat = F.regexp_replace(match, " ", "")
    turned = F.concat(F.substring(flat, 5, 64), F.substring(flat, 1, 4))

    def step(a, c):
        code = F.ascii(c)
        return F.when(code >= 65, (a * 100 + code - 55) % 97).otherwise((a * 10 + code - 48) % 97)

    return F.aggregate(F.split(turned, ""), F.lit(0), step) == 1


def iban_in(rest: Column) -> Column:
    """The IBAN that rest begins with, or an empty string.

    What follows may look like one more group, so that every end of a group is
    tried, the last first: the country's length and mod-97 must agree.  Countries
    without a known length have mod-97 alone.
    """
    groups = F.split(F.regexp_extract(rest, _IBAN, 0), " ")
    known = F.element_at(F.create_map(*[F.lit(x) for pair in IBAN_LENGTHS.items() for x in pair]), F.substring(rest, 1, 2))

    def holds(match):
        n = F.length(F.regexp_replace(match, " ", ""))
        return F.when(n == F.coalesce(known, n), (n >= 15) & mod97(match)).otherwise(F.lit(False))

    cut = F.transform(F.sequence(F.size(groups), F.lit(1), F.lit(-1)), lambda k: F.array_join(F.slice(groups, 1, k), " "))
    return F.coalesce(F.get(F.filter(cut, holds), F.lit(0)), F.lit(""))


def confirmed(kind: str, match: Column) -> Column:
    if kind == "ip":
        # Leading zeros aside, a part has at most three digits, so that it can be read as a number.
        part = lambda p: F.regexp_replace(p, "^0+(?=.)", "")
        return F.forall(F.split(match, r"\."), lambda p: (F.length(part(p)) <= 3) & (F.when(F.length(part(p)) <= 3, part(p)).otherwise("999").cast("int") <= 255))
    if kind == "card":
        n = F.length(_digits(match))
        return F.when(n.between(14, 19), luhn(_digits(match))).otherwise(F.lit(False))
    if kind == "phone":
        return F.length(_digits(match)).between(10, 15)
    if kind == "iban":
        return match != ""
    if kind == "secret":
        return match.rlike("[0-9]") & match.rlike("[A-Za-z]")
    return F.lit(True)


def matches_of(kind: Kind, text: Column) -> Column:
    """What the kind's pattern finds: structs of gap (code points since the match before), match, n (its own)."""
    found = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0))
    # What is between and matches alternate, beginning with the former.
    pairs = F.zip_with(found, F.split(text, kind.pattern, -1), lambda m, g: F.struct(F.length(g).alias("gap"), m.alias("match"), F.length(m).alias("n")))
    may = text.contains(kind.needs) if kind.needs else F.lit(True)
    if kind.name in ("ip", "card", "iban", "national", "secret"):
        may = may & text.rlike("[0-9]")
    if kind.prior < ACCEPT:
        may = may & text.rlike(kind.context)
    if kind.name == "card":
        may = may & (F.length(_digits(text)) >= 14)
    if kind.name == "iban":
        may = may & text.rlike("[A-Z]{2}[0-9]{2}")
    none = F.array().cast("array<struct<gap:int,match:string,n:int>>")
    return F.when(may, F.filter(pairs, lambda p: p["match"].isNotNull())).otherwise(none)


def spans_of(kind: Kind, order: int, pairs: Column, pieces: Column) -> Column:
    """Spans of one kind: structs of start, kind (its order), end, score.

    pairs and pieces must be columns, not expressions: these would be evaluated anew for every span.
    """
    start = F.struct(F.lit(0).alias("start"), F.lit(0).alias("n"), F.lit("").alias("match")).cast("struct<start:int,n:int,match:string>")
    walked = scan(pairs, start, lambda a, p: F.struct((a["start"] + a["n"] + p["gap"]).alias("start"), p["n"].alias("n"), p["match"].alias("match")))
    if kind.name == "iban":
        walked = F.transform(walked, lambda s: F.struct(s["start"].alias("start"), iban_in(stretch(pieces, s["start"], F.lit(_IBAN_SEES))).alias("match")))
    walked = F.filter(walked, lambda s: confirmed(kind.name, s["match"]))

    def scored(s):
        first, end = F.greatest(s["start"] - NEAR, F.lit(0)), s["start"] + F.length(s["match"])
        near = F.concat_ws(" ", stretch(pieces, first, s["start"] - first), stretch(pieces, end, F.lit(NEAR))).rlike(kind.context)
        return F.struct(s["start"].alias("start"), F.lit(order).alias("kind"), end.alias("end"), F.when(near, F.lit(kind.prior + 0.25)).otherwise(F.lit(kind.prior)).alias("score"))

    spans = F.transform(walked, scored)
    return spans if kind.base else F.filter(spans, lambda s: s["score"] >= ACCEPT)


def find_spans(docs: DataFrame, passed: list[str]) -> DataFrame:
    """The passed columns and spans: all spans of text by start, kind and end, each with its score."""
    text = F.coalesce(F.col("text"), F.lit(""))
    met = docs.select(*passed, pieces_of(text).alias("_pieces"), *[matches_of(k, text).alias(f"_pairs{n}") for n, k in enumerate(KINDS)])
    by_kind = met.select(*passed, "_pieces", *[spans_of(k, n, F.col(f"_pairs{n}"), F.col("_pieces")).alias(f"_spans{n}") for n, k in enumerate(KINDS)])
    return by_kind.select(*passed, "_pieces", F.array_sort(F.concat(*[f"_spans{n}" for n in range(len(KINDS))])).alias("spans"))


def _joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k.name) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"], s["end"])), ",")


def _count(order: int) -> Column:
    # A default argument would be taken for the element's index.
    return F.size(F.filter("spans", lambda s: s["kind"] == order))


def find_personal_data(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256, spans (kind:start:end, joined by commas) and their number per row of docs.

    Null and empty texts have no span; repeated rows are searched each; other
    columns are ignored; an empty table gives an empty result.
    """
    found = find_spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), ["doc_id"])
    base = [n for n, k in enumerate(KINDS) if k.base]
    counts = [_count(n).cast("long").alias(f"n_{KINDS[n].name}") for n in base]
    kept = F.filter("spans", lambda s: s["kind"].isin(base))
    return found.select("doc_id", *counts, F.sha2(_joined(kept).cast("binary"), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"), F.size("spans").cast("long").alias("n_spans"))


def redact(docs: DataFrame) -> DataFrame:
    """docs with every span of text replaced by its kind in brackets; of spans that overlap, the part not yet replaced goes.

    Null texts stay null, empty texts and those without a span as they are;
    repeated rows are redacted each; an empty table gives an empty result.
    """
    names = F.array(*[F.lit(f"[{k.name}]") for k in KINDS])
    others = [c for c in docs.columns if c != "text"]
    found = find_spans(docs, docs.columns)
    zero = F.struct(F.lit(0).alias("from"), F.lit(0).alias("start"), F.lit(0).alias("to"), F.lit(0).alias("kind"))
    # Where what stays before a span begins, and up to where all is replaced.
    step = lambda a, s: F.struct(a["to"].alias("from"), s["start"].alias("start"), F.greatest(a["to"], s["end"]).alias("to"), s["kind"].alias("kind"))
    walked = found.withColumn("_walked", scan(F.col("spans"), zero.cast("struct<from:int,start:int,to:int,kind:int>"), step))
    fresh = F.filter("_walked", lambda w: w["start"] >= w["from"])
    parts = F.transform(fresh, lambda w: F.concat(stretch(F.col("_pieces"), w["from"], w["start"] - w["from"]), F.element_at(names, w["kind"] + 1)))
    last = F.element_at("_walked", -1)["to"]
    rest = stretch(F.col("_pieces"), last, F.length("text") - last)
    text = F.when(F.size("spans") > 0, F.concat(F.array_join(parts, ""), rest)).otherwise(F.col("text"))
    return walked.select(*others, text.alias("text")).select(*docs.columns)
