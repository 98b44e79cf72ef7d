"""Personal data: expressions propose spans, checksums confirm them, nearby words adjust the score.

DataFrame functions only. Null or empty text gives no spans; repeated rows are scored alike; extra columns pass
through, one named as the output is replaced; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import cut_spans, let, regex_spans, unused

#: The expressions of the contract. Possessive loops give the same matches as the greedy ones
#: there (no loop is followed by anything it could give back) and run in linear time without recursion.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9]){15,}+"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Takes the first four characters only and looks ahead at the rest, one character past the longest number, so that no
#: number is hidden by what follows it or by a look-alike before it.
IBAN = r"(?<![A-Z0-9])[A-Z]{2}[0-9]{2}(?=((?:\x20?[A-Z0-9]){11,31}+))"
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"

#: Kind -> (score before context, words that raise it).
CONTEXT = {
    "email": (0.9, "mail|contact|write|address|correo|courriel"),
    "ip": (0.7, r"\bip\b|host|server|login|address"),
    "card": (0.9, "card|visa|master|credit|debit|payment|karte|tarjeta|carte"),
    "phone": (0.7, "phone|tel|call|mobile|fax|ruf"),
    "iban": (0.9, "iban|bank|account|konto|cuenta|compte"),
    "ssn": (0.3, "ssn|social|security|insurance"),
}
CONTEXT_BONUS, THRESHOLD, WINDOW = 0.3, 0.5, 40
#: Length of an account number by country. A number of another country or length still counts if its checksum holds.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL",
    24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
BASE_KINDS, ADDED_KINDS = ("email", "ip", "card", "phone"), ("iban", "ssn")


def luhn(digits: Column) -> Column:
    """True if the digit string passes Luhn; the sum runs from the right."""
    places = F.transform(F.split(F.reverse(digits), ""), lambda d: d.cast("int"))
    doubled = lambda d, i: F.when(i % 2 == 0, d).when(d > 4, d * 2 - 9).otherwise(d * 2)
    return F.aggregate(F.transform(places, doubled), F.lit(0), lambda a, d: a + d) % 10 == 0


def mod97(iban: Column) -> Column:
    """True if the account number (no blanks) passes ISO 7064 mod 97-10."""
    turned = F.concat(F.substring(iban, 5, 60), F.substring(iban, 1, 4))

    def step(acc: Column, c: Column) -> Column:
        code = F.ascii(c)
        return F.when(code < 58, (acc * 10 + code - 48) % 97).otherwise((acc * 100 + code - 55) % 97)

    return F.aggregate(F.split(turned, ""), F.lit(0), step) == 1


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _valid(kind: str, m: Column) -> Column:
    if kind == "ip":
        short = lambda p: F.regexp_replace(p, "^0+", "")
        small = lambda q: F.when(F.length(q) <= 3, F.concat(F.lit("0"), q).cast("int") <= 255).otherwise(F.lit(False))
        return F.forall(F.split(m, r"\."), lambda p: let(short(p), small))
    if kind == "card":
        return let(_digits(m), lambda d: F.length(d).between(16, 19) & luhn(d))
    if kind == "phone":
        return F.length(_digits(m)).between(8, 15)
    if kind == "ssn":
        return ~m.rlike("^(000|666|9)") & ~m.rlike("^...-00") & ~m.rlike("0000$")
    return F.lit(True)


def iban_spans(text: Column) -> Column:
    """Account numbers as array<struct<s, e, m>>. From every start, each end that no letter or digit follows is tried; of the
    ends with a valid checksum the one with the country's length wins, else the longest. Of overlapping numbers the first stays."""
    sizes = F.create_map(*[F.lit(x) for n, codes in IBAN_LENGTHS.items() for code in codes.split() for x in (code, n)])
    plain = lambda w, e: F.regexp_replace(F.substring(w, F.lit(1), e), " ", "")

    def ended(w: Column) -> Column:
        border = lambda e: F.substring(w, e, F.lit(2)).rlike("^[A-Z0-9](?![A-Z0-9])")
        valid = lambda e: let(plain(w, e), lambda s: F.length(s).between(15, 34) & mod97(s))
        ends = F.filter(F.sequence(F.lit(15), F.length(w)), lambda e: F.when(border(e), valid(e)).otherwise(F.lit(False)))
        due = lambda e: F.length(plain(w, e)) == F.try_element_at(sizes, F.substring(w, 1, 2))
        return let(ends, lambda es: F.coalesce(F.get(F.filter(es, due), F.lit(0)), F.array_max(es)))

    def placed(tails: Column) -> Column:
        def one(x: Column, i: Column) -> Column:
            span = lambda w: let(ended(w), lambda e: F.struct(x["s"].alias("s"), (x["s"] + e).alias("e"), F.substring(w, F.lit(1), e).alias("m")))
            return let(F.concat(x["m"], F.get(tails, i)), span)

        return F.filter(F.transform(regex_spans(text, IBAN), one), lambda x: x["e"].isNotNull())

    none = F.array().cast("array<struct<s:int,e:int,m:string>>")
    apart = lambda kept, x: F.when(x["s"] >= F.coalesce(F.get(kept, F.size(kept) - 1)["e"], F.lit(0)), F.concat(kept, F.array(x))).otherwise(kept)
    return F.when(text.rlike(IBAN), F.aggregate(let(F.regexp_extract_all(text, F.lit(IBAN), F.lit(1)), placed), none, apart)).otherwise(none)


def _found(text: Column, kind: str) -> Column:
    pattern = {"email": EMAIL, "ip": IP, "card": CARD, "phone": PHONE, "iban": IBAN, "ssn": SSN}[kind]
    base, words = CONTEXT[kind]

    def scored(x: Column) -> Column:
        lead = F.greatest(x["s"] - WINDOW, F.lit(0))
        around = F.lower(F.concat(F.substring(text, lead + 1, x["s"] - lead), F.lit(" "), F.substring(text, x["e"] + 1, F.lit(WINDOW))))
        score = F.lit(base) + F.when(around.rlike(words), F.lit(CONTEXT_BONUS)).otherwise(F.lit(0.0))
        return F.struct(F.lit(kind).alias("kind"), x["s"].alias("s"), x["e"].alias("e"), x["m"].alias("value"), F.least(score, F.lit(1.0)).alias("score"))

    matched = iban_spans(text) if kind == "iban" else F.filter(regex_spans(text, pattern), lambda x: _valid(kind, x["m"]))
    spans = F.transform(matched, scored)
    spans = spans if kind in BASE_KINDS else F.filter(spans, lambda x: x["score"] >= THRESHOLD)
    needs = {"email": "@", "phone": "+"}.get(kind)
    none = F.array().cast("array<struct<kind:string,s:int,e:int,value:string,score:double>>")
    return F.when(F.contains(text, F.lit(needs)), spans).otherwise(none) if needs else spans


def find_pii(df: DataFrame, text: str = "text", out: str = "pii") -> DataFrame:
    """Add ``out``: array<struct<kind, s, e, value, score>> (code points, end exclusive), kinds in listed order.

    Base kinds are kept whatever their score; the added kinds (bank account, social security number) need
    their checksum or form and a score of at least ``THRESHOLD``.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    return df.withColumn(out, F.concat(*[_found(body, k) for k in (*BASE_KINDS, *ADDED_KINDS)]))


def redact_pii(df: DataFrame, text: str = "text", out: str = "text") -> DataFrame:
    """Replace every span that ``find_pii`` confirms by its kind in angle brackets; of spans that overlap the first
    one's kind stands for all. Null text becomes empty; every other column stays."""
    spans = unused(df, "spans")
    found = find_pii(df, text, spans)
    by_place = F.array_sort(F.transform(spans, lambda x: F.struct(x["s"].alias("s"), x["e"].alias("e"), x["kind"].alias("kind"))))
    return found.withColumn(out, cut_spans(F.coalesce(F.col(text), F.lit("")), by_place)).drop(spans)


def span_text(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["s"].cast("string"), x["e"].cast("string"))), ",")


def digest(df: DataFrame) -> DataFrame:
    """Per document: counts of the base kinds, the hash of the base spans, all spans as text."""
    found = find_pii(df.select("doc_id", "text"))
    count = lambda k: F.size(F.filter("pii", lambda x: x["kind"] == k)).cast("long").alias(f"n_{k}")
    base = F.filter("pii", lambda x: x["kind"].isin(*BASE_KINDS))
    return found.select("doc_id", "pii").select(
        "doc_id", *[count(k) for k in BASE_KINDS], F.sha2(span_text(base).cast("binary"), 256).alias("base_sha256"), span_text(F.col("pii")).alias("spans"),
        F.round(F.coalesce(F.array_max(F.transform("pii", lambda x: x["score"])), F.lit(0.0)), 6).alias("top_score"),
    )
