"""Personal data: patterns propose spans, checksums confirm them, context words weigh them.

Built from DataFrame functions only, in one projection without a shuffle.  A pattern is run
over a text only where a cheaper one, which every match passes, or one of a few literals is found in it.  The look-behinds and
possessive loops of the base kinds change no match: they keep the scan linear on long runs of
one class.  Account numbers have the length of their country, so that they end before a word or
another number that follows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Code points before and after a span in which context words count.
CONTEXT_CHARS = 40
LEAST_SCORE = 0.5
#: Characters of an account number, blanks aside, by country.
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV",
    22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG",
    25: "AO CV GW LY MZ PT ST", 26: "IR IS TR", 27: "BI CF CG CM DJ DZ FR GA GQ GR IT KM MC MG MR SM TD",
    28: "AL AZ BF BJ BY CI CY DO GT HN HU LB MA ML NE NI PL SN SV TG", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}


def _iban() -> str:
    """Pattern of account numbers: by length for the countries above, 15 to 34 characters for other codes.

    A number of another code ends before what looks like the head of a known one.
    """
    codes = {n: "|".join(c.split()) for n, c in IBAN_LENGTHS.items()}
    known = "|".join(codes.values())
    sized = "|".join(rf"(?:{c})[0-9]{{2}}(?:\x20?[A-Z0-9]){{{n - 4}}}" for n, c in codes.items())
    other = rf"(?!{known})[A-Z]{{2}}[0-9]{{2}}(?:\x20(?!(?:{known})[0-9]{{2}})[A-Z0-9]|[A-Z0-9]){{11,30}}"
    return rf"(?<![A-Za-z0-9])(?:{sized}|{other})(?![A-Za-z0-9])"


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    needs: str  # a cheap pattern without which there is no match
    score: float  # of a confirmed span without context
    context: str  # words that raise the score
    base: bool = True
    or_any: tuple[str, ...] = ()  # literals in matches that lack what ``needs`` asks for


#: Names whose assigned values are secrets.
_SECRET_NAMES = "api[_-]?key|access[_-]?key|secret[_-]?key|private[_-]?key|auth[_-]?token|access[_-]?token|token|secret|password|passwd"
SECRET = (
    rf"(?i:\b(?:{_SECRET_NAMES})[\"']?[\x20\t]*[:=][\x20\t]*[\"']?[A-Za-z0-9_/+.-]{{16,}})"
    r"|\bAKIA[0-9A-Z]{16}\b|\bgh[pousr]_[A-Za-z0-9]{36,}|\bsk_(?:live|test)_[A-Za-z0-9]{16,}|\bxox[abprs]-[A-Za-z0-9-]{10,}"
    r"|\beyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}|-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----"
)

KINDS = (
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 0.9, "e-?mail|mail|contact|write"),
    Kind("ip", r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]", 0.7, r"ip|host|server|address|login"),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", r"[0-9][\x20-]?[0-9]", 0.8, "card|visa|credit|debit|payment"),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]", 0.8, "phone|tel|call|mobile|fax|contact"),
    Kind("iban", _iban(), "[A-Z]{2}[0-9]{2}", 0.9, "iban|account|bank|transfer", base=False),
    Kind("national_phone", r"(?<![0-9+(.-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9])", r"[0-9]{3}[\x20.-][0-9]{4}", 0.3, "phone|tel|call|mobile|fax", base=False),
    Kind("secret", SECRET, r"[:=][\x20\t]*[\"']?[A-Za-z0-9_/+.-]{16}", 0.8, "key|token|secret|password|credential", base=False, or_any=("AKIA", "_", "xox", "eyJ", "PRIVATE KEY")),
    Kind("ssn", r"(?<![0-9-])(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9-])", r"[0-9]{3}-[0-9]{2}-[0-9]", 0.3, "ssn|social security|taxpayer", base=False),
    Kind("national_id", r"(?<![A-Za-z0-9])(?:[0-9]{8}|[XYZ][0-9]{7})-?[A-HJ-NP-TV-Z](?![A-Za-z0-9])", r"[0-9]{7}-?[A-HJ-NP-TV-Z]", 0.6, "dni|nie|nif|identidad|passport", base=False),
)


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """True where the decimal digits pass the Luhn check."""

    def weigh(c: Column, i: Column) -> Column:
        twice = c.cast("int") * (1 + i % 2)
        return F.when(twice > 9, twice - 9).otherwise(twice)

    marks = F.transform(F.filter(F.split(F.reverse(digits), ""), lambda c: c != ""), weigh)
    return F.aggregate(marks, F.lit(0), lambda a, x: a + x) % 10 == 0


def mod_97(text: Column) -> Column:
    """True where an account number without blanks has remainder 1 by 97, letters being 10 to 35."""
    turned = F.concat(F.substring(text, 5, 64), F.substring(text, 1, 4))
    marks = F.filter(F.split(turned, ""), lambda c: c != "")

    def step(a: Column, c: Column) -> Column:
        value = F.when(c.between("0", "9"), F.ascii(c) - 48).otherwise(F.ascii(c) - 55)
        return (a * F.when(value > 9, 100).otherwise(10) + value) % 97

    return F.aggregate(marks, F.lit(0), step) == 1


def check_letter(hit: Column) -> Column:
    """True where the letter at the end is that of the number by 23; X, Y and Z in front are 0, 1 and 2."""
    digits = _digits(F.translate(hit, "XYZ", "012"))  # a final letter X, Y or Z would add a digit: eight are taken
    number = F.substring(digits, 1, 8).cast("int")
    return F.substring(F.lit("TRWAGMYFPDXBNJZSQVHLCKE"), number % 23 + 1, F.lit(1)) == F.right(hit, F.lit(1))


def _confirmed(kind: str, hit: Column) -> Column:
    if kind == "ip":
        small = lambda p: F.coalesce(p.try_cast("bigint") <= 255, F.lit(False))
        return F.forall(F.split(hit, r"\."), small)
    if kind == "card":
        return F.length(_digits(hit)).between(14, 19) & luhn(_digits(hit))
    if kind == "phone":
        return F.length(_digits(hit)).between(10, 15)
    if kind == "iban":
        return mod_97(F.replace(hit, F.lit(" "), F.lit("")))
    if kind == "national_id":
        return check_letter(hit)
    return F.lit(True)


_SPAN = "array<struct<kind:string,start:int,end:int,text:string,score:double,base:boolean>>"


#: Spans are gathered in pages, so that adding one copies a page at most.
_PAGE = 256


def _possible(text: Column, kind: Kind) -> Column:
    """False only where the kind's pattern has no match."""
    out = text.rlike(kind.needs)
    for literal in kind.or_any:
        out = out | text.contains(literal)
    return out


def _with(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _spans(text: Column, kind: Kind) -> Column:
    """Confirmed spans of a kind, left to right; offsets are code points, the end exclusive.

    The walk holds the last CONTEXT_CHARS of what it has passed, and what follows a match comes
    with the match: the work grows with the text and its matches, not with their product.
    """
    hits = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0))
    after = F.regexp_extract_all(text, F.lit(rf"(?:{kind.pattern})(?=([\s\S]{{0,{CONTEXT_CHARS}}}))"), F.lit(1))
    gaps = F.split(text, kind.pattern, -1)
    parts = F.arrays_zip(gaps.alias("gap"), hits.alias("hit"), after.alias("after"))
    none = F.array().cast(_SPAN)

    def span(start: Column, before: Column, part: Column) -> Column:
        near = F.concat(before, F.lit("\n"), part["after"]).rlike(rf"(?i)\b(?:{kind.context})\b")
        score = F.least(F.lit(1.0), F.lit(kind.score) + F.when(near, 0.3).otherwise(0.0))
        return F.struct(
            F.lit(kind.name).alias("kind"), start.alias("start"), (start + F.length(part["hit"])).alias("end"),
            part["hit"].alias("text"), score.alias("score"), F.lit(kind.base).alias("base"),
        )

    def walk(state: Column, part: Column) -> Column:
        passed = F.concat(state["tail"], part["gap"])
        start = state["at"] + F.length(part["gap"])
        end = start + F.coalesce(F.length(part["hit"]), F.lit(0))
        add = lambda page: F.when(F.size(page) < _PAGE, F.struct(page.alias("page"), state["held"]["full"].alias("full"))).otherwise(
            F.struct(none.alias("page"), F.concat(state["held"]["full"], F.array(page)).alias("full"))
        )
        grown = _with(F.concat(state["held"]["page"], F.array(span(start, F.right(passed, F.lit(CONTEXT_CHARS)), part)).cast(_SPAN)), add)
        held = F.when(F.coalesce(_confirmed(kind.name, part["hit"]), F.lit(False)) & part["hit"].isNotNull(), grown).otherwise(state["held"])
        tail = F.right(F.concat(passed, F.coalesce(part["hit"], F.lit(""))), F.lit(CONTEXT_CHARS))
        return F.struct(end.alias("at"), tail.alias("tail"), held.alias("held"))

    begin = F.struct(F.lit(0).alias("at"), F.lit("").alias("tail"), F.struct(none.alias("page"), F.array().cast(f"array<{_SPAN}>").alias("full")).alias("held"))
    found = F.aggregate(parts, begin, walk, lambda s: F.concat(F.flatten(s["held"]["full"]), s["held"]["page"]))
    if not kind.base:
        found = F.filter(found, lambda s: s["score"] >= LEAST_SCORE)
    return F.when(_possible(text, kind), found).otherwise(none)


def find_personal_data(docs: DataFrame, into: str = "pii_spans") -> DataFrame:
    """docs with one more column: the spans of each whole text, by start and then by kind.

    A span has kind, start and end (code points, end exclusive), its text, a score from 0 to 1
    and whether its kind is one of the four base kinds.  Matches of a kind are leftmost and do
    not overlap; one that fails its check is dropped and not tried again.  Spans of different
    kinds may overlap.  Added kinds keep only spans whose score, context included, reaches
    LEAST_SCORE; context is CONTEXT_CHARS of the text on both sides of a span, other spans
    included.  Null and empty texts have no spans; all rows and other columns stay as they
    are, and a column called ``into`` is replaced.
    """
    text = F.coalesce(docs["text"], F.lit(""))
    order = F.create_map(*[F.lit(x) for i, k in enumerate(KINDS) for x in (k.name, i)])
    every = F.concat(*[_spans(text, k) for k in KINDS])
    keyed = F.transform(every, lambda s: F.struct(s["start"].alias("start"), order[s["kind"]].alias("at"), s.alias("span")))
    return docs.withColumn(into, F.transform(F.array_sort(keyed), lambda k: k["span"]))


def digest(found: DataFrame, spans: str = "pii_spans") -> DataFrame:
    """(doc_id, counts of the base kinds, base_sha256, spans as text, n_spans of all kinds) of find_personal_data's rows."""
    span = F.col(spans)
    told = lambda rows: F.array_join(F.transform(rows, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    of = lambda name: F.size(F.filter(span, lambda s: s["kind"] == name)).cast("long")
    counts = [of(k.name).alias(f"n_{k.name}") for k in KINDS if k.base]
    base = F.sha2(told(F.filter(span, lambda s: s["base"])), 256)
    return found.select("doc_id", *counts, base.alias("base_sha256"), told(span).alias("spans"), F.size(span).cast("long").alias("n_spans"))


def mask(found: DataFrame, spans: str = "pii_spans") -> DataFrame:
    """The rows of find_personal_data with each span replaced, by its offsets, by its kind in angle brackets.

    Of spans that overlap the one that begins first is named (ties by order of kind), and what the
    others reach beyond it goes too.
    """
    text = F.coalesce(F.col("text"), F.lit(""))

    def step(state: Column, s: Column) -> Column:
        apart = s["start"] >= state["at"]
        out = F.concat(state["out"], F.substring(text, state["at"] + 1, s["start"] - state["at"]), F.lit("<"), s["kind"], F.lit(">"))
        return F.struct(F.greatest(state["at"], s["end"]).alias("at"), F.when(apart, out).otherwise(state["out"]).alias("out"))

    begin = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    masked = F.aggregate(F.col(spans), begin, step, lambda s: F.concat(s["out"], F.substring(text, s["at"] + 1, F.length(text))))
    return found.withColumn("text", F.when(F.size(spans) > 0, masked).otherwise(F.col("text"))).drop(spans)


def oracle() -> str:
    """DuckDB SQL of the digest over ``documents``: the base kinds and secrets.

    The other added kinds need look-around, which DuckDB's patterns lack; the given tables have none of them.
    """
    plain = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
        "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+",
        "card": r"[0-9](?:[\x20-]?[0-9])+",
        "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
        "secret": SECRET.replace("'", "''"),
    }
    digits = "regexp_replace(hit, '[^0-9]', '', 'g')"
    fold = f"list_sum(list_transform(string_split(reverse({digits}), ''), lambda c, i: CASE WHEN i % 2 = 1 THEN c::INT WHEN c::INT > 4 THEN 2 * c::INT - 9 ELSE 2 * c::INT END))"
    test = {
        "email": "true",
        "ip": "list_bool_and(list_transform(string_split(hit, '.'), lambda p: coalesce(try_cast(p AS BIGINT) <= 255, false)))",
        "card": f"length({digits}) BETWEEN 14 AND 19 AND ({fold}) % 10 = 0",
        "phone": f"length({digits}) BETWEEN 10 AND 15",
        "secret": "true",
    }
    parts = [
        f"""SELECT doc_id, {i} AS kind_at, '{k}' AS kind, hit, start, start + length(hit) AS stop FROM (
  SELECT doc_id, hits[i] AS hit, (list_sum(list_transform(gaps[1:i], lambda g: length(g))) + coalesce(list_sum(list_transform(hits[1:i-1], lambda h: length(h))), 0))::BIGINT AS start
  FROM (SELECT doc_id, hits, gaps, unnest(range(1, len(hits) + 1)) AS i FROM (
    SELECT doc_id, regexp_extract_all(coalesce(text, ''), '{p}') AS hits, regexp_split_to_array(coalesce(text, ''), '{p}') AS gaps FROM documents))) WHERE {test[k]}"""
        for i, (k, p) in enumerate(plain.items())
    ]
    base = [k.name for k in KINDS if k.base]
    counts = ", ".join(f"coalesce(n_{k}, 0)::BIGINT AS n_{k}" for k in base)
    sums = ", ".join(f"count(*) FILTER (kind = '{k}') AS n_{k}" for k in base)
    told = "string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, kind_at)"
    return f"""WITH found AS ({' UNION ALL '.join(parts)}),
told AS (SELECT doc_id, {sums}, count(*) AS n_all, {told} AS spans, {told} FILTER (kind IN ({', '.join(f"'{k}'" for k in base)})) AS base_spans FROM found GROUP BY doc_id)
SELECT d.doc_id, {counts}, sha256(coalesce(base_spans, '')) AS base_sha256, coalesce(spans, '') AS spans, coalesce(n_all, 0)::BIGINT AS n_spans FROM documents d LEFT JOIN told USING (doc_id)"""
