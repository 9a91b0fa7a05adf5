"""Personal data: patterns propose spans, checksums confirm them, words nearby adjust their score.

Everything is a built-in function. A kind's pattern is run over a text once to tell whether it occurs at all; only
texts where it does are matched again, to get the matches and the text between them, whose lengths give the spans in
code points. Patterns use possessive repetition, and an address or IP is only tried at the start of a run of its
characters (or right after a match): the leftmost non-overlapping matches are the same, but a text costs linear time
and no stack, however long its runs are.

Base kinds: email; ip (parts up to 255); card (16 to 19 digits, Luhn); phone (8 to 15 digits). Matches that fail their
validator are dropped; all others are reported, whatever their score.

Added kinds: iban (country length, mod-97), dni (letter by mod-23), nir (key by mod-97), secret (20 to 128 characters of
a key, with letters, digits and eight different characters at least). They are tried at every start, so that a
candidate that fails hides no later one, and need a score of `least_score`.

Scores start from the kind's prior. Words that go with the kind, within `window` code points and not beyond the next
candidate, raise it; words of other numbers (serial, order, checksum) lower it. So a long key counts only where it is
assigned to a token or password, a bare identity number only where it is called one, and an account number no longer
where it is called a part number.

Defined cases: null text is empty and has no spans; repeated rows and null ids are rows; an empty table gives no rows;
other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import text_of

_LOCAL = "A-Za-z0-9._%+-"


_WORD, _KEY = "A-Za-z0-9_", "A-Za-z0-9+/_-"


def _words(listed: str) -> str:
    """A pattern of whole words, in any case."""
    return rf"(?i)(?:^|[^{_WORD}])(?:{listed})(?:[^{_WORD}]|\z)"


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str
    hint: str  # a character without which the pattern can't match
    screen: str  # what a text has to hold for the pattern to be tried
    prior: float
    raised: float
    before: str  # words that raise the score, in front of the match
    behind: str  # and behind it
    against: str = _words("serial|sku|part|model|order|invoice|sha-?1|sha-?256|md5|checksum|digest|commit|uuid|sample")
    lowered: float = 0.3


def _kind(name: str, pattern: str, hint: str, prior: float, raised: float, listed: str, screen: str = "") -> Kind:
    return Kind(name, pattern, hint, screen or pattern, prior, raised, _words(listed), _words(listed))


#: Characters of an account number by country (ISO 13616).
_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV",
    29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
_DNI_LETTERS = "TRWAGMYFPDXBNJZSQVHLCKE"
#: Added kinds: what may not stand before a match, the match, what may not follow it.
ADDED = {
    "iban": (_WORD, "|".join(rf"(?:{c.replace(' ', '|')})[0-9]{{2}}(?:\x20?[A-Z0-9]){{{n - 4}}}" for n, c in _LENGTHS.items()), ""),
    "dni": (_WORD, r"[0-9]{8}-?[A-Z]", _WORD),
    "nir": (_WORD, r"[12]\x20?[0-9]{2}\x20?(?:0[1-9]|1[0-2])\x20?[0-9]{2}\x20?[0-9]{3}\x20?[0-9]{3}\x20?[0-9]{2}", _WORD),
    "secret": (_KEY, rf"[{_KEY}]{{20,128}}", _KEY),
}
_AT = {k: rf"(?<![{lead}])(?=({match}){f'(?![{tail}])' if tail else ''})" for k, (lead, match, tail) in ADDED.items()}
_ASSIGNED = r"(?i)(?:token|secret|passw(?:or)?d|pwd|api[\x20_-]?key|access[\x20_-]?key|private[\x20_-]?key|bearer|authorization)[\"']?[\x20\t]*(?:=>|[:=])?[\x20\t]*[\"']?\z"

KINDS = (
    _kind("email", rf"(?:(?<![{_LOCAL}])|\G)[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 0.9, 0.05, "e-?mail|contact|write|mailto|address"),
    _kind("ip", r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", 0.7, 0.15, "ip|host|server|address|client|login"),
    _kind("card", r"[0-9](?:[\x20-]?+[0-9])++", "", 0.8, 0.1, "card|visa|credit|debit|payment|account", r"[0-9](?:[\x20-]?+[0-9]){15}"),
    _kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "+", 0.7, 0.15, "phone|tel|call|mobile|fax|contact"),
    _kind("iban", _AT["iban"], "", 0.6, 0.3, "iban|account|bank|transfer|konto|cuenta|compte", r"[A-Z]{2}[0-9]{2}\x20?[A-Z0-9]"),
    _kind("dni", _AT["dni"], "", 0.4, 0.4, "dni|nif|identidad|documento|identity", r"[0-9]{8}-?[A-Z]"),
    _kind("nir", _AT["nir"], "", 0.5, 0.4, "nir|securite|sociale|insee|ssn|social", r"[12](?:\x20?[0-9]){14}"),
    Kind("secret", _AT["secret"], "", rf"[{_KEY}]{{20}}", 0.3, 0.5, _ASSIGNED, ""),
)
BASE = ("email", "ip", "card", "phone")
_BYTE = r"0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])"


def mod97(text: Column) -> Column:
    """The remainder of an account number, letters as two digits, its first four characters last."""
    bare = F.regexp_replace(text, " ", "")
    turned = F.concat(F.substring(bare, 5, 1 << 30), F.substring(bare, 1, 4))
    value = lambda c: F.ascii(c) - F.when(F.ascii(c) >= 65, 55).otherwise(48)
    return F.aggregate(F.split(turned, ""), F.lit(0), lambda a, c: F.when(c == "", a).otherwise((a * F.when(F.ascii(c) >= 65, 100).otherwise(10) + value(c)) % 97))


def valid(kind: str, match: Column) -> Column:
    digits = F.regexp_replace(match, "[^0-9]", "")
    n = F.length(digits)
    if kind == "ip":
        return match.rlike(rf"^{_BYTE}\.{_BYTE}\.{_BYTE}\.{_BYTE}$")
    if kind == "card":
        return n.between(16, 19) & F.call_function("luhn_check", digits)
    if kind == "phone":
        return n.between(8, 15)
    if kind == "iban":
        return mod97(match) == 1
    if kind == "dni":
        return F.substring(F.lit(_DNI_LETTERS), (F.left(match, F.lit(8)).cast("int") % 23 + 1), 1) == F.right(match, F.lit(1))
    if kind == "nir":
        return 97 - F.left(digits, F.lit(13)).cast("long") % 97 == F.right(digits, F.lit(2)).cast("long")
    if kind == "secret":
        return match.rlike("[0-9]") & match.rlike("[A-Za-z]") & (F.size(F.array_distinct(F.split(match, ""))) >= 8)
    return F.lit(True)


def score_of(kind: Kind, before: Column, behind: Column) -> Column:
    """The prior, raised and lowered by the words in front of a match and behind it."""
    near = before.rlike(kind.before) | (behind.rlike(kind.behind) if kind.behind else F.lit(False))
    against = before.rlike(kind.against) | behind.rlike(kind.against)
    return F.lit(kind.prior) + F.when(near, kind.raised).otherwise(0.0) - F.when(against, kind.lowered).otherwise(0.0)


_SPAN = "array<struct<kind:string,start:long,end:long,score:double>>"


def spans_of(kind: Kind, text: Column, window: int, least_score: float) -> Column:
    """All spans of a kind that count, in order, as structs (kind, start, end, score)."""
    found = _added(kind, text, window, least_score) if kind.name in ADDED else _based(kind, text, window)
    occurs = text.rlike(kind.screen)
    if kind.hint:
        occurs = F.contains(text, F.lit(kind.hint)) & occurs
    return F.when(occurs, found).otherwise(F.array().cast(_SPAN))


def _based(kind: Kind, text: Column, window: int) -> Column:
    matches, between = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0)), F.split(text, kind.pattern, -1)
    pairs = F.zip_with(matches, F.slice(between, 1, F.greatest(F.size(between) - 1, F.lit(0))), lambda m, b: F.struct(m.alias("m"), b.alias("b")))
    pairs = F.zip_with(pairs, F.slice(between, 2, F.greatest(F.size(between) - 1, F.lit(0))), lambda p, a: F.struct(p["m"].alias("m"), p["b"].alias("b"), a.alias("a")))
    score = lambda p: score_of(kind, F.right(p["b"], F.lit(window)), F.left(p["a"], F.lit(window)))
    lengths = F.transform(pairs, lambda p: F.struct(F.length(p["b"]).cast("long").alias("b"), F.length(p["m"]).cast("long").alias("m"), valid(kind.name, p["m"]).alias("ok"), score(p).alias("score")))
    first = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast(_SPAN).alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["b"]
        end = start + x["m"]
        span = F.struct(F.lit(kind.name).alias("kind"), start.alias("start"), end.alias("end"), x["score"].alias("score"))
        return F.struct(end.alias("at"), F.when(x["ok"], F.concat(acc["spans"], F.array(span).cast(_SPAN))).otherwise(acc["spans"]).alias("spans"))

    return F.aggregate(lengths, first, step)["spans"]


def _added(kind: Kind, text: Column, window: int, least_score: float) -> Column:
    """The pattern is a look ahead: the text splits at the starts, and matches may overlap; the leftmost that are valid
    and score enough stay."""
    led = F.concat(F.lit(" "), text)  # a split drops an empty first part
    matches, between = F.regexp_extract_all(led, F.lit(kind.pattern), F.lit(1)), F.split(led, kind.pattern, -1)
    found = F.transform(matches, lambda m, k: F.struct(m.alias("m"), F.get(between, k).alias("b"), F.get(between, k + 1).alias("a")))
    score = lambda x: score_of(kind, F.right(x["b"], F.lit(window)), F.substr(x["a"], F.length(x["m"]) + 1, F.lit(window)))
    told = F.transform(found, lambda x: F.struct(F.length(x["b"]).cast("long").alias("b"), F.length(x["m"]).cast("long").alias("m"), valid(kind.name, x["m"]).alias("ok"), score(x).alias("score")))
    first = F.struct(F.lit(-1).cast("long").alias("at"), F.lit(0).cast("long").alias("free"), F.array().cast(_SPAN).alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + x["b"]
        end = start + x["m"]
        span = F.struct(F.lit(kind.name).alias("kind"), start.alias("start"), end.alias("end"), x["score"].alias("score"))
        ok = (start >= acc["free"]) & x["ok"] & (x["score"] >= least_score - 1e-9)
        return F.struct(start.alias("at"), F.when(ok, end).otherwise(acc["free"]).alias("free"), F.when(ok, F.concat(acc["spans"], F.array(span).cast(_SPAN))).otherwise(acc["spans"]).alias("spans"))

    return F.aggregate(told, first, step)["spans"]


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 40, least_score: float = 0.5) -> DataFrame:
    """One row per input row: doc_id, a column of spans per kind, and all spans by kind, then start."""
    slim = docs.select(F.col(f"`{id_col}`").alias("doc_id"), text_of(text_col).alias("text"))
    rows = slim.select("doc_id", *[spans_of(k, F.col("text"), window, least_score).alias(k.name) for k in KINDS])
    return rows.withColumn("spans", F.concat(*[F.col(k.name) for k in KINDS]))


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def scored(spans: Column) -> Column:
    """The scores of spans in hundredths, in their order."""
    return F.array_join(F.transform(spans, lambda s: F.round(s["score"] * 100).cast("int").cast("string")), ",")


def _hidden(kind: str) -> Callable[[Column], Column]:
    return lambda m: F.when(valid(kind, m), F.lit(f"<{kind}>")).otherwise(m)


def _cut_out(text: Column, spans: Column, kind: str) -> Column:
    """text with <kind> in the place of each of the spans, which are in order."""
    part = lambda a, b: F.substr(text, (a + 1).cast("int"), (b - a).cast("int"))
    first = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))
    step = lambda acc, x: F.struct(x["end"].alias("at"), F.concat(acc["out"], part(acc["at"], x["start"]), F.lit(f"<{kind}>")).alias("out"))
    return F.aggregate(spans, first, step, lambda acc: F.concat(acc["out"], part(acc["at"], F.length(text))))


def mask(docs: DataFrame, text_col: str = "text", window: int = 40, least_score: float = 0.5) -> DataFrame:
    """docs with every span of each kind replaced by <kind>, in the order of the kinds, a projection each: as one
    expression the text of a kind would be computed anew at each of its uses by the next."""
    docs = docs.withColumn(text_col, text_of(text_col))
    for k in KINDS:
        text = F.col(f"`{text_col}`")
        if k.name in ADDED:
            shown = _cut_out(text, spans_of(k, text, window, least_score), k.name)
        else:
            found, between = F.regexp_extract_all(text, F.lit(k.pattern), F.lit(0)), F.split(text, k.pattern, -1)
            hidden = F.concat(F.transform(found, _hidden(k.name)), F.array(F.lit("")))
            shown = F.array_join(F.zip_with(between, hidden, lambda b, m: F.concat(b, m)), "")
        docs = docs.withColumn(text_col, F.when(text.rlike(k.screen), shown).otherwise(text))
    return docs
