"""Personal data: spans proposed by patterns, confirmed by checksums, weighed by context.

All on DataFrame expressions: a pattern's matches and the pieces between them give
the code-point offsets; Luhn and mod-97 sums are folds over a match's digits;
words near a match raise or lower its score. Patterns start at a run's first
character only and never give characters back, so a text takes linear time.

Every kind has a prior, a weight that its check adds, and words that add to it or
take away; a span counts when its score reaches ``THRESHOLD``. Matches of the base
kinds (email, ip, card, phone) that pass their check always count, their scores tell
how sure they are.

Defined cases: a null text is empty and has no span; rows with repeated or null
doc_id are searched by their own text; columns other than doc_id and text are not
looked at.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Least score of a span.
THRESHOLD = 0.5
#: Code points before a match in which context words are looked for, and what one adds or takes away.
NEAR, WEIGHT = 60, 0.4


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _chars(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits has a Luhn sum that ends in 0."""
    doubled = F.transform(_chars(F.reverse(digits)), lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise(F.when(c.cast("int") > 4, c.cast("int") * 2 - 9).otherwise(c.cast("int") * 2)))
    return F.aggregate(doubled, F.lit(0), lambda a, x: a + x) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether an IBAN's remainder is 1."""
    plain = F.regexp_replace(account, " ", "")
    turned = F.concat(F.substring(plain, 5, 64), F.substring(plain, 1, 4))
    value = lambda c: F.when(c.between("0", "9"), c.cast("int")).otherwise(F.ascii(c) - 55)
    return F.aggregate(_chars(turned), F.lit(0), lambda a, c: F.when(value(c) > 9, (a * 100 + value(c)) % 97).otherwise((a * 10 + value(c)) % 97)) == 1


#: Characters of an IBAN by country, as registered.
IBAN_LENGTHS = {
    code: length
    for length, codes in {
        15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
        23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV",
        29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
    }.items()
    for code in codes.split()
}


def _ibans() -> tuple[str, ...]:
    """What may follow from an IBAN's first characters on: the length of its country, or of 34 to 15 characters where no length is known."""
    rest = lambda n: rf"[0-9]{{2}}(?:\x20?[A-Z0-9]){{{n - 4}}}"
    known = "|".join(rf"(?:{'|'.join(c for c, m in IBAN_LENGTHS.items() if m == n)}){rest(n)}" for n in sorted(set(IBAN_LENGTHS.values())))
    other = rf"(?!{'|'.join(IBAN_LENGTHS)})[A-Z]{{2}}"
    return (rf"^(?:{known})(?![A-Za-z0-9])", *(rf"^{other}{rest(n)}(?![A-Za-z0-9])" for n in range(34, 14, -1)))


_PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])"


@dataclass(frozen=True)
class Kind:
    """pattern: proposes; hint: what a text must hold for it; check: must hold; prior and checked: score before the check, and what it adds;
    context, against: words before a match that add, and that take away; reaches: where pattern only finds the head, patterns of the whole
    from there on, of which the first that holds counts."""

    name: str
    pattern: str
    hint: Callable[[Column], Column]
    check: Callable[[Column], Column]
    prior: float
    checked: float
    context: str
    against: str
    reaches: tuple[str, ...] = ()


SECRET_WORDS = "token|secret|password|passwd|pwd|apikey|api_key|api-key|access_key|private_key|credential|credentials|bearer|auth|key"
KINDS = (
    Kind(
        "email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", lambda t: t.contains("@"),
        lambda m: F.lit(True), 0.9, 0.0, "mail|email|e-mail|contact|write", "example",
    ),
    Kind(
        "ip", r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}", lambda t: t.rlike(r"[0-9]\.[0-9]"),
        lambda m: m.rlike(rf"^{_PART}(?:\.{_PART}){{3}}$"), 0.4, 0.2, "ip|address|host|server|login", "version|release|section|chapter",
    ),
    Kind(
        "card", r"(?<![0-9])[0-9](?:[0-9]|[\x20-][0-9])++", lambda t: t.rlike(r"[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9]"),
        lambda m: (F.char_length(_digits(m)).between(12, 19)) & luhn(_digits(m)), 0.2, 0.5, "card|visa|mastercard|credit|payment|karte|carte|tarjeta", "order|invoice|isbn|tracking|serial",
    ),
    Kind(
        "phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda t: t.contains("+"),
        lambda m: F.char_length(_digits(m)).between(9, 15), 0.4, 0.2, "phone|tel|telephone|call|fax|mobile|telefon|cell", "score|sum|total",
    ),
    Kind(
        "iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}", lambda t: t.rlike("[A-Z][A-Z][0-9][0-9]"),
        mod97, 0.2, 0.6, "iban|account|konto|compte|cuenta", "part|serial|model", _ibans(),
    ),
    Kind(
        "ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", lambda t: t.rlike("[0-9]-[0-9]"),
        lambda m: ~m.rlike("^(?:000|666|9)|-00-|-0000$"), 0.2, 0.1, "ssn|social|security|insurance", "order|invoice|part|serial|isbn",
    ),
    # a long run that mixes letters and digits is a secret only near a word that says so
    Kind(
        "secret", r"(?<![A-Za-z0-9_-])[A-Za-z0-9_-]{20,}+", lambda t: t.rlike(rf"(?i)(?:{SECRET_WORDS})"),
        lambda m: m.rlike("[0-9]") & m.rlike("[A-Za-z]") & (F.char_length(m) <= 512), 0.1, 0.1, SECRET_WORDS, "commit|checksum|md5|sha1|sha256|digest",
    ),
)
BASE_KINDS = 4


def _located(text: Column, kind: Kind, number: int) -> Column:
    """Spans (start, kind, end, score) of the matches that hold, in order."""

    def place(pieces: Column) -> Column:
        def step(acc: Column, m: Column) -> Column:
            at = acc["at"] + F.char_length(F.get(pieces, acc["k"]))
            end = at + F.char_length(m)
            return F.struct(end.alias("at"), (acc["k"] + 1).alias("k"), F.concat(acc["found"], F.array(F.struct(at.alias("start"), end.alias("end"), m.alias("m")))).alias("found"))

        none = F.struct(F.lit(0).alias("at"), F.lit(0).alias("k"), F.array().cast("array<struct<start:int,end:int,m:string>>").alias("found"))
        return F.aggregate(F.regexp_extract_all(text, F.lit(kind.pattern), 0), none, step, lambda acc: acc["found"])

    matches = F.transform(F.array(F.split(text, kind.pattern, -1)), place)[0]

    def whole(x: Column) -> Column:
        after = F.substring(text, x["start"] + 1, F.lit(2 * 34))
        fits = F.filter(F.array(*[F.regexp_extract(after, r, 0) for r in kind.reaches]), lambda m: (m != "") & kind.check(m))
        m = F.coalesce(F.get(fits, F.lit(0)), F.lit(""))
        return F.struct(x["start"].alias("start"), (x["start"] + F.char_length(m)).alias("end"), m.alias("m"))

    def apart(acc: Column, x: Column) -> Column:
        free = (x["m"] != "") & ((F.size(acc) == 0) | (F.coalesce(F.try_element_at(acc, F.lit(-1))["end"], F.lit(0)) <= x["start"]))
        return F.when(free, F.concat(acc, F.array(x))).otherwise(acc)

    if kind.reaches:
        matches = F.aggregate(F.transform(matches, whole), F.array().cast("array<struct<start:int,end:int,m:string>>"), apart)

    def score(x: Column) -> Column:
        before = F.lower(F.substring(text, F.greatest(F.lit(1), x["start"] + 1 - NEAR), F.least(x["start"], F.lit(NEAR))))
        word = lambda words: F.when(before.rlike(rf"\b(?:{words})\b"), WEIGHT).otherwise(0.0)
        return F.lit(kind.prior + kind.checked) + word(kind.context) - word(kind.against)

    spans = F.transform(F.filter(matches, lambda x: kind.check(x["m"])), lambda x: F.struct(x["start"].alias("start"),
        F.lit(number).alias("kind"), x["end"].alias("end"), score(x).cast("double").alias("score")))
    held = spans if number < BASE_KINDS else F.filter(spans, lambda x: x["score"] >= THRESHOLD)
    return F.when(kind.hint(text), held).otherwise(F.array().cast("array<struct<start:int,kind:int,end:int,score:double>>"))


def find_personal_data(docs: DataFrame) -> DataFrame:
    """(doc_id, n_<kind>..., spans): spans by start, then kind, in code points, end exclusive."""
    plain = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("_t"))
    found = plain.select("doc_id", *[_located(F.col("_t"), kind, n).alias(f"_{kind.name}") for n, kind in enumerate(KINDS)])
    everything = F.sort_array(F.concat(*[f"_{kind.name}" for kind in KINDS]))
    return found.select("doc_id", *[F.size(f"_{kind.name}").cast("long").alias(f"n_{kind.name}") for kind in KINDS], everything.alias("spans"))


def spelled(spans: Column) -> Column:
    """kind:start:end of each span, joined by commas."""
    names = F.array(*[F.lit(k.name) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def masked(docs: DataFrame) -> DataFrame:
    """``docs`` with each span replaced by its kind in angle brackets; overlapping spans go to the first."""
    boxed = docs.select(F.struct("*").alias("_row"), F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    told = boxed.select("_row", F.col("text").alias("_t"), F.sort_array(F.concat(*[_located(F.col("text"), k, n) for n, k in enumerate(KINDS)])).alias("spans"))
    names = F.array(*[F.lit(k.name) for k in KINDS])
    zero = F.struct(F.lit("").alias("out"), F.lit(0).alias("at"))

    def step(acc: Column, s: Column) -> Column:
        piece = F.concat(acc["out"], F.substring(F.col("_t"), acc["at"] + 1, s["start"] - acc["at"]), F.lit("<"), F.get(names, s["kind"]), F.lit(">"))
        return F.when(s["start"] >= acc["at"], F.struct(piece.alias("out"), s["end"].alias("at"))).otherwise(acc)

    text = F.aggregate("spans", zero, step, lambda acc: F.concat(acc["out"], F.substring(F.col("_t"), acc["at"] + 1, F.char_length("_t"))))
    return told.select(*[(F.when(F.col("_row")["text"].isNotNull(), text) if c == "text" else F.col("_row")[c]).alias(c) for c in docs.columns])
