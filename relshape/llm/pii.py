"""Personal data: patterns propose spans, checksums confirm them, nearby words adjust a score.

Main path: DataFrame functions only.  A pattern is applied twice to a text, once for the matches and
once for the pieces between them; running sums of their lengths give the positions, in code points.
The patterns use possessive repeats and start only where a run of their characters starts, so that a
match takes constant stack and the text is read in linear time.  Sums and maxima over the spans of a text run by doubling
(n log n, no array grows by one), and what stands around or between spans is taken from the text cut into chunks, never
by counting characters from its start.  An account number is proposed as the run of blocks that may follow its first four
characters; within the run the checksum says where it ends.

Edge cases: a null text counts as empty; an empty text has no spans (digest of the empty string);
repeated rows give repeated results; further columns are left alone by :func:`find_spans` and
:func:`redact`; an empty table gives an empty result with the same columns.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, text_or_empty

LOCAL = r"A-Za-z0-9._%+\-"
HOST = r"A-Za-z0-9\-"


@dataclass(frozen=True)
class Kind:
    """A kind of personal data.

    ``needs`` is a cheap test that must hold before the pattern runs.  ``base`` kinds stay whatever their
    score; the others need ``prior`` plus ``context_gain`` (a context word stands near) to reach the threshold.
    With ``head`` the pattern takes that many characters only and proposes its first group, so proposals may overlap.
    """

    name: str
    pattern: str
    needs: str
    base: bool
    prior: float
    context: str
    head: int = 0


# Patterns of the four base kinds (their language is set by contract) and of the further ones.
KINDS = (
    Kind(
        "email",
        rf"(?:(?<![{LOCAL}])|\G)[{LOCAL}]++@[{HOST}]++(?:\.[{HOST}]++)++",
        "@",
        True,
        0.9,
        r"(?i)e-?mail|contact|write|correo|kontakt|courriel",
    ),
    Kind(
        "ip",
        r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
        ".",
        True,
        0.6,
        r"(?i)\bip\b|host|server|address|dirección|adresse",
    ),
    Kind(
        "card",
        # The runs of digits are those of two digits or more; the count of twelve is asked for at once, shorter runs fail anyway.
        r"[0-9](?:[\x20\-]?[0-9]){11,}+",
        "",
        True,
        0.7,
        r"(?i)card|visa|credit|tarjeta|karte|carte",
    ),
    Kind(
        "phone",
        r"\+[0-9][\x20().0-9\-]+[0-9]",
        "+",
        True,
        0.6,
        r"(?i)phone|\btel\b|call|mobile|teléfono|telefon|téléphone",
    ),
    Kind(
        "iban",
        # The group ends with the character after the run if that belongs to the run's last word.
        r"(?<![A-Za-z0-9])(?=([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}+[A-Za-z0-9]?))[A-Z]{2}[0-9]{2}",
        "",
        False,
        0.8,
        r"(?i)iban|account|bank|cuenta|konto|compte",
        4,
    ),
    Kind(
        "ssn",
        r"(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])",
        "-",
        False,
        0.5,
        r"(?i)\bssn\b|social security|tax id",
    ),
)
#: Length of the account numbers of each country that has set one.
IBAN_LENGTHS = {
    c: n
    for n, countries in {
        15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV",
        22: "BG BH CR DE GB GE IE ME RS VA", 23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST",
        26: "IS TR", 27: "BI DJ FR GR IT MC MR SM", 28: "AL AZ BY CY DO GT HN HU LB NI PL SV", 29: "BR EG PS QA UA",
        30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
    }.items()
    for c in countries.split()
}
BASE = tuple(k.name for k in KINDS if k.base)
OCTET = r"0*+(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2}|)"


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check: every second digit from the right is doubled."""
    d = F.split(F.reverse(digits), "")

    def value(x: Column, i: Column) -> Column:
        n = x.cast("int")
        twice = n * 2
        return F.when(i % 2 == 0, n).otherwise(F.when(twice > 9, twice - 9).otherwise(twice))

    return F.aggregate(F.transform(d, value), F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether an account number, first four characters moved to its end and letters read as 10 to 35, is 1 modulo 97."""
    s = F.regexp_replace(account, " ", "")
    moved = F.split(F.concat(F.substring(s, 5, 40), F.substring(s, 1, 4)), "")

    def step(acc: Column, c: Column) -> Column:
        n = F.ascii(c)
        return F.when(c == "", acc).when(n >= 65, (acc * 100 + n - 55) % 97).otherwise((acc * 10 + n - 48) % 97)

    return F.aggregate(moved, F.lit(0), step) == 1


def account_length(run: Column) -> Column:
    """Characters of the account number that a run starts with, null if there is none.

    It ends with a word and passes the checksum; of several ends the one that the country's length asks for, else the last.
    """
    lengths = F.create_map(*[F.lit(x) for cn in IBAN_LENGTHS.items() for x in cn])

    def size(end: Column) -> Column:
        return F.length(F.translate(F.substring(run, F.lit(1), end), " ", ""))

    def ends_at(end: Column) -> Column:
        account = F.substring(run, F.lit(1), end)
        return F.substring(run, end + 1, F.lit(1)).isin("", " ") & ~account.rlike("[a-z]") & size(end).between(15, 34) & mod97(account)

    ends = F.filter(F.sequence(F.lit(15), F.length(run)), ends_at)
    asked = F.transform(ends, lambda end: F.struct(F.coalesce(size(end) == lengths[F.substring(run, 1, 2)], F.lit(False)).alias("asked"), end.alias("end")))
    return F.array_max(asked)["end"]


def _confirmed(kind: Kind, s: Column) -> Column:
    digits = _digits(s)
    if kind.name == "ip":
        return s.rlike(rf"^{OCTET}\.{OCTET}\.{OCTET}\.{OCTET}$")
    if kind.name == "card":
        return F.length(digits).between(12, 19) & luhn(digits)
    if kind.name == "phone":
        return F.length(digits).between(9, 15)
    if kind.name == "ssn":
        return ~s.rlike("^(000|666|9)|-00-|-0000$")
    return F.lit(True)


SPAN = "array<struct<start:int,rank:int,kind:string,end:int,score:double>>"
#: Characters of a chunk of a text.
CHUNK = 256


def _let(value: Column, body) -> Column:
    """``body(value)``, with the value computed once however often the body names it."""
    return F.transform(F.array(value), body)[0]


def _running(values: Column, join, start) -> Column:
    """Inclusive running sums (or maxima) of an array of ints by doubling: each round joins every place with the one 1, 2, 4 ... places before."""

    def scan(x: Column) -> Column:
        n = F.size(x)

        def double(acc: Column, k: Column) -> Column:
            far = F.call_function("shiftleft", F.lit(1), k)
            return F.zip_with(acc, F.concat(F.array_repeat(F.lit(start), far), F.slice(acc, F.lit(1), n - far)), join)

        rounds = F.ceil(F.log2(n.cast("double"))).cast("int")
        return F.when(n < 2, x).otherwise(F.aggregate(F.sequence(F.lit(0), F.greatest(rounds, F.lit(1)) - 1), x, double))

    return _let(values, scan)


def _chunks(text: Column) -> Column:
    """The text in pieces of ``CHUNK`` characters."""
    return F.regexp_extract_all(text, F.lit(rf"(?s).{{1,{CHUNK}}}+"), F.lit(0))


def _cut(chunks: Column, start: Column, end: Column) -> Column:
    """Characters ``start`` to ``end`` (exclusive) of a text given in chunks; takes time by the length of the piece."""
    first = F.floor(start / CHUNK).cast("int")
    last = F.least(F.floor(F.greatest(end - 1, start) / CHUNK).cast("int"), F.size(chunks) - 1)
    joined = F.array_join(F.slice(chunks, first + 1, F.greatest(last - first + 1, F.lit(0))), "")
    return F.substring(joined, start - first * CHUNK + 1, F.greatest(end - start, F.lit(0)))


def _proposed(kind: Kind, text: Column) -> Column:
    """start, end and value of each match of a kind's pattern."""
    matches = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(1 if kind.head else 0))

    def placed(m: Column) -> Column:
        gaps = F.slice(F.split(text, kind.pattern, -1), F.lit(1), F.size(m))
        # A gap and a match, or the part of it that the pattern takes.
        steps = F.zip_with(gaps, m, lambda g, x: F.length(g) + (F.lit(kind.head) if kind.head else F.length(x)))

        def spans(x: Column, reach: Column) -> Column:
            start = reach - (F.lit(kind.head) if kind.head else F.length(x))
            return F.struct(start.alias("start"), (start + F.length(x)).alias("end"), x.alias("value"))

        return F.zip_with(m, _running(steps, lambda a, b: a + b, 0), spans)

    return _let(matches, placed)


def _spans_of(kind: Kind, rank: int, text: Column, chunks: Column, window: int, gain: float, threshold: float) -> Column:
    """Confirmed spans of one kind."""
    if kind.name == "iban":
        proposed = F.transform(
            _proposed(kind, text), lambda x: F.struct(x["start"].alias("start"), (x["start"] + account_length(x["value"])).alias("end"), x["value"].alias("value"))
        )
        found = F.filter(proposed, lambda x: x["end"].isNotNull())
    else:
        found = F.filter(_proposed(kind, text), lambda x: _confirmed(kind, x["value"]))

    def scored(x: Column) -> Column:
        near = F.concat(_cut(chunks, F.greatest(x["start"] - window, F.lit(0)), x["start"]), F.lit(" "), _cut(chunks, x["end"], x["end"] + window))
        score = F.least(F.lit(1.0), F.lit(kind.prior) + F.when(near.rlike(kind.context), F.lit(gain)).otherwise(F.lit(0.0)))
        return F.struct(
            x["start"].alias("start"), F.lit(rank).alias("rank"), F.lit(kind.name).alias("kind"), x["end"].alias("end"), score.alias("score")
        )

    spans = F.transform(found, scored)
    if not kind.base:
        spans = F.filter(spans, lambda x: x["score"] >= threshold)
    none = F.array().cast(SPAN)
    cheap = text.contains(kind.needs) if kind.needs else F.lit(True)
    return F.when(cheap, spans.cast(SPAN)).otherwise(none)


def find_spans(
    docs: DataFrame,
    text_column: str = "text",
    out: str = "pii_spans",
    kinds: tuple[Kind, ...] = KINDS,
    window: int = 40,
    gain: float = 0.3,
    threshold: float = 0.7,
) -> DataFrame:
    """``docs`` with an array of spans (start, rank, kind, end, score), in order of start, then kind as listed."""
    text = text_or_empty(text_column)

    def found(chunks: Column) -> Column:
        return F.array_sort(F.concat(*[_spans_of(k, i, text, chunks, window, gain, threshold) for i, k in enumerate(kinds)]))

    # Texts without a digit or an at sign have no span of any kind here.
    return docs.withColumn(out, F.when(text.rlike("[0-9@]"), _let(_chunks(text), found)).otherwise(F.array().cast(SPAN)))


def redact(docs: DataFrame, text_column: str = "text", spans: str = "pii_spans") -> DataFrame:
    """The text with each span replaced by its kind in angle brackets; of overlapping spans the first one names the hole."""
    text = text_or_empty(text_column)

    def built(chunks: Column) -> Column:
        def holes(reach: Column) -> Column:
            # With each span, how far the spans before it reach; it names a hole if it starts behind that.
            both = F.zip_with(F.col(spans), F.concat(F.array(F.lit(0)), F.slice(reach, F.lit(1), F.size(reach) - 1)), lambda x, at: F.struct(x["start"].alias("start"), at.alias("at"), x["kind"].alias("kind")))
            pieces = F.transform(F.filter(both, lambda x: x["start"] >= x["at"]), lambda x: F.concat(_cut(chunks, x["at"], x["start"]), F.lit("<"), x["kind"], F.lit(">")))
            return F.concat(F.array_join(pieces, ""), _cut(chunks, reach[F.size(reach) - 1], F.length(text)))

        return _let(_running(F.transform(F.col(spans), lambda x: x["end"]), lambda a, b: F.greatest(a, b), 0), holes)

    return docs.withColumn(text_column, F.when(F.size(F.col(spans)) > 0, _let(_chunks(text), built)).otherwise(F.col(text_column)))


def _joined(spans: Column) -> Column:
    return F.array_join(
        F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))), ","
    )


def op3_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and digests of the spans found in each document."""
    docs = find_spans(read(spark, sf_dir, "documents").select("doc_id", "text"))
    spans = F.col("pii_spans")

    def count(kind: str) -> Column:
        return F.size(F.filter(spans, lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")

    base = F.filter(spans, lambda x: x["kind"].isin(*BASE))
    return docs.select(
        "doc_id",
        *[count(k) for k in BASE],
        F.sha2(_joined(base), 256).alias("base_sha256"),
        _joined(spans).alias("spans"),
        F.coalesce(F.array_max(F.transform(spans, lambda x: x["score"])), F.lit(0.0)).alias("top_score"),
    )
