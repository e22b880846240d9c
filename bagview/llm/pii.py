"""Personal data in texts, by DataFrame functions only.

Regular expressions propose spans, validators confirm them (parts of an address at most 255,
Luhn for cards, mod-97 for bank account numbers, digit counts for phones), and nearby words raise
or lower a span's score. The four base kinds always stay; further kinds stay when their
score reaches the threshold.

How positions come out of JVM functions: ``split`` gives the text between matches and
``regexp_extract_all`` the matches; running sums of their lengths are the starts and ends, in code
points. Every pattern is written so that each scan is linear: runs are
possessive, and a pattern that begins with a run only starts at the run's beginning or where the
last match ended. A text takes part in a kind's search only where a cheap test finds the kind's mark.

Defined cases: null text is empty (no spans, digest of the empty string); repeated rows give repeated
results; a null id stays null; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import texts

BASE_KINDS = ("email", "ip", "card", "phone")
MORE_KINDS = ("iban", "secret", "national_id")


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str  # Java, one match per candidate
    mark: str  # cheap test: a text without it has no match
    base_score: float


#: The base patterns, with possessive runs and anchored starts (same matches).
KINDS = (
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 1.0),
    Kind("ip", r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]", 1.0),
    Kind("card", r"[0-9](?:[\x20-]?[0-9])++", r"[0-9](?:[\x20-]?[0-9]){13}", 1.0),
    Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", r"\+[0-9]", 1.0),
    Kind("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}(?![A-Za-z0-9])", r"[A-Z]{2}[0-9]{2}", 0.6),
    Kind("secret", r"(?<![A-Za-z0-9])[0-9a-fA-F]{32,64}(?![A-Za-z0-9])", r"[0-9a-fA-F]{32}", 0.3),
    Kind("national_id", r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])", r"[0-9]-[0-9]{2}-[0-9]", 0.4),
)
#: Words near a span, and how they change the score of each kind.
CONTEXT = {
    "email": (r"(?i)mail|contact|write|kontakt|correo|courriel", r"(?i)noreply|example"),
    "ip": (r"(?i)\bip\b|address|host|server|login", r"(?i)version|\bv\b|release"),
    "card": (r"(?i)card|visa|credit|karte|tarjeta|carte", r"(?i)order|invoice|serial|isbn"),
    "phone": (r"(?i)phone|call|tel|fax|mobil", r"(?i)order|ticket"),
    "iban": (r"(?i)iban|account|bank|konto|cuenta|compte", r"(?i)serial|part"),
    "secret": (r"(?i)token|key|secret|passw|api", r"(?i)commit|sha|checksum|digest"),
    "national_id": (r"(?i)ssn|social|security|national", r"(?i)part|order|serial"),
}
SPAN = "struct<kind_no:int,kind:string,start:long,end:long,score:double>"


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    n = F.length(digits)

    def weight(i: Column) -> Column:
        d = F.substring(digits, i, F.lit(1)).cast("int")
        return F.when((n - i) % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))

    return F.aggregate(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), F.lit(0), lambda a, i: a + F.coalesce(weight(i), F.lit(0))) % 10 == 0


def mod97(account: Column) -> Column:
    """Whether an account number without blanks has remainder 1 after moving its first four characters to the end."""
    moved = F.concat(F.substring(account, F.lit(5), F.length(account)), F.substring(account, F.lit(1), F.lit(4)))

    def step(a: Column, i: Column) -> Column:
        c = F.ascii(F.substring(moved, i, F.lit(1)))
        return F.when(c < 58, (a * 10 + c - 48) % 97).otherwise((a * 100 + c - 55) % 97)

    return F.aggregate(F.sequence(F.lit(1), F.greatest(F.length(moved), F.lit(1))), F.lit(0), step) == 1


def confirmed(kind: Kind, match: Column) -> Column:
    digits = F.regexp_replace(match, "[^0-9]", "")
    if kind.name == "ip":
        # a part of over nine digits can only be small when its leading digits are zeros
        return F.forall(F.split(match, r"\."), lambda p: F.length(F.regexp_replace(p, "^0+(?=[0-9])", "")) <= 3) & F.forall(F.split(match, r"\."), lambda p: F.substring(F.concat(F.lit("00"), F.regexp_replace(p, "^0+(?=[0-9])", "")), -3, 3) <= "255")
    if kind.name == "card":
        return F.when(F.length(digits).between(14, 19), luhn(digits)).otherwise(F.lit(False))
    if kind.name == "phone":
        return F.length(digits).between(10, 15)
    if kind.name == "iban":
        plain = F.regexp_replace(match, " ", "")
        return F.length(plain).between(15, 34) & mod97(plain)
    if kind.name == "secret":
        return F.size(F.array_distinct(F.split(match, ""))) >= 8
    if kind.name == "national_id":
        return ~match.rlike("^(000|666|9)") & ~match.rlike("-00-") & ~match.rlike("0000$")
    return F.lit(True)


def spans_of(text: Column, kind: Kind, no: int, window: int) -> Column:
    """Array of the confirmed spans of one kind, in order of their start."""
    before, found = F.split(text, kind.pattern, -1), F.regexp_extract_all(text, F.lit(f"({kind.pattern})"), F.lit(1))
    pairs = F.arrays_zip(F.slice(before, 1, F.size(found)).alias("b"), found.alias("m"))
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:long,end:long,m:string>>").alias("out"))

    def add(a: Column, x: Column) -> Column:
        start = a["at"] + F.length(x["b"])
        end = start + F.length(x["m"])
        ok = confirmed(kind, x["m"])
        one = F.array(F.struct(start.alias("start"), end.alias("end"), x["m"].alias("m")))
        return F.struct(end.alias("at"), F.when(ok, F.concat(a["out"], one)).otherwise(a["out"]).alias("out"))

    kept = F.aggregate(pairs, zero, add, lambda a: a["out"])
    up, down = CONTEXT[kind.name]

    def scored(s: Column) -> Column:
        left = F.substring(text, F.greatest(s["start"] - window + 1, F.lit(1)).cast("int"), F.least(s["start"], F.lit(window)).cast("int"))
        right = F.substring(text, (s["end"] + 1).cast("int"), F.lit(window))
        near = F.concat_ws(" ", left, right)
        score = F.lit(kind.base_score) + F.when(near.rlike(up), 0.3).otherwise(0.0) - F.when(near.rlike(down), 0.3).otherwise(0.0)
        return F.struct(F.lit(no).alias("kind_no"), F.lit(kind.name).alias("kind"), s["start"].alias("start"), s["end"].alias("end"), score.cast("double").alias("score"))

    none = F.array().cast(f"array<{SPAN}>")
    return F.when(text.rlike(kind.mark), F.transform(kept, scored)).otherwise(none)


def find_spans(docs: DataFrame, threshold: float = 0.5, window: int = 40, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id and ``spans``: all spans by start, then kind; base kinds always, others from ``threshold`` on."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("kept"), F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")) if keep else texts(docs, id_col, text_col)
    each = rows.select("*", *[spans_of(F.col("text"), k, i, window).alias(f"spans_{k.name}") for i, k in enumerate(KINDS)])
    base = F.concat(*[F.col(f"spans_{k}") for k in BASE_KINDS])
    more = F.filter(F.concat(*[F.col(f"spans_{k}") for k in MORE_KINDS]), lambda s: s["score"] >= threshold)
    by_place = lambda spans: F.transform(F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["kind_no"].alias("kind_no"), s["end"].alias("end"), s["kind"].alias("kind"), s["score"].alias("score")))), lambda s: s)
    return each.select(*(["kept"] if keep else []), "doc_id", "text", by_place(base).alias("base_spans"), by_place(F.concat(base, more)).alias("spans"))


def joined(spans: Column) -> Column:
    return F.concat_ws(",", F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))


def redact(docs: DataFrame, threshold: float = 0.5, window: int = 40) -> DataFrame:
    """``docs`` with each span of personal data replaced by its kind in brackets; columns as before."""
    columns = docs.columns
    found = find_spans(docs, threshold, window, keep=tuple(columns))
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("parts"))

    def add(a: Column, s: Column) -> Column:
        gap = F.substring(F.col("text"), (a["at"] + 1).cast("int"), F.greatest(s["start"] - a["at"], F.lit(0)).cast("int"))
        return F.when(s["start"] < a["at"], F.struct(F.greatest(a["at"], s["end"]).alias("at"), a["parts"].alias("parts"))).otherwise(
            F.struct(s["end"].alias("at"), F.concat(a["parts"], F.array(gap, F.concat(F.lit("["), s["kind"], F.lit("]")))).alias("parts"))
        )

    def close(a: Column) -> Column:
        return F.concat_ws("", a["parts"], F.substring(F.col("text"), (a["at"] + 1).cast("int"), F.length("text")))

    clean = F.when(F.size("spans") == 0, F.col("kept.text")).otherwise(F.aggregate("spans", zero, add, close))
    return found.select(*[clean.alias(c) if c == "text" else F.col(f"kept.`{c}`").alias(c) for c in columns])


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_spans(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    count = lambda kind: F.size(F.filter("base_spans", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *[count(k).alias(f"n_{k}") for k in BASE_KINDS],
        F.sha2(joined(F.col("base_spans")), 256).alias("base_sha256"),
        joined(F.col("spans")).alias("spans"),
    )
