"""Personal data: patterns propose spans, checksums confirm them, words nearby adjust the score. DataFrame functions only.

A pattern's matches and the pieces between them give every span's place by running sums of lengths. Patterns are
possessive and start where a run starts or where the last match ended, so no text takes more than
one pass of a pattern.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CONTEXT = 48  # characters before a span in which context words count


@dataclass(frozen=True)
class Kind:
    """A kind of span: its pattern, the least text that it needs, a check, and words that raise its score."""

    name: str
    pattern: str
    needs: str
    prior: float
    words: str


EMAIL = Kind("email", r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", 0.9, r"mail|contact|write|kontakt|correo|courriel")
IP = Kind("ip", r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", ".", 0.6, r"\bip\b|address|host|server|adresse")
CARD = Kind("card", r"[0-9](?:[\x20-]?[0-9])++", "", 0.7, r"card|visa|master|karte|tarjeta|carte")
PHONE = Kind("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "+", 0.7, r"phone|tel|call|mobile|fax")
IBAN = Kind("iban", r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?+\b", "", 0.8, r"iban|account|konto|cuenta|compte|bank")
BASE = (EMAIL, IP, CARD, PHONE)
KINDS = (*BASE, IBAN)


def digits(span: Column) -> Column:
    return F.regexp_replace(span, "[^0-9]", "")


def mod97(span: Column) -> Column:
    """Remainder of an account number by 97: first four characters last, letters as 10 to 35."""
    plain = F.replace(span, F.lit(" "), F.lit(""))
    turned = F.concat(F.substr(plain, F.lit(5)), F.left(plain, F.lit(4)))
    step = lambda acc, c: F.when(c.rlike("[0-9]"), acc * 10 + F.ascii(c) - 48).otherwise(acc * 100 + F.ascii(c) - 55) % 97
    return F.aggregate(F.split(turned, ""), F.lit(0), lambda acc, c: F.when(c == "", acc).otherwise(step(acc, c)))


def confirmed(kind: Kind, span: Column) -> Column:
    """Whether a proposed span passes its kind's check."""
    if kind is IP:
        return span.rlike(r"^(?:0*+(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})?(?:\.|$)){4}$")
    if kind is CARD:
        d = digits(span)
        return F.length(d).between(14, 19) & F.call_function("luhn_check", d)
    if kind is PHONE:
        return F.length(digits(span)).between(10, 15)
    if kind is IBAN:
        return F.length(F.replace(span, F.lit(" "), F.lit(""))).between(15, 34) & (mod97(span) == 1)
    return F.lit(True)


def proposed(text: Column, kind: Kind) -> tuple[Column, Column]:
    """(matches, pieces between them) of a kind in a text; none where the text cannot hold one."""
    matches, pieces = F.regexp_extract_all(text, F.lit(kind.pattern), F.lit(0)), F.split(text, kind.pattern, -1)
    if kind.needs:
        there = F.contains(text, F.lit(kind.needs))
        none = F.array().cast("array<string>")
        return F.when(there, matches).otherwise(none), F.when(there, pieces).otherwise(none)
    return matches, pieces


def placed(kind: Kind, matches: Column, pieces: Column) -> Column:
    """Array of (start, rank, end, kind, score) of the spans that pass; code points, end exclusive."""
    rank = KINDS.index(kind)
    begin = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,rank:int,end:int,kind:string,score:double>>").alias("out"))

    def step(acc: Column, pair: Column) -> Column:
        span, before = pair["span"], pair["before"]
        start = acc["at"] + F.length(before)
        end = start + F.length(span)
        context = F.lower(F.right(before, F.lit(CONTEXT))).rlike(kind.words)
        score = F.when(context, F.least(F.lit(1.0), F.lit(kind.prior + 0.2))).otherwise(F.lit(kind.prior))
        one = F.struct(start.cast("int").alias("start"), F.lit(rank).alias("rank"), end.cast("int").alias("end"), F.lit(kind.name).alias("kind"), score.alias("score"))
        return F.struct(end.cast("int").alias("at"), F.when(confirmed(kind, span), F.concat(acc["out"], F.array(one))).otherwise(acc["out"]).alias("out"))

    pairs = F.zip_with(matches, F.slice(pieces, F.lit(1), F.size(matches)), lambda s, b: F.struct(s.alias("span"), b.alias("before")))
    return F.aggregate(pairs, begin, step, lambda acc: acc["out"])


def joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def with_spans(docs: DataFrame) -> DataFrame:
    """doc_id, text (null: empty) and `spans`: all spans that pass, by start, then kind."""
    out = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    for k in KINDS:
        matches, pieces = proposed(F.col("text"), k)
        out = out.withColumns({f"{k.name}_matches": matches, f"{k.name}_pieces": F.when(F.size(matches) > 0, pieces).otherwise(F.array().cast("array<string>"))})
        out = out.withColumn(f"{k.name}_spans", F.when(F.size(f"{k.name}_matches") > 0, placed(k, F.col(f"{k.name}_matches"), F.col(f"{k.name}_pieces"))))
    empty = F.array().cast("array<struct<start:int,rank:int,end:int,kind:string,score:double>>")
    every = reduce(F.concat, [F.coalesce(F.col(f"{k.name}_spans"), empty) for k in KINDS])
    return out.select("doc_id", "text", F.array_sort(every).alias("spans"))


def find(docs: DataFrame) -> DataFrame:
    """Counts, digest and list of the personal data of every whole text, one row per row.

    base_sha256 digests the spans of email, ip, card and phone; `spans` adds account numbers (mod 97), and
    top_score is the largest score, context words included. Null and empty texts have no spans; equal texts give
    equal rows; an empty table gives an empty one; other columns are not read.
    """
    base = F.filter("spans", lambda s: s["rank"] < len(BASE))
    count = lambda k: F.size(F.filter("spans", lambda s: s["rank"] == KINDS.index(k))).cast("bigint").alias(f"n_{k.name}")
    return with_spans(docs).select(
        "doc_id",
        *[count(k) for k in BASE],
        F.sha2(joined(base), 256).alias("base_sha256"),
        joined(F.col("spans")).alias("spans"),
        count(IBAN),
        F.coalesce(F.array_max(F.transform("spans", lambda s: s["score"])), F.lit(0.0)).alias("top_score"),
    )


def redact(docs: DataFrame) -> DataFrame:
    """doc_id and text with every span replaced by its kind in angle brackets; of overlapping spans the first stands."""
    begin = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        cut = F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"])
        return F.when(s["start"] < acc["at"], acc).otherwise(F.struct(s["end"].alias("at"), F.concat(acc["out"], cut, F.lit("<"), s["kind"], F.lit(">")).alias("out")))

    rest = lambda acc: F.concat(acc["out"], F.substr(F.col("text"), acc["at"] + 1))
    return with_spans(docs).select("doc_id", F.aggregate("spans", begin, step, rest).alias("text"))
