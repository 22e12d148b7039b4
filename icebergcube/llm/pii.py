"""Personal data: patterns propose spans, checksums confirm them, words nearby move the score (JVM expressions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import column, table

#: The patterns, written so that a run is entered at its start alone and loops never recurse.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Takes an account's head alone and captures the longest run behind it, so that no run hides the next head.
IBAN = r"(?<![A-Za-z0-9])(?=([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30})(?![A-Za-z0-9]))[A-Z]{2}[0-9]{2}"
HEAD = 4
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
#: kind: (pattern, score of a confirmed span, words nearby that raise it)
KINDS = {
    "email": (EMAIL, 0.9, "mail|contact|write"),
    "ip": (IP, 0.6, "ip|host|server|address"),
    "card": (CARD, 0.7, "card|visa|master|amex|pay|credit|debit"),
    "phone": (PHONE, 0.7, "phone|tel|call|mobile|fax|cell"),
    "iban": (IBAN, 0.8, "iban|account|bank|konto|transfer"),
    "ssn": (SSN, 0.5, r"ssn|social\s+security|tax\s*id|taxpayer"),
}
#: What words nearby add, and the least score of a span: without such words an "ssn" is but three numbers.
RAISE = 0.1
ADMIT = 0.6
NEAR = 40
SPAN = "struct<start:bigint,end:bigint,kind:int,score:double,value:string>"


def let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def luhn(digits: Column) -> Column:
    """Digits string -> whether it passes: from the right, every second digit is doubled and its digits summed."""
    def part(i: Column) -> Column:
        d = F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
        return F.when(i % 2 == 0, d).when(d > 4, d * 2 - 9).otherwise(d * 2)

    total = F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda acc, i: acc + part(i))
    return total % 10 == 0


def mod97(account: Column) -> Column:
    """Account string without blanks -> whether the first four, moved to the end, leave 1 modulo 97 (A is 10, Z is 35)."""
    turned = F.concat(F.substring(account, F.lit(5), F.length(account)), F.substring(account, 1, 4))

    def step(acc: Column, c: Column) -> Column:
        code = F.ascii(c)
        return F.when(code < 58, (acc * 10 + code - 48) % 97).otherwise((acc * 100 + code - 55) % 97)

    return F.aggregate(F.split(turned, ""), F.lit(0), lambda acc, c: F.when(c == "", acc).otherwise(step(acc, c))) == 1


def confirmed(kind: str, value: Column) -> Column:
    if kind == "ip":
        return value.rlike(r"^(?:0*(?:25[0-5]|2[0-4][0-9]|[01]?[0-9]{1,2})(?:\.|$)){4}$")
    if kind == "card":
        return let(F.regexp_replace(value, "[ -]", ""), lambda d: F.when(F.length(d).between(12, 19), luhn(d)).otherwise(False))
    if kind == "phone":
        return F.length(F.regexp_replace(value, "[^0-9]", "")).between(9, 15)
    if kind == "iban":
        return let(F.replace(value, F.lit(" ")), lambda a: F.when(F.length(a).between(15, 34), mod97(a)).otherwise(False))
    if kind == "ssn":  # numbers never given out: areas 000, 666 and 900 on, zero groups
        return ~value.rlike("^(?:000|666|9)") & ~value.rlike("-00-|-0000$")
    return F.lit(True)


def spans(text: Column, kind: str) -> Column:
    """Confirmed spans of one kind that score ADMIT or more, in code points. The texts between matches give the places and the
    context; base kinds score enough without it."""
    if kind == "iban":
        return accounts(text)
    pattern, score, words = KINDS[kind]
    at = list(KINDS).index(kind)
    empty = F.array().cast(f"array<{SPAN}>")

    def walk(found: Column) -> Column:
        def place(gaps: Column) -> Column:
            start = F.struct(F.lit(0).cast("bigint").alias("end"), empty.alias("out"))

            def step(acc: Column, i: Column) -> Column:
                value, gap, after = F.get(found, i), F.get(gaps, i), F.get(gaps, i + 1)
                first = acc["end"] + F.length(gap)
                near = F.concat(F.right(gap, F.lit(NEAR)), F.lit(" "), F.left(after, F.lit(NEAR)))
                rank = F.lit(score) + F.when(near.rlike(f"(?i)({words})"), RAISE).otherwise(0.0)
                one = F.struct(first.alias("start"), (first + F.length(value)).alias("end"), F.lit(at).alias("kind"), rank.alias("score"), value.alias("value"))
                return F.struct((first + F.length(value)).cast("bigint").alias("end"), F.when(confirmed(kind, value) & (rank >= ADMIT), F.concat(acc["out"], F.array(one.cast(SPAN)))).otherwise(acc["out"]).alias("out"))

            return F.aggregate(F.sequence(F.lit(0), F.size(found) - 1), start, step)["out"]

        return F.when(F.size(found) > 0, let(F.split(text, pattern), place)).otherwise(empty)

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), walk)


def accounts(text: Column) -> Column:
    """Confirmed account numbers: from each head the longest run of whole blocks that passes, unless inside the one before."""
    pattern, score, words = KINDS["iban"]
    at = list(KINDS).index("iban")
    empty = F.array().cast(f"array<{SPAN}>")

    def longest(run: Column) -> Column:
        def ends(w: Column) -> Column:
            tries = F.transform(F.sequence(F.lit(1), F.size(w)), lambda n: F.array_join(F.slice(w, F.lit(1), n), " "))
            return let(F.filter(tries, lambda v: confirmed("iban", v)), lambda good: F.get(good, F.size(good) - 1))

        return let(F.split(run, " "), ends)

    def walk(runs: Column) -> Column:
        def place(gaps: Column) -> Column:
            start = F.struct(F.lit(0).cast("bigint").alias("at"), F.lit(0).cast("bigint").alias("end"), empty.alias("out"))

            def step(acc: Column, i: Column) -> Column:
                first = acc["at"] + F.length(F.get(gaps, i))
                head = (first + HEAD).cast("bigint")

                def take(value: Column) -> Column:
                    end = (first + F.length(value)).cast("bigint")
                    before = F.substring(text, F.greatest(first - NEAR, F.lit(0)).cast("int") + 1, F.least(first, F.lit(NEAR)).cast("int"))
                    near = F.concat(before, F.lit(" "), F.substring(text, end.cast("int") + 1, F.lit(NEAR)))
                    rank = F.lit(score) + F.when(near.rlike(f"(?i)({words})"), RAISE).otherwise(0.0)
                    one = F.struct(first.alias("start"), end.alias("end"), F.lit(at).alias("kind"), rank.alias("score"), value.alias("value")).cast(SPAN)
                    kept = F.struct(head.alias("at"), end.alias("end"), F.concat(acc["out"], F.array(one)).alias("out"))
                    return F.when(value.isNotNull() & (first >= acc["end"]), kept).otherwise(F.struct(head.alias("at"), acc["end"].alias("end"), acc["out"].alias("out")))

                return let(longest(F.get(runs, i)), take)

            return F.aggregate(F.sequence(F.lit(0), F.size(runs) - 1), start, step)["out"]

        return F.when(F.size(runs) > 0, let(F.split(text, pattern), place)).otherwise(empty)

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(1)), walk)


def find(docs: DataFrame) -> DataFrame:
    """-> doc_id, text, found: array of (start, end, kind index in KINDS, score, value), by start, then kind.

    A null text is empty and has none; every row is its own, repeated or with a null doc_id too.
    """
    own = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    parts = own.select("doc_id", "text", *[spans(F.col("text"), k).alias(f"_{k}") for k in KINDS])
    order = lambda a, b: F.when(a["start"] != b["start"], F.when(a["start"] < b["start"], -1).otherwise(1)).otherwise(a["kind"] - b["kind"])
    return parts.withColumn("found", F.array_sort(F.concat(*[f"_{k}" for k in KINDS]), order))


def written(found: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def digest_columns(docs: DataFrame) -> DataFrame:
    """-> doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_iban, n_ssn, top_score."""
    got = find(docs)
    base = F.filter("found", lambda s: s["kind"] < 4)
    return got.select(
        "doc_id", *[F.size(f"_{k}").cast("long").alias(f"n_{k}") for k in ("email", "ip", "card", "phone")],
        F.sha2(written(base).cast("binary"), 256).alias("base_sha256"), written(F.col("found")).alias("spans"), F.size("_iban").cast("long").alias("n_iban"), F.size("_ssn").cast("long").alias("n_ssn"),
        F.coalesce(F.array_max(F.transform("found", lambda s: s["score"])), F.lit(0.0)).alias("top_score"),
    )


def redact(text: Column, found: Column) -> Column:
    """Replaces each span by its kind in brackets; a span inside an earlier one goes with it."""
    names = F.array(*[F.lit(k.upper()) for k in KINDS])
    start = F.struct(F.lit(0).cast("bigint").alias("end"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        keep = F.substring(text, acc["end"].cast("int") + 1, (s["start"] - acc["end"]).cast("int"))
        return F.when(s["start"] < acc["end"], F.struct(F.greatest(acc["end"], s["end"]).alias("end"), acc["out"].alias("out"))).otherwise(
            F.struct(s["end"].alias("end"), F.concat(acc["out"], keep, F.lit("["), F.get(names, s["kind"]), F.lit("]")).alias("out"))
        )

    rest = lambda acc: F.concat(acc["out"], F.substring(text, acc["end"].cast("int") + 1, F.length(text)))
    return let(found, lambda f: F.when(F.size(f) > 0, F.aggregate(f, start, step, rest)).otherwise(text))


def redacted(docs: DataFrame) -> DataFrame:
    """All rows and columns of `docs`, texts redacted and n_chars, where there is one, counted anew; null texts stay null."""
    order = lambda a, b: F.when(a["start"] != b["start"], F.when(a["start"] < b["start"], -1).otherwise(1)).otherwise(a["kind"] - b["kind"])
    found = F.array_sort(F.concat(*[spans(F.coalesce("text", F.lit("")), k) for k in KINDS]), order)
    parts = docs.withColumn("text", redact(F.col("text"), found))
    if "n_chars" in docs.columns:
        parts = parts.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return parts.select(*[column(c) for c in docs.columns])


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_columns(table(spark, sf_dir, "documents"))
