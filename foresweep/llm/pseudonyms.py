"""Format-preserving pseudonyms for personal numbers, dates and addresses, with native functions only.

Candidates are found by one regular expression and validated by kind:
  card    13 to 19 digits, perhaps in groups, with a right Luhn check digit
  phone   a number in one of the usual forms, 10 to 15 digits
  ssn     ddd-dd-dddd outside the ranges that are never given out
  date    yyyy-mm-dd or dd.mm.yyyy, dd/mm/yyyy: days that exist
  ip      four numbers up to 255
  email   the letters and the digits of the part before the @
Other runs of digits (order numbers, timestamps, numbers that fail their check) stay as they are.
A value's digits are permuted by a keyed Feistel network of its kind and length, written back into
the places of the digits, so separators stay and equal values stay equal wherever they stand. A
card gets the check digit that its new digits need; a date is permuted among the 146,097 days of its
400-year cycle; the four numbers of an address are permuted as one of 2^32; letters of a mail
address are permuted as a string and keep their case. Every step is a permutation of its format, so different
values stay different too, and reverse=True undoes it with the same key.

Every other character of the text is kept. Null texts stay null, empty ones empty, long ones are treated whole;
each row is treated by itself, so repeated rows get equal results. An input column n_values is replaced, others pass
through whatever their names. The key is mixed into every round function by SHA-256; whoever has it can reverse the
pseudonyms, so there is no default. It stands in the query's plan: spark.sql.redaction.string.regex can hide it there.
"""

from __future__ import annotations

import secrets
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

ROUNDS = 8
#: Fixed patterns of the kinds, in the order in which they are tried at a place.
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "ip": r"(?<![\d.])(?:\d{1,3}\.){3}\d{1,3}(?![\d]|\.\d)",
    "date": r"(?<!\d)(?:\d{4}-\d{2}-\d{2}|\d{2}[./]\d{2}[./]\d{4})(?!\d)",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "card": r"(?<!\d)\d(?:[ -]?\d){12,18}(?!\d)",
    "phone": r"(?<!\d)\+\d{1,3}[ .-]?(?:\(\d{1,4}\)|\d{1,4})(?:[ .-]?\d{2,4}){2,4}(?!\d)|(?<!\d)\(\d{3}\) ?\d{3}[ .-]\d{4}(?!\d)|(?<![\d-])\d{3}[.-]\d{3}[.-]\d{4}(?![\d-])",
}
CANDIDATE = "|".join(PATTERNS.values())


def _is(kind: str, x: Column) -> Column:
    return x.rlike(f"^(?:{PATTERNS[kind]})$")


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, r"\D", "")


def luhn(digits: Column) -> Column:
    """The Luhn sum's last digit, of a string of digits."""
    marks = F.transform(F.split(F.reverse(digits), ""), lambda d, i: F.when(i % 2 == 0, d.cast("int")).otherwise((d.cast("int") * 2 / 10).cast("int") + d.cast("int") * 2 % 10))
    return F.aggregate(marks, F.lit(0), lambda a, d: a + F.coalesce(d, F.lit(0))) % 10


def _word(key: Column, tweak: Column, i: Column, half: Column) -> Column:
    """The round function: 32 pseudo-random bits from SHA-256 of the key, the format, the round and a half."""
    return F.conv(F.substring(F.sha2(F.concat_ws("|", key, tweak, i.cast("string"), half.cast("string")), 256), 1, 8), 16, 10).cast("long")


def feistel(value: Column, a: Column | int, b: Column | int, tweak: Column, key: Column, reverse: bool = False) -> Column:
    """A keyed permutation of 0 .. a * b - 1 (up to 10^18): an unbalanced Feistel network on the pair of
    value div b and value mod b, whose sides take turns."""
    a, b = (F.lit(x).cast("long") if isinstance(x, int) else x for x in (a, b))
    start = F.struct(((value - F.pmod(value, b)) / b).cast("long").alias("l"), F.pmod(value, b).alias("r"))
    sign = -1 if reverse else 1

    def step(s: Column, i: Column) -> Column:
        even = i % 2 == 0
        return F.struct(
            F.when(even, F.pmod(s["l"] + sign * _word(key, tweak, i, s["r"]), a)).otherwise(s["l"]).alias("l"),
            F.when(even, s["r"]).otherwise(F.pmod(s["r"] + sign * _word(key, tweak, i, s["l"]), b)).alias("r"),
        )

    rounds = F.array(*(F.lit(i) for i in (range(ROUNDS)[::-1] if reverse else range(ROUNDS))))
    return F.aggregate(rounds, start, step, lambda s: s["l"] * b + s["r"])


def permuted(chars: Column, base: int, kind: str, key: Column, reverse: bool = False) -> Column:
    """A string of digits (base 10) or small letters (base 26) of the same length: pieces of up to `most`
    characters, each permuted with the string's length and the piece's place as parts of the format."""
    n, first = F.length(chars), 48 if base == 10 else 97
    most = 16 if base == 10 else 12
    pieces = F.transform(F.sequence(F.lit(0), F.floor((F.greatest(n, F.lit(1)) - 1) / most).cast("int")), lambda i: F.substring(chars, i * most + 1, F.lit(most)))

    def one(p: Column, i: Column) -> Column:
        m = F.length(p)
        half = F.floor(m / 2).cast("int")
        size = lambda k: F.round(F.pow(F.lit(float(base)), k.cast("double"))).cast("long")
        value = p.cast("long") if base == 10 else F.aggregate(F.split(p, ""), F.lit(0).cast("long"), lambda v, c: v * base + (F.ascii(c) - first))
        new = feistel(value, size(half), size(m - half), F.concat_ws(":", F.lit(kind), n.cast("string"), i.cast("string")), key, reverse)
        if base == 10:
            return F.lpad(new.cast("string"), m, "0")
        back = F.aggregate(F.sequence(F.lit(1), m), F.struct(new.alias("v"), F.lit("").alias("out")), lambda t, _: F.struct(((t["v"] - F.pmod(t["v"], F.lit(base))) / base).cast("long").alias("v"), F.concat(F.char(F.pmod(t["v"], F.lit(base)) + first), t["out"]).alias("out")))
        return back["out"]

    return F.when(n > 0, F.concat_ws("", F.transform(pieces, one))).otherwise(chars)


def _placed(x: Column, new: Column, pattern: str = "[0-9]") -> Column:
    """x with its characters of a class replaced in order; capitals stay capitals."""
    return F.aggregate(
        F.split(x, ""),
        F.struct(F.lit("").alias("out"), F.lit(1).alias("at"), new.alias("new")),
        lambda s, c: F.when(
            c.rlike(f"^{pattern}$"),
            F.struct(F.concat(s["out"], F.when(c.rlike("[A-Z]"), F.upper(F.substring(s["new"], s["at"], F.lit(1)))).otherwise(F.substring(s["new"], s["at"], F.lit(1)))).alias("out"), (s["at"] + 1).alias("at"), s["new"].alias("new")),
        ).otherwise(F.struct(F.concat(s["out"], c).alias("out"), s["at"].alias("at"), s["new"].alias("new"))),
        lambda s: s["out"],
    )


def _date(x: Column, key: Column, reverse: bool) -> tuple[Column, Column]:
    """Whether x is a day that exists, and its pseudonym."""
    iso = x.rlike(r"^\d{4}-")
    sep = F.substring(x, 3, 1)
    text = F.when(iso, x).otherwise(F.concat_ws("-", F.substring(x, 7, 4), F.substring(x, 4, 2), F.substring(x, 1, 2)))
    day = F.try_to_timestamp(text, F.lit("yyyy-MM-dd")).cast("date")
    ok = day.isNotNull() & (F.substring(text, 1, 4) >= "1600")
    since = F.datediff(day, F.lit("1600-01-01").cast("date")).cast("long")
    cycle = since - F.pmod(since, F.lit(146097))
    new = F.date_add(F.lit("1600-01-01").cast("date"), (cycle + feistel(F.pmod(since, F.lit(146097)), 189, 773, F.lit("date"), key, reverse)).cast("int"))
    y, m, d = F.date_format(new, "yyyy"), F.date_format(new, "MM"), F.date_format(new, "dd")
    return ok, F.when(iso, F.concat_ws("-", y, m, d)).otherwise(F.concat(d, sep, m, sep, y))


def _ip(x: Column, key: Column, reverse: bool) -> tuple[Column, Column]:
    parts = F.transform(F.split(x, r"\."), lambda p: p.cast("int"))
    plain = F.concat_ws(".", F.transform(parts, lambda p: p.cast("string")))
    ok = F.forall(parts, lambda p: p <= 255) & (plain == x)
    value = F.aggregate(parts, F.lit(0).cast("long"), lambda s, p: s * 256 + p)
    new = feistel(value, 65536, 65536, F.lit("ip"), key, reverse)
    return ok, F.concat_ws(".", *(F.pmod(F.shiftright(new, k), F.lit(256)).cast("string") for k in (24, 16, 8, 0)))


def _email(x: Column, key: Column, reverse: bool) -> Column:
    """The letters and the digits of the local part, each permuted as one string; the domain stays."""
    local = F.substring_index(x, "@", 1)
    letters = permuted(F.lower(F.regexp_replace(local, "[^A-Za-z]", "")), 26, "mail", key, reverse)
    digits = permuted(_digits(local), 10, "mail", key, reverse)
    return F.concat(_placed(_placed(local, letters, "[A-Za-z]"), digits), F.lit("@"), F.substring_index(x, "@", -1))


def _ssn(digits: Column, key: Column, reverse: bool) -> Column:
    """Permuted among the numbers that can be given out: 898 areas, 99 groups, 9999 serials."""
    area, group, serial = (F.substring(digits, i, k).cast("long") for i, k in ((1, 3), (4, 2), (6, 4)))
    rank = (area - F.when(area > 666, 2).otherwise(1)) * 99 * 9999 + (group - 1) * 9999 + serial - 1
    new = feistel(rank, 898 * 99, 9999, F.lit("ssn"), key, reverse)
    s = F.pmod(new, F.lit(9999))
    g = F.pmod(((new - s) / 9999).cast("long"), F.lit(99))
    n = ((new - s - g * 9999) / (9999 * 99)).cast("long")
    return F.concat(F.lpad((n + F.when(n >= 665, 2).otherwise(1)).cast("string"), 3, "0"), F.lpad((g + 1).cast("string"), 2, "0"), F.lpad((s + 1).cast("string"), 4, "0"))


def pseudonym(x: Column, key: Column, reverse: bool = False) -> Column:
    """The pseudonym of one candidate; a candidate that isn't valid as any kind stays."""
    digits = _digits(x)
    n = F.length(digits)
    head = F.substring(digits, F.lit(1), n - 1)
    body = permuted(head, 10, "card", key, reverse)
    last = F.pmod(F.substring(digits, -1, 1).cast("int") + luhn(F.concat(head, F.lit("0"))) - luhn(F.concat(body, F.lit("0"))), F.lit(10)).cast("string")
    card_ok = _is("card", x) & n.between(13, 19) & (luhn(digits) == 0)
    ssn_ok = _is("ssn", x) & ~x.rlike("^(?:000|666|9)") & ~x.rlike("^...-00") & ~x.rlike("0000$")
    date_ok, date = _date(x, key, reverse)
    ip_ok, ip = _ip(x, key, reverse)
    phone_ok = _is("phone", x) & n.between(10, 15)
    return (
        F.when(x.contains("@"), _email(x, key, reverse))
        .when(_is("ip", x), F.when(ip_ok, ip).otherwise(x))
        .when(_is("date", x), F.when(date_ok, date).otherwise(x))
        .when(_is("ssn", x), F.when(ssn_ok, _placed(x, _ssn(digits, key, reverse))).otherwise(x))
        .when(card_ok, _placed(x, F.concat(body, last)))
        .when(phone_ok, _placed(x, permuted(digits, 10, "number", key, reverse)))
        .otherwise(x)
    )


def pseudonymise(docs: DataFrame, key: str, text_col: str = "text", reverse: bool = False) -> DataFrame:
    """All columns of docs with the text's values replaced, and n_values: how many changed."""
    if not key:
        raise ValueError("pseudonyms need a key")
    k = F.lit(key)
    text = F.col(text_col)
    mine = f"_{uuid.uuid4().hex}"  # no column of docs has this name
    found = F.regexp_extract_all(text, F.lit(f"({CANDIDATE})"), F.lit(1))
    between = F.split(text, CANDIDATE, -1)
    has = text.rlike(r"\d{3}|@|\d[./-]\d")
    out = docs.drop("n_values").withColumn(mine, F.when(has, found)).withColumn(f"{mine}n", F.transform(mine, lambda x: pseudonym(x, k, reverse)))
    joined = F.concat_ws("", F.flatten(F.zip_with(between, F.col(f"{mine}n"), lambda a, b: F.array(a, F.coalesce(b, F.lit(""))))))
    changed = F.size(F.filter(F.zip_with(mine, f"{mine}n", lambda a, b: a != b), lambda c: c))
    return out.withColumn(text_col, F.when(F.size(mine) > 0, joined).otherwise(text)).withColumn("n_values", F.when(F.size(mine) > 0, changed).otherwise(0)).drop(mine, f"{mine}n")


def op9_feistel_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With the key that the session names in spark.foresweep.pseudonymKey; where it names none, with a new one that
    nobody keeps: values stay linked within the result and can't be reversed."""
    key = spark.conf.get("spark.foresweep.pseudonymKey", None) or secrets.token_hex(32)
    return pseudonymise(common.table(spark, sf_dir, "documents").select("doc_id", "text"), key)
