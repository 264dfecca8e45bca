"""Format-preserving pseudonyms for personal data, in SQL functions only.

Matches of one pattern (addresses, cards, phone numbers, IPs, dates, secrets) are
validated, then permuted by a keyed balanced Feistel network within their own format:
a card number stays a valid card number, an IP an IP, a date a date. Equal values get
equal pseudonyms in every document, as the permutation depends on key and kind alone,
and two values never share one. Letters keep their case, so spellings that differ in case have
pseudonyms that differ in case (a secret of letters and digits is all lower or all upper case).
Whoever holds the key can undo a permutation: it is an argument without default; the
registered queries read the session's ``spark.latticework.pseudonym.key`` and draw a random
one for the application where it is unset.

Nothing is dropped: text between matches, and
matches that fail their check (a card number without a valid check digit, an octet
over 255, a day that no month has), stay as they are. The patterns follow the formats' own limits:
an address has at most 64 characters before the @ and 252 of a domain, a card 13 to 19 digits, a
secret 32 to 64 hexadecimal digits; what is longer is another thing and stays.

A Feistel round adds, symbol by symbol modulo the alphabet's size, a stream drawn from
the SHA-512 of key, kind, round and the other half; a single symbol, which has no halves, is
looked up in a keyed permutation of the alphabet. A date is a day number of the two
centuries from 1900, 73,048 = 184 * 397 days (the very last one stays), whose two
mixed-radix digits are the halves.

Defined cases: a null text stays null; an empty one stays empty; rows, their order
of columns and all other columns are untouched, whatever their names; repeated rows
get equal results; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import secrets
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ROUNDS = 8
HIGH, LOW = 184, 397

# The patterns, each with one capturing group, tried in this order.
PATTERNS = {
    "email": r"((?<![\w.+-])[A-Za-z0-9][\w.+-]{0,63}+@[A-Za-z0-9](?:[A-Za-z0-9.-]{0,250}[A-Za-z0-9])?\.[A-Za-z]{2,24}(?![\w-]))",
    "secret": r"((?<![0-9A-Za-z])(?:[0-9a-f]{32,64}|[0-9A-F]{32,64})(?![0-9A-Za-z]))",
    "date": r"((?<![\d-])(?:19|20)\d\d-(?:0[1-9]|1[0-2])-(?:0[1-9]|[12]\d|3[01])(?![\d-]))",
    "ip": r"((?<![\d.])(?:\d{1,3}\.){3}\d{1,3}(?!\.?\d))",
    "phone": r"(\+\d{1,3} ?\(\d{2,4}\) ?\d{3}[ -]?\d{4}(?!\d)|(?<!\d)\+\d{1,3}(?:[ -]?\d{2,4}){2,4}(?!\d))",
    "card": r"((?<!\d)(?:\d[ -]?){12,18}\d(?!\d))",
}
ANY = "|".join(PATTERNS.values())


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often the body uses it."""
    return F.transform(F.array(value), body)[0]


def _stream(key: str, kind: str, round_: Column, half: Column, size: Column, radix: int) -> Column:
    """``size`` numbers below ``radix`` from key, kind, round and the other half."""
    seed = F.concat_ws("|", F.lit(f"{key}|{kind}"), round_.cast("string"), F.concat_ws(",", F.transform(half, lambda x: x.cast("string"))))
    blocks = lambda s: F.array_join(F.transform(F.sequence(F.lit(0), F.floor(size / 16).cast("int")), lambda k: F.sha2(F.concat_ws("|", s, k.cast("string")), 512)), "")
    number = lambda hexes, i: (F.conv(F.substring(hexes, i * 8 + 1, F.lit(8)), 16, 10).cast("long") % radix).cast("int")
    places = F.when(size > 0, F.sequence(F.lit(0), size - 1)).otherwise(F.array().cast("array<int>"))
    return _let(_let(seed, blocks), lambda hexes: F.transform(places, lambda i: number(hexes, i)))


def feistel(symbols: Column, radix: int, key: str, kind: str) -> Column:
    """A keyed permutation of arrays of numbers below ``radix``, length by length."""

    def step(s: Column, i: Column) -> Column:
        add = _stream(key, kind, i, s["b"], F.size(s["a"]), radix)
        return F.struct(s["b"].alias("a"), F.zip_with(s["a"], add, lambda x, y: ((x + y) % radix).cast("int")).alias("b"))

    by_key = sorted(range(radix), key=lambda i: hashlib.sha512(f"{key}|{kind}|single|{i}".encode()).digest())
    single = F.array(*(F.lit(i) for i in by_key))

    def rounds(v: Column) -> Column:
        cut = F.floor(F.size(v) / 2).cast("int")
        start = F.struct(F.slice(v, F.lit(1), cut).alias("a"), F.slice(v, cut + 1, F.size(v) - cut).alias("b"))
        whole = F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, step, lambda s: F.concat(s["a"], s["b"]))
        return F.when(F.size(v) == 1, F.array(single[v[0]])).otherwise(whole)

    return _let(symbols, rounds)


def _chars(text: Column) -> Column:
    return F.filter(F.split(text, ""), lambda c: c != "")


def _refill(text: Column, alphabet: str, values: Column) -> Column:
    """``text`` with each character of ``alphabet`` replaced by the next value (strings)."""

    def fill(v: Column) -> Column:
        put = lambda s, c: F.struct(F.concat(s["t"], F.element_at(v, s["n"] + 1)).alias("t"), (s["n"] + 1).alias("n"))
        skip = lambda s, c: F.struct(F.concat(s["t"], c).alias("t"), s["n"].alias("n"))
        start = F.struct(F.lit("").alias("t"), F.lit(0).alias("n"))
        return F.aggregate(_chars(text), start, lambda s, c: F.when(F.instr(F.lit(alphabet), c) > 0, put(s, c)).otherwise(skip(s, c)), lambda s: s["t"])

    return _let(values, fill)


def _numbers(text: Column, alphabet: str) -> Column:
    return F.transform(F.filter(_chars(text), lambda c: F.instr(F.lit(alphabet), c) > 0), lambda c: (F.instr(F.lit(alphabet), c) - 1).cast("int"))


def _permuted(text: Column, alphabet: str, key: str, kind: str) -> Column:
    """The characters of ``alphabet`` in ``text``, permuted; strings in order."""
    return F.transform(feistel(_numbers(text, alphabet), len(alphabet), key, kind), lambda v: F.substring(F.lit(alphabet), v + 1, F.lit(1)))


DIGITS, LETTERS, HEXADECIMAL = "0123456789", "abcdefghijklmnopqrstuvwxyz", "0123456789abcdef"


def _luhn_sum(numbers: Column, shift: Column) -> Column:
    """Sum of the digits as the check rule weighs them; ``shift`` 1: a check digit is still to follow."""
    n = F.size(numbers)
    weighed = F.transform(numbers, lambda v, i: F.when((n - i + shift) % 2 == 0, F.when(v > 4, v * 2 - 9).otherwise(v * 2)).otherwise(v))
    return F.aggregate(weighed, F.lit(0), lambda a, v: a + v.cast("int"))


def _card(text: Column, key: str) -> Column:
    def swap(numbers: Column) -> Column:
        body = feistel(F.slice(numbers, F.lit(1), F.size(numbers) - 1), 10, key, "card")
        whole = _let(body, lambda b: F.concat(b, F.array(((10 - _luhn_sum(b, F.lit(1)) % 10) % 10).cast("int"))))
        valid = (_luhn_sum(numbers, F.lit(0)) % 10 == 0) & (F.size(numbers) >= 13)
        return F.when(valid, _refill(text, DIGITS, F.transform(whole, lambda v: v.cast("string")))).otherwise(text)

    return _let(_numbers(text, DIGITS), swap)


def _ip(text: Column, key: str) -> Column:
    octets = F.transform(F.split(text, "[.]"), lambda x: x.cast("int"))
    return F.when(F.forall(octets, lambda o: o < 256), F.array_join(F.transform(feistel(octets, 256, key, "ip"), lambda v: v.cast("string")), ".")).otherwise(text)


def _phone(text: Column, key: str) -> Column:
    """Country code (the digits before the first blank, hyphen or bracket, at most three) stays."""
    code = F.regexp_extract(text, r"^\+\d{1,3}(?=[ (-])|^\+\d", 0)
    rest = F.substring(text, F.length(code) + 1, F.length(text))
    return F.concat(code, _refill(rest, DIGITS, _permuted(rest, DIGITS, key, "phone")))


def _case_of(text: Column, like: Column) -> Column:
    """``text`` with the case of ``like``, character by character."""
    return F.array_join(F.zip_with(_chars(text), _chars(like), lambda c, old: F.when(old != F.lower(old), F.upper(c)).otherwise(c)), "")


def _email(text: Column, key: str) -> Column:
    """The letters and the digits before the @ are permuted, each kind as one word; case and domain stay."""
    old, domain = F.substring_index(text, "@", 1), F.substring_index(text, "@", -1)
    local = F.lower(old)
    letters = _refill(local, LETTERS, _permuted(local, LETTERS, key, "email"))
    digits = _permuted(local, DIGITS, key, "email")
    return F.concat(_case_of(_refill(letters, DIGITS, digits), old), F.lit("@"), domain)


def _secret(text: Column, key: str) -> Column:
    """Hexadecimal digits are permuted in lower case; the same secret in upper case has the same pseudonym in upper case."""
    low = F.lower(text)
    swapped = F.array_join(_permuted(low, HEXADECIMAL, key, "secret"), "")
    return F.when(text == low, swapped).otherwise(F.upper(swapped))


def _date(text: Column, key: str) -> Column:
    """Another day of the two centuries, in the same format; no such day: unchanged."""
    epoch = F.lit("1900-01-01").cast("date")
    low = lambda half, i, radix: _stream(key, "date", i, F.array(half), F.lit(1), radix)[0]

    def step(s: Column, i: Column) -> Column:
        even = F.struct(((s["a"] + low(s["b"], i, HIGH)) % HIGH).cast("int").alias("a"), s["b"].alias("b"))
        odd = F.struct(s["a"].alias("a"), ((s["b"] + low(s["a"], i, LOW)) % LOW).cast("int").alias("b"))
        return F.when(i % 2 == 0, even).otherwise(odd)

    def swap(day: Column) -> Column:
        start = F.struct(F.floor(day / LOW).cast("int").alias("a"), (day % LOW).alias("b"))
        other = F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, step, lambda s: s["a"] * LOW + s["b"])
        return F.when(day < HIGH * LOW, F.date_format(F.date_add(epoch, other), "yyyy-MM-dd"))

    return F.coalesce(_let(F.datediff(F.try_to_date(text), epoch), swap), text)


@cache
def _random_key(application: str) -> str:
    return secrets.token_hex(32)


def session_key(spark: SparkSession) -> str:
    """The session's key; without one a random key of this application, so that its outputs stay linked."""
    return spark.conf.get("spark.latticework.pseudonym.key", None) or _random_key(spark.sparkContext.applicationId)


def pseudonym(match: Column, key: str) -> Column:
    """The pseudonym of one matched value."""
    whole = lambda kind: match.rlike(f"^(?:{PATTERNS[kind]})$")
    return (
        F.when(whole("email"), _email(match, key))
        .when(whole("secret"), _secret(match, key))
        .when(whole("date"), _date(match, key))
        .when(whole("ip"), _ip(match, key))
        .when(whole("phone"), _phone(match, key))
        .otherwise(_card(match, key))
    )


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """``docs`` with every personal value of ``text`` replaced by its pseudonym."""
    own = F.col(f"`{text}`")
    found = F.regexp_extract_all(own, F.lit(ANY), F.lit(0))
    between = F.split(own, ANY, -1)
    swapped = F.transform(found, lambda m: pseudonym(m, key))
    rebuilt = F.array_join(F.zip_with(between, swapped, lambda t, m: F.concat(t, F.coalesce(m, F.lit("")))), "")
    return docs.withColumn(text, F.when(own.rlike("[0-9@]"), rebuilt).otherwise(own))


def report(docs: DataFrame, key: str) -> DataFrame:
    """(doc_id, text, n_found): the texts with pseudonyms, and how many values matched."""
    count = F.coalesce(F.size(F.regexp_extract_all("text", F.lit(ANY), F.lit(0))), F.lit(0))
    return pseudonymise(docs.select(F.col("doc_id").cast("long"), "text", F.when(F.col("text").rlike("[0-9@]"), count).otherwise(0).alias("n_found")), key)
