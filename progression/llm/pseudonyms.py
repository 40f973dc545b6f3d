"""Format-preserving pseudonyms for validated numbers and dates (DataFrame functions only).

Every value found and validated is permuted by a keyed Feistel network within
the set of values of its format, so the same value gets the same pseudonym in
every document, two values never get the same, and text around it stays as it
is. Cards keep their first digit and stay Luhn-valid, dates stay dates of the
covered range, social security numbers stay in the issued ranges, addresses
stay addresses. Email names are permuted letter by letter within letters and
digit by digit within digits.

The key is the caller's to choose and to keep. Only hashes of it, one for each
kind, enter the plan, but they are all that the permutations hang on: whoever
may read plans can undo them, so redact plans where that matters.

Defined cases: a null text stays null; an empty one stays empty; numbers that
fail their validation are left alone; repeated rows are treated one by one; an
empty table gives an empty result; other columns pass through unchanged, but
those named like the counts are replaced; patterns give nothing back once they
have matched, so a text of any length takes time in proportion to it, and so
does one very long address.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.llm.shared import let, table, unused

#: Setting of the session that holds the key of the registered query, and what that takes where there is none: fit for tests only.
KEY_SETTING = "spark.progression.pseudonym.key"
TRIAL_KEY = "for trials only"
ROUNDS = 10
#: Formats by kind; a kind's pattern must match the whole value.
_CARD = r"[0-9]{13,19}|[0-9]{4}-[0-9]{4}-[0-9]{4}-[0-9]{4}|[0-9]{4} [0-9]{4} [0-9]{4} [0-9]{4}|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5}"
_PHONE = r"(?:\+?1[ .-]?)?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}"
_DATE = r"(?:19|20|21)[0-9]{2}-[01][0-9]-[0-3][0-9]|(?:19|20|21)[0-9]{2}/[01][0-9]/[0-3][0-9]|[0-3][0-9]\.[01][0-9]\.(?:19|20|21)[0-9]{2}|[01][0-9]/[0-3][0-9]/(?:19|20|21)[0-9]{2}"
_SSN = r"(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}"
_IPV4 = r"[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}"
_EMAIL = r"[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
PATTERNS = {"date": _DATE, "ssn": _SSN, "phone": _PHONE, "card": _CARD, "ipv4": _IPV4, "email": _EMAIL}
KINDS = tuple(PATTERNS)
ANY = rf"(?<![A-Za-z0-9_%+])(?<![0-9][.-])(?:(?<![.-]){_EMAIL}|(?:{'|'.join(PATTERNS[k] for k in KINDS[:-1])})(?![A-Za-z0-9_@])(?![.-][0-9]))"
_DATE_FORMS = ("yyyy-MM-dd", "yyyy/MM/dd", "dd.MM.yyyy", "MM/dd/yyyy")
#: Shapes of the date formats, in their order.
_DATE_SHAPES = ("^[0-9]{4}-", "^[0-9]{4}/", r"^[0-9]{2}\.", "^[0-9]{2}/")
#: Dates are permuted within all days of the years that the pattern knows, 1900 to 2199: 79 * 1387 from this one.
_DAY_ZERO = "1900-01-01"
_DAYS = (79, 1387)


def subkey(key: str, kind: str) -> str:
    """The key of one kind; an empty key is refused."""
    if not key:
        raise ValueError("a key is needed")
    return hashlib.sha256(f"{kind}|{key}".encode()).hexdigest()


def _hashed(key: str, kind: str, turn: Column, part: Column) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(subkey(key, kind)), turn.cast("string"), part.cast("string")), 256)


def feistel(value: Column, low: Column, high: Column, key: str, kind: str, back: bool = False) -> Column:
    """Permute integers below ``low * high``; ``back`` undoes it.

    The value is a pair (a, b) with a below ``high``, b below ``low``. Odd
    turns add a hash of b to a, even ones a hash of a to b.
    """
    turns = range(ROUNDS - 1, -1, -1) if back else range(ROUNDS)
    sign = -1 if back else 1

    def turn(acc: Column, r: Column) -> Column:
        odd = r % 2 == 1
        seed = _hashed(key, kind, r, F.when(odd, acc["b"]).otherwise(acc["a"]))
        add = F.conv(F.substring(seed, 1, 14), 16, 10).cast("long")
        return F.struct(
            F.when(odd, F.pmod(acc["a"] + sign * (add % high), high)).otherwise(acc["a"]).alias("a"),
            F.when(odd, acc["b"]).otherwise(F.pmod(acc["b"] + sign * (add % low), low)).alias("b"),
        )

    pair = F.struct((value - F.pmod(value, low)).alias("x"), F.pmod(value, low).alias("b"))
    return let(
        pair,
        lambda p: let(
            F.aggregate(F.array(*[F.lit(r) for r in turns]), F.struct(_div(p["x"], low).alias("a"), p["b"].alias("b")), turn),
            lambda q: q["a"] * low + q["b"],
        ),
    )


def _div(x: Column, y: Column) -> Column:
    """Whole-number quotient of longs."""
    return F.call_function("div", x, y)


def digits_of(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def refill(form: Column, digits: Column) -> Column:
    """``form`` with its digits replaced, in order, by ``digits``."""
    return F.aggregate(
        F.split(form, ""),
        F.struct(F.lit("").alias("out"), F.lit(0).alias("i")),
        lambda acc, c: F.when(c.rlike("^[0-9]$"), F.struct(F.concat(acc["out"], F.substring(digits, acc["i"] + 1, F.lit(1))).alias("out"), (acc["i"] + 1).alias("i"))).otherwise(
            F.struct(F.concat(acc["out"], c).alias("out"), acc["i"].alias("i"))
        ),
    )["out"]


def luhn(digits: Column) -> Column:
    """The Luhn sum modulo 10 of a digit string."""
    doubled = F.transform(F.reverse(F.split(digits, "")), lambda c, i: let(c.cast("int") * (1 + i % 2), lambda v: v - F.when(v > 9, 9).otherwise(0)))
    return F.aggregate(doubled, F.lit(0), lambda a, b: a + b) % 10


def _power(n: Column) -> Column:
    return F.rpad(F.lit("1"), n + 1, F.lit("0")).cast("long")


def _numeric(digits: Column, key: str, kind: str, back: bool) -> Column:
    """Permute a digit string (of at most 18) within its length."""
    return let(
        F.length(digits),
        lambda n: let(
            F.struct(_power(F.floor(n / 2).cast("int")).alias("low"), _power(n - F.floor(n / 2).cast("int")).alias("high")),
            lambda m: F.lpad(feistel(digits.cast("long"), m["low"], m["high"], key, kind, back).cast("string"), n, F.lit("0")),
        ),
    )


def _card(value: Column, key: str, back: bool) -> Column:
    def body(d: Column) -> Column:
        inner = F.substring(d, F.lit(2), F.length(d) - 2)
        return let(F.concat(F.substring(d, 1, 1), _numeric(inner, key, "card", back)), lambda b: F.concat(b, ((10 - luhn(F.concat(b, F.lit("0")))) % 10).cast("string")))

    return let(digits_of(value), lambda d: F.when(luhn(d) == 0, refill(value, body(d))).otherwise(value))


def _phone(value: Column, key: str, back: bool) -> Column:
    return let(digits_of(value), lambda d: refill(value, F.concat(F.substring(d, F.lit(1), F.length(d) - 10), _numeric(F.substring(d, F.length(d) - 9, F.lit(10)), key, "phone", back))))


def _ssn(value: Column, key: str, back: bool) -> Column:
    part = lambda at, n: F.substring(value, at, n).cast("long")
    area = part(1, 3) - F.when(part(1, 3) > 666, 2).otherwise(1)
    code = (area * 99 + part(5, 2) - 1) * 9999 + part(8, 4) - 1

    def write(v: Column) -> Column:
        first = _div(v, F.lit(99 * 9999))
        pad = lambda x, n: F.lpad(x.cast("string"), n, "0")
        return F.concat_ws("-", pad(first + F.when(first >= 665, 2).otherwise(1), 3), pad(_div(v, F.lit(9999)) % 99 + 1, 2), pad(v % 9999 + 1, 4))

    return let(feistel(code, F.lit(9999).cast("long"), F.lit(898 * 99).cast("long"), key, "ssn", back), write)


def _ipv4(value: Column, key: str, back: bool) -> Column:
    def permute(o: Column) -> Column:
        whole = F.aggregate(o, F.lit(0).cast("long"), lambda a, x: a * 256 + x)
        low = F.lit(65536).cast("long")
        octets = let(feistel(whole, low, low, key, "ipv4", back), lambda v: F.array_join(F.array(*[(F.shiftright(v, s).bitwiseAND(F.lit(255).cast("long"))).cast("string") for s in (24, 16, 8, 0)]), "."))
        return F.when(F.forall(o, lambda x: x <= 255), octets).otherwise(value)

    return let(F.transform(F.split(value, r"\."), lambda x: x.cast("long")), permute)


def _date(value: Column, key: str, back: bool) -> Column:
    out = value
    for form, shape in zip(_DATE_FORMS, _DATE_SHAPES, strict=True):
        day = F.try_to_timestamp(value, F.lit(form)).cast("date")
        number = F.datediff(day, F.lit(_DAY_ZERO).cast("date")).cast("long")
        new = let(feistel(number, *(F.lit(x).cast("long") for x in _DAYS), key, "date", back).cast("int"), lambda n: F.date_add(F.lit(_DAY_ZERO).cast("date"), n))
        out = F.when(value.rlike(shape), F.when(day.isNull() | (F.date_format(day, form) != value), value).otherwise(F.date_format(new, form))).otherwise(out)
    return out


def _email(value: Column, key: str, back: bool) -> Column:
    def shifted(c: Column, by: Column) -> Column:
        at = F.ascii(c)
        turn = lambda base, size: F.char(F.pmod(at - base + by, F.lit(size)) + base)
        return F.when(c.rlike("^[a-z]$"), turn(97, 26)).when(c.rlike("^[A-Z]$"), turn(65, 26)).when(c.rlike("^[0-9]$"), turn(48, 10)).otherwise(c)

    sign = -1 if back else 1

    def add(target: Column, other: Column, r: Column) -> Column:
        return let(
            F.concat(_hashed(key, "email", r, other), _hashed(key, "email2", r, other)),
            lambda h: F.array_join(F.transform(F.split(target, ""), lambda c, i: shifted(c, sign * F.conv(F.substring(h, i % 60 * 2 + 1, F.lit(3)), 16, 10).cast("int"))), ""),
        )

    def turn(acc: Column, r: Column) -> Column:
        odd = r % 2 == 1
        return F.struct(F.when(odd, add(acc["a"], acc["b"], r)).otherwise(acc["a"]).alias("a"), F.when(odd, acc["b"]).otherwise(add(acc["b"], acc["a"], r)).alias("b"))

    turns = range(ROUNDS - 1, -1, -1) if back else range(ROUNDS)

    def permute(name: Column) -> Column:
        half = F.floor(F.length(name) / 2).cast("int")
        start = F.struct(F.substring(name, F.lit(1), half).alias("a"), F.substring(name, half + 1, F.length(name)).alias("b"))
        return let(F.aggregate(F.array(*[F.lit(r) for r in turns]), start, turn), lambda p: F.concat(p["a"], p["b"], F.substring(value, F.length(name) + 1, F.length(value))))

    return let(F.substring_index(value, "@", 1), permute)


_PERMUTE = {"date": _date, "ssn": _ssn, "phone": _phone, "card": _card, "ipv4": _ipv4, "email": _email}


def pseudonym(value: Column, key: str, back: bool = False) -> Column:
    """``struct<kind, value>``: the pseudonym of a matched value; kind is null where validation fails."""
    def kinded(kind: str) -> Column:
        new = _PERMUTE[kind](value, key, back)
        valid = {
            "card": lambda: luhn(digits_of(value)) == 0,
            "ipv4": lambda: F.forall(F.split(value, r"\."), lambda x: x.cast("int") <= 255),
            "date": lambda: F.coalesce(*[F.when(value.rlike(s), F.date_format(F.try_to_timestamp(value, F.lit(f)), f) == value) for f, s in zip(_DATE_FORMS, _DATE_SHAPES, strict=True)]),
        }.get(kind, lambda: F.lit(True))()
        return F.struct(F.when(valid, F.lit(kind)).alias("kind"), new.alias("value"))

    out = F.when(value.rlike(f"^(?:{PATTERNS[KINDS[0]]})$"), kinded(KINDS[0]))
    for kind in KINDS[1:]:
        out = out.when(value.rlike(f"^(?:{PATTERNS[kind]})$"), kinded(kind))
    return out.otherwise(F.struct(F.lit(None).cast("string").alias("kind"), value.alias("value")))


def _count(found: Column, kind: str) -> Column:
    return F.size(F.filter(found, lambda n: n["kind"] == kind)).cast("long").alias(kind)


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """``docs`` with pseudonyms in ``text`` and ``n_<kind>`` counts; one pass, no shuffle."""
    column = F.col(text)
    body = F.coalesce(column, F.lit(""))
    found = let(
        F.struct(F.split(body, ANY, -1).alias("pieces"), F.transform(F.regexp_extract_all(body, F.lit(ANY), F.lit(0)), lambda m: pseudonym(m, key)).alias("new")),
        lambda s: F.struct(
            F.array_join(F.zip_with(s["pieces"], s["new"], lambda p, n: F.concat(p, F.coalesce(n["value"], F.lit("")))), "").alias("text"),
            *[_count(s["new"], k) for k in KINDS],
        ),
    )
    nothing = F.struct(body.alias("text"), *[F.lit(0).cast("long").alias(k) for k in KINDS])
    new = unused("_new", docs)
    out = docs.withColumn(new, F.when(body.rlike(ANY), found).otherwise(nothing))
    return out.withColumns({text: F.when(column.isNotNull(), F.col(new)["text"])} | {f"n_{k}": F.col(new)[k] for k in KINDS}).drop(new)


def op6_feistel_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents with their numbers and dates replaced, under the session's key."""
    return pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), spark.conf.get(KEY_SETTING, TRIAL_KEY))


QUERIES = {"op6_feistel_pseudonyms": op6_feistel_pseudonyms}
ORACLES: dict = {}
