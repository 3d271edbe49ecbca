"""Personal data replaced by format-preserving pseudonyms, with DataFrame functions only.

Validated numbers and dates are permuted by a keyed Feistel network inside their own format: a card number keeps its first
digit, grouping and a right check digit; a phone number its country code and punctuation; social security numbers, IPv4
addresses and dates stay valid ones. Local parts of mail addresses are permuted letter by letter and digit by digit. The
permutation depends on the value and the key alone, so equal values stay linked across documents, and no table is kept.

Defined cases: null text stays null with counts 0; ids may repeat or be null; rows are independent; an empty table gives an
empty result; extra columns are kept whatever their names. Numbers that fail validation stay as they are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import numbered, restored, table
from .spans import pieces

ROUNDS = 8
# The formats, tried in this order at each place.
FORMATS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+",
    "date": r"(?<![0-9./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9/-])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "ip": r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?!\.?[0-9])",
    "phone": r"(?<![0-9+])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{3}\)|[0-9]{3})[ .-]?[0-9]{3}[ .-][0-9]{4}(?![0-9])",
    "card": r"(?<![0-9])[0-9](?:[ -]?[0-9]){12,18}(?![0-9])",
}
ANY = "|".join(f"(?:{p})" for p in FORMATS.values())
#: A text without a match for this holds none of the formats, and is not searched: four digits with little between them, or a mail sign.
HINT = r"@|[0-9](?:[^0-9A-Za-z]{0,3}[0-9]){3}"
#: Days from 1850-01-01 on that dates are permuted among: 330 * 330.
DAY_ZERO, DAY_SIDE = "1850-01-01", 330


def let(x: Column, use) -> Column:
    """use(x) with x computed once: inside a higher-order function an expression is computed anew wherever it stands."""
    return F.element_at(F.transform(F.array(x), use), 1)


def digest(key: str, tag: Column | str, *parts: Column) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(tag) if isinstance(tag, str) else tag, *(p.cast("string") for p in parts)), 256)


def hashed(key: str, tag: str, r: Column, x: Column) -> Column:
    return F.conv(F.substring(digest(key, tag, r, x), 1, 12), 16, 10).cast("long")


def permuted_number(x: Column, a: int, b: int, key: str, tag: str) -> Column:
    """A keyed permutation of 0 .. a * b - 1: each round adds a hash of one part to the other."""
    start = F.struct(F.floor(x / b).cast("long").alias("l"), (x % b).cast("long").alias("r"))

    def step(acc: Column, r: Column) -> Column:
        even = r % 2 == 0
        left = F.when(even, (acc["l"] + hashed(key, tag, r, acc["r"])) % a).otherwise(acc["l"])
        right = F.when(even, acc["r"]).otherwise((acc["r"] + hashed(key, tag, r, acc["l"])) % b)
        return F.struct(left.alias("l"), right.alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, step, lambda done: done["l"] * b + done["r"])


def shifted(s: Column, stream: Column) -> Column:
    """Each digit and letter of s moved within its own class by the stream (64 hex digits, used again beyond 16 characters)."""

    def move(c: Column, i: Column, stream: Column) -> Column:
        k = F.conv(F.substring(stream, (i % 16) * 4 + 1, F.lit(4)), 16, 10).cast("int")
        code = F.ascii(c)
        turn = lambda first, n: F.char(F.lit(first) + (code - first + k) % n)
        return F.when(c.rlike("^[0-9]$"), turn(48, 10)).when(c.rlike("^[a-z]$"), turn(97, 26)).when(c.rlike("^[A-Z]$"), turn(65, 26)).otherwise(c)

    chars = lambda x: F.array_join(F.transform(F.sequence(F.lit(1), F.length(s)), lambda i: move(F.substring(s, i, F.lit(1)), i - 1, x)), "")
    return F.when(F.length(s) > 0, let(stream, chars)).otherwise(s)


def permuted_text(s: Column, key: str, tag: str) -> Column:
    """A keyed permutation of the strings with the same class (digit, lower, upper, other) at each place."""
    half = F.floor(F.length(s) / 2).cast("int")
    start = F.struct(F.substring(s, F.lit(1), half).alias("l"), F.substring(s, half + 1, F.length(s)).alias("r"))

    def step(acc: Column, r: Column) -> Column:
        even = r % 2 == 0
        return F.struct(F.when(even, shifted(acc["l"], digest(key, tag, r, acc["r"]))).otherwise(acc["l"]).alias("l"), F.when(even, acc["r"]).otherwise(shifted(acc["r"], digest(key, tag, r, acc["l"]))).alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, step, lambda done: F.concat(done["l"], done["r"]))


def digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def luhn_sum(number: Column) -> Column:
    """The check sum of a digit string; a valid number's is a multiple of 10."""
    return let(number, luhn_of)


def luhn_of(d: Column) -> Column:
    def add(acc: Column, i: Column) -> Column:
        x = F.substring(d, F.length(d) - i, F.lit(1)).cast("int")
        return acc + F.when(i % 2 == 0, x).otherwise(F.floor(x * 2 / 10).cast("int") + x * 2 % 10)

    return F.aggregate(F.sequence(F.lit(0), F.length(d) - 1), F.lit(0), add)


def refilled(shape: Column, new_digits: Column) -> Column:
    """The digits of `shape` replaced in order by the new ones."""
    return let(new_digits, lambda d: refilled_by(shape, d))


def refilled_by(shape: Column, d: Column) -> Column:
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))

    def step(acc: Column, i: Column) -> Column:
        c = F.substring(shape, i, F.lit(1))
        is_digit = c.rlike("^[0-9]$")
        return F.struct(F.concat(acc["out"], F.when(is_digit, F.substring(d, acc["at"], F.lit(1))).otherwise(c)).alias("out"), (acc["at"] + is_digit.cast("int")).alias("at"))

    return F.aggregate(F.sequence(F.lit(1), F.length(shape)), start, step)["out"]


def full(pattern: str) -> str:
    return f"^(?:{pattern})$"


def judged(m: Column) -> Column:
    """The kind of a match whose value is valid, else null."""
    d = digits(m)
    octets = F.transform(F.split(m, r"\."), lambda x: x.cast("int"))
    day = day_of(m)
    ssn = F.split(m, "-")
    area, group, serial = (F.try_element_at(ssn, F.lit(i)).cast("int") for i in (1, 2, 3))
    return (
        F.when(m.contains("@"), "email")
        .when(m.rlike(full(FORMATS["date"])), F.when((day >= 0) & (day < DAY_SIDE**2), "date"))
        .when(m.rlike(full(FORMATS["ssn"])), F.when((area > 0) & (area < 900) & (area != 666) & (group > 0) & (serial > 0), "ssn"))
        .when(m.rlike(full(FORMATS["ip"])), F.when(F.forall(octets, lambda x: x < 256), "ip"))
        .when(m.rlike(full(FORMATS["phone"])), "phone")
        .when((luhn_sum(d) % 10 == 0) & (d.cast("decimal(38,0)") > 0), "card")
    )


def day_of(m: Column) -> Column:
    d = digits(m)
    iso = F.when(m.contains("-"), m).otherwise(F.concat_ws("-", F.substring(d, 5, 4), F.substring(d, 3, 2), F.substring(d, 1, 2)))
    return F.datediff(F.try_to_date(iso, "yyyy-MM-dd"), F.lit(DAY_ZERO).cast("date"))


def pseudonym(m: Column, kind: Column, key: str) -> Column:
    d = digits(m)
    local = F.substring_index(m, "@", 1)
    written = lambda x: F.when(m.contains("-"), F.date_format(x, "yyyy-MM-dd")).when(m.contains("/"), F.date_format(x, "dd/MM/yyyy")).otherwise(F.date_format(x, "dd.MM.yyyy"))
    dated = let(F.date_add(F.lit(DAY_ZERO).cast("date"), permuted_number(day_of(m).cast("long"), DAY_SIDE, DAY_SIDE, key, "date").cast("int")), written)
    area = F.substring(d, 1, 3).cast("long")
    social = ((area - 1 - (area > 666).cast("int")) * 99 + F.substring(d, 4, 2).cast("long") - 1) * 9999 + F.substring(d, 6, 4).cast("long") - 1

    def social_text(s: Column) -> Column:
        head = F.floor(s / 9999)
        new_area = F.floor(head / 99) + 1
        return F.format_string("%03d-%02d-%04d", new_area + (new_area >= 666).cast("int"), head % 99 + 1, s % 9999 + 1)

    ssn = let(permuted_number(social, 898 * 99, 9999, key, "ssn"), social_text)
    octet = lambda i: F.element_at(F.split(m, r"\."), i).cast("long")
    ip = permuted_number((octet(1) * 256 + octet(2)) * 65536 + octet(3) * 256 + octet(4), 65536, 65536, key, "ip")
    address = let(ip, lambda x: F.concat_ws(".", *(F.floor(x / 256**k) % 256 for k in (3, 2, 1, 0))))
    tail = F.substring(d, F.length(d) - 9, F.lit(10))
    phone = refilled(m, F.concat(F.substring(d, F.lit(1), F.length(d) - 10), permuted_text(tail, key, "phone")))
    body = F.concat(F.substring(d, 1, 1), permuted_text(F.substring(d, F.lit(2), F.length(d) - 2), key, "card"))
    checked = lambda b: F.concat(b, ((10 - luhn_sum(F.concat(b, F.lit("0"))) % 10) % 10).cast("string"))
    card = refilled(m, let(body, checked))
    return (
        F.when(kind == "email", F.concat(permuted_text(local, key, "email"), F.lit("@"), F.substring_index(m, "@", -1)))
        .when(kind == "date", dated).when(kind == "ssn", ssn).when(kind == "ip", address).when(kind == "phone", phone).when(kind == "card", card)
        .otherwise(m)
    )


def pseudonymised(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """Every row with its text's personal data replaced, and pii_values: array<struct<kind, pseudonym>> in order of place."""
    flat, at, names = numbered(docs)
    t = at[text]
    gaps, matches = pieces(F.col(t), ANY)
    out = flat.withColumn("m", F.when(F.col(t).rlike(HINT), matches))
    out = out.withColumn("j", F.when(F.size("m") > 0, F.transform("m", lambda m: F.struct(m.alias("m"), judged(m).alias("kind")))))
    out = out.withColumn("p", F.when(F.size("m") > 0, F.transform("j", lambda x: F.struct(x["kind"].alias("kind"), pseudonym(x["m"], x["kind"], key).alias("value")))))
    merged = F.array_join(F.flatten(F.zip_with(gaps, F.transform("p", lambda x: x["value"]), lambda g, v: F.array(g, F.coalesce(v, F.lit(""))))), "")
    out = out.withColumn(t, F.when(F.size("m") > 0, merged).otherwise(F.col(t)))
    found = F.coalesce(F.filter("p", lambda x: x["kind"].isNotNull()), F.array().cast("array<struct<kind:string,value:string>>"))
    return restored(out, names, [found.alias("pii_values")])


def query(spark: SparkSession, sf_dir: str, key: str = "keytide") -> DataFrame:
    out = pseudonymised(table(spark, sf_dir, "documents").select("doc_id", "text"), key)
    count = lambda kind: F.size(F.filter("pii_values", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return out.select("doc_id", "text", *map(count, FORMATS))
