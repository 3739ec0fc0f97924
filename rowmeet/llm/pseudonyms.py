"""Format-preserving pseudonyms for personal data, by keyed Feistel permutations.

One pattern finds card numbers, phone numbers, social security numbers, IPv4 addresses, dates and
e-mail addresses; a text is split at the findings, each finding that passes its validation is replaced by
a keyed permutation of itself within its format, and the text is joined again:

* cards (13 to 19 digits, plain or in groups, Luhn-valid): all digits but the last are permuted, the
  last is the new check digit; separators stay, and the number is linked whatever its grouping;
* phones (+c (aaa) nnn-nnnn): digits after the country code are permuted;
* social security numbers (area 001 to 899 but 666, group 01 to 99, serial 0001 to 9999): permuted over just these numbers,
  a 88,902 x 9,999 grid of area and group by serial, so a pseudonym is a valid number again;
* dates (yyyy-mm-dd, yyyy/mm/dd, dd.mm.yyyy; real days only): permuted within their century, whose days are
  an a x b grid, so the result is a real day and no cycle-walking is needed;
* IPv4 addresses (four numbers up to 255): permuted over 2^32;
* e-mail addresses: letters and digits before the @ are permuted within their classes.

The rounds' function is SHA-256 of key, kind, round and the other half. Equal values get equal
pseudonyms in all documents; different values of one format get different ones. What fails its
validation stays as it is, as does all other text.

Scale: one map over the texts, no shuffle, nothing on the driver. The key is a parameter.

Defined results: a null text stays null and counts nothing; an empty text stays empty; very long texts are rewritten whole;
other columns stay as they are, but for columns with a count's name (n_email, ...), which the counts replace;
repeated rows give repeated results. Native: DataFrame and SQL functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rowmeet.llm.common import apart

#: Fixed patterns, the more specific first.
EMAIL = r"[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+"
PHONE = r"\+\d{1,3} ?\(\d{3}\) ?\d{3}-\d{4}(?!\d)"
IPV4 = r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\d|\.\d)"
DATE = r"(?<![\d.\-/])(?:\d{4}-\d{2}-\d{2}|\d{4}/\d{2}/\d{2}|\d{2}\.\d{2}\.\d{4})(?!\d|[.\-/]\d)"
SSN = r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])"
CARD = r"(?<!\d)(?:\d{13,19}|\d{4}(?:[ -]\d{4}){2,3}(?:[ -]\d{1,4})?|\d{4}[ -]\d{6}[ -]\d{5})(?!\d)"
ANY = "|".join([EMAIL, PHONE, IPV4, DATE, SSN, CARD])

ROUNDS = 6
#: Days of a century as a grid: 36,524 = 92 x 397 and 36,525 = 75 x 487.
GRID = {36524: (92, 397), 36525: (75, 487)}


def _shift(half: Column, noise: Column) -> Column:
    """Every digit and letter of half moves within its class by a byte of noise (64 hex digits)."""

    def move(c: Column, i: Column) -> Column:
        k = F.conv(F.substring(noise, 2 * (i % 32) + 1, F.lit(2)), 16, 10).cast("int")
        code = F.ascii(c)
        turned = (
            F.when((c >= "0") & (c <= "9"), (code - 48 + k) % 10 + 48)
            .when((c >= "a") & (c <= "z"), (code - 97 + k) % 26 + 97)
            .when((c >= "A") & (c <= "Z"), (code - 65 + k) % 26 + 65))
        return F.when(turned.isNotNull(), F.char(turned)).otherwise(c)

    return F.array_join(F.transform(F.split(half, ""), move), "")


def _noise(key: str, kind: str, r: Column, other: Column) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), r.cast("string"), other), 256)


def permuted_string(value: Column, key: str, kind: str) -> Column:
    """A class-preserving Feistel network over the characters of value: digits stay digits, letters letters."""
    cut = F.floor(F.length(value) / 2).cast("int")
    start = F.struct(F.substring(value, F.lit(1), cut).alias("l"), F.substring(value, cut + 1, F.length(value)).alias("r"))
    end = F.aggregate(
        F.sequence(F.lit(1), F.lit(ROUNDS)), start,
        lambda s, i: F.struct(s["r"].alias("l"), _shift(s["l"], _noise(key, kind, i, s["r"])).alias("r")),
        lambda s: F.concat(s["l"], s["r"]))
    return F.when(F.length(value) < 2, _shift(value, _noise(key, kind, F.lit(0), F.lit("")))).otherwise(end)


def permuted_grid(value: Column, a: Column, b: Column, key: str, kind: str) -> Column:
    """A Feistel network on [0, a * b): row and column are shifted in turn by a hash of the other."""
    start = F.struct(F.floor(value / b).cast("bigint").alias("l"), (value % b).cast("bigint").alias("r"))

    def number(i: Column, other: Column) -> Column:
        return F.conv(F.substring(_noise(key, kind, i, other.cast("string")), 1, 12), 16, 10).cast("bigint")

    def turn(s: Column, i: Column) -> Column:
        row = (s["l"] + number(i, s["r"])) % a
        return F.when(i % 2 == 1, F.struct(row.alias("l"), s["r"].alias("r"))).otherwise(
            F.struct(s["l"].alias("l"), ((s["r"] + number(i, s["l"])) % b).alias("r")))

    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), start, turn, lambda s: s["l"] * b + s["r"])


def luhn_sum(digits: Column, doubled_last: bool) -> Column:
    """The Luhn sum; the last digit is doubled (payload) or not (whole number)."""
    odd = 1 if doubled_last else 0

    def part(c: Column, i: Column) -> Column:
        d = c.cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return F.when(i % 2 == 1 - odd, twice).otherwise(d)

    return F.aggregate(F.transform(F.split(F.reverse(digits), ""), part), F.lit(0), lambda s, x: s + x)


def in_format(digits: Column, shape: Column) -> Column:
    """digits laid into the digit places of shape, in order."""
    start = F.struct(F.lit("").alias("done"), F.lit(1).alias("at"))
    return F.aggregate(
        F.split(shape, ""), start,
        lambda s, c: F.when((c >= "0") & (c <= "9"), F.struct(F.concat(s["done"], F.substring(digits, s["at"], F.lit(1))).alias("done"), (s["at"] + 1).alias("at")))
        .otherwise(F.struct(F.concat(s["done"], c).alias("done"), s["at"].alias("at"))),
        lambda s: s["done"])


def kind_of(value: Column) -> Column:
    """Which format a finding has and is valid in: email, phone, ip, date, ssn, card; null where it fails its validation."""
    digits = F.regexp_replace(value, r"\D", "")
    octets = F.split(value, r"\.")
    return (
        F.when(value.contains("@"), F.lit("email"))
        .when(value.startswith("+"), F.lit("phone"))
        .when(value.rlike(r"^\d{1,3}(\.\d{1,3}){3}$"), F.when(F.forall(octets, lambda x: x.cast("int") <= 255), F.lit("ip")))
        .when(value.rlike(r"^(\d{4}[-/]\d{2}[-/]\d{2}|\d{2}\.\d{2}\.\d{4})$"), F.when(day_of(value).isNotNull(), F.lit("date")))
        .when(value.rlike(r"^\d{3}-\d{2}-\d{4}$"), F.when(~value.rlike(r"^(000|666|9)|-00-|-0000$"), F.lit("ssn")))
        .when(F.length(digits).between(13, 19), F.when(luhn_sum(digits, False) % 10 == 0, F.lit("card"))))


def day_of(value: Column) -> Column:
    """The day that a date names, or null; years from 1000."""
    year = F.when(value.substr(3, 1) == ".", value.substr(7, 4)).otherwise(value.substr(1, 4))
    month = F.when(value.substr(3, 1) == ".", value.substr(4, 2)).otherwise(value.substr(6, 2))
    day = F.when(value.substr(3, 1) == ".", value.substr(1, 2)).otherwise(value.substr(9, 2))
    iso = F.concat_ws("-", year, month, day)
    return F.when(year >= "1000", F.try_to_date(iso, "yyyy-MM-dd"))


def _date(value: Column, key: str) -> Column:
    day = day_of(value)
    century = F.floor(F.year(day) / 100) * 100
    first = F.make_date(century.cast("int"), F.lit(1), F.lit(1))
    days = F.datediff(F.make_date((century + 100).cast("int"), F.lit(1), F.lit(1)), first)
    a = F.when(days == 36524, GRID[36524][0]).otherwise(GRID[36525][0])
    b = F.when(days == 36524, GRID[36524][1]).otherwise(GRID[36525][1])
    new = F.date_add(first, permuted_grid(F.datediff(day, first).cast("bigint"), a, b, key, "date").cast("int"))
    dashed = F.date_format(new, "yyyy-MM-dd")
    return F.when(value.substr(5, 1) == "-", dashed).when(value.substr(5, 1) == "/", F.date_format(new, "yyyy/MM/dd")).otherwise(F.date_format(new, "dd.MM.yyyy"))


def _ip(value: Column, key: str) -> Column:
    whole = F.aggregate(F.split(value, r"\."), F.lit(0).cast("bigint"), lambda s, x: s * 256 + x.cast("bigint"))
    side = F.lit(1 << 16).cast("bigint")
    new = permuted_grid(whole, side, side, key, "ip")
    return F.concat_ws(".", *[(F.floor(new / (1 << s)) % 256).cast("string") for s in (24, 16, 8, 0)])


def _card(value: Column, key: str) -> Column:
    digits = F.regexp_replace(value, r"\D", "")
    payload = permuted_string(F.substring(digits, F.lit(1), F.length(digits) - 1), key, "card")
    whole = F.aggregate(F.array(payload), F.lit(""), lambda _, p: F.concat(p, ((10 - luhn_sum(p, True) % 10) % 10).cast("string")))
    return in_format(whole, value)


def _phone(value: Column, key: str) -> Column:
    head = F.regexp_extract(value, r"^\+\d+", 0)
    rest = F.substring(value, F.length(head) + 1, F.length(value))
    return F.concat(head, in_format(permuted_string(F.regexp_replace(rest, r"\D", ""), key, "phone"), rest))


def _email(value: Column, key: str) -> Column:
    at = F.locate("@", value)
    return F.concat(permuted_string(F.substring(value, F.lit(1), at - 1), key, "email"), F.substring(value, at, F.length(value)))


def _ssn(value: Column, key: str) -> Column:
    area, group, serial = (F.substring(value, at, n).cast("bigint") for at, n in ((1, 3), (5, 2), (8, 4)))
    place = area - F.when(area > 666, 2).otherwise(1)  # 898 areas
    new = permuted_grid((place * 99 + group - 1) * 9999 + serial - 1, F.lit(898 * 99), F.lit(9999), key, "ssn")

    def written(new: Column) -> Column:
        high = F.floor(new / 9999).cast("bigint")
        at = F.floor(high / 99).cast("bigint")
        return F.concat_ws("-", *[F.lpad(x.cast("string"), n, "0") for x, n in ((at + F.when(at > 664, 2).otherwise(1), 3), (high % 99 + 1, 2), (new % 9999 + 1, 4))])

    return F.aggregate(F.array(new), F.lit(""), lambda _, n: written(n))


def pseudonym(value: Column, key: str) -> Column:
    """A finding's pseudonym; the finding itself where it fails its validation."""
    kind = kind_of(value)
    ssn = _ssn(value, key)
    return (
        F.when(kind == "email", _email(value, key)).when(kind == "phone", _phone(value, key)).when(kind == "ip", _ip(value, key))
        .when(kind == "date", _date(value, key)).when(kind == "ssn", ssn).when(kind == "card", _card(value, key)).otherwise(value))


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """docs with its text column rewritten, and n_email, n_phone, n_ip, n_date, n_ssn and n_card: what was replaced."""
    kinds = ("email", "phone", "ip", "date", "ssn", "card")
    rows, names = apart(docs)
    own = F.col(names[text])
    seen = rows.withColumn("_found", F.regexp_extract_all(own, F.lit(ANY), 0))
    seen = seen.withColumn("_kinds", F.transform("_found", kind_of))
    new = F.transform("_found", lambda v: pseudonym(v, key))
    parts = F.zip_with(F.split(own, ANY, -1), new, lambda p, n: F.concat(p, F.coalesce(n, F.lit(""))))
    said = F.when(F.size("_found") > 0, F.array_join(parts, "")).otherwise(own)

    def counted(want: str) -> Column:
        return F.greatest(F.size(F.filter("_kinds", lambda k: k == want)), F.lit(0)).cast("long").alias(f"n_{want}")

    kept = {c: at for c, at in names.items() if c not in {f"n_{k}" for k in kinds}}
    return seen.select(*[(said if c == text else F.col(at)).alias(c) for c, at in kept.items()], *[counted(k) for k in kinds])


KEY = "rowmeet-demonstration-key"


def op5_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymise(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), KEY)
