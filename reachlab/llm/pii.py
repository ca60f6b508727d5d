"""Personal data: found, validated, and replaced by keyed pseudonyms of the same format.

A Feistel network permutes a value within its own format under a key, so every value has exactly one pseudonym, two
values never share one, and equal values stay linked across documents. Card numbers keep a right check digit, account
numbers their check sum, dates stay real dates, addresses and numbers stay in range; what does not validate is left
alone. All of it is DataFrame expressions; texts without a digit, an @ or the name of a secret are passed through unread
by the expensive ones. The key is a one-row relation that a scalar subquery reads, so no plan and no event log shows it.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ROUNDS = 8

#: A match starts where a token starts; for all but secrets a digit or @ follows before anything but letters and a few
#: signs. All but a few positions of a text fail here, before the patterns proper are tried.
START, GUARD = r"(?<![A-Za-z0-9])", r"(?=[A-Za-z._%+(\-]*+[0-9@])"
EMAIL = r"(?<![._%+\-])[A-Za-z0-9._%+\-]++@[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)*\.[A-Za-z]{2,}"
HEX = r"[0-9a-fA-F]{32,}+(?![A-Za-z0-9])"
SECRET = r"(?=[A-Za-z0-9_\-]{16})(?<=(?:token|secret|api_key|apikey|password|TOKEN|SECRET|API_KEY|PASSWORD) {0,2}[=:] {0,2}\"?)[A-Za-z0-9_\-]{16,}+"
PHONE = r"\+[0-9]{1,3}[ .\-]?\(?[0-9]{2,4}\)?[ .\-]?[0-9]{3,4}[ .\-]?[0-9]{3,4}(?![0-9])|(?<!\+)\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}(?![0-9])"
IBAN = r"[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){2,7}(?: [A-Z0-9]{1,3})?)(?![A-Za-z0-9])"
SSN = r"(?<!-)[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])"
DATE = r"(?<![\-./])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9\-/]|\.[0-9])"
IPV4 = r"(?<!\.)[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?!\.?[0-9])"
CARD = r"(?<!-)(?:[0-9]{13,19}|[0-9]{4}([ \-])[0-9]{4}\1[0-9]{4}\1[0-9]{1,7}|[0-9]{4}([ \-])[0-9]{6}\2[0-9]{5})(?![0-9])"
GUARDED = f"{START}{GUARD}(?:{'|'.join((EMAIL, HEX, IBAN, PHONE, SSN, DATE, IPV4, CARD))})"
ANY = f"{START}(?:{GUARD}(?:{'|'.join((EMAIL, HEX, IBAN, PHONE, SSN, DATE, IPV4, CARD))})|{SECRET})"
#: What a secret follows; texts without any of these are searched for the rest alone.
NAMES = ("token", "secret", "api_key", "apikey", "password", "TOKEN", "SECRET", "API_KEY", "PASSWORD")
KINDS = ("email", "card", "iban", "ssn", "phone", "ip", "date", "secret")
#: Days in a cycle of 400 Gregorian years, and its two factors.
CYCLE, CYCLE_A, CYCLE_B = 146097, 189, 773
#: Valid social-security numbers have an area of 1-899 but 666, a group of 1-99 and a serial of 1-9999.
AREAS, GROUPS, SERIALS = 898, 99, 9999


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with the value computed once: inside a lambda its name stands for the result, not the expression."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _number(key: Column, kind: str, step: Column, value: Column, below: Column) -> Column:
    """The round function: a keyed number from 0 to below-1."""
    digest = F.sha2(F.concat_ws("|", key, F.lit(kind), step.cast("string"), value.cast("string")), 256)
    return F.pmod(F.conv(F.substring(digest, 1, 14), 16, 10).cast("long"), below.cast("long"))


def feistel_pair(key: Column, kind: str, a: Column, b: Column, size_a: int, size_b: int) -> Column:
    """struct(a, b): a keyed permutation of all pairs with 0 <= a < size_a, 0 <= b < size_b."""
    start = F.struct(a.cast("long").alias("a"), b.cast("long").alias("b"))

    def one(s: Column, k: Column) -> Column:
        even = k % 2 == 0
        return F.struct(
            F.when(even, F.pmod(s["a"] + _number(key, kind, k, s["b"], F.lit(size_a)), F.lit(size_a).cast("long"))).otherwise(s["a"]).alias("a"),
            F.when(even, s["b"]).otherwise(F.pmod(s["b"] + _number(key, kind, k, s["a"], F.lit(size_b)), F.lit(size_b).cast("long"))).alias("b"),
        )

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, one)


_DIGITS, _HEX = "0123456789", "0123456789abcdef"
_LOWER = "abcdefghijklmnopqrstuvwxyz"


def feistel_chars(key: Column, kind: str, value: Column, hexadecimal: bool = False) -> Column:
    """Permute the letters and digits of a string; every position keeps its class (digit, letter, or hex digit), its case
    and its separators. Values that differ only in case or separators get pseudonyms that differ only in these."""
    digit = lambda c: (c >= "0") & (c <= "9")

    def cell(c: Column) -> Column:
        if hexadecimal:
            return F.struct((F.instr(F.lit(_HEX), c) - 1).cast("int").alias("v"), F.lit(16).alias("r"))
        return F.struct(F.when(digit(c), F.ascii(c) - 48).otherwise(F.ascii(c) - 97).cast("int").alias("v"), F.when(digit(c), 10).otherwise(26).alias("r"))

    def shift(own: Column, other: Column, k: Column) -> Column:
        def add(seen: Column) -> Column:
            return F.transform(own, lambda x, n: F.struct(F.pmod(x["v"] + _number(key, kind, F.concat_ws(":", k.cast("string"), n.cast("string")), seen, x["r"]), x["r"].cast("long")).cast("int").alias("v"), x["r"].alias("r")))

        return let(F.array_join(F.transform(other, lambda x: x["v"].cast("string")), ","), add)

    def one(s: Column, k: Column) -> Column:
        even = k % 2 == 0
        return F.struct(F.when(even, shift(s["a"], s["b"], k)).otherwise(s["a"]).alias("a"), F.when(even, s["b"]).otherwise(shift(s["b"], s["a"], k)).alias("b"))

    def permuted(cells: Column) -> Column:
        half = F.floor(F.size(cells) / 2).cast("int")
        start = F.struct(F.slice(cells, F.lit(1), half).alias("a"), F.slice(cells, half + 1, F.size(cells) - half).alias("b"))
        both = let(F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, one), lambda d: F.concat(d["a"], d["b"]))
        if hexadecimal:
            return F.transform(both, lambda x: F.substr(F.lit(_HEX), x["v"] + 1, F.lit(1)))
        return F.transform(both, lambda x: F.when(x["r"] == 10, F.char(x["v"] + 48)).otherwise(F.char(x["v"] + 97)))

    def filled(v: Column) -> Column:
        kept = F.filter(F.split(F.lower(v), ""), lambda c: c.rlike("[0-9a-z]"))
        upper = (v != F.lower(v)) & (F.upper(v) == v) if hexadecimal else F.lit(False)

        def fill(new: Column) -> Column:
            def step(s: Column, c: Column) -> Column:
                put = F.when((c != F.lower(c)) | upper, F.upper(F.get(new, s["n"]))).otherwise(F.get(new, s["n"]))
                return F.when(F.lower(c).rlike("[0-9a-z]"), F.struct(F.concat(s["s"], put).alias("s"), (s["n"] + 1).alias("n"))).otherwise(F.struct(F.concat(s["s"], c).alias("s"), s["n"].alias("n")))

            return F.aggregate(F.split(v, ""), F.struct(F.lit("").alias("s"), F.lit(0).alias("n")), step)["s"]

        return let(let(F.transform(kept, cell), permuted), fill)

    return let(value, filled)


def luhn_sum(digits: Column) -> Column:
    """The check sum of a digit string; a number is valid where it is a multiple of ten."""
    cells = F.reverse(F.split(digits, ""))
    twice = F.transform(cells, lambda c, n: F.when(n % 2 == 1, F.pmod(c.cast("int") * 2, F.lit(10)) + F.floor(c.cast("int") * 2 / 10)).otherwise(c.cast("int")).cast("int"))
    return F.aggregate(twice, F.lit(0), lambda s, x: s + x)


def _refill(digits: Column, shape: Column) -> Column:
    """Digits put into the digit places of a string."""
    return F.aggregate(
        F.split(shape, ""),
        F.struct(F.lit("").alias("s"), F.lit(1).alias("n")),
        lambda s, c: F.when(c.rlike("[0-9]"), F.struct(F.concat(s["s"], F.substr(digits, s["n"], F.lit(1))).alias("s"), (s["n"] + 1).alias("n"))).otherwise(F.struct(F.concat(s["s"], c).alias("s"), s["n"].alias("n"))),
    )["s"]


def _card(key: Column, m: Column) -> Column:
    check = lambda body: F.pmod(10 - F.pmod(luhn_sum(F.concat(body, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string")
    new = lambda digits: let(feistel_chars(key, "card", F.substr(digits, F.lit(1), F.length(digits) - 1)), lambda body: F.concat(body, check(body)))
    return let(F.regexp_replace(m, "[^0-9]", ""), lambda digits: F.when(F.pmod(luhn_sum(digits), F.lit(10)) == 0, let(new(digits), lambda n: _refill(n, m))))


def _rest_97(s: Column) -> Column:
    """The rest modulo 97 of an account number written as digits, letters counting 10 to 35."""
    values = F.transform(F.split(F.lower(s), ""), lambda c: F.when(c.rlike("[0-9]"), F.instr(F.lit(_DIGITS), c) - 1).otherwise(F.instr(F.lit(_LOWER), c) + 9))
    return F.aggregate(values, F.lit(0), lambda a, v: F.pmod(F.when(v > 9, a * 100).otherwise(a * 10) + v, F.lit(97)))


def _iban(key: Column, m: Column) -> Column:
    def spaced(whole: Column) -> Column:
        def step(s: Column, c: Column) -> Column:
            return F.when(c == " ", F.struct(F.concat(s["s"], F.lit(" ")).alias("s"), s["n"].alias("n"))).otherwise(F.struct(F.concat(s["s"], F.substr(whole, s["n"], F.lit(1))).alias("s"), (s["n"] + 1).alias("n")))

        return F.aggregate(F.split(m, ""), F.struct(F.lit("").alias("s"), F.lit(1).alias("n")), step)["s"]

    def made(bare: Column) -> Column:
        country, body = F.substr(bare, F.lit(1), F.lit(2)), F.substr(bare, F.lit(5))
        check = lambda new: F.lpad((98 - _rest_97(F.concat(new, country, F.lit("00")))).cast("string"), 2, "0")
        whole = let(feistel_chars(key, "iban", body), lambda new: F.concat(country, check(new), new))
        return F.when(_rest_97(F.concat(body, F.substr(bare, F.lit(1), F.lit(4)))) == 1, let(whole, spaced))

    return let(F.replace(m, F.lit(" "), F.lit("")), made)


def _ssn(key: Column, m: Column) -> Column:
    area, group, serial = (F.split_part(m, F.lit("-"), F.lit(k)).cast("int") for k in (1, 2, 3))
    ok = area.between(1, 899) & (area != 666) & (group > 0) & (serial > 0)
    done = feistel_pair(key, "ssn", area - 1 - (area > 666).cast("int"), (group - 1) * SERIALS + serial - 1, AREAS, GROUPS * SERIALS)
    written = lambda d: F.concat_ws("-", F.lpad((d["a"] + 1 + (d["a"] >= 665).cast("int")).cast("string"), 3, "0"), F.lpad((F.floor(d["b"] / SERIALS) + 1).cast("string"), 2, "0"), F.lpad((d["b"] % SERIALS + 1).cast("string"), 4, "0"))
    return F.when(ok, let(done, written))


def _ip(key: Column, m: Column) -> Column:
    parts = [F.split_part(m, F.lit("."), F.lit(k)).cast("int") for k in (1, 2, 3, 4)]
    ok = (parts[0] < 256) & (parts[1] < 256) & (parts[2] < 256) & (parts[3] < 256)
    done = feistel_pair(key, "ip", parts[0] * 256 + parts[1], parts[2] * 256 + parts[3], 65536, 65536)
    return F.when(ok, let(done, lambda d: F.concat_ws(".", *[x.cast("string") for h in ("a", "b") for x in (F.floor(d[h] / 256), d[h] % 256)])))


def _date(key: Column, m: Column) -> Column:
    """ISO, month/day/year (or day/month/year where only that is a date) and day.month.year; a date stays in its cycle of 400 years."""
    digits = F.regexp_replace(m, "[^0-9]", "")
    part = lambda at, n: F.substr(digits, F.lit(at), F.lit(n))
    made = lambda y, mo, d: F.try_to_date(F.concat_ws("-", y, mo, d), "yyyy-MM-dd")
    iso, us, eu = made(part(1, 4), part(5, 2), part(7, 2)), made(part(5, 4), part(1, 2), part(3, 2)), made(part(5, 4), part(3, 2), part(1, 2))
    day = F.when(m.contains("-"), iso).when(m.contains("/"), F.coalesce(us, eu)).otherwise(eu)
    start = F.lit("1800-01-01").cast("date")

    def moved(n: Column) -> Column:
        done = feistel_pair(key, "date", F.floor(F.pmod(n, F.lit(CYCLE)) / CYCLE_B), F.pmod(n, F.lit(CYCLE)) % CYCLE_B, CYCLE_A, CYCLE_B)
        return let(done, lambda d: F.date_add(start, (F.floor(n / CYCLE) * CYCLE + d["a"] * CYCLE_B + d["b"]).cast("int")))

    def written(new: Column) -> Column:
        whole = [F.date_format(new, f) for f in ("yyyy-MM-dd", "dd.MM.yyyy", "MM/dd/yyyy", "dd/MM/yyyy")]
        return F.when(m.contains("-"), whole[0]).when(m.contains("."), whole[1]).when(us.isNotNull(), whole[2]).otherwise(whole[3])

    return F.when(day.between(F.lit("1400-01-01").cast("date"), F.lit("2599-12-31").cast("date")), let(let(F.datediff(day, start), moved), written))


def _email(key: Column, m: Column) -> Column:
    name = F.substring_index(m, "@", 1)
    return F.concat(feistel_chars(key, "email", name), F.lit("@"), F.substring_index(m, "@", -1))


def _phone(key: Column, m: Column) -> Column:
    country = F.regexp_extract(m, r"^(\+[0-9]{1,3}(?=[ .\-(]))", 1)
    return F.concat(country, feistel_chars(key, "phone", F.substr(m, F.length(country) + 1)))


def pseudonym(key: Column, m: Column) -> Column:
    """What a match becomes; null where it does not validate."""
    whole = lambda p: m.rlike(f"^(?:{p})$")
    digits = F.length(F.regexp_replace(m, "[^0-9]", ""))
    none = F.lit(None).cast("string")
    kind = (
        F.when(m.contains("@"), "email")
        .when(m.startswith("+") | m.startswith("("), F.when(digits.between(8, 15), "phone"))
        .when(whole("[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}[/.][0-9]{2}[/.][0-9]{4}"), "date")
        .when(whole("[0-9]{3}-[0-9]{2}-[0-9]{4}"), "ssn")
        .when(whole("[0-9]{1,3}([.][0-9]{1,3}){3}"), "ip")
        .when(whole("[0-9 \\-]+") & (digits < 20), "card")
        .when(whole("[A-Z]{2}[0-9]{2}[A-Z0-9 ]+") & (F.length(F.replace(m, F.lit(" "), F.lit(""))) < 35), "iban")
        .when(whole("[0-9a-fA-F]{32,}"), "hex")
        .otherwise("secret")
    )
    return let(kind, lambda kind: (
        F.when(kind == "email", _email(key, m))
        .when(kind == "phone", _phone(key, m))
        .when(kind == "date", _date(key, m))
        .when(kind == "ssn", _ssn(key, m))
        .when(kind == "ip", _ip(key, m))
        .when(kind == "card", _card(key, m))
        .when(kind == "iban", _iban(key, m))
        .when(kind == "hex", feistel_chars(key, "secret", m, hexadecimal=True))
        .when(kind == "secret", feistel_chars(key, "secret", m))
        .otherwise(none)
    ))


@dataclass(frozen=True)
class Key:
    """The secret of the permutation; whoever holds it can undo the pseudonyms. Given as a value, or as a text file that
    the executors read, whose first line it is."""

    value: str | None = None
    path: str | None = None

    def __repr__(self) -> str:
        return "Key(...)"

    def column(self, spark: SparkSession) -> Column:
        if (self.value is None) == (self.path is None):
            raise ValueError("a key has a value or a path")
        if self.path is not None:
            return spark.read.text(self.path, wholetext=True).select(F.substring_index("value", "\n", 1)).scalar()
        return spark.createDataFrame([(self.value,)], "secret string").scalar()


def pseudonymize(df: DataFrame, key: Key, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """The same rows and columns with each validated value in the text replaced; with count_col also how many were.

    Null text stays null, text without such values stays as it is, to the byte. Rows are independent: repeated rows give
    equal results and nothing is shuffled. Numbers with a wrong check digit, addresses out of range and dates that do
    not exist are no personal data and stay. A count column replaces a column of that name.
    """
    text = F.col(text_col)
    named = reduce(lambda x, y: x | y, [text.contains(n) for n in NAMES])
    able = F.when(named, text.rlike(ANY)).otherwise(text.rlike("[0-9@]") & text.rlike(GUARDED))
    found = F.when(able, F.when(named, F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(F.regexp_extract_all(text, F.lit(GUARDED), F.lit(0))))
    between = F.when(able, F.when(named, F.split(text, ANY, -1)).otherwise(F.split(text, GUARDED, -1)))
    marked = df.withColumn("__found", found).withColumn("__between", between).withColumn("__key", key.column(df.sparkSession))
    marked = marked.withColumn("__new", F.transform("__found", lambda m: pseudonym(F.col("__key"), m)))
    filled = F.concat(F.get("__between", F.lit(0)), F.array_join(F.zip_with(F.zip_with("__found", "__new", lambda m, p: F.coalesce(p, m)), F.slice("__between", 2, F.greatest(F.size("__between") - 1, F.lit(0))), lambda p, t: F.concat(p, t)), ""))
    out = marked.withColumn(text_col, F.coalesce(filled, text))
    if count_col:
        out = out.withColumn(count_col, F.when(F.col("__new").isNull(), F.lit(0)).otherwise(F.size(F.filter("__new", lambda p: p.isNotNull()))))
    return out.drop("__found", "__between", "__new", "__key")
