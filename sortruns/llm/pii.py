"""Personal data as format-preserving pseudonyms, in DataFrame functions only.

One regular expression finds candidates; each kind is validated (calendar dates, octets, check digits,
number ranges) and mapped by a keyed Feistel permutation of its own format: digits stay digits, a
valid check digit stays valid, a date becomes a date. Equal values get equal pseudonyms in every
document, and different values of one format different ones. What fails validation stays as it is.

Kinds: e-mail local parts, dates from 1800 to 2199 (year first or last, also with single digits, before
a time, or with an English month), IPv4 addresses, telephone numbers with country code or of ten national
digits, social security numbers, IBANs with or without groups, account and card numbers of 13 to 19 digits (a number that satisfies the Luhn check goes to one that does, another to one that
doesn't), and secrets of 32 to 64 hexadecimal digits.

Defined results: null stays null, text without a candidate is returned as it is, repeated rows alike.
"""

from __future__ import annotations

import warnings

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Setting of the session that holds the secret key. Whoever knows the key can undo the pseudonyms.
KEY_SETTING = "spark.sortruns.pseudonym.key"
#: Stands in for the key in queries over made data, where none is set.
TEST_KEY = "pseudonym-key"
ROUNDS = 8
#: The forms of the kinds, most specific first.
EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]*+@[A-Za-z0-9-]{1,63}(?:\.[A-Za-z0-9-]{1,63}){1,8}"
PHONE = r"\+\d{1,3}[ .-]?\(?\d{2,4}\)?[ .-]?\d{3,4}[ .-]?\d{3,4}(?!\d)|\+\d{1,3}[ .-]?(?:\(0\))?\d{1,2}(?:[ .-]\d{2}){3,4}(?!\d)"
NATIONAL = r"\(\d{3}\) ?\d{3}[ .-]\d{4}|\d{3}-\d{3}-\d{4}|\d{3}\.\d{3}\.\d{4}|0\d(?:[ .-]\d{2}){4}"
YEAR_FIRST = r"\d{4}-\d{1,2}-\d{1,2}|\d{4}/\d{1,2}/\d{1,2}"
YEAR_LAST = r"\d{1,2}\.\d{1,2}\.\d{4}|\d{1,2}/\d{1,2}/\d{4}"
MONTH = "(?:Jan(?:uary)?|Feb(?:ruary)?|Mar(?:ch)?|Apr(?:il)?|May|June?|July?|Aug(?:ust)?|Sep(?:tember)?|Oct(?:ober)?|Nov(?:ember)?|Dec(?:ember)?)"
WRITTEN = rf"\d{{1,2}} {MONTH} \d{{4}}|{MONTH} \d{{1,2}},? \d{{4}}"
#: Length of an IBAN by country, so that a grouped one ends where it should.
IBANS = {15: "NO", 16: "BE", 18: "DK|FI|FO|GL|NL", 19: "MK|SI", 20: "AT|BA|EE|KZ|LT|LU|XK", 21: "CH|HR|LI|LV", 22: "BG|BH|CR|DE|GB|GE|IE|ME|RS|VA", 23: "AE|GI|IL|IQ|TL", 24: "AD|CZ|ES|MD|PK|RO|SA|SE|SK|TN|VG", 25: "LY|PT|ST", 26: "IS|TR", 27: "FR|GR|IT|MC|MR|SM", 28: "AL|AZ|BY|CY|DO|GT|HU|LB|PL|SV", 29: "BR|EG|PS|QA|UA", 30: "JO|KW|MU", 31: "MT|SC", 32: "LC"}
GROUPED = r"(?=[A-Z]{2}\d{2} )(?:" + "|".join(rf"(?:{c})\d{{2}}(?: [A-Z0-9]{{4}}){{{n // 4 - 1}}}" + rf" [A-Z0-9]{{{n % 4}}}" * (n % 4 > 0) for n, c in IBANS.items()) + ")"
NUMBER = (
    rf"(?<![0-9A-Za-z])(?:\d{{4}}-\d{{2}}-\d{{2}}(?=T\d)|(?:{YEAR_FIRST}|(?<!\d\.)(?:{YEAR_LAST})|{WRITTEN}|{NATIONAL}|{GROUPED}"
    r"|\d{3}-\d{2}-\d{4}|(?<!\d\.)\d{1,3}(?:\.\d{1,3}){3}|\d{4}[ -]\d{6}[ -]\d{5}|\d{4}(?:[ -]\d{4}){2}[ -]\d{1,7}|[A-Z]{2}\d{2}[A-Z0-9]{11,30}|[0-9a-fA-F]{32,64}|\d{13,19})(?![0-9A-Za-z]|\.\d))"
)
PATTERN = f"{EMAIL}|{PHONE}|{NUMBER}"
#: 400 years from 1800-01-01 have 146097 = 189 * 773 days.
FIRST_DAY, DAYS_A, DAYS_B = "1800-01-01", 189, 773


def _long(c: Column) -> Column:
    return c.cast("long")


def let(value: Column, use) -> Column:
    """use(value) with value computed once, also where use repeats it or puts it under a lambda."""
    return F.element_at(F.transform(F.array(value), use), 1)


def _power(base: int, n: Column) -> Column:
    """base ** n as a long, for n up to 10."""
    table = F.array(*[F.lit(base**i).cast("long") for i in range(11)])
    return F.element_at(table, (n + 1).cast("int"))


def permute(value: Column, a: Column, b: Column, tweak: Column, key: str) -> Column:
    """A keyed bijection of 0 .. a * b - 1: an alternating Feistel network on (value div b, value mod b)."""

    def noise(x: Column, i: Column) -> Column:
        digest = F.sha2(F.concat_ws("|", F.lit(key), tweak, i.cast("string"), x.cast("string")).cast("binary"), 256)
        return _long(F.conv(F.substring(digest, 1, 13), 16, 10))

    def step(s: Column, i: Column) -> Column:
        left = F.struct(((s["l"] + noise(s["r"], i)) % a).alias("l"), s["r"].alias("r"))
        right = F.struct(s["l"].alias("l"), ((s["r"] + noise(s["l"], i)) % b).alias("r"))
        return F.when(i % 2 == 0, left).otherwise(right)

    halves = lambda v: F.struct(((v - v % b) / b).cast("long").alias("l"), (v % b).alias("r"))
    rounds = F.array(*[F.lit(i) for i in range(ROUNDS)])
    return F.aggregate(rounds, let(value, halves), step, lambda s: s["l"] * b + s["r"])


def permute_text(text: Column, base: int, tweak: Column, key: str) -> Column:
    """Digits of a base up to 36, of any number, permuted in pieces of ten; a piece depends on those before it."""

    def whole(t: Column) -> Column:
        def one(i: Column) -> Column:
            piece = F.substr(t["text"], i * 10 + 1, F.lit(10))
            n = F.length(piece)
            half = F.floor(n / 2).cast("int")
            mark = F.concat_ws("|", t["tweak"], F.lit(str(base)), F.length(t["text"]).cast("string"), F.substr(t["text"], F.lit(1), i * 10))
            parts = F.struct(_long(F.conv(piece, base, 10)).alias("v"), _power(base, n - half).alias("a"), _power(base, half).alias("b"), mark.alias("mark"), n.alias("n"))
            return let(parts, lambda p: F.lpad(F.conv(permute(p["v"], p["a"], p["b"], p["mark"], key).cast("string"), 10, base), p["n"], F.lit("0")))

        pieces = F.ceil(F.length(t["text"]) / 10).cast("int")
        return F.when(pieces < 1, F.lit("")).otherwise(F.array_join(F.transform(F.sequence(F.lit(0), F.greatest(pieces, F.lit(1)) - 1), one), ""))

    return let(F.struct(text.alias("text"), tweak.alias("tweak")), whole)


def fill(form: Column, kind: str, symbols: Column) -> Column:
    """The form with each character of the class `kind` replaced by the next of symbols."""

    def whole(t: Column) -> Column:
        at = lambda i: F.substr(t["form"], i, F.lit(1))
        nth = lambda i: F.length(F.regexp_replace(F.substr(t["form"], F.lit(1), i), f"[^{kind}]", ""))
        put = lambda i: F.when(at(i).rlike(f"[{kind}]"), F.substr(t["symbols"], nth(i), F.lit(1))).otherwise(at(i))
        return F.array_join(F.transform(F.sequence(F.lit(1), F.length(t["form"])), put), "")

    return let(F.struct(form.alias("form"), symbols.alias("symbols")), whole)


def digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn_digit(payload: Column) -> Column:
    """The check digit that completes a string of digits."""

    def add(total: Column, i: Column) -> Column:
        d = F.substr(payload, F.length(payload) - i, F.lit(1)).cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
        return total + F.when(d > 9, d - 9).otherwise(d)

    total = F.aggregate(F.sequence(F.lit(0), F.length(payload) - 1), F.lit(0), add)
    return (10 - total % 10) % 10


def account(x: Column, key: str) -> Column:
    def replaced(d: Column) -> Column:
        payload = F.substr(d, F.lit(1), F.length(d) - 1)
        off = F.substr(d, F.length(d), F.lit(1)).cast("int") - luhn_digit(payload)
        new = permute_text(payload, 10, F.lit("account"), key)
        return let(F.struct(new.alias("new"), off.alias("off")), lambda t: F.concat(t["new"], ((luhn_digit(t["new"]) + t["off"] + 10) % 10).cast("string")))

    return fill(x, "0-9", let(digits(x), replaced))


def address(x: Column, key: str) -> Column:
    part = F.transform(F.split(x, r"\."), lambda p: p.cast("long"))
    sound = ~x.rlike(r"(^|\.)0\d") & (F.array_max(part) <= 255)
    value = F.aggregate(part, F.lit(0).cast("long"), lambda v, p: v * 256 + p)
    v = permute(value, F.lit(65536).cast("long"), F.lit(65536).cast("long"), F.lit("ipv4"), key)
    spelt = lambda v: F.concat_ws(".", *[F.shiftright(v, s).bitwiseAND(F.lit(255)).cast("string") for s in (24, 16, 8, 0)])
    return F.when(sound, let(v, spelt)).otherwise(x)


def _moved(day: Column, key: str, spelt) -> Column:
    """spelt(pseudonym of a day), null for no day or one outside the 400 years."""
    first = F.lit(FIRST_DAY).cast("date")

    def moved(n: Column) -> Column:
        return F.date_add(first, permute(_long(n), F.lit(DAYS_A).cast("long"), F.lit(DAYS_B).cast("long"), F.lit("date"), key).cast("int"))

    return let(F.datediff(day, first), lambda n: F.when((n >= 0) & (n < DAYS_A * DAYS_B), let(moved(n), spelt)))


def _day(year: Column, month: Column, day: Column) -> Column:
    return F.try_to_date(F.concat_ws("-", year, F.lpad(month, 2, "0"), F.lpad(day, 2, "0")), "yyyy-MM-dd")


def date(x: Column, key: str) -> Column:
    """Year first, or last with the month first where slashes allow it; two digits stay two."""
    part = [F.element_at(F.split(x, "[-/.]"), i) for i in (1, 2, 3)]
    mark = F.regexp_extract(x, "[-/.]", 0)
    first, us = x.rlike(r"^\d{4}"), (mark == "/") & _day(part[2], part[0], part[1]).isNotNull()
    day = F.when(first, _day(*part)).when(us, _day(part[2], part[0], part[1])).otherwise(_day(part[2], part[1], part[0]))

    def spelt(d: Column) -> Column:
        short = x.rlike(r"(^|[-/.])\d([-/.]|$)")
        year, m, n = F.date_format(d, "yyyy"), F.when(short, F.date_format(d, "M")).otherwise(F.date_format(d, "MM")), F.when(short, F.date_format(d, "d")).otherwise(F.date_format(d, "dd"))
        return F.when(first, F.concat(year, mark, m, mark, n)).when(us, F.concat(m, mark, n, mark, year)).otherwise(F.concat(n, mark, m, mark, year))

    return F.coalesce(_moved(day, key, spelt), x)


def written_date(x: Column, key: str) -> Column:
    """A day with the name of its month in English, whole or of three letters, before or after it."""
    name, year = F.regexp_extract(x, "[A-Za-z]+", 0), F.substr(x, F.length(x) - 3, F.lit(4))
    month = (F.instr(F.lit("JanFebMarAprMayJunJulAugSepOctNovDec"), F.substr(name, F.lit(1), F.lit(3))) + 2) / 3
    day = _day(year, month.cast("int").cast("string"), F.regexp_extract(x, r"\b(\d{1,2})\b", 1))

    def spelt(d: Column) -> Column:
        new = F.when(F.length(name) > 3, F.date_format(d, "MMMM")).otherwise(F.date_format(d, "MMM"))
        n, year = F.date_format(d, "d"), F.date_format(d, "yyyy")
        after = F.concat(new, F.lit(" "), n, F.when(x.contains(","), ", ").otherwise(" "), year)
        return F.when(x.rlike(r"^\d"), F.concat_ws(" ", n, new, year)).otherwise(after)

    return F.coalesce(_moved(day, key, spelt), x)


def security_number(x: Column, key: str) -> Column:
    a, g, s = (F.element_at(F.split(x, "-"), i).cast("int") for i in (1, 2, 3))
    sound = (a >= 1) & (a <= 899) & (a != 666) & (g >= 1) & (s >= 1)
    value = ((_long(F.when(a > 666, a - 2).otherwise(a - 1)) * 99) + (g - 1)) * 9999 + (s - 1)
    v = permute(value, F.lit(898 * 99).cast("long"), F.lit(9999).cast("long"), F.lit("ssn"), key)

    def spelt(v: Column) -> Column:
        area = F.floor(v / (99 * 9999))
        area = F.when(area >= 665, area + 2).otherwise(area + 1)
        return F.concat_ws("-", F.lpad(area.cast("string"), 3, "0"), F.lpad((F.floor(v / 9999) % 99 + 1).cast("string"), 2, "0"), F.lpad((v % 9999 + 1).cast("string"), 4, "0"))

    return F.when(sound, let(v, spelt)).otherwise(x)


def telephone(x: Column, key: str) -> Column:
    country = F.regexp_extract(x, r"^\+(\d{1,3})[ .(-]", 1)
    rest = F.substr(digits(x), F.length(country) + 1, F.length(x))
    n = F.length(digits(x))
    return F.when((n >= 8) & (n <= 15), fill(x, "0-9", F.concat(country, permute_text(rest, 10, F.concat(F.lit("phone"), country), key)))).otherwise(x)


def secret(x: Column, key: str) -> Column:
    new = permute_text(F.lower(x), 16, F.lit("hex"), key)
    return let(new, lambda n: F.when(x == F.upper(x), F.upper(n)).otherwise(F.lower(n)))


def iban(x: Column, key: str) -> Column:
    """An IBAN, in groups or not: both spellings get the same pseudonym."""
    return F.when(x.contains(" "), fill(x, "A-Z0-9", let(F.regexp_replace(x, " ", ""), lambda c: _iban(c, key)))).otherwise(_iban(x, key))


def _iban(x: Column, key: str) -> Column:
    """Digits of the account permuted, letters kept, check digits made anew."""

    def rest97(text: Column) -> Column:
        value = lambda c: F.ascii(c) - F.when(c.rlike("[0-9]"), 48).otherwise(55)

        def add(r: Column, i: Column) -> Column:
            c = F.substr(text, i, F.lit(1))
            return (r * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c)) % 97

        return F.aggregate(F.sequence(F.lit(1), F.length(text)), F.lit(0), add)

    body, country = F.substr(x, F.lit(5), F.length(x)), F.substr(x, F.lit(1), F.lit(2))
    sound = let(F.concat(body, F.substr(x, F.lit(1), F.lit(4))), rest97) == 1
    new = fill(body, "0-9", permute_text(digits(body), 10, F.concat(F.lit("iban"), country, F.regexp_replace(body, "[0-9]", "0")), key))
    check = lambda body: F.lpad((98 - let(F.concat(body, country, F.lit("00")), rest97)).cast("string"), 2, "0")
    return F.when(sound, let(new, lambda body: F.concat(country, check(body), body))).otherwise(x)


def email(x: Column, key: str) -> Column:
    """Letters of the local part go to letters of the same case, digits to digits."""
    letters, base26 = "abcdefghijklmnopqrstuvwxyz", "0123456789abcdefghijklmnop"

    def replaced(local: Column) -> Column:
        plain = F.lower(F.regexp_replace(local, "[^A-Za-z]", ""))
        form = F.regexp_replace(F.regexp_replace(F.lower(local), "[a-z]", "a"), "[0-9]", "0")
        word = F.translate(F.lower(permute_text(F.translate(plain, letters, base26), 26, F.concat(F.lit("email"), form), key)), base26, letters)
        number = permute_text(digits(local), 10, F.concat(F.lit("email"), form, plain), key)
        return let(fill(fill(F.lower(local), "a-z", word), "0-9", number), lambda new: cased(new, local))

    def cased(new: Column, local: Column) -> Column:
        at = lambda c, i: F.substr(c, i, F.lit(1))
        put = lambda i: F.when(at(local, i).rlike("[A-Z]"), F.upper(at(new, i))).otherwise(at(new, i))
        return F.when(local.rlike("[A-Z]"), F.array_join(F.transform(F.sequence(F.lit(1), F.length(new)), put), "")).otherwise(new)

    local = F.substring_index(x, "@", 1)
    return F.concat(let(local, replaced), F.substr(x, F.length(local) + 1, F.length(x)))


def pseudonym(x: Column, key: str) -> Column:
    """The pseudonym of one match of PATTERN, or the match itself if it isn't valid."""
    return (
        F.when(x.contains("@"), email(x, key))
        .when(x.startswith("+") | x.rlike(f"^(?:{NATIONAL})$"), telephone(x, key))
        .when(x.rlike(f"^(?:{YEAR_FIRST}|{YEAR_LAST})$"), date(x, key))
        .when(x.rlike(f"^(?:{WRITTEN})$"), written_date(x, key))
        .when(x.rlike(r"^\d{3}-\d{2}-\d{4}$"), security_number(x, key))
        .when(x.rlike(r"^\d{1,3}(\.\d{1,3}){3}$"), address(x, key))
        .when(x.rlike("^[A-Z]{2}[0-9]{2}([A-Z0-9]{11,30}|( [A-Z0-9]{1,4})+)$"), iban(x, key))
        .when(x.rlike("^[0-9a-fA-F]{32,64}$"), secret(x, key))
        .otherwise(F.when(F.length(digits(x)).between(13, 19), account(x, key)).otherwise(x))
    )


def anonymise(df: DataFrame, column: str = "text", *, key: str, found: str = "n_found") -> DataFrame:
    """df with the column's valid matches of PATTERN replaced by pseudonyms, and the number of these."""
    text = F.col(column)
    matches, new_ones = _free("__matches", df), _free("__new", df)
    df = df.withColumn(matches, F.when(text.rlike("[0-9@]"), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))))
    df = df.withColumn(new_ones, F.transform(matches, lambda x: pseudonym(x, key)))
    whole = F.array_join(F.zip_with(F.split(text, PATTERN, -1), new_ones, lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")
    n = F.coalesce(F.size(F.filter(F.zip_with(matches, new_ones, lambda a, b: a != b), lambda x: x)), F.lit(0))
    n = F.greatest(n, F.lit(0))
    return df.withColumn(found, n).withColumn(column, F.when(F.col(found) > 0, whole).otherwise(text)).drop(matches, new_ones)


def _free(name: str, df: DataFrame) -> str:
    """The name, lengthened until df has no such column."""
    while name.lower() in map(str.lower, df.columns):
        name += "_"
    return name


def session_key(spark: SparkSession) -> str:
    """The key from the session's setting; without one, a warning and TEST_KEY."""
    key = spark.conf.get(KEY_SETTING, None)
    if not key:
        warnings.warn(f"{KEY_SETTING} isn't set: pseudonyms are made with a public key and protect nobody", stacklevel=2)
    return key or TEST_KEY


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return anonymise(docs.select("doc_id", "text"), key=session_key(spark)).select("doc_id", "n_found", "text")
