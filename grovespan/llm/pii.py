r"""Personal data replaced by keyed pseudonyms of the same format, with DataFrame functions only.

One pattern finds candidates; each is validated (Luhn for card numbers, mod 97 for account
numbers, the calendar for dates, octets for addresses) and what does not pass stays as it is.
Numbers and dates go through a keyed Feistel permutation within their own set of values, so
equal values stay equal in all documents and different values stay different:

* card number: all digits but the last are permuted, the check digit is computed anew;
* phone (+44 20 7946 0958, 1 (555) 123-4567, 555-123-4567) and social security number: the digits after the country code are permuted, separators stay;
* IPv4 address: the 32-bit number is permuted;
* date (2020-01-31, 2020/01/31, 31.01.2020, 31/01/2020): the day's number in 1900 to 2099 is permuted, the layout stays;
* account number (IBAN, also in groups of four): the digits are permuted and the two check digits computed anew;
* hexadecimal secret of 16 digits or more after token, secret, key or password: every digit block is permuted, 14 digits at a time, chained with its place;
* access key (AKIA or ASIA and 16 letters or digits): the 16 are permuted as two numbers to base 36;
* e-mail address: user and domain are replaced by keyed digests in the reserved domain example.invalid.

Defined cases: a null text stays null and counts no replacement; empty and very long texts are
handled whole (the pattern never backtracks over more than 64 characters); repeated rows get the
same pseudonyms; an empty table gives an empty table; other columns stay as they are, and a name
that the count would share with one of them gets a suffix.  A candidate that no pseudonym can be
made for stays as it is: nothing is ever deleted.

The key stands in the plan as a literal.  Where plans are logged, let spark.sql.redaction.string.regex
match it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh, table

# The formats.  Java regular expressions; each begins where no like character stands before.
EMAIL = r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,64}+@[A-Za-z0-9\-]{1,63}+(?:\.[A-Za-z0-9\-]{1,63}+){1,8}"
IPV4 = r"(?<![\d.])\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}(?!\d|\.\d)"
DATE = r"(?<![\d.\-/])(?:(?:19|20)\d\d-\d\d-\d\d|(?:19|20)\d\d/\d\d/\d\d|\d\d\.\d\d\.(?:19|20)\d\d|\d\d/\d\d/(?:19|20)\d\d)(?![\d\-/]|\.\d)"
PHONE = r"(?:(?<![\d+])\+?\d{1,3}[ .\-]?\(\d{3}\)[ .\-]?\d{3}[ .\-]\d{4}(?!\d)|(?<![\w+])\+\d(?:[ .\-]?\d){7,14}(?!\d)|(?<![\w+\-.])(?<!\d[ ])(?:\(\d{3}\) ?|\d{3}[ .\-])\d{3}[ .\-]\d{4}(?![\w\-]|[ .]\d))"
SSN = r"(?<![\d\-])\d{3}-\d{2}-\d{4}(?![\d\-])"
CARD = r"(?<![\d])\d(?:(?! (?:\d{3}-\d\d-\d{4}|\d{4}[-/]\d\d[-/]\d\d|\d\d[./]\d\d[./]\d{4})(?!\d))[ \-]?\d){12,18}(?!\d)"
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){2,7}(?: [A-Z0-9]{1,3})?)(?![A-Za-z0-9])"
SECRET = r"(?<![A-Za-z0-9])(?i:token|secret|key|password)(?: ?[=:] ?)[\"']?[0-9A-Fa-f]{16,}+(?![0-9A-Za-z])"
ACCESS_KEY = r"(?<![A-Za-z0-9])A[KS]IA[A-Z0-9]{16}(?![A-Za-z0-9])"
PATTERN = "|".join([EMAIL, IPV4, DATE, PHONE, SSN, CARD, IBAN, ACCESS_KEY, SECRET])
KINDS = {"email": EMAIL, "ipv4": IPV4, "date": DATE, "phone": PHONE, "ssn": SSN, "card": CARD, "iban": IBAN, "access_key": ACCESS_KEY, "secret": SECRET}
ROUNDS = 8
#: Days from 1900-01-01 that dates are permuted in: 17 x 4297 of them, to 2099-12-31, which the pattern knows.
DAY_RADIX = (17, 4297)
FIRST_DAY = "1900-01-01"


def keyed(key: str, *parts: Column) -> Column:
    """A number of 60 bits from SHA-256 over the key and the parts."""
    return F.conv(F.substring(F.sha2(F.concat_ws(":", F.lit(key), *[p.cast("string") for p in parts]), 256), 1, 15), 16, 10).cast("long")


def feistel(key: str, kind: Column, left: Column, right: Column, m_left: Column, m_right: Column) -> Column:
    """A struct (l, r): a permutation of the pairs below (m_left, m_right), in rounds that add modulo each."""

    def turn(acc: Column, i: Column) -> Column:
        l, r = acc["l"], acc["r"]  # noqa: E741
        even = i % 2 == 0
        f = keyed(key, kind, m_left, m_right, i, F.when(even, r).otherwise(l))
        return F.struct(F.when(even, (l + f % m_left) % m_left).otherwise(l).alias("l"), F.when(even, r).otherwise((r + f % m_right) % m_right).alias("r"))

    start = F.struct(left.cast("long").alias("l"), right.cast("long").alias("r"))
    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, turn)


def let(value: Column, body) -> Column:
    """body(value), with value computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def permuted_digits(key: str, kind: str, digits: Column) -> Column:
    """Digits (2 to 36 of them) -> as many digits."""
    n = F.length(digits)
    a = F.floor(n / 2).cast("int")
    power = lambda k: F.rpad(F.lit("1"), k + 1, "0").cast("long")
    mixed = feistel(key, F.lit(kind), F.substring(digits, F.lit(1), a), F.substring(digits, a + 1, n), power(a), power(n - a))
    return let(mixed, lambda x: F.concat(F.lpad(x["l"].cast("string"), a, "0"), F.lpad(x["r"].cast("string"), n - a, "0")))


def refilled(form: Column, digits: Column) -> Column:
    """`form` with its digits replaced, in order, by `digits`."""

    def step(acc: Column, c: Column) -> Column:
        is_digit = (c >= "0") & (c <= "9")
        return F.struct(
            F.concat(acc["s"], F.when(is_digit, F.substring(digits, acc["k"], F.lit(1))).otherwise(c)).alias("s"),
            F.when(is_digit, acc["k"] + 1).otherwise(acc["k"]).alias("k"),
        )

    return F.aggregate(F.split(form, ""), F.struct(F.lit("").alias("s"), F.lit(1).alias("k")), step)["s"]


def only_digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def luhn_sum(digits: Column) -> Column:
    """The Luhn sum of digits, the last of them counted singly."""

    def step(acc: Column, c: Column) -> Column:
        d = c.cast("int") * F.when(acc["k"] % 2 == 1, 2).otherwise(1)
        return F.struct((acc["t"] + d - F.when(d > 9, 9).otherwise(0)).alias("t"), (acc["k"] + 1).alias("k"))

    return F.aggregate(F.split(F.reverse(digits), ""), F.struct(F.lit(0).alias("t"), F.lit(0).alias("k")), step)["t"]


def card(key: str, m: Column) -> Column:
    """Of a run of digit groups the part of whole groups that passes Luhn is permuted: one group if any does, else the longest."""

    def anew(d: Column) -> Column:
        payload = permuted_digits(key, "card", F.substring(d, F.lit(1), F.length(d) - 1))
        return let(payload, lambda p: F.concat(p, ((10 - luhn_sum(F.concat(p, F.lit("0"))) % 10) % 10).cast("string")))

    def part(g: Column) -> Column:
        n = F.size(g)
        text = lambda at, size: F.concat_ws("", F.slice(g, at, size))
        span = lambda i, j: F.struct((i != j).alias("many"), (-F.length(only_digits(text(i, j - i + 1)))).alias("less"), i.alias("at"), (j - i + 1).alias("size"))
        spans = F.flatten(F.transform(F.sequence(F.lit(1), n), lambda i: F.transform(F.sequence(i, n), lambda j: span(i, j))))
        # Groups stand at odd places, separators at even ones.
        whole = F.filter(spans, lambda s: (s["at"] % 2 == 1) & (s["size"] % 2 == 1) & s["less"].between(-19, -13))
        good = F.filter(whole, lambda s: luhn_sum(only_digits(text(s["at"], s["size"]))) % 10 == 0)

        def put(s: Column) -> Column:
            found = text(s["at"], s["size"])
            return F.concat(text(F.lit(1), s["at"] - 1), refilled(found, anew(only_digits(found))), text(s["at"] + s["size"], n))

        return let(F.array_min(good), lambda s: F.when(s.isNotNull(), put(s)))

    groups = F.regexp_extract_all(m, F.lit(r"\d+|[ \-]"), F.lit(0))
    return F.coalesce(let(groups, part), m)


def phone(key: str, m: Column) -> Column:
    head = F.regexp_extract(m, r"^(?:\+\d{1,3}[ .\-]?|\d{1,3}[ .\-]?(?=\())", 0)
    rest = F.substring(m, F.length(head) + 1, F.length(m))
    return F.concat(head, refilled(rest, permuted_digits(key, "phone", only_digits(rest))))


def ipv4(key: str, m: Column) -> Column:
    def body(o: Column) -> Column:
        part = lambda k: F.get(o, F.lit(k)).cast("int")
        mixed = feistel(key, F.lit("ipv4"), part(0) * 256 + part(1), part(2) * 256 + part(3), F.lit(65536), F.lit(65536))
        anew = let(mixed, lambda x: F.concat_ws(".", *[F.shiftright(x[s], k).bitwiseAND(F.lit(255)).cast("string") for s in ("l", "r") for k in (8, 0)]))
        return F.when(F.forall(o, lambda x: x.cast("int") <= 255), anew).otherwise(m)

    return let(F.split(m, r"\."), body)


def date(key: str, m: Column) -> Column:
    def body(f: Column) -> Column:
        year_first = m.rlike(r"^\d{4}")
        part = lambda k: F.get(f, F.lit(k)).cast("int")
        y, mo, d = F.when(year_first, part(0)).otherwise(part(2)), part(1), F.when(year_first, part(2)).otherwise(part(0))
        leap = ((y % 4 == 0) & (y % 100 != 0)) | (y % 400 == 0)
        days = F.get(F.array(*[F.lit(x) for x in (31, 28, 31, 30, 31, 30, 31, 31, 30, 31, 30, 31)]), mo - 1) + F.when((mo == 2) & leap, 1).otherwise(0)
        valid = mo.between(1, 12) & (d >= 1) & (d <= days)
        number = F.datediff(F.make_date(y, mo, d), F.lit(FIRST_DAY).cast("date"))
        a, b = DAY_RADIX

        def again(x: Column) -> Column:
            day = F.date_add(F.lit(FIRST_DAY).cast("date"), (x["l"] * b + x["r"]).cast("int"))
            sep = F.when(m.contains("-"), "-").when(m.contains("/"), "/").otherwise(".")
            parts = [F.lpad(F.year(day).cast("string"), 4, "0"), F.lpad(F.month(day).cast("string"), 2, "0"), F.lpad(F.dayofmonth(day).cast("string"), 2, "0")]
            return F.when(year_first, F.concat(parts[0], sep, parts[1], sep, parts[2])).otherwise(F.concat(parts[2], sep, parts[1], sep, parts[0]))

        anew = let(let(number, lambda n: feistel(key, F.lit("date"), F.floor(n / b), n % b, F.lit(a), F.lit(b))), again)
        return F.when(valid, anew).otherwise(m)

    return let(F.split(m, r"[./\-]"), body)


def iban_rest(x: Column) -> Column:
    """Mod 97 of an account number whose first four characters were moved to its end."""
    value = lambda c: F.when((c >= "0") & (c <= "9"), c).otherwise((F.ascii(c) - 55).cast("string"))
    return F.aggregate(F.split(x, ""), F.lit(0).cast("long"), lambda acc, c: F.concat(acc.cast("string"), value(c)).cast("long") % 97)


def iban(key: str, given: Column) -> Column:
    def whole(m: Column) -> Column:
        # Letters and spaces stay, so the new digits go where the old ones stood.
        return refilled(given, only_digits(plain_iban(key, m)))

    return let(F.replace(given, F.lit(" "), F.lit("")), whole)


def plain_iban(key: str, m: Column) -> Column:
    country, account = F.substring(m, F.lit(1), F.lit(2)), F.substring(m, F.lit(5), F.length(m))
    valid = iban_rest(F.concat(account, F.substring(m, F.lit(1), F.lit(4)))) == 1

    def body(d: Column) -> Column:
        anew = F.when(F.length(d) >= 2, refilled(account, permuted_digits(key, "iban", d))).otherwise(account)
        return let(anew, lambda x: F.concat(country, F.lpad((98 - iban_rest(F.concat(x, country, F.lit("00")))).cast("string"), 2, "0"), x))

    return F.when(valid, let(only_digits(account), body)).otherwise(m)


def secret(key: str, m: Column) -> Column:
    head = F.regexp_extract(m, r"^[A-Za-z]+ ?[=:] ?[\"']?", 0)
    digits = F.substring(m, F.length(head) + 1, F.length(m))
    upper = digits == F.upper(digits)
    low = F.lower(digits)

    def block(part: Column, i: Column) -> Column:
        n = F.length(part)
        a = F.floor(n / 2).cast("int")
        number = lambda s: F.coalesce(F.conv(F.when(s == "", "0").otherwise(s), 16, 10).cast("long"), F.lit(0).cast("long"))
        power = lambda k: F.pow(F.lit(16), k).cast("long")
        kind = F.concat(F.lit("hex"), i.cast("string"))
        l, r = number(F.substring(part, F.lit(1), a)), number(F.substring(part, a + 1, n))  # noqa: E741
        mixed = feistel(key, kind, l, r, power(a), power(n - a))
        return let(mixed, lambda x: F.concat(F.when(a > 0, F.lpad(F.lower(F.hex(x["l"])), a, "0")).otherwise(""), F.lpad(F.lower(F.hex(x["r"])), n - a, "0")))

    blocks = F.transform(F.regexp_extract_all(low, F.lit(".{1,14}"), F.lit(0)), block)
    return let(F.concat_ws("", blocks), lambda x: F.concat(head, F.when(upper, F.upper(x)).otherwise(x)))


def access_key(key: str, m: Column) -> Column:
    half = F.lit(36**8)
    number = lambda at: F.conv(F.substring(m, at, 8), 36, 10).cast("long")
    letters = lambda x: F.lpad(F.conv(x.cast("string"), 10, 36), 8, "0")
    mixed = feistel(key, F.lit("access_key"), number(5), number(13), half, half)
    return let(mixed, lambda x: F.concat(F.substring(m, 1, 4), letters(x["l"]), letters(x["r"])))


def email(key: str, m: Column) -> Column:
    low = F.lower(m)
    part = lambda what, x: F.substring(F.sha2(F.concat_ws(":", F.lit(key), F.lit(what), x), 256), 1, 12)
    return F.concat(F.lit("u"), part("user", F.substring_index(low, "@", 1)), F.lit("@d"), part("domain", F.substring_index(low, "@", -1)), F.lit(".example.invalid"))


def pseudonym(key: str, m: Column) -> Column:
    """The pseudonym of a candidate, or the candidate if it does not pass its validation."""
    return (
        F.when(m.contains("@"), email(key, m))
        .when(m.rlike(r"^(?:\d{1,3}\.){3}\d{1,3}$"), ipv4(key, m))
        .when(m.rlike(r"^(?:\d{4}([-/])\d\d\1\d\d|\d\d([./])\d\d\2\d{4})$"), date(key, m))
        .when(m.rlike(r"^\+|\(|^\d{3}[ .\-]\d{3}[ .\-]\d{4}$"), phone(key, m))
        .when(m.rlike(r"^\d{3}-\d{2}-\d{4}$"), refilled(m, permuted_digits(key, "ssn", only_digits(m))))
        .when(m.rlike(r"^\d[\d \-]*$"), card(key, m))
        .when(m.rlike(r"^[A-Z]{2}\d{2}[A-Z0-9 ]+$"), iban(key, m))
        .when(m.rlike(r"^A[KS]IA[A-Z0-9]{16}$"), access_key(key, m))
        .otherwise(secret(key, m))
    )


def pseudonymise(df: DataFrame, key: str, text_col: str = "text") -> tuple[DataFrame, str]:
    """df with its text pseudonymised and a column that counts the replaced values; the column's name."""
    count = fresh(df, "n_replaced")
    found, gaps, put = (fresh(df, n) for n in ("pii_found", "pii_gaps", "pii_put"))
    text = F.col(text_col)
    step = df.withColumn(found, F.when(text.rlike("[0-9@=:]|A[KS]IA"), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))).otherwise(F.array().cast("array<string>")))
    some = F.size(found) > 0
    step = step.withColumn(put, F.when(some, F.transform(found, lambda m: F.coalesce(pseudonym(key, m), m))).otherwise(F.col(found)))
    step = step.withColumn(gaps, F.when(some, F.split(text, PATTERN, -1)))
    joined = F.concat_ws("", F.flatten(F.zip_with(F.col(gaps), F.col(put), lambda g, p: F.array(g, F.coalesce(p, F.lit(""))))))
    step = step.withColumn(count, F.coalesce(F.size(F.filter(F.zip_with(found, put, lambda a, b: a != b), lambda x: x)), F.lit(0)).cast("long"))
    return step.withColumn(text_col, F.when(some, joined).otherwise(text)).drop(found, gaps, put), count


#: The key of the registered queries; a production key is given by the caller.
DEMO_KEY = "grovespan-demo-key"


def op5_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    out, count = pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), DEMO_KEY)
    return out.select("doc_id", "text", F.col(count).alias("n_replaced"))
