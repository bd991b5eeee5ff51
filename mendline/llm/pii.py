r"""Operator 9: format-preserving Feistel pseudonyms for personal data (DataFrame functions only).

One expression finds candidates; each is validated (Luhn for card numbers, mod 97 for account numbers, octet ranges for addresses,
calendar for dates, area rules for social numbers). Valid numbers and dates are permuted inside their own format by a keyed Feistel
network over a mixed radix a x b: rounds add a keyed hash of one half to the other modulo its radix, which is a bijection
for every a and b, so equal values stay linked across documents and different values stay different. The radices are those of
the valid values, so a pseudonym passes the same validation:

* cards keep their first digit and get a new check digit; accounts keep country and letters and get new check digits;
* social numbers: 898 areas x (99 groups x 9,999 serials);
* phones: 800 areas x (800 exchanges x 10,000) where both start with 2 to 9, else the digits behind the odd one; international ones
  keep the country code;
* dates: days of 1900 to 2099 in the format found; day-first where both readings are possible, month-first where only that one is
  (these are permuted again until the day is over 12, so the two kinds never meet);
* separators stay in place.

E-mail addresses and secrets have no numeric format and become keyed hash pseudonyms of fixed shape (equal values linked as well).

Defined results: null text stays null and has no findings; invalid candidates (e.g. 16 digits that fail Luhn) stay as they
are; texts of any length are handled whole, in time linear in the text and without recursion by its length; null and repeated ids and
repeated rows are treated row by row; other columns are kept, columns with an output name are replaced; an empty table gives an
empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import quoted, read_table

#: Session setting that holds the secret key, and the key of trials, where it is unset.
KEY_SETTING, DEMO_KEY = "spark.mendline.pii.key", "mendline-demo-key"
ROUNDS = 8
KINDS = ("email", "secret", "phone", "ip", "ssn", "date", "card", "iban")
# Repeated groups are possessive: the regex engine then loops, and does not recurse once a repetition.
EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
NAMED_SECRET = r"(?<![A-Za-z])(?:[Tt]oken|TOKEN|[Ss]ecret|SECRET|[Pp]assword|PASSWORD|[Pp]asswd|[Aa]pi[_-]?[Kk]ey|API_KEY|[Aa]ccess[_-][Kk]ey|ACCESS_KEY)[ \t]*+[=:][ \t]*+\"?[A-Za-z0-9_/+=-]{8,}+\"?"
BARE_SECRET = r"(?<![A-Za-z0-9])(?:AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,}+)(?![A-Za-z0-9])"
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}+(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"
PHONE = r"(?<![0-9A-Za-z])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{3}\)[ .-]?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])"
WORLD_PHONE = r"(?<![0-9A-Za-z+])\+[1-9][0-9]{0,2}(?:[ .-]?\(?[0-9]{1,4}\)?){2,6}(?![0-9])"
IP = r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?!\.?[0-9])"
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
DATE = r"(?<![0-9./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9/-])"
CARD = r"(?<![0-9-])[0-9](?:[ -]?[0-9]){12,18}(?![0-9])"
PATTERN = "|".join((EMAIL, NAMED_SECRET, BARE_SECRET, IBAN, DATE, IP, SSN, PHONE, WORLD_PHONE, CARD))
#: Marks put around findings; texts that hold one of them themselves are split by PATTERN instead.
LEFT, RIGHT = "\ue000", "\ue001"
#: Dates are permuted over this many days from the first one: 150 x 487 = 73,050, the years 1900 to 2099 and one day.
FIRST_DAY, DAY_A, DAY_B = "1900-01-01", 150, 487
DATE_FORMATS = ("yyyy-MM-dd", "dd/MM/yyyy", "dd.MM.yyyy", "MM/dd/yyyy")
#: Two days in five are 1 to 12, so that no walk is as long as this.
WALK = 256


def keyed(value: Column, key: str, kind: str) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), value), 256)


def feistel(left: Column, right: Column, a: Column, b: Column, key: str, kind: str) -> Column:
    """struct(l, r): (left, right) permuted over [0, a) x [0, b)."""
    a, b = a.cast("long"), b.cast("long")

    def noise(i: Column, half: Column) -> Column:
        return F.conv(F.substring(keyed(F.concat_ws("|", i.cast("string"), a.cast("string"), half.cast("string")), key, kind), 1, 15), 16, 10).cast("long")

    def step(acc: Column, i: Column) -> Column:
        new_l = F.when(i % 2 == 0, (acc["l"] + noise(i, acc["r"])) % a).otherwise(acc["l"])
        new_r = F.when(i % 2 == 1, (acc["r"] + noise(i, acc["l"])) % b).otherwise(acc["r"])
        return F.struct(new_l.alias("l"), new_r.alias("r"))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), F.struct(left.cast("long").alias("l"), right.cast("long").alias("r")), step)


def power10(n: Column) -> Column:
    return F.concat(F.lit("1"), F.repeat(F.lit("0"), n)).cast("long")


def permuted_digits(digits: Column, key: str, kind: str) -> Column:
    """A digit string of 2 to 30 digits, permuted among those of its length."""
    n = F.length(digits)
    nl = F.floor(n / 2).cast("int")
    nr = n - nl
    halves = feistel(F.substr(digits, F.lit(1), nl).cast("long"), F.substr(digits, nl + 1).cast("long"), power10(nl), power10(nr), key, kind)
    # named once through a one-element array, so that the rounds run once
    return F.transform(F.array(halves), lambda h: F.concat(F.lpad(h["l"].cast("string"), nl, F.lit("0")), F.lpad(h["r"].cast("string"), nr, F.lit("0"))))[0]


def luhn_sum(digits: Column, shift: int = 0) -> Column:
    """Luhn's sum; shift 1: of a payload that still lacks its check digit."""
    back = F.split(F.reverse(digits), "")

    def weight(d: Column, i: Column) -> Column:
        v = d.cast("int")
        return F.when((i + shift) % 2 == 0, v).otherwise(F.when(v > 4, 2 * v - 9).otherwise(2 * v))

    return F.aggregate(F.transform(F.filter(back, lambda d: d != ""), weight), F.lit(0), lambda a, v: a + v)


def refill(shape: Column, digits: Column) -> Column:
    """shape with its digits replaced, in order, by the given ones."""
    start = F.struct(F.lit("").alias("s"), F.lit(1).alias("at"))

    def step(acc: Column, c: Column) -> Column:
        digit = (c >= "0") & (c <= "9")
        return F.struct(F.concat(acc["s"], F.when(digit, F.substr(digits, acc["at"], F.lit(1))).otherwise(c)).alias("s"), (acc["at"] + F.when(digit, 1).otherwise(0)).alias("at"))

    return F.aggregate(F.filter(F.split(shape, ""), lambda c: c != ""), start, step)["s"]


def only_digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def named(value: Column, use) -> Column:
    """use(value) with the value computed once."""
    return F.transform(F.array(value), use)[0]


def month_first(x: Column) -> Column:
    """Whether a date with slashes has a day over 12 in the second place, so that day-first is impossible."""
    return x.rlike(r"^(?:0[1-9]|1[0-2])/(?:1[3-9]|[23][0-9])/")


def parsed_date(x: Column) -> Column:
    shapes = (r"^[0-9]{4}-", r"^[0-9]{2}/", r"^[0-9]{2}\.")
    return F.coalesce(F.try_to_date(F.when(month_first(x), x), DATE_FORMATS[3]), *[F.try_to_date(F.when(x.rlike(shape), x), f) for shape, f in zip(shapes, DATE_FORMATS)])


def mod97(x: Column) -> Column:
    """The remainder of letters and digits read as a number, A to Z as 10 to 35."""

    def step(acc: Column, c: Column) -> Column:
        return F.when(c <= "9", (acc * 10 + c.cast("int")) % 97).otherwise((acc * 100 + F.ascii(c) - 55) % 97)

    return F.aggregate(F.filter(F.split(x, ""), lambda c: c != ""), F.lit(0), step)


def after_country(x: Column) -> Column:
    """An account number without blanks, country and check digits at its end."""
    bare = F.replace(x, F.lit(" "), F.lit(""))
    return F.concat(F.substr(bare, F.lit(5)), F.substr(bare, F.lit(1), F.lit(4)))


def kind_of(x: Column) -> Column:
    """The kind of a candidate if it is valid, else null."""
    whole = lambda p: x.rlike(f"^(?:{p})$")
    octets = F.transform(F.split(x, r"\."), lambda o: o.cast("int"))
    day = F.datediff(parsed_date(x), F.lit(FIRST_DAY).cast("date"))
    return (
        F.when(F.contains(x, F.lit("@")), "email")
        .when(whole(NAMED_SECRET) | whole(BARE_SECRET), "secret")
        .when(whole(IBAN), named(F.replace(x, F.lit(" "), F.lit("")), lambda b: F.when((F.length(b) >= 15) & (F.length(b) <= 34) & (mod97(after_country(b)) == 1), "iban")))
        .when(whole(DATE), F.when((day >= 0) & (day < DAY_A * DAY_B), "date"))
        .when(whole(IP), F.when(F.forall(octets, lambda o: o <= 255), "ip"))
        .when(whole(SSN), F.when(~x.rlike("^(?:000|666|9)|-00-|-0000$"), "ssn"))
        .when(whole(PHONE), "phone")
        .when(whole(WORLD_PHONE), F.when(F.length(only_digits(x)).between(8, 15), "phone"))
        .when(whole(CARD), named(only_digits(x), lambda d: F.when((luhn_sum(d) % 10 == 0) & ~d.rlike("^(.)\\1*$"), "card")))
    )


def padded(n: Column, width: int) -> Column:
    return F.lpad(n.cast("string"), width, "0")


def permuted_day(number: Column, key: str) -> Column:
    """A day number permuted among all."""
    return named(feistel(F.floor(number / DAY_B), number % DAY_B, F.lit(DAY_A), F.lit(DAY_B), key, "date"), lambda h: (h["l"] * DAY_B + h["r"]).cast("int"))


def permuted_late_day(number: Column, key: str) -> Column:
    """A day number permuted among those whose day of the month is over 12."""
    late = lambda n: F.dayofmonth(F.date_add(F.lit(FIRST_DAY).cast("date"), n)) > 12
    start = F.struct(number.cast("int").alias("n"), F.lit(False).alias("done"))
    step = lambda a, _: F.when(a["done"], a).otherwise(named(permuted_day(a["n"], key), lambda n: F.struct(n.alias("n"), late(n).alias("done"))))
    return F.aggregate(F.sequence(F.lit(1), F.lit(WALK)), start, step)["n"]


def permuted_ssn(d: Column, key: str) -> Column:
    """Nine digits permuted among valid social numbers."""
    number = lambda a, n: F.substr(d, F.lit(a), F.lit(n)).cast("long")
    area = number(1, 3) - 1 - F.when(number(1, 3) > 666, 1).otherwise(0)
    halves = feistel(area, (number(4, 2) - 1) * 9999 + number(6, 4) - 1, F.lit(898), F.lit(99 * 9999), key, "ssn")
    return named(halves, lambda h: F.concat(padded(h["l"] + 1 + F.when(h["l"] >= 665, 1).otherwise(0), 3), padded(F.floor(h["r"] / 9999) + 1, 2), padded(h["r"] % 9999 + 1, 4)))


def permuted_phone(d: Column, key: str) -> Column:
    """Ten digits permuted within their numbering plan."""
    number = lambda a, n: F.substr(d, F.lit(a), F.lit(n)).cast("long")
    halves = feistel(number(1, 3) - 200, (number(4, 3) - 200) * 10000 + number(7, 4), F.lit(800), F.lit(8_000_000), key, "phone")
    regular = named(halves, lambda h: F.concat(padded(h["l"] + 200, 3), padded(F.floor(h["r"] / 10000) + 200, 3), padded(h["r"] % 10000, 4)))
    tail = lambda n: F.concat(F.substr(d, F.lit(1), F.lit(n)), permuted_digits(F.substr(d, F.lit(n + 1)), key, "phone"))
    return F.when(d.rlike("^[2-9]..[2-9]"), regular).when(d.rlike("^[01]"), tail(3)).otherwise(tail(4))


def pseudonym(x: Column, kind: Column, key: str = DEMO_KEY) -> Column:
    """The replacement of a valid value of the given kind."""

    def card(d: Column) -> Column:
        body = F.concat(F.substr(d, F.lit(1), F.lit(1)), permuted_digits(F.substr(d, F.lit(2), F.length(d) - 2), key, "card"))
        return named(body, lambda p: refill(x, F.concat(p, ((10 - luhn_sum(p, 1) % 10) % 10).cast("string"))))

    def account(b: Column) -> Column:
        rest = F.substr(b, F.lit(5))
        fresh = refill(rest, named(only_digits(rest), lambda d: F.when(F.length(d) > 1, permuted_digits(d, key, "iban")).otherwise(d)))
        checked = lambda r: refill(x, F.concat(padded(98 - mod97(F.concat(r, F.substr(b, F.lit(1), F.lit(2)), F.lit("00"))), 2), only_digits(r)))
        return named(fresh, checked)

    octet = lambda i: F.split(x, r"\.")[i].cast("long")
    address = named(feistel(octet(0) * 256 + octet(1), octet(2) * 256 + octet(3), F.lit(65536), F.lit(65536), key, "ip"), lambda h: F.concat_ws(".", *[v.cast("string") for v in (F.floor(h["l"] / 256), h["l"] % 256, F.floor(h["r"] / 256), h["r"] % 256)]))
    number = F.datediff(parsed_date(x), F.lit(FIRST_DAY).cast("date"))
    shown = lambda n, f: F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), n), f)
    date = F.when(month_first(x), shown(permuted_late_day(number, key), DATE_FORMATS[3])).otherwise(named(permuted_day(number, key), lambda n: F.when(x.rlike("^[0-9]{4}-"), shown(n, DATE_FORMATS[0])).when(F.contains(x, F.lit("/")), shown(n, DATE_FORMATS[1])).otherwise(shown(n, DATE_FORMATS[2]))))
    local = lambda d: F.when(F.length(d) > 10, F.concat(F.substr(d, F.lit(1), F.length(d) - 10), permuted_phone(F.substr(d, F.length(d) - 9), key))).otherwise(permuted_phone(d, key))
    code = F.when(x.rlike(r"^\+[0-9]{1,3}[ .(-]"), F.length(F.regexp_extract(x, r"^\+([0-9]{1,3})", 1))).otherwise(F.lit(2))
    abroad = lambda d: named(code, lambda n: F.concat(F.substr(d, F.lit(1), n), permuted_digits(F.substr(d, n + 1), key, "phone")))
    bare = F.regexp_extract(x, r"^[A-Za-z_-]+[ \t]*[=:][ \t]*\"?", 0)
    value = F.regexp_replace(F.substr(x, F.length(bare) + 1), "\"$", "")
    secret = F.concat(bare, F.substring(keyed(value, key, "secret"), 1, 40), F.when(x.endswith('"'), '"').otherwise(""))
    return (
        F.when(kind == "email", F.concat(F.lit("u"), F.substring(keyed(F.lower(x), key, "email"), 1, 16), F.lit("@mail.invalid")))
        .when(kind == "secret", secret)
        .when(kind == "date", date)
        .when(kind == "ip", address)
        .when(kind == "ssn", named(only_digits(x), lambda d: refill(x, permuted_ssn(d, key))))
        .when(kind == "phone", named(only_digits(x), lambda d: refill(x, F.when(x.rlike(f"^(?:{PHONE})$"), local(d)).otherwise(abroad(d)))))
        .when(kind == "card", named(only_digits(x), card))
        .when(kind == "iban", named(F.replace(x, F.lit(" "), F.lit("")), account))
    )


def session_key(spark: SparkSession) -> str:
    return spark.conf.get(KEY_SETTING, DEMO_KEY)


def pseudonymize(docs: DataFrame, text: str = "text", key: str = DEMO_KEY) -> DataFrame:
    """docs with `text` rewritten, and `pii` array<struct<kind, found, pseudonym>> in order of place."""
    kind = "array<struct<kind: string, found: string, pseudonym: string>>"
    body = F.col(quoted(text))
    # one search marks the findings; the marked text is then cut at the marks: plain, found, plain, .., plain
    plain = ~F.contains(body, F.lit(LEFT)) & ~F.contains(body, F.lit(RIGHT))
    cut = F.split(F.regexp_replace(body, f"({PATTERN})", f"{LEFT}$1{RIGHT}"), f"[{LEFT}{RIGHT}]", -1)
    every = lambda c, odd: F.filter(c, lambda _, i: i % 2 == odd)
    out = docs.withColumn("__cut", F.when(plain, cut))
    out = out.withColumn("__found", F.when(plain, every("__cut", 1)).otherwise(F.regexp_extract_all(body, F.lit(PATTERN), F.lit(0))))
    judged = F.transform("__found", lambda x: named(kind_of(x), lambda k: F.struct(k.alias("kind"), x.alias("found"), F.coalesce(pseudonym(x, k, key), x).alias("pseudonym"))))
    out = out.withColumn("__judged", F.when(F.size("__found") > 0, judged).otherwise(F.array().cast(kind)))
    pieces = F.when(plain, every("__cut", 0)).otherwise(F.split(body, PATTERN, -1))
    # there is one piece more than findings
    woven = F.flatten(F.zip_with(pieces, F.col("__judged"), lambda p, j: F.array(p, F.coalesce(j["pseudonym"], F.lit("")))))
    out = out.withColumn(text, F.when(F.size("__judged") > 0, F.array_join(woven, "")).otherwise(body))
    out = out.withColumn("pii", F.filter("__judged", lambda j: j["kind"].isNotNull()))
    return out.drop("__cut", "__found", "__judged")


def op9_feistel_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = pseudonymize(read_table(spark, sf_dir, "documents").select("doc_id", "text"), key=session_key(spark))
    count = lambda k: F.size(F.filter("pii", lambda p: p["kind"] == F.lit(k))).cast("long").alias(f"n_{k}")
    return done.select("doc_id", F.size("pii").cast("long").alias("n_found"), *map(count, KINDS), "text")


QUERIES = {"op9_feistel_pii": op9_feistel_pii}
ORACLE_SQL: dict[str, str] = {}
