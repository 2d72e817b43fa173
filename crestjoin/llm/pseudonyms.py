"""Format-preserving pseudonyms for personal data, in DataFrame operations only.

Payment card numbers (13 to 19 digits that pass the Luhn test), other long digit strings of that shape, telephone
numbers, IPv4 addresses with octets up to 255, and dates that exist are replaced by keyed Feistel permutations of their
digits: equal values get equal pseudonyms in every document, different values different ones, and length, separators and
validity stay (a card gets a new Luhn digit, an address octets up to 255, a date another real day between the years
1900 and 2099, found by cycle walking).  Mail addresses keep their domain and get a keyed name; secrets written as
``key = "hex"`` get keyed hex of their length.

Null texts stay null, empty ones empty; whatever fails its validation stays as it is (except digit strings of card
shape, which are permuted without a Luhn digit).  Repeated rows change alike.  Other columns pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAIL = r"[A-Za-z0-9._%+\-]+@[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)+"
ADDRESS = r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d.]*\d)"
SECRET = r"(?<![0-9a-f])[0-9a-f]{32,64}(?![0-9a-f])"
PHONE = r"\+\d{1,3}[ \-]?\(?\d{2,4}\)?(?:[ \-]?\d{2,4}){2,3}(?!\d)"
DATE = r"(?<!\d)(?:\d{4}-\d{2}-\d{2}|\d{2}[./]\d{2}[./]\d{4})(?!\d)"
CARD = r"(?<!\d)\d(?:[ \-]?\d){12,18}(?!\d)"
#: In the order in which they are tried at one place.
KINDS = (("mail", MAIL), ("address", ADDRESS), ("date", DATE), ("phone", PHONE), ("secret", SECRET), ("card", CARD))
ANY = "|".join(f"(?:{p})" for _, p in KINDS)
ROUNDS = 8
FIRST_DAY, DAYS = "1900-01-01", 73_049


def keyed(key: str, *parts: Column) -> Column:
    """A round function that tells nothing without the key: 60 bits of a SHA-256 digest of the key and the parts."""
    return F.conv(F.substring(F.sha2(F.concat_ws("|", F.lit(key), *[p.cast("string") for p in parts]), 256), 1, 15), 16, 10).cast("long")


def feistel(left: Column, right: Column, a: str, b: str, key: str) -> Column:
    """Struct (l, r): l below a and r below b, permuted by ROUNDS keyed rounds."""
    start = F.struct(left.cast("long").alias("l"), right.cast("long").alias("r"))
    return F.reduce(
        F.sequence(F.lit(0), F.lit(ROUNDS - 1)),
        start,
        lambda s, i: F.when(i % 2 == 0, F.struct(F.pmod(s["l"] + F.pmod(keyed(key, i, s["r"]), F.expr(a)), F.expr(a)).alias("l"), s["r"].alias("r"))).otherwise(
            F.struct(s["l"].alias("l"), F.pmod(s["r"] + F.pmod(keyed(key, i, s["l"]), F.expr(b)), F.expr(b)).alias("r"))
        ),
    )


def luhn(digits: Column) -> Column:
    """Sum of the Luhn test over a digit string; the last digit counts once."""
    n = F.length(digits)
    each = F.transform(F.sequence(F.lit(1), n), lambda i: F.struct(F.substring(digits, i, F.lit(1)).cast("int").alias("d"), ((n - i) % 2 == 1).alias("twice")))
    return F.reduce(each, F.lit(0), lambda s, x: s + F.when(x["twice"], F.when(x["d"] * 2 > 9, x["d"] * 2 - 9).otherwise(x["d"] * 2)).otherwise(x["d"]))


def permuted_digits(digits: Column, key: str) -> Column:
    """A digit string of 2 to 36 digits, permuted among those of its length."""
    n = F.length(digits)
    half = F.floor(n / 2).cast("int")
    box = F.transform(
        F.array(F.struct(half.alias("h"), (n - half).alias("k"), F.substring(digits, F.lit(1), half).cast("long").alias("l"), F.substring(digits, half + 1, n).cast("long").alias("r"))),
        lambda x: F.struct(
            x["h"].alias("h"),
            x["k"].alias("k"),
            F.reduce(
                F.sequence(F.lit(0), F.lit(ROUNDS - 1)),
                F.struct(x["l"].alias("l"), x["r"].alias("r")),
                lambda s, i: F.struct(
                    F.when(i % 2 == 0, F.pmod(s["l"] + F.pmod(keyed(key, n, i, s["r"]), F.pow(F.lit(10), x["h"]).cast("long")), F.pow(F.lit(10), x["h"]).cast("long"))).otherwise(s["l"]).alias("l"),
                    F.when(i % 2 == 1, F.pmod(s["r"] + F.pmod(keyed(key, n, i, s["l"]), F.pow(F.lit(10), x["k"]).cast("long")), F.pow(F.lit(10), x["k"]).cast("long"))).otherwise(s["r"]).alias("r"),
                ),
            ).alias("s"),
        ),
    )[0]
    return F.transform(F.array(box), lambda b: F.concat(F.lpad(b["s"]["l"].cast("string"), b["h"], F.lit("0")), F.lpad(b["s"]["r"].cast("string"), b["k"], F.lit("0"))))[0]


def poured(template: Column, digits: Column) -> Column:
    """The template with its digits replaced, in order, by those given."""
    step = F.reduce(
        F.filter(F.split(template, ""), lambda c: c != ""),
        F.struct(F.lit("").alias("out"), F.lit(1).alias("at")),
        lambda s, c: F.when(c.rlike("[0-9]"), F.struct(F.concat(s["out"], F.substring(digits, s["at"], F.lit(1))).alias("out"), (s["at"] + 1).alias("at"))).otherwise(F.struct(F.concat(s["out"], c).alias("out"), s["at"].alias("at"))),
    )
    return step["out"]


def let(value: Column, use) -> Column:
    """use(value) with the value computed once."""
    return F.transform(F.array(value), use)[0]


def card(m: Column, key: str) -> Column:
    def change(d: Column) -> Column:
        payload = F.substring(d, F.lit(1), F.length(d) - 1)
        valid = let(permuted_digits(payload, key), lambda p: F.concat(p, F.pmod(F.lit(10) - F.pmod(luhn(F.concat(p, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string")))
        return F.when(luhn(d) % 10 == 0, valid).otherwise(let(permuted_digits(payload, key), lambda p: F.concat(p, F.pmod(F.substring(d, -1, 1).cast("int") + F.pmod(luhn(F.concat(p, F.lit("0"))) - luhn(F.concat(payload, F.lit("0"))), F.lit(10)) * -1, F.lit(10)).cast("string"))))

    return let(F.regexp_replace(m, "[^0-9]", ""), lambda d: poured(m, let(change(d), lambda x: x)))


def address(m: Column, key: str) -> Column:
    def change(o: Column) -> Column:
        mixed = feistel(o[0] * 256 + o[1], o[2] * 256 + o[3], "65536L", "65536L", key + "a")
        return F.when(F.forall(o, lambda x: x <= 255), let(mixed, lambda s: F.concat_ws(".", F.floor(s["l"] / 256), s["l"] % 256, F.floor(s["r"] / 256), s["r"] % 256))).otherwise(m)

    return let(F.transform(F.split(m, r"\."), lambda x: x.cast("int")), change)


def date(m: Column, key: str) -> Column:
    iso = m.rlike("^[0-9]{4}")
    day = F.datediff(F.coalesce(F.try_to_date(m, "yyyy-MM-dd"), F.try_to_date(F.translate(m, "/", "."), "dd.MM.yyyy")), F.lit(FIRST_DAY).cast("date"))
    walk = lambda d: F.reduce(  # noqa: E731  a permutation of 2**17 numbers, applied until it falls on a day
        F.sequence(F.lit(1), F.lit(64)),
        F.struct(d.alias("day"), F.lit(False).alias("done")),
        lambda s, i: F.when(s["done"], s).otherwise(
            let(feistel(F.shiftright(s["day"], 8), s["day"] % 256, "512L", "256L", key + "d"), lambda x: F.struct((x["l"] * 256 + x["r"]).cast("int").alias("day"), (x["l"] * 256 + x["r"] < DAYS).alias("done")))
        ),
    )["day"]
    write = lambda d: F.when(iso, F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), d), "yyyy-MM-dd")).otherwise(poured(m, F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), d), "ddMMyyyy")))
    return let(day, lambda d: F.when(d.isNotNull() & (d >= 0) & (d < DAYS), let(walk(d), write)).otherwise(m))


def phone(m: Column, key: str) -> Column:
    """All digits but the country code (up to the first separator) are permuted."""
    head = F.regexp_extract(m, r"^\+\d{1,3}(?=[ \-(])", 0)
    return let(F.struct(head.alias("h"), F.expr("null").cast("string").alias("x")), lambda s: F.concat(s["h"], let(F.substring(m, F.length(s["h"]) + 1, F.length(m)), lambda rest: let(F.regexp_replace(rest, "[^0-9]", ""), lambda d: poured(rest, permuted_digits(d, key + "p"))))))


def mail(m: Column, key: str) -> Column:
    return F.concat(F.lit("user"), F.substring(F.sha2(F.concat(F.lit(key + "m"), F.lower(m)), 256), 1, 24), F.regexp_extract(m, "@.*$", 0))


def secret(m: Column, key: str) -> Column:
    return F.substring(F.sha2(F.concat(F.lit(key + "s"), m), 256), F.lit(1), F.length(m))


def replaced(m: Column, key: str) -> Column:
    full = lambda p: m.rlike(f"^(?:{p})$")
    makers = {"mail": mail, "address": address, "date": date, "phone": phone, "secret": secret, "card": card}
    out = m
    for kind, pattern in reversed(KINDS):
        bare = pattern.replace(r"(?<!\d)", "").replace(r"(?!\d)", "").replace(r"(?<![\d.])", "").replace(r"(?![\d.]*\d)", "").replace("(?<![0-9a-f])", "").replace("(?![0-9a-f])", "")
        out = F.when(full(bare), makers[kind](m, key)).otherwise(out)
    return out


def pseudonymise(docs: DataFrame, key: str, column: str = "text") -> DataFrame:
    """``docs`` with the column rewritten and ``n_replaced`` = how many places matched a pattern (a column of that name that
    ``docs`` has already is replaced).  The key is the caller's secret."""
    hit = F.col(column).rlike("[0-9@]") & F.col(column).rlike(ANY)
    pieces = F.split(F.col(column), ANY, -1)
    found = F.regexp_extract_all(F.col(column), F.lit(ANY), F.lit(0))
    held = "_found"
    while held in docs.columns:
        held += "_"
    rows = docs.withColumn(held, F.when(hit, found))
    new = F.transform(held, lambda m: replaced(m, key))
    joined = let(F.struct(pieces.alias("p"), new.alias("n")), lambda s: F.concat_ws("", F.flatten(F.zip_with(s["p"], s["n"], lambda p, n: F.array(p, F.coalesce(n, F.lit("")))))))
    return rows.withColumn(column, F.when(F.col(held).isNull(), F.col(column)).otherwise(joined)).withColumn("n_replaced", F.greatest(F.lit(0), F.coalesce(F.size(held), F.lit(0))).cast("long")).drop(held)
