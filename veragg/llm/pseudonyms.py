"""Format-preserving pseudonyms for personal numbers and dates.

Numbers that stand in a text and are valid of their kind are permuted within their format by a keyed Feistel network over
Z_a x Z_b, whose product is exactly the number of values of the format: a permutation, so equal values get equal pseudonyms
in all documents and different values different ones, and each pseudonym is again valid. Mail addresses have no fixed number
of values; their local part is replaced by a keyed digest. Everything runs in DataFrame expressions.

Kinds: mail; phone (ten digits in groups of three, three and four); card (13 to 19 digits with a right check digit,
which is computed anew); ip (four octets); ssn (area, group and serial that are issued); date (year-month-day with - and
day/month/year with /, from 1725 to 2124, the 146,097 days of four centuries).

Defined cases. Null stays null and empty stays empty. What looks like a number but is not valid stays as it is. A slashed
date is read day first, month first if that is the only way. Repeated rows get equal texts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let

ROUNDS = 10
FIRST_DAY, DAYS = "1725-01-01", (189, 773)  # 189 * 773 = 146,097

# How values of each kind are written. Runs are possessive and fenced, so a scan is linear in the text. Repeated
# groups are possessive, too: the matcher repeats those in a loop, while it recurses for greedy ones and a long text would end
# its stack.
MAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
PHONE = r"(?<![0-9])(?:\+?1[ .-]?)?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])"
CARD = r"(?<![0-9])(?:[0-9]{13,19}|[0-9]{4} [0-9]{4} [0-9]{4} [0-9]{4}|[0-9]{4}-[0-9]{4}-[0-9]{4}-[0-9]{4})(?![0-9])"
ADDRESS = r"(?<![0-9.])[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}(?![0-9]|\.[0-9])"
SOCIAL = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
DAY = r"(?<![0-9-])[0-9]{4}-[0-9]{2}-[0-9]{2}(?![0-9-])|(?<![0-9/])[0-9]{2}/[0-9]{2}/[0-9]{4}(?![0-9/])"
ANY = "|".join([MAIL, PHONE, CARD, ADDRESS, SOCIAL, DAY])

KINDS = ("mail", "phone", "card", "ip", "ssn", "date")


def _prf(key: Column, kind: str, i: Column, value: Column) -> Column:
    said = F.concat_ws(":", key, F.lit(kind), i.cast("string"), value.cast("string"), key)
    return F.conv(F.substring(F.sha2(said, 256), 1, 12), 16, 10).cast("long")


def feistel(number: Column, a: Column, b: Column, key: Column, kind: str) -> Column:
    """A keyed permutation of 0 .. a*b-1."""
    start = F.struct(_div(number, b).alias("l"), (number % b).cast("long").alias("r"))

    def step(s: Column, i: Column) -> Column:
        even = F.struct(((s["l"] + _prf(key, kind, i, s["r"])) % a).alias("l"), s["r"].alias("r"))
        odd = F.struct(s["l"].alias("l"), ((s["r"] + _prf(key, kind, i, s["l"])) % b).alias("r"))
        return F.when(i % 2 == 0, even).otherwise(odd)

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, step, lambda s: s["l"] * b + s["r"])


def _div(x: Column, y: Column) -> Column:
    return F.call_function("div", x, y)


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def _number(text: Column, start: int, size: int) -> Column:
    return F.substring(text, start, size).cast("long")


def _written(number: Column, size) -> Column:
    return F.lpad(number.cast("string"), size, "0")


def luhn_total(digits: Column) -> Column:
    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, F.length(digits) - i + 1, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 1, d).when(d > 4, 2 * d - 9).otherwise(2 * d)

    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), add)


def _mail(m: Column, key: Column) -> Column:
    at = F.instr(m, "@")
    name = F.substring(F.sha2(F.concat_ws(":", key, F.lit("mail"), F.lower(m), key), 256), 1, 12)
    return F.concat(F.lit("u"), name, F.substring(m, at, F.length(m)))


def _phone(m: Column, key: Column) -> Column:
    shape = r"^(.*?)[0-9]{3}([^0-9]+)[0-9]{3}([^0-9]+)[0-9]{4}$"

    def made(d: Column) -> Column:
        return let(feistel(d.cast("long"), F.lit(100_000), F.lit(100_000), key, "phone"), lambda n: let(_written(n, 10), lambda x: F.concat(
            F.regexp_extract(m, shape, 1), F.substring(x, 1, 3), F.regexp_extract(m, shape, 2), F.substring(x, 4, 3), F.regexp_extract(m, shape, 3), F.substring(x, 7, 4))))

    return let(F.right(_digits(m), F.lit(10)), made)


def _card(m: Column, key: Column) -> Column:
    def made(d: Column) -> Column:
        size = F.length(d) - 1
        low = _div(size, F.lit(2)).cast("int")
        power = lambda n: F.rpad(F.lit("1"), n + 1, F.lit("0")).cast("long")
        body = let(F.substring(d, F.lit(1), size).cast("long"), lambda n: _written(feistel(n, power(size - low), power(low), key, "card"), size))
        whole = let(body, lambda x: F.concat(x, ((10 - luhn_total(F.concat(x, F.lit("0"))) % 10) % 10).cast("string")))
        mark = F.substring(m, 5, 1)
        grouped = let(whole, lambda w: F.concat_ws("", F.substring(w, 1, 4), mark, F.substring(w, 5, 4), mark, F.substring(w, 9, 4), mark, F.substring(w, 13, 4)))
        return F.when(luhn_total(d) % 10 != 0, m).when(mark.rlike("[0-9]"), whole).otherwise(grouped)

    return let(_digits(m), made)


def _ip(m: Column, key: Column) -> Column:
    def made(o: Column) -> Column:
        number = ((o[0] * 256 + o[1]) * 256 + o[2]) * 256 + o[3]
        new = let(feistel(number, F.lit(65_536), F.lit(65_536), key, "ip"), lambda n: F.concat_ws(".", *[(_div(n, F.lit(256**k)) % 256).cast("string") for k in (3, 2, 1, 0)]))
        return F.when(F.forall(o, lambda x: x < 256), new).otherwise(m)

    return let(F.transform(F.split(m, "\\."), lambda x: x.cast("long")), made)


def _ssn(m: Column, key: Column) -> Column:
    area, group, serial = _number(m, 1, 3), _number(m, 5, 2), _number(m, 8, 4)
    issued = (area > 0) & (area < 900) & (area != 666) & (group > 0) & (serial > 0)
    number = ((area - 1 - (area > 666).cast("long")) * 99 + group - 1) * 9_999 + serial - 1

    def made(n: Column) -> Column:
        x = _div(n, F.lit(99 * 9_999)) + 1
        return F.concat_ws("-", _written(x + (x >= 666).cast("long"), 3), _written(_div(n, F.lit(9_999)) % 99 + 1, 2), _written(n % 9_999 + 1, 4))

    return F.when(issued, let(feistel(number, F.lit(898 * 99), F.lit(9_999), key, "ssn"), made)).otherwise(m)


def _date(m: Column, key: Column) -> Column:
    def made(form: str):
        def shift(day: Column) -> Column:
            n = F.datediff(day, F.lit(FIRST_DAY).cast("date")).cast("long")
            new = F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), feistel(n, F.lit(DAYS[0]), F.lit(DAYS[1]), key, "date").cast("int")), form)
            return F.when((n >= 0) & (n < DAYS[0] * DAYS[1]), new)

        return let(F.try_to_timestamp(m, F.lit(form)).cast("date"), shift)

    return F.when(m.contains("-"), F.coalesce(made("yyyy-MM-dd"), m)).otherwise(F.coalesce(made("dd/MM/yyyy"), made("MM/dd/yyyy"), m))


def kind_of(m: Column) -> Column:
    """The kind of a match; the first of KINDS whose form it has."""
    forms = zip(KINDS, (MAIL, PHONE, CARD, ADDRESS, SOCIAL, DAY))
    out = F.lit(None).cast("string")
    for kind, form in reversed(list(forms)):
        out = F.when(m.rlike(f"^(?:{form})$"), F.lit(kind)).otherwise(out)
    return out


def pseudonym(m: Column, kind: Column, key: Column) -> Column:
    """What stands for a match; the match itself where it is not valid."""
    made = (_mail, _phone, _card, _ip, _ssn, _date)
    out = m
    for name, make in zip(KINDS, made):
        out = F.when(kind == name, make(m, key)).otherwise(out)
    return out


def keyed(docs: DataFrame, key: str) -> DataFrame:
    """docs with the key in a column __key. It comes from a subquery over one row: were it a literal, every plan, event log and
    page of the interface would show it."""
    return docs.withColumn("__key", docs.sparkSession.createDataFrame([(key,)], "key string").scalar())


def with_pseudonyms(docs: DataFrame, key: str) -> DataFrame:
    """docs with __new (the text with pseudonyms) and __kinds (the kinds of the replaced values, in order)."""
    text, secret = F.col("text"), F.col("__key")
    found = let(F.regexp_extract_all(text, F.lit(ANY), F.lit(0)), lambda ms: F.transform(ms, lambda m: let(kind_of(m), lambda k: F.struct(m.alias("old"), k.alias("kind"), pseudonym(m, k, secret).alias("new")))))
    none = F.array().cast("array<struct<old:string,kind:string,new:string>>")
    rows = keyed(docs, key).withColumn("__found", F.when(text.rlike("[0-9@]") & text.rlike(ANY), found).otherwise(none))
    joined = F.array_join(F.zip_with(F.split(text, ANY, -1), "__found", lambda p, f: F.concat(p, F.coalesce(f["new"], F.lit("")))), "")
    changed = F.filter("__found", lambda f: f["old"] != f["new"])
    return rows.withColumns({"__new": F.when(F.size("__found") > 0, joined).otherwise(text), "__kinds": F.transform(changed, lambda f: f["kind"])}).drop("__found", "__key")


def pseudonymised(docs: DataFrame, key: str) -> DataFrame:
    """docs with pseudonyms in its texts and the columns of docs."""
    return with_pseudonyms(docs, key).withColumn("text", F.col("__new")).select(*docs.columns)


def report(docs: DataFrame, key: str) -> DataFrame:
    """doc_id, text with pseudonyms, and how many values of each kind were replaced."""
    rows = with_pseudonyms(docs.select("doc_id", "text"), key)

    def count(kind: str) -> Column:
        return F.size(F.filter("__kinds", lambda k: k == kind)).cast("long").alias(f"n_{kind}")

    return rows.select("doc_id", F.col("__new").alias("text"), *[count(kind) for kind in KINDS])
