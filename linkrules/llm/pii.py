"""Format-preserving pseudonyms for validated numbers and dates.

Personal values are found by one pattern, validated (check digits, calendar, ranges) and replaced by a keyed
permutation of the values of the same format: the result is valid too, equal values get equal pseudonyms in all
documents, and the holder of the key can invert it. Everything is DataFrame functions; a text without digits, at
signs and plus signs is never searched.

Two Feistel networks do the work. Character strings are halved and every character is shifted within its own class
(digit, lower case, upper case) by an amount that depends on the other half. Values with a dense numbering (dates,
addresses) are split into two numbers of fixed ranges that are shifted in turn.
"""

from __future__ import annotations

import re
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.functions.binding import let

ROUNDS = 8
CLASSES = ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
HEX = ("0123456789abcdef",)

#: Formats, in the order in which they are tried at a place.
FORMATS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "secret": r"(?<=(?:token|secret|password|api_key|apikey) {0,2}[=:] {0,2}[\"'])(?=[A-Za-z_/+-]*\d)(?=[A-Z0-9_/+-]*[a-z])[A-Za-z0-9_/+-]{16,}",
    "address": r"(?<![\w.])\d{1,3}(?:\.\d{1,3}){3}(?![\w]|\.\d)",
    "iso_date": r"(?<![\w./-])\d{4}-\d{2}-\d{2}(?:(?![\w-])|(?=T\d{2}:\d{2}))",
    "day_date": r"(?<![\w./-])(?:\d{1,2}\.\d{1,2}\.\d{4}|\d{1,2}/\d{1,2}/\d{4})(?![\w]|[./-]\d)",
    "social": r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
    "account": r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?!\w)",
    "phone": r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{2,4}\)|\d{2,4})(?:[ .-]?\d{2,4}){2,4}(?!\w)|(?<![\w(])\(\d{3}\) ?\d{3}-\d{4}(?!\w)|(?<![\w-])\d{3}-\d{3}-\d{4}(?![\w-])",
    "card": r"(?<![\w.-])\d(?:[ -]?\d){12,18}(?![\w-])",
}
PATTERN = "|".join(FORMATS.values())
#: Country calling codes of one and two digits; all others have three.
CALLING = r"^(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|\d{3})"
_FIRST_DAY, _DAYS = "1900-01-01", 73049  # through 2099-12-31


def _whole(name: str) -> str:
    """The format as a test of a value that the union found, without what stands around it."""
    bare = FORMATS[name]
    if name == "secret":
        return r"^(?=.*[a-z])(?=.*\d)[A-Za-z0-9_/+-]{16,}$"  # what the other formats never hold
    return "^(?:" + re.sub(r"\(\?(?:<!|!)(?:[^()\[\]]|\[[^\]]*\]|\\.)*\)", "", bare) + ")$"


def chars(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def _shift(c: Column, by: Column, classes: tuple[str, ...]) -> Column:
    """A character moved within its class; one of no class stays."""
    out = c
    for alphabet in classes:
        at = F.instr(F.lit(alphabet), c)
        moved = F.substring(F.lit(alphabet), F.pmod(at - 1 + by, F.lit(len(alphabet))) + 1, F.lit(1))
        out = F.when((c != "") & (at > 0), moved).otherwise(out)
    return out


def feistel_text(s: Column, key: Column, tweak: str | Column, inverse: bool = False, classes: tuple[str, ...] = CLASSES) -> Column:
    """A keyed permutation of the strings with the same characters' classes at the same places."""
    half = F.floor(F.length(s) / 2).cast("int")
    start = F.struct(chars(F.substring(s, F.lit(1), half)).alias("a"), chars(F.substring(s, half + 1, F.length(s))).alias("b"))
    sign = -1 if inverse else 1

    def turn(c: Column, r: Column) -> Column:
        # odd rounds change the first part by the second, even rounds the second by the first
        def moved(target: Column, other: Column) -> Column:
            digest = F.sha2(F.concat_ws("|", key, F.lit(tweak), r.cast("string"), F.array_join(other, "")), 512)
            return let(digest, lambda d: F.transform(target, lambda x, i: _shift(x, sign * F.conv(F.substring(d, i % 32 * 4 + 1, F.lit(4)), 16, 10).cast("int"), classes)))

        return F.when(r % 2 == 1, F.struct(moved(c["a"], c["b"]).alias("a"), c["b"].alias("b"))).otherwise(F.struct(c["a"].alias("a"), moved(c["b"], c["a"]).alias("b")))

    order = F.sequence(F.lit(ROUNDS), F.lit(1)) if inverse else F.sequence(F.lit(1), F.lit(ROUNDS))
    return F.aggregate(order, start, turn, lambda c: F.concat(F.array_join(c["a"], ""), F.array_join(c["b"], "")))


def feistel_number(x: Column, left: int, right: int, key: Column, tweak: str, inverse: bool = False) -> Column:
    """A keyed permutation of 0 .. left * right - 1."""
    start = F.struct(F.floor(x / right).cast("long").alias("a"), (x % right).cast("long").alias("b"))

    def turn(c: Column, r: Column) -> Column:
        def prf(v: Column, n: int) -> Column:
            digest = F.sha2(F.concat_ws("|", key, F.lit(tweak), r.cast("string"), v.cast("string")), 256)
            by = F.pmod(F.conv(F.substring(digest, 1, 15), 16, 10).cast("long"), F.lit(n))
            return -by if inverse else by

        return F.when(r % 2 == 1, F.struct(F.pmod(c["a"] + prf(c["b"], left), F.lit(left)).alias("a"), c["b"].alias("b"))).otherwise(
            F.struct(c["a"].alias("a"), F.pmod(c["b"] + prf(c["a"], right), F.lit(right)).alias("b"))
        )

    order = F.sequence(F.lit(ROUNDS), F.lit(1)) if inverse else F.sequence(F.lit(1), F.lit(ROUNDS))
    return F.aggregate(order, start, turn, lambda c: c["a"] * right + c["b"])


def digits_of(s: Column) -> Column:
    return F.regexp_replace(s, r"\D", "")


def put_digits(form: Column, digits: Column) -> Column:
    """The form with its digits replaced one by one."""
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))
    return F.aggregate(
        chars(form),
        start,
        lambda c, x: F.when(x.rlike(r"^\d$"), F.struct(F.concat(c["out"], F.substring(digits, c["at"], F.lit(1))).alias("out"), (c["at"] + 1).alias("at"))).otherwise(
            F.struct(F.concat(c["out"], x).alias("out"), c["at"].alias("at"))
        ),
        lambda c: c["out"],
    )


def luhn_sum(digits: Column) -> Column:
    """The check sum of a number, the last digit counted once."""
    return F.aggregate(
        F.transform(chars(F.reverse(digits)), lambda x, i: let(x.cast("int") * F.when(i % 2 == 1, F.lit(2)).otherwise(F.lit(1)), lambda y: F.when(y > 9, y - 9).otherwise(y))),
        F.lit(0),
        lambda a, x: a + x,
    )


def mod97(s: Column) -> Column:
    """An account number's remainder, letters read as 10 to 35."""
    return F.aggregate(
        chars(s),
        F.lit(0).cast("long"),
        lambda a, c: F.when(c.rlike(r"^\d$"), (a * 10 + F.ascii(c) - 48) % 97).otherwise((a * 100 + F.ascii(c) - 55) % 97),
    )


def _day(year: Column, month: Column, day: Column) -> Column:
    return F.datediff(F.try_to_date(F.concat_ws("-", F.lpad(year, 4, "0"), F.lpad(month, 2, "0"), F.lpad(day, 2, "0")), "yyyy-MM-dd"), F.lit(_FIRST_DAY).cast("date"))


def _new_day(day: Column, key: Column) -> Column:
    """Another day of the range: the permutation of 271 * 270 numbers is followed until it comes back to the range."""
    step = lambda c, r: F.when((c >= 0) & (c < _DAYS), c).otherwise(feistel_number(F.when(c < 0, -c - 1).otherwise(c), 271, 270, key, "date"))
    moved = F.aggregate(F.sequence(F.lit(1), F.lit(8)), -day.cast("long") - 1, step)
    return F.date_add(F.lit(_FIRST_DAY).cast("date"), moved.cast("int"))


def _formats(key: Column) -> dict:
    """Format -> (is it valid, its pseudonym), both functions of the value found."""

    def octets(s: Column) -> Column:
        return F.transform(F.split(s, r"\."), lambda x: x.cast("int"))

    def address(s: Column) -> Column:
        number = F.aggregate(octets(s), F.lit(0).cast("long"), lambda a, x: a * 256 + x)
        return let(feistel_number(number, 65536, 65536, key, "address"), lambda n: F.concat_ws(".", *(F.floor(n / 256**k).cast("long").bitwiseAND(F.lit(255)).cast("string") for k in (3, 2, 1, 0))))

    def card(s: Column) -> Column:
        def new(d: Column) -> Column:
            middle = feistel_text(F.substring(d, F.lit(2), F.length(d) - 2), key, "card")
            head = F.concat(F.substring(d, 1, 1), middle)
            return let(head, lambda h: F.concat(h, F.pmod(-luhn_sum(F.concat(h, F.lit("0"))), F.lit(10)).cast("string")))

        return put_digits(s, let(digits_of(s), lambda d: new(d)))

    def account(s: Column) -> Column:
        def new(d: Column) -> Column:
            body = feistel_text(F.substring(d, F.lit(5), F.length(d)), key, "account")
            return let(body, lambda b: F.concat(F.substring(d, 1, 2), F.lpad((98 - mod97(F.concat(b, F.substring(d, 1, 2), F.lit("00")))).cast("string"), 2, "0"), b))

        def spaced(d: Column) -> Column:
            start = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))
            return F.aggregate(
                chars(s),
                start,
                lambda c, x: F.when(x == " ", F.struct(F.concat(c["out"], x).alias("out"), c["at"].alias("at"))).otherwise(
                    F.struct(F.concat(c["out"], F.substring(d, c["at"], F.lit(1))).alias("out"), (c["at"] + 1).alias("at"))
                ),
                lambda c: c["out"],
            )

        return let(let(F.replace(s, F.lit(" "), F.lit("")), lambda d: new(d)), lambda d: spaced(d))

    def phone(s: Column) -> Column:
        # all spellings of a number have the same code and digits; one without a code is read with the code 1
        def new(d: Column) -> Column:
            code = F.when(s.startswith("+"), F.regexp_extract(d, CALLING, 0)).otherwise(F.lit(""))
            tweak = F.concat(F.lit("phone"), F.when(code == "", F.lit("1")).otherwise(code))
            return F.concat(code, feistel_text(F.substring(d, F.length(code) + 1, F.length(d)), key, tweak))

        return put_digits(s, let(digits_of(s), lambda d: new(d)))

    def social(s: Column) -> Column:
        area, group, serial = (F.substring(s, *x).cast("long") for x in ((1, 3), (5, 2), (8, 4)))
        index = (area - 1 - F.when(area > 666, F.lit(1)).otherwise(F.lit(0))) * (99 * 9999) + (group - 1) * 9999 + serial - 1

        def form(n: Column) -> Column:
            a = F.floor(n / (99 * 9999)).cast("long") + 1
            a = F.when(a >= 666, a + 1).otherwise(a)
            return F.concat_ws("-", F.lpad(a.cast("string"), 3, "0"), F.lpad((F.floor(n / 9999) % 99 + 1).cast("string"), 2, "0"), F.lpad((n % 9999 + 1).cast("string"), 4, "0"))

        return let(feistel_number(index, 898, 99 * 9999, key, "social"), lambda n: form(n))

    def iso(s: Column) -> Column:
        return _day(F.substring(s, 1, 4), F.substring(s, 6, 2), F.substring(s, 9, 2))

    def part(s: Column, k: int) -> Column:
        return F.get(F.split(s, "[./]"), F.lit(k))

    def day_first(s: Column) -> Column:
        return F.coalesce(_day(part(s, 2), part(s, 1), part(s, 0)), _day(part(s, 2), part(s, 0), part(s, 1)))

    def day_date(s: Column) -> Column:
        first = _day(part(s, 2), part(s, 1), part(s, 0)).isNotNull()
        sep = F.regexp_extract(s, "[./]", 0)

        def form(d: Column) -> Column:
            day, month = F.lpad(F.dayofmonth(d).cast("string"), 2, "0"), F.lpad(F.month(d).cast("string"), 2, "0")
            return F.when(first, F.concat(day, sep, month, sep, F.year(d))).otherwise(F.concat(month, sep, day, sep, F.year(d)))

        return let(_new_day(day_first(s), key), lambda d: form(d))

    inside = lambda d: d.isNotNull() & (d >= 0) & (d < _DAYS)
    local = lambda s: F.substring_index(s, "@", 1)
    return {
        "email": (lambda s: F.lit(True), lambda s: F.concat(feistel_text(local(s), key, "email"), F.lit("@"), F.substring_index(s, "@", -1))),
        "secret": (lambda s: F.lit(True), lambda s: F.when(s.rlike("^[0-9a-f]+$"), feistel_text(s, key, "hex", classes=HEX)).otherwise(feistel_text(s, key, "secret"))),
        "address": (lambda s: F.forall(octets(s), lambda x: x < 256), address),
        "iso_date": (lambda s: inside(iso(s)), lambda s: F.date_format(_new_day(iso(s), key), "yyyy-MM-dd")),
        "day_date": (lambda s: inside(day_first(s)), day_date),
        "social": (lambda s: ~s.rlike(r"^(?:000|666|9)|^\d{3}-00|0000$"), social),
        "account": (lambda s: let(F.replace(s, F.lit(" "), F.lit("")), lambda d: mod97(F.concat(F.substring(d, F.lit(5), F.length(d)), F.substring(d, 1, 4))) == 1), account),
        "phone": (lambda s: F.length(digits_of(s)).between(7, 15), phone),
        "card": (lambda s: let(digits_of(s), lambda d: (luhn_sum(d) % 10 == 0) & ~d.rlike(r"^0+$")), card),
    }


def kind_of(s: Column) -> Column:
    """The format of a value that the pattern found, or null if it is not valid in any."""
    out = F.lit(None).cast("string")
    for name, (valid, _) in reversed(_formats(F.lit("")).items()):
        out = F.when(s.rlike(_whole(name)), F.when(valid(s), F.lit(name)).otherwise(out)).otherwise(out)
    return out


def readings(s: Column) -> Column:
    """(pre, mid, post): the ways to read what the pattern found, the longest first.

    A card or account number may stand beside other groups of digits or capitals, so up to three groups are cut off at
    the end or two at the front.
    """
    whole = F.struct(F.lit("").alias("pre"), s.alias("mid"), F.lit("").alias("post"))

    def cut(pattern: str, front: bool) -> Column:
        off = F.regexp_extract(s, pattern, 0)
        n = F.length(off)
        if front:
            return F.struct(off.alias("pre"), F.substring(s, n + 1, F.length(s)).alias("mid"), F.lit("").alias("post"))
        return F.struct(F.lit("").alias("pre"), F.substring(s, F.lit(1), F.length(s) - n).alias("mid"), off.alias("post"))

    tails = [cut(r"(?:[ -][0-9A-Z]+){%d}$" % k, False) for k in (1, 2, 3)]
    heads = [cut(r"^(?:[0-9A-Z]+[ -]){%d}" % k, True) for k in (1, 2)]
    grouped = s.rlike(r"^[0-9A-Z]+(?:[ -][0-9A-Z]+)+$")
    return F.when(grouped, F.filter(F.array(whole, *tails, *heads), lambda o: F.length(o["mid"]) >= 10)).otherwise(F.array(whole))


def pseudonym(s: Column, key: Column) -> Column:
    """The pseudonym of a value; the value itself where no reading of it is valid."""
    forms = _formats(key)
    put = lambda mid, kind: reduce(lambda out, name: F.when(kind == name, forms[name][1](mid)).otherwise(out), forms, mid)
    read = F.transform(readings(s), lambda o: F.struct(o["pre"].alias("pre"), o["mid"].alias("mid"), o["post"].alias("post"), kind_of(o["mid"]).alias("kind")))
    valid = F.get(F.filter(read, lambda o: o["kind"].isNotNull()), F.lit(0))
    return let(valid, lambda o: F.when(o.isNull(), s).otherwise(F.concat(o["pre"], put(o["mid"], o["kind"]), o["post"])))


def with_key(docs: DataFrame, key: str) -> DataFrame:
    """The rows with the key as column key__, from a table of one row, so that no plan shows it."""
    spark = docs.sparkSession
    return docs.join(F.broadcast(spark.createDataFrame([(key,)], "key__ string")), F.lit(True))


def pseudonymise(docs: DataFrame, key: str, text: str = "text", found: str | None = None) -> DataFrame:
    """The rows of docs with pseudonyms in their texts; `found` names a column for the number of values replaced.

    Null texts stay null, texts without values stay as they are, each value is replaced wherever it stands, and
    repeated rows get equal results; texts of any length are searched whole. Other columns pass through, whatever
    their names but for key__, values__ and fresh__. An empty table gives no rows. An empty key is refused.
    """
    if not key:
        raise ValueError("a pseudonym needs a key")
    maybe = F.coalesce(F.col(text).rlike(r"\d|@|(?:token|secret|password|api_key|apikey) {0,2}[=:]"), F.lit(False))
    values = F.when(maybe, F.regexp_extract_all(F.col(text), F.lit(PATTERN), F.lit(0))).otherwise(F.array().cast("array<string>"))
    rows = with_key(docs, key).withColumn("values__", values)
    fresh = F.transform("values__", lambda s: pseudonym(s, F.col("key__")))
    joined = lambda new: F.array_join(F.zip_with(F.split(F.col(text), PATTERN), new, lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")
    # a separate step for the pseudonyms, which are counted and put in
    rows = rows.withColumn("fresh__", F.when(F.size("values__") > 0, fresh))
    out = rows.withColumn(text, F.when(F.size("values__") > 0, joined(F.col("fresh__"))).otherwise(F.col(text)))
    if found:
        changed = F.size(F.filter(F.zip_with("values__", "fresh__", lambda a, b: a != b), lambda x: x))
        out = out.withColumn(found, F.when(F.size("values__") > 0, changed).otherwise(F.lit(0)).cast("long"))
    return out.drop("values__", "fresh__", "key__")


#: Session setting that names the key; Spark hides the values of settings with "secret" in their names.
SETTING = "spark.linkrules.pii.secret"
PUBLIC_KEY = "a public key for tests and for the registered query; it protects nothing"


def session_key(spark: SparkSession) -> str:
    """The key that the session names, else the public one, which serves the registered query and pipeline only."""
    return spark.conf.get(SETTING, None) or PUBLIC_KEY


def apply(docs: DataFrame, key: str) -> DataFrame:
    """The documents with pseudonyms in their texts and n_chars to match; see pseudonymise."""
    out = pseudonymise(docs, key)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return pseudonymise(docs.select("doc_id", "text"), session_key(spark), found="n_values")
