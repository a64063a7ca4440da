"""Format-preserving pseudonyms for personal data, in DataFrame expressions only.

Found: e-mail addresses, IBANs (mod-97 valid; only those whose body is digits without spaces), payment cards (13 to 19 digits in whole digit groups,
Luhn valid, whatever groups stand beside them), phone numbers in the 3-3-4 form, with or without a
country code (other national lengths are not), 3-2-4 identity numbers, IPv4 addresses (octets up to 255) and calendar dates
YYYY-MM-DD of 1900 to 2099.  The digits of a value pass through a keyed Feistel network over exactly their
format: cards and IBANs get new check digits, dates stay real dates, octets stay octets, separators stay.
The network is a permutation, so equal values stay equal in every document and different ones different.
The local part of an e-mail address, which has no fixed format, becomes a keyed digest; its domain stays.

Defined results: a null text stays null; values that fail their validation are left alone; the rest of a
text isn't changed.  Each text is cut once at its matches, so work follows its length.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

# The recognised formats, most specific first.
EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24}"
IBAN = r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}[0-9]{11,30}(?![A-Za-z0-9])"
PHONE = r"(?<![0-9])\+[0-9]{1,3}[ .-]?\(?[0-9]{3}\)?[ .-]?[0-9]{3}[ .-]?[0-9]{4}(?![0-9])|(?<![0-9])(?:\([0-9]{3}\) ?|[0-9]{3}[.-])[0-9]{3}[.-][0-9]{4}(?![0-9])"
IDENTITY = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
DATE = r"(?<![0-9-])(?:19|20)[0-9]{2}-(?:0[1-9]|1[0-2])-(?:0[1-9]|[12][0-9]|3[01])(?![0-9-])"
ADDRESS = r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])(?![0-9]|\.[0-9])"
CARD = r"(?<![0-9])(?:[0-9][ -]?){12,18}[0-9](?![0-9])"
# digit groups with 13 digits or more, searched for cards by groups; a group that another format goes on from isn't in it
RUN = r"(?<![0-9])(?=(?:[0-9][ -]?){12}[0-9])[0-9][0-9 -]*[0-9](?![0-9A-Za-z@_%+]|[.-][0-9A-Za-z])"
ANY = "(" + "|".join((EMAIL, IBAN, PHONE, IDENTITY, DATE, ADDRESS, RUN, CARD)) + ")"
BESIDE = "(" + "|".join((PHONE, IDENTITY, DATE)) + ")"
USUAL = (*(r"[0-9]{4}([ -]?)[0-9]{4}\2[0-9]{4}\2[0-9]{4}" + more for more in ("", r"\2[0-9]{3}")), r"[0-9]{4}([ -])[0-9]{6}\2[0-9]{5}", r"[0-9]{4}([ -])[0-9]{6}\2[0-9]{4}", "[0-9]{13,19}")
SPANS = tuple(f"(?:[0-9][ -]?){{{n - 1}}}[0-9]" for n in range(19, 12, -1))
DAYS = 73049  # 1900-01-01 to 2099-12-31

ROUNDS = 5


def _whole(pattern: str, value: Column) -> Column:
    return value.rlike(f"^(?:{pattern})$")


def feistel(x: Column, left: Column | int, right: Column | int, key: str, tag: str) -> Column:
    """A keyed permutation of [0, left * right): alternating additions to the two halves."""
    left, right = (F.lit(v).cast("long") if isinstance(v, int) else v for v in (left, right))

    def drawn(i: Column, side: str, half: Column) -> Column:
        text = F.concat_ws(":", F.lit(key), F.lit(tag), F.lit(side), i.cast("string"), half.cast("string"))
        return F.conv(F.substring(F.sha2(text, 256), 1, 12), 16, 10).cast("long")

    def turn(halves: Column, i: Column) -> Column:
        # nested structs keep each half evaluated once a round
        moved = F.transform(F.array(halves), lambda h: F.struct(F.pmod(h["a"] + drawn(i, "a", h["b"]), left).alias("a"), h["b"].alias("b")))
        return F.transform(moved, lambda h: F.struct(h["a"].alias("a"), F.pmod(h["b"] + drawn(i, "b", h["a"]), right).alias("b")))[0]

    start = F.struct(F.floor(x / right).cast("long").alias("a"), F.pmod(x, right).alias("b"))
    steps = F.sequence(F.lit(1), F.lit(ROUNDS))
    return F.aggregate(steps, start, turn, lambda h: h["a"] * right + h["b"])


def _power(n: Column) -> Column:
    return F.rpad(F.lit("1"), n + 1, "0").cast("long")


def permuted_digits(digits: Column, key: str, tag: str) -> Column:
    """A keyed permutation of the digit strings of one length (up to 36 digits, halves of up to 18)."""
    size = F.length(digits)
    low = F.floor(size / 2).cast("int")
    high = (size - low).cast("int")
    halves = F.struct(F.substring(digits, F.lit(1), high).cast("long").alias("a"), F.substring(digits, high + 1, low).cast("long").alias("b"))

    def drawn(i: Column, side: str, half: Column) -> Column:
        text = F.concat_ws(":", F.lit(key), F.lit(tag), size.cast("string"), F.lit(side), i.cast("string"), half.cast("string"))
        return F.conv(F.substring(F.sha2(text, 256), 1, 15), 16, 10).cast("long")

    def turn(h: Column, i: Column) -> Column:
        moved = F.transform(F.array(h), lambda h: F.struct(F.pmod(h["a"] + F.pmod(drawn(i, "a", h["b"]), _power(high)), _power(high)).alias("a"), h["b"].alias("b")))
        return F.transform(moved, lambda h: F.struct(h["a"].alias("a"), F.pmod(h["b"] + F.pmod(drawn(i, "b", h["a"]), _power(low)), _power(low)).alias("b")))[0]

    done = lambda h: F.concat(F.lpad(h["a"].cast("string"), high, "0"), F.lpad(h["b"].cast("string"), low, "0"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), halves, turn, done)


def _each_digit(digits: Column) -> Column:
    return F.transform(F.split(digits, "(?<=.)(?=.)"), lambda c: c.cast("int"))


def luhn_sum(digits: Column) -> Column:
    """The Luhn sum modulo 10 of a string whose last digit is the check digit."""
    def add(total: Column, d: Column, i: Column) -> Column:
        twice = F.when(F.pmod(i, F.lit(2)) == 1, d * 2).otherwise(d)
        return total + F.when(twice > 9, twice - 9).otherwise(twice)

    valued = F.transform(F.reverse(_each_digit(digits)), lambda d, i: add(F.lit(0), d, i))
    return F.pmod(F.aggregate(valued, F.lit(0), lambda a, v: a + v), F.lit(10))


def mod97(digits: Column) -> Column:
    return F.aggregate(_each_digit(digits), F.lit(0), lambda a, d: F.pmod(a * 10 + d, F.lit(97)))


def _iban_number(country: Column, body: Column, check: Column) -> Column:
    code = lambda i: (F.ascii(F.substring(country, i, 1)) - 55).cast("string")
    return F.concat(body, code(1), code(2), check)


def _refill(shape: Column, digits: Column) -> Column:
    """The digits written over the digits of `shape`, separators kept."""
    marks = F.split(shape, "(?<=.)(?=.)")
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("next"))

    def put(state: Column, mark: Column) -> Column:
        digit = mark.rlike("[0-9]")
        return F.struct(
            F.concat(state["out"], F.when(digit, F.substring(digits, state["next"], F.lit(1))).otherwise(mark)).alias("out"),
            (state["next"] + digit.cast("int")).alias("next"),
        )

    return F.aggregate(marks, start, put, lambda s: s["out"])


def _bind(value: Column, body) -> Column:
    """body(value) with `value` evaluated once."""
    return F.transform(F.array(value), body)[0]


def _is_card(v: Column) -> Column:
    return _whole(CARD, v) & (luhn_sum(F.regexp_replace(v, "[^0-9]", "")) == 0)


def _parted(value: Column, spans: tuple[str, ...]) -> Column:
    """`value` cut into filling and Luhn-valid spans of whole digit groups, the first that fits at each place."""
    start = F.struct(F.array().cast("array<string>").alias("out"), F.lit(1).alias("next"))

    def look(state: Column, i: Column) -> Column:
        here = F.substring(value, i, F.lit(38))
        fits = F.array(*[F.regexp_extract(here, f"^({p})(?![0-9])", 1) for p in spans])
        good = F.get(F.filter(fits, lambda c: (c != "") & (luhn_sum(F.regexp_replace(c, "[^0-9]", "")) == 0)), F.lit(0))
        opens = F.substring(value, i, F.lit(1)).rlike("[0-9]") & ((i == 1) | ~F.substring(value, i - 1, F.lit(1)).rlike("[0-9]"))
        put = lambda c: F.struct(F.concat(state["out"], F.array(F.substring(value, state["next"], i - state["next"]), c)).alias("out"), (i + F.length(c)).alias("next"))
        return _bind(F.when(opens & (i >= state["next"]), good), lambda c: F.when(c.isNull(), state).otherwise(put(c)))

    return F.aggregate(F.sequence(F.lit(1), F.length(value)), start, look, lambda s: F.concat(s["out"], F.array(F.substring(value, s["next"], F.length(value)))))


def segments(value: Column) -> Column:
    """A match as an array of values and filling: digit groups are searched for cards in the usual groupings, then for
    other spans of 13 to 19 digits in whole groups, then for the other formats."""
    def woven(v: Column) -> Column:
        return F.flatten(F.zip_with(F.split(v, BESIDE, -1), F.regexp_extract_all(v, F.lit(BESIDE), 1), lambda g, m: F.array(g, F.coalesce(m, F.lit("")))))

    def unless_card(v: Column, cut) -> Column:
        return F.when((F.length(v) == 0) | _is_card(v), F.array(v)).otherwise(cut(v))

    usual = _parted(value, USUAL)
    cards = F.flatten(F.transform(usual, lambda v: unless_card(v, lambda v: _parted(v, SPANS))))
    parts = F.flatten(F.transform(cards, lambda v: unless_card(v, woven)))
    return F.when(_whole(RUN + "|" + CARD, value), parts).otherwise(F.array(value))


def pseudonym(value: Column, key: str) -> Column:
    """The pseudonym of a value that matches one of the formats; other values come back unchanged."""
    digits = F.regexp_replace(value, "[^0-9]", "")

    def card(d: Column) -> Column:
        body = permuted_digits(F.substring(d, F.lit(1), F.length(d) - 1), key, "card")
        check = lambda b: F.concat(b, F.pmod(10 - luhn_sum(F.concat(b, F.lit("0"))), F.lit(10)).cast("string"))
        return F.when(luhn_sum(d) == 0, _refill(value, _bind(body, check))).otherwise(value)

    def iban(v: Column) -> Column:
        country, body = F.substring(v, 1, 2), F.substring(v, F.lit(5), F.length(v) - 4)
        made = permuted_digits(body, key, "iban")
        renew = lambda b: F.concat(country, F.lpad((98 - mod97(_iban_number(country, b, F.lit("00")))).cast("string"), 2, "0"), b)
        return F.when(mod97(_iban_number(country, body, F.substring(v, 3, 2))) == 1, _bind(made, renew)).otherwise(v)

    def phone(d: Column) -> Column:
        lead = F.length(d) - 10
        return _refill(value, F.concat(F.substring(d, F.lit(1), lead), permuted_digits(F.substring(d, lead + 1, F.lit(10)), key, "phone")))

    def date(v: Column) -> Column:
        day = F.datediff(F.try_to_date(v, "yyyy-MM-dd"), F.lit("1900-01-01").cast("date")).cast("long")
        # a domain of 271 * 270 slots; the few beyond the last day are walked on until a day is met
        walked = F.aggregate(F.sequence(F.lit(1), F.lit(16)), F.struct(day.alias("x"), F.lit(False).alias("ok")), lambda s, i: F.when(s["ok"], s).otherwise(_bind(feistel(s["x"], 271, 270, key, "date"), lambda y: F.struct(y.alias("x"), (y < DAYS).alias("ok")))), lambda s: s["x"])
        new = F.date_format(F.date_add(F.lit("1900-01-01").cast("date"), walked.cast("int")), "yyyy-MM-dd")
        return F.when(day.isNull(), v).otherwise(new)

    def address(v: Column) -> Column:
        part = F.transform(F.split(v, r"\."), lambda p: p.cast("long"))
        x = _bind(part, lambda p: (p[0] * 256 + p[1]) * 65536 + p[2] * 256 + p[3])
        at = lambda y, s: F.pmod(F.shiftright(y, s), F.lit(256)).cast("string")
        return _bind(feistel(x, 65536, 65536, key, "ip"), lambda y: F.concat_ws(".", at(y, 24), at(y, 16), at(y, 8), at(y, 0)))

    def email(v: Column) -> Column:
        local = F.sha2(F.concat_ws(":", F.lit(key), F.lit("mail"), F.lower(v)), 256)
        return F.concat(F.lit("u"), F.substring(local, 1, 15), F.lit("@"), F.substring_index(v, "@", -1))

    return (
        F.when(value.contains("@"), email(value))
        .when(_whole(IBAN, value), iban(value))
        .when(_whole(PHONE, value), _bind(digits, phone))
        .when(_whole(IDENTITY, value), _refill(value, permuted_digits(digits, key, "identity")))
        .when(_whole(DATE, value), date(value))
        .when(_whole(ADDRESS, value), address(value))
        .when(_whole(CARD, value), _bind(digits, card))
        .otherwise(value)
    )


def pseudonymise(docs: DataFrame, key: str, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """Whoever knows `key` can invert the pseudonyms; keep it out of sources.  `docs` with the personal data of its text replaced and, if asked for, how many values were."""
    text = F.col(text_col)
    found, made = "_found", "_made"
    while found in docs.columns or made in docs.columns:
        found, made = found + "_", made + "_"
    values = F.when(text.rlike("[0-9]|@"), F.regexp_extract_all(text, F.lit(ANY), 1)).otherwise(F.array().cast("array<string>"))
    values = F.transform(values, segments)
    kept = docs.withColumn(found, values).withColumn(made, F.transform(found, lambda v: F.transform(v, lambda x: pseudonym(x, key))))
    if count_col:
        changed = F.size(F.filter(F.arrays_zip(F.flatten(found).alias("f"), F.flatten(made).alias("m")), lambda p: p["f"] != p["m"]))
        kept = kept.withColumn(count_col, F.when(text.isNull(), F.lit(0)).otherwise(changed).cast("long"))
    woven = F.flatten(F.zip_with(F.split(text, ANY, -1), F.col(made), lambda g, m: F.array(g, F.coalesce(F.array_join(m, ""), F.lit("")))))
    return kept.withColumn(text_col, F.when(F.size(found) > 0, F.array_join(woven, "")).otherwise(text)).drop(found, made)


#: for tests and registered queries, where the key is no secret
TEST_KEY = "a key for tests only"


def key_of(spark: SparkSession) -> str:
    """The secret that the session names in spark.linsketch.pii.key; the test key where it names none."""
    return spark.conf.get("spark.linsketch.pii.key", TEST_KEY)


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), key_of(spark), count_col="n_replaced")
