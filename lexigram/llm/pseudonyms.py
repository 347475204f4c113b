"""Operator 7: format-preserving pseudonyms for personal data. DataFrame operations only.

Values are found by one pattern, validated (Luhn for cards, ranges for addresses, the calendar for dates) and replaced by a keyed permutation
of their own format: a Feistel network over the symbols of the value, each with its own radix, so a card stays a valid
card, a date a date, a letter a letter. The permutation depends on the key and the kind alone: equal values get equal pseudonyms in
all documents, different values different ones, and ``restore=True`` runs the rounds backwards for holders of the key.

==========  ================================================  =====================================================
kind        taken as                                          what is permuted
==========  ================================================  =====================================================
email       local@domain                                      letters and digits of the local part
phone       +country (area) number, common separators;        all digits after the country code; without one the
            ddd-ddd-dddd, (ddd) ddd-dddd                       first of area and exchange stay 2 to 9, as they must be
card        13 to 19 digits, also in fours; Luhn must hold     all digits but the last, which is computed anew
iban        15 to 34 letters and digits, also in fours;        all after the first four; the check digits are
            the remainder by 97 must be 1                      computed anew
address     four octets up to 255                             the 32 bits, as two halves
ipv6        eight groups, or fewer with one ``::``, one case   hexadecimal digits in their places
ssn         ddd-dd-dddd, no part zero, not 666 or 9dd          the number of area, group and serial among valid ones
date        yyyy-mm-dd, dd/mm/yyyy from 1901, 72,900 days      the number of the day
secret      16 or more characters after a word for a key,      letters and digits, hexadecimal digits among themselves
            8 or more after one for a password
==========  ================================================  =====================================================

Words for keys (``token``, ``secret``, ``api_key``, ...) and passwords (``password``, ``passwd``, ``pwd``, ...) count in any case, also as the end of a longer
name, with ``=`` or ``:``, and with or without quotes and spaces or tabs. So a long
word after ``password:`` in prose is replaced too. A secret has no greatest length; each 128 characters of it are permuted by themselves.
In upper-case hexadecimal the letters A to F stay in their places among themselves.

Rounds are keyed by a fixed-length key that HMAC makes from the owner's, so no two keys and kinds run into each other.
Values that fail their validation stay as they are. Texts without a digit, an ``@`` or a key word are passed on untouched, and matching
and rewriting happen inside a row: no shuffle, whole texts. A permutation may map a value to itself, as often as chance would.

Defined results: a null text stays null, with no values; empty texts stay empty; repeated rows are treated alike; a null id is like any other; an empty
table stays empty; all other columns are kept (``n_values`` and ``kinds`` replace columns of these names).
"""

from __future__ import annotations

import hashlib
import hmac
import warnings

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.shared import table

ROUNDS = 8
FIRST_DAY, DAYS_ROOT = "1901-01-01", 270
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
#: What stands between a key word and its value; a match has both, and only the value is replaced.
_GIVEN = r"[\"']?[ \t]*+[=:][ \t]*+[\"']?"
_KEYS = "token|secret|credential|(?:api|access|private|auth|account|signing|encryption)[_ -]?key"
_PASSWORDS = "password|passwd|passphrase|pwd"
_NAMED = f"^(?i:{_KEYS}|{_PASSWORDS})" + _GIVEN
_HEX4 = "[0-9A-Fa-f]{1,4}"
PATTERN = "|".join(
    [
        f"(?i:{_KEYS})" + _GIVEN + "[0-9A-Za-z][0-9A-Za-z_+/=.~-]{15,}+",
        f"(?i:{_PASSWORDS})" + _GIVEN + r"[^\s\"'<>,;]{8,}+",
        r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,24}",
        r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{2,4}\)|\d{2,4})[ .-]?\d{3}[ .-]?\d{4}(?!\d)",
        r"(?<![\w.+-])(?:\([2-9]\d{2}\) ?|[2-9]\d{2}[ .-])[2-9]\d{2}[ .-]\d{4}(?![\w-])",
        r"(?<![\w.])(?:" + _OCTET + r"\.){3}" + _OCTET + r"(?!\w|\.\d)",
        r"(?<![\w:.])(?:" + _HEX4 + ":){7}" + _HEX4 + r"(?![\w:])",
        r"(?<![\w:.])" + _HEX4 + "(?::" + _HEX4 + "){0,5}::" + _HEX4 + "(?::" + _HEX4 + r"){0,5}(?![\w:])",
        r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?!\w)",
        r"(?<![\w.-])(?:\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{4}|\d{13,19}+)(?![\w-])",
        r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
        r"(?<![\w-])\d{4}-\d{2}-\d{2}(?![\w-])",
        r"(?<![\w/])\d{2}/\d{2}/\d{4}(?![\w/])",
    ]
)
#: A text without any of these has no value.
_GATE = f"[0-9@]|::|(?i:{_KEYS}|{_PASSWORDS})"
#: Areas, groups and serials of valid social security numbers.
_SSN = (898, 99, 9999)


def feistel(symbols: Column, radices: Column, key: str, kind: Column, restore: bool = False) -> Column:
    """Permute an array of symbols; symbol i is below radix i.

    Rounds change the halves in turn: each symbol is moved within its radix by a keyed hash of the other half and its place.
    """
    sign = -1 if restore else 1

    def step(state: Column, r: Column) -> Column:
        middle = (F.size(state) / 2).cast("int")
        first = r % 2 == 0
        other = F.when(first, F.slice(state, middle + 1, F.size(state) - middle)).otherwise(F.slice(state, F.lit(1), middle))
        seed = F.concat_ws("|", F.lit(key), kind, r.cast("string"), F.array_join(F.transform(other, lambda x: x.cast("string")), ","))

        def moved(x: Column, i: Column) -> Column:
            shift = F.conv(F.substring(F.sha2(F.concat_ws("#", seed, i.cast("string")), 256), 1, 12), 16, 10).cast("long")
            return F.when((i < middle) == first, F.pmod(x + F.lit(sign) * shift, F.get(radices, i))).otherwise(x)

        return F.transform(state, moved)

    order = list(range(ROUNDS))
    return F.aggregate(F.array(*[F.lit(r) for r in (reversed(order) if restore else order)]), symbols, step)


def _chars(text: Column) -> Column:
    return F.filter(F.split(text, ""), lambda c: c != "")


_DIGITS, _LOWER, _UPPER, _HEX, _UPPER_HEX = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789abcdef", "ABCDEF"


def permuted_text(text: Column, key: str, kind: Column, hexadecimal: Column | None = None, restore: bool = False, upper_hexadecimal: Column | None = None) -> Column:
    """Permute letters within their case and digits among digits; other characters keep their places."""
    is_hex = F.lit(False) if hexadecimal is None else hexadecimal
    is_upper = F.lit(False) if upper_hexadecimal is None else upper_hexadecimal

    def alphabet(c: Column) -> Column:
        return F.when(is_hex & F.lit(_HEX).contains(c), F.lit(_HEX)).when(F.lit(_DIGITS).contains(c), F.lit(_DIGITS)).when(is_upper & F.lit(_UPPER_HEX).contains(c), F.lit(_UPPER_HEX)).when(F.lit(_LOWER).contains(c), F.lit(_LOWER)).when(F.lit(_UPPER).contains(c), F.lit(_UPPER))

    chars = _chars(text)
    moving = F.filter(chars, lambda c: alphabet(c).isNotNull())
    symbols = F.transform(moving, lambda c: F.position(c, alphabet(c)).cast("long") - 1)
    radices = F.transform(moving, lambda c: F.length(alphabet(c)).cast("long"))
    alphabets = F.transform(moving, alphabet)
    fresh = F.zip_with(feistel(symbols, radices, key, kind, restore), alphabets, lambda v, a: F.substr(a, (v + 1).cast("int"), F.lit(1)))
    # put them back: the i-th moving character of the text takes the i-th fresh one
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("at"))
    fill = lambda s, c: F.when(alphabet(c).isNotNull(), F.struct(F.concat(s["out"], F.get(fresh, s["at"])).alias("out"), (s["at"] + 1).alias("at"))).otherwise(F.struct(F.concat(s["out"], c).alias("out"), s["at"].alias("at")))
    plain = F.forall(chars, lambda c: alphabet(c).isNotNull())
    return F.when(plain, F.array_join(fresh, "")).otherwise(F.aggregate(chars, start, fill)["out"])


def _secret(value: Column, key: str, restore: bool) -> Column:
    """A secret of any length; the first 128 characters and each 128 after them have permutations of their own."""
    pieces = F.regexp_extract_all(value, F.lit(".{1,128}"), F.lit(0))

    def whole(h: Column) -> Column:
        kind = lambda i: F.when(i == 0, F.lit("secret")).otherwise(F.concat(F.lit("secret "), i.cast("string")))
        return F.array_join(F.transform(pieces, lambda p, i: permuted_text(p, key, kind(i), h["lower"], restore, h["upper"])), "")

    digits = F.struct(value.rlike("^[0-9a-f]+$").alias("lower"), value.rlike("^[0-9A-F]+$").alias("upper"))
    return F.get(F.transform(F.array(digits), whole), 0)


def luhn_sum(digits: Column) -> Column:
    """Luhn sum of a text of digits whose last digit is the check digit's neighbour, that is, without the check digit."""
    doubled = lambda d: F.when(d > 4, d * 2 - 9).otherwise(d * 2)
    values = F.transform(F.reverse(_chars(digits)), lambda c, i: F.when(i % 2 == 0, doubled(c.cast("int"))).otherwise(c.cast("int")))
    return F.aggregate(values, F.lit(0), lambda a, x: a + x)


def check_digit(digits: Column) -> Column:
    return F.pmod(-luhn_sum(digits), F.lit(10))


def _spread(template: Column, digits: Column) -> Column:
    """Digits put in the places of the template's digits; separators may stand after every fourth."""
    gap = F.substr(template, F.lit(5), F.lit(1))
    fours = F.concat_ws("\x00", *[F.substr(digits, F.lit(i), F.lit(4)) for i in (1, 5, 9, 13)])
    return F.when(F.length(template) == F.length(digits), digits).otherwise(F.replace(fours, F.lit("\x00"), gap))


def remainder_97(text: Column) -> Column:
    """Of a text of digits and capitals, in which A is 10 and so on, by 97."""
    value = lambda c: F.position(c, F.lit(_DIGITS + _UPPER)) - 1
    return F.aggregate(_chars(text), F.lit(0), lambda a, c: F.pmod(a * F.when(value(c) > 9, 100).otherwise(10) + value(c), F.lit(97)))


def _iban(value: Column, key: str, restore: bool) -> tuple[Column, Column]:
    """Whether the check digits hold, and the pseudonym; spaces keep their places."""
    plain = F.replace(value, F.lit(" "), F.lit(""))
    country, body = F.substr(plain, F.lit(1), F.lit(2)), F.substr(plain, F.lit(5))
    holds = (F.length(plain).between(15, 34)) & (remainder_97(F.concat(body, F.substr(plain, F.lit(1), F.lit(4)))) == 1)
    spaced = permuted_text(F.substr(value, F.lit(5)), key, F.concat(F.lit("iban "), country), restore=restore)
    check = F.lpad((98 - remainder_97(F.concat(F.replace(spaced, F.lit(" "), F.lit("")), country, F.lit("00")))).cast("string"), 2, "0")
    return holds, F.concat(country, check, spaced)


def _ssn(value: Column, key: str, restore: bool) -> tuple[Column, Column]:
    area, group, serial = (F.substr(value, F.lit(a), F.lit(n)).cast("long") for a, n in ((1, 3), (5, 2), (8, 4)))
    valid = (area > 0) & (area != 666) & (area < 900) & (group > 0) & (serial > 0)
    numbers = F.array(area - F.when(area > 666, 2).otherwise(1), group - 1, serial - 1)
    fresh = feistel(numbers, F.array(*[F.lit(r).cast("long") for r in _SSN]), key, F.lit("ssn"), restore)

    def text(v: Column) -> Column:
        return F.concat_ws("-", *[F.lpad((x).cast("string"), n, "0") for x, n in ((v[0] + F.when(v[0] >= 665, 2).otherwise(1), 3), (v[1] + 1, 2), (v[2] + 1, 4))])

    return valid, F.get(F.transform(F.array(fresh), text), 0)


def _plain_phone(value: Column, key: str, restore: bool) -> Column:
    """Ten digits; those that may not be 0 or 1 are moved among the other eight."""
    digits = F.filter(_chars(value), lambda c: F.lit(_DIGITS).contains(c))
    low = lambda i: F.when((i == 0) | (i == 3), F.lit(2)).otherwise(F.lit(0)).cast("long")
    symbols = F.transform(digits, lambda c, i: c.cast("long") - low(i))
    fresh = feistel(symbols, F.transform(digits, lambda c, i: 10 - low(i)), key, F.lit("plain phone"), restore)
    text = F.array_join(F.transform(fresh, lambda v, i: (v + low(i)).cast("string")), "")
    put = lambda t: F.regexp_replace(t, r"\d", "")
    marks = F.when(value.startswith("("), F.concat(F.lit("("), F.substr(text, F.lit(1), F.lit(3)), F.lit(")"), F.when(F.substr(value, F.lit(6), F.lit(1)) == " ", " ").otherwise(""))).otherwise(F.concat(F.substr(text, F.lit(1), F.lit(3)), F.substr(value, F.lit(4), F.lit(1))))
    last = F.substr(put(value), F.length(put(value)), F.lit(1))
    return F.concat(marks, F.substr(text, F.lit(4), F.lit(3)), last, F.substr(text, F.lit(7), F.lit(4)))


def pseudonym(value: Column, key: str, restore: bool = False) -> Column:
    """``struct(kind, text)`` for a matched value; the kind is null where validation fails."""
    digits = F.regexp_replace(value, "[ -]", "")
    body = F.substr(digits, F.lit(1), F.length(digits) - 1)
    is_card = value.rlike(r"^\d[\d -]{12,22}$") & digits.rlike(r"^\d{13,19}$")
    card_ok = check_digit(body).cast("string") == F.substr(digits, F.length(digits), F.lit(1))
    moved = permuted_text(body, key, F.lit("card"), restore=restore)
    card = _spread(value, F.concat(moved, check_digit(moved).cast("string")))

    at = F.position(F.lit("@"), value)
    email = F.concat(permuted_text(F.substr(value, F.lit(1), at - 1), key, F.lit("email"), restore=restore), F.substr(value, at))
    country = F.regexp_extract(value, r"^\+\d{1,3}(?=[ .(-])|^\+\d", 0)
    phone = F.concat(country, permuted_text(F.substr(value, F.length(country) + 1), key, F.lit("phone"), restore=restore))

    octets = F.transform(F.split(value, r"\."), lambda o: o.cast("long"))
    halves = F.array(F.get(octets, 0) * 256 + F.get(octets, 1), F.get(octets, 2) * 256 + F.get(octets, 3))
    both = feistel(halves, F.array(F.lit(65536), F.lit(65536)).cast("array<long>"), key, F.lit("address"), restore)
    address = F.array_join(F.flatten(F.transform(both, lambda h: F.array(F.floor(h / 256).cast("string"), (h % 256).cast("string")))), ".")

    def day(pattern: str) -> tuple[Column, Column]:
        n = F.date_diff(F.try_to_date(value, pattern), F.lit(FIRST_DAY).cast("date"))
        valid = n.between(0, DAYS_ROOT * DAYS_ROOT - 1)
        two = feistel(F.array(F.floor(n / DAYS_ROOT), (n % DAYS_ROOT).cast("long")), F.array(F.lit(DAYS_ROOT), F.lit(DAYS_ROOT)).cast("array<long>"), key, F.lit("date"), restore)
        fresh = F.aggregate(two, F.lit(0).cast("long"), lambda a, x: a * DAYS_ROOT + x)
        return valid, F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), fresh.cast("int")), pattern)

    iso_ok, iso = day("yyyy-MM-dd")
    slash_ok, slash = day("dd/MM/yyyy")
    name = F.regexp_extract(value, _NAMED, 0)
    secret = F.concat(name, _secret(F.substr(value, F.length(name) + 1), key, restore))
    ssn_ok, ssn = _ssn(value, key, restore)
    iban_ok, iban = _iban(value, key, restore)
    lower_six, upper_six = value.rlike("^[0-9a-f:]+$"), value.rlike("^[0-9A-F:]+$")
    six = permuted_text(value, key, F.lit("ipv6"), lower_six, restore, upper_six)
    groups = F.size(F.split(value, ":"))
    six_ok = (lower_six | upper_six) & (value.contains("::") & (groups <= 8) & (groups >= 4) | (groups == 8))
    made = lambda kind, text: F.struct(F.lit(kind).alias("kind"), text.alias("text"))
    left = F.struct(F.lit(None).cast("string").alias("kind"), value.alias("text"))
    return (
        F.when(value.rlike(_NAMED), made("secret", secret))
        .when(value.contains("@"), made("email", email))
        .when(value.startswith("+"), made("phone", phone))
        .when(value.rlike(r"^\d{1,3}(\.\d{1,3}){3}$"), made("address", address))
        .when(value.contains(":"), F.when(six_ok, made("ipv6", six)).otherwise(left))
        .when(value.rlike("^[A-Z]{2}"), F.when(iban_ok, made("iban", iban)).otherwise(left))
        .when(value.rlike(r"^\d{3}-\d{2}-\d{4}$"), F.when(ssn_ok, made("ssn", ssn)).otherwise(left))
        .when(value.rlike(r"^\d{4}-\d{2}-\d{2}$"), F.when(iso_ok, made("date", iso)).otherwise(left))
        .when(value.rlike(r"^\d{2}/\d{2}/\d{4}$"), F.when(slash_ok, made("date", slash)).otherwise(left))
        .when(is_card, F.when(card_ok, made("card", card)).otherwise(left))
        .otherwise(made("phone", _plain_phone(value, key, restore)))
    )


def pseudonymize(docs: DataFrame, key: str, restore: bool = False) -> DataFrame:
    """``docs`` with the values in ``text`` replaced, and ``n_values`` and ``kinds`` (sorted, distinct) of those replaced."""
    key = hmac.new(key.encode(), b"format-preserving pseudonyms", hashlib.sha256).hexdigest()
    kept = [c for c in docs.columns if c not in ("n_values", "kinds")]
    text = F.col("text").cast("string")
    found = F.when(text.rlike(_GATE), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0)))
    marked = docs.select(*kept).withColumn("__found", F.coalesce(found, F.expr("cast(array() as array<string>)")))
    fresh = F.when(F.size("__found") > 0, F.transform("__found", lambda v: pseudonym(v, key, restore)))
    named = marked.withColumn("__new", fresh)
    pieces = F.split(text, PATTERN, -1)
    joined = F.array_join(F.zip_with(pieces, F.col("__new.text"), lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")
    kinds = F.filter(F.coalesce(F.col("__new.kind"), F.expr("cast(array() as array<string>)")), lambda k: k.isNotNull())
    return named.select(
        *[F.when(F.col("__new").isNotNull(), joined).otherwise(text).alias(c) if c == "text" else F.col(c) for c in kept],
        F.size(kinds).alias("n_values"), F.array_sort(F.array_distinct(kinds)).alias("kinds"),
    )


#: The setting that holds the key of the owner of the data.
KEY_SETTING = "spark.lexigram.pseudonymKey"
#: Stands in where that is unset, for tests: whoever knows it can undo the pseudonyms.
SAMPLE_KEY = "replace-this-key"


def key_of(spark: SparkSession) -> str:
    key = spark.conf.get(KEY_SETTING, None)
    if not key:
        warnings.warn(f"{KEY_SETTING} is not set: pseudonyms are made with a key that is public", stacklevel=2)
    return key or SAMPLE_KEY


def op7_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole texts of ``documents`` with personal data replaced."""
    out = pseudonymize(table(spark, sf_dir, "documents").select("doc_id", "text"), key_of(spark))
    return out.select("doc_id", "text", "n_values", F.array_join("kinds", ",").alias("kinds"))


def replace_private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the same documents with pseudonyms in their texts; ``n_chars`` is counted anew."""
    out = pseudonymize(docs, key_of(spark)).drop("n_values", "kinds")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)
