"""Format-preserving Feistel pseudonyms for personal data. DataFrame functions only, no shuffle.

Numbers and dates are found by pattern, validated (check digits, ranges, calendar) and put through a keyed permutation of
exactly the values of their format, so a pseudonym is again a valid value, and equal values get equal pseudonyms in every
document and run with the same key, however they are punctuated. What fails its validation stays as it is.

| kind | validated by | permuted within |
| --- | --- | --- |
| e-mail | shape | letters and digits of the local part, class by class |
| IPv4 | octets up to 255 | all 2^32 addresses |
| card | 13-19 digits with a right Luhn digit | numbers of that length and first digit; the check digit is made anew |
| IBAN | mod 97 | letters and digits of the account part, class by class; check digits are made anew |
| phone | NANP area and exchange codes, or + and 8-15 digits | the 6.4e9 numbers of that plan, or the digits behind the first two |
| social security number | its number ranges | all valid numbers |
| date | calendar, 1900-2099 | the 73049 days of those years |

The key is read from the file that the setting `spark.vecbucket.pii.keyFile` names. The key in this module is for tests: a Feistel
permutation is reversed by whoever has its key.

Defined results: null text stays null and has no finds; empty text stays empty; repeated rows get the same pseudonyms; an
empty table gives an empty result; extra columns are passed through, replaced where they clash with an added column.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.llm.common import free_names, let, table

ROUNDS = 10
#: For tests and for data without secrets only: whoever reads this file can reverse its pseudonyms.
DEFAULT_KEY = "vecbucket-demonstration-key"
#: The session setting that names a file with the key, on storage that the driver can read.
KEY_SETTING = "spark.vecbucket.pii.keyFile"

# Patterns by kind, tried in this order at each position.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,64}@[A-Za-z0-9][A-Za-z0-9.\-]{0,251}\.[A-Za-z]{2,24}",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){2,7}(?: [A-Z0-9]{1,3})?)(?![A-Za-z0-9])",
    "ipv4": r"(?<![0-9.A-Za-z])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9A-Za-z]|\.[0-9])",
    "nanp": r"(?<![A-Za-z0-9+])(?:\+1[ .\-]?)?(?:\([2-9][0-9]{2}\) ?|[2-9][0-9]{2}[ .\-])[2-9][0-9]{2}[ .\-][0-9]{4}(?![0-9A-Za-z])|(?<![A-Za-z0-9+])\+1[2-9][0-9]{2}[2-9][0-9]{6}(?![0-9A-Za-z])",
    "phone": r"(?<![A-Za-z0-9+])\+[2-9][0-9]{0,2}(?:[ .\-]?\(?[0-9]{2,4}\)?){2,4}(?![0-9A-Za-z])",
    "date_iso": r"(?<![0-9A-Za-z\-])(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2}(?![0-9A-Za-z]|-[0-9])",
    "date_dot": r"(?<![0-9A-Za-z.])[0-9]{2}\.[0-9]{2}\.(?:19|20)[0-9]{2}(?![0-9A-Za-z]|\.[0-9])",
    "date_slash": r"(?<![0-9A-Za-z/])[0-9]{2}/[0-9]{2}/(?:19|20)[0-9]{2}(?![0-9A-Za-z]|/[0-9])",
    "ssn": r"(?<![0-9A-Za-z\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z]|-[0-9])",
    "card": r"(?<![0-9A-Za-z.])(?:[0-9]{13,19}|[0-9]{4}([ \-])[0-9]{4}\1[0-9]{4}\1[0-9]{4}|[0-9]{4}[ \-][0-9]{6}[ \-][0-9]{5})(?![0-9A-Za-z])",
}
ANY = "|".join(PATTERNS.values())
_LOWER, _UPPER, _DIGIT = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
_CLASSES = ((_LOWER, 26), (_UPPER, 26), (_DIGIT, 10))
FIRST_DAY, DAYS = "1900-01-01", 73049  # 17 * 4297


def _round(key: str, kind: str, i: Column, half: Column) -> Column:
    """The round function's 256 bits, as hexadecimal text, for one half and round."""
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), i.cast("string"), half.cast("string")), 256)


def _small(digest: Column) -> Column:
    """60 bits of a digest as a number."""
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")


def permute_number(n: Column, high: Column | int, low: Column | int, key: str, kind: str, inverse: bool = False) -> Column:
    """A keyed permutation of 0 .. high * low - 1: a Feistel network on (n div low, n mod low), adding modulo each half's size."""
    high, low = (F.lit(x).cast("long") if isinstance(x, int) else x for x in (high, low))
    start = F.struct(((n - F.pmod(n, low)) / low).cast("long").alias("a"), F.pmod(n, low).cast("long").alias("b"))
    sign = -1 if inverse else 1

    def step(s: Column, k: Column) -> Column:
        i = (F.lit(ROUNDS - 1) - k) if inverse else k
        even = F.struct(F.pmod(s["a"] + sign * F.pmod(_small(_round(key, kind, i, s["b"])), high), high).alias("a"), s["b"].alias("b"))
        odd = F.struct(s["a"].alias("a"), F.pmod(s["b"] + sign * F.pmod(_small(_round(key, kind, i, s["a"])), low), low).alias("b"))
        return F.when(i % 2 == 0, even).otherwise(odd)

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, step, lambda s: s["a"] * low + s["b"])


def _shift(text: Column, digest: Column, sign: int) -> Column:
    """Move each letter or digit within its class by the digest's bytes; other characters stay."""

    def one(c: Column, i: Column) -> Column:
        by = F.conv(F.substr(digest, F.pmod(i, F.lit(32)) * 2 + 1, F.lit(2)), 16, 10).cast("int")
        out = c
        for letters, size in _CLASSES:
            at = F.instr(F.lit(letters), c)
            out = F.when((at > 0) & (c != ""), F.substr(F.lit(letters), F.pmod(at - 1 + sign * by, F.lit(size)) + 1, F.lit(1))).otherwise(out)
        return out

    return F.array_join(F.transform(F.split(text, ""), one), "")


def permute_text(text: Column, key: str, kind: str, inverse: bool = False) -> Column:
    """A keyed permutation of strings that keeps length and the class of every character: Feistel halves shifted in turn."""
    cut = F.floor((F.length(text) + 1) / 2).cast("int")
    start = F.struct(F.substr(text, F.lit(1), cut).alias("a"), F.substr(text, cut + 1, F.length(text)).alias("b"))
    sign = -1 if inverse else 1

    def step(s: Column, k: Column) -> Column:
        i = (F.lit(ROUNDS - 1) - k) if inverse else k
        even = F.struct(_shift(s["a"], _round(key, kind, i, s["b"]), sign).alias("a"), s["b"].alias("b"))
        odd = F.struct(s["a"].alias("a"), _shift(s["b"], _round(key, kind, i, s["a"]), sign).alias("b"))
        return F.when(i % 2 == 0, even).otherwise(odd)

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, step, lambda s: F.concat(s["a"], s["b"]))


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _fill(m: Column, digits: Column) -> Column:
    """Write digits over a match's digits, from the left; other characters stay."""
    chars = F.split(m, "")

    def step(s: Column, c: Column) -> Column:
        is_digit = (c >= "0") & (c <= "9") & (F.length(c) == 1)
        return F.struct(
            F.concat(s["out"], F.when(is_digit, F.substr(digits, s["i"], F.lit(1))).otherwise(c)).alias("out"),
            F.when(is_digit, s["i"] + 1).otherwise(s["i"]).alias("i"),
        )

    return F.aggregate(chars, F.struct(F.lit("").alias("out"), F.lit(1).alias("i")), step, lambda s: s["out"])


def _luhn_sum(digits: Column, doubled_from_right: int) -> Column:
    """Luhn's sum; digits at odd (0) or even (1) places from the right are doubled."""
    n = F.length(digits)
    values = F.transform(
        F.split(digits, ""),
        lambda c, i: F.when((n - 1 - i) % 2 == doubled_from_right, F.pmod(c.cast("int") * 2, F.lit(10)) + F.floor(c.cast("int") / 5).cast("int")).otherwise(c.cast("int")),
    )
    return F.aggregate(values, F.lit(0), lambda a, x: a + x)


def _permute_digits(digits: Column, key: str, kind: str) -> Column:
    """A digit string of up to 18 digits as another of its length."""
    n = F.length(digits)
    low = F.rpad(F.lit("1"), F.floor(n / 2).cast("int") + 1, F.lit("0")).cast("long")
    high = F.rpad(F.lit("1"), n - F.floor(n / 2).cast("int") + 1, F.lit("0")).cast("long")
    return F.lpad(permute_number(digits.cast("long"), high, low, key, kind).cast("string"), n, F.lit("0"))


def card_pseudonym(m: Column, key: str) -> Column:
    def make(d: Column) -> Column:
        body = F.substr(d, F.lit(2), F.length(d) - 2)

        def close(payload: Column) -> Column:
            check = F.pmod(10 - F.pmod(_luhn_sum(payload, 0), F.lit(10)), F.lit(10))
            return _fill(m, F.concat(payload, check.cast("string")))

        made = let(F.concat(F.substr(d, F.lit(1), F.lit(1)), _permute_digits(body, key, "card")), close)
        return F.when(_luhn_sum(d, 1) % 10 == 0, made).otherwise(m)

    return let(_digits(m), make)


def ip_pseudonym(m: Column, key: str) -> Column:
    def make(parts: Column) -> Column:
        number = F.aggregate(parts, F.lit(0).cast("long"), lambda a, x: a * 256 + x)

        def show(n: Column) -> Column:
            return F.concat_ws(".", *[F.pmod(F.shiftright(n, 8 * k), F.lit(256)).cast("string") for k in (3, 2, 1, 0)])

        return F.when(F.forall(parts, lambda x: x <= 255), let(permute_number(number, 65536, 65536, key, "ipv4"), show)).otherwise(m)

    return let(F.transform(F.split(m, r"\."), lambda x: x.cast("long")), make)


def nanp_pseudonym(m: Column, key: str) -> Column:
    def make(d: Column) -> Column:
        a, e, n = (F.substr(d, F.lit(i), F.lit(k)).cast("long") for i, k in ((1, 3), (4, 3), (7, 4)))
        number = ((a - 200) * 800 + (e - 200)) * 10000 + n

        def show(x: Column) -> Column:
            line, rest = F.pmod(x, F.lit(10000)), F.floor(x / 10000).cast("long")
            digits = F.concat((F.floor(rest / 800).cast("long") + 200).cast("string"), (F.pmod(rest, F.lit(800)) + 200).cast("string"), F.lpad(line.cast("string"), 4, "0"))
            return _fill(m, F.concat(F.when(m.startswith("+"), F.lit("1")).otherwise(F.lit("")), digits))

        return let(permute_number(number, 80000, 80000, key, "nanp"), show)

    return let(F.substring(_digits(m), -10, 10), make)


def phone_pseudonym(m: Column, key: str) -> Column:
    def make(d: Column) -> Column:
        return F.when(
            F.length(d).between(8, 15),
            _fill(m, F.concat(F.substring(d, 1, 2), _permute_digits(F.substr(d, F.lit(3), F.length(d)), key, "phone"))),
        ).otherwise(m)

    return let(_digits(m), make)


def ssn_pseudonym(m: Column, key: str) -> Column:
    area, group, serial = (F.substr(m, F.lit(i), F.lit(k)).cast("long") for i, k in ((1, 3), (5, 2), (8, 4)))
    valid = area.between(1, 899) & (area != 666) & (group > 0) & (serial > 0)
    number = ((F.when(area > 666, area - 2).otherwise(area - 1)) * 99 + group - 1) * 9999 + serial - 1

    def show(n: Column) -> Column:
        rest = F.floor(n / 9999).cast("long")
        index = F.floor(rest / 99).cast("long")
        return F.concat_ws(
            "-",
            F.lpad(F.when(index >= 665, index + 2).otherwise(index + 1).cast("string"), 3, "0"),
            F.lpad((F.pmod(rest, F.lit(99)) + 1).cast("string"), 2, "0"),
            F.lpad((F.pmod(n, F.lit(9999)) + 1).cast("string"), 4, "0"),
        )

    return F.when(valid, let(permute_number(number, 898 * 99, 9999, key, "ssn"), show)).otherwise(m)


def date_pseudonym(m: Column, key: str, year_at: int, month_at: int, day_at: int, form: str) -> Column:
    y, mo, d = F.substr(m, F.lit(year_at), F.lit(4)), F.substr(m, F.lit(month_at), F.lit(2)), F.substr(m, F.lit(day_at), F.lit(2))
    day = F.try_to_date(F.concat_ws("-", y, mo, d), "yyyy-MM-dd")
    made = F.date_add(F.lit(FIRST_DAY).cast("date"), permute_number(F.datediff(day, F.lit(FIRST_DAY).cast("date")).cast("long"), 17, 4297, key, "date").cast("int"))
    return F.when(day.isNotNull(), F.date_format(made, form)).otherwise(m)


def iban_pseudonym(m: Column, key: str) -> Column:
    def rest(text: Column) -> Column:
        """The number that the text stands for, letters being 10 to 35, modulo 97."""
        return F.aggregate(
            F.split(text, ""),
            F.lit(0),
            lambda a, c: F.when(F.instr(F.lit(_UPPER), c) > 0, F.pmod(a * 100 + F.instr(F.lit(_UPPER), c) + 9, F.lit(97))).otherwise(F.pmod(a * 10 + c.cast("int"), F.lit(97))),
        )

    def make(s: Column) -> Column:
        land = F.substring(s, 1, 2)

        def show(account: Column) -> Column:
            check = F.lpad((98 - rest(F.concat(account, land, F.lit("00")))).cast("string"), 2, "0")
            whole = F.concat(land, check, account)
            return F.when(F.instr(m, " ") > 0, F.trim(F.regexp_replace(whole, "(.{4})", "$1 "))).otherwise(whole)

        valid = F.length(s).between(15, 34) & (rest(F.concat(F.substr(s, F.lit(5), F.length(s)), F.substring(s, 1, 4))) == 1)
        return F.when(valid, let(permute_text(F.substr(s, F.lit(5), F.length(s)), key, "iban"), show)).otherwise(m)

    return let(F.regexp_replace(m, " ", ""), make)


def email_pseudonym(m: Column, key: str) -> Column:
    local = F.substring_index(m, "@", 1)
    return F.concat(permute_text(local, key, "email"), F.substr(m, F.length(local) + 1, F.length(m)))


def pseudonym(m: Column, key: str) -> Column:
    """One match's pseudonym, or the match itself if no kind validates it."""
    whole = {kind: m.rlike(f"^(?:{p})$") for kind, p in PATTERNS.items()}
    return (
        F.when(whole["email"], email_pseudonym(m, key))
        .when(whole["iban"], iban_pseudonym(m, key))
        .when(whole["ipv4"], ip_pseudonym(m, key))
        .when(whole["nanp"], nanp_pseudonym(m, key))
        .when(whole["phone"], phone_pseudonym(m, key))
        .when(whole["date_iso"], date_pseudonym(m, key, 1, 6, 9, "yyyy-MM-dd"))
        .when(whole["date_dot"], date_pseudonym(m, key, 7, 4, 1, "dd.MM.yyyy"))
        .when(whole["date_slash"] & (F.substring(m, 1, 2) <= "12"), date_pseudonym(m, key, 7, 1, 4, "MM/dd/yyyy"))
        .when(whole["date_slash"], date_pseudonym(m, key, 7, 4, 1, "dd/MM/yyyy"))
        .when(whole["ssn"], ssn_pseudonym(m, key))
        .when(whole["card"], card_pseudonym(m, key))
        .otherwise(m)
    )


def key_of(spark: SparkSession) -> str:
    """The key in the file that the session names; without that setting the published test key, which protects nobody."""
    path = spark.conf.get(KEY_SETTING, None) or spark.sparkContext.getConf().get(KEY_SETTING)
    if not path:
        return DEFAULT_KEY
    lines = [r.value for r in spark.read.text(path).take(1)]
    if not lines or len(lines[0].strip()) < 16:
        raise ValueError(f"{KEY_SETTING} must name a file whose first line is a key of 16 characters or more")
    return lines[0].strip()


def pseudonymise(df: DataFrame, text: str = "text", key: str | None = None, n_found: str = "n_found", n_replaced: str = "n_replaced") -> DataFrame:
    """Replace personal data in `text`; add n_found (matches) and n_replaced (matches that were validated). Without a key, key_of()."""
    key = key_of(df.sparkSession) if key is None else key
    base = df.drop(*[c for c in (n_found, n_replaced) if c != text])
    found, made, n = free_names(base, "_found", "_made", "_n")
    none = F.col(text).isNull()
    joined = F.array_join(F.zip_with(F.split(F.col(text), ANY, -1), F.col(made), lambda gap, m: F.concat(gap, F.coalesce(m, F.lit("")))), "")
    return (
        base.withColumn(found, F.regexp_extract_all(F.col(text), F.lit(ANY), F.lit(0)))
        .withColumn(made, F.transform(found, lambda m: pseudonym(m, key)))
        .withColumn(n, F.when(none, 0).otherwise(F.size(F.filter(F.zip_with(found, made, lambda a, b: a != b), lambda x: x))).cast("long"))
        .withColumn(text, F.when(F.size(found) == 0, F.col(text)).otherwise(joined))
        .withColumn(n_found, F.when(none, 0).otherwise(F.coalesce(F.size(found), F.lit(0))).cast("long"))
        .withColumnRenamed(n, n_replaced)
        .drop(found, made)
    )


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with pseudonyms in their texts; all other columns but n_chars, the text's length, are passed through."""
    names = free_names(docs, "n_found", "n_replaced")
    out = pseudonymise(docs, n_found=names[0], n_replaced=names[1])
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"))
