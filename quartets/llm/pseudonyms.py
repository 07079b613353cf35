"""Personal data: format-preserving Feistel pseudonyms, in SQL expressions only.

Card numbers, phone numbers, IPv4 addresses, dates and e-mail names are found by one pattern and checked
(Luhn digit, area codes, octets, calendar). A valid one is permuted under a key within its own format:

* strings (cards, phones, e-mail names): positions are dealt to two halves, and each round shifts the
  characters of one half, digits among digits and letters among letters, by a keyed digest of the other;
* numbers (dates, addresses): the value is a pair in Z_a x Z_b, and each round adds a keyed digest of one
  coordinate to the other. Days run over the 146097 = 189 * 773 days of 1700 to 2099.

A card's last digit is computed anew, so its image is valid too. A phone keeps its first digit groups' rule
(no leading 0 or 1), an address its first octet. Both maps are bijections for each format, and equal
values have equal images in all documents, so links stay. Invalid candidates are left as they are.

Defined results: a null text stays null with no finds; an empty one is empty; repeated rows have equal
results; an empty table gives no rows; columns of the input pass through (``pii_count`` is replaced); no
pattern recurses, so a text of any length is read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quartets.llm.common import fresh

ROUNDS = 8
#: Formats of the values that are looked for.
EMAIL = r"[A-Za-z0-9][A-Za-z0-9._%+-]{0,63}@[A-Za-z0-9-]{1,63}\.[A-Za-z0-9-][A-Za-z0-9.-]{0,190}"  # no group repeats: the pattern engine would recurse for each label
PHONE = r"\+1 \([0-9]{3}\) [0-9]{3}-[0-9]{4}"
DATE = r"[0-9]{4}-[0-9]{2}-[0-9]{2}"
IPV4 = r"(?:[0-9]{1,3}\.){3}[0-9]{1,3}"
CARD = r"[0-9](?:[ -]?[0-9]){12,18}"
ANY = rf"(?<![A-Za-z0-9]){EMAIL}|(?<![0-9.+-])(?:{PHONE}|{DATE}(?![0-9-])|{IPV4}(?!\.?[0-9])|{CARD})(?![0-9])"
FIRST_DAY, DAYS_A, DAYS_B = "1700-01-01", 189, 773


def _digest(key: str, tweak: Column, r: Column, other: Column) -> Column:
    """64 hexadecimal digits that depend on the key, the format, the round and the other half."""
    inner = F.sha2(F.concat(F.lit(key + "|"), tweak, F.lit("|"), r.cast("string"), F.lit("|"), other), 256)
    return F.sha2(F.concat(F.lit(key), inner), 256)


def _let(value: Column, body) -> Column:
    """body(value), with the value computed once; an expression used twice in a lambda is computed twice."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _shift(c: Column, by: Column) -> Column:
    def within(first: str, n: int):
        return F.char(F.lit(ord(first)) + (F.ascii(c) - ord(first) + by) % n)

    return F.when(c.between("0", "9"), within("0", 10)).when(c.between("a", "z"), within("a", 26)).when(c.between("A", "Z"), within("A", 26)).otherwise(c)


def _shifted(half: Column, digest: Column) -> Column:
    """Each character moved by four digits of the digest, read around."""

    def by(d, i):
        return F.conv(F.substring(d, (i * 4) % 64 + 1, F.lit(4)), 16, 10).cast("int") + F.floor(i / 16).cast("int") * 7

    return _let(digest, lambda d: F.transform(half, lambda c, i: _shift(c, by(d, i))))


def permuted_text(value: Column, key: str, kind: str) -> Column:
    """A keyed permutation of strings that keeps length and the kind of each character."""
    chars = F.filter(F.split(value, ""), lambda c: c != "")
    start = F.struct(F.filter(chars, lambda c, i: i % 2 == 0).alias("a"), F.filter(chars, lambda c, i: i % 2 == 1).alias("b"))
    tweak = F.concat(F.lit(kind + "|"), F.length(value).cast("string"))

    def turn(s, r):
        b = _shifted(s["b"], _digest(key, tweak, r, F.array_join(s["a"], "")))
        return F.when(r % 2 == 0, F.struct(s["a"].alias("a"), b.alias("b"))).otherwise(F.struct(_shifted(s["a"], _digest(key, tweak, r, F.array_join(s["b"], ""))).alias("a"), s["b"].alias("b")))

    def join(s):
        return F.array_join(F.flatten(F.zip_with(s["a"], s["b"], lambda x, y: F.when(y.isNull(), F.array(x)).otherwise(F.array(x, y)))), "")

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, turn, join)


def permuted_number(value: Column, a: int, b: int, key: str, kind: str) -> Column:
    """A keyed permutation of 0 .. a * b - 1."""
    start = F.struct(F.floor(value / b).cast("long").alias("x"), (value % b).cast("long").alias("y"))

    def more(r, other):
        return F.conv(F.substring(_digest(key, F.lit(kind), r, other.cast("string")), 1, 12), 16, 10).cast("long")

    def turn(s, r):
        return F.when(r % 2 == 0, F.struct(((s["x"] + more(r, s["y"])) % a).alias("x"), s["y"].alias("y"))).otherwise(F.struct(s["x"].alias("x"), ((s["y"] + more(r, s["x"])) % b).alias("y")))

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), start, turn, lambda s: s["x"] * b + s["y"])


def luhn_sum(digits: Column, odd_first: bool = True) -> Column:
    """Sum of the digits, read from the right, every second one doubled; odd_first: the last one is not."""
    n = F.length(digits)

    def part(total, i):
        d = F.substring(digits, n - i, F.lit(1)).cast("int")
        twice = d * 2 - F.when(d > 4, 9).otherwise(0)
        return total + F.when(i % 2 == (1 if odd_first else 0), twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), part)


def _card(x: Column, key: str) -> Column:
    def image(digits):
        def with_check(body):
            return F.concat(body, ((10 - luhn_sum(body, False) % 10) % 10).cast("string"))

        def spread(new):  # digits go back to where separators left them
            chars = F.filter(F.split(x, ""), lambda c: c != "")
            place = lambda i: F.length(F.regexp_replace(F.substring(x, F.lit(1), i + 1), "[ -]", ""))
            return F.array_join(F.transform(chars, lambda c, i: F.when(c.between("0", "9"), F.substring(new, place(i), F.lit(1))).otherwise(c)), "")

        body = permuted_text(F.substring(digits, F.lit(1), F.length(digits) - 1), key, "card")
        return F.when(luhn_sum(digits) % 10 == 0, _let(_let(body, with_check), spread))

    return _let(F.regexp_replace(x, "[ -]", ""), image)


def _phone(x: Column, key: str) -> Column:
    # the leading digits of area and exchange are 2 to 9: moved among eight values by the digest of the rest
    area, mid, last = F.substring(x, 5, 3), F.substring(x, 10, 3), F.substring(x, 14, 4)
    valid = F.substring(area, 1, 1).between("2", "9") & F.substring(mid, 1, 1).between("2", "9")
    heads = (F.substring(area, 1, 1).cast("int") - 2) * 8 + F.substring(mid, 1, 1).cast("int") - 2
    tail = permuted_text(F.concat(F.substring(area, 2, 2), F.substring(mid, 2, 2), last), key, "phone")
    h = permuted_number(heads.cast("long"), 8, 8, key, "phone-heads")
    parts = _let(F.struct(h.alias("h"), tail.alias("t")), lambda s: F.concat(F.lit("+1 ("), (F.floor(s["h"] / 8) + 2).cast("string"), F.substring(s["t"], 1, 2), F.lit(") "), (s["h"] % 8 + 2).cast("string"), F.substring(s["t"], 3, 2), F.lit("-"), F.substring(s["t"], 5, 4)))
    # other numbers of this form are no valid ones, but are personal all the same
    loose = permuted_text(F.concat(area, mid, last), key, "phone-loose")
    rest = _let(loose, lambda v: F.concat(F.lit("+1 ("), F.substring(v, 1, 3), F.lit(") "), F.substring(v, 4, 3), F.lit("-"), F.substring(v, 7, 4)))
    return F.when(valid, parts).otherwise(rest)


def _ipv4(x: Column, key: str) -> Column:
    parts = F.transform(F.split(x, r"\."), lambda p: p.cast("long"))
    valid = F.forall(parts, lambda p: p <= 255)
    n = permuted_number(parts[1] * 65536 + parts[2] * 256 + parts[3], 4096, 4096, key, "ipv4")
    image = _let(n, lambda v: F.concat_ws(".", parts[0].cast("string"), F.floor(v / 65536).cast("string"), (F.floor(v / 256) % 256).cast("string"), (v % 256).cast("string")))
    return F.when(valid, image)


def _date(x: Column, key: str) -> Column:
    day = F.try_to_timestamp(x, F.lit("yyyy-MM-dd")).cast("date")
    at = F.datediff(day, F.lit(FIRST_DAY).cast("date")).cast("long")
    new = F.date_add(F.lit(FIRST_DAY).cast("date"), permuted_number(at, DAYS_A, DAYS_B, key, "date").cast("int"))
    return F.when((at >= 0) & (at < DAYS_A * DAYS_B), F.date_format(new, "yyyy-MM-dd"))


def _email(x: Column, key: str) -> Column:
    at = F.instr(x, "@")
    return F.concat(permuted_text(F.substring(x, F.lit(1), at - 1), key, "email"), F.substring(x, at, F.length(x)))


def pseudonym(x: Column, key: str) -> Column:
    """The image of one value, or null where it is not valid."""
    return (
        F.when(F.contains(x, F.lit("@")), _email(x, key)).when(F.startswith(x, F.lit("+")), _phone(x, key))
        .when(x.rlike(f"^{DATE}$"), _date(x, key)).when(F.contains(x, F.lit(".")), _ipv4(x, key)).otherwise(_card(x, key))
    )


def pseudonymise(docs: DataFrame, key: str, *, text: str = "text") -> DataFrame:
    """docs with personal data replaced in text, and pii_count, the number of values replaced."""
    names = [c for c in docs.columns if c != "pii_count"]
    (new,) = fresh([*names, "pii_count"], "_new")
    pattern = F.lit(ANY)
    pair = F.transform(F.regexp_extract_all(F.col(text), pattern, F.lit(0)), lambda x: F.struct(x.alias("was"), pseudonym(x, key).alias("now")))
    some = docs.withColumn(new, F.when(F.col(text).rlike("[0-9@]"), pair))
    gaps = F.split(F.col(text), ANY, -1)
    whole = F.array_join(F.zip_with(gaps, F.col(new), lambda g, p: F.concat(g, F.coalesce(p["now"], p["was"], F.lit("")))), "")
    count = F.coalesce(F.size(F.filter(new, lambda p: p["now"].isNotNull())), F.lit(0))
    changed = F.coalesce(F.size(new), F.lit(0)) > 0
    return some.select(*[F.when(changed, whole).otherwise(F.col(c)).alias(c) if c == text else F.col(c) for c in names], F.when(changed, count).otherwise(0).cast("long").alias("pii_count"))
