"""Format-preserving pseudonyms for personal data, in DataFrame functions only.

Values found in a text are checked (check digits, calendars, number ranges) and permuted by a keyed Feistel network
within their own format: a card number keeps its length and a right check digit, an account number its country and a
right remainder, an address four octets, a date its notation. What fails its check stays as it is. Equal values get
equal pseudonyms in every document; `unmask` takes them back for who holds the key.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ready

ROUNDS = 8
#: The patterns of values, tried in this order at each place. Each begins at a border and has bounded or
#: possessive runs, so a text is searched in linear time.
EMAIL = r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,64}+@(?:[A-Za-z0-9\-]{1,63}\.){1,8}[A-Za-z]{2,24}"
ACCESS = r"(?<![0-9A-Za-z])AKIA[0-9A-Z]{16}(?![0-9A-Za-z])"
ASSIGNED = r"(?<=password=|secret=|token=)(?=[0-9]{0,30}[A-Fa-f])[A-Fa-f0-9]{8,31}+(?![A-Za-z0-9])"
SECRET = r"(?<![A-Za-z0-9])(?=[A-Fa-f]{0,31}[0-9])[A-Fa-f0-9]{32,256}+(?![A-Za-z0-9])"
IPV4 = r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])(?![0-9]|\.[0-9])"
ISO_DATE = r"(?<![0-9\-])[0-9]{4}-[0-9]{2}-[0-9]{2}(?![0-9\-])"
POINT_DATE = r"(?<![0-9.])[0-9]{2}\.[0-9]{2}\.[0-9]{4}(?![0-9]|\.[0-9])"
SLASH_DATE = r"(?<![0-9/])[0-9]{2}/[0-9]{2}/[0-9]{4}(?![0-9/])"
PHONE = r"(?<![0-9A-Za-z])(?:\+[0-9]{1,3}[ \-.]?)?\([0-9]{2,4}\)[ \-.]?[0-9]{3,4}[\-. ][0-9]{4}(?![0-9])|(?<![0-9A-Za-z])\+[0-9]{1,3}[ \-.]?[0-9]{2,4}(?:[ \-.][0-9]{2,4}){1,3}(?![0-9]|[.\-][0-9])|(?<![0-9A-Za-z])\+[0-9]{8,15}(?![0-9])|(?<![0-9A-Za-z.\-])[0-9]{3}[\-.][0-9]{3}[\-.][0-9]{4}(?![0-9])"
SSN = r"(?<![0-9A-Za-z\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])"
CARD = r"(?<![0-9A-Za-z])[0-9]{4}(?:[ \-]?[0-9]{6}[ \-]?[0-9]{5}|(?:[ \-]?[0-9]{4}){2}[ \-]?[0-9]{1,7})(?![0-9A-Za-z])"
IBAN = r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])"
KINDS = {"email": EMAIL, "access": ACCESS, "secret": SECRET, "iso_date": ISO_DATE, "point_date": POINT_DATE, "slash_date": SLASH_DATE, "ipv4": IPV4, "ssn": SSN, "phone": PHONE, "card": CARD, "iban": IBAN, "assigned": ASSIGNED}
DATES = {"iso_date": "yyyy-MM-dd", "point_date": "dd.MM.yyyy", "slash_date": "MM/dd/yyyy"}
ANY = "|".join(f"(?:{x})" for x in KINDS.values())
#: A cheap look before the patterns: a text without any of these holds no value.
HINT = r"[0-9@]|AKIA|password=|secret=|token="
#: Days of 400 years from 1700-01-01 to 2099-12-31, 146097 = 189 * 773: dates permute within them.
FIRST_DAY, DAYS_A, DAYS_B = "1700-01-01", 189, 773
#: Social security numbers: 898 areas (001 to 899 without 666) and 99 groups in one half, 9999 serials in the other.
AREAS, GROUPS, SERIALS = 898, 99, 9999
LETTERS = (("a", 26), ("A", 26), ("0", 10))
HEX = (("a", 6), ("A", 6), ("0", 10))


class Cipher:
    """A key and a direction: 1 makes pseudonyms, -1 takes them back."""

    def __init__(self, key: str, way: int = 1) -> None:
        self.key, self.way = key, way

    def rounds(self) -> Column:
        return F.sequence(F.lit(0), F.lit(ROUNDS - 1)) if self.way > 0 else F.sequence(F.lit(ROUNDS - 1), F.lit(0), F.lit(-1))

    def mix(self, tweak: Column | str, i: Column, half: Column) -> Column:
        """A keyed round function: 60 bits of MD5."""
        tweak = F.lit(tweak) if isinstance(tweak, str) else tweak
        said = F.concat_ws("/", F.lit(self.key), tweak, i.cast("string"), half.cast("string"))
        return F.conv(F.substring(F.md5(said.cast("binary")), 1, 15), 16, 10).cast("long")

    def feistel(self, left: Column, right: Column, a: Column, b: Column, tweak: Column | str) -> Column:
        """A keyed permutation of pairs in [0, a) x [0, b): rounds add a function of one half to the other in turn."""
        move = lambda x, by, n: F.pmod(x + self.way * F.pmod(by, n), n)
        step = lambda s, i: F.struct(
            F.when(i % 2 == 0, move(s["l"], self.mix(tweak, i, s["r"]), a)).otherwise(s["l"]).alias("l"),
            F.when(i % 2 == 1, move(s["r"], self.mix(tweak, i, s["l"]), b)).otherwise(s["r"]).alias("r"),
        )
        return F.aggregate(self.rounds(), F.struct(left.cast("long").alias("l"), right.cast("long").alias("r")), step)

    def digits(self, digits: Column, tweak: str) -> Column:
        """A keyed permutation of the strings of as many digits (up to 36)."""
        half = F.ceil(F.length(digits) / 2).cast("int")
        power = lambda n: F.rpad(F.lit("1"), n + 1, "0").cast("long")
        rest = F.length(digits) - half
        left, right = F.substring(digits, F.lit(1), half).cast("long"), F.coalesce(F.substring(digits, half + 1, rest).cast("long"), F.lit(0).cast("long"))
        tweaked = F.concat_ws(":", F.lit(tweak), F.length(digits).cast("string"))
        return _let(self.feistel(left, right, power(half), power(rest), tweaked), lambda s: F.concat(F.lpad(s["l"].cast("string"), half, "0"), F.when(rest > 0, F.lpad(s["r"].cast("string"), rest, "0")).otherwise(F.lit(""))))

    def letters(self, value: Column, tweak: str, kinds: tuple = LETTERS) -> Column:
        """Letters and digits permuted within their kind, other characters kept.

        Odd and even places are the two halves of a Feistel network whose rounds shift each character of one half,
        within its kind, by bytes drawn from the other half and the key.
        """

        def shift(c: Column, by: Column) -> Column:
            code = F.ascii(c)
            out = c
            for first, n in kinds:
                inside = (code >= ord(first)) & (code < ord(first) + n)
                out = F.when(inside, F.char(F.lit(ord(first)) + F.pmod(code - ord(first) + self.way * by, F.lit(n)))).otherwise(out)
            return out

        def step(chars: Column, r: Column) -> Column:
            still = F.array_join(F.filter(chars, lambda c, i: i % 2 != r % 2), "")
            seed = F.concat_ws("/", F.lit(self.key), F.lit(tweak), r.cast("string"), F.size(chars).cast("string"), still)
            draw = lambda h, i: F.conv(F.substring(F.md5(F.concat_ws("/", h, i.cast("string")).cast("binary")), 1, 7), 16, 10).cast("int")
            return _let(F.md5(seed.cast("binary")), lambda h: F.transform(chars, lambda c, i: F.when(i % 2 == r % 2, shift(c, draw(h, i))).otherwise(c)))

        return F.array_join(F.aggregate(self.rounds(), F.split(value, ""), lambda s, r: step(s, r)), "")

    # -- the kinds -------------------------------------------------------------------------------

    def phone(self, value: Column) -> Column:
        """The country code stays, so the number stays a valid one of its country's form."""
        code = F.regexp_extract(value, r"^\+[0-9]{1,3}", 0)
        rest = F.substring(value, F.length(code) + 1, F.length(value))
        return F.concat(code, _refill(rest, self.digits(_only_digits(rest), "phone"), "[0-9]"))

    def card(self, value: Column) -> Column:
        """All digits but the last are permuted; the last is the check digit of the new ones."""
        digits = _only_digits(value)
        body = self.digits(F.substring(digits, F.lit(1), F.length(digits) - 1), "card")
        return _refill(value, _let(body, lambda b: F.concat(b, F.pmod(10 - luhn_sum(b, 0) % 10, F.lit(10)).cast("string"))), "[0-9]")

    def iban(self, value: Column) -> Column:
        """The country stays, the account is permuted, the two check digits follow."""
        plain = F.replace(value, F.lit(" "), F.lit(""))
        country = F.substring(plain, 1, 2)
        account = self.letters(F.substring(plain, F.lit(5), F.length(plain)), "iban")
        done = _let(account, lambda x: F.concat(country, F.lpad((98 - rest_97(F.concat(x, country, F.lit("00")))).cast("string"), 2, "0"), x))
        return _refill(value, done, "[^ ]")

    def ssn(self, value: Column) -> Column:
        p = F.split(value, "-")
        at = lambda i: F.element_at(p, i).cast("long")
        area = at(1) - F.when(at(1) > 666, 2).otherwise(1)
        mixed = self.feistel(area * GROUPS + at(2) - 1, at(3) - 1, F.lit(AREAS * GROUPS).cast("long"), F.lit(SERIALS).cast("long"), "ssn")

        def written(s: Column) -> Column:
            a = F.floor(s["l"] / GROUPS)
            return F.concat_ws("-", F.lpad((a + F.when(a >= 665, 2).otherwise(1)).cast("string"), 3, "0"), F.lpad((s["l"] % GROUPS + 1).cast("string"), 2, "0"), F.lpad((s["r"] + 1).cast("string"), 4, "0"))

        return _let(mixed, written)

    def ipv4(self, value: Column) -> Column:
        p = F.split(value, r"\.")
        at = lambda i: F.element_at(p, i).cast("long")
        size = F.lit(65536).cast("long")
        mixed = self.feistel(at(1) * 256 + at(2), at(3) * 256 + at(4), size, size, "ipv4")
        return _let(mixed, lambda s: F.concat_ws(".", *[x.cast("string") for h in ("l", "r") for x in (F.floor(s[h] / 256), s[h] % 256)]))

    def date(self, value: Column, form: str) -> Column:
        """A date of the 400 years becomes another in the same notation."""
        day = _day(value, form)
        mixed = self.feistel(F.floor(day / DAYS_B), day % DAYS_B, F.lit(DAYS_A).cast("long"), F.lit(DAYS_B).cast("long"), "date")
        return _let(mixed, lambda s: F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), (s["l"] * DAYS_B + s["r"]).cast("int")), form))

    def email(self, value: Column) -> Column:
        """The part before the @ is permuted; the domain too, but for its last name."""
        at = F.instr(value, "@")
        local, domain = F.substring(value, F.lit(1), at - 1), F.substring(value, at + 1, F.length(value))
        last = F.substring_index(domain, ".", -1)
        return F.concat(self.letters(local, "local"), F.lit("@"), self.letters(F.substring(domain, F.lit(1), F.length(domain) - F.length(last) - 1), "domain"), F.lit("."), last)

    def __call__(self, kind: Column, value: Column) -> Column:
        """The pseudonym of a value of that kind; the value itself where it has none."""
        ways = {
            "email": self.email(value), "access": F.concat(F.lit("AKIA"), self.letters(F.substring(value, 5, 16), "access")), "assigned": self.letters(value, "assigned", HEX), "secret": self.letters(value, "hex", HEX),
            "ipv4": self.ipv4(value), "ssn": self.ssn(value), "phone": self.phone(value), "card": self.card(value), "iban": self.iban(value),
            **{k: self.date(value, form) for k, form in DATES.items()},
        }
        return reduce(lambda c, n: c.when(kind == n, ways[n]), list(ways)[1:], F.when(kind == "email", ways["email"])).otherwise(value)


def _let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def luhn_sum(digits: Column, doubled_first_from_right: int) -> Column:
    """The check sum of a string of digits; every second digit counts doubled, from the given place from the right."""
    places = F.sequence(F.lit(0), F.length(digits) - 1)
    digit = lambda i: F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
    worth = lambda i: F.when(i % 2 == doubled_first_from_right, digit(i) * 2 - F.when(digit(i) > 4, 9).otherwise(0)).otherwise(digit(i))
    return F.aggregate(places, F.lit(0), lambda a, i: a + worth(i))


def luhn_valid(digits: Column) -> Column:
    return luhn_sum(digits, 1) % 10 == 0


def rest_97(chars: Column) -> Column:
    """Remainder by 97 of a string of digits and capitals, a capital standing for two digits from 10 on."""
    code = lambda c: F.ascii(c) - F.when(F.ascii(c) > 57, 55).otherwise(48)
    return F.aggregate(F.split(chars, ""), F.lit(0), lambda a, c: (a * F.when(code(c) > 9, 100).otherwise(10) + code(c)) % 97)


def iban_valid(value: Column) -> Column:
    plain = F.replace(value, F.lit(" "), F.lit(""))
    return F.substring(plain, 3, 2).between("02", "98") & (rest_97(F.concat(F.substring(plain, F.lit(5), F.length(plain)), F.substring(plain, 1, 4))) == 1)


def _refill(value: Column, chars: Column, place: str) -> Column:
    """`value` with the characters that match `place` replaced in turn."""
    done = F.aggregate(
        F.split(value, ""),
        F.struct(F.lit("").alias("out"), F.lit(1).alias("at")),
        lambda s, c: F.when(c.rlike(f"^{place}$"), F.struct(F.concat(s["out"], F.substring(chars, s["at"], F.lit(1))).alias("out"), (s["at"] + 1).alias("at"))).otherwise(F.struct(F.concat(s["out"], c).alias("out"), s["at"].alias("at"))),
    )
    return done["out"]


def _only_digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _day(value: Column, form: str) -> Column:
    """Days from FIRST_DAY on; null where the value is no date of the 400 years."""
    day = F.datediff(F.try_to_date(value, form), F.lit(FIRST_DAY).cast("date")).cast("long")
    return F.when((day >= 0) & (day < DAYS_A * DAYS_B), day)


def kind(value: Column) -> Column:
    """Which pattern a found value has; null where it fails the check of its kind."""
    digits = F.length(_only_digits(value))
    checks = {
        **{k: _day(value, form).isNotNull() for k, form in DATES.items()},
        "ssn": ~value.rlike("^(?:000|666|9)|-00-|-0000$"), "phone": digits.between(7, 15), "card": digits.between(13, 19) & luhn_valid(_only_digits(value)), "iban": iban_valid(value),
    }
    whole = lambda x: value.rlike(f"^(?:{x.replace('(?<=password=|secret=|token=)', '')})$")
    named = lambda k: F.when(checks[k], F.lit(k)) if k in checks else F.lit(k)
    names = list(KINDS)
    return reduce(lambda c, k: c.when(whole(KINDS[k]), named(k)), names[1:], F.when(whole(KINDS[names[0]]), named(names[0])))


def _changed(docs: DataFrame, cipher: Cipher, text: str, count: str) -> DataFrame:
    ready(docs.sparkSession)
    names = docs.columns
    plain = docs.toDF(*[f"c{i}" for i in range(len(names))])  # so that no column's name clashes
    col = F.col(f"c{names.index(text)}")
    found = F.when(col.rlike(HINT), F.regexp_extract_all(col, F.lit(ANY), F.lit(0)))
    values = F.transform(F.coalesce(found, F.array().cast("array<string>")), lambda x: F.struct(x.alias("v"), kind(x).alias("k")))
    with_values = plain.withColumn("values", values)
    new = F.transform("values", lambda x: cipher(x["k"], x["v"]))
    joined = F.array_join(F.zip_with(F.split(col, ANY, -1), new, lambda g, x: F.concat(g, F.coalesce(x, F.lit("")))), "")
    n = F.size(F.filter("values", lambda x: x["k"].isNotNull())).cast("long")
    out = [F.when(n > 0, joined).otherwise(col).alias(text) if x == text else F.col(f"c{i}").alias(x) for i, x in enumerate(names) if x != count]
    return with_values.select(*out, n.alias(count))


def mask(docs: DataFrame, key: str, text: str = "text", count: str = "_n_values") -> DataFrame:
    """`docs` with every valid value of `text` replaced by its pseudonym, and `count`, their number.

    What lies between values, and values that fail their check, are not touched. A null text stays null (0 values);
    repeated rows stay; other columns pass through (one named as `count` is replaced); an empty table gives no rows.
    No shuffle; a text is handled by itself, in time linear in its length. Dates with the day before the month and
    slashes count as valid only where they are dates with the month first too.
    """
    return _changed(docs, Cipher(key), text, count)


def unmask(docs: DataFrame, key: str, text: str = "text", count: str = "_n_values") -> DataFrame:
    """`mask` taken back with the same key."""
    return _changed(docs, Cipher(key, -1), text, count)
