"""Format-preserving pseudonyms for personal numbers and dates, by keyed Feistel permutations.

Everything is a DataFrame expression: matches are taken out with ``regexp_extract_all``,
validated, permuted, and put back between the pieces that ``split`` leaves. Equal values
get equal pseudonyms whatever their separators, in every document, under one key.

Kinds: payment cards (13 to 19 digits with a valid check digit, which stays valid), IBANs (their check
digits are made anew), telephone numbers (the national number; a country code behind a plus
sign stays, however it is set apart, so a number with and without it stays linked), social security numbers (in the valid ranges),
IPv4 addresses (valid octets), e-mail addresses (letters and digits of the local part; letter
case is kept but makes no other pseudonym) and
calendar dates (valid days of 1900 to 2099 map to such days).

What may be an IBAN is first looked up at every place where one could begin: of the cuts
before a separator the one of the country's length counts if it is valid, else the longest
valid one. Of what may be a card it is the longest cut whose check digit is right. Only these
strings are then searched for, in one pattern made for the row, so what is no IBAN or card is
left to the other kinds. Digits that follow a card as a group of their own become part of it
where the longer number happens to pass the check digit too (one in ten).

Edge cases: null stays null and empty stays empty; text without matches is unchanged; a
match that fails validation is unchanged; repeated rows give repeated results; an empty
table gives an empty result. Only the text column is replaced; all others stay: a count whose
name the table has already gets underscores behind its own.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROUNDS = 8
_DAY0, _DAYS = "1900-01-01", 73_049  # 73,049 = 17 x 4,297, so pairs of residues are exactly the days

#: One pattern for all kinds, tried in this order at each place.
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
    "iban": r"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b",
    "ip": r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9]|\.[0-9])",
    "date": r"(?<![0-9A-Za-z/-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{4}/[0-9]{2}/[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9A-Za-z/]|-[0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "card": r"(?<![0-9A-Za-z+])[0-9](?:[ -]?[0-9]){12,18}(?![0-9A-Za-z])",
    "phone": r"(?<![0-9A-Za-z])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{2,4}\)[ .-]?|[0-9]{2,4}[ .-])[0-9]{3,4}[ .-][0-9]{3,4}(?![0-9A-Za-z-])|\+[0-9]{8,15}(?![0-9A-Za-z])",
}
#: A text without any of these has no match; it skips the rest.
_HINT = r"[0-9@]"
_NEVER = "(?!)"
#: What stands before and after the valid strings of a checked kind, and the longest text that may hold one at each place.
CHECKED = {
    "iban": (r"\b(?=[A-Z]{2}[0-9]{2})", r"\b", r"\b(?=([A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?))"),
    "card": (r"(?<![0-9A-Za-z+])(?=[0-9])", r"(?![0-9A-Za-z])", r"(?<![0-9A-Za-z+])(?=([0-9](?:[ -]?[0-9]){12,18}))"),
}
#: The length of each country's IBAN.
IBAN_LENGTHS = {
    "AD": 24, "AE": 23, "AL": 28, "AT": 20, "AZ": 28, "BA": 20, "BE": 16, "BG": 22, "BH": 22, "BR": 29, "BY": 28, "CH": 21, "CR": 22, "CY": 28, "CZ": 24, "DE": 22, "DJ": 27, "DK": 18, "DO": 28,
    "EE": 20, "EG": 29, "ES": 24, "FI": 18, "FK": 18, "FO": 18, "FR": 27, "GB": 22, "GE": 22, "GI": 23, "GL": 18, "GR": 27, "GT": 28, "HN": 28, "HR": 21, "HU": 28, "IE": 22, "IL": 23, "IQ": 23, "IS": 26,
    "IT": 27, "JO": 30, "KW": 30, "KZ": 20, "LB": 28, "LC": 32, "LI": 21, "LT": 20, "LU": 20, "LV": 21, "LY": 25, "MC": 27, "MD": 24, "ME": 22, "MK": 19, "MN": 20, "MR": 27, "MT": 31, "MU": 30, "NI": 28,
    "NL": 18, "NO": 15, "OM": 23, "PK": 24, "PL": 28, "PS": 29, "PT": 25, "QA": 29, "RO": 24, "RS": 22, "RU": 33, "SA": 24, "SC": 31, "SD": 18, "SE": 24, "SI": 19, "SK": 24, "SM": 27, "SO": 23, "ST": 25,
    "SV": 28, "TL": 23, "TN": 24, "TR": 26, "UA": 29, "VA": 22, "VG": 24, "XK": 20, "YE": 30,
}


#: The country calling codes of one and of two digits; all others have three.
ONE_DIGIT_CODES = ("1", "7")
TWO_DIGIT_CODES = (
    "20", "27", "30", "31", "32", "33", "34", "36", "39", "40", "41", "43", "44", "45", "46", "47", "48", "49", "51", "52", "53", "54", "55", "56", "57", "58",
    "60", "61", "62", "63", "64", "65", "66", "81", "82", "84", "86", "90", "91", "92", "93", "94", "95", "98",
)


def _keyed(key: Column, label: Column, value: Column, modulus: Column) -> Column:
    """A pseudorandom number below the modulus, from the key, a label and a value."""
    digest = F.sha2(F.concat_ws("|", key, label, value.cast("string")), 256)
    return F.pmod(F.conv(F.substring(digest, 1, 15), 16, 10).cast("bigint"), modulus)


def feistel(value: Column, low: Column, high: Column, key: Column, tweak: Column, inverse: bool = False) -> Column:
    """Permute 0 .. low*high-1 by rounds that add a keyed function of one residue to the other.

    ``value`` is high part * low + low part; both sizes may be any numbers below 2^31.
    """
    low, high = low.cast("bigint"), high.cast("bigint")
    value = value.cast("bigint")
    start = F.struct(F.call_function("div", value, low).alias("a"), F.pmod(value, low).alias("b"))
    steps = F.sequence(F.lit(ROUNDS - 1), F.lit(0)) if inverse else F.sequence(F.lit(0), F.lit(ROUNDS - 1))
    sign = -1 if inverse else 1

    def turn(state: Column, i: Column) -> Column:
        label = F.concat_ws(":", tweak, i.cast("string"))
        even = i % 2 == 0
        a = F.when(even, F.pmod(state.a + sign * _keyed(key, label, state.b, high), high)).otherwise(state.a)
        b = F.when(even, state.b).otherwise(F.pmod(state.b + sign * _keyed(key, label, state.a, low), low))
        return F.struct(a.alias("a"), b.alias("b"))

    return F.aggregate(steps, start, turn, lambda s: s.a * low + s.b)


def _permute_digits(digits: Column, key: Column, tweak: str, inverse: bool = False) -> Column:
    """A string of 1 to 18 digits to one of the same length."""
    n = F.length(digits)
    half = F.floor(n / 2).cast("int")
    tens = lambda k: F.pow(F.lit(10.0), k).cast("bigint")
    out = feistel(digits.cast("bigint"), tens(half), tens(n - half), key, F.concat(F.lit(tweak), n.cast("string")), inverse)
    return F.lpad(out.cast("string"), n, "0")


def _chars(text: Column) -> Column:
    return F.filter(F.split(text, ""), lambda c: c != "")


def _refill(shape: Column, digits: Column) -> Column:
    """The shape with its digits replaced in order."""
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("next"))

    def put(state: Column, c: Column) -> Column:
        digit = c.rlike("[0-9]")
        return F.struct(F.concat(state.out, F.when(digit, F.substring(digits, state.next, F.lit(1))).otherwise(c)).alias("out"), (state.next + F.when(digit, 1).otherwise(0)).alias("next"))

    return F.aggregate(_chars(shape), start, put, lambda s: s.out)


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, "[^0-9]", "")


def luhn_digit(payload: Column) -> Column:
    """The check digit that a payment number's other digits ask for."""
    total = F.aggregate(
        F.transform(F.reverse(_chars(payload)), lambda c, i: F.when(i % 2 == 0, F.try_divide(c.cast("int") * 2 - c.cast("int") * 2 % 10, F.lit(10)).cast("int") + c.cast("int") * 2 % 10).otherwise(c.cast("int"))),
        F.lit(0),
        lambda s, x: s + x,
    )
    return F.pmod(10 - F.pmod(total, F.lit(10)), F.lit(10)).cast("string")


def valid_card(match: Column) -> Column:
    digits = _digits(match)
    return luhn_digit(F.substring(digits, F.lit(1), F.length(digits) - 1)) == F.substring(digits, -1, 1)


def _card(match: Column, key: Column) -> Column:
    """All digits but the last are permuted; the check digit is made anew. Invalid ones are unchanged."""
    digits = _digits(match)
    new = _permute_digits(F.substring(digits, F.lit(1), F.length(digits) - 1), key, "card")
    return F.when(valid_card(match), _refill(match, F.concat(new, luhn_digit(new)))).otherwise(match)


def _phone(match: Column, key: Column) -> Column:
    """The country code stays; the digits of the national number are permuted."""
    digits = _digits(match)
    code = F.when(F.substring(digits, 1, 1).isin(*ONE_DIGIT_CODES), 1).when(F.substring(digits, 1, 2).isin(*TWO_DIGIT_CODES), 2).otherwise(3)
    code = F.when(match.startswith("+"), code).otherwise(0)
    national = F.substring(digits, code + 1, F.length(digits))
    return _refill(match, F.concat(F.substring(digits, F.lit(1), code), _permute_digits(national, key, "phone")))


def _ssn(match: Column, key: Column) -> Column:
    """Valid areas 001-899 without 666, groups 01-99, serials 0001-9999: 898 * 99 * 9,999 numbers."""
    area, group, serial = (F.split(match, "-")[i].cast("bigint") for i in range(3))
    valid = (area >= 1) & (area <= 899) & (area != 666) & (group >= 1) & (serial >= 1)
    rank = area - 1 - F.when(area > 666, 1).otherwise(0)
    new = feistel((rank * 99 + group - 1) * 9999 + serial - 1, F.lit(9999), F.lit(898 * 99), key, F.lit("ssn"))
    s, g, a = new % 9999 + 1, F.floor(new / 9999) % 99 + 1, F.floor(new / (9999 * 99)) + 1
    a = a + F.when(a >= 666, 1).otherwise(0)
    return F.when(valid, F.format_string("%03d-%02d-%04d", a.cast("bigint"), g.cast("bigint"), s.cast("bigint"))).otherwise(match)


def _ip(match: Column, key: Column) -> Column:
    parts = F.transform(F.split(match, r"\."), lambda x: x.cast("bigint"))
    valid = F.forall(parts, lambda x: x <= 255)
    value = F.aggregate(parts, F.lit(0).cast("bigint"), lambda s, x: s * 256 + x)
    new = feistel(value, F.lit(65536), F.lit(65536), key, F.lit("ip"))
    octet = lambda shift: F.shiftright(new, shift).bitwiseAND(255).cast("string")
    return F.when(valid, F.concat_ws(".", *(octet(s) for s in (24, 16, 8, 0)))).otherwise(match)


def _permute_chars(text: Column, key: Column, tweak: str) -> Column:
    """Letters and digits replaced within their class by a cipher in which each depends on its
    place and on all others: two passes, backward and forward, of keyed shifts."""
    alphabets = ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789")

    def shifted(c: Column, by: Column) -> Column:
        out = c
        for alphabet in alphabets:
            at = F.instr(F.lit(alphabet), c)
            out = F.when(at > 0, F.substring(F.lit(alphabet), (F.pmod(at - 1 + by, F.lit(len(alphabet))) + 1).cast("int"), F.lit(1))).otherwise(out)
        return out

    def sweep(chars: Column, label: str) -> Column:
        start = F.lit("")
        return F.aggregate(chars, start, lambda done, c: F.concat(done, shifted(c, _keyed(key, F.lit(f"{tweak}{label}"), F.concat_ws("|", F.size(chars).cast("string"), done), F.lit(7_000_003).cast("bigint")))))

    once = sweep(F.reverse(_chars(text)), "a")
    return sweep(F.reverse(_chars(once)), "b")


def _email(match: Column, key: Column) -> Column:
    local = F.substring_index(match, "@", 1)
    new = _chars(_permute_chars(F.lower(local), key, "email"))
    cased = F.zip_with(_chars(local), new, lambda old, c: F.when(old.rlike("[A-Z]"), F.upper(c)).otherwise(c))
    return F.concat(F.array_join(cased, ""), F.lit("@"), F.substring_index(match, "@", -1))


def _iban(match: Column, key: Column) -> Column:
    """The country stays; letters and digits of the account are permuted in their class; check digits are made anew. Invalid ones are unchanged."""
    compact = F.regexp_replace(match, " ", "")
    account = _permute_chars(F.substring(compact, 5, 60), key, "iban")
    check = 98 - iban_remainder(F.concat(account, F.substring(compact, 1, 2), F.lit("00")))
    new = F.concat(F.substring(compact, 1, 2), F.lpad(check.cast("string"), 2, "0"), account)
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("next"))
    spaced = F.aggregate(
        _chars(match),
        start,
        lambda s, c: F.struct(F.concat(s.out, F.when(c == " ", c).otherwise(F.substring(new, s.next, F.lit(1)))).alias("out"), (s.next + F.when(c == " ", 0).otherwise(1)).alias("next")),
        lambda s: s.out,
    )
    return F.when(valid_iban(match), spaced).otherwise(match)


def iban_remainder(text: Column) -> Column:
    """Modulo 97 of the number that letters (A = 10) and digits spell."""
    value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
    return F.aggregate(_chars(text), F.lit(0), lambda s, c: F.pmod(s * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c), F.lit(97)))


def valid_iban(match: Column) -> Column:
    compact = F.regexp_replace(match, " ", "")
    return iban_remainder(F.concat(F.substring(compact, 5, 60), F.substring(compact, 1, 4))) == 1


def _usual_iban(match: Column) -> Column:
    """Whether it has its country's length."""
    lengths = F.create_map(*[F.lit(x) for pair in IBAN_LENGTHS.items() for x in pair])
    return F.coalesce(F.length(F.regexp_replace(match, " ", "")) == lengths[F.substring(match, 1, 2)], F.lit(False))


def _date(match: Column, key: Column) -> Column:
    """A valid day of 1900-2099 to another, written as it was; day before month unless only the other order is valid."""
    year_first = match.rlike("^[0-9]{4}")
    sep = F.regexp_extract(match, "[^0-9]", 0)
    parts = F.split(match, "[^0-9]")
    iso = lambda y, m, d: F.try_to_timestamp(F.concat_ws("-", y, m, d), F.lit("yyyy-MM-dd")).cast("date")
    ymd, dmy, mdy = iso(parts[0], parts[1], parts[2]), iso(parts[2], parts[1], parts[0]), iso(parts[2], parts[0], parts[1])
    day = F.when(year_first, ymd).otherwise(F.coalesce(dmy, mdy))
    number = F.datediff(day, F.lit(_DAY0).cast("date"))
    new = F.date_add(F.lit(_DAY0).cast("date"), feistel(number, F.lit(17), F.lit(_DAYS // 17), key, F.lit("date")).cast("int"))
    y, m, d = F.date_format(new, "yyyy"), F.date_format(new, "MM"), F.date_format(new, "dd")
    shaped = F.when(year_first, F.concat_ws("", y, sep, m, sep, d)).when(dmy.isNotNull(), F.concat_ws("", d, sep, m, sep, y)).otherwise(F.concat_ws("", m, sep, d, sep, y))
    return F.when(day.isNotNull() & (number >= 0) & (number < _DAYS), shaped).otherwise(match)


_MAKERS: dict[str, Callable[[Column, Column], Column]] = {"email": _email, "iban": _iban, "ip": _ip, "date": _date, "ssn": _ssn, "phone": _phone, "card": _card}


_RULES: dict[str, tuple[Callable[[Column], Column], Callable[[Column], Column]]] = {"iban": (valid_iban, _usual_iban), "card": (valid_card, lambda match: F.lit(True))}


def checked_strings(source: Column, kind: str) -> Column:
    """The valid strings of a checked kind in a text, those to be tried first in front; each ends before a separator."""
    valid, usual = _RULES[kind]

    def cuts(longest: Column) -> Column:
        ends = F.filter(F.sequence(F.lit(1), F.length(longest)), lambda n: F.substring(longest, n, F.lit(2)).rlike("^[0-9A-Z](?![0-9A-Z])"))
        return F.transform(ends, lambda n: F.substring(longest, F.lit(1), n))

    shaped = lambda x: x.rlike(f"^(?:{PATTERNS[kind]})$")
    found = F.array_distinct(F.flatten(F.transform(F.regexp_extract_all(source, F.lit(CHECKED[kind][2]), F.lit(1)), cuts)))
    ranked = F.transform(F.filter(found, lambda x: shaped(x) & valid(x)), lambda x: F.struct((~usual(x)).alias("rare"), (-F.length(x)).alias("short"), x.alias("text")))
    return F.transform(F.sort_array(ranked), lambda x: x.text)


def row_pattern(strings: dict[str, Column]) -> Column:
    """The pattern for a row: all kinds in their order; of the checked kinds only the given strings (letters, digits, spaces and hyphens)."""
    parts: list[Column] = []
    for kind, pattern in PATTERNS.items():
        if kind in CHECKED:
            before, after, _ = CHECKED[kind]
            own = F.concat(F.lit(f"{before}(?:"), F.array_join(strings[kind], "|"), F.lit(f"){after}"))
            parts.append(F.when(F.size(strings[kind]) > 0, own).otherwise(F.lit(_NEVER)))
        else:
            parts.append(F.lit(f"(?:{pattern})"))
    return F.concat_ws("|", *parts)


def kind_of(match: Column) -> Column:
    """Which kind a match is: the first whose pattern it is as a whole (look-arounds hold where it was found)."""
    out = F.lit(None).cast("string")
    for kind, pattern in reversed(PATTERNS.items()):
        out = F.when(match.rlike(f"^(?:{pattern})$"), F.lit(kind)).otherwise(out)
    return out


def pseudonym(match: Column, key: Column) -> Column:
    """The pseudonym of one match."""
    kind, out = kind_of(match), match
    for name, make in _MAKERS.items():
        out = F.when(kind == name, make(match, key)).otherwise(out)
    return out


def _free(df: DataFrame, name: str) -> str:
    """The name, with underscores behind it until the frame has no such column."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def pseudonymise(df: DataFrame, key: str, text: str = "text") -> DataFrame:
    """Replace the text column by its pseudonymised form; adds n_pii and one count for each kind.

    Matches are permuted in a branch that only texts with some of them take.
    """
    source = F.col(text)
    own = {name: _free(df, f"__{name}") for name in (*CHECKED, "pattern", "found", "kinds")}
    pattern, matches = F.col(own["pattern"]), F.col(own["found"])
    listed = df.withColumns({own[kind]: F.when(source.rlike(_HINT), checked_strings(source, kind)) for kind in CHECKED})
    made = listed.withColumn(own["pattern"], row_pattern({kind: F.col(own[kind]) for kind in CHECKED}))
    found = made.withColumn(own["found"], F.when(source.rlike(_HINT), F.regexp_extract_all(source, pattern, F.lit(0))).otherwise(F.when(source.isNotNull(), F.array().cast("array<string>"))))
    secret = F.lit(key)
    gaps = F.split(source, pattern, -1)
    new = F.transform(matches, lambda m: pseudonym(m, secret))
    joined = F.array_join(F.flatten(F.zip_with(gaps, F.concat(new, F.array(F.lit(""))), lambda g, m: F.array(g, m))), "")
    out = found.withColumn(own["kinds"], F.transform(matches, kind_of))
    for kind in PATTERNS:
        out = out.withColumn(_free(df, f"n_{kind}"), F.coalesce(F.size(F.filter(own["kinds"], lambda k: k == kind)), F.lit(0)).cast("bigint"))  # noqa: B023
    out = out.withColumn(_free(df, "n_pii"), F.greatest(F.size(matches), F.lit(0)).cast("bigint"))
    return out.withColumn(text, F.when(F.size(matches) > 0, joined).otherwise(source)).drop(*own.values())
