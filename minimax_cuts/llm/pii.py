"""Format-preserving pseudonyms of personal data by keyed Feistel permutations.

Values are found by pattern and validated: cards by their check digit, bank
accounts by modulus 97, dates by the calendar, network addresses by their range.
A valid value becomes another valid value of the same format, always the same one
under one key, so equal values stay linked over all documents; a permutation
gives different values different pseudonyms.

* Characters: a Feistel network over the two halves of the value.  A round adds a
  keyed hash of one half to the other, character by character within the
  character's class (digits, capitals, small letters; hexadecimal digits of the
  longer network addresses); separators stay.
* Cards and accounts: the body is permuted, the check digits are set anew.
* Dates: the day's number within ``FIRST_DAY .. LAST_DAY`` is permuted by a network
  on its bits, walked on until it falls into the range again.
* Addresses: a network over the four octets, added modulo 256.
* Social security numbers: the digits are permuted, walked on until the number is
  one that can be given out.
* Secrets: what follows a word that announces one, up to 256 characters of it, and
  what follows the prefix of an access key.

Only DataFrame functions run.  A text is split at its values and joined again, so
all else stays as it is, byte for byte.

Defined cases: a null text stays null and has no values; an empty one stays empty;
values that fail validation stay; rows are independent, so repeated rows agree; an
empty table gives an empty result; other columns are carried by ``pseudonymise``
(its result columns replace columns of their names).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROUNDS = 8
FIRST_DAY, LAST_DAY = -25567, 47481  # 1900-01-01 to 2099-12-31, in days from 1970-01-01
DAY_BITS = 18

# fixed values: lengths of bank account numbers by country, from the public registry
IBAN_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH CR HR LI LV", 22: "BG BH DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM",
    28: "AL AZ BY CY DO GT HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU", 31: "MT SC", 32: "LC", 33: "RU",
}
IBAN = "|".join(f"(?:{'|'.join(names.split())})[0-9]{{2}}(?: ?[A-Z0-9]){{{n - 4}}}" for n, names in IBAN_LENGTHS.items())
# fixed values: words that announce a secret, and public prefixes of access keys
ANNOUNCED = r"(?i:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)"
KEY_PREFIX = r"(?:AKIA|ASIA|gh[opsu]_|xox[abps]-|sk-|AIza)"
SECRET_LEAD = ANNOUNCED + r"[\"']?(?: ?= ?|: ?(?=[\"']?[A-Za-z]*[0-9]))[\"']?"

#: kind, pattern.  Order matters: the first that fits at a place wins.  No pattern
#: repeats a group more than 126 times or a class without a bound, so a match
#: attempt costs a bounded number of steps and of stack frames wherever it starts.
PATTERNS = (
    ("secret", rf"(?<![A-Za-z0-9]){SECRET_LEAD}[A-Za-z0-9][A-Za-z0-9+/_-]{{7,255}}+"),
    ("email", r"[A-Za-z0-9._%+-]{1,64}+@(?:[A-Za-z0-9-]{1,63}\.){1,126}[A-Za-z]{2,63}"),
    ("key", rf"(?<![A-Za-z0-9]){KEY_PREFIX}[A-Za-z0-9_-]{{16,64}}(?![A-Za-z0-9_-])"),
    ("iban", rf"(?<![A-Za-z0-9])(?=[A-Z]{{2}}[0-9]{{2}})(?:{IBAN})(?![A-Za-z0-9])"),
    ("ip6", r"(?<![0-9A-Za-z:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![0-9A-Za-z:]|\.[0-9])"),
    ("ip", r"(?<![0-9.])[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}(?![0-9]|\.[0-9])"),
    ("date", r"(?<![0-9A-Za-z./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}\.[0-9]{2}\.[0-9]{4}|[0-9]{2}/[0-9]{2}/[0-9]{4})(?![0-9A-Za-z]|[./-][0-9])"),
    ("ssn", r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z]|-[0-9])"),
    ("phone", r"(?<![0-9A-Za-z])(?:\+[0-9]{1,3} ?\([0-9]{2,4}\) ?[0-9]{3,4}[- ][0-9]{3,4}|\([0-9]{3}\) [0-9]{3}-[0-9]{4}|\+[0-9]{1,3}(?:[ -][0-9]{2,4}){3,4})(?![0-9A-Za-z])"),
    ("card", r"(?<![0-9A-Za-z])(?:[0-9]{4}[ -]){3}[0-9]{1,7}(?![0-9A-Za-z])|(?<![0-9A-Za-z])[0-9]{13,19}(?![0-9A-Za-z])"),
)
ANY = "|".join(f"(?:{p})" for _, p in PATTERNS)
KINDS = tuple(k for k, _ in PATTERNS)


def _keyed(key: str, *parts: Column) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(key), *parts), 512)


def _byte(digest: Column, i: Column) -> Column:
    """Byte i of a hexadecimal digest, round again after its end."""
    return F.conv(F.substring(digest, (i % 64 * 2 + 1).cast("int"), F.lit(2)), 16, 10).cast("int")


HEX = "0123456789abcdef"


def _shifted(half: Column, other: Column, key: str, kind: str, turn: Column, hexadecimal: bool) -> Column:
    """Each character of ``half`` moved on in its class by a keyed hash of ``other``."""

    def move(pair: Column) -> Column:  # a character and its place
        c, digest = pair["c"], _keyed(key, F.lit(kind), turn.cast("string"), F.length(half).cast("string"), (pair["i"] / 64).cast("int").cast("string"), other)
        by, code = _byte(digest, pair["i"]), F.ascii(c)
        within = lambda first, size: F.char(F.lit(first) + (code - first + by) % size)
        if hexadecimal:
            return F.when(c.rlike("^[0-9a-f]$"), F.substring(F.lit(HEX), ((F.instr(F.lit(HEX), c) - 1 + by) % 16 + 1).cast("int"), F.lit(1))).otherwise(c)
        return F.when(c.rlike("^[0-9]$"), within(48, 10)).when(c.rlike("^[A-Z]$"), within(65, 26)).when(c.rlike("^[a-z]$"), within(97, 26)).otherwise(c)

    places = F.transform(F.split(half, ""), lambda c, i: F.struct(c.alias("c"), i.alias("i")))
    return F.when(F.length(half) == 0, "").otherwise(F.array_join(F.transform(places, move), ""))


def permute_text(value: Column, key: str, kind: str, hexadecimal: bool = False) -> Column:
    """The Feistel network over the characters of a text; ``hexadecimal`` takes 0-9 and a-f as one class and nothing else."""
    cut = F.floor(F.length(value) / 2).cast("int")
    start = F.struct(F.substring(value, F.lit(1), cut).alias("a"), F.substring(value, cut + 1, F.length(value)).alias("b"))
    turns = F.array(*[F.lit(i) for i in range(ROUNDS)])
    step = lambda s, t: F.when(t % 2 == 0, F.struct(_shifted(s["a"], s["b"], key, kind, t, hexadecimal).alias("a"), s["b"].alias("b"))).otherwise(F.struct(s["a"].alias("a"), _shifted(s["b"], s["a"], key, kind, t, hexadecimal).alias("b")))
    return F.aggregate(turns, start, step, lambda s: F.concat(s["a"], s["b"]))


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn_sum(digits: Column) -> Column:
    """Sum of the check-digit rule over digits, the last one counted once."""
    each = F.transform(F.split(F.reverse(digits), ""), lambda c, i: (c.cast("int") * (1 + i % 2)))
    return F.aggregate(each, F.lit(0), lambda s, v: s + F.when(v > 9, v - 9).otherwise(v).cast("int"))


def _dressed(format_of: Column, symbols: Column, pattern: str) -> Column:
    """``format_of`` with its characters of the class ``pattern`` replaced by ``symbols`` in turn."""
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("n"))
    step = lambda s, c: F.when(c.rlike(pattern), F.struct(F.concat(s["out"], F.substring(symbols, s["n"] + 1, F.lit(1))).alias("out"), (s["n"] + 1).alias("n"))).otherwise(F.struct(F.concat(s["out"], c).alias("out"), s["n"].alias("n")))
    return F.aggregate(F.split(format_of, ""), start, step, lambda s: s["out"])


def _card(value: Column, key: str) -> Column:
    digits = _digits(value)
    body = permute_text(F.substring(digits, F.lit(1), F.length(digits) - 1), key, "card")
    whole = F.transform(F.array(body), lambda b: F.concat(b, ((10 - luhn_sum(F.concat(b, F.lit("0"))) % 10) % 10).cast("string")))[0]
    return F.when((F.length(digits).between(13, 19)) & (luhn_sum(digits) % 10 == 0), _dressed(value, whole, "^[0-9]$"))


def _mod97(symbols: Column) -> Column:
    """Remainder by 97 of the symbols read as digits, letters as 10 to 35."""
    step = lambda s, c: F.when(c.rlike("^[0-9]$"), (s * 10 + c.cast("int")) % 97).otherwise((s * 100 + F.ascii(c) - 55) % 97).cast("int")
    return F.aggregate(F.split(symbols, ""), F.lit(0), step)


def _iban(value: Column, key: str) -> Column:
    plain = F.replace(value, F.lit(" "), F.lit(""))
    country, body = F.substring(plain, 1, 2), F.substring(plain, F.lit(5), F.length(plain))
    valid = _mod97(F.concat(body, F.substring(plain, 1, 4))) == 1
    new = F.transform(F.array(permute_text(body, key, "iban")), lambda b: F.concat(country, F.lpad((98 - _mod97(F.concat(b, country, F.lit("00")))).cast("string"), 2, "0"), b))[0]
    return F.when(valid & F.length(plain).between(15, 34), _dressed(value, new, "^[A-Z0-9]$"))


def _ip(value: Column, key: str) -> Column:
    octets = F.transform(F.split(value, "\\."), lambda o: o.cast("int"))
    ok = F.forall(octets, lambda o: (o <= 255)) & ~value.rlike(r"(?:^|\.)0[0-9]")

    def step(s: Column, turn: Column) -> Column:
        low = F.when(turn % 2 == 0, 0).otherwise(2)
        other = F.concat_ws(".", F.slice(s, 3 - low, 2))
        digest = _keyed(key, F.lit("ip"), turn.cast("string"), other)
        return F.transform(s, lambda o, i: F.when((i >= low) & (i < low + 2), (o + _byte(digest, i)) % 256).otherwise(o).cast("int"))

    return F.when(ok, F.concat_ws(".", F.aggregate(F.array(*[F.lit(i) for i in range(ROUNDS)]), octets, step)))


def permute_number(value: Column, size: int, bits: int, key: str, kind: str) -> Column:
    """A permutation of 0 .. size - 1: a Feistel network on an even number of bits, walked on until within the range."""
    half = 1 << (bits // 2)

    def network(x: Column) -> Column:
        start = F.struct(F.floor(x / half).cast("int").alias("a"), (x % half).cast("int").alias("b"))
        hashed = lambda s, t: F.conv(F.substring(_keyed(key, F.lit(kind), t.cast("string"), s["b"].cast("string")), 1, 8), 16, 10).cast("long")
        step = lambda s, t: F.struct(s["b"].alias("a"), ((s["a"] + hashed(s, t)) % half).cast("int").alias("b"))
        return F.aggregate(F.array(*[F.lit(i) for i in range(ROUNDS)]), start, step, lambda s: s["a"] * half + s["b"])

    # the chance to be outside after w steps falls as (1 - size / 2**bits) ** w; the walk is long enough for any start
    walk = F.array(*[F.lit(i) for i in range(96)])
    return F.aggregate(walk, F.struct(value.cast("int").alias("x"), F.lit(False).alias("done")), lambda s, _: F.when(s["done"], s).otherwise(F.transform(F.array(network(s["x"])), lambda y: F.struct(y.cast("int").alias("x"), (y < size).alias("done")))[0]), lambda s: F.when(s["done"], s["x"]))


DATE_FORMATS = ((r"^\d{4}-", "yyyy-MM-dd"), (r"\.", "dd.MM.yyyy"), ("/", "MM/dd/yyyy"))


def _date(value: Column, key: str) -> Column:
    out = F.lit(None).cast("string")
    for mark, form in DATE_FORMATS:
        day = F.unix_date(F.try_to_timestamp(value, F.lit(form)).cast("date"))
        new = permute_number(day - FIRST_DAY, LAST_DAY - FIRST_DAY + 1, DAY_BITS, key, "date")
        text = F.date_format(F.date_from_unix_date((new + FIRST_DAY).cast("int")), form)
        out = F.when(value.rlike(mark) & out.isNull() & day.between(FIRST_DAY, LAST_DAY), text).otherwise(out)
    return out


def _phone(value: Column, key: str) -> Column:
    """All digits but the country's."""
    lead = F.regexp_extract(value, r"^(\+[0-9]{1,3}(?=[ (-]))?", 0)
    return F.concat(lead, permute_text(F.substring(value, F.length(lead) + 1, F.length(value)), key, "phone"))


def _email(value: Column, key: str) -> Column:
    """The local part; domains say who serves the mail, not whose it is."""
    return F.concat(permute_text(F.substring_index(value, "@", 1), key, "email"), F.lit("@"), F.substring_index(value, "@", -1))


SSN_INVALID = "^(?:000|666|9)|-00-|-0000$"
#: Steps of the walk: one in nine numbers is not given out, so 24 steps fail once in 10 ** 22.
SSN_WALK = 24


def _ssn(value: Column, key: str) -> Column:
    start = F.struct(value.alias("x"), F.lit(False).alias("done"))
    judged = lambda x: F.transform(F.array(x), lambda y: F.struct(y.alias("x"), (~y.rlike(SSN_INVALID)).alias("done")))[0]
    walked = F.aggregate(F.array(*[F.lit(i) for i in range(SSN_WALK)]), start, lambda s, _: F.when(s["done"], s).otherwise(judged(permute_text(s["x"], key, "ssn"))), lambda s: s["x"])
    return F.when(~value.rlike(SSN_INVALID), walked)


def _secret(value: Column, key: str) -> Column:
    """All that follows the announcing word."""
    lead = F.regexp_extract(value, f"^{SECRET_LEAD}", 0)
    return F.concat(lead, permute_text(F.substring(value, F.length(lead) + 1, F.length(value)), key, "secret"))


def _key(value: Column, key: str) -> Column:
    lead = F.regexp_extract(value, f"^{KEY_PREFIX}", 0)
    return F.concat(lead, permute_text(F.substring(value, F.length(lead) + 1, F.length(value)), key, "key"))


def _ip6(value: Column, key: str) -> Column:
    """Hexadecimal digits; a short form keeps its places.  At most seven groups stand beside the ``::``."""
    groups = F.size(F.filter(F.split(value, ":"), lambda g: g != ""))
    new = permute_text(F.lower(value), key, "ip6", hexadecimal=True)
    return F.when((groups == 8) | (value.contains("::") & (groups < 8)), F.when(value.rlike("[A-F]"), F.upper(new)).otherwise(new))


REPLACE = {
    "email": _email,
    "key": _key,
    "secret": _secret,
    "iban": _iban,
    "ip6": _ip6,
    "ip": _ip,
    "date": _date,
    "ssn": _ssn,
    "phone": _phone,
    "card": _card,
}

#: Whole shapes that tell the kinds apart, in this order: what was found fits its own pattern, context included.
SHAPES = (
    ("secret", f"^{SECRET_LEAD}"), ("email", "@"), ("key", f"^{KEY_PREFIX}"), ("iban", "^[A-Z]{2}[0-9]{2}"), ("ip6", ":"), ("ip", r"^[0-9]{1,3}(?:\.[0-9]{1,3}){3}$"),
    ("date", r"^(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}([./])[0-9]{2}\1[0-9]{4})$"), ("ssn", "^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), ("phone", "^[+(]"),
)


def _kind(value: Column) -> Column:
    shape = F.lit(None).cast("string")
    for kind, pattern in SHAPES:
        shape = F.coalesce(shape, F.when(value.rlike(pattern), kind))
    return F.coalesce(shape, F.lit("card"))


def pseudonymise(docs: DataFrame, key: str, text_col: str = "text") -> DataFrame:
    """``docs`` with pseudonyms in its texts, ``n_private`` (values replaced) and ``kinds`` (a count for each kind found).

    ``key`` is the secret that links a value to its pseudonym; keep it apart from the data.
    """
    may = F.col(text_col).rlike(f"[0-9@]|{ANNOUNCED}|{KEY_PREFIX}")
    found = docs.withColumn("__found", F.when(may, F.regexp_extract_all(F.col(text_col), F.lit(ANY), F.lit(0))).otherwise(F.array().cast("array<string>")))

    def replaced(value: Column) -> Column:
        kind, out = _kind(value), F.lit(None).cast("string")
        for name, f in REPLACE.items():
            out = F.when(kind == name, f(value, key)).otherwise(out)
        return F.struct(kind.alias("kind"), value.alias("old"), out.alias("new"))

    found = found.withColumn("__made", F.transform("__found", replaced))
    parts = F.split(F.col(text_col), ANY, -1)
    woven = F.zip_with(parts, F.col("__made"), lambda p, m: F.concat(p, F.coalesce(m["new"], m["old"], F.lit(""))))
    text = F.when(F.size("__found") > 0, F.array_join(woven, "")).otherwise(F.col(text_col))
    valid = F.filter("__made", lambda m: m["new"].isNotNull())
    of_kind = F.transform(valid, lambda m: m["kind"])
    counts = F.transform(F.array(*map(F.lit, KINDS)), lambda k: F.struct(k.alias("kind"), F.size(F.filter(of_kind, lambda m: m == k)).alias("n")))
    kinds = F.array_join(F.transform(F.filter(counts, lambda c: c["n"] > 0), lambda c: F.concat_ws(":", c["kind"], c["n"].cast("string"))), ",")
    n = F.when(F.col("__found").isNotNull(), F.size(valid)).otherwise(0).cast("long")
    carried = [c for c in docs.columns if c not in (text_col, "n_private", "kinds")]
    return found.select(*carried, text.alias(text_col), n.alias("n_private"), F.coalesce(kinds, F.lit("")).alias("kinds"))
