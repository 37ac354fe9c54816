"""Format-preserving Feistel pseudonyms for validated numbers and dates, in DataFrame functions only.

Card numbers (checksum), social security numbers, telephone numbers, network addresses,
calendar dates and e-mail addresses are found, validated, and each replaced by another of
its own kind and format: a Feistel network adds, symbol by symbol and modulo the symbol's
alphabet, a keyed hash of one half to the other half, and back, so it permutes the values
of a format. Equal values get equal pseudonyms whatever the document or the separators,
and the holder of the key can undo them. What fails validation stays as it is, but for
telephone numbers: those of the shape that no exchange hands out are permuted among
themselves, as they may still be somebody's.

Formats covered: card numbers of 13 to 19 digits in groups of 4-4-4-n or one run, social
security numbers 3-2-4, telephone numbers with country code +1, IPv4 addresses without leading
zeros, dates year-month-day of 1900 to 2099, e-mail addresses (the local part is replaced).
Other countries' and day-first formats are not matched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sketchnn.llm.columns import free_name

ROUNDS = 8
#: A value outside its own part of its format (valid or not) is permuted again, so many times at most.
WALK = 160

# What each kind looks like, most specific first. A number that goes on with
# more digits, or with a point and digits, is none.
_EDGE, _END = r"(?<![0-9A-Za-z.+@-])", r"(?![0-9A-Za-z@]|[-.][0-9])"
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24}(?![A-Za-z0-9])",
    "phone": r"(?<![0-9A-Za-z+])\+1[ -]?(?:\([0-9]{3}\)|[0-9]{3})[ -]?[0-9]{3}[ -]?[0-9]{4}(?![0-9A-Za-z])",
    "date": _EDGE + r"(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{4}/[0-9]{2}/[0-9]{2})" + _END,
    "ssn": _EDGE + r"[0-9]{3}-[0-9]{2}-[0-9]{4}" + _END,
    "ip": r"(?<![0-9A-Za-z.])[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}(?![0-9A-Za-z]|\.[0-9])",
    "card": _EDGE + r"(?:[0-9]{4}[ -][0-9]{4}[ -][0-9]{4}[ -][0-9]{1,7}|[0-9]{13,19})" + _END,
}
ANY = "|".join(PATTERNS.values())
#: Every match of ANY holds a match of this, which is far cheaper to look for.
HINT = r"@|[0-9]{3}|[0-9]\.[0-9]"
# Years in which a date counts as one, as days since 1970-01-01 of their first and after their last day.
FIRST_DAY, DAYS = -25567, 73049  # 1900-01-01 to 2099-12-31
# Days as a pair of numbers, one below each of these; their product is the least that holds DAYS.
_DAY_SIDES = (271, 270)


def _add(half: Column, stream: Column, sign: int) -> Column:
    """Each digit or ASCII letter of ``half`` moved by its part of the hex ``stream``, within its alphabet."""
    def move(c: Column, i: Column) -> Column:
        k = F.conv(F.substr(stream, i * 4 + 1, F.lit(4)), 16, 10).cast("int") * sign
        code = F.ascii(c)
        turn = lambda base, n: F.chr(F.pmod(code - base + k, F.lit(n)) + base)
        return (
            F.when(code.between(48, 57), turn(48, 10)).when(code.between(97, 122), turn(97, 26)).when(code.between(65, 90), turn(65, 26)).otherwise(c)
        )

    return F.array_join(F.transform(F.split(half, ""), move), "")


def feistel(text: Column, key: str, tweak: str, undo: bool = False) -> Column:
    """Permute a short ASCII string (up to 64 characters) within its format: digits stay digits, letters keep their case, the rest stays."""
    middle = F.floor(F.length(text) / 2).cast("int")
    start = F.struct(F.substr(text, F.lit(1), middle).alias("l"), F.substr(text, middle + 1, F.length(text)).alias("r"))

    def step(s: Column, i: Column) -> Column:
        def moved(half: Column, by: Column) -> Column:
            seed = F.concat(F.lit(f"{key}|{tweak}|"), i.cast("string"), F.lit("|"), by)
            stream = F.concat(F.sha2(F.concat(seed, F.lit("|0")).cast("binary"), 256), F.sha2(F.concat(seed, F.lit("|1")).cast("binary"), 256))
            return _add(half, stream, -1 if undo else 1)

        even = i % 2 == 0
        return F.struct(F.when(even, moved(s["l"], s["r"])).otherwise(s["l"]).alias("l"), F.when(even, s["r"]).otherwise(moved(s["r"], s["l"])).alias("r"))

    rounds = F.sequence(F.lit(0), F.lit(ROUNDS - 1))
    end = F.aggregate(F.reverse(rounds) if undo else rounds, start, step)
    return F.concat(end["l"], end["r"])


def _numbers(pair: Column, sides: tuple[int, int], key: str, tweak: str, undo: bool) -> Column:
    """Permute struct(l, r) of numbers below ``sides``."""
    def step(s: Column, i: Column) -> Column:
        def moved(part: Column, by: Column, side: int) -> Column:
            mark = F.sha2(F.concat(F.lit(f"{key}|{tweak}|"), i.cast("string"), F.lit("|"), by.cast("string")).cast("binary"), 256)
            k = F.conv(F.substring(mark, 1, 12), 16, 10).cast("long")
            return F.pmod(part - k if undo else part + k, F.lit(side).cast("long"))

        even = i % 2 == 0
        return F.struct(
            F.when(even, moved(s["l"], s["r"], sides[0])).otherwise(s["l"]).alias("l"), F.when(even, s["r"]).otherwise(moved(s["r"], s["l"], sides[1])).alias("r")
        )

    rounds = F.sequence(F.lit(0), F.lit(ROUNDS - 1))
    return F.aggregate(F.reverse(rounds) if undo else rounds, pair, step)


def luhn_sum(digits: Column, doubled_from_right: int) -> Column:
    """Checksum of a string of digits; every second digit is doubled, from the last (0) or the last but one (1)."""
    def weigh(c: Column, i: Column) -> Column:
        d = c.cast("int")
        twice = d * 2 - F.when(d > 4, 9).otherwise(0)
        return F.when(i % 2 == doubled_from_right, twice).otherwise(d)

    return F.aggregate(F.transform(F.split(F.reverse(digits), ""), weigh), F.lit(0), lambda a, x: a + x)


def _fill(template: Column, digits: Column) -> Column:
    """``template`` with its digits replaced in turn by ``digits``."""
    def put(c: Column, i: Column) -> Column:
        place = F.length(F.regexp_replace(F.substr(template, F.lit(1), i + 1), F.lit("[^0-9]"), F.lit("")))
        return F.when(F.ascii(c).between(48, 57), F.substr(digits, place, F.lit(1))).otherwise(c)

    return F.array_join(F.transform(F.split(template, ""), put), "")


def _walk(value: Column, once, valid) -> Column:
    """``once`` applied until ``valid``: still a permutation of the valid values."""
    def step(s: Column, _: Column) -> Column:
        return F.when(s["done"], s).otherwise(_tried(once(s["v"]), valid))

    end = F.aggregate(F.sequence(F.lit(1), F.lit(WALK)), F.struct(value.alias("v"), F.lit(False).alias("done")), step)
    # Not within WALK steps (odds below 1e-30 for these formats): no pseudonym may be given.
    return F.when(end["done"], end["v"]).otherwise(F.raise_error(F.lit("no valid pseudonym found")).cast("string"))


def _tried(v: Column, valid) -> Column:
    return F.transform(F.array(v), lambda x: F.struct(x.alias("v"), valid(x).alias("done")))[0]


def _ssn_valid(d: Column) -> Column:
    area = F.substring(d, 1, 3)
    return (area != "000") & (area != "666") & (area < "900") & (F.substring(d, 4, 2) != "00") & (F.substring(d, 6, 4) != "0000")


def _phone_valid(d: Column) -> Column:
    """Whether ten digits can be a number of the +1 plan: area and exchange begin with 2 to 9 and do not end in 11."""
    part = lambda at: (F.substring(d, at, 1) >= "2") & (F.substring(d, at + 1, 2) != "11")
    return part(1) & part(4)


def _day(digits: Column) -> Column:
    """Days since FIRST_DAY of eight digits, null if they are no date of the years covered."""
    day = F.unix_date(F.try_to_date(F.concat_ws("-", F.substring(digits, 1, 4), F.substring(digits, 5, 2), F.substring(digits, 7, 2)), "yyyy-MM-dd")) - FIRST_DAY
    return F.when(day.between(0, DAYS - 1), day)


def pseudonym(match: Column, key: str, undo: bool = False) -> Column:
    """struct(kind, value) for a string matched by ``ANY``; kind is null, and value the string, if it fails validation."""
    digits = F.regexp_replace(match, F.lit("[^0-9]"), F.lit(""))
    body = F.substr(digits, F.lit(1), F.length(digits) - 1)

    def card() -> Column:
        new = feistel(body, key, "card", undo)
        check = F.pmod(-luhn_sum(new, 0), F.lit(10)).cast("string")
        return F.transform(F.array(F.concat(new, check)), lambda d: _fill(match, d))[0]

    def phone() -> Column:
        own = F.substr(digits, F.lit(2), F.lit(10))
        moved = _walk(own, lambda d: feistel(d, key, "phone", undo), lambda d: _phone_valid(d) == _phone_valid(own))
        return F.transform(F.array(F.concat(F.substr(digits, F.lit(1), F.lit(1)), moved)), lambda d: _fill(match, d))[0]

    def ssn() -> Column:
        return F.transform(F.array(_walk(digits, lambda d: feistel(d, key, "ssn", undo), _ssn_valid)), lambda d: _fill(match, d))[0]

    octets = F.transform(F.split(match, r"\."), lambda o: o.cast("long"))

    def ip() -> Column:
        pair = F.struct((octets[0] * 256 + octets[1]).alias("l"), (octets[2] * 256 + octets[3]).alias("r"))
        out = _numbers(pair, (65536, 65536), key, "ip", undo)
        return F.transform(F.array(out), lambda p: F.concat_ws(".", F.floor(p["l"] / 256), p["l"] % 256, F.floor(p["r"] / 256), p["r"] % 256))[0]

    def date() -> Column:
        def once(v: Column) -> Column:
            n = v.cast("long")
            pair = _numbers(F.struct(F.floor(n / _DAY_SIDES[1]).cast("long").alias("l"), (n % _DAY_SIDES[1]).alias("r")), _DAY_SIDES, key, "date", undo)
            return F.transform(F.array(pair), lambda p: (p["l"] * _DAY_SIDES[1] + p["r"]).cast("string"))[0]

        moved = _walk(_day(digits).cast("string"), once, lambda v: v.cast("long") < DAYS)
        written = F.date_format(F.date_from_unix_date(moved.cast("int") + FIRST_DAY), "yyyyMMdd")
        return F.transform(F.array(written), lambda d: _fill(match, d))[0]

    at = F.instr(match, "@")

    def email() -> Column:
        return F.concat(feistel(F.substr(match, F.lit(1), at - 1), key, "email", undo), F.substr(match, at, F.length(match)))

    kinds = [
        ("email", at > 0, email), ("phone", F.startswith(match, F.lit("+")), phone),
        ("date", F.regexp_like(match, F.lit(r"^[0-9]{4}([-/])[0-9]{2}\1[0-9]{2}$")) & _day(digits).isNotNull(), date),
        ("ssn", F.regexp_like(match, F.lit("^[0-9]{3}-[0-9]{2}-[0-9]{4}$")) & _ssn_valid(digits), ssn),
        ("ip", F.regexp_like(match, F.lit(r"^(?:(?:0|[1-9][0-9]{0,2})(?:\.|$)){4}$")) & F.forall(octets, lambda o: o < 256), ip),
        ("card", F.regexp_like(match, F.lit(r"^[0-9][0-9 -]*$")) & F.length(digits).between(13, 19) & (luhn_sum(digits, 1) % 10 == 0), card),
    ]
    out = F.struct(F.lit(None).cast("string").alias("kind"), match.alias("value"))
    for kind, holds, new in reversed(kinds):
        out = F.when(holds, F.struct(F.lit(kind).alias("kind"), new().alias("value"))).otherwise(out)
    return out


def pseudonymise(df: DataFrame, key: str, text: str = "text", found: str = "found", undo: bool = False) -> DataFrame:
    """``df`` with ``text`` pseudonymised and ``found``: struct(kind, value) of each replacement, in order, with its new value. Map only.

    ``key`` is a secret of the caller; an empty one is refused. Null texts stay null with
    nothing found; whole texts are read, whatever their length; repeated rows are treated
    alike; an empty table gives an empty result. A column called ``found`` is replaced. ``undo`` turns pseudonyms under the same key back, for texts that ``pseudonymise`` made.
    """
    if not key:
        raise ValueError("pseudonyms need a secret key")
    df = df.drop(found)
    parts, made = free_name(df, "_parts"), free_name(df, "_made")
    whole = F.col(f"`{text}`")
    hinted = F.when(F.regexp_like(whole, F.lit(HINT)), whole).otherwise(F.when(whole.isNotNull(), F.lit("")))
    matches = F.transform(F.regexp_extract_all(hinted, F.lit(ANY), F.lit(0)), lambda m: pseudonym(m, key, undo))
    between = F.when(F.size(made) > 0, F.split(whole, ANY, -1))
    joined = F.concat(
        F.array_join(F.zip_with(F.slice(F.col(parts), 1, F.size(made)), F.col(made), lambda p, m: F.concat(p, m["value"])), ""),
        F.element_at(F.col(parts), -1),
    )
    valid = F.filter(F.coalesce(F.col(made), F.array().cast("array<struct<kind:string,value:string>>")), lambda m: m["kind"].isNotNull())
    out = df.withColumn(made, matches).withColumn(parts, between)
    return out.withColumn(found, valid).withColumn(text, F.when(F.size(made) > 0, joined).otherwise(whole)).drop(parts, made)


def pseudonym_report(docs: DataFrame, key: str) -> DataFrame:
    """doc_id, the pseudonymised text, and how many values of each kind were replaced."""
    done = pseudonymise(docs.select("doc_id", "text"), key)

    def count(kind: str) -> Column:
        return F.size(F.filter("found", lambda m: m["kind"] == kind)).alias(f"n_{kind}")

    return done.select("doc_id", "text", F.size("found").alias("n_found"), *map(count, PATTERNS))
