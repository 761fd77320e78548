"""Format-preserving Feistel pseudonyms for personal data in texts.

Numbers and dates are found, validated, and replaced by a keyed permutation of their own format: card numbers
(Luhn; the check digit is made anew), IBANs (mod 97; check digits anew), US social security numbers (valid
areas), phone numbers (country part kept), IPv4 addresses and calendar dates 1900-2099 (cycle walking keeps
the result valid). Mail addresses' local parts and access keys get keyed pseudonyms of their own alphabet. The
permutation depends on key, kind and length alone, so equal values stay linked across documents.

Native: DataFrame functions only, one narrow projection. Round function: the leading 60 bits of SHA-256.

Defined results: null stays null and has no findings; text without findings is unchanged byte for byte;
numbers that fail their validation stay as they are, unless they follow a secret's prefix; repeated rows give repeated rows; extra columns are
ignored (``pseudonymised``) or kept (``rewrite``).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KEY = "pseudonym-key-1"  # a deployment passes its own secret
ROUNDS = 10
DAYS = 73049  # 1900-01-01 .. 2099-12-31

# The formats that are looked for.
FORMATS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?(?:\.[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?)+",
    "access_key": r"AKIA[0-9A-Z]{16}",
    "hex_secret": r"(?:(?<=password=)|(?<=token = \")|(?<=token=)|(?<=secret=)|(?<=api_key=))[0-9a-f]{16,64}",
    "iban": r"[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}",
    "phone": r"\+[0-9]{1,3}[ .-]?\(?[0-9]{2,4}\)?[ .-]?[0-9]{3,4}[ .-]?[0-9]{3,4}|\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}|[0-9]{3}[.-][0-9]{3}[.-][0-9]{4}",
    "ssn": r"[0-9]{3}-[0-9]{2}-[0-9]{4}",
    "date": r"[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4}",
    "ip": r"[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}\.[0-9]{1,3}",
    "card": r"[0-9](?:[ -]?[0-9]){12,18}",
}
KINDS = list(FORMATS)
SECRET_AFTER = r"(?:password=|token = \"|token=|secret=|api_key=)$"  # as in hex_secret; 9 characters at most
MAYBE = "[0-9@=]|AKIA"  # holds in every text with a match: secrets follow "=", other formats need a digit, "@" or "AKIA"
ANY = r"(?<![A-Za-z0-9])(?:" + "|".join(FORMATS.values()) + r")(?![A-Za-z0-9])"


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def _number(hex_or_digits: Column) -> Column:
    return hex_or_digits.cast("long")


def _f(key: str, kind: str, tweak: Column, i: Column, v: Column, modulus: Column) -> Column:
    h = F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), tweak.cast("string"), i.cast("string"), v.cast("string")), 256)
    return F.pmod(F.conv(F.substring(h, 1, 15), 16, 10).cast("long"), modulus)


def feistel(a: Column, b: Column, mod_a: Column, mod_b: Column, key: str, kind: str, tweak: Column) -> Column:
    """The pair ``(a, b)`` permuted within ``mod_a x mod_b`` by alternating additions."""
    return F.aggregate(
        F.sequence(F.lit(1), F.lit(ROUNDS)),
        F.struct(a.cast("long").alias("a"), b.cast("long").alias("b")),
        lambda s, i: F.when(i % 2 == 0, F.struct(F.pmod(s["a"] + _f(key, kind, tweak, i, s["b"], mod_a), mod_a).alias("a"), s["b"].alias("b")))
        .otherwise(F.struct(s["a"].alias("a"), F.pmod(s["b"] + _f(key, kind, tweak, i, s["a"], mod_b), mod_b).alias("b"))),
    )


def permuted_digits(d: Column, key: str, kind: str) -> Column:
    """A digit string (up to 18) permuted among the digit strings of its length."""
    n = F.length(d)
    u = F.floor(n / 2).cast("int")
    v = n - u
    a = F.when(u > 0, F.substring(d, F.lit(1), u).cast("long")).otherwise(F.lit(0).cast("long"))
    b = F.substring(d, u + 1, v).cast("long")
    big = lambda k: F.rpad(F.lit("1"), k + 1, "0").cast("long")
    out = feistel(a, b, big(u), big(v), key, kind, n)
    return _joined(out, u, v)


def _joined(pair: Column, u: Column, v: Column) -> Column:
    one = F.transform(F.array(pair), lambda s: F.concat(F.when(u > 0, F.lpad(s["a"].cast("string"), u, "0")).otherwise(F.lit("")), F.lpad(s["b"].cast("string"), v, "0")))
    return F.get(one, F.lit(0))


def _let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _refill(x: Column, digits: Column) -> Column:
    """``x`` with its digits replaced, in order, by ``digits``."""
    chars = F.filter(F.split(x, ""), lambda c: c != "")
    return F.array_join(
        F.transform(chars, lambda c, i: F.when(c.rlike("^[0-9]$"), F.substring(digits, F.length(_digits(F.substring(x, F.lit(1), i + 1))), F.lit(1))).otherwise(c)), ""
    )


def luhn_sum(d: Column) -> Column:
    """Luhn sum of a digit string whose last digit is the check digit."""
    each = F.filter(F.split(F.reverse(d), ""), lambda c: c != "")
    weighed = F.transform(each, lambda c, i: F.when(i % 2 == 1, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return F.aggregate(weighed, F.lit(0), lambda s, c: s + c)


def _card(x: Column, key: str) -> Column:
    def make(d):
        body = F.concat(F.substring(d, 1, 1), permuted_digits(F.substring(d, F.lit(2), F.length(d) - 2), key, "card"))
        return _let(body, lambda p: F.concat(p, F.pmod(F.lit(10) - luhn_sum(F.concat(p, F.lit("0"))) % 10, F.lit(10)).cast("string")))

    return F.when(luhn_sum(_digits(x)) % 10 == 0, _refill(x, _let(_digits(x), make))).otherwise(x)


def _phone(x: Column, key: str) -> Column:
    d = _digits(x)
    keep = F.greatest(F.length(d) - 10, F.lit(0))
    return _refill(x, F.concat(F.substring(d, F.lit(1), keep), permuted_digits(F.substring(d, keep + 1, F.lit(10)), key, "phone")))


def _walk(d: Column, key: str, kind: str, valid, tries: int = 64) -> Column:
    """The permutation applied until the digits are valid again."""
    return F.aggregate(
        F.sequence(F.lit(1), F.lit(tries)),
        F.struct(d.alias("d"), F.lit(False).alias("done")),
        lambda s, _: F.when(s["done"], s).otherwise(_let(permuted_digits(s["d"], key, kind), lambda p: F.struct(p.alias("d"), valid(p).alias("done")))),
        lambda s: s["d"],
    )


def _ssn_valid(d: Column) -> Column:
    return d.rlike("^(?!000|666|9)[0-9]{3}(?!00)[0-9]{2}(?!0000)[0-9]{4}$")


def _ssn(x: Column, key: str) -> Column:
    return F.when(_ssn_valid(_digits(x)), _refill(x, _walk(_digits(x), key, "ssn", _ssn_valid))).otherwise(x)


def _date(x: Column, key: str) -> Column:
    out = x
    for shape, fmt in ((r"^[0-9]{2}\.", "dd.MM.yyyy"), (r"^[0-9]{2}/[0-9]{2}/", "MM/dd/yyyy"), (r"^[0-9]{2}/(?:0[1-9]|1[0-2])/", "dd/MM/yyyy"), (r"^[0-9]{4}-", "yyyy-MM-dd")):
        day = F.datediff(F.try_to_timestamp(x, F.lit(fmt)).cast("date"), F.lit("1900-01-01").cast("date"))
        ok = lambda d: d.cast("int") < DAYS
        moved = F.date_format(F.date_add(F.lit("1900-01-01").cast("date"), _walk(F.lpad(day.cast("string"), 5, "0"), key, "date", ok).cast("int")), fmt)
        out = F.when(x.rlike(shape) & day.between(0, DAYS - 1), moved).otherwise(out)
    return out


def _ip(x: Column, key: str) -> Column:
    o = F.transform(F.split(x, r"\."), lambda c: c.cast("int"))
    half = F.lit(65536).cast("long")

    def made(p):
        parts = [F.shiftright(p["a"], 8), p["a"] % 256, F.shiftright(p["b"], 8), p["b"] % 256]
        return F.concat_ws(".", *[q.cast("string") for q in parts])

    ab = lambda i: F.get(o, F.lit(i)) * 256 + F.get(o, F.lit(i + 1))
    return F.when(F.forall(o, lambda c: c < 256), _let(feistel(ab(0), ab(2), half, half, key, "ip", F.lit(4)), made)).otherwise(x)


def iban_mod(s: Column) -> Column:
    """Mod 97 of an IBAN moved round, letters as 10..35."""
    each = F.filter(F.split(F.concat(F.substring(s, F.lit(5), F.length(s) - 4), F.substring(s, 1, 4)), ""), lambda c: c != "")
    return F.aggregate(each, F.lit(0), lambda r, c: F.when(c.rlike("^[0-9]$"), r * 10 + F.ascii(c) - 48).otherwise(r * 100 + F.ascii(c) - 55) % 97)


def _iban(x: Column, key: str) -> Column:
    bban = F.substring(x, F.lit(5), F.length(x) - 4)
    d = _digits(bban)  # up to 30 digits: the first 18 and the rest are permuted apart
    tail = F.substring(d, F.lit(19), F.length(d))
    new = F.concat(permuted_digits(F.substring(d, 1, 18), key, "iban"), F.when(tail != "", permuted_digits(tail, key, "iban-tail")).otherwise(F.lit("")))
    made = _let(_refill(bban, new), lambda b: F.concat(F.substring(x, 1, 2), F.lpad((98 - iban_mod(F.concat(F.substring(x, 1, 2), F.lit("00"), b))).cast("string"), 2, "0"), b))
    return F.when((iban_mod(x) == 1) & (F.length(d) > 0), made).otherwise(x)


def _keyed(x: Column, key: str, kind: str) -> Column:
    return F.sha2(F.concat_ws("|", F.lit(key), F.lit(kind), x), 256)


def _email(x: Column, key: str) -> Column:
    return F.concat(F.lit("u"), F.substring(_keyed(x, key, "email"), 1, 12), F.lit("@"), F.substring_index(x, "@", -1))


def kind_of(x: Column, before: Column) -> Column:
    """The format of a match; the first that fits, in the order of ``FORMATS``. ``before``: the text that leads up to it,
    by which digits that are no card number are known as a secret."""
    bare = {k: v for k, v in FORMATS.items()} | {"hex_secret": r"[0-9a-f]{16,64}"}
    out = F.lit(None).cast("string")
    order = [k for k in KINDS if k not in ("hex_secret", "card")] + ["card", "hex_secret"]
    for k in reversed(order):
        out = F.when(x.rlike(f"^(?:{bare[k]})$"), F.lit(k)).otherwise(out)
    secret = x.rlike("^[0-9]{16,19}$") & before.rlike(SECRET_AFTER)
    return F.when(F.when(secret, luhn_sum(x) % 10 != 0).otherwise(F.lit(False)), F.lit("hex_secret")).otherwise(out)


def pseudonym(x: Column, before: Column, key: str = KEY) -> Column:
    """A match's pseudonym; the match itself where its validation fails."""
    k = kind_of(x, before)
    made = {
        "email": _email(x, key),
        "access_key": F.concat(F.lit("AKIA"), F.upper(F.substring(_keyed(x, key, "access"), 1, 16))),
        "hex_secret": F.substring(_keyed(x, key, "hex"), F.lit(1), F.length(x)),
        "iban": _iban(x, key), "phone": _phone(x, key), "ssn": _ssn(x, key), "date": _date(x, key), "ip": _ip(x, key), "card": _card(x, key),
    }
    out = x
    for kind in reversed(KINDS):
        out = F.when(k == kind, made[kind]).otherwise(out)
    return out


def _pieces(text: Column) -> Column:
    """Text between matches and matches, in turn; the mark is derived from the text, so it isn't in it."""
    mark = F.concat(F.lit("\x01"), F.hex(F.xxhash64(text)), F.lit("\x01"))
    return F.split(F.regexp_replace(text, F.lit(ANY), F.concat(mark, F.lit("$0"), mark)), mark, -1)


def _before(i: Column) -> Column:
    """The end of what leads up to piece ``i``: a match and the text after it may hold a secret's prefix together."""
    return F.right(F.concat(F.coalesce(F.get(F.col("_p"), i - 2), F.lit("")), F.get(F.col("_p"), i - 1)), F.lit(9))


def _rewritten(df: DataFrame, text_col: str, key: str, keep: list[Column]) -> DataFrame:
    """``keep``, ``_found`` (match, pseudonym by place) and ``_new`` (the text)."""
    t = F.col(text_col)
    has = F.coalesce(t.rlike(MAYBE) & t.rlike(ANY), F.lit(False))
    step = df.select(*keep, t.alias("_t"), F.when(has, _pieces(t)).alias("_p"))
    step = step.withColumn("_q", F.transform("_p", lambda x, i: F.when(i % 2 == 1, pseudonym(x, _before(i), key)).otherwise(x)))
    return step.select(
        *[c for c in step.columns if c not in ("_t", "_p", "_q")],
        F.filter(F.transform("_p", lambda x, i: F.when((i % 2 == 1) & (F.get(F.col("_q"), i) != x), kind_of(x, _before(i)))), lambda k: k.isNotNull()).alias("_found"),
        F.when(F.col("_q").isNull(), F.col("_t")).otherwise(F.array_join("_q", "")).alias("_new"),
    )


def pseudonymised(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", key: str = KEY) -> DataFrame:
    """Per row: id, the rewritten ``text``, ``n_replaced`` and a count for each kind."""
    out = _rewritten(df, text_col, key, [F.col(id_col)])
    found = F.coalesce("_found", F.array().cast("array<string>"))
    counts = [F.size(F.array_remove(F.transform(found, lambda k, i: F.when(F.get(found, i) == kind, 1).otherwise(0)), 0)).cast("long").alias(f"n_{kind}") for kind in KINDS]
    return out.select(F.col(id_col), F.col("_new").alias("text"), F.size(found).cast("long").alias("n_replaced"), *counts)


def rewrite(df: DataFrame, text_col: str = "text", key: str = KEY) -> DataFrame:
    """``df`` with the text rewritten; its columns as they were (a length column is not touched)."""
    out = _rewritten(df, text_col, key, [F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row")])
    return out.select(*[F.col("_new").alias(c) if c == text_col else F.col("_row")[c].alias(c) for c in df.columns])


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    return pseudonymised(documents(spark, sf_dir))
