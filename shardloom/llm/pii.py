"""Surrogates for personal data and secrets, in DataFrame functions only.

One pattern finds e-mail addresses, tokens, IPv4 addresses, IBANs, card numbers, social security
numbers, telephone numbers, names after a title, and listed given names with a surname.  (Plain
surnames, street addresses and birth dates are not found.)  The text is cut at its matches, each match
gets a surrogate, and the parts are joined again, so nothing else of the text changes.

A surrogate is a keyed permutation of the match inside its own format: the match is split in
two halves, and in three rounds the signs of one half are shifted by a key stream drawn from
the other half.  A sign only moves inside its class (digits; vowels; consonants; their
Cyrillic kin; hexadecimal digits in tokens), its case and every other sign stay.  So the
same value gets the same surrogate everywhere (in any case of letters), and two values of one
format cannot share one.  On top of that:
  * card numbers keep the distance of their last digit from the Luhn digit, so valid ones stay valid;
  * the four octets of an address are permuted as a 32-bit number;
  * the last domain labels of e-mail addresses under example.* stay, other domains are
    permuted and put under .example;
  * IBANs keep their country, and right check digits become right ones;
  * titles stay; a listed given name becomes another of the same gender and script; other
    names keep their last letter, which carries the gender in many languages.

The key is a secret: who has it can undo the surrogates.  It comes from the session's settings
(KEY_CONF) or is drawn for the run.  A middle round moves every sign of the first half, so a value
with a sign to move there hardly ever stays as it is (`choose_key` looks for the rest).  `choose_key` checks the whole corpus for surrogates that two different values
share, or that equal their value, and takes another key then, a few times.

Edge cases: null texts stay null with no entities, empty ones empty; very long texts are read
whole, and the pattern has no nested repetition, so its time is linear; repeated rows get the
same text; an empty table gives no rows; further columns stay.
"""

from __future__ import annotations

import secrets
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

KEY_CONF = "spark.shardloom.surrogate.key"

EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+@(?:[A-Za-z0-9-]{1,63}+\.){1,8}[A-Za-z]{2,24}"
TOKEN = r"(?<![0-9A-Za-z])(?:[0-9a-f]{32,128}+|AKIA[0-9A-Z]{16}|gh[pousr]_[0-9A-Za-z]{36}|sk-[0-9A-Za-z]{20,64}+)(?![0-9A-Za-z])"
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
IPV4 = rf"(?<![\d.]){_OCTET}(?:\.{_OCTET}){{3}}(?!\.?\d)"
IBAN = r"(?<![0-9A-Za-z])[A-Z]{2}\d{2}(?: ?[0-9A-Z]{4}){2,7}(?: ?[0-9A-Z]{1,3})?(?![0-9A-Za-z])"
SSN = r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])"
_GROUPED = "|".join(sep.join([r"\d{4}", r"\d{4}", r"\d{4}", r"\d{1,7}"]) + "|" + sep.join([r"\d{4}", r"\d{6}", r"\d{5}"]) for sep in " -")
CARD = rf"(?<![\d+.-])(?:\d{{13,19}}|{_GROUPED})(?![\d]|[.-]\d)"
PHONE = r"(?<![\d+])\+\d{1,3}[ .-]?\(?\d{1,4}\)?(?:[ .-]?\d{2,4}){2,4}(?!\d)|(?<!\d)(?:\(\d{3}\) ?|\d{3}[ .-])\d{3}[ .-]\d{4}(?!\d)"
_MALE = r"Mr|Herr|Monsieur|Señor|Sr|Mister|господин"
_FEMALE = r"Mrs|Ms|Miss|Frau|Madame|Mme|Mlle|Señora|Señorita|Sra|Srta|госпожа"
_ANY = r"Dr|Prof"
_NAME = r"\p{Lu}\p{Ll}{1,30}+(?:-\p{Lu}\p{Ll}{1,30}+)?"
# fixed values: given names by script and gender, each list in no special order
GIVEN = {
    ("latin", "f"): "Anna Maria Elena Clara Julia Laura Sofia Emma Lucia Martha Nora Paula Sarah Helena Alice Irene Rosa Eva Mary Susan".split(),
    ("latin", "m"): "Peter Paul Martin Thomas David Daniel Simon Robert Felix Oscar Hugo Victor Leon Karl Jorge Pablo Henri Louis John James".split(),
    ("cyrillic", "f"): "Анна Мария Елена Ольга Ирина Наталья Татьяна Светлана".split(),
    ("cyrillic", "m"): "Иван Пётр Андрей Сергей Дмитрий Николай Алексей Михаил".split(),
}
_LISTED = "|".join(x for names in GIVEN.values() for x in names)
_TITLE = rf"(?:{_MALE}|{_FEMALE}|{_ANY})\.?"
# a title and one or two names, or a listed given name and a surname
PERSON = rf"(?<![\p{{L}}\d])(?:{_TITLE} {_NAME}(?: {_NAME})?|(?:{_LISTED}) {_NAME})(?![\p{{L}}\d])"
PATTERN = "|".join([EMAIL, TOKEN, IPV4, IBAN, SSN, CARD, PHONE, PERSON])
# a text without these signs or beginnings of names has no match
HINT = rf"[0-9@]|(?<!\p{{L}})(?:{_MALE}|{_FEMALE}|{_ANY}|{_LISTED})\.? "
DIGITS, HEX = "0123456789", "0123456789abcdef"
# signs move inside these; signs whose capital is not one sign, as ß, and soft and hard signs stay
WORDS = [
    DIGITS, "aeiou", "bcdfghjklmnpqrstvwxyz", "àáâãäåæèéêëìíîïòóôõöøùúûüýāăąēėęěīįōőœūůű", "çćčďđðğķłļńňñŗřśşšťţþźżž",
    "аеиоуыэюя", "ёєії", "бвгджзйклмнпрстфхцчшщ", "ђјљњћџґ", "αεηιουω", "βγδζθκλμνξπρτφχψ",
]


def _shift(s: Column, stream: Column, alphabets: list[str], always: bool = False) -> Column:
    """Each sign of s moved inside its alphabet by a byte of the hexadecimal stream (of 128 digits); with `always` no sign stays."""
    signs = F.lit("".join(alphabets))
    # for each sign, in three digits: where its alphabet starts, and how long it is
    begin = [sum(map(len, alphabets[:k])) + 1 for k in range(len(alphabets))]
    starts, sizes = (F.lit("".join(f"{x:03d}" * len(a) for x, a in zip(xs, alphabets))) for xs in (begin, map(len, alphabets)))

    def one(c: Column, i: Column) -> Column:
        low = F.lower(c)
        at = F.instr(signs, low)  # instr needs the sought sign as a column
        step = F.conv(F.substr(stream, (i % 64) * 2 + 1, F.lit(2)), 16, 10).cast("int")
        start, size = (F.substr(x, at * 3 - 2, F.lit(3)).cast("int") for x in (starts, sizes))
        by = step % (size - 1) + 1 if always else step
        moved = F.substr(signs, start + (at - start + by) % size, F.lit(1))
        return F.when(at > 0, F.when(low == c, moved).otherwise(F.upper(moved))).otherwise(c)

    return F.when(F.length(s) > 0, F.concat_ws("", F.transform(F.split(s, ""), one))).otherwise(F.lit(""))


def _stream(key: Column, turn: int, s: Column) -> Column:
    return F.sha2(F.concat_ws("\x1f", key, F.lit(str(turn)), F.lower(s)), 512)


def permute(s: Column, key: Column, alphabets: list[str]) -> Column:
    """A keyed permutation of the strings with the same pattern of sign classes.

    The second round moves every sign of the first half, so no string with a sign of the alphabets there stays as it is.
    """
    # each stage is bound by a one-element transform, so that it is worked out once
    half = F.ceil(F.length(s) / 2).cast("int")
    first = F.array(F.struct(F.substr(s, F.lit(1), half).alias("l"), F.substr(s, half + 1, F.length(s)).alias("r")))
    second = F.transform(first, lambda x: F.struct(x["l"].alias("l"), _shift(x["r"], _stream(key, 1, x["l"]), alphabets).alias("r")))
    third = F.transform(second, lambda x: F.struct(_shift(x["l"], _stream(key, 2, x["r"]), alphabets, always=True).alias("l"), x["r"].alias("r")))
    fourth = F.transform(third, lambda x: F.concat(x["l"], _shift(x["r"], _stream(key, 3, x["l"]), alphabets)))
    return F.element_at(fourth, 1)


def _luhn(digits: Column) -> Column:
    """The sum that a Luhn check digit completes, for digits without it."""
    weighed = F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(i % 2 == 0, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return F.aggregate(weighed, F.lit(0), lambda a, x: a + x)


def _card(m: Column, key: Column) -> Column:
    body, last = F.substr(m, F.lit(1), F.length(m) - 1), F.substr(m, F.length(m), F.lit(1)).cast("int")
    bound = F.transform(F.array(F.struct(body.alias("old"), permute(body, key, [DIGITS]).alias("new"))), lambda x: F.concat(x["new"], ((last + _luhn(F.regexp_replace(x["old"], "[ -]", "")) - _luhn(F.regexp_replace(x["new"], "[ -]", "")) + 1000) % 10).cast("string")))
    return F.element_at(bound, 1)


def _ipv4(m: Column, key: Column) -> Column:
    """Octets as two numbers of 16 bits, three rounds."""
    draw = lambda turn, x: F.conv(F.substr(F.sha2(F.concat_ws("\x1f", key, F.lit(f"ip{turn}"), x.cast("string")), 256), F.lit(1), F.lit(4)), 16, 10).cast("int")
    part = lambda i: F.element_at(F.split(m, r"\."), i).cast("int")
    first = F.array(F.struct((part(1) * 256 + part(2)).alias("l"), (part(3) * 256 + part(4)).alias("r")))
    second = F.transform(first, lambda x: F.struct(x["l"].alias("l"), x["r"].bitwiseXOR(draw(1, x["l"])).alias("r")))
    third = F.transform(second, lambda x: F.struct(x["l"].bitwiseXOR(F.greatest(draw(2, x["r"]), F.lit(1))).alias("l"), x["r"].alias("r")))
    fourth = F.transform(third, lambda x: F.struct(x["l"].alias("l"), x["r"].bitwiseXOR(draw(3, x["l"])).alias("r")))
    byte = lambda v, hi: F.floor(v / 256).cast("int").cast("string") if hi else (v % 256).cast("string")
    return F.element_at(F.transform(fourth, lambda x: F.concat_ws(".", byte(x["l"], True), byte(x["l"], False), byte(x["r"], True), byte(x["r"], False))), 1)


def _email(m: Column, key: Column) -> Column:
    local, domain = F.substring_index(m, "@", 1), F.substring_index(m, "@", -1)
    reserved = F.lower(domain).rlike(r"(^|\.)example(\.[a-z]{2,24})?$")
    return F.concat(permute(local, F.concat_ws("@", key, F.lower(domain)), WORDS), F.lit("@"), F.when(reserved, domain).otherwise(F.concat(permute(domain, key, WORDS), F.lit(".example"))))


def _names(gender: str):
    """Listed names of a gender: one array for each script."""
    return [(script, F.array(*[F.lit(x) for x in names]), len(names)) for (script, g), names in GIVEN.items() if g == gender]


def _given(name: Column, gender: str, key: Column) -> Column:
    """Another listed name of the gender and script, or null for a name that isn't listed."""
    out = F.lit(None).cast("string")
    for script, listed, n in _names(gender):
        at = F.array_position(listed, name)
        step = F.conv(F.substr(F.sha2(F.concat_ws("\x1f", key, F.lit(script + gender)), 256), F.lit(1), F.lit(6)), 16, 10).cast("int") % (n - 1) + 1
        out = F.when(at > 0, F.element_at(listed, ((at - 1 + step) % n + 1).cast("int"))).otherwise(out)
    return out


def _other_name(name: Column, key: Column) -> Column:
    """A permuted name that keeps its last letter."""
    return F.concat(permute(F.substr(name, F.lit(1), F.length(name) - 1), key, WORDS), F.substr(name, F.length(name), F.lit(1)))


def _person(m: Column, key: Column) -> Column:
    """Titles stay.  A listed given name before a surname becomes another listed one; other names are permuted, and once more if that gives a listed one, so that the two kinds don't meet."""
    parts = F.split(m, " ")
    titled = F.element_at(parts, 1).rlike(rf"^{_TITLE}$")
    title = F.when(titled, F.element_at(parts, 1))
    names = F.when(titled, F.slice(parts, 2, F.size(parts) - 1)).otherwise(parts)
    male, female = title.rlike(rf"^(?:{_MALE})\.?$"), title.rlike(rf"^(?:{_FEMALE})\.?$")
    full = F.size(names) > 1
    given = lambda x: F.when(male, _given(x, "m", key)).when(female, _given(x, "f", key)).otherwise(F.coalesce(_given(x, "f", key), _given(x, "m", key)))

    def first(x: Column) -> Column:
        # each turn is bound by a one-element transform, so that it is worked out once
        once = F.transform(F.array(x), lambda y: _other_name(y, key))
        again = F.transform(once, lambda y: F.when(given(y).isNotNull(), _other_name(y, key)).otherwise(y))
        return F.coalesce(given(x), F.element_at(again, 1))

    new = F.transform(names, lambda x, i: F.when(full & (i == 0), first(x)).otherwise(_other_name(x, key)))
    return F.concat_ws(" ", title, F.concat_ws(" ", new))


def _mod97(country: Column, rest: Column) -> Column:
    """The check digits that make an account number valid."""
    signs = F.split(F.concat(F.regexp_replace(rest, " ", ""), country, F.lit("00")), "")
    value = lambda c: F.when(c.rlike("[0-9]"), F.ascii(c) - 48).otherwise(F.ascii(F.upper(c)) - 55)
    return F.lit(98) - F.aggregate(signs, F.lit(0), lambda a, c: (a * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c)) % 97)


def _iban(m: Column, key: Column) -> Column:
    """The country stays, the account is permuted, and right check digits become right ones.

    Wrong ones stay wrong: the right digits of the old and of the new number change places.
    """
    two = lambda c: F.lpad(c.cast("string"), 2, "0")
    country, check, rest = F.substr(m, F.lit(1), F.lit(2)), F.substr(m, F.lit(3), F.lit(2)), F.substr(m, F.lit(5), F.length(m))
    bound = F.transform(F.array(F.struct(rest.alias("old"), permute(rest, key, WORDS).alias("new"))), lambda x: F.struct(two(_mod97(country, x["old"])).alias("a"), two(_mod97(country, x["new"])).alias("b"), x["new"].alias("new")))
    done = F.transform(bound, lambda x: F.concat(country, F.when(check == x["a"], x["b"]).when(check == x["b"], x["a"]).otherwise(check), x["new"]))
    return F.element_at(done, 1)


def kind(m: Column) -> Column:
    """The type of a match."""
    is_a = lambda p: m.rlike(f"^(?:{p})$")
    return (
        F.when(F.instr(m, "@") > 0, "email").when(is_a(TOKEN), "token").when(is_a(IPV4), "ipv4").when(is_a(IBAN), "iban").when(is_a(SSN), "ssn").when(is_a(CARD), "card").when(is_a(PHONE), "phone").otherwise("person")
    )


def surrogate(m: Column, key: str) -> Column:
    """The replacement of a match."""
    k = lambda t: F.lit(f"{key}\x1f{t}")
    what = kind(m)
    tail = lambda n: F.concat(F.substr(m, F.lit(1), F.lit(n)), permute(F.substr(m, F.lit(n + 1), F.length(m)), k("tail"), WORDS))
    return (
        F.when(what == "email", _email(m, k("email")))
        .when(what == "token", F.when(m.rlike("^[0-9a-f]+$"), permute(m, k("token"), [HEX])).otherwise(tail(4)))
        .when(what == "ipv4", _ipv4(m, k("ipv4")))
        .when(what == "iban", _iban(m, k("iban")))
        .when(what == "card", _card(m, k("card")))
        .when((what == "phone") & m.startswith("+"), F.concat(F.regexp_extract(m, r"^\+\d{1,3}(?=[ .(-])|^\+", 0), permute(F.regexp_replace(m, r"^\+\d{1,3}(?=[ .(-])|^\+", ""), k("phone"), [DIGITS])))
        .when(what.isin("phone", "ssn"), permute(m, k("phone"), [DIGITS]))
        .otherwise(_person(m, k("person")))
    )


def matches(text: Column) -> Column:
    return F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0)))


def values(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Each distinct value of the corpus."""
    found = docs.select(matches(F.col(text_col)).alias("_m")).where(F.size("_m") > 0)
    return found.select(F.explode("_m").alias("value")).distinct()


def collisions(docs: DataFrame, key: str, text_col: str = "text") -> DataFrame:
    """Surrogates that stand for more than one value, or for themselves; letters of any case are one value."""
    mapped = values(docs, text_col).select(F.lower("value").alias("value"), F.lower(surrogate(F.col("value"), key)).alias("surrogate"), kind(F.col("value")).alias("kind"))
    return mapped.groupBy("kind", "surrogate").agg(F.count_distinct("value").alias("n"), F.bool_or(F.col("value") == F.col("surrogate")).alias("same")).where("n > 1 OR same")


class Collision(ValueError):
    """Two values share a surrogate, or one is its own."""


def secret(spark: SparkSession) -> str:
    """The session's key for surrogates; without one a key is drawn that nobody knows afterwards."""
    return spark.conf.get(KEY_CONF, None) or secrets.token_hex(32)


def choose_key(docs: DataFrame, key: str | None = None, text_col: str = "text", tries: int = 3) -> str:
    """A key under which no two values of docs share a surrogate and no value is its own.

    Surrogates are permutations that move values with a sign to move in their first half, so the first key
    nearly always passes; what is left are values such as -@mail.example.com, which no key changes.  Each
    try is one pass over docs.  A given key is tried with a number behind it; if two values still
    share a surrogate after `tries`, the job fails.
    """
    key = key or secret(docs.sparkSession)
    for turn in range(tries):
        tried = key if turn == 0 else f"{key}/{turn}"
        bad = collisions(docs, tried, text_col)
        found = bad.agg(F.coalesce(F.max("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("rows")).first()
        if found["rows"] == 0:
            return tried
    if found["n"] > 1:
        raise Collision("two values share a surrogate under each key tried")
    return tried  # only values that stayed as they are under each key tried


def replace(docs: DataFrame, key: str, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """docs with surrogates in the text; key must have passed `choose_key`."""
    t = F.col(text_col)
    held = f"_matches_{uuid.uuid4().hex}"  # no column of docs has this name
    cut = docs.withColumn(held, matches(t))
    some = F.size(F.coalesce(held, F.array().cast("array<string>"))) > 0
    between = F.split(t, PATTERN, -1)
    new = F.transform(held, lambda m: surrogate(m, key))
    joined = F.concat_ws("", F.flatten(F.transform(F.arrays_zip(between.alias("a"), F.concat(new, F.array(F.lit(""))).alias("b")), lambda x: F.array(x["a"], x["b"]))))
    out = cut.withColumn(text_col, F.when(some, joined).otherwise(t))
    if count_col:
        out = out.withColumn(count_col, F.when(some, F.size(held)).otherwise(0).cast("long"))
    return out.drop(held)


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return replace(docs, choose_key(docs), count_col="n_entities")
