"""Surrogates for personal data, with DataFrame functions only.

Detection: one pattern finds mail addresses, long hexadecimal secrets, IP addresses, international and national phone numbers, social
security numbers, account numbers (IBAN), card numbers, and names after an honorific. A text is cut at the matches and
put together again with the surrogates in between, so replacements never touch each other or the rest of the text.

Surrogates are keyed and a function of the entity's canonical form (digits only, lower case), so each mention of an entity
gets the same one, in the mention's own format: separators, capitals and the place of digits stay, hexadecimal keeps its length,
a card stays valid or invalid under its check digit, a phone number keeps its country code, a name keeps its script and
its honorific, and with it the gender that it tells. A surname has one surrogate, whatever first name or honorific stands before it, and so
has a first name: a known one gets another one of its gender and script, any other keeps its ending in -a.

Distinctness holds by construction, without a pass over the corpus: digits and IP addresses go through a keyed Feistel permutation
of their own domain, letters through two keyed passes, forward and back, that shift each letter within its class (vowels, consonants,
accented letters, digits, by script) by an amount that the letters before it, or after it, fix. Each pass can be undone letter by letter,
so no two entities of a type can meet, and the first letter always changes. :func:`collisions` checks that over a corpus.

Names are found only after an honorific from the list below.

Defined results: a null text stays null with no entities; empty texts stay; repeated rows get the same text; an empty table
gives an empty table; texts are searched whole; other columns are kept by :func:`replace_column`.
"""

from __future__ import annotations

import hashlib
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import free_name, read

KEY = "corpus-surrogates"

# Honorifics by the gender that they tell (n: none).
HONORIFICS = {
    "m": ["Mr", "Herr", "Monsieur", "Señor", "Sr", "Господин", "Κύριος"],
    "f": ["Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Mademoiselle", "Señora", "Señorita", "Sra", "Госпожа", "Κυρία"],
    "n": ["Dr", "Prof"],
}
# First names by script and gender.
FIRST = {
    ("latin", "m"): ["Adam", "Boris", "Carl", "David", "Emil", "Felix", "Georg", "Hugo", "Ivan", "James", "Jean", "John", "Jonas", "Karl", "Leo", "Marco", "Michael", "Nils", "Oscar", "Paul", "Pierre", "Robert", "Thomas", "William"],
    ("latin", "f"): ["Alma", "Anna", "Berta", "Clara", "Diana", "Elena", "Elizabeth", "Flora", "Greta", "Hanna", "Irma", "Jennifer", "Julia", "Karla", "Laura", "Linda", "Maria", "Marie", "Mary", "Nora", "Olga", "Paula", "Sarah", "Susan"],
    ("latin", "n"): ["Alex", "Robin", "Kim", "Sascha", "Jo", "Noa", "Sam", "Charlie", "Eden", "Jules", "Lou", "Max", "Nico", "Quinn", "Toni", "Val"],
    ("cyrillic", "m"): ["Антон", "Борис", "Виктор", "Глеб", "Денис", "Егор", "Иван", "Лев"],
    ("cyrillic", "f"): ["Анна", "Вера", "Галина", "Дарья", "Елена", "Ирина", "Лидия", "Нина"],
    ("cyrillic", "n"): ["Саша", "Женя", "Валя", "Слава", "Шура", "Паша", "Тоня", "Рома"],
    ("greek", "m"): ["Άρης", "Γιώργος", "Δήμος", "Ηλίας", "Κώστας", "Μάρκος", "Νίκος", "Πέτρος"],
    ("greek", "f"): ["Άννα", "Βασιλική", "Δάφνη", "Ελένη", "Ζωή", "Κλειώ", "Μαρία", "Νίκη"],
    ("greek", "n"): ["Φώτη", "Χάρη", "Άλεξ", "Σταύρη", "Θέμη", "Λάκη", "Μάκη", "Τέρη"],
}
# Letters that take each other's place.
NAME_LETTERS = [
    "aeiouy", "bcdfghjklmnpqrstvwxz", "áàâäãåæéèêëěíìîïóòôöõøœúùûüý", "çñšžčćďľĺňŕřťłđżźśńğşţ",
    "аеиоуыэюяё", "бвгджзйклмнпрстфхцчшщ", "ьъ", "іїєґў", "αεηιουω", "άέήίόύώ", "βγδζθκλμνξπρστφχψ",
]
MAIL_LETTERS = ["abcdefghijklmnopqrstuvwxyz", "0123456789", *NAME_LETTERS[2:]]
HEX = "0123456789abcdef"
#: Endings of first names that stay.
ENDINGS = "aàáаяα"

_ALL = sorted((h for hs in HONORIFICS.values() for h in hs), key=len, reverse=True)
_NAME = rf"(?<![\p{{L}}\p{{N}}])(?:{'|'.join(_ALL)})\.?[  ]\p{{Lu}}[\p{{L}}'’-]{{1,40}}+(?: (?!(?:{'|'.join(_ALL)})(?![\p{{L}}'’-]))\p{{Lu}}[\p{{L}}'’-]{{1,40}}+)?"
#: Patterns by type, tried in this order at each place.
PATTERNS = {
    "email": r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]++@(?:[\p{L}\p{N}-]{1,63}\.){1,8}\p{L}{2,24}",
    "secret": r"(?<![\p{L}\p{N}])[0-9a-fA-F]{32,}+(?![\p{L}\p{N}])",
    "ip": r"(?<![\p{N}.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?!\d|\.\d)",
    "ssn": r"(?<![\p{N}-])\d{3}-\d{2}-\d{4}(?![\p{N}-])",
    "phone": r"(?<![\p{L}\p{N}+])(?:\+\d{1,3}[ .\-/]?(?:\(\d{1,5}\)[ .\-/]?)?\d{1,5}(?:[ .\-/]?\d{2,5}){1,4}|\(\d{3}\) ?\d{3}-\d{4}|\d{3}[-.]\d{3}[-.]\d{4})(?!\d)",
    "iban": r"(?<![\p{L}\p{N}])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![\p{L}\p{N}])",
    "card": r"(?<!\d)\d(?:[ -]?\d){12,18}(?!\d)",
    "name": _NAME,
}
ANY = "|".join(PATTERNS.values())
#: What any text with an entity holds; other texts are not searched.
GATE = rf"[0-9@]|(?:{'|'.join(_ALL)})\.?[  ]\p{{Lu}}"

DIGIT_TYPES = ("ssn", "phone", "iban", "card")


def kind(m: Column) -> Column:
    """Type of a match, from its own shape."""
    return (
        F.when(m.contains("@"), "email").when(m.rlike(r"^[0-9a-fA-F]{32,}$"), "secret").when(m.rlike(r"^\d{1,3}(\.\d{1,3}){3}$"), "ip")
        .when(m.rlike(r"^\d{3}-\d{2}-\d{4}$"), "ssn").when(m.rlike(r"^[A-Z]{2}\d{2}"), "iban").when(m.rlike(r"^[+(]|^\d{3}[-.]\d{3}[-.]\d{4}$"), "phone")
        .when(m.rlike(r"^\d"), "card").otherwise("name")
    )


def canonical(m: Column, t: Column) -> Column:
    """What all mentions of one entity have in common."""
    name = F.regexp_replace(F.lower(m), r"^(\p{L}+)\.?[  ]", "$1 ")
    return F.when(t.isin("ssn", "phone", "card"), F.regexp_replace(m, r"\D", "")).when(t == "iban", F.regexp_replace(m, " ", "")).when(t == "name", name).when(t == "ip", m).otherwise(F.lower(m))


def _number(key: str, *parts: Column | str) -> Column:
    """60 keyed bits of the parts as a long."""
    text = F.concat_ws("|", F.lit(key), *(F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts))
    return F.conv(F.substring(F.sha2(text, 256), 1, 15), 16, 10).cast("long")


def _feistel(left: Column, right: Column, left_size: Column, right_size: Column, key: str, tweak: Column) -> Column:
    """Keyed permutation of pairs below the two sizes: each half in turn takes a keyed amount that the other one fixes."""

    def step(state: Column, k: Column) -> Column:
        other = F.when(k % 2 == 1, state["r"]).otherwise(state["l"])
        amount = _number(key, tweak, k, other)
        return F.struct(F.when(k % 2 == 1, F.pmod(state["l"] + amount % left_size, left_size)).otherwise(state["l"]).alias("l"), F.when(k % 2 == 0, F.pmod(state["r"] + amount % right_size, right_size)).otherwise(state["r"]).alias("r"))

    return F.aggregate(F.sequence(F.lit(1), F.lit(6)), F.struct(left.alias("l"), right.alias("r")), step)


def permuted_digits(digits: Column, key: str, tweak: Column) -> Column:
    """Keyed permutation of the digit strings of each length."""
    n = F.length(digits)
    a = F.floor(n / 2).cast("int")
    power = lambda k: F.rpad(F.lit("1"), k + 1, "0").cast("long")
    out = _feistel(F.coalesce(F.substring(digits, F.lit(1), a).try_cast("long"), F.lit(0)), F.substring(digits, a + 1, n - a).cast("long"), power(a), power(n - a), key, F.concat_ws("/", tweak, n.cast("string")))
    return F.transform(F.array(out), lambda x: F.concat(F.when(a > 0, F.lpad(x["l"].cast("string"), a, "0")).otherwise(F.lit("")), F.lpad(x["r"].cast("string"), n - a, "0")))[0]


def luhn(digits: Column) -> Column:
    """The sum of the check-digit rule modulo 10, for digits with a check digit of 0 to come after them."""
    n = F.length(digits)
    value = lambda i: F.substring(digits, i, F.lit(1)).cast("int")
    return F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda s, i: s + F.when((n - i) % 2 == 0, value(i) * 2 - F.when(value(i) > 4, 9).otherwise(0)).otherwise(value(i))) % 10


def _digits(m: Column, t: Column, key: str) -> Column:
    """Surrogate of a mention of a digit type: its digits permuted, everything else as it stands."""
    all_digits = F.regexp_replace(m, r"\D", "")
    n = F.length(all_digits)
    kept = F.when((t == "phone") & m.startswith("+"), F.length(F.regexp_extract(m, r"^\+(\d{1,3})(?=\D)", 1))).otherwise(F.lit(0))
    kept = F.when((t == "phone") & m.startswith("+") & (kept == 0), F.lit(1)).otherwise(kept)
    # the check digit keeps its distance from the valid one
    body = F.when(t == "card", F.substring(all_digits, F.lit(1), n - 1)).otherwise(F.substring(all_digits, kept + 1, n - kept))
    # a tweak by country code would make one number differ by its format; the type is enough
    moved = permuted_digits(body, key, t)
    with_check = F.transform(F.array(moved), lambda x: F.concat(x, F.pmod(F.substring(all_digits, n, F.lit(1)).cast("int") + luhn(body) - luhn(x), F.lit(10)).cast("string")))[0]
    new = F.when(t == "card", with_check).otherwise(F.concat(F.substring(all_digits, F.lit(1), kept), moved))

    def render(x: Column) -> Column:
        place = lambda i: F.length(F.regexp_replace(F.substring(m, F.lit(1), i), r"\D", ""))
        char = lambda i: F.substring(m, i, F.lit(1))
        return F.array_join(F.transform(F.sequence(F.lit(1), F.length(m)), lambda i: F.when(char(i).rlike(r"\d"), F.substring(x, place(i), F.lit(1))).otherwise(char(i))), "")

    return F.transform(F.array(new), render)[0]


def _ip(m: Column, key: str) -> Column:
    part = lambda i: F.split_part(m, F.lit("."), F.lit(i)).cast("long")
    size = F.lit(65536).cast("long")
    out = _feistel(part(1) * 256 + part(2), part(3) * 256 + part(4), size, size, key, F.lit("ip"))
    return F.transform(F.array(out), lambda x: F.concat_ws(".", F.shiftright(x["l"], 8), x["l"] % 256, F.shiftright(x["r"], 8), x["r"] % 256))[0]


#: Letters on either side that fix a letter's shift.
CONTEXT = 24


def _alphabet(ch: Column, t: Column) -> Column:
    """The letters that ``ch`` may become, itself among them; empty if it stays."""
    of = lambda groups: reduce(lambda c, g: c.when(F.instr(F.lit(g), ch) > 0, g), groups, F.when(F.lit(False), ""))
    # letters of no list: those of the same parity in their block of 16 code points
    code = F.ascii(ch)
    letter = lambda j: F.decode(F.unhex(F.lpad(F.hex(code.bitwiseAND(F.lit(0xFFF1)) + 2 * j), 4, "0")), "UTF-16BE")
    block = F.when(ch.rlike(r"^[\p{L}\p{N}]$") & (code > 127) & (code < 0xD800), F.array_join(F.transform(F.sequence(F.lit(0), F.lit(7)), letter), "")).otherwise(F.lit(""))
    return F.when(t == "secret", F.when(F.instr(F.lit(HEX), ch) > 0, HEX).otherwise(F.lit(""))).when(t == "email", F.coalesce(of(MAIL_LETTERS), block)).otherwise(F.coalesce(of(NAME_LETTERS), block))


def _shifted(letter: Column, by: Column) -> Column:
    n = F.length(letter["a"])
    return F.when(n > 1, F.substring(letter["a"], ((F.instr(letter["a"], letter["c"]) - 1 + by) % n + 1).cast("int"), F.lit(1))).otherwise(letter["c"])


def scrambled(text: Column, t: Column, tag: Column, key: str) -> Column:
    """Keyed one-to-one map of lower-case texts; each letter stays in its class, so the map also keeps the length."""

    def classed(chars: Column) -> Column:
        last = F.size(chars) - 1
        a = lambda c, i: F.when((t == "first") & (i == last), F.when(F.instr(F.lit(ENDINGS), c) > 0, "").otherwise(F.translate(_alphabet(c, t), ENDINGS, ""))).otherwise(_alphabet(c, t))
        return F.transform(chars, lambda c, i: F.struct(c.alias("c"), a(c, i).alias("a")))

    around = lambda x, at, n: F.array_join(F.transform(F.slice(x, at, n), lambda y: y["c"]), "")
    head = lambda x: F.array_position(F.transform(x, lambda y: F.length(y["a"]) > 1), True).cast("int") - 1

    def forward(x: Column) -> Column:
        # the first letter that can change waits for the way back
        by = lambda i: _number(key, tag, "1", i, around(x["l"], F.greatest(i - CONTEXT, F.lit(0)) + 1, F.least(i, F.lit(CONTEXT))))
        out = F.transform(x["l"], lambda y, i: F.struct(F.when(i == x["h"], y["c"]).otherwise(_shifted(y, by(i))).alias("c"), y["a"].alias("a")))
        return F.struct(out.alias("l"), x["h"].alias("h"))

    def back(x: Column) -> Column:
        by = lambda i: _number(key, tag, "2", F.size(x["l"]) - i, around(x["l"], i + 2, F.lit(CONTEXT)))
        return F.array_join(F.transform(x["l"], lambda y, i: _shifted(y, F.when(i == x["h"], by(i) % F.greatest(F.length(y["a"]) - 1, F.lit(1)) + 1).otherwise(by(i)))), "")

    bound = lambda value, f: F.transform(F.array(value), f)[0]
    letters = bound(F.split(text, ""), classed)
    return bound(bound(bound(letters, lambda x: F.struct(x.alias("l"), head(x).alias("h"))), forward), back)


def first_names(key: str) -> dict[str, str]:
    """Known first names, lower case, to the next one of their list in a keyed order."""
    out = {}
    for names in FIRST.values():
        order = sorted(names, key=lambda x: hashlib.sha256(f"{key}|{x}".encode()).digest())
        out |= {a.lower(): b for a, b in zip(order, order[1:] + order[:1], strict=True)}
    return out


def _cased(old: Column, new: Column, t: Column) -> Column:
    """``new`` with the capitals of ``old``: letter by letter where letters stay letters and are equally many."""
    up = lambda c: (c == F.upper(c)) & (c != F.lower(c))
    one = F.zip_with(F.split(old, ""), F.split(new, ""), lambda a, b: F.when(up(a), F.upper(b)).otherwise(b))
    return F.when((t != "secret") & (F.length(old) == F.length(new)), F.array_join(one, "")).when(up(old), F.upper(new)).when(t == "secret", new).otherwise(F.initcap(new))


def _letters(m: Column, t: Column, key: str) -> Column:
    """Surrogate of a mail address, secret or name, in the format of the mention."""
    title = F.when(t == "name", F.regexp_extract(m, r"^(\p{L}+\.?[  ])", 1)).otherwise(F.lit(""))
    rest = F.substring(m, F.length(title) + 1, F.length(m))
    cut = F.when(t == "email", "@").when(t == "name", " ").otherwise(F.lit("\n"))
    known = F.create_map(*(F.lit(x) for pair in first_names(key).items() for x in pair))

    def part(word: Column, i: Column, words: Column) -> Column:
        low = F.lower(word)
        kind_ = F.when(t != "name", t).when((i == 0) & (F.size(words) > 1), "first").otherwise(F.lit("last"))
        # a mailbox is a matter of its domain
        tag = F.when((t == "email") & (i == 0), F.concat(F.lit("box|"), F.lower(words[1]))).when(t == "email", "domain").otherwise(kind_)
        walk = F.aggregate(F.sequence(F.lit(1), F.lit(6)), low, lambda now, k: F.when((k == 1) | ((kind_ == "first") & F.map_contains_key(known, now)), scrambled(now, kind_, tag, key)).otherwise(now))
        new = F.when((kind_ == "first") & F.map_contains_key(known, low), F.lower(F.element_at(known, low))).otherwise(walk)
        return _cased(word, new, t)

    parts = F.transform(F.array(F.split(rest, cut)), lambda words: F.transform(words, lambda w, i: part(w, i, words)))[0]
    return F.concat(title, F.call_function("array_join", parts, cut), F.when(t == "email", ".example.com").otherwise(F.lit("")))


def surrogate(m: Column, key: str = KEY) -> Column:
    """Surrogate of a mention."""
    of = lambda x: F.when(x["t"].isin(*DIGIT_TYPES), _digits(x["m"], x["t"], key)).when(x["t"] == "ip", _ip(x["m"], key)).otherwise(_letters(x["m"], x["t"], key))
    return F.transform(F.transform(F.array(m), lambda x: F.struct(x.alias("m"), kind(x).alias("t"))), of)[0]


def mentions(text: Column) -> Column:
    """All matches of a text in order; none for a null."""
    return F.coalesce(F.when(text.rlike(GATE), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))), F.array().cast("array<string>"))


def entities(docs: DataFrame, *, text_col: str = "text", key: str = KEY) -> DataFrame:
    """Distinct (type, canon, surrogate) over all texts; the surrogate in its canonical form."""
    found = docs.select(F.explode(F.array_distinct(mentions(F.col(text_col).cast("string")))).alias("m")).distinct()
    typed = found.select("m", kind(F.col("m")).alias("type"), surrogate(F.col("m"), key).alias("s"))
    return typed.select("type", canonical(F.col("m"), F.col("type")).alias("canon"), canonical(F.col("s"), F.col("type")).alias("surrogate")).distinct()


def collisions(found: DataFrame) -> DataFrame:
    """(type, surrogate, entities) of :func:`entities` rows where entities share a surrogate, or one has several: none, by construction."""
    meet = found.groupBy("type", "surrogate").agg(F.count_distinct("canon").alias("entities")).where("entities > 1")
    split = found.groupBy("type", "canon").agg(F.min("surrogate").alias("surrogate"), F.count_distinct("surrogate").alias("entities")).where("entities > 1")
    return meet.unionByName(split.select("type", "surrogate", "entities"))


def replaced(text: Column, found: Column, key: str = KEY) -> Column:
    """The text with surrogates for its mentions; the same text where there are none."""
    new = F.concat(F.transform(found, lambda m: surrogate(m, key)), F.array(F.lit("")))
    whole = F.array_join(F.flatten(F.zip_with(F.split(text, ANY, -1), new, lambda p, s: F.array(p, s))), "")
    return F.when(F.size(found) > 0, whole).otherwise(text)


def replace_column(docs: DataFrame, *, text_col: str = "text", key: str = KEY, count_col: str | None = None) -> DataFrame:
    """``docs`` with surrogates in its text column; all other columns and rows as they are.

    ``count_col`` adds a column with the number of mentions.
    """
    text, at = F.col(text_col).cast("string"), free_name(docs, "_mentions")
    # a column of its own: the pattern then runs once for all that need its matches
    out = docs.withColumn(at, mentions(text)).withColumn(text_col, replaced(text, F.col(at), key))
    return out.select(*docs.columns, *([F.size(at).alias(count_col)] if count_col else []))


def op7_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return replace_column(read(spark, sf_dir, "documents").select("doc_id", "text"), count_col="n_entities")
