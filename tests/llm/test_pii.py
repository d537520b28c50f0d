import regex
import pytest
from pyspark.sql import functions as F

from cohortfrag.llm import pii

# Java's name of a script in a pattern is regex's too; the rest of the syntax is common to both
ANY = regex.compile(pii.ANY)
GATE = regex.compile(pii.GATE)


def luhn_ok(s):
    total = 0
    for i, c in enumerate(reversed(s)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def run(spark, texts, **more):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r.text for r in pii.replace_column(df, **more).orderBy("doc_id").collect()]


def test_formats_and_coreference(spark):
    got = run(spark, [
        "Call +1 (499) 555-6503 or +1 499 555 6503; +1 (499) 555-6504",
        "ip 152.143.123.131. end", "4111 1111 1111 1111 4785380592391139",
        'token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" 24BE64439E3E49CF46B2D7C90F3602A3D0B907FF',
        "a.19@mail5.example.com A.19@MAIL5.example.com b@x.org", "Mr. John Smith met Mr. Smith, Frau Müller, Госпожа Анна Каренина",
        None, "", "nothing 12 here", "123-45-6789 DE89 3704 0044 0532 0130 00",
    ])
    a, b, c = regex.findall(r"\+1 ?\(?\d{3}\)? \d{3}[- ]\d{4}", got[0])
    digits = lambda x: regex.sub(r"\D", "", x)
    assert digits(a) == digits(b) != digits(c) and "499" not in a + b and regex.match(r"\+1 \(\d{3}\) \d{3}-\d{4}$", a) and regex.match(r"\+1 \d{3} \d{3} \d{4}$", b)
    assert regex.match(r"ip (\d{1,3}\.){3}\d{1,3}\. end$", got[1]) and "152.143" not in got[1]
    one, two = got[2][:19], got[2][20:]
    assert luhn_ok(one.replace(" ", "")) and luhn_ok(two) == luhn_ok("4785380592391139") and regex.match(r"\d{4} \d{4} \d{4} \d{4}$", one)
    x, y = regex.findall("[0-9a-fA-F]{40}", got[3])
    assert x.upper() == y and x != "24be64439e3e49cf46b2d7c90f3602a3d0b907ff"
    m = got[4].split(" ")
    assert m[0].lower() == m[1].lower() != m[2] and all(w.endswith(".example.com") and "mail5" not in w.lower() for w in m)
    assert regex.match(r"[a-z]\.\d\d@[a-z]{4}\d\.[a-z]{7}\.[a-z]{3}\.example\.com$", m[0])
    names = regex.match(r"Mr\. (\w+) (\w+) met Mr\. (\w+), Frau (\w+), Госпожа (\w+) (\w+)$", got[5])
    assert names[2] == names[3] != names[4] and names[1] in pii.FIRST["latin", "m"] and names[5] in pii.FIRST["cyrillic", "f"]
    assert regex.match(r"\p{IsCyrillic}+$", names[6])
    assert got[6] is None and got[7] == "" and got[8] == "nothing 12 here"
    assert regex.match(r"\d{3}-\d{2}-\d{4} DE\d\d( \d{4}){4} \d\d$", got[9]) and "123-45" not in got[9]
    assert run(spark, ["+1 (499) 555-6503"], key="other") != run(spark, ["+1 (499) 555-6503"])


def test_permutations_are_one_to_one(spark):
    df = spark.range(10_000).select(F.format_string("%04d", "id").alias("d"))
    assert df.select(pii.permuted_digits(F.col("d"), "k", F.lit("t")).alias("p")).distinct().count() == 10_000
    cards = spark.range(5_000).select(F.format_string("4000123412%06d", "id").alias("m"))
    out = [(r.m, r.s) for r in cards.select("m", pii.surrogate(F.col("m"), "k").alias("s")).collect()]
    assert len({s for _, s in out}) == 5_000 and all(luhn_ok(m) == luhn_ok(s) for m, s in out)
    ips = spark.range(5_000).select(F.concat_ws(".", F.lit(10), F.lit(0), F.shiftright("id", 8), F.col("id") % 256).alias("m"))
    assert ips.select(pii.surrogate(F.col("m"), "k").alias("s")).distinct().count() == 5_000


def test_one_to_one_on_letters(spark):
    """Every text of a small class pattern: an image each, and none its own."""
    df = spark.range(21 * 6 * 21).select(F.concat(*(F.substring(F.lit(a), (F.floor(F.col("id") / d) % len(a) + 1).cast("int"), F.lit(1)) for a, d in (("bcdfghjklmnpqrstvwxz"[:20], 1), ("aeiouy", 20), ("bcdfghjklmnpqrstvwxz"[:20], 120)))).alias("w")).distinct()
    out = [(r.w, r.s) for r in df.select("w", pii.scrambled(F.col("w"), F.lit("last"), F.lit("last"), "k").alias("s")).collect()]
    assert len({s for _, s in out}) == len(out) == 2400 and all(w[0] != s[0] for w, s in out)
    assert {s for _, s in out} == {w for w, _ in out}
    hexes = spark.range(3000).select(F.lpad(F.lower(F.hex("id")), 32, "0").alias("m"))
    got = {r.s for r in hexes.select(pii.surrogate(F.col("m"), "k").alias("s")).collect()}
    assert len(got) == 3000 and all(len(x) == 32 for x in got)
    mails = spark.range(3000).select(F.concat(F.lit("u"), F.col("id") % 50, F.lit("@d"), F.floor(F.col("id") / 50), F.lit(".org")).alias("m"))
    assert mails.select(pii.surrogate(F.col("m"), "k").alias("s")).distinct().count() == 3000


def test_names_keep_together(spark):
    """A thousand first names with three honorifics and one surname, and a thousand surnames."""
    rng = __import__("random").Random(4)
    word = lambda: "".join(rng.choice("bcdfgklmnprstvz") + rng.choice("aeiou") for _ in range(rng.randrange(1, 4))).capitalize() + rng.choice(["", "n", "s", "a"])
    firsts = sorted({word() for _ in range(1500)} | {"John", "Tim", "Maria"})[:1000]
    lasts = sorted({word() for _ in range(1500)})[:1000]
    titles = ("Dr.", "Mrs.", "Mr.")
    got = run(spark, [" and ".join(f"{t} {f} Smith" for t in titles) for f in firsts] + [f"Dr. {x}, Mr. Tim {x}, Ms {x.upper()}" for x in lasts] + ["Dr. Smith met Mrs. Smith Mr. Jones"])
    new_first, surnames = set(), set()
    for x in got[: len(firsts)]:
        m = regex.match(r"Dr\. (\w+) (\w+) and Mrs\. (\w+) (\w+) and Mr\. (\w+) (\w+)$", x)
        assert m and m[1] == m[3] == m[5]
        new_first.add(m[1])
        surnames |= {m[2], m[4], m[6]}
    assert len(new_first) == len(firsts) and len(surnames) == 1 and "Smith" not in surnames
    new_last = set()
    for x in got[len(firsts) : -1]:
        m = regex.match(r"Dr\. (\w+), Mr\. (\w+) (\w+), Ms (\w+)$", x)
        assert m and m[1] == m[3] == m[4].capitalize()
        new_last.add(m[1])
    assert len(new_last) == len(lasts)
    (smith,) = surnames
    assert regex.match(rf"Dr\. {smith} met Mrs\. {smith} Mr\. \w+$", got[-1]) and "Jones" not in got[-1]


def test_known_first_names_keep_their_gender():
    names = pii.first_names("k")
    of = {x.lower(): k for k, v in pii.FIRST.items() for x in v}
    assert len(of) == sum(map(len, pii.FIRST.values())) == len(names) == len(set(names.values()))
    assert all(of[a] == of[b.lower()] and a != b.lower() for a, b in names.items())


def test_letters_of_other_scripts(spark):
    got = run(spark, ["Mr. Հակոբյան, Frau Müller, Mr. O'Brien-Łukasz, Κύριος Παπαδόπουλος, Mrs. McDonald"])[0]
    assert not regex.search("Հակոբյան|Müller|Brien|Łukasz|Παπαδόπουλος|McDonald", got)
    assert regex.match(r"Mr\. \p{L}{8}, Frau \p{Lu}\p{Ll}{5}, Mr\. \p{Lu}'\p{Lu}\p{Ll}{4}-\p{Lu}\p{Ll}{5}, Κύριος \p{IsGreek}{12}, Mrs\. \p{Lu}\p{Ll}\p{Lu}\p{Ll}{5}$", got), got


def test_no_collisions_on_given_table(spark):
    found = pii.entities(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    assert found.count() > 50 and pii.collisions(found).count() == 0
    twice = spark.createDataFrame([("name", "a", "x"), ("name", "b", "x"), ("ip", "c", "y"), ("ip", "c", "z")], "type string, canon string, surrogate string")
    assert {(r.type, r.entities) for r in pii.collisions(twice).collect()} == {("name", 2), ("ip", 2)}


@pytest.mark.parametrize("sf", ["sf0.01"])
def test_given_table_against_brute_force(spark, sf):
    d = f"/root/testdata/{sf}"
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{d}/documents.parquet").collect()}
    got = {r.doc_id: r for r in pii.op7_pii_surrogates(spark, d).collect()}
    assert set(got) == set(texts)
    images = {}
    for i, x in texts.items():
        found = list(ANY.finditer(x)) if GATE.search(x) else []
        assert got[i].n_entities == len(found)
        at = 0
        rest = got[i].text
        for m in found:
            gap = x[at : m.start()]
            assert rest.startswith(gap)
            rest, at = rest[len(gap) :], m.end()
            new = ANY.match(rest) if "@" not in m[0] else regex.match(r"[\w.%+-]+@[\w.-]+?\.example\.com(?!\.\w)", rest)
            assert new, (m[0], rest[:60])
            images.setdefault(regex.sub(r"\W", "", m[0].lower()), set()).add(regex.sub(r"\W", "", new[0].lower()))
            assert new[0] != m[0]
            rest = rest[new.end() :]
        assert rest == x[at:]
    assert images and all(len(v) == 1 for v in images.values())
    assert len({next(iter(v)) for v in images.values()}) == len(images)


def test_corner_cases(spark):
    df = spark.createDataFrame([(None, None, 1, "k"), (1, "", 2, "k"), (2, "x 10.0.0.1 y", 3, "k"), (2, "x 10.0.0.1 y", 3, "k"), (3, "w " * 100000 + "10.0.0.1", 4, "k"), (4, "a" * 200000 + "@b.com " + "1" * 5000, 4, "k")], "doc_id long, text string, m int, _mark string")
    out = pii.replace_column(df)
    assert out.columns == df.columns
    rows = out.collect()
    assert len(rows) == 6 and len({r.text for r in rows if r.doc_id == 2}) == 1 and "10.0.0.1" not in rows[4].text and "@b.com" not in rows[5].text
    assert pii.replace_column(df.limit(0)).count() == 0
