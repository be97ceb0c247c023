"""Each operator against brute force, and on odd, empty and repeated rows."""

import hashlib
import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from pyspark.sql import functions as F

SF = "/root/testdata/sf0.001"

SPACES = re.compile(rb"[^\x20\x09-\x0D]+")


def words(text) -> list[bytes]:
    return SPACES.findall((text or "").encode())


def lower(text) -> str:
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def texts_of(df) -> list:
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


# -- shared kernels --------------------------------------------------------------------------------------------------


def test_word_table():
    from ridsets.llm import textops as t

    texts = ["a bb  ccc", None, "", " x", "y", "\tz\x0bq\n", "é ü"]
    got = []
    for at, to, buf, offsets in t.slices(pa.array(texts), 4):
        w = t.Words(buf, offsets)
        for d in range(to - at):
            got.append([buf[a:b].tobytes() for a, b in zip(w.starts[w.first[d] : w.first[d + 1]], w.ends[w.first[d] : w.first[d + 1]], strict=True)])
    assert got == [words(x) for x in texts]
    w = t.Words(np.frombuffer(b"one two one", np.uint8), np.array([0, 11]))
    h = w.hashes()
    assert h[0] == h[2] != h[1]
    x, bounds = t.window_hashes(np.array([1, 2, 1, 2, 1], np.uint64), np.array([0, 4, 5]), 2, 12345)
    assert bounds.tolist() == [0, 3, 3] and x[0] == x[2] != x[1]


def test_components(spark):
    from ridsets.llm.components import components

    edges = [(k, k + 1) for k in range(30)] + [(100, 101), (101, 99), (500, 500)]
    got = {r["id"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[k] == 0 for k in range(31)) and got[101] == got[100] == got[99] == 99 and got[500] == 500
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


# -- 1 decontamination -----------------------------------------------------------------------------------------------


def smith_waterman(a, b) -> int:
    h = np.zeros((len(a) + 1, len(b) + 1), int)
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            h[i, j] = max(0, h[i - 1, j - 1] + (2 if a[i - 1] == b[j - 1] else -1), h[i - 1, j] - 1, h[i, j - 1] - 1)
    return int(h.max())


def test_alignment():
    from ridsets.llm.decontamination import align

    rng = np.random.default_rng(0)
    for _ in range(60):
        a, b = rng.integers(0, 6, rng.integers(1, 25)), rng.integers(0, 6, rng.integers(1, 40))
        best, first, last = align(a, b)
        assert best == smith_waterman(a, b)
        assert not best or smith_waterman(a, b[first:last]) == best


def test_decontamination(spark, odd, none):
    from ridsets.llm.decontamination import clean_of, contaminated_pairs

    item = "a quick brown fox jumps over some lazy dog while seven wizards brew strong coffee beside quiet rivers"
    w = item.split()
    edited = " ".join([*w[:6], "many", *w[7:10], *w[11:]])
    docs = [(1, f"before it {item.upper()}! and after"), (2, f"x y {edited} z"), (3, "a quick brown fox " * 5), (4, None), (5, ""), (6, "over some other thing entirely that shares no passage")]
    df = spark.createDataFrame([(i, t, "q") for i, t in docs] * 2, "doc_id long, text string, item_id string")
    items = spark.createDataFrame([(7, item), (8, None), (9, "two words"), (10, "")], "item_id long, text string")
    hits = [(r["doc_id"], r["item_id"], r["score"]) for r in contaminated_pairs(df, "doc_id", "text", items).collect()]
    assert {h[:2] for h in hits} == {(1, 7), (2, 7)} and len(hits) == 4
    assert {h[2] for h in hits if h[0] == 1} == {1.0} and all(0.6 < h[2] < 1 for h in hits if h[0] == 2)
    assert sorted(r["doc_id"] for r in clean_of(df, items).collect()) == [3, 3, 4, 4, 5, 5, 6, 6]
    assert contaminated_pairs(none, "doc_id", "text", items).count() == 0
    assert contaminated_pairs(df, "doc_id", "text", items.limit(0)).count() == 0
    assert clean_of(odd, items).count() == odd.count()


def edited(item: list[str], places, seed: int) -> list[str]:
    r = np.random.default_rng(seed)
    return [f"new{r.integers(10**9)}" if i in places else w for i, w in enumerate(item)]


def test_edited_copies_are_found(spark):
    """15 to 30 % of the words changed: as brute-force alignment with the whole document, if three words in a row are left."""
    from ridsets.llm.decontamination import THRESHOLD, contaminated_pairs

    r = np.random.default_rng(5)
    items = {i: [f"w{x}" for x in r.integers(0, 3000, 40)] for i in range(61)}
    docs = {1000: edited(items[60], range(2, 40, 5), 1)}
    docs |= {k: [f"w{x}" for x in r.integers(0, 3000, 30)] + edited(items[k], set(r.choice(40, 6 + k % 7, replace=False).tolist()), k) + [f"w{x}" for x in r.integers(0, 3000, 30)] for k in range(60)}
    expected = {}
    for d, doc in docs.items():
        grams = set(zip(doc, doc[1:], doc[2:], strict=False))
        for i, item in items.items():
            score = smith_waterman(item, doc) / (2 * len(item))
            if score >= THRESHOLD and grams & set(zip(item, item[1:], item[2:], strict=False)):
                expected[d, i] = score
    assert len(expected) > 40
    df = spark.createDataFrame([(d, " ".join(x)) for d, x in docs.items()], "doc_id long, text string")
    found = contaminated_pairs(df, "doc_id", "text", spark.createDataFrame([(i, " ".join(x)) for i, x in items.items()], "item_id long, text string"))
    assert {(x["doc_id"], x["item_id"]): x["score"] for x in found.collect()} == expected


def test_long_items_are_aligned_whole(spark):
    """A 400-word item whose n-grams lie apart in the document, or outside its middle: the passage is as long as the item needs."""
    from ridsets.llm.decontamination import contaminated_pairs

    r = np.random.default_rng(8)
    item = [f"w{x}" for x in r.integers(0, 10**6, 400)]
    middle = edited(item, set(range(100, 300, 3)), 1)  # no n-gram of the middle 200 words is left, two thirds of its words are
    apart = edited(item, set(range(2, 360, 3)) | set(range(360, 397)), 2)
    other = [f"x{x}" for x in r.integers(0, 10**6, 3000)]
    docs = {1: other[:500] + middle + other[500:], 2: other[:70] + apart + other[70:], 3: other, 4: other[:900] + item[:90] + other[900:]}
    df = spark.createDataFrame([(d, " ".join(x)) for d, x in docs.items()], "doc_id long, text string")
    items = spark.createDataFrame([(1, " ".join(item))], "item_id long, text string")
    scores = {x["doc_id"]: x["score"] for x in contaminated_pairs(df, "doc_id", "text", items, 0.4).collect()}
    brute = {d: smith_waterman(item, x) / 800 for d, x in docs.items()}
    assert brute[1] > 0.7 and brute[2] > 0.4
    assert scores == {d: x for d, x in brute.items() if x >= 0.4}


def test_leaks_in_documents(spark):
    from ridsets.llm.decontamination import op1_rare_seed_decontamination

    norm = lambda s: " ".join(re.findall(r"\w+", s.lower()))
    items = [(r["item_id"], norm(r["text"])) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    whole = {(d, i) for d, t in texts_of(documents(spark)) for i, n in items if n in norm(t)}
    assert {(r["doc_id"], r["item_id"]) for r in op1_rare_seed_decontamination(spark, SF).collect()} >= whole


# -- 2 near-duplicates -----------------------------------------------------------------------------------------------


def shingles(text) -> set:
    w = words(lower(text))
    return ({tuple(w)} if w else set()) if len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def brute_components(rows) -> dict:
    sets, parent, seen = {}, {}, defaultdict(list)
    for d, t in rows:
        if d is not None:
            sets[d], parent[d] = shingles(t), d

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for d in sorted(sets):
        shared = Counter(e for g in sets[d] for e in seen[g])
        for e, k in shared.items():
            if 100 * k >= 75 * (len(sets[d]) + len(sets[e]) - k):
                a, b = find(d), find(e)
                parent[max(a, b)] = min(a, b)
        for g in sets[d]:
            seen[g].append(d)
    return {d: (len(sets[d]), find(d)) for d in sets}


def test_near_duplicates(spark, odd, none):
    from ridsets.llm.near_duplicates import near_duplicates, one_of_each

    for df in (documents(spark), odd):
        want = brute_components(texts_of(df))
        got = [r for r in near_duplicates(df, "doc_id", "text").collect()]
        assert len(got) == df.count()
        assert all((r["n_shingles"], r["component_id"]) == want[r["doc_id"]] and r["kept"] == (r["doc_id"] == r["component_id"]) for r in got if r["doc_id"] is not None)
    kept = one_of_each(odd)
    assert kept.columns == odd.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert sorted(i for i in ids if i is not None) == sorted({c for _, c in brute_components(texts_of(odd)).values()}) and ids.count(None) == 1
    assert near_duplicates(none, "doc_id", "text").count() == 0


def test_edited_group(spark):
    """A group of copies with random edits, many of them just under the share: the components are those of brute force."""
    import random

    r = random.Random(3)
    base = [f"w{r.randrange(400)}" for _ in range(150)]
    rows = []
    for d in range(160):
        w = list(base)
        for _ in range(r.randrange(1, 9)):
            at = r.randrange(len(w))
            kind = r.random()
            if kind < 0.5:
                w[at] = f"new{r.randrange(30)}"
            elif kind < 0.75:
                del w[at : at + r.randrange(1, 8)]
            else:
                w[at:at] = [f"more{r.randrange(30)}"] * r.randrange(1, 4)
        rows.append((d, " ".join(w)))
    from ridsets.llm.near_duplicates import near_duplicates

    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), "doc_id", "text").collect()}
    assert got == brute_components(rows)


def test_far_members_of_a_group(spark):
    """Copies so edited that most miss the share with the original, some of them linked with each other only; and excerpts of one long text, which lie inside their hub."""
    import random

    from ridsets.llm.near_duplicates import near_duplicates

    r = random.Random(9)
    base = [f"w{r.randrange(500)}" for _ in range(120)]
    rows = []
    for d in range(220):
        w = list(base)
        for at in r.sample(range(len(w)), r.randrange(1, 12)):
            w[at] = f"new{r.randrange(6)}"
        rows.append((d, " ".join(w)))
        if d % 9 == 0:
            w[r.randrange(len(w))] = "other"
            rows.append((1000 + d, " ".join(w)))
    long = [f"v{r.randrange(900)}" for _ in range(300)]
    rows += [(2000 + k, " ".join(long[k : k + 190 + k % 40])) for k in range(0, 90, 3)] + [(3000, " ".join(long))]
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), "doc_id", "text").collect()}
    assert got == brute_components(rows)


def test_several_texts_of_one_id(spark):
    from ridsets.llm.near_duplicates import near_duplicates, one_of_each

    a, b = " ".join(f"a{k}" for k in range(30)), " ".join(f"b{k}" for k in range(30))
    df = spark.createDataFrame([(5, b, 1), (5, a, 2), (6, a, 3), (7, b, 4)], "doc_id long, text string, extra int")
    runs = [sorted((r["doc_id"], r["component_id"]) for r in near_duplicates(x, "doc_id", "text").collect()) for x in (df, df.orderBy(F.desc("extra")))]
    assert runs[0] == runs[1] and len(runs[0]) == 4
    kept = [sorted(map(tuple, one_of_each(x).collect())) for x in (df, df.orderBy(F.desc("extra")))]
    assert kept[0] == kept[1] and (5, a, 2) in kept[0]


def test_signature_is_unbiased():
    from ridsets.llm.near_duplicates import signatures

    rng = np.random.default_rng(1)
    pool = rng.integers(0, 2**63, 900, dtype=np.uint64)
    a, b = np.sort(pool[:600]), np.sort(pool[300:])
    low, high = signatures(np.concatenate([a, b]), np.array([0, 600, 1200]), 600)
    assert abs(np.concatenate([low[0] == low[1], high[0] == high[1]]).mean() - 1 / 3) < 0.05


# -- 3 surrogates ----------------------------------------------------------------------------------------------------

PERSONAL = (
    'Mail Ann.Lee@Corp.example.org or +1 (017) 555-7713, card 4111 1111 1111 1111 at 10.0.0.1; Mrs Anna Schmidt, later Frau Schmidt, and Herr Müller. '
    'token = "24be64439e3e49cf46b2d7c90f3602a3d0b907ff" DE89370400440532013000 2353820953013749 123-45-6789 господин Иван Петров'
)


def test_surrogates_keep_format():
    from ridsets.llm import pii_surrogates as p

    s = p.Surrogates(b"one key")
    new, n = s.replace(PERSONAL)
    assert n == 12 and s.replace(PERSONAL) == (new, n) and p.Surrogates(b"other").replace(PERSONAL)[0] != new
    before, after = p.detect(PERSONAL), p.detect(new)
    assert [k for _, _, k, _ in before] == [k for _, _, k, _ in after]
    assert not {v for *_, v in before} & {v for *_, v in after}
    of = defaultdict(list)
    for *_, k, v in after:
        of[k].append(v)
    assert p.luhn(of["card"][0][:-1]) == int(of["card"][0][-1]) and of["card"][0][0] == "4"
    assert of["iban"][0][:2] == "DE" and p.iban_check("DE", of["iban"][0][4:]) == of["iban"][0][2:4]
    full, alone, _, russian = of["person"]
    assert full.split(":")[1].split()[-1] == alone.split(":")[1] and full.split(":")[1].split()[0] in p.GIVEN["latin", "f"]
    assert russian.split(":")[1].split()[0] in p.GIVEN["cyrillic", "m"] and re.fullmatch("[А-яЁё ]+", russian.split(":")[1])
    assert p.detect("costs 12.50 or 3 for 10, see 1.2.3 and version 10.4") == []


def test_surrogates_are_distinct():
    from ridsets.llm.pii_surrogates import Surrogates

    s = Surrogates(b"k")
    for kind, values in (("ssn", [f"{k:03d}-45-6789" for k in range(1000)]), ("ip", [f"10.0.{k}.{j}" for k in range(8) for j in range(256)]), ("card", [f"4{k:015d}" for k in range(3000)])):
        assert len({s.surrogate(kind, v) for v in values}) == len(values)


NAMES = [
    ("Señor", "Gabriel José García Márquez"), ("Dr.", "Sean O'Brien"), ("Mr", "McDonald"), ("Mr", "John F. Kennedy"), ("Mr", "Łukasz Kowalski"), ("Herr", "Ludwig van der Berg"), ("Mr", "J.R.R. Tolkien"),
    ("Madame", "Anne-Marie d'Ormesson"), ("господин", "Иван Петрович Сидоров"), ("Mr", "Ştefan Ionuț Popescu"), ("Miss", "Zoe\u0301 Nun\u0303ez"), ("Sir", "Arthur Ignatius Conan Doyle Smythe Ward"),
]


@pytest.mark.parametrize(("title", "name"), NAMES)
def test_whole_names_and_their_mentions_are_replaced(title, name):
    from ridsets.llm.pii_surrogates import Surrogates

    surname = name.split(" ")[-1]
    text = f"{surname} came. Then {title} {name} said that {name} knew {surname}'s house."
    out, n = Surrogates(b"k").replace(text)
    assert n == 4
    kept = {"van", "der"}
    assert not any(w in out for w in name.split(" ") if w not in kept)
    first, rest = out.split(" came. Then ")
    shown = rest.removeprefix(f"{title} ").split(" said that ")[0]
    assert out == f"{first} came. Then {title} {shown} said that {shown} knew {first}'s house."
    assert shown.split(" ")[-1] == first and len(shown.split(" ")) == len(name.split(" "))
    assert Surrogates(b"k").replace(f"{title} Smith's house")[0].endswith("'s house")


def test_attempts_reach_rows_without_an_id(spark, monkeypatch):
    """By the join for many bumped entities as by broadcast."""
    from ridsets.llm import pii_surrogates as pii

    monkeypatch.setattr(pii, "resolved_attempts", lambda distinct, key: distinct.select("kind", F.regexp_replace("value", "^[mfn]:", "").alias("value"), F.lit(3).alias("attempt"), F.lit("m").alias("gender")).distinct())
    df = spark.createDataFrame([(None if i % 2 else i, f"Mr John Smith{'abcdefgh'[i]} has 10.0.0.{i}") for i in range(8)] + [(None, None)], "doc_id long, text string")
    got = []
    for most in (100, 0):
        monkeypatch.setattr(pii, "EXCEPTIONS", most)
        got.append(sorted(pii.replace_entities(df, "doc_id", "text").collect(), key=str))
    assert got[0] == got[1]


def test_collisions_are_resolved(spark):
    from ridsets.llm.pii_surrogates import Surrogates, resolved_attempts

    s = Surrogates(b"k")
    first = s.surrogate("ssn", "123-45-6789")
    entities = [("ssn", "123-45-6789"), ("ssn", first)] + [("person", f"m:{g} Klein") for g in ("Otto", "Karl", "Ernst", "Jonas", "Lukas", "Moritz", "Emil")] + [("surname", "Klein")]
    bumped = {(r["kind"], r["value"]): (r["attempt"], r["gender"]) for r in resolved_attempts(spark.createDataFrame(entities, "kind string, value string"), b"k").collect()}
    assert bumped[("ssn", "123-45-6789")][0] > 0
    made = [Surrogates(b"k", bumped).surrogate(k, v) for k, v in entities]
    assert len(set(made)) == len(made) and not set(made) & {v.split(":")[-1] for _, v in entities}


def shown_names(texts: list[str], pattern: str) -> list[str]:
    return [re.fullmatch(pattern, t).group(1) for t in texts]


@pytest.mark.parametrize("most", [100_000, 0])
def test_full_formats_end(spark, monkeypatch, most):
    """All 105 names of one consonant and one vowel occur, and every mail host of one letter: surrogates leave the format, stay distinct and meet no real one."""
    from ridsets.llm import pii_surrogates as p

    monkeypatch.setattr(p, "EXCEPTIONS", most)
    names = [c.upper() + v for c in p.CONSONANTS["latin"] for v in p.VOWELS["latin"]]
    hosts = [chr(97 + k) for k in range(26)]
    rows = [f"Mr {n} came" for n in names] + [f"write a@{h}.org now" for h in hosts]
    out = p.replace_entities(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string"), "doc_id", "text", b"k").orderBy("doc_id").collect()
    texts = [r["text"] for r in out]
    new = shown_names(texts[: len(names)], r"Mr (\w+) came")
    assert len(set(new)) == len(names) and not set(new) & set(names)
    mails = shown_names(texts[len(names) :], r"write (\w+@\w+\.org) now")
    assert len(set(mails)) == len(hosts) and not {m.split("@")[1] for m in mails} & {f"{h}.org" for h in hosts}


def test_one_person_under_any_title(spark):
    """The person is the name: titles differ inside a text and between texts, one of them tells the gender."""
    from ridsets.llm import pii_surrogates as p

    rows = ["Mrs Anna Schmidt met Dr Anna Schmidt", "Dr Anna Schmidt spoke", "Prof Kim Berg and Mr Kim Berg", "Ms Kim Berg", "Schmidt is no title, Dr Schmidt is"]
    texts = [r["text"] for r in p.replace_entities(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string"), "doc_id", "text", b"k").orderBy("doc_id").collect()]
    a, b = re.fullmatch(r"Mrs (\w+ \w+) met Dr (\w+ \w+)", texts[0]).groups()
    assert a == b == re.fullmatch(r"Dr (\w+ \w+) spoke", texts[1]).group(1) and a.split()[0] in p.GIVEN["latin", "f"]
    c, d = re.fullmatch(r"Prof (\w+ \w+) and Mr (\w+ \w+)", texts[2]).groups()
    assert c == d == texts[3].removeprefix("Ms ") and c.split()[0] in p.GIVEN["latin", "n"]
    assert texts[4] == f"{a.split()[1]} is no title, Dr {a.split()[1]} is"


def test_many_given_names_of_one_surname(spark):
    """More given names than the list has: all stay distinct, and the surname alone still refers to each."""
    from ridsets.llm import pii_surrogates as p

    given = [f"G{c}{v}n" for c in "bdfgklmnprst" for v in "aeiou"]
    rows = [f"Mr {g} Klein and Klein" for g in given]
    texts = [r["text"] for r in p.replace_entities(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string"), "doc_id", "text", b"k").collect()]
    found = [re.fullmatch(r"Mr ([\w-]+) (\w+) and (\w+)", t).groups() for t in texts]
    assert len({f[0] for f in found}) == len(given) and len({f[1:] for f in found}) == 1 and found[0][1] == found[0][2] != "Klein"
    assert all(x in p.GIVEN["latin", "m"] for f in found for x in f[0].split("-"))


def test_letters_of_any_script_stay_in_it():
    import unicodedata

    from ridsets.llm.pii_surrogates import Surrogates

    s = Surrogates(b"k")
    for name in ("иван", "μαρία", "jürgen", "李明", "łukasz"):
        new = s.surrogate("email", f"{name}@host.org").split("@")[0]
        assert new != name and [unicodedata.name(c).split()[0] for c in new] == [unicodedata.name(c).split()[0] for c in name]


def test_replacing_in_tables(spark, odd, none, monkeypatch):
    from ridsets.llm import pii_surrogates as p

    rows = [(1, PERSONAL), (2, "see +1 (017) 555-7713 again"), (3, None), (4, ""), (2, "see +1 (017) 555-7713 again")]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id long, text string, N_entities string")
    out = [(r["doc_id"], r["text"], r["n_entities_2"]) for r in p.replace_entities(df, "doc_id", "text", b"k").collect()]
    s = p.Surrogates(b"k")
    assert sorted(out, key=str) == sorted([(i, *(s.replace(t) if t is not None else (None, 0))) for i, t in rows], key=str)
    same = p.replace_entities(odd, "doc_id", "text", b"k", None)
    assert same.columns == odd.columns and sorted(map(str, same.collect())) == sorted(map(str, odd.collect()))
    assert p.replace_entities(none, "doc_id", "text").count() == 0
    phone = "+1 (017) 555-7713"
    taken = s.shown("phone", "+10175557713", phone)
    both = spark.createDataFrame([(1, phone), (2, taken)], "doc_id long, text string")
    by_broadcast = {r["doc_id"]: r["text"] for r in p.replace_entities(both, "doc_id", "text", b"k").collect()}
    monkeypatch.setattr(p, "EXCEPTIONS", 0)
    assert {r["doc_id"]: r["text"] for r in p.replace_entities(both, "doc_id", "text", b"k").collect()} == by_broadcast
    assert by_broadcast[1] != taken and len(set(by_broadcast.values())) == 2


def test_surrogates_of_a_table(spark):
    """Whole table: texts without an entity byte for byte, all else between entities kept, one surrogate for one value, different ones for different values, none that is a real value, formats kept.

    Entities are found here by patterns of their own; what the operator finds beyond them is held to the same laws.
    """
    from ridsets.llm import pii_surrogates as p

    plain = {
        "email": r"[\w.+-]+@[\w-]+(?:\.[\w-]+)+", "ip": r"(?<![\d.])(?:\d{1,3}\.){3}\d{1,3}(?![\d.])", "ssn": r"(?<![\d-])\d{3}-\d\d-\d{4}(?![\d-])", "card": r"(?<!\d)\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{4}(?!\d)",
        "person": r"\b(?:Mrs?|Ms|Dr|Herr|Frau|Madame|Señora?)\.? [A-ZÄÖÜ]\w+ [A-ZÄÖÜ]\w+",
    }
    rows = {d: t for d, t in texts_of(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")) if t}
    out = {r["doc_id"]: (r["text"], r["n_entities"]) for r in p.op3_keyed_surrogates(spark, "/root/testdata/sf0.01").collect()}
    of, touched = {}, 0
    for d, t in rows.items():
        found = p.detect(t)
        for kind, pattern in plain.items():
            for m in re.finditer(pattern, t):
                assert any(a < m.end() and m.start() < b for a, b, *_ in found) or (kind == "ip" and any(int(x) > 255 for x in m.group().split("."))), (kind, m.group())
        new, n = out[d]
        assert n == len(found)
        if not found:
            assert new == t
            continue
        touched += 1
        shape, at = "", 0
        for a, b, *_ in found:
            shape, at = shape + re.escape(t[at:a]) + "(.+?)", b
        shown = re.fullmatch(shape + re.escape(t[at:]), new, re.DOTALL)
        assert shown, (d, t, new)
        for (a, b, kind, _), x in zip(found, shown.groups(), strict=True):
            assert of.setdefault((kind, t[a:b]), x) == x, (kind, t[a:b])
    assert touched > 50
    for kind in {k for k, _ in of}:
        mine = {v: x for (k, v), x in of.items() if k == kind}
        assert not set(mine) & set(mine.values()), kind
        if kind != "person":
            assert len({p._canonical(kind, x) for x in mine.values()}) == len({p._canonical(kind, v) for v in mine}), kind
            assert all([c.isdigit() for c in v] == [c.isdigit() for c in x] for v, x in mine.items() if len(v) == len(x)) or kind in ("ip", "email", "secret", "iban")


# -- 4 language model ------------------------------------------------------------------------------------------------


def test_gradient():
    from ridsets.llm.attention_lm import COLUMNS, INPUT_CLASSES, AttentionModel, Classes

    rng = np.random.default_rng(0)
    starts = rng.random(50) < 0.5
    tokens, bounds = rng.integers(0, 50, 400), np.array([0, 100, 101, 300, 400])
    m = AttentionModel(Classes(tokens, bounds, starts), np.bincount(tokens, minlength=50).astype(float), np.zeros((INPUT_CLASSES, COLUMNS)), 49)
    m.p = {k: v.astype(np.float64) + rng.normal(0, 0.1, v.shape) for k, v in m.p.items() if k != "skip"} | {"skip": rng.normal(0, 0.1, m.p["skip"].shape)}
    x, target = rng.integers(0, 40, (3, 32)), rng.integers(0, 30, 96)
    use = rng.random(96) < 0.8
    loss, grad = m._gradient(x, target, use)
    for name in ("q", "k", "v", "o", "up", "skip", "embed", "place"):
        at = tuple(rng.integers(0, s) for s in m.p[name].shape) if name not in ("embed", "skip") else (int(x[0, 3]), 1)
        step = 1e-5
        m.p[name][at] += step
        up = m._gradient(x, target, use)[0]
        m.p[name][at] -= 2 * step
        down = m._gradient(x, target, use)[0]
        m.p[name][at] += step
        assert abs((up - down) / (2 * step) - grad[name][at]) < 1e-3, name


def test_windows_score_every_token_once():
    from ridsets.llm.attention_lm import STRIDE, WINDOW, window_table

    bounds = np.array([0, 0, 5, 5 + WINDOW, 200, 201])
    start, stop, context = window_table(bounds)
    hits = np.zeros(201, int)
    for a, b, c in zip(start, stop, context, strict=True):
        hits[a + c : min(a + WINDOW, b)] += 1
    assert (hits == 1).all() and WINDOW > STRIDE


def test_model_is_a_distribution():
    """Causality, and probabilities that sum to one over the vocabulary at a place."""
    from ridsets.llm.attention_lm import COLUMNS, INPUT_CLASSES, AttentionModel, Classes

    rng = np.random.default_rng(2)
    starts = rng.random(60) < 0.5
    tokens, bounds = rng.integers(0, 60, 900), np.array([0, 450, 900])
    classes = Classes(tokens, bounds, starts)
    pairs = np.zeros((INPUT_CLASSES, COLUMNS))
    pairs[:, np.unique(classes.column)] = rng.integers(0, 3, (INPUT_CLASSES, len(np.unique(classes.column))))
    m = AttentionModel(classes, np.bincount(tokens, minlength=60).astype(float), pairs, 59)
    m.train(tokens, bounds, epochs=1)
    text = rng.integers(0, 60, 70)
    base = m.log_probs(text, np.array([0, 70]))[0]
    total = 0.0
    for t in range(60):
        other = text.copy()
        other[50] = t
        lp = m.log_probs(other, np.array([0, 70]))[0]
        assert np.allclose(lp[:50], base[:50])
        total += np.exp(lp[50])
    assert abs(total - 1) < 0.02


def test_scores(spark, odd, none):
    from ridsets import _tokenizer_assets

    from ridsets.llm import lm_scores as lm

    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), encoding="ascii") as f:
        definition = (_tokenizer_assets.PATTERN, f.read())
    for df in (documents(spark), odd):
        rows = [(r["doc_id"], r["text"], r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 10 == 0) for r in df.collect()]
        count = Counter(w for _, t, h in rows if not h for w in [*words(lower(t)), b" end"])
        n, v = sum(count.values()), len(count)
        want = sorted((str(d), h, len(words(lower(t))) + 1, sum(count[w] > 0 for w in [*words(lower(t)), b" end"]), n, round(sum(math.log10((count[w] + 0.1) / (n + 0.1 * (v + 1))) for w in [*words(lower(t)), b" end"]), 4)) for d, t, h in rows)
        out = lm.scores(df, "doc_id", "text", definition, F.crc32(F.col("doc_id").cast("string")) % 10 == 0).collect()
        assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 4)) for r in out) == want
        assert all(math.isfinite(r["score"]) and r["score"] < 0 for r in out)
    larger = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    held = [r for r in lm.scores(larger, "doc_id", "text", definition, F.crc32(F.col("doc_id").cast("string")) % 10 == 0).collect() if r["held_out"]]
    assert sum(r["score"] for r in held) > sum(r["base_score"] for r in held)
    assert lm.scores(none, "doc_id", "text", definition, F.lit(False)).count() == 0


def byte_bpe() -> tuple[str, str]:
    from ridsets import _tokenizer_assets

    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), encoding="ascii") as f:
        return _tokenizer_assets.PATTERN, f.read()


def test_rare_words_enter_the_score(spark, monkeypatch):
    """Which words are broadcast changes no score: all, or those of a thousandth of the words and more."""
    from ridsets.llm import lm_scores as lm

    got = []
    for share in (0, 1e-3):
        monkeypatch.setattr(lm, "FREQUENT", share)
        out = lm.scores(documents(spark), "doc_id", "text", byte_bpe(), F.crc32(F.col("doc_id").cast("string")) % 10 == 0).collect()
        got.append(sorted((r["doc_id"], r["n_known"], round(r["base_score"], 4), round(r["score"], 4)) for r in out))
    assert len(got[0]) == len(got[1]) > 100
    for a, b in zip(*got, strict=True):
        assert a[:2] == b[:2] and np.allclose(a[2:], b[2:], atol=2e-3)


def test_training_share_grows_and_is_gathered_whole(spark, monkeypatch):
    """Counts and points of subwords are those of all rows of the share, and so is the mean of the weights."""
    from ridsets.llm import lm_scores as lm
    from ridsets.llm.attention_lm import COLUMNS, INPUT_CLASSES, AttentionModel, Axes, Classes

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", (F.col("doc_id") % 10 == 0).alias("held_out"), "text")
    shared, subwords = spark.sparkContext.broadcast(byte_bpe()), lm.Subwords(byte_bpe())
    sizes = []
    for every in (1, 4):
        monkeypatch.setattr(lm, "TRAIN_EVERY", every)
        sizes.append(lm.training_share(docs, -(2**63)).count())
    assert sizes[0] == docs.where("not held_out").count() and sizes[1] > sizes[0] / 6
    texts, last = lm.sampled(docs, 50)
    share = lm.training_share(docs, last)
    assert len(texts) == 50 and set(texts) <= {r["text"] for r in share.collect()}
    tokens, bounds = lm.streams(texts, subwords)
    axes = Axes(tokens, bounds, subwords.size)
    n, sums = lm.gathered(share, shared, spark.sparkContext.broadcast(axes))
    every_text = lm.streams([r["text"] for r in share.collect()], subwords)
    a, b = axes.gather(*every_text)
    assert (n == a).all() and np.allclose(sums, b, atol=1e-2)
    classes = Classes(tokens, bounds, subwords.starts_word(), gathered=(n, sums))
    model = AttentionModel(classes, n.astype(float), np.zeros((INPUT_CLASSES, COLUMNS)), subwords.end)
    before = model.log_probs(*every_text)[0].sum()
    lm.trained(model, share, shared)
    assert model.log_probs(*every_text)[0].sum() > before


def test_all_training_rows_train(spark):
    """Rows without id too."""
    from ridsets.llm import lm_scores as lm

    docs = spark.createDataFrame([(k if k % 7 else None, k % 10 == 0, f"text {k}") for k in range(500)], "doc_id long, held_out boolean, text string")
    _, last = lm.sampled(docs, 50)
    assert sorted(r["text"] for r in lm.training_share(docs, last).collect()) == sorted(f"text {k}" for k in range(500) if k % 10)


def test_weight_is_fitted_on_the_whole_sample(spark, monkeypatch):
    from ridsets.llm import lm_scores as lm

    seen = []
    monkeypatch.setattr(lm.Scorer, "fit_weight", lambda self, texts, *_: seen.append(len(texts)))
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", F.lit(False).alias("held_out"), "text")
    lm.fit(docs, spark.sparkContext.broadcast(byte_bpe()), sample=300)
    assert seen == [300]


def test_texts_are_encoded_once(spark, odd):
    """Stored ids are those of the library, also where a memo is full, and give the counts of words of texts; bytes that are no UTF-8 are words of their own."""
    import tiktoken

    from ridsets.llm import lm_scores as lm
    from ridsets.llm.attention_lm import Classes
    from ridsets.llm.textops import Words, lowered

    subwords, shared = lm.Subwords(byte_bpe()), spark.sparkContext.broadcast(byte_bpe())
    library = tiktoken.Encoding("library", pat_str=byte_bpe()[0], mergeable_ranks=subwords.ranks, special_tokens={})
    ids = lambda t: [k for w in words(lower(t)) for k in library.encode_ordinary(" " + w.decode())] + [subwords.end]
    docs = odd.select("doc_id", F.coalesce(F.col("doc_id") % 3 == 0, F.lit(False)).alias("held_out"), "text").cache()
    got = lm.encoded(docs, shared)
    assert sorted(str((r["doc_id"], r["held_out"], np.frombuffer(r["tokens"], np.uint16).tolist())) for r in got.collect()) == sorted(str((r["doc_id"], r["held_out"], ids(r["text"]))) for r in docs.collect())
    classes = Classes(np.zeros(0, np.int64), np.zeros(1, np.int64), subwords.starts_word())
    count = Counter(w for r in docs.where("not held_out").collect() for w in words(lower(r["text"])))
    found = lm.corpus_counts(got.where("not held_out"), spark.sparkContext.broadcast(classes), subwords.end).where("kind = 0").collect()
    assert sorted(r["n"] for r in found) == sorted(count.values())
    raw = [b"ab \xff", b"ab \xef\xbf\xbd", b"", b"ab \xfe"]
    subwords.clear()
    for _ in range(2):
        buf = Words(lowered(np.frombuffer(b"".join(raw), np.uint8)), np.cumsum([0, *map(len, raw)]))
        tokens, bounds = subwords.encode(buf, buf.hashes())
        at, is_word, hashes = lm.parsed(tokens, subwords.starts_word(), subwords.end)
        assert is_word.tolist() == [True, True, False, True, True, False, False, True, True, False] and len(bounds) == 5 and bounds[-1] == len(tokens)
        assert hashes[0] == hashes[2] == hashes[4] and len(set(hashes.tolist())) == 4


# -- 5 repeated spans ------------------------------------------------------------------------------------------------


def brute_spans(rows, size=20):
    out, seen = [], set()
    for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")):
        w = words(t)
        gone = [False] * len(w)
        for i in range(len(w) - size + 1):
            g = tuple(w[i : i + size])
            if g in seen:
                gone[i : i + size] = [True] * size
            seen.add(g)
        kept = b" ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((d, len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
    return out


def test_repeated_spans(spark, odd, none, monkeypatch):
    from ridsets.llm import repeated_spans as m

    monkeypatch.setattr(m, "CHUNK_BYTES", 60_000)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string"
    for df in (documents(spark), odd):
        got = m._run(df, "doc_id", "text", 20, m._digests_of, schema).collect()
        assert sorted(map(str, map(tuple, got))) == sorted(map(str, brute_spans(texts_of(df))))
    for r in m.remove_repeats(odd, "doc_id", "text").collect():
        if r["doc_id"] == 5:
            assert r["kept"] == "" and [tuple(s) for s in r["spans"]] == [(0, 200)]
        if r["doc_id"] == 15:
            assert [tuple(s) for s in r["spans"]] == [(5, 20)]
    assert m.remove_repeats(none, "doc_id", "text").count() == 0


def test_crowded_ids_are_cut_finer(spark, monkeypatch):
    """Ids that lie close together but for a few far ones: chunks stay small, and results are those of brute force, also where a bucket is sorted in pieces."""
    from ridsets.llm import repeated_spans as m

    monkeypatch.setattr(m, "PIECE", 50)
    rows = [(d * d if d < 190 else d * 2**50, t) for d, t in texts_of(documents(spark))] + [(-(2**63), "a " * 50), (2**63 - 1, "a " * 55), (None, "b " * 60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    total = sum(len((t or "").encode()) for _, t in rows)
    cut = m.chunked(df, 40_000, min(d for d, _ in rows if d is not None), max(d for d, _ in rows if d is not None), total)
    sizes = cut.groupBy("chunk").agg(F.sum(F.octet_length("text")).alias("bytes"), F.countDistinct("doc_id").alias("ids")).collect()
    assert len(sizes) > 10 and all(r["bytes"] <= 80_000 or r["ids"] < 2 for r in sizes)
    monkeypatch.setattr(m, "CHUNK_BYTES", 40_000)
    got = m._run(df, "doc_id", "text", 20, m._digests_of, "doc_id long, n_words long, n_removed long, kept_sha256 string").collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, brute_spans(rows)))


# -- 6 sharding ------------------------------------------------------------------------------------------------------


def test_shards(spark, odd, none):
    from ridsets.llm.sharding import assign_shards

    for df in (documents(spark), odd):
        got = assign_shards(df, "doc_id", "text", [1.0] * 24, [1.0] * 25).collect()
        assert len(got) == df.count()
        assert all(r["grown_shard"] in (r["shard"], 24) and 0 <= r["shard"] < 24 for r in got)
        for s in {r["shard"] for r in got}:
            mine = sorted(r["slot"] for r in got if r["shard"] == s)
            assert mine == list(range(len(mine)))
        truth = Counter((str(d), len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for d, t in texts_of(df))
        assert Counter((str(r["key"]), r["size"], r["text_crc32"]) for r in got) == truth
    keys = spark.range(20000).select(F.col("id").alias("k"), F.lit("").alias("t"))
    share = Counter(r["shard"] for r in assign_shards(keys, "k", "t", [1.0, 2.0, 0.0, 1.0]).collect())
    assert share[2] == 0 and abs(share[1] / 20000 - 0.5) < 0.02
    assert assign_shards(none, "doc_id", "text", [1.0, 1.0]).count() == 0
    with pytest.raises(ValueError):
        assign_shards(none, "doc_id", "text", [])


def test_cells_of_a_hot_key(spark, monkeypatch):
    """A third of all rows has one key: its rows are dealt over many cells, slots stay gapless."""
    from ridsets.llm import sharding as m

    monkeypatch.setattr(m, "ROWS_OF_CELL", 2)
    df = spark.range(6000).select(F.when(F.col("id") % 3 == 0, 7).otherwise(F.col("id")).alias("k"), F.concat(F.lit("t"), F.col("id")).alias("t"))
    got = m.assign_shards(df, "k", "t", [1.0] * 3).collect()
    for s in range(3):
        mine = sorted(r["slot"] for r in got if r["shard"] == s)
        assert mine == list(range(len(mine)))
    assert len({r["shard"] for r in got if r["key"] == 7}) == 1


def test_sharding_is_native(spark):
    from ridsets.llm.sharding import assign_shards

    plan = assign_shards(documents(spark), "doc_id", "text", [1.0] * 24)._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


# -- 7 token counts --------------------------------------------------------------------------------------------------


def test_token_counts(spark, odd, none, tmp_path):
    from ridsets import _tokenizer_assets
    import tokenizers

    from ridsets.llm.token_counts import CACHE_DDL, count_tokens

    with open(_tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
        definition = f.read()
    t = tokenizers.Tokenizer.from_str(definition)
    cache = str(tmp_path / "cache")
    stored = lambda: spark.read.schema(CACHE_DDL).parquet(cache).count()
    for df in (odd, documents(spark), odd):
        got = Counter((str(r["id"]), r["n_bytes"], r["n_tokens"]) for r in count_tokens(df, "doc_id", "text", definition, cache).collect())
        assert got == Counter((str(d), len((x or "").encode()), len(t.encode(x or "", add_special_tokens=False).ids)) for d, x in texts_of(df))
    distinct = len({x or "" for df in (odd, documents(spark)) for _, x in texts_of(df)})
    assert stored() == distinct
    assert count_tokens(none, "doc_id", "text", definition, cache).count() == 0 and stored() == distinct


# -- 8 BPE -----------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def codec():
    import tokenizers

    from ridsets.llm.bpe_stream import Encoder, default_definition

    return Encoder(default_definition()), tokenizers.Tokenizer.from_str(default_definition())


def test_transducer_matches_the_library(codec):
    import random

    mine, library = codec
    r = random.Random(1)
    parts = ["in", "th", "an", "a", "e", "er", "on", "ing", "s", "t", "ion", "é", "o", "r", "st", "ü", "中"]
    long = ["".join(r.choice(parts[: r.randint(1, len(parts))]) for _ in range(r.randint(100, 900))) for _ in range(60)]
    odd = ["a" * 4000, "ha" * 2000, "=-" * 900, "<|endoftext|>x <|STARTOFTEXT|> y<|startoftext|>", "ΑΣ ΣΑΣ Σ", "İstanbul ǅ ﬁ é", "\x85 a b c\x1cd", "it's we'LL x're", "١٢٣ ½ Ⅷ", "", "😀 👩‍👩‍👧"]
    for text in [*long, *odd]:
        ids = mine.encode(text)
        assert ids == library.encode(text, add_special_tokens=False).ids
        from ridsets.llm.bpe_stream import MEMO_PIECE, Decoder

        d = Decoder(mine)
        assert "".join([*(d.push(ids[k : k + 7]) for k in range(0, len(ids), 7)), d.finish()]) == library.decode(ids, skip_special_tokens=False)
        assert all(len(p) <= MEMO_PIECE for p in mine.memo) and mine.table.window <= 4096


def test_blocks_end_at_white_space(codec, monkeypatch):
    """Ids do not depend on where blocks end; a long word is streamed whole."""
    from ridsets.llm import bpe_stream as b

    mine, library = codec
    text = ("it's a Ünïcode é test <|endoftext|> x<|startoftext|>y \u00a0 123 --- ΑΣ Σ\n\n\tend of 日本 text " * 6) + "wörd" * 300 + " z"
    want = library.encode(text, add_special_tokens=False).ids
    for size in (1, 3, 10, 50, 1 << 16):
        monkeypatch.setattr(b, "BLOCK", size)
        assert mine.encode(text) == want
    monkeypatch.setattr(b, "BLOCK", 10)
    prose = "it's a Ünïcode é test of blocks\n" * 40
    assert max(len(x) // 4 for x in mine.stream(prose)) < len(mine.encode(prose)) / 10
    assert all(len(p) <= b.MEMO_PIECE for p in mine.memo)


def test_byte_decoder(codec):
    from ridsets.llm.bpe_stream import Decoder

    mine, _ = codec
    text = "grüße aus 日本 😀 now"
    d, out = Decoder(mine, "text"), ""
    for i in mine.encode(text):
        out += d.push([i])
    assert (out + d.finish()).split() == text.split()


def test_codec_digests(spark, odd, none, codec):
    from ridsets.llm.bpe_stream import codec_digests, default_definition, encode_texts

    _, library = codec
    got = Counter((str(r["id"]), r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in codec_digests(odd, "doc_id", "text", default_definition()).collect())
    want = Counter()
    for d, t in texts_of(odd):
        ids = library.encode(t or "", add_special_tokens=False).ids
        want[(str(d), len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest())] += 1
    assert got == want
    assert encode_texts(none, "doc_id", "text", default_definition()).count() == codec_digests(none, "doc_id", "text", default_definition()).count() == 0


# -- 9 language ------------------------------------------------------------------------------------------------------


def test_language_id(spark, odd, none):
    from ridsets.llm.language_id import identified, op9_output_code_language_id, predict, train

    truth = {r["doc_id"]: r["lang"] for r in documents(spark).collect()}
    held = [r for r in op9_output_code_language_id(spark, SF).collect() if r["held_out"]]
    assert len(held) > 20 and sum(r["lang_pred"] == truth[r["doc_id"]] for r in held) / len(held) > 0.95
    model = train(documents(spark), "text", "lang")
    got = {(r["doc_id"], r["lang_pred"], r["score"]) for r in predict(odd, F.col("text"), model, [F.col("doc_id")]).collect()}
    und = {(d, g) for d, g, s in got if g == "und"}
    assert und == {(2, "und"), (3, "und"), (4, "und"), (10, "und")} and all(0 <= s <= 1 for *_, s in got)
    assert identified(odd).columns == odd.columns and identified(odd).count() == odd.count() - 4
    assert identified(none).count() == 0
    assert {r["lang_pred"] for r in predict(odd, F.col("text"), train(odd.where("false"), "text", "lang"), [F.col("doc_id")]).collect()} == {"und"}


def plain_cells(text: str) -> Counter:
    """Cells of the n-grams of one text, byte by byte."""
    raw = bytearray((text or "").encode())
    for i, b in enumerate(raw):
        if 65 <= b <= 90:
            raw[i] += 32
    for i in range(len(raw) - 1):  # capital Latin-1 letters
        if raw[i] == 0xC3 and 0x80 <= raw[i + 1] <= 0x9E and raw[i + 1] != 0x97:
            raw[i + 1] += 0x20
    x = [b if 97 <= b <= 122 or b >= 128 else 32 for b in raw]
    out = Counter()
    for i in range(len(x) - 1):
        if x[i : i + 2] != [32, 32]:
            out[((x[i] << 8 | x[i + 1]) * 0x9E3779B1 & 0xFFFFFFFF) >> 21] += 1
            if i + 2 < len(x) and x[i + 1 : i + 3] != [32, 32]:
                out[2048 + (((x[i] << 16 | x[i + 1] << 8 | x[i + 2]) * 0x85EBCA6B & 0xFFFFFFFF) >> 18)] += 1
    return out


def test_language_id_by_brute_force(spark):
    """Rates, log-odds of every split of the languages, margins, losses and the nearest codeword, in plain loops."""
    from ridsets.llm.language_id import op9_output_code_language_id

    rows = [(r["doc_id"], r["text"], r["lang"]) for r in documents(spark).collect()]
    cells = {d: plain_cells(t) for d, t, _ in rows}
    held = {d: zlib.crc32(str(d).encode()) % 5 == 0 for d, _, _ in rows}
    counts = defaultdict(Counter)
    for d, _, g in rows:
        if not held[d] and g is not None:
            counts[g] += cells[d]
    names, size = sorted(counts), 2048 + (1 << 14)
    rate = {g: np.array([counts[g][c] + 0.5 for c in range(size)]) for g in names}
    rate = {g: v / v.sum() for g, v in rate.items()}
    bits = []
    for mask in range(2 ** (len(names) - 1) - 1):  # the first language is on the left of every split
        left = [g for k, g in enumerate(names) if k == 0 or mask >> (k - 1) & 1]
        right = [g for g in names if g not in left]
        weight = np.log(np.mean([rate[g] for g in left], axis=0)) - np.log(np.mean([rate[g] for g in right], axis=0))
        high, low = min(float(rate[g] @ weight) for g in left), max(float(rate[g] @ weight) for g in right)
        bits.append((left, weight, (high + low) / 2, max((high - low) / 2, 1e-6)))
    total = sum(half for *_, half in bits)
    got = {r["doc_id"]: (r["lang_pred"], r["score"], r["held_out"]) for r in op9_output_code_language_id(spark, SF).collect()}
    for d, t, _ in rows:
        assert got[d][2] == held[d]
        if not any(c.isalpha() for c in t or ""):
            assert got[d][:2] == ("und", 0.0)
            continue
        n = max(1, sum(cells[d].values()))
        loss = dict.fromkeys(names, 0.0)
        for left, weight, centre, half in bits:
            margin = 4.0 * (sum(k * weight[c] for c, k in cells[d].items()) / n - centre) / half
            for g in names:
                loss[g] += math.log1p(math.exp(min(700, -margin if g in left else margin))) * half / total
        share = {g: math.exp(-4.0 * (loss[g] - min(loss.values()))) for g in names}
        best = max(names, key=lambda g: (share[g], [-ord(c) for c in g]))
        assert got[d][0] == best and abs(got[d][1] - share[best] / sum(share.values())) < 1e-3


def test_codewords():
    from ridsets.llm.language_id import codewords

    for k in (2, 3, 4, 6, 9, 30):
        c = codewords(k)
        assert len({tuple(x) for x in c.tolist()}) == k and (np.abs(c.sum(0)) < k).all()


# -- 10 media --------------------------------------------------------------------------------------------------------


def test_matroska_round_trip(spark, odd, none):
    from ridsets.llm import matroska as m

    for text in (b"", b"x", b" " * 192, bytes(range(32, 127)) * 900):
        payload = text + b" " * (-len(text) % 192 if text else 192)
        stored = m.write_pcm(payload)
        parsed = m.parse(stored)
        assert m.read_payload(stored, parsed) == payload
        assert len(parsed["packets"]) == len(payload) // 192 and all(int.from_bytes(stored[p : p + 4], "big") == m.CLUSTER for _, _, p in parsed["cues"])
        assert [t for _, t, *_ in parsed["packets"]] == [24 * k for k in range(len(parsed["packets"]))]
    got = {(str(r["doc_id"]), r["n_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in m.media_features(odd, "doc_id", "text").collect()}
    pad = lambda b: b + b" " * (-len(b) % 192 if b else 192)
    assert got == {(str(d), len(b), hashlib.sha256(pad(b)).hexdigest(), zlib.crc32(pad(b)[-16:])) for d, t in texts_of(odd) for b in [(t or "").encode()]}
    assert m.media_features(none, "doc_id", "text").count() == 0


def test_lacing_and_unknown_sizes():
    from ridsets.llm import matroska as m

    frames = [b"a" * 300, b"b" * 5, b"c" * 700, b"d"]
    blocks = b""
    for k, kind in enumerate(("xiph", "ebml")):
        blocks += m.element(m.SIMPLE_BLOCK, b"\x81" + (10 * k).to_bytes(2, "big") + bytes([0x80 | m.LACING[kind]]) + m.lace(frames, kind))
    group = m.element(m.BLOCK, b"\x81\x00\x20\x04" + m.lace([b"xy", b"zw"], "fixed")) + m._uint(m.REFERENCE_BLOCK, 1)
    cluster = m._id(m.CLUSTER) + b"\x01" + b"\xff" * 7 + m._uint(m.CLUSTER_TIMESTAMP, 1000) + blocks + m.element(m.BLOCK_GROUP, group)
    data = m._HEADER + m._id(m.SEGMENT) + b"\xff" + m._INFO + m._TRACKS + cluster + m.element(m.CUES, b"")
    packets = m.parse(data)["packets"]
    assert [data[p : p + n] for *_, p, n in packets] == [*frames, *frames, b"xy", b"zw"]
    assert [t for _, t, *_ in packets] == [1000, 1024, 1048, 1072, 1010, 1034, 1058, 1082, 1032, 1056] and [k for _, _, k, *_ in packets][-2:] == [False, False]
    late = m._HEADER + m._id(m.SEGMENT) + b"\xff" + m._TRACKS + m.element(m.INFO, m._uint(m.TIMESTAMP_SCALE, 500_000)) + cluster
    assert [t for _, t, *_ in m.parse(late)["packets"]][:3] == [1000, 1048, 1096]  # half the scale, whichever comes first


def test_broken_files_raise_value_errors():
    from ridsets.llm import matroska as m

    r = np.random.default_rng(4)
    whole = m.write_pcm(bytes(r.integers(0, 256, 192 * 20, dtype=np.uint8)))
    cut = [whole[:k] for k in [*range(0, 400), *range(400, len(whole), 97)]]
    flipped = []
    for _ in range(600):
        b = bytearray(whole)
        b[int(r.integers(0, 400))] = int(r.integers(0, 256))
        flipped.append(bytes(b))
    for bad in [*cut, *flipped, b"\x00" * 20]:
        try:
            m.parse(bad)
        except ValueError:
            continue
        assert bad not in cut


def test_packet_table(spark):
    from ridsets.llm import matroska as m

    whole = m.write_pcm(b"q" * 192 * 20)
    files = spark.createDataFrame([(1, bytearray(whole)), (2, None), (3, bytearray(whole[:50]))], "file_id long, data binary")
    rows = m.packet_table(files, "file_id", "data").collect()
    good, bad = [r for r in rows if r["id"] == 1], [r for r in rows if r["id"] != 1]
    assert len(good) == 20 and {r["n_bytes"] for r in good} == {192} and {r["error"] for r in good} == {None}
    assert [(r["id"], r["n_bytes"]) for r in bad] == [(3, None)] and bad[0]["error"]


def plain_media(text: str) -> tuple[str, str]:
    """The stored form and the features, written out anew: header, one segment with information, track, clusters of 64 blocks of 8 frames, cues."""
    from ridsets.llm import matroska as m

    def size(n):
        w = next(w for w in range(1, 9) if n < 2 ** (7 * w) - 1)
        return (2 ** (7 * w) + n).to_bytes(w, "big")

    el = lambda ident, body: bytes.fromhex(ident) + size(len(body)) + body
    num = lambda ident, v: el(ident, v.to_bytes(max(1, -(-v.bit_length() // 8)), "big"))
    raw = text.encode()
    raw += b" " * (-len(raw) % 192 if raw else 192)
    frames = [raw[k : k + 192] for k in range(0, len(raw), 192)]
    clusters, cues, at = b"", b"", len(m._INFO) + len(m._TRACKS)
    for c in range(0, len(frames), 512):
        body = num("e7", 24 * c)
        for b in range(c, min(c + 512, len(frames)), 8):
            held = frames[b : min(b + 8, c + 512)]
            body += el("a3", b"\x81" + (24 * (b - c)).to_bytes(2, "big") + (b"\x84" + bytes([len(held) - 1]) if len(held) > 1 else b"\x80") + b"".join(held))
        cues += el("bb", num("b3", 24 * c) + el("b7", num("f7", 1) + num("f1", at + len(clusters))))
        clusters += el("1f43b675", body)
    stored = m._HEADER + el("18538067", m._INFO + m._TRACKS + clusters + el("1c53bb6b", cues))
    crossings = sum((a >= 96) != (b >= 96) for a, b in zip(raw, raw[1:], strict=False))
    feature = f"packets={len(frames)};cues={-(-len(frames) // 512)};last_ms={24 * (len(frames) - 1)};levels={len(set(raw))};mean={sum(raw) / len(raw):.3f};zero_cross={crossings}"
    return hashlib.sha256(stored).hexdigest(), feature


def test_media_columns_by_brute_force(spark, odd):
    from ridsets.llm import matroska as m

    for df in (odd, documents(spark)):
        got = Counter((str(r["doc_id"]), r["media_sha256"], r["feature"]) for r in m.media_features(df, "doc_id", "text").collect())
        assert got == Counter((str(d), *plain_media(t or "")) for d, t in texts_of(df))
