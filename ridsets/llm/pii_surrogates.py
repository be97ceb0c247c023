"""Surrogates for personal data: every detected entity gets a keyed replacement of its own type and format.

Replacements come from a keyed Feistel permutation over the strings of the entity's format, so one value has one surrogate in
the whole corpus (coreference) and different values of a format get different ones (distinctness). Digits stay digits, letters keep
case, punctuation its place; cards keep their first digit and whether their check digit holds, IBANs their country and a valid checksum,
addresses their shape and octet range, mail addresses one surrogate for each domain. Person names are read after a title: any number of tokens in the letters of any script, with initials, apostrophes,
inner capitals and lower-case particles; further mentions of a name or of a part of it in the same text are replaced too, title or not. Names that no title precedes in their text are not looked for.
A person is their name, whatever the title: the gender is the one that titles of the corpus give to the name, none if they give two. A given name comes from a list of that gender and the name's script; the
surname swaps vowels for vowels and consonants for consonants of its script and depends on nothing else, so that a surname alone refers to the same person as the full name does; particles stay, initials become others.

Collision check: distinct entities of the corpus, among them all surnames and mail hosts by themselves, are gathered in a table; one whose surrogate equals another one's, or any real entity of its kind, gets
the next attempt's surrogate, until none is left. The check ends: the first IN_FORMAT attempts permute inside the format, later ones add a symbol each time (a given name: one more hyphenated name of the list), so
an entity's surrogates are longer than all real ones and all settled ones at last; at each round the least of equal ones stays. Attempts above 0, and names with titles of
different genders, travel by broadcast up to EXCEPTIONS entries and by a join on the document beyond that, which is known by its id or, without one, by its text.

Edge cases: null text stays null and empty text empty; texts without entities are returned byte for byte; repeated rows get equal
results; texts are read whole; an empty table gives an empty one; columns beside id and text are passed through by the pipeline stage and
not looked at by the query; where the table has a column of the counts' name, counts go to the first free one of name_2, name_3 and so on.
"""

from __future__ import annotations

import functools
import hmac
import re
import unicodedata

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ridsets.llm.storage import written
from ridsets.llm.textops import slices

EXCEPTIONS = 100_000
IN_FORMAT = 4  # attempts that keep an entity's length
DEFAULT_KEY = b"change this key"
_ROUNDS = 8

# Titles by gender, given names by script and gender, alphabets by script.
TITLES = {
    "m": ("Mr", "Mister", "Sir", "Herr", "Monsieur", "Señor", "господин"),
    "f": ("Mrs", "Ms", "Miss", "Madam", "Frau", "Madame", "Mme", "Mademoiselle", "Señora", "Señorita", "госпожа"),
    "n": ("Dr", "Prof", "Professor", "Doctor", "Docteur", "доктор"),
}
GIVEN = {
    ("latin", "m"): ("James", "Robert", "Thomas", "Peter", "Daniel", "Martin", "Victor", "Henry", "Oscar", "Felix", "Hugo", "Simon"),
    ("latin", "f"): ("Mary", "Laura", "Julia", "Helen", "Clara", "Alice", "Emma", "Sophie", "Irene", "Paula", "Nora", "Diana"),
    ("latin", "n"): ("Robin", "Alex", "Kim", "Sasha", "Charlie", "Jamie", "Morgan", "Taylor", "Andrea", "Noel", "Dominique", "Jordan"),
    ("cyrillic", "m"): ("Иван", "Пётр", "Сергей", "Андрей", "Павел", "Михаил", "Олег", "Игорь"),
    ("cyrillic", "f"): ("Анна", "Мария", "Елена", "Ольга", "Ирина", "Вера", "Нина", "Татьяна"),
    ("cyrillic", "n"): ("Саша", "Женя", "Валя", "Никита", "Слава", "Миша", "Шура", "Паша"),
}
VOWELS = {"latin": "aeiou", "cyrillic": "аеиоуя"}
CONSONANTS = {"latin": "bcdfghjklmnpqrstvwxyz", "cyrillic": "бвгджзклмнпрстфхцчшщ"}



def _runs(numbers) -> list[tuple[int, int]]:
    """First and last of each run of consecutive numbers."""
    out: list[tuple[int, int]] = []
    for n in numbers:
        out[-1:] = [(out[-1][0], n)] if out and n == out[-1][1] + 1 else [*out[-1:], (n, n)]
    return out


_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
_TITLE_GENDER = {t: g for g, titles in TITLES.items() for t in titles}
# In order of precedence. A pattern's group 1, where it has one, is the entity.
PATTERNS = [
    ("email", re.compile(r"[\w.+%-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}")),
    ("secret", re.compile(r"(?<![A-Za-z0-9])(?:[0-9a-f]{32,}|[0-9A-F]{32,}|AKIA[0-9A-Z]{16}|(?:ghp|gho|sk|pk|xoxb|xoxp)[_-][A-Za-z0-9_-]{16,})(?![A-Za-z0-9])")),
    ("secret", re.compile(r"(?i:token|secret|password|passwd|api_?key)\s*[=:]\s*[\"']([^\"'\s]{8,})[\"']")),
    ("iban", re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])")),
    ("ip", re.compile(rf"(?<![\d.])(?:{_OCTET}\.){{3}}{_OCTET}(?!\d|\.\d)")),
    ("card", re.compile(r"(?<!\d)(?:\d{13,19}|\d{4}([ -])\d{4}(?:\1\d{4}){2}|\d{4}([ -])\d{6}\2\d{5})(?!\d)")),
    ("ssn", re.compile(r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])")),
    ("phone", re.compile(r"(?<![\w+])(?:(?:\+\d{1,3}[ .-]?)?\(\d{2,4}\)[ .-]?\d{3,4}[ .-]?\d{3,4}|\+\d{1,3}(?:[ .-]?\d{2,4}){2,5}|\d{3}[-.]\d{3}[-.]\d{4})(?!\d)")),
]
PARTICLES = frozenset("af al av bin bint da das de degli dei del della den der di do dos du el ibn la las le los st ten ter van ver vom von y zu zum zur".split())
_UPPER = "".join(c if a == b else f"{c}-{chr(b)}" for a, b in _runs(i for i in range(0x110000) if unicodedata.category(chr(i)) in ("Lu", "Lt")) for c in [chr(a)])
_INNER = "[^\\W\\d_\u0300-\u036f]|[\u0300-\u036f]"
_PARTICLE = rf"(?:{'|'.join(sorted(PARTICLES, key=len, reverse=True))})"
_INITIAL = rf"[{_UPPER}]\.(?:-?[{_UPPER}]\.)*"
_TITLE = "|".join(sorted(_TITLE_GENDER, key=len, reverse=True))
_NAME = rf"(?!(?:{_TITLE})\.?[ ][{_UPPER}])(?:[dlDL]['’]|[ae]l-)?[{_UPPER}](?:['’](?!s\b))?(?:{_INNER})+(?:['’](?!s\b)(?:{_INNER})+|-[{_UPPER}](?:{_INNER})+)*"
_BEFORE = rf"(?:(?:{_PARTICLE}|{_INITIAL}|[{_UPPER}])[ ])*"
PERSON = re.compile(rf"\b({_TITLE})\.?[ ]({_BEFORE}{_NAME}(?:[ ]{_BEFORE}{_NAME})*)")
_DIGIT = re.compile(r"[0-9@]|(?i:token|secret|password|passwd|api_?key)")


def luhn(digits: str) -> int:
    """The check digit that belongs after these digits."""
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (2 if i % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return -total % 10


def iban_check(country: str, body: str) -> str:
    number = "".join(str(int(c, 36)) for c in f"{body}{country}00")
    return f"{98 - int(number) % 97:02d}"


def _canonical(kind: str, shown: str) -> str:
    if kind == "email":
        return shown.lower()
    if kind in ("card", "iban"):
        return re.sub(r"[ -]", "", shown)
    if kind == "phone":
        return ("+" if shown.startswith("+") else "") + re.sub(r"\D", "", shown)
    return shown


def detect(text: str) -> list[tuple[int, int, str, str]]:
    """(start, end, type, value) of the entities of a text, without overlaps; the value of a person is 'gender:name'."""
    found: list[tuple[int, int, str, str]] = []
    if _DIGIT.search(text):
        for kind, pattern in PATTERNS:
            if kind == "email" and "@" not in text:
                continue
            for m in pattern.finditer(text):
                a, b = m.span(1) if kind == "secret" and m.re.groups else m.span()
                shown = text[a:b]
                if kind == "iban" and (len(v := shown.replace(" ", "")) < 15 or v[2:4] != iban_check(v[:2], v[4:])):
                    continue
                if all(b <= x or y <= a for x, y, _, _ in found):
                    found.append((a, b, kind, _canonical(kind, shown)))
    for m in PERSON.finditer(text):
        a, b = m.span(2)
        if all(b <= x or y <= a for x, y, _, _ in found):
            found.append((a, b, "person", f"{_TITLE_GENDER[m.group(1)]}:{m.group(2)}"))
    if any(kind == "person" for _, _, kind, _ in found):
        found = _one_gender(found)
        found += _mentions(text, found)
    return sorted(found)


def common_gender(genders) -> str:
    """The gender of a name that titles of these genders precede."""
    told = set(genders) & {"m", "f"}
    return told.pop() if len(told) == 1 else "n"


def _one_gender(found: list[tuple[int, int, str, str]]) -> list[tuple[int, int, str, str]]:
    seen: dict[str, set[str]] = {}
    for _, _, kind, value in found:
        if kind == "person":
            seen.setdefault(value[2:], set()).add(value[0])
    return [(a, b, k, f"{common_gender(seen[v[2:]])}:{v[2:]}" if k == "person" else v) for a, b, k, v in found]


def parts_of(kind: str, value: str) -> list[tuple[str, str]]:
    """Entities inside an entity that have surrogates of their own: a person's surname, a mail address's host."""
    if kind == "person":
        return [("surname", next(t for t in reversed(value[2:].split(" ")) if _is_word(t)))]
    return [("host", value.partition("@")[2].rpartition(".")[0])] if kind == "email" else []


def _is_word(token: str) -> bool:
    return token not in PARTICLES and "." not in token and len(token) > 1


def _mentions(text: str, found: list[tuple[int, int, str, str]]) -> list[tuple[int, int, str, str]]:
    """Other places where names of the text stand, whole or in part: runs of a name's tokens with a word among them, the longest first."""
    taken = bytearray(len(text))
    for a, b, _, _ in found:
        taken[a:b] = b"\1" * (b - a)
    names = [(v, v[2:].split(" ")) for v in dict.fromkeys(v for _, _, k, v in found if k == "person")]
    places: dict[str, list[tuple[str, list[str], int]]] = {}
    for value, tokens in names:
        for i, token in enumerate(tokens):
            if _is_word(token):
                places.setdefault(token, []).append((value, tokens, i))
    runs = set()
    for word, uses in places.items():
        at = text.find(word)
        while at >= 0:
            if _apart(text, at, at + len(word)):
                for value, tokens, i in uses:
                    a, b, j = at, at + len(word), i
                    while j and text.endswith(f"{tokens[j - 1]} ", 0, a) and _apart(text, a - len(tokens[j - 1]) - 1, a - 1):
                        j -= 1
                        a -= len(tokens[j]) + 1
                    j = i
                    while j + 1 < len(tokens) and text.startswith(f" {tokens[j + 1]}", b) and _apart(text, b + 1, b + len(tokens[j + 1]) + 1):
                        j += 1
                        b += len(tokens[j]) + 1
                    runs.add((a - b, a, b, value))
            at = text.find(word, at + len(word))
    out = []
    for _, a, b, value in sorted(runs):
        if not any(taken[a:b]):
            taken[a:b] = b"\1" * (b - a)
            out.append((a, b, "person", value))
    return out


def _apart(text: str, a: int, b: int) -> bool:
    """No letter, digit or mark goes on at either side of a word."""
    return not (a and (text[a - 1].isalnum() or text[a - 1] == "_")) and not (b < len(text) and (text[b].isalnum() or text[b] == "_" or "\u0300" <= text[b] <= "\u036f"))


class Surrogates:
    """Keyed replacements; `attempts` has (attempt, gender or None) of the entities, persons by name, that need another than the first."""

    def __init__(self, key: bytes, attempts: dict[tuple[str, str], tuple[int, str | None]] | None = None):
        self.key, self.attempts, self.memo = key, attempts or {}, {}

    def _prf(self, *parts) -> int:
        return int.from_bytes(hmac.digest(self.key, "\x1f".join(map(str, parts)).encode(), "sha512"), "big")

    def permute(self, tweak: str, alphabets: list[str], symbols: list[str]) -> str:
        """A permutation of all strings over the alphabets, by alternate modular additions to two halves."""
        half = (len(symbols) + 1) // 2
        numbers, sizes = [], []
        for part in (slice(0, half), slice(half, None)):
            n, size = 0, 1
            for alphabet, c in zip(alphabets[part], symbols[part], strict=True):
                n, size = n * len(alphabet) + alphabet.index(c), size * len(alphabet)
            numbers.append(n)
            sizes.append(size)
        for i in range(_ROUNDS):
            side = i % 2
            numbers[side] = (numbers[side] + self._prf(tweak, len(symbols), i, numbers[1 - side])) % sizes[side]
        out = []
        for part, n in ((slice(half, None), numbers[1]), (slice(0, half), numbers[0])):
            for alphabet in reversed(alphabets[part]):
                n, r = divmod(n, len(alphabet))
                out.append(alphabet[r])
        return "".join(reversed(out))

    def _shaped(self, tweak: str, text: str, hexadecimal: bool = False, keep: int = 0) -> str:
        """Digits for digits, letters for letters of the same case and, outside a-z, of the same block; all else in place."""
        alphabets = [None if i < keep else _HEX.get(c) if hexadecimal else alphabet_of(c) for i, c in enumerate(text)]
        at = [i for i, alphabet in enumerate(alphabets) if alphabet]
        shape = "|".join(alphabet[:1] if alphabet else c for alphabet, c in zip(alphabets, text, strict=True))
        new = self.permute(f"{tweak}|{shape}", [alphabets[i] for i in at], [text[i] for i in at])
        out = list(text)
        for i, c in zip(at, new, strict=True):
            out[i] = c
        return "".join(out)

    def surrogate(self, kind: str, value: str, attempt: int | None = None) -> str:
        """The replacement of a value, in the value's canonical form."""
        n, gender = self.attempts.get((kind, value[2:] if kind == "person" else value), (0, None))
        n = n if attempt is None else attempt
        if kind == "person":
            return self._person(value[2:], gender or value[0], n)
        tweak, more = f"{kind}|{min(n, IN_FORMAT)}", max(0, n - IN_FORMAT + 1)
        if kind == "surname":
            script = script_of(value)
            return "-".join(self._surname(part, script, min(n, IN_FORMAT)) for part in value.split("-")) + (CONSONANTS[script][13] + VOWELS[script][0]) * more
        if kind == "email":
            name, _, domain = value.partition("@")
            host, _, top = domain.rpartition(".")
            return f"{self._shaped(f'{tweak}|local', name)}{'x' * more}@{self.surrogate('host', host)}.{top}"
        if kind == "host":
            return self._shaped(tweak, value) + "x" * more
        if kind == "secret":
            return self._shaped(tweak, value, hexadecimal=bool(re.fullmatch("[0-9a-f]+|[0-9A-F]+", value)), keep=4 if value.startswith("AKIA") else 0) + "0" * more
        if kind == "ip":
            a, b, c, d = map(int, value.split("."))
            number = self.permute(tweak, [_OCTETS] * 4, [_OCTETS[x] for x in (a, b, c, d)])
            return ".".join(str(ord(x)) for x in number) + ".0" * more
        if kind == "card":
            body = value[0] + self.permute(f"{tweak}|{len(value)}", ["0123456789"] * (len(value) - 2), list(value[1:-1])) + "0" * more
            return body + str((luhn(body) + int(value[-1]) - luhn(value[:-1])) % 10)
        if kind == "iban":
            body = self._shaped(tweak, value[4:]) + "0" * more
            return value[:2] + iban_check(value[:2], body) + body
        if kind == "phone":
            return self._shaped(tweak, value, keep=2 if value.startswith("+") else 0) + "0" * more
        return self._shaped(tweak, value) + "0" * more

    def _person(self, name: str, gender: str, attempt: int) -> str:
        """The surname's own surrogate, given names by the list; an attempt changes the first given name only."""
        tokens = name.split(" ")
        script, words = script_of(name), [i for i, token in enumerate(tokens) if _is_word(token)]
        out = []
        for i, token in enumerate(tokens):
            if i == words[-1]:
                out.append(self.surrogate("surname", token))
            elif i in words:
                out.append(self._given(token, script, gender, attempt if i == words[0] else 0))
            elif token in PARTICLES:
                out.append(token)
            else:
                out.append("".join(self._initial(c, script) if c.isalpha() else c for c in token))
        return " ".join(out)

    def _given(self, token: str, script: str, gender: str, attempt: int) -> str:
        """The attempt-th of the names of a list, then of its pairs, its triples and so on; all are different."""
        pool = GIVEN[script, gender]
        first, size, names = self._prf("given", script, gender, token), len(pool), 1
        while attempt >= size**names:
            attempt -= size**names
            names += 1
        out = []
        for _ in range(names):
            attempt, digit = divmod(attempt, size)
            out.append(pool[(first + digit) % size])
        return "-".join(out)

    def _initial(self, letter: str, script: str) -> str:
        alphabet = (VOWELS[script] + CONSONANTS[script]).upper()
        known = letter if letter in alphabet else alphabet[ord(letter) % len(alphabet)]
        return self.permute(f"initial|{script}", [alphabet], [known])

    def _surname(self, name: str, script: str, attempt: int) -> str:
        """Letters for letters of the same case; apostrophes stay, combining marks go."""
        vowels, consonants = VOWELS[script], CONSONANTS[script]
        letters = [c.lower()[0] for c in name if c.isalpha()]
        base = [c if c in vowels or c in consonants else (vowels if ord(c) % 2 else consonants)[ord(c) % 5] for c in letters]
        new = self.permute(f"surname|{script}|{attempt}|{''.join('v' if c in vowels else 'c' for c in base)}", [vowels if c in vowels else consonants for c in base], base)
        fresh = iter(new)
        return "".join((next(fresh).upper() if c.isupper() or c.istitle() else next(fresh)) if c.isalpha() else c for c in name if c.isalpha() or c in "'’")

    def shown(self, kind: str, value: str, original: str) -> str:
        """The surrogate in the format of one occurrence."""
        memo = self.memo.get((kind, value))
        if memo is None:
            if len(self.memo) > 50_000:
                self.memo.clear()
            memo = self.memo[kind, value] = self.surrogate(kind, value)
        if kind == "email" and original.isupper():
            return memo.upper()
        if kind == "person" and original != value[2:]:  # a part of the name
            tokens, part = value[2:].split(" "), original.split(" ")
            at = next(i for i in range(len(tokens)) if tokens[i : i + len(part)] == part)
            return " ".join(memo.split(" ")[at : at + len(part)])
        if kind in ("card", "iban", "phone") and memo != original:
            fill = iter(memo.removeprefix("+"))
            return "".join([next(fill) if c.isalnum() else c for c in original] + list(fill))
        return memo

    def replace(self, text: str) -> tuple[str, int]:
        found = detect(text)
        if not found:
            return text, 0
        out, at = [], 0
        for a, b, kind, value in found:
            out += [text[at:a], self.shown(kind, value, text[a:b])]
            at = b
        return "".join([*out, text[at:]]), len(found)


_OCTETS = "".join(map(chr, range(256)))
_HEX = {c: alphabet for alphabet in ("0123456789", "abcdef", "ABCDEF") for c in alphabet}


def script_of(name: str) -> str:
    return "cyrillic" if re.search("[А-яЁё]", name) else "latin"


@functools.lru_cache(65536)
def alphabet_of(c: str) -> str | None:
    """The symbols that may stand for a symbol: ten digits, 26 letters, or the letters of the same kind in its stretch of 64 code points; none for other signs."""
    if c.isascii():
        return "0123456789" if c.isdigit() else "abcdefghijklmnopqrstuvwxyz" if c.islower() else "ABCDEFGHIJKLMNOPQRSTUVWXYZ" if c.isupper() else None
    kind = unicodedata.category(c)
    if kind[0] not in "LN":
        return None
    first = ord(c) & ~63
    return "".join(x for x in map(chr, range(first, first + 64)) if unicodedata.category(x) == kind)
_SUSPECT = np.zeros(256, dtype=bool)
_SUSPECT[[*range(48, 58), 64, 61, 58]] = True  # digits, @ and the signs before a quoted secret
_TITLED = re.compile("|".join(map(re.escape, _TITLE_GENDER)))


def _suspects(texts: pa.Array) -> np.ndarray:
    """Rows that can hold an entity at all: an entity has a digit, an @, an assignment sign or a title."""
    out = np.zeros(len(texts), dtype=bool)
    for at, to, buf, offsets in slices(texts):
        sums = np.concatenate([[0], np.cumsum(_SUSPECT[buf])])
        out[at:to] = sums[offsets[1:]] > sums[offsets[:-1]]
    for i in np.flatnonzero(~out):
        t = texts[int(i)].as_py()
        out[i] = t is not None and _TITLED.search(t) is not None
    return out


def entities(df: DataFrame, text_col: str, id_col: str | None = None) -> DataFrame:
    """(kind, value), and the row's id if asked for, of all detected entities and their parts; once for each text."""
    keys = [F.col(id_col).cast("long").alias("id")] if id_col else []
    rows = df.select(F.col(text_col).alias("text"), *keys)

    def run(batches):
        for batch in batches:
            texts, out = batch.column(0), []
            ids = batch.column(1).to_pylist() if keys_n else [None] * batch.num_rows
            for i in np.flatnonzero(_suspects(texts)):
                here = {(k, v) for _, _, k, v in detect(texts[int(i)].as_py())}
                out += [(k, v, ids[i]) for k, v in here.union(*(parts_of(k, v) for k, v in here))]
            if out:
                k, v, i = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(v), *([pa.array(i, pa.int64())] if keys_n else [])], ["kind", "value", *(["id"] if keys_n else [])])

    keys_n = len(keys)
    return rows.mapInArrow(run, "kind string, value string" + (", id long" if keys else ""))


def resolved_attempts(distinct: DataFrame, key: bytes) -> DataFrame:
    """(kind, value, attempt, gender) of the entities, persons by name, whose first surrogate met another one's or a real entity, and of names with titles of several genders.

    Surnames and hosts come first: a surname's surrogate is never a real surname, so a person's is no real person, and only persons of one surname can still meet.
    """
    name = F.when(F.col("kind") == "person", F.substring("value", 3, 1 << 30)).otherwise(F.col("value"))
    told = F.when(F.col("kind") == "person", F.substring("value", 1, 1))
    state = distinct.groupBy("kind", name.alias("value")).agg(F.array_sort(F.collect_set(told)).alias("told"))
    one = F.when(F.array_contains("told", "m") & ~F.array_contains("told", "f"), "m").when(F.array_contains("told", "f") & ~F.array_contains("told", "m"), "f").when(F.size("told") > 0, "n")
    state = written(state.select("kind", "value", one.alias("gender"), (F.size("told") > 1).alias("several"), F.lit(0).alias("attempt")), "entities")
    parts = settled(state.where(F.col("kind").isin("surname", "host")), key, {})
    found = {(r["kind"], r["value"]): (r["attempt"], None) for r in parts.where("attempt > 0").limit(EXCEPTIONS + 1).collect()}
    if len(found) <= EXCEPTIONS:
        whole = settled(state.where(~F.col("kind").isin("surname", "host")), key, found)
    else:
        whole = settled(state.where(~F.col("kind").isin("surname", "host")), key, parts.where("attempt > 0"))
    return parts.unionByName(whole).where("attempt > 0 or several").select("kind", "value", "attempt", "gender")


def settled(state: DataFrame, key: bytes, of_parts) -> DataFrame:
    """(kind, value, gender, several, attempt) without collisions. `of_parts`: attempts of surnames and hosts, as a dictionary or, where they are many, a table to join by part."""
    held = state.sparkSession.sparkContext.broadcast(of_parts if isinstance(of_parts, dict) else {})
    extra = F.lit(None).cast("int")
    if not isinstance(of_parts, dict):
        part = F.when(F.col("kind") == "person", F.col("part")).otherwise(F.regexp_extract("value", r"@(.*)\.[^.]*$", 1))
        surname = F.element_at(F.filter(F.split("value", " "), lambda t: ~t.isin(list(PARTICLES)) & ~t.contains(".") & (F.length(t) > 1)), -1)
        keyed = state.withColumn("part", surname).withColumn("part", part).withColumn("part_kind", F.when(F.col("kind") == "person", "surname").when(F.col("kind") == "email", "host"))
        tried = of_parts.select(F.col("kind").alias("part_kind"), F.col("value").alias("part"), F.col("attempt").alias("of_part"))
        state, extra = keyed.join(tried, ["part_kind", "part"], "left").drop("part", "part_kind"), F.col("of_part")
    state = state.select("kind", "value", "gender", "several", "attempt", extra.alias("of_part"))

    def make(batches):
        maker = Surrogates(key, held.value)
        for batch in batches:
            out = []
            for k, v, g, n, p in zip(*(batch.column(c).to_pylist() for c in ("kind", "value", "gender", "attempt", "of_part")), strict=True):
                value = f"{g}:{v}" if k == "person" else v
                use = Surrogates(key, dict.fromkeys(parts_of(k, value), (p, None))) if p else maker
                out.append(use.surrogate(k, value, n))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.string())], names)

    names = [*state.columns, "made"]
    real = state.where("kind <> 'person'").select("kind", F.col("value").alias("made"), F.lit(True).alias("real"))
    while True:
        made = written(state.mapInArrow(make, "kind string, value string, gender string, several boolean, attempt int, of_part int, made string"), "surrogates")
        first = made.groupBy("kind", "made").agg(F.min("value").alias("first"), F.max("value").alias("last")).where("first < last").select("kind", "made", "first")
        clash = made.join(first, ["kind", "made"], "left").join(real, ["kind", "made"], "left")
        bad = F.coalesce(F.col("real"), F.lit(False)) | F.coalesce(F.col("value") != F.col("first"), F.lit(False))
        clash = written(clash.select("kind", "value", "gender", "several", "attempt", "of_part", bad.alias("bad")), "clashes")
        if clash.where("bad").isEmpty():
            return clash.drop("bad", "of_part")
        state = clash.select("kind", "value", "gender", "several", (F.col("attempt") + F.col("bad").cast("int")).alias("attempt"), "of_part")


def _free(name: str, taken: list[str]) -> str:
    k, out, known = 1, name, {c.lower() for c in taken}
    while out.lower() in known:
        k += 1
        out = f"{name}_{k}"
    return out


def replace_entities(df: DataFrame, id_col: str, text_col: str, key: bytes = DEFAULT_KEY, count_col: str | None = "n_entities") -> DataFrame:
    """df with surrogates in its text, and the number of entities of each row in a further column, named so that it meets no other."""
    spark = df.sparkSession
    count_col = count_col and _free(count_col, df.columns)
    bumped = written(resolved_attempts(entities(df, text_col).distinct(), key), "attempts")
    few = bumped.limit(EXCEPTIONS + 1).collect()
    rows, extra, row_key = df, _free("attempts", df.columns), _free("row_key", df.columns)
    if len(few) > EXCEPTIONS:
        key_of = F.coalesce(df[id_col].cast("long"), F.xxhash64(text_col))  # rows that share a key get each other's attempts too, which hold everywhere
        name = F.when(F.col("kind") == "person", F.substring("value", 3, 1 << 30)).otherwise(F.col("value"))
        named = entities(df.select(text_col, key_of.alias(row_key)), text_col, row_key).select("id", "kind", name.alias("value"))
        of_row = named.join(bumped, ["kind", "value"]).groupBy(F.col("id").alias(row_key)).agg(F.collect_set(F.struct("kind", "value", "attempt", "gender")).alias(extra))
        rows = df.join(of_row, key_of == of_row[row_key], "left").select(*(df[c] for c in df.columns), extra)
        few = []
    shared = spark.sparkContext.broadcast({(r["kind"], r["value"]): (r["attempt"], r["gender"]) for r in few})
    names, at = df.columns, df.columns.index(text_col)
    schema = df.select(*names, *([F.lit(0).alias(count_col)] if count_col else [])).schema
    out_names, own = schema.names, len(rows.columns) > len(df.columns)

    def run(batches):
        maker = Surrogates(key, shared.value)
        for batch in batches:
            texts = batch.column(at)
            changed, counts = texts.to_pylist(), [0] * batch.num_rows
            for i in np.flatnonzero(_suspects(texts)).tolist():
                use = maker
                if own and batch.column(len(names))[i].is_valid:
                    use = Surrogates(key, {(r["kind"], r["value"]): (r["attempt"], r["gender"]) for r in batch.column(len(names))[i].as_py()})
                changed[i], counts[i] = use.replace(changed[i])
            columns = [batch.column(i) for i in range(len(names))]
            columns[at] = pa.array(changed, pa.string())
            yield pa.RecordBatch.from_arrays([*columns, *([pa.array(counts, pa.int32())] if count_col else [])], out_names)

    return rows.mapInArrow(run, schema)


def op3_keyed_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return replace_entities(docs, "doc_id", "text")
