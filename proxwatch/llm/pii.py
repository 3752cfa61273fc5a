"""Surrogates for personal data and secrets: keyed, type-consistent, distinct and coreferent.

An entity's surrogate is a function of the key, its kind and its canonical form, so every mention of
one entity gets one surrogate in any document. Numbers, addresses and secrets go through a keyed permutation of
exactly their format (digits stay digits, cases, scripts and separators stay): different entities cannot
collide, and none maps to itself. Persons are replaced name by name: a given name by one of its gender and script with a
permuted name after a hyphen, a family name by a permutation within vowels and consonants. So a title or a short
form ("Mr. Smith" after "John Smith") changes nothing about the names. A corpus-wide check still looks for two
entities with one surrogate and re-keys until there are none.
"""

from __future__ import annotations

import bisect
import hashlib
import hmac
import re
import unicodedata
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


#: Alphabets that a format keeps.
ALPHABETS = (
    "0123456789",
    "abcdefghijklmnopqrstuvwxyz",
    "ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "àáâãäåæçèéêëìíîïðñòóôõöøùúûüýþ",
    "ÀÁÂÃÄÅÆÇÈÉÊËÌÍÎÏÐÑÒÓÔÕÖØÙÚÛÜÝÞ",
    "αβγδεζηθικλμνξοπρστυφχψω",
    "ΑΒΓΔΕΖΗΘΙΚΛΜΝΞΟΠΡΣΤΥΦΧΨΩ",
    "абвгдежзийклмнопрстуфхцчшщъыьэюя",
    "АБВГДЕЖЗИЙКЛМНОПРСТУФХЦЧШЩЪЫЬЭЮЯ",
)
HEX = ("0123456789abcdef", "0123456789ABCDEF")
#: Titles by gender, and given names by script and gender.
TITLES = {"m": ("Mr", "Herr", "Señor", "Monsieur", "Господин", "Κύριος"), "f": ("Mrs", "Ms", "Frau", "Señora", "Madame", "Госпожа", "Κυρία"), "n": ("Dr", "Prof")}
GIVEN = {
    ("latin", "m"): ("James", "John", "Robert", "Michael", "William", "David", "Thomas", "Daniel", "Peter", "Paul", "Hans", "Pierre", "Carlos", "Miguel"),
    ("latin", "f"): ("Mary", "Patricia", "Jennifer", "Linda", "Elizabeth", "Susan", "Sarah", "Karen", "Anna", "Laura", "Greta", "Claire", "Carmen", "Lucia"),
    ("cyrillic", "m"): ("Иван", "Сергей", "Алексей", "Дмитрий", "Николай"),
    ("cyrillic", "f"): ("Анна", "Мария", "Елена", "Ольга", "Наталья"),
    ("greek", "m"): ("Γιώργος", "Νίκος", "Δημήτρης"),
    ("greek", "f"): ("Μαρία", "Ελένη", "Κατερίνα"),
}
#: Given names of either gender, for names that the lists lack.
NEUTRAL = {"latin": ("Alex", "Robin", "Sasha", "Charlie", "Morgan", "Taylor", "Jamie", "Noel"), "cyrillic": ("Саша", "Женя", "Валя", "Шура"), "greek": ("Αλέξις", "Ντένη", "Άρτεμις")}
#: Endings of family names that tell the gender and stay.
ENDINGS = ("ская", "ский", "ова", "ева", "ина", "ов", "ев", "ин")
VOWELS = "aeiouyàáâãäåæèéêëìíîïòóôõöøùúûüýαεηιουωάέήίόύώаеёиоуыэюя"
BLOCK = 64  # characters that are permuted at once; longer texts go block by block, each keyed by all before it


def _letters(category: str) -> str:
    """The letters of a category in the alphabets that part cases by code (Latin, Greek, Cyrillic and their extensions), as a class."""
    return "".join(c for c in map(chr, range(0x41, 0x530)) if unicodedata.category(c) == category)


_WORD = rf"[{_letters('Lu')}][{_letters('Ll')}]+"
_CAP = rf"{_WORD}(?:-{_WORD})?"
_TITLE = "|".join(t for v in TITLES.values() for t in v)
_GIVEN = "|".join(n for v in GIVEN.values() for n in v)
#: (kind, pattern, a sign without which it cannot match); earlier kinds win where spans overlap.
PATTERNS = (
    ("secret", re.compile(r"(?i)(?:token|secret|api[_-]?key|passw(?:or)?d|pwd)\s*[=:]\s*[\"']?(?P<body>[^\s\"']{6,})"), re.compile("[=:]")),
    ("secret", re.compile(r"(?<![0-9A-Za-z])(?P<body>(?:AKIA[0-9A-Z]{16}|ghp_[0-9A-Za-z]{36}|(?=[a-f]*[0-9])(?:[0-9a-f]{32,}|[0-9A-F]{32,})))(?![0-9A-Za-z])"), re.compile(r"[0-9]")),
    ("email", re.compile(r"(?P<body>[\w.%+\-]+@[\w\-]+(?:\.[\w\-]+)*\.[A-Za-z]{2,})"), re.compile("@")),
    ("iban", re.compile(r"(?<![0-9A-Za-z])(?P<body>[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?)(?![0-9A-Za-z])"), re.compile("[A-Z]{2}[0-9]{2}")),
    ("ip", re.compile(r"(?<![0-9.])(?P<body>(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9]))(?![0-9]|\.[0-9])"), re.compile(r"[0-9]\.[0-9]")),
    ("ssn", re.compile(r"(?<![0-9\-])(?P<body>[0-9]{3}-[0-9]{2}-[0-9]{4})(?![0-9\-])"), re.compile("[0-9]-[0-9]")),
    ("card", re.compile(r"(?<![0-9])(?P<body>(?:[0-9][ \-]?){12,18}[0-9])(?![0-9])"), re.compile("[0-9]")),
    ("phone", re.compile(r"(?<![0-9A-Za-z])(?P<body>(?:\+[0-9]{1,3}[ .\-]?)?\(?[0-9]{3}\)?[ .\-][0-9]{3}[ .\-][0-9]{4})(?![0-9])"), re.compile("[0-9]{4}")),
    ("phone", re.compile(r"(?<![0-9A-Za-z])(?P<body>\+[0-9]{1,3}(?:[ .\-]?\(?[0-9]{2,5}\)?){2,5})(?![0-9])"), re.compile(r"\+[0-9]")),
    ("person", re.compile(rf"(?<!\w)(?:(?P<title>{_TITLE})\.? (?P<body>{_CAP}(?: {_CAP}){{0,2}})|(?P<full>(?:{_GIVEN})(?:-{_WORD})?(?: {_CAP}){{1,2}}))(?!\w)"), re.compile(rf"(?:{_TITLE})\.? |(?:{_GIVEN})[ \-]")),
)


def find(text: str) -> list[tuple[int, int, str, str, str]]:
    """(start, end, kind, mention, gender) of the text's entities, in order, without overlaps. A mention holds a letter or a digit."""
    taken: list[tuple[int, int, str, str, str]] = []
    for kind, pattern, sign in PATTERNS:
        if not sign.search(text):
            continue
        found = []
        for m in pattern.finditer(text):
            group = "full" if kind == "person" and m["full"] else "body"
            a, b = m.span(group)
            if any(map(str.isalnum, m[group])):
                found.append((a, b, kind, m[group], _gender(m) if kind == "person" else ""))
        if found:  # both runs are in order: one merge finds what overlaps an earlier kind
            starts = [x[0] for x in taken]
            free = []
            for x in found:
                i = bisect.bisect_left(starts, x[1])
                if not i or taken[i - 1][1] <= x[0]:
                    free.append(x)
            taken = sorted(taken + free)
    return taken


def _gender(m: re.Match) -> str:
    if m["title"]:
        found = next(g for g, titles in TITLES.items() if m["title"] in titles)
        if found != "n":
            return found
    first = (m["full"] or m["body"]).split()[0].split("-")[0]
    return next((g for (_, g), names in GIVEN.items() if first in names), "n")


def canonical(kind: str, mention: str) -> str:
    """The form that mentions of one entity share."""
    if kind == "email":
        return mention.lower()
    if kind in ("card", "ssn"):
        return re.sub("[^0-9]", "", mention)
    if kind == "phone":
        digits = re.sub("[^0-9]", "", mention)
        return digits[-10:] if len(digits) >= 10 else digits
    if kind == "iban":
        return mention.replace(" ", "")
    return " ".join(mention.split())


def _round(key: bytes, n: int, x: int, bits: int) -> int:
    size = (bits + 7) // 8
    own = x.to_bytes(size, "big")
    out = b"".join(hmac.digest(key, bytes((n, block)) + own, "sha256") for block in range(-(-size // 32)))
    return int.from_bytes(out[:size], "big") & ((1 << bits) - 1)


def _feistel(key: bytes, x: int, half: int, back: bool) -> int:
    left, right = x >> half, x & ((1 << half) - 1)
    for n in range(7, -1, -1) if back else range(8):
        if back:
            left, right = right ^ _round(key, n, left, half), left
        else:
            left, right = right, left ^ _round(key, n, right, half)
    return left << half | right


def permute(key: bytes, x: int, size: int) -> int:
    """A keyed permutation of 0..size-1 without fixed points (size > 1): one step along a keyed cycle.

    With a keyed pseudo-random P (a Feistel network walked until it falls in range), x goes to P^-1(P(x) + 1).
    """
    if size < 2:
        return x
    half = max(1, ((size - 1).bit_length() + 1) // 2)

    def walk(v: int, back: bool) -> int:
        v = _feistel(key, v, half, back)
        while v >= size:
            v = _feistel(key, v, half, back)
        return v

    return walk((walk(x, False) + 1) % size, True)


_alphabets: dict[str, str] = {c: a for a in ALPHABETS for c in a}


def alphabet(c: str) -> str:
    """The characters that may stand for c: its fixed alphabet, or those of its category near it in the code; c alone where it is no letter or digit."""
    if c not in _alphabets:
        own, kin = unicodedata.category(c), c
        for bits in (7, 11) if c.isalnum() else ():
            first = ord(c) >> bits << bits
            kin = "".join(x for x in map(chr, range(first, first + (1 << bits))) if unicodedata.category(x) == own and x.isalnum() and x not in _fixed)
            if len(kin) > 1:
                break
        _alphabets[c] = kin if len(kin) > 1 else c
    return _alphabets[c]


_fixed = frozenset("".join(ALPHABETS))


def permute_text(key: bytes, text: str, of=alphabet) -> str:
    """The text permuted within its format: each character keeps its alphabet, others stay.

    The blocks of a long text are permuted one after the other, each under a key that all blocks before it enter: still one
    to one, in time that grows with the text's length.
    """
    out, before = [], hashlib.sha256()
    for at in range(0, len(text), BLOCK):
        part = text[at : at + BLOCK]
        sets = [of(c) for c in part]
        x, size = 0, 1
        for c, a in zip(part, sets):
            if len(a) > 1:
                x, size = x * len(a) + a.index(c), size * len(a)
        shape = "".join(a[0] if len(a) > 1 else c for c, a in zip(part, sets))
        marks = bytes(len(a) > 1 for a in sets)
        y = permute(hmac.digest(key, before.digest() + marks + shape.encode("utf-8", "surrogatepass"), "sha256"), x, size)
        new = []
        for c, a in zip(reversed(part), reversed(sets)):
            if len(a) > 1:
                y, d = divmod(y, len(a))
                c = a[d]
            new.append(c)
        out += reversed(new)
        before.update(part.encode("utf-8", "surrogatepass"))
    return "".join(out)


def sounds(c: str) -> str:
    """The vowels, or the other letters, of a letter's alphabet."""
    a, vowel = alphabet(c), c.lower() in VOWELS
    return "".join(x for x in a if (x.lower() in VOWELS) == vowel)


def iban_check(country: str, rest: str) -> int:
    """The check digits that make the number valid."""
    return 98 - int("".join(str(int(c, 36)) for c in rest + country) + "00") % 97


def luhn(digits: str) -> int:
    """The check digit that completes the digits."""
    total = sum(sum(divmod(int(d) * (2 - i % 2), 10)) for i, d in enumerate(reversed(digits)))
    return -total % 10


def _refill(form: str, chars: str) -> str:
    """form with its last len(chars) digits or letters replaced in order."""
    spots = [i for i, c in enumerate(form) if c.isalnum()][-len(chars) :] if chars else []
    out = list(form)
    for i, c in zip(spots, chars):
        out[i] = c
    return "".join(out)


def _script(name: str) -> str:
    return "cyrillic" if re.search("[А-яЁё]", name) else "greek" if re.search("[Α-ωάέήίόύώ]", name) else "latin"


_SIDE = {n: at for at, names in GIVEN.items() for n in names}


class Surrogates:
    """Surrogates under one key; rounds: re-keyings per kind that the collision check asked for."""

    def __init__(self, key: bytes, rounds: dict[str, int] | None = None):
        self.key, self.rounds, self.known = key, rounds or {}, {}

    def _own(self, kind: str) -> bytes:
        return hmac.digest(self.key, f"{kind}/{self.rounds.get(kind, 0)}".encode(), "sha256")

    def form(self, kind: str, entity: str) -> str:
        """The surrogate of a canonical form."""
        at = (kind, entity)
        if at not in self.known:
            if len(self.known) > 100_000:
                self.known.clear()
            new = self._make(kind, entity)
            if len(entity) > 1000:
                return new
            self.known[at] = new
        return self.known[at]

    def _make(self, kind: str, entity: str) -> str:
        key = self._own(kind)
        if kind == "secret" and (digits := next((a for a in HEX if all(c in a for c in entity)), None)):
            return permute_text(key, entity, lambda c: digits)
        if kind == "card":
            body = permute_text(key, entity[:-1])
            return body + str((luhn(body) + int(entity[-1]) - luhn(entity[:-1])) % 10)  # a valid number stays valid, an invalid one invalid
        if kind == "ip":
            x = int.from_bytes(bytes(map(int, entity.split("."))), "big")
            usual = lambda v: 1 <= v >> 24 <= 223
            y = permute(key, x, 1 << 32)
            while usual(y) != usual(x) or y == x:
                y = permute(key, y, 1 << 32)
            return ".".join(map(str, y.to_bytes(4, "big")))
        if kind == "email":
            head, _, top = entity.rpartition(".")
            return permute_text(key + top.encode(), head) + "." + top
        if kind == "iban":
            rest = permute_text(key + entity[:2].encode(), entity[4:])
            off = int(entity[2:4]) - iban_check(entity[:2], entity[4:])  # a valid number stays valid
            return f"{entity[:2]}{(iban_check(entity[:2], rest) + off) % 100:02d}{rest}"
        if kind == "person":
            return self._person(key, entity)
        return permute_text(key, entity)

    def _person(self, key: bytes, entity: str) -> str:
        """Name by name: the last is the family's, unless it stands alone and is a known given name."""
        names = entity.split()
        last = len(names) - 1
        return " ".join(self._given(key, n) if i < last or (not last and n.split("-")[0] in _SIDE) else self._family(key, n) for i, n in enumerate(names))

    def _given(self, key: bytes, name: str) -> str:
        script = _script(name)
        choice = GIVEN[_SIDE[name.split("-")[0]]] if name.split("-")[0] in _SIDE else NEUTRAL[script]
        at = hmac.digest(key, b"given/" + name.encode(), "sha256")[0] % len(choice)
        new = choice[at] if choice[at] != name else choice[(at + 1) % len(choice)]
        return f"{new}-{permute_text(key + b'given', name, sounds)}"

    def _family(self, key: bytes, name: str) -> str:
        end = next((e for e in ENDINGS if name.endswith(e) and len(name) > len(e) + 1), "")
        stem = name[: len(name) - len(end)]
        return permute_text(key + b"family" + end.encode(), stem, sounds) + end

    def mention(self, kind: str, mention: str) -> str:
        """The surrogate in the mention's own format."""
        new = self.form(kind, canonical(kind, mention))
        if kind == "email" and len(new) == len(mention):
            return "".join(n.upper() if o.isupper() and len(n.upper()) == 1 else n for o, n in zip(mention, new))
        if kind in ("phone", "card", "ssn", "iban"):
            return _refill(mention, new)
        return new

    def rewrite(self, text: str) -> tuple[str, list[tuple[int, int, str, str, str]]]:
        spans = find(text)
        out, at = [], 0
        for a, b, kind, mention, _ in spans:
            out += [text[at:a], self.mention(kind, mention)]
            at = b
        return "".join([*out, text[at:]]), spans


def entities(docs: DataFrame, key: bytes, rounds: dict[str, int] | None = None) -> DataFrame:
    """Distinct entities of the drawn kinds as keyed digests: kind, entity (digest), surrogate (digest). No original leaves the executors."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Surrogates(key, rounds)
        digest = lambda s: hashlib.blake2b(s.encode("utf-8", "surrogatepass"), key=key[:64], digest_size=16).hexdigest()
        kind, pattern, sign = PATTERNS[-1]
        for batch in batches:
            rows = set()
            for text in batch.column("text").to_pylist():
                if text and sign.search(text):
                    for _, _, k, mention, _ in find(text):
                        if k == kind:
                            e = canonical(k, mention)
                            rows.add((k, digest(e), digest(own.form(k, e))))
            cols = list(zip(*rows)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.string()) for c in cols], ["kind", "entity", "surrogate"])

    return docs.select("text").mapInArrow(work, "kind string, entity string, surrogate string").distinct()


def settle_rounds(docs: DataFrame, key: bytes, most: int = 16) -> dict[str, int]:
    """Re-keyings per kind until no two entities share a surrogate: one row a kind comes back, never an entity."""
    rounds: dict[str, int] = {}
    for _ in range(most):
        clash = entities(docs, key, rounds).groupBy("kind", "surrogate").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("kind").distinct().collect()
        if not clash:
            return rounds
        for r in clash:
            rounds[r["kind"]] = rounds.get(r["kind"], 0) + 1
    raise RuntimeError("surrogates still collide: widen the name space")


def replace(docs: DataFrame, key: bytes, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text with surrogates, n_entities and kinds (name -> mentions) of every document.

    Who holds the key can undo the permutations: it comes from the caller and is stored nowhere. Null texts stay null with no
    entities; empty ones stay empty; entities and texts of any length are replaced whole; repeated rows are rewritten
    alike; an empty table gives an empty result; other columns are not read, whatever their names.
    """
    docs = docs.select(F.col(f"`{id_col}`").alias("doc_id"), F.col(f"`{text_col}`").alias("text"))
    rounds = settle_rounds(docs, key)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Surrogates(key, rounds)
        for batch in batches:
            texts, counts, kinds = [], [], []
            for text in batch.column("text").to_pylist():
                new, spans = own.rewrite(text) if text else (text, [])
                texts.append(new)
                counts.append(len(spans))
                by: dict[str, int] = {}
                for _, _, k, _, _ in spans:
                    by[k] = by.get(k, 0) + 1
                kinds.append(sorted(by.items()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string()), pa.array(counts, pa.int64()), pa.array(kinds, pa.map_(pa.string(), pa.int32()))], ["doc_id", "text", "n_entities", "kinds"])

    return docs.mapInArrow(work, f"doc_id {kind}, text string, n_entities long, kinds map<string,int>")
