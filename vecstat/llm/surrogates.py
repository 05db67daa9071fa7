"""Personal data replaced by surrogates of the same type, script and format.

Entities are found by patterns with checks (octets, check digits, titles before names); a name that a title
shows is found again in the same document without one, whole or by one of its parts. A surrogate is a keyed
permutation of the entity inside its own format: digits stay digits, letters stay letters of their script
and case, punctuation stays, the check digit of a card or account number is made right where it was,
addresses stay in their network class, dates stay dates. A name is permuted part by part among the names of
its script that can be said, so a family name has one surrogate wherever it stands; a given name keeps its
gender, which its own form tells, and a family name an ending that tells one. So a surrogate depends on the
entity alone: equal entities get equal surrogates (coreference inside a document and across all of them),
and different entities of a format different ones. That is checked over the whole corpus before anything is
replaced; an entity whose surrogate is another's is tried again with a salt.

The key comes from the setting spark.vecstat.surrogateKey or the environment's VECSTAT_SURROGATE_KEY. Without
either it is a digest of the documents themselves, which no one can form who lacks them.

Plan: a narrow pass whose distinct (kind, entity, surrogate) are aggregated, again after each retry, and a
narrow pass that replaces.
"""

from __future__ import annotations

import datetime
import hashlib
import ipaddress
import os
import re
import sys
import unicodedata
from bisect import bisect
from collections.abc import Callable
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import arrow_pass

KEY_SETTING, KEY_VARIABLE = "spark.vecstat.surrogateKey", "VECSTAT_SURROGATE_KEY"

# Titles before names; letters, and the consonants and vowels of surrogates, by script; marks
# of gender at the end of given names; endings of family names that tell a gender; given names whose gender
# is not that of their ending; words of postal addresses.
TITLES = [
    "Mrs", "Ms", "Miss", "Madam", "Frau", "Mme", "Madame", "Mlle", "Señora", "Sra", "Doña", "Госпожа", "Κυρία",
    "Mr", "Sir", "Mister", "Herr", "M", "Monsieur", "Señor", "Sr", "Don", "Господин", "Κύριος", "Dr", "Prof", "Mx",
]
MARKS = "\u0300\u0301\u0302\u0303\u0304\u0306\u0307\u0308\u030a\u030b\u030c\u0327\u0328"
LETTERS = {"LATIN": "abcdefghijklmnopqrstuvwxyzßæœøłđðþı" + MARKS, "CYRILLIC": "абвгдежзийклмнопрстуфхцчшщъыьэюяіґєђљњћџј" + MARKS, "GREEK": "αβγδεζηθικλμνξοπρσςτυφχψω" + MARKS}
CONSONANTS = {"LATIN": "bcdfghjklmnprstvz", "CYRILLIC": "бвгджзклмнпрстфхцчш", "GREEK": "βγδζθκλμνξπρτφχψ"}
VOWELS = {"LATIN": "aeiou", "CYRILLIC": "аеиоу", "GREEK": "αεηιουω"}
GENDER_MARK = {"LATIN": ("nna", "n"), "CYRILLIC": ("нна", "н"), "GREEK": ("ννα", "ς")}
FEMININE_ENDINGS = {"LATIN": ("a", "á", "ah"), "CYRILLIC": ("а", "я"), "GREEK": ("α", "ά", "η", "ή", "ω", "ώ")}
FAMILY_ENDINGS = {"LATIN": ("skaya", "ová", "ova", "eva", "ská", "ska"), "CYRILLIC": ("ская", "ова", "ева", "ина"), "GREEK": ("οπούλου", "ίδου", "άκη")}
FEMININE = set("alice ann anne agnes astrid beatrice birgit carmen caroline charlotte chloe claire denise doris edith elisabeth elizabeth ellen emily esther eve florence grace helen helene heidi hilde ines ingrid irene iris isabel jane janet jennifer joan judith julie karin katherine kate lucy madeleine margaret marie marion mary megan michelle nicole rachel raquel ruth sarah sharon sophie susan sylvie zoe любовь".split())
MASCULINE = set("andrea elia joshua luca mattia nicola noah jonah elijah nikita sasha ilya kostya misha vanya никита илья миша ваня саша костя".split())
STREETS = "Street|St|Avenue|Ave|Road|Rd|Lane|Drive|Boulevard|Blvd|Court|Square"
STRASSEN = "straße|strasse|gasse|allee|platz"
BORN = r"(?:born(?: on)?|DOB|date of birth|geboren(?: am)?|née? le|nacid[oa] el)"

_TITLE = "|".join(sorted((t if t != "M" else r"M(?=\.)" for t in TITLES), key=len, reverse=True))
#: Combining marks (accents, vowel signs), which \w leaves out, as a part of a character class.
_MARKS = "".join(c for c in map(chr, range(0x300, 0x20000)) if unicodedata.category(c)[0] == "M")
PATTERNS: list[tuple[str, re.Pattern, Callable[[str], bool]]] = [
    ("email", re.compile(rf"(?<![\w{_MARKS}.+%-])[\w{_MARKS}.+%-]{{1,64}}@(?:[A-Za-z0-9](?:[A-Za-z0-9-]{{0,61}}[A-Za-z0-9])?\.)+[A-Za-z]{{2,24}}\b"), lambda t: "@" in t),
    ("secret", re.compile(r"(?i)(?<![A-Za-z0-9])(?:(?:api[_-]?key|access[_-]?key|token|secret|passw(?:or)?d|pwd)[\"']?\s*[:=]\s*[\"']?)(?P<value>[A-Za-z0-9_\-./+]{8,}=*)"), lambda t: "=" in t or ":" in t),
    ("secret", re.compile(r"(?<![A-Za-z0-9])(?P<value>(?=[a-f]*[0-9])(?=[0-9]*[a-f])[0-9a-f]{32,128}|(?:AKIA|ASIA)[A-Z0-9]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,})(?![A-Za-z0-9])"), lambda t: True),
    ("iban", re.compile(r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"), lambda t: True),
    ("ip", re.compile(r"(?<![\w.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![\w]|\.[0-9])"), lambda t: "." in t),
    ("ip6", re.compile(r"(?<![\w:.])(?=[0-9A-Fa-f:]*:[0-9A-Fa-f]*:)[0-9A-Fa-f:]{6,39}(?![\w:])"), lambda t: ":" in t),
    ("date", re.compile(rf"(?i)(?<!\w){BORN}[:\s]\s*(?P<value>(?:19|20)[0-9]{{2}}-[0-9]{{2}}-[0-9]{{2}}|[0-9]{{1,2}}([./])[0-9]{{1,2}}\2(?:19|20)[0-9]{{2}})(?![\w-])"), lambda t: True),
    ("address", re.compile(rf"(?<![\w.,-])(?:[0-9]{{1,5}} (?:[^\W\d_a-z][^\W\d_]+ ){{1,3}}(?:{STREETS})|[^\W\d_a-z][^\W\d_]+(?:{STRASSEN}) [0-9]{{1,4}})(?!\w)"), lambda t: True),
    ("card", re.compile(r"(?<![\w.-])(?:[0-9]{13,19}|[0-9]{4}(?:[ -][0-9]{4}){2}[ -][0-9]{1,7})(?![\w-])"), lambda t: True),
    ("ssn", re.compile(r"(?<![\w-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\w-])"), lambda t: "-" in t),
    ("phone", re.compile(r"(?<![\w.])(?:\+[0-9]{1,3}[ .-]?(?:\([0-9]{1,5}\)[ .-]?)?[0-9]{1,5}(?:[ .-]?[0-9]{2,5}){1,4}|\([0-9]{2,5}\)[ .-]?[0-9]{3,4}[ .-]?[0-9]{3,5}|[0-9]{3}[.-][0-9]{3}[.-][0-9]{4})(?![\w]|[.-][0-9])"), lambda t: True),
]
NAME = re.compile(rf"(?<!\w)(?P<title>{_TITLE})(?P<dot>\.?[  ])(?P<value>[^\W\d_a-zà-ÿ][^\W\d_]+(?:[ -][^\W\d_a-zà-ÿ][^\W\d_]+){{0,2}})(?!\w)")
_HAS_TITLE = re.compile(rf"(?<!\w)(?:{_TITLE})\.?[  ]")
_DIGIT = re.compile(r"[0-9]")


@lru_cache(maxsize=100_000)
def _round(key: bytes, tweak: str, r: int, half: int) -> int:
    return int.from_bytes(hashlib.blake2b(f"{r}:{half}:{tweak}".encode(), key=key[:64], digest_size=16).digest(), "big")


def permute(value: int, size: int, key: bytes, tweak: str) -> int:
    """A keyed permutation of range(size): a Feistel network on the next even number of bits, walked until
    it is back in the range."""
    if size < 2:
        return value
    bits = max(1, ((size - 1).bit_length() + 1) // 2)
    mask = (1 << bits) - 1
    while True:
        left, right = value >> bits, value & mask
        for r in range(8):
            f = 0
            for part in range(0, bits, 128):  # wide halves take several digests
                f |= _round(key, f"{tweak}:{part}", r, right) << part
            left, right = right, left ^ (f & mask)
        value = (left << bits) | right
        if value < size:
            return value


def _case(c: str) -> str:
    kind = unicodedata.category(c)
    return kind if kind in ("Lu", "Ll", "Nd") else "mark" if kind[0] == "M" else "other"


@lru_cache(maxsize=1)
def _alphabets() -> dict[str, str]:
    """Every letter, digit and combining mark beyond ASCII with its alphabet: those of its block of 256 code points, case and
    script, or where they are fewer than ten, of its case among all such few. The alphabets are disjoint."""
    groups: dict[tuple, list[str]] = {}
    for c in map(chr, range(128, sys.maxunicode + 1)):
        if c.isalnum() or _case(c) == "mark":
            groups.setdefault((ord(c) >> 8, _case(c), unicodedata.name(c, "").split(" ")[0]), []).append(c)
    for key in [k for k, g in groups.items() if len(g) < 10]:
        groups.setdefault((None, key[1], ""), []).extend(groups.pop(key))
    return {c: a for g in groups.values() for a in ["".join(g)] for c in g}


def _alphabet(c: str) -> str | None:
    """The characters that may stand in for c: same kind, case and script."""
    if "0" <= c <= "9":
        return "0123456789"
    if "a" <= c <= "z":
        return "abcdefghijklmnopqrstuvwxyz"
    if "A" <= c <= "Z":
        return "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return _alphabets().get(c) if c > "\x7f" else None


def reshaped(text: str, key: bytes, kind: str, alphabet=_alphabet) -> str:
    """Letters and digits permuted within their classes; all else, and so the shape, stays."""
    value, size, shape = 0, 1, []
    for c in text:
        a = alphabet(c)
        shape.append(a)
        if a:
            value, size = value * len(a) + a.index(c), size * len(a)
    tweak = kind + ":" + "".join(c if a is None else a[0] for c, a in zip(text, shape, strict=True))
    value, out = permute(value, size, key, tweak), []
    for c, a in zip(reversed(text), reversed(shape), strict=True):
        if a:
            value, k = divmod(value, len(a))
            c = a[k]
        out.append(c)
    return "".join(reversed(out))


def luhn_digit(digits: str) -> str:
    total = sum(sum(divmod(int(d) * (2 if i % 2 == 0 else 1), 10)) for i, d in enumerate(reversed(digits)))
    return str(-total % 10)


def _card(text: str, key: bytes) -> str:
    digits = "".join(_DIGIT.findall(text))
    valid = digits[-1] == luhn_digit(digits[:-1])
    body = digits[0] + reshaped(digits[1:-1], key, f"card{digits[0]}{len(digits)}{valid}")
    last = luhn_digit(body)
    if not valid:  # the last digit is permuted too, among those that leave the number invalid
        wrong = [d for d in "0123456789" if d != last]
        last = wrong[[d for d in "0123456789" if d != luhn_digit(digits[:-1])].index(digits[-1])]
    new = iter(body + last)
    return _DIGIT.sub(lambda _: next(new), text)


def _iban(text: str, key: bytes) -> str:
    flat = text.replace(" ", "")
    number = lambda s: int("".join(str(int(c, 36)) for c in s))
    valid = number(flat[4:] + flat[:4]) % 97 == 1
    body = reshaped(flat[4:], key, f"iban{flat[:2]}{'' if valid else flat[2:4]}")
    check = f"{98 - number(body + flat[:2] + '00') % 97:02d}" if valid else flat[2:4]
    new = iter(flat[:2] + check + body)
    return "".join(c if c == " " else next(new) for c in text)


NETWORKS = [(10 << 24, 1 << 24), ((172 << 24) + (16 << 16), 1 << 20), ((192 << 24) + (168 << 16), 1 << 16), (127 << 24, 1 << 24)]


def _ip(text: str, key: bytes) -> str:
    n = int.from_bytes(bytes(map(int, text.split("."))), "big")
    inside = lambda x: next((i for i, (lo, size) in enumerate(NETWORKS) if lo <= x < lo + size), -1)
    own = inside(n)
    if own >= 0:
        lo, size = NETWORKS[own]
        n = lo + permute(n - lo, size, key, f"ip{own}")
    else:
        n = permute(n, 1 << 32, key, "ip")
        while inside(n) >= 0:
            n = permute(n, 1 << 32, key, "ip")
    return ".".join(map(str, n.to_bytes(4, "big")))


def _email(text: str, key: bytes) -> str:
    """The name and the domain's own labels are reshaped; the top-level domain stays."""
    name, _, domain = text.lower().rpartition("@")
    host, _, top = domain.rpartition(".")
    return f"{reshaped(name, key, 'local')}@{reshaped(host, key, 'host')}.{top}"


def _ip6(text: str, key: bytes) -> str:
    """The first 16 bits, which tell the kind of network, stay; the address is written in its short form."""
    n = int(ipaddress.IPv6Address(text))
    return str(ipaddress.IPv6Address((n >> 112 << 112) + permute(n % (1 << 112), 1 << 112, key, f"ip6{n >> 112}")))


_DAYS = (datetime.date(1900, 1, 1).toordinal(), datetime.date(2100, 1, 1).toordinal())


def _day(text: str) -> datetime.date | None:
    """The day of a date; with points or strokes the day comes first, unless only the month can."""
    y, m, d = (int(x) for x in (text.split("-") if "-" in text else reversed(re.split("[./]", text))))
    for month, day in ((m, d), (d, m)):
        try:
            return datetime.date(y, month, day)
        except ValueError:
            continue
    return None


def _date(text: str, key: bytes) -> str:
    lo, hi = _DAYS
    new = datetime.date.fromordinal(lo + permute(_day(text).toordinal() - lo, hi - lo, key, "date"))
    if "-" in text:
        return new.isoformat()
    sign = "." if "." in text else "/"
    return f"{new.day:02d}{sign}{new.month:02d}{sign}{new.year}"


def _address(text: str, key: bytes) -> str:
    """Numbers and names are permuted, what the words call a street stays."""

    def word(m: re.Match) -> str:
        w = m[0]
        if w.isdigit():
            return reshaped(w, key, "house")
        if m.start() and re.fullmatch(STREETS, w):
            return w
        kind = re.search(f"(?:{STRASSEN})$", w)
        return said(w[: kind.start()], key, "street") + kind[0] if kind else said(w, key, "street")

    return re.sub(r"\w+", word, text)


def script_of(word: str) -> str | None:
    script = unicodedata.name(word[0], "").split(" ")[0]
    return script if script in LETTERS else None


def spelt(letters: list[int], base: int, syllables: int, key: bytes, tweak: str) -> list[int] | None:
    """A word, as numbers under `base`, permuted to one of syllables: one to one over words of any length.
    Words whose number fits k syllables have k."""
    n, words, first = len(letters), 0, 0
    for i in range(1, n + 1):
        first, words = words, words + base**i
    k, room = 1, syllables
    while room < words:
        k, room = k + 1, room * syllables
    while words + base ** (n + 1) <= room:
        n, words = n + 1, words + base ** (n + 1)
    value = 0
    for x in letters:
        value = value * base + x
    value, out = permute(first + value, words, key, f"{tweak}:{k}"), []
    for _ in range(k):
        value, x = divmod(value, syllables)
        out.append(x)
    return out


@lru_cache(maxsize=100_000)
def said(word: str, key: bytes, role: str) -> str:
    """A word that can be said in the word's script and case, one to one; of other scripts, or with letters
    beyond the known ones, the word with its letters permuted."""
    script = script_of(word)
    letters = unicodedata.normalize("NFD", word.lower())
    if script is None or any(c not in LETTERS[script] for c in letters):
        return reshaped(word, key, role)
    consonants, vowels = CONSONANTS[script], VOWELS[script]
    new = spelt([LETTERS[script].index(c) for c in letters], len(LETTERS[script]), len(consonants) * len(vowels), key, f"{role}:{script}")
    out = "".join(consonants[x // len(vowels)] + vowels[x % len(vowels)] for x in new)
    return _cased(out, word)


def _cased(new: str, old: str) -> str:
    return new.upper() if len(old) > 1 and old.isupper() else new.capitalize()


def gender_of(given: str) -> int:
    """0 feminine, 1 masculine, by the given name's own form."""
    name, script = unicodedata.normalize("NFC", given.lower()), script_of(given)
    if name in FEMININE or name in MASCULINE:
        return int(name in MASCULINE)
    return int(not name.endswith(FEMININE_ENDINGS.get(script, ())))


def name_part(part: str, key: bytes, family: bool) -> str:
    script = script_of(part)
    if family:
        low = unicodedata.normalize("NFC", part.lower())
        ending = next((e for e in FAMILY_ENDINGS.get(script, ()) if low.endswith(e) and len(low) >= len(e) + 2), "")
        stem = low[: len(low) - len(ending)]
        new = said(stem.capitalize() if not part.isupper() else stem.upper(), key, "family")
        return new + (ending.upper() if part.isupper() else ending)
    mark = GENDER_MARK[script][gender_of(part)] if script else ""
    return said(part, key, "given") + (mark.upper() if len(part) > 1 and part.isupper() else mark)


def _name(text: str, key: bytes) -> str:
    """Given names, then the family name, as many parts as before."""
    parts = re.split(r"([ -])", text)
    return "".join(p if i % 2 else name_part(p, key, i == len(parts) - 1) for i, p in enumerate(parts))


def canonical(kind: str, text: str) -> str:
    """What makes two mentions one entity."""
    if kind == "email":
        return text.lower()
    if kind == "ip6":
        return str(ipaddress.IPv6Address(text))
    if kind == "date":
        return _day(text).isoformat()
    return "".join(text.split()) if kind == "iban" else unicodedata.normalize("NFC", " ".join(text.split()).lower()) if kind == "name" else text


def _valid(kind: str, text: str) -> bool:
    if kind == "ip6":
        try:
            return int(ipaddress.IPv6Address(text)) > 1
        except ValueError:
            return False
    return kind != "date" or _day(text) is not None


class People:
    """The names that titles show in a document, and where else they stand: whole, or by a part of at least
    three letters that the document does not also hold as a plain word. A part that belongs to one whole
    name stands for it."""

    def __init__(self, text: str, names: list[str]):
        self.whole = {canonical("name", n): n for n in sorted(names)}
        plain = set(re.findall(r"(?<!\w)[^\W\d_]+", text)) if names else set()
        self.owners: dict[str, set[str]] = {}
        self.family: dict[str, bool] = {}
        wanted = set(self.whole.values())
        for entity, name in self.whole.items():
            parts = re.split("[ -]", name)
            for i, p in enumerate(parts):
                last = i == len(parts) - 1
                if len(p) >= 3 and p.lower() not in plain:
                    low = canonical("name", p)
                    self.owners.setdefault(low, set()).add(entity)
                    self.family[low] = self.family.get(low, False) or last
                    wanted.add(p)
        some = "|".join(re.escape(w) for w in sorted(wanted, key=lambda w: (-len(w), w)))
        self.pattern = re.compile(rf"(?<!\w)(?:{some})(?!\w)") if wanted else None

    def entity(self, mention: str) -> str:
        """The whole name that a mention stands for, or the mention's own."""
        low = canonical("name", mention)
        owners = {e for e in self.owners.get(low, ()) if " " in e or "-" in e}
        return owners.pop() if len(owners) == 1 else low

    def surrogate(self, mention: str, key: bytes) -> str:
        low = canonical("name", mention)
        if len(re.split("[ -]", mention)) == 1:
            return name_part(mention, key, self.family.get(low, True))
        return _name(mention, key)


def entities(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the entities, without overlaps, earlier patterns first."""
    return found_in(text)[0]


def found_in(text: str) -> tuple[list[tuple[int, int, str]], People]:
    found: list[tuple[int, int, str]] = []
    titled: list[tuple[int, int]] = []
    if _DIGIT.search(text) or "@" in text or "=" in text or "::" in text:
        for kind, pattern, may in PATTERNS:
            if may(text):
                for m in pattern.finditer(text):
                    s, e = m.span("value") if "value" in pattern.groupindex else m.span()
                    if _valid(kind, text[s:e]):
                        found.append((s, e, kind))
    if _HAS_TITLE.search(text):
        titled = [m.span("value") for m in NAME.finditer(text)]
    people = People(text, [text[s:e] for s, e in titled])
    found += [(s, e, "name") for s, e in titled]
    if people.pattern is not None:
        found += [(*m.span(), "name") for m in people.pattern.finditer(text)]
    out: list[tuple[int, int, str]] = []
    rank = {k: i for i, k in enumerate(dict.fromkeys([k for k, _, _ in PATTERNS] + ["name"]))}
    taken: list[tuple[int, int]] = []
    for f in sorted(found, key=lambda f: (rank[f[2]], f[0], -f[1])):
        k = bisect(taken, f[:2])
        if (k == 0 or taken[k - 1][1] <= f[0]) and (k == len(taken) or taken[k][0] >= f[1]):
            out.append(f)
            taken.insert(k, f[:2])
    return sorted(out), people


def surrogate(kind: str, text: str, key: bytes) -> str:
    if kind == "card":
        return _card(text, key)
    if kind == "iban":
        return _iban(text, key)
    if kind == "ip":
        return _ip(text, key)
    if kind == "ip6":
        return _ip6(text, key)
    if kind == "date":
        return _date(text, key)
    if kind == "address":
        return _address(text, key)
    if kind == "email":
        return _email(text, key)
    if kind == "name":
        return _name(text, key)
    if kind == "phone" and text.startswith("+"):
        country = re.match(r"\+[0-9]{1,3}", text)[0] if re.match(r"\+[0-9]{1,3}(?![0-9])", text) else text[:2]
        return country + reshaped(text[len(country) :], key, "phone" + country)
    if kind == "secret" and re.fullmatch(r"[0-9a-f]+", text):
        return reshaped(text, key, "hex", lambda c: "0123456789abcdef")
    return reshaped(text, key, kind)


def entity_key(kind: str, entity: str, key: bytes) -> str:
    """A keyed digest that stands for the entity."""
    return hashlib.blake2b(f"{kind}:{entity}".encode(), key=key[:64], digest_size=16).hexdigest()


def _salted(key: bytes, salt: int) -> bytes:
    return hashlib.blake2b(f"retry {salt}".encode(), key=key[:64]).digest() if salt else key


def replaced(text: str, key: bytes, salts: dict[str, int] | None = None) -> tuple[str, list[tuple[str, str, str]]]:
    """The text with surrogates, and (kind, entity, surrogate) of every mention; a part of a name counts as
    its whole. Entities whose keys are in `salts` get that retry's surrogate."""
    pieces, log, at = [], [], 0
    found, people = found_in(text)
    for s, e, kind in found:
        mention = text[s:e]
        entity = people.entity(mention) if kind == "name" else canonical(kind, mention)
        own = _salted(key, salts.get(entity_key(kind, entity, key), 0)) if salts else key
        if kind == "name":
            new, whole = people.surrogate(mention, own), people.surrogate(people.whole.get(entity, mention), own)
        else:
            new = whole = surrogate(kind, mention, own)
        pieces += [text[at:s], new]
        log.append((kind, entity, whole))
        at = e
    return ("".join([*pieces, text[at:]]) if log else text), log


MENTION = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("entity_key", T.StringType()), T.StructField("surrogate", T.StringType())]))


def _replacing(docs: DataFrame, key: bytes, salts: dict[str, int]) -> DataFrame:
    frame, shared = docs.drop("mentions"), docs.sparkSession.sparkContext.broadcast(salts)
    at = frame.columns.index("text")
    schema = T.StructType([*frame.schema.fields, T.StructField("mentions", MENTION)])
    names = schema.fieldNames()
    kind = pa.list_(pa.struct([("kind", pa.string()), ("entity_key", pa.string()), ("surrogate", pa.string())]))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        done = [(None, []) if t is None else replaced(t, key, shared.value) for t in batch.column(at).to_pylist()]
        columns = list(batch.columns)
        columns[at] = pa.array([t for t, _ in done], columns[at].type)
        mentions = pa.array([[{"kind": k, "entity_key": entity_key(k, e, key), "surrogate": s} for k, e, s in log] for _, log in done], kind)
        return pa.RecordBatch.from_arrays([*columns, mentions], names)

    return arrow_pass(frame, run, schema)


def _seen(replaced_docs: DataFrame) -> DataFrame:
    """The corpus's distinct (kind, surrogate, entity_key). Surrogates that differ by case, or account
    numbers by spaces, are the same."""
    m = replaced_docs.select(F.explode("mentions").alias("m"))
    same = F.when(F.col("m.kind") == "iban", F.regexp_replace("m.surrogate", r"\s", "")).otherwise(F.col("m.surrogate"))
    return m.select("m.kind", F.lower(same).alias("surrogate"), "m.entity_key").distinct()


def collisions(replaced_docs: DataFrame) -> DataFrame:
    """(kind, surrogate, entities): surrogates that stand for several entities. Empty after with_surrogates()."""
    return _seen(replaced_docs).groupBy("kind", "surrogate").agg(F.count(F.lit(1)).alias("entities")).where("entities > 1")


def split_entities(replaced_docs: DataFrame) -> DataFrame:
    """(kind, entity_key, surrogates): entities with several surrogates. Empty, as surrogates depend on
    entities alone."""
    return _seen(replaced_docs).groupBy("kind", "entity_key").agg(F.count(F.lit(1)).alias("surrogates")).where("surrogates > 1")


def retries(docs: DataFrame, key: bytes) -> dict[str, int]:
    """The number of the retry, by entity key, of the entities whose surrogates are also others', until none
    is. Permutations are one to one, so there are next to none; only those reach the driver."""
    salts: dict[str, int] = {}
    while again := to_try_again(_replacing(docs.select("text"), key, salts)):
        for k in again:
            salts[k] = salts.get(k, 0) + 1
    return salts


def to_try_again(replaced_docs: DataFrame) -> list[str]:
    """The keys of entities whose surrogate another entity has too: all but one of each such group, in as
    many rounds as there are others."""
    groups = _seen(replaced_docs).groupBy("kind", "surrogate").agg(F.min("entity_key").alias("first"), F.max("entity_key").alias("last"))
    return sorted({r[0] for r in groups.where("first <> last").select("last").collect()})


def configured_key(docs: DataFrame) -> bytes:
    """The key that the settings name, or else a digest of all texts, whatever their order."""
    named = docs.sparkSession.conf.get(KEY_SETTING, None) or os.environ.get(KEY_VARIABLE)
    if named:
        return hashlib.blake2b(named.encode()).digest()
    digest = F.sha2(F.coalesce(F.col("text").cast("string"), F.lit("")), 256)
    words = [F.conv(F.substring(digest, 1 + 15 * i, 15), 16, 10).cast("long") for i in range(4)]
    sums = docs.select(*(F.sum(w.cast("decimal(38,0)")) for w in words)).first()
    return hashlib.blake2b(repr([int(x or 0) for x in sums]).encode()).digest()


def with_surrogates(docs: DataFrame, key: bytes | None = None) -> DataFrame:
    """docs with the text replaced and `mentions`: for each entity its kind, a keyed digest of it (never
    the entity itself) and its surrogate, which no other entity of these docs has; a row for each row of
    docs. Reads docs at once to compare surrogates. Null texts stay null; texts without entities are
    unchanged; rows that repeat are replaced alike; an empty table gives an empty one; other columns pass; a
    column named mentions is replaced. Without a key, configured_key() gives one."""
    key = configured_key(docs) if key is None else key
    return _replacing(docs, key, retries(docs, key))
