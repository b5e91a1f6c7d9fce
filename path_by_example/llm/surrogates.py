"""Personal data replaced by keyed surrogates of the same type and format.

A surrogate is the image of the entity under a keyed permutation of all values of its format, so one
entity has one surrogate everywhere (coreference) and two entities never share one (distinctness), with
no table of entities to gather or look up and nothing to move: rows are rewritten where they are.
Permutations are keyed Feistel networks over the mixed radix of the format, conjugating a shift by one, so
that no value is its own surrogate; values that fall outside the format (an unlisted name that looks like a
listed one, an address of a reserved block) are collisions with another class of values and are walked on
from until one is inside. A value stays as it is only where its format holds no other.

Types: email (letters stay letters, digits stay digits, the top-level domain stays), IPv4 (public
stays public, private private), IPv6 in any writing (zero groups stay zero), phone (the country code and the
layout stay; layouts of one number agree), payment card (numbers with a valid check digit; first digit and
validity stay), IBAN (country and valid check digits stay), social security number, access key (prefix
stays), password and token values (letters, cases and digits stay), and person names.

Names are taken where the text says that they are names: after a title, a phrase that introduces or addresses
somebody, or a form field; where a listed given name stands beside a surname; and where two or three
capitalised words stand next to an email address or phone number. A full name found anywhere in a document
makes its other mentions there, whole or a part alone, mentions of a name. Two capitalised words with nothing
beside them are left: titles, places and licenses look the same. Listed given names are permuted within their
gender and script, other names letter by letter within the script, vowels to vowels; endings that show gender
stay, and a name's parts each map alone, so a full name and its surname after a title still agree.

``surrogate_collisions`` checks results: digests of originals and surrogates must be one to one.

The key has no default: whoever has it can undo the replacement. The registered query takes it from the
session's ``spark.path_by_example.surrogate_key``; where that is not set it uses ``DEMONSTRATION_KEY``, which is
public and fit for invented data only.

Defined results: a null text stays null, an empty one empty; a text without personal data is unchanged;
repeated rows change alike; the time for a text grows with its length, whatever runs it has; an input column
named like ``entities_column`` is replaced by it, other columns pass through.
"""

from __future__ import annotations

import bisect
import hashlib
import hmac
import ipaddress
import re
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from path_by_example.llm.storage import table
from path_by_example.llm.words import in_chunks

DEMONSTRATION_KEY = "invented data only"

# Given names by script and gender, and titles.
GIVEN = {
    ("latin", "f"): "Anna Maria Emma Sophia Laura Julia Clara Elena Lucia Sarah Emily Alice Carmen Isabel Camille Chloe Ingrid Greta Hannah Mary Linda Susan Karen Nancy Giulia Chiara Francesca Aisha Fatima Layla Priya Ananya Mei Yuki Sakura Zofia Agnieszka Ayşe Nguyet Amina".split(),
    ("latin", "m"): "John James Robert Michael William David Thomas Daniel Carlos Miguel Pedro Pablo Pierre Jacques Louis Henri Hans Karl Peter Stefan Lukas Felix Paul George Marco Matteo Luca Mohammed Ahmed Omar Rahul Arjun Wei Kenji Hiroshi Piotr Mehmet Kwame Lars Sven".split(),
    ("cyrillic", "f"): "Анна Мария Елена Ольга Наталья Ирина Татьяна Светлана Екатерина Юлия".split(),
    ("cyrillic", "m"): "Иван Пётр Сергей Алексей Дмитрий Андрей Михаил Николай Владимир Борис".split(),
    ("greek", "f"): "Μαρία Ελένη Κατερίνα Σοφία Άννα Ειρήνη Δήμητρα Γεωργία".split(),
    ("greek", "m"): "Γιώργος Δημήτρης Νίκος Γιάννης Κώστας Παναγιώτης Βασίλης Αντώνης".split(),
}
TITLES = "Mr Mrs Ms Miss Dr Prof Herr Frau Monsieur Madame Mme Mlle Señor Señora Sr Sra Sir Lady Signor Signora Господин Госпожа Κύριος Κυρία".split()
# What comes before a name. Phrases introduce or address somebody, fields end with a colon.
PHRASES = [
    "my name is", "I am", "I'm", "this is", "signed by", "written by", "dear", "regards,", "sincerely,", "contact", "ask for", "spoke to", "spoke with", "je m'appelle", "cher", "chère", "mein Name ist",
    "ich heiße", "liebe", "lieber", "me llamo", "mi nombre es", "querido", "querida", "mi chiamo", "меня зовут", "με λένε",
]
FIELDS = "name author contact from to cc attn patient customer client employee applicant signed nom nombre autor имя".split()
# Capitalised words that are no names, and endings of surnames that show gender.
NOT_NAMES = set("The This That These Those Customer Service Support Team Sir Madam All Committee General Public License Our Your My We You It If In On At For And But Our Happy Sorry Hiring".split())
ENDINGS = "ская ова ева ёва ина ая ский ов ев ёв ин ova eva ska ский ski οπούλου ίδου άκη όπουλος ίδης άκης ου ος ης".split()

_LISTED = {name: (kind, k) for kind, names in GIVEN.items() for k, name in enumerate(names)}
_ALPHABETS = {
    "latin": ("abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    "cyrillic": ("абвгдежзийклмнопрстуфхцчшщыэюяё", "АБВГДЕЖЗИЙКЛМНОПРСТУФХЦЧШЩЫЭЮЯЁ"),
    "greek": ("αβγδεζηθικλμνξοπρστυφχψω", "ΑΒΓΔΕΖΗΘΙΚΛΜΝΞΟΠΡΣΤΥΦΧΨΩ"),
    "accented": ("àáâãäåèéêëìíîïòóôõöøùúûüýçñšžčřďťňśźćńğşłđ", "ÀÁÂÃÄÅÈÉÊËÌÍÎÏÒÓÔÕÖØÙÚÛÜÝÇÑŠŽČŘĎŤŇŚŹĆŃĞŞŁĐ"),
    "accented greek": ("άέήίόύώ", "ΆΈΉΊΌΎΏ"),
}
_VOWELS = set("aeiouyаеиоуыэюяёαεηιουωàáâãäåèéêëìíîïòóôõöøùúûüýάέήίόύώ")
#: Vowels stay vowels and consonants consonants, so that surrogate names can be said.
_NAME_LETTERS = [a for a in ("".join(c for c in letters if (c.lower() in _VOWELS) == vowel) for pair in _ALPHABETS.values() for letters in pair for vowel in (True, False)) if a]


class Permutations:
    """Keyed permutations of range(n); ``tweak`` names the format."""

    def __init__(self, key: str):
        if not key:
            raise ValueError("a key is needed")
        self.key = hashlib.sha256(key.encode()).digest()

    def _round(self, tweak: bytes, k: int, value: int, bits: int) -> int:
        size = -(-bits // 8)
        seed = self.key + bytes([k]) + tweak + b"\0" + value.to_bytes(size + 1, "big")
        return int.from_bytes(hashlib.shake_256(seed).digest(size), "big") & ((1 << bits) - 1)

    def _mixed(self, x: int, bits: int, tweak: bytes, back: bool = False) -> int:
        low_bits, high_bits = bits // 2, bits - bits // 2
        high, low = x >> low_bits, x & ((1 << low_bits) - 1)
        for k in range(9, -1, -1) if back else range(10):
            if k % 2:
                low ^= self._round(tweak, k, high, low_bits)
            else:
                high ^= self._round(tweak, k, low, high_bits)
        return high << low_bits | low

    def _within(self, x: int, n: int, bits: int, tweak: bytes, back: bool = False) -> int:
        """One keyed permutation of range(n), or its inverse: steps that leave the range are walked on from."""
        x = self._mixed(x, bits, tweak, back)
        while x >= n:
            x = self._mixed(x, bits, tweak, back)
        return x

    def image(self, x: int, n: int, tweak: str, inside: Callable[[int], bool] | None = None) -> int:
        """Of x under a permutation of the members of range(n) that are inside, x among them.

        All of range(n) is one cycle of it, so no member is its own image unless it is the only one.
        """
        if n < 2:
            return x
        bits, tag = max(2, (n - 1).bit_length()), tweak.encode()
        place = self._within(x, n, bits, tag, back=True)
        while True:
            place = (place + 1) % n
            y = self._within(place, n, bits, tag)
            if y == x or inside is None or inside(y):
                return y

    def derangement(self, x: int, n: int, tweak: str) -> int:
        """As ``image`` for a small n, and no x is its own image."""
        order = sorted(range(n), key=lambda k: hashlib.sha256(self.key + f"{tweak}/{k}".encode()).digest())
        return order[(order.index(x) + 1) % n] if n > 1 else x


def _luhn(digits: str) -> int:
    """The check digit for ``digits``."""
    total = 0
    for k, d in enumerate(map(int, reversed(digits))):
        total += d if k % 2 else (2 * d if d < 5 else 2 * d - 9)
    return -total % 10


def _relaid(layout: str, characters: str, is_slot: Callable[[str], bool]) -> str:
    """``layout`` with its slots filled in order."""
    rest = iter(characters)
    return "".join(next(rest) if is_slot(c) else c for c in layout)


def _digits(text: str) -> str:
    return "".join(c for c in text if "0" <= c <= "9")


_ASCII_DIGIT = "0123456789".__contains__


def _network(ip: tuple[int, ...]) -> str:
    """The kind of block an IPv4 address is in: surrogates stay within it."""
    a, b = ip[0], ip[1]
    if a == 10:
        return "private-10"
    if a == 172 and 16 <= b < 32:
        return "private-172"
    if a == 192 and b == 168:
        return "private-192"
    return "reserved" if a in (0, 127) or a >= 224 or (a, b) == (169, 254) else "public"


def _octets(x: int) -> tuple[int, ...]:
    return (x >> 24, x >> 16 & 255, x >> 8 & 255, x & 255)


class Surrogates:
    """One method a type: the entity as written in, its surrogate as written out."""

    def __init__(self, key: str):
        self.to = Permutations(key)
        self._known: dict[tuple[str, str], str] = {}

    def of(self, kind: str, text: str) -> str:
        known = self._known.get((kind, text))
        if known is None:
            if len(self._known) > 50_000:
                self._known.clear()
            known = self._known[kind, text] = getattr(self, kind)(text)
        return known

    def by_class(self, text: str, tweak: str, alphabets: list[str], inside: Callable[[str], bool] | None = None) -> str:
        """Characters of each alphabet stay in it; others stay as they are."""
        place = {c: (len(a), k, a) for a in alphabets for k, c in enumerate(a)}
        slots = [place.get(c) for c in text]
        shape = "".join("-" if s is None else chr(65 + alphabets.index(s[2])) for s in slots)
        fixed = "".join(c for c, s in zip(text, slots, strict=True) if s is None)
        value, n = 0, 1
        for s in slots:
            if s:
                value, n = value * s[0] + s[1], n * s[0]

        def written(y: int) -> str:
            out = []
            for c, s in zip(reversed(text), reversed(slots), strict=True):
                if s:
                    y, k = divmod(y, s[0])
                    c = s[2][k]
                out.append(c)
            return "".join(reversed(out))

        ok = None if inside is None else lambda y: inside(written(y))
        return written(self.to.image(value, n, f"{tweak}|{shape}|{fixed}", ok))

    def number(self, digits: str, tweak: str, inside: Callable[[str], bool] | None = None) -> str:
        n = len(digits)
        ok = None if inside is None else lambda y: inside(f"{y:0{n}d}")
        return f"{self.to.image(int(digits or 0), 10**n, f'{tweak}/{n}', ok):0{n}d}" if n else ""

    def email(self, text: str) -> str:
        plain = text.lower()
        cut = plain.rindex(".")
        lower, upper = _ALPHABETS["latin"]
        made = self.by_class(plain[:cut], "email" + plain[cut:], [lower, "0123456789"]) + plain[cut:]
        return "".join(m.upper() if c.isupper() and c in upper else m for m, c in zip(made, text, strict=True)) if len(made) == len(text) else made

    def ipv4(self, text: str) -> str:
        parts = tuple(map(int, text.split(".")))
        block = _network(parts)
        value = parts[0] << 24 | parts[1] << 16 | parts[2] << 8 | parts[3]
        free = {"private-10": 24, "private-172": 20, "private-192": 16}.get(block)
        if free:
            made = value >> free << free | self.to.image(value & ((1 << free) - 1), 1 << free, block)
        else:
            made = self.to.image(value, 1 << 32, block, lambda y: _network(_octets(y)) == block)
        return ".".join(map(str, _octets(made)))

    def ipv6(self, text: str) -> str:
        groups = [int(g, 16) for g in ipaddress.IPv6Address(text).exploded.split(":")]
        first = groups[:1] if groups[0] and any(groups[1:]) else []  # the kind of network stays
        there = [g for g in groups[len(first) :] if g]
        value, n = 0, 1
        for g in there:
            value, n = value * 65535 + g - 1, n * 65535
        made = self.to.image(value, n, f"ipv6/{first}/" + "".join("01"[g > 0] for g in groups))
        new = []
        for _ in there:
            made, g = divmod(made, 65535)
            new.insert(0, g + 1)
        rest = iter(first + new)
        out = [next(rest) if g else 0 for g in groups]
        full = all(len(g) == 4 for g in text.split(":"))
        plain = ":".join(f"{g:04x}" if full else f"{g:x}" for g in out)
        if "::" in text:  # the same run of zero groups is left out
            head, tail = (len([g for g in part.split(":") if g]) for part in text.split("::"))
            show = lambda some: ":".join(f"{g:x}" for g in some)
            plain = show(out[:head]) + "::" + show(out[8 - tail :] if tail else [])
        return plain.upper() if text != text.lower() else plain

    def phone(self, text: str) -> str:
        country = re.match(r"\+(\d{1,3})(?=[ .(-])|\+(1)(?=\d{10}$)|\+(\d\d)", text)
        code = country[country.lastindex] if country else ""
        own = _digits(text)[len(code) :]
        if code == "1" or (not code and len(own) == 10 and own[0] != "0"):
            made = self.number(own, "phone/1", lambda d: (d[0] > "1") == (own[0] > "1") and (d[3:4] > "1") == (own[3:4] > "1"))
        else:
            made = self.number(own, f"phone/{code}", lambda d: (d[0] == "0") == (own[0] == "0"))
        return _relaid(text, code + made, _ASCII_DIGIT)

    def card(self, text: str) -> str:
        d = _digits(text)
        off = (int(d[-1]) - _luhn(d[:-1])) % 10
        body = d[0] + self.number(d[1:-1], f"card/{d[0]}/{off}")
        return _relaid(text, body + str((_luhn(body) + off) % 10), _ASCII_DIGIT)

    def ssn(self, text: str) -> str:
        sound = lambda d: d[:3] not in ("000", "666") and d[0] != "9" and d[3:5] != "00" and d[5:] != "0000"
        d = _digits(text)
        return _relaid(text, self.number(d, "ssn", (lambda x: sound(x)) if sound(d) else (lambda x: not sound(x))), _ASCII_DIGIT)

    def iban(self, text: str) -> str:
        plain = text.replace(" ", "")
        body = self.by_class(plain[4:], "iban/" + plain[:2], ["0123456789", _ALPHABETS["latin"][1]])
        number = lambda x: int("".join(str(int(c, 36)) for c in x))
        off = number(plain[4:] + plain[:4]) % 97
        check = (off - number(body + plain[:2] + "00")) % 97
        return _relaid(text, plain[:2] + f"{check:02d}" + body, lambda c: c != " ")

    def access_key(self, text: str) -> str:
        return text[:4] + self.by_class(text[4:], "key/" + text[:4], ["0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"])

    def secret(self, text: str) -> str:
        lower, upper = _ALPHABETS["latin"]
        if re.fullmatch(r"[0-9a-f]+", text):
            return self.by_class(text, "secret/hex", ["0123456789abcdef"])
        return self.by_class(text, "secret", [lower, upper, "0123456789"], lambda x: not re.fullmatch(r"[0-9a-f]+", x))

    def name(self, text: str) -> str:
        return " ".join(self._name_part(w) for w in text.split(" "))

    def _name_part(self, word: str) -> str:
        for mark in "-'’":
            if mark in word:
                return mark.join(self._name_part(w) if w else w for w in word.split(mark))
        if word in _LISTED:
            (script, gender), k = _LISTED[word]
            names = GIVEN[script, gender]
            return names[self.to.derangement(k, len(names), f"given/{script}/{gender}")]
        end = next((e for e in ENDINGS if word.endswith(e) and len(word) >= len(e) + 2), word[-1] if word[-1:] in _GENDERED and len(word) > 2 else "")
        stem = word[: len(word) - len(end)]
        # characters outside the alphabets, and the ending, stay and so are part of the format
        same_end = lambda x: x + end not in _LISTED and next((e for e in ENDINGS if (x + end).endswith(e) and len(x + end) >= len(e) + 2), end) == end
        return self.by_class(stem, f"name/{end}", _NAME_LETTERS, same_end) + end


_GENDERED = set("aаяαη")
_UP, _LOW = "A-ZÀ-ÖØ-ÞŚŹĆŃŠŽČŘĎŤŇĞŞŁĐΑ-ΩΆ-ΏА-ЯЁ", "a-zß-öø-ÿśźćńšžčřďťňğşłđıά-ώа-яё"
_NAME_WORD = rf"(?:[{_UP}]['’])?[{_UP}][{_LOW}]+(?:[{_UP}][{_LOW}]+)?(?:[-'’][{_UP}][{_LOW}]+)?"
_SURNAME_FIRST = rf"[{_UP}][{_LOW}]+(?:ова|ева|ёва|ина|ая|ов|ев|ёв|ин|ий|ский|ко|ук|юк|ян|дзе|швили|όπουλος|οπούλου|ίδης|άκης|άκη)"
PATTERNS = {
    "secret": r"(?i:\b(?:password|passwd|pwd|secret|token|api[_-]?key)\b)\s*[=:]\s*[\"']?(?P<secret>[^\s\"'<>]{6,})",
    "access_key": r"\b(?P<access_key>(?:AKIA|ASIA)[0-9A-Z]{16})\b",
    "iban": r"\b(?P<iban>[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?)\b",
    "ipv6": r"(?<![0-9A-Za-z:.])(?P<ipv6>(?:[0-9A-Fa-f]{1,4})?:[0-9A-Fa-f:]{1,36}[0-9A-Fa-f])(?![0-9A-Za-z:])",
    "ipv4": r"(?<![\d.])(?<![Vv]ersion )(?<!\bv)(?P<ipv4>(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d))(?!\.?\d)",
    "card": r"(?<![\w.-])(?P<card>[2-6]\d{3}(?P<gap>[ -]?)\d{4}(?P=gap)\d{4}(?P=gap)\d{4}|3[47]\d{2}(?P<gap2>[ -]?)\d{6}(?P=gap2)\d{5})(?![\w-])",
    "phone": r"(?<![\w+])(?P<phone>\+\d{1,3}[ .-]?\(\d{1,4}\)[ .-]?\d{2,4}[ .-]?\d{3,4}|\+\d{1,3}(?:[ .-]\d{1,8}){1,6}|\+\d{8,15}|\(\d{3}\) ?\d{3}[ .-]\d{4}|\d{3}[.-]\d{3}[.-]\d{4}|(?<!\d )\d{3} \d{3} \d{4}(?! \d)|0\d{2,4}[ /-]\d{5,8})(?!\w)",
    "ssn": r"(?<![\w-])(?P<ssn>\d{3}-\d{2}-\d{4})(?![\w-])",
}


def _alternatives(some) -> str:
    return "|".join(map(re.escape, sorted(some, key=len, reverse=True)))


_SEVERAL = re.compile(rf"{_NAME_WORD}(?: {_NAME_WORD}){{1,2}}")
_ONE = re.compile(rf"(?<!\w){_NAME_WORD}(?!\w)")
_MARKED = {kind: re.compile(pattern) for kind, pattern in PATTERNS.items()}
#: What a text must hold for a pattern to be worth its time.
_TRIGGERS = {
    "iban": re.compile(r"[A-Z]{2}\d\d"), "ipv4": re.compile(r"\d\.\d{1,3}\.\d"), "card": re.compile(r"\d{4}[ -]?\d{4}|3[47]\d{2}[ -]\d"),
    "phone": re.compile(r"\+\d|\(\d{3}\)|\d{3}[ .-]\d{3}[ .-]\d|0\d{2,4}[ /-]\d{5}"), "ssn": re.compile(r"\d-\d\d-\d"),
}
_DIGIT = re.compile(r"\d")
_SECRET_WORDS = ("pass", "pwd", "secret", "token", "api")


def _marks(text: str, low: str) -> list[tuple[int, int, str]]:
    """By type, in the order that decides between marks which start at one place."""
    found = _emails(text) if "@" in text else []
    worth = []
    if any(w in low for w in _SECRET_WORDS):
        worth.append("secret")
    if "AKIA" in text or "ASIA" in text:
        worth.append("access_key")
    if "::" in text or text.count(":") > 6:
        worth.append("ipv6")
    if _DIGIT.search(text):
        worth += [kind for kind, trigger in _TRIGGERS.items() if trigger.search(text)]
    for kind in worth:
        found += [(*m.span(kind), kind) for m in _MARKED[kind].finditer(text) if _sound(kind, m[kind])]
    return _apart(sorted(found, key=lambda x: (x[0], -x[1]))) if found else found


def _alternatives(some) -> str:
    return "|".join(map(re.escape, sorted(some, key=len, reverse=True)))


_INTRODUCED = re.compile(rf"\b(?i:{_alternatives(PHRASES)})\s{{1,3}}(?P<name>{_SEVERAL.pattern})")
_FIELD = re.compile(rf"\b(?i:{_alternatives(FIELDS)}) ?: ?(?P<name>{_SEVERAL.pattern})")
_SURNAME = re.compile(_SURNAME_FIRST)
_AFTER_TITLE = re.compile(rf"\.? (?P<name>{_NAME_WORD}(?: {_NAME_WORD}){{0,2}})")
_AFTER_GIVEN = re.compile(rf"(?: {_NAME_WORD}){{1,2}}")
_CAPITALISED = re.compile(rf"(?<!\w)[{_UP}][{_LOW}]+(?!\w)")
_CUES = {*TITLES, *_LISTED}
_LOW_PHRASES, _LOW_FIELDS = [p.lower() for p in PHRASES], [f.lower() for f in FIELDS]
_DOMAIN = re.compile(r"(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}")
_MAILBOX = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_BESIDE = re.compile(r"[ \t,;:(<\[-]{1,4}\Z")


def _emails(text: str) -> list[tuple[int, int, str]]:
    """From every @ to both sides: the time is that of the text's length."""
    found, at, free = [], text.find("@"), 0
    while at >= 0:
        after = _DOMAIN.match(text, at + 1)
        if after:
            a = at
            while a > free and text[a - 1] in _MAILBOX:
                a -= 1
            while a < at and not text[a].isalnum():
                a += 1
            if a < at:
                found.append((a, after.end(), "email"))
                free = after.end()
        at = text.find("@", max(at + 1, free))
    return found


def _sound(kind: str, value: str) -> bool:
    """What a pattern alone can't tell."""
    if kind == "card":
        d = _digits(value)
        return int(d[-1]) == _luhn(d[:-1])
    if kind == "phone":
        return 7 <= len(_digits(value)) <= 15
    if kind == "ipv6":
        try:
            groups = [g for g in ipaddress.IPv6Address(value).compressed.split(":") if g]
        except ValueError:
            return False
        return len(groups) > 2 or (len(groups) == 2 and groups[0][:2] in ("fe", "fc", "fd", "20", "26", "2a"))
    return True


def _apart(some: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    """Without those that overlap one that is earlier in the list, in order."""
    starts, kept = [], {}
    for a, b, kind in some:
        k = bisect.bisect(starts, a)
        if (k == 0 or kept[starts[k - 1]][1] <= a) and (k == len(starts) or b <= starts[k]):
            starts.insert(k, a)
            kept[a] = (a, b, kind)
    return [kept[a] for a in starts]


def _name_span(text: str, a: int, b: int, least: int) -> tuple[int, int] | None:
    """Without leading and trailing words that are no names; None if fewer than ``least`` are left."""
    words = [(m.start() + a, m.end() + a) for m in re.finditer(r"\S+", text[a:b])]
    while words and text[slice(*words[0])] in NOT_NAMES:
        words.pop(0)
    while words and text[slice(*words[-1])] in NOT_NAMES:
        words.pop()
    return (words[0][0], words[-1][1]) if len(words) >= least else None


def _names(text: str, low: str, marked: list[tuple[int, int, str]]) -> list[tuple[int, int, str]]:
    found = []

    def put(a: int, b: int, least: int) -> None:
        if span := _name_span(text, a, b, least):
            found.append((*span, "name"))

    if not _CUES.isdisjoint(_CAPITALISED.findall(text)):
        before = None
        for m in _CAPITALISED.finditer(text):
            word = m[0]
            if word in _CUES:
                if word not in _LISTED:
                    if after := _AFTER_TITLE.match(text, m.end()):
                        put(*after.span("name"), 1)
                elif after := _AFTER_GIVEN.match(text, m.end()):
                    put(m.start(), after.end(), 2)
                elif before and before.end() + 1 == m.start() and text[before.end()] == " " and _SURNAME.fullmatch(before[0]):
                    put(before.start(), m.end(), 2)
            before = m
    if any(p in low for p in _LOW_PHRASES):
        for m in _INTRODUCED.finditer(text):
            put(*m.span("name"), 2)
    if ":" in text and any(p in low for p in _LOW_FIELDS):
        for m in _FIELD.finditer(text):
            put(*m.span("name"), 2)
    for a, b, kind in marked:
        if kind in ("email", "phone"):
            before = _BESIDE.search(text[max(0, a - 4) : a])
            if before:
                end = a - len(before[0])
                last = None
                for m in _SEVERAL.finditer(text, max(0, end - 80), end):
                    last = m
                if last and last.end() == end and len(set(last[0].split())) > 1 and (span := _name_span(text, *last.span(), 2)):
                    found.append((*span, "name"))
    if found:
        # the same name elsewhere in the document, whole or a part of it: runs of words of names, one of them of three letters at least
        parts = {w for a, b, _ in found for w in text[a:b].split() if w not in NOT_NAMES}
        run: tuple[int, int, bool] | None = None
        for m in _ONE.finditer(text):
            if m[0] in parts:
                a, b = m.span()
                long = len(m[0]) > 2
                if run and a == run[1] + 1 and text[run[1]] == " ":
                    run = (run[0], b, run[2] or long)
                    continue
                if run and run[2]:
                    found.append((run[0], run[1], "name"))
                run = (a, b, long)
        if run and run[2]:
            found.append((run[0], run[1], "name"))
    return found


def entities(text: str) -> list[tuple[int, int, str]]:
    """(start, end, type) in order, without overlaps; an earlier mark wins, then marks before names."""
    low = text.lower()
    found = _marks(text, low)
    names = _names(text, low, found)
    return _apart(found + names) if names else found


def replaced(text: str, surrogates: Surrogates) -> tuple[str, list[tuple[str, str, str]]]:
    """The text with surrogates, and (type, original, surrogate) of every entity."""
    out, at, made = [], 0, []
    for a, b, kind in entities(text):
        new = surrogates.of(kind, text[a:b])
        out += [text[at:a], new]
        made.append((kind, text[a:b], new))
        at = b
    return ("".join([*out, text[at:]]), made) if made else (text, made)


_CANONICAL = {"email": str.lower, "phone": lambda t: _digits(t)[-10:], "card": _digits, "iban": lambda t: t.replace(" ", ""), "ipv6": lambda t: ipaddress.IPv6Address(t).exploded}


def with_surrogates(docs: DataFrame, key: str, text: str = "text", entities_column: str | None = None) -> DataFrame:
    """``docs`` with personal data replaced in ``text``; no row moves.

    ``entities_column`` adds an array of (type, original, surrogate), the last two as keyed digests.
    """
    kept = docs.drop(entities_column) if entities_column else docs
    at = kept.columns.index(text)
    entity = T.StructType([T.StructField(n, T.StringType()) for n in ("type", "original", "surrogate")])
    extra = [T.StructField(entities_column, T.ArrayType(entity))] if entities_column else []
    schema = T.StructType([*kept.schema.fields, *extra])
    kind_of = pa.list_(pa.struct([(n, pa.string()) for n in ("type", "original", "surrogate")]))

    def run(batches):
        surrogates = Surrogates(key)
        digest = lambda kind, x: hmac.new(surrogates.to.key, f"{kind}/{_CANONICAL.get(kind, str)(x)}".encode(), "sha256").hexdigest()[:32]
        for batch in in_chunks(batches, at):
            texts, found = [], []
            for value in batch.column(at).to_pylist():
                new, made = replaced(value, surrogates) if value else (value, [])
                texts.append(new)
                found.append([{"type": k, "original": digest(k, a), "surrogate": digest(k, b)} for k, a, b in made])
            columns = [*batch.columns]
            columns[at] = pa.array(texts, batch.schema.field(at).type)
            if extra:
                columns.append(pa.array(found, kind_of))
            yield pa.RecordBatch.from_arrays(columns, [*batch.schema.names, *(f.name for f in extra)])

    return kept.mapInArrow(run, schema)


def surrogate_collisions(rewritten: DataFrame, entities_column: str = "entities") -> DataFrame:
    """Rows (type, problem, digest, others) for surrogates of several entities and entities of several surrogates."""
    each = rewritten.select(F.explode(entities_column).alias("e")).select("e.*").distinct()

    def several(one: str, other: str, problem: str) -> DataFrame:
        return each.groupBy("type", one).agg(F.count(F.lit(1)).alias("others")).filter("others > 1").select("type", F.lit(problem).alias("problem"), F.col(one).alias("digest"), "others")

    return several("surrogate", "original", "shared surrogate").unionByName(several("original", "surrogate", "split entity"))


def surrogate_key(spark: SparkSession) -> str:
    return spark.conf.get("spark.path_by_example.surrogate_key", None) or DEMONSTRATION_KEY


def op4_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    rewritten = with_surrogates(docs, surrogate_key(spark), entities_column="entities")
    return rewritten.select("doc_id", "text", F.size("entities").alias("n_entities"), "entities")
