"""Keyed surrogates for personal data and secrets.

Every kind of entity is replaced through a keyed permutation of its own format
(digits stay digits, vowels vowels, letters their script and case, Luhn and IBAN
checks valid), so equal entities get equal surrogates everywhere and different
ones of a format can't collide, without any table of entities. The permutations
are single cycles: none leaves a value as it is, unless its format has no other.
Null texts stay null; texts without entities come back unchanged; null ids and
repeated rows are texts like others; an empty table gives none. Columns named
like a result (n_entities, n_distinct, n_collisions, kinds) are refused by name.
"""

from __future__ import annotations

import hashlib
import ipaddress
import re
import secrets
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from stowage.llm.checks import refuse

#: The session's setting that holds the key; without it each call draws its own, so that runs can't be linked.
KEY_SETTING = "spark.stowage.surrogates.key"
ROUNDS = 4
#: Alphabets that are permuted within themselves, by script and letter kind.
ALPHABETS = [
    "0123456789", "aeiou", "bcdfghjklmnpqrstvwxyz", "AEIOU", "BCDFGHJKLMNPQRSTVWXYZ",
    "àâäáãåéèêëíìîïóòôöõúùûü", "çñß", "ÀÂÄÁÉÈÊËÍÌÎÏÓÒÔÖÚÙÛÜ", "ÇÑ",
    "аеиоуыэюя", "бвгджзйклмнпрстфхцчшщ", "АЕИОУЭЮЯ", "БВГДЖЗЙКЛМНПРСТФХЦЧШЩ",
    "αεηιουω", "βγδζθκλμνξπρστφχψ", "ΑΕΗΙΟΥΩ", "ΒΓΔΖΘΚΛΜΝΞΠΡΣΤΦΧΨ",
]
_DIGITS, HEX, HEX_UPPER, KEY36 = "0123456789", "0123456789abcdef", "0123456789ABCDEF", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Given names by gender and script.
GIVEN = {
    ("f", "latin"): "Anna Marie Julia Sophie Laura Emma Clara Elena Lucia Carmen Isabel Sarah Emily Alice Helen Nina Mary Patricia Jennifer Linda Elizabeth Barbara Susan Jessica Margaret Sandra Ashley Donna Michelle Carol Amanda Ursula Monika Petra Sabine Claudia Katharina Nathalie Sylvie Isabelle Dolores Pilar Josefa Teresa".split(),
    ("m", "latin"): "John Peter Paul Thomas Martin Pierre Louis Hans Carlos Miguel Antonio David Michael James Robert Felix William Richard Joseph Charles Christopher Daniel Matthew Anthony Steven Andrew Kenneth George Joshua Kevin Brian Edward Ronald Wolfgang Klaus Jürgen Dieter Jean Michel Philippe Nicolas Francisco Javier Manuel".split(),
    ("f", "cyrillic"): "Анна Мария Елена Ольга Наталья Ирина Татьяна Светлана".split(),
    ("m", "cyrillic"): "Иван Сергей Алексей Дмитрий Андрей Михаил Николай Павел".split(),
}
TITLES = {"f": r"Mrs\.?|Ms\.?|Miss|Frau|Mme\.?|Madame|Señora|Sra\.", "m": r"Mr\.?|Herr|Monsieur|Señor|Sr\.", "": r"Dr\.?|Prof\.?|Professor"}

_NAME = r"[^\W\d_a-zа-яß-öø-ÿ][^\W\d_]+"
_GIVEN = "|".join(n for names in GIVEN.values() for n in names)
_HEX = "[0-9A-Fa-f]{1,4}"
_IP6 = "|".join([rf"(?:{_HEX}:){{7}}{_HEX}", rf"(?:{_HEX}:){{1,7}}:", *(rf"(?:{_HEX}:){{1,{7 - n}}}(?::{_HEX}){{1,{n}}}" for n in range(1, 7)), rf":(?::{_HEX}){{1,7}}"])
_FIRST = "".join(sorted({n[0] for n in _GIVEN.split("|")} | {n[0] for t in TITLES.values() for n in t.split("|")}))
#: Kinds in the order they are tried; kinds of one line share a guard on the first character.
RULES = [
    ("email", "", r"(?P<email>[^\W_][\w.%+\-]*@(?:[^\W_][\w\-]*\.)+[^\W\d_]{2,24}(?![^\W_]))"),
    ("labelled", "(?=[Nn])", rf"(?P<labelled>\b(?i:name)\s*[:=]\s*(?P<labelled_name>{_NAME}(?:[ \-]{_NAME}){{0,2}}))"),
    ("secret", "", r"(?P<secret>(?i:(?:\b|(?<=_))(?:password|passwd|pwd|token|secret(?:[_-]?key)?|api[_-]?key|access[_-]?key)\b[\"']?\s*[=:]\s*[\"']?)(?P<secret_value>[A-Za-z0-9+/_\-]{8,}))"),
    ("aws", "(?=A)", r"(?P<aws>\b(?:AKIA|ASIA)[A-Z0-9]{12,16}\b)"),
    ("iban", "(?=[A-Z])", r"(?P<iban>\b[A-Z]{2}\d{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4})(?: (?=[A-Z]*\d)[A-Z0-9]{4}){1,6}(?: \d[A-Z0-9]{0,2})?)\b)"),
    ("told", "(?=[TtPpMmCcFf])", r"(?P<told>\b(?i:phone|tel|telephone|mobile|cell|call|fax)\b[\s.:#]{1,3}(?P<told_phone>\d{7,15})(?!\d))"),
    ("ip6", "(?=[0-9A-Fa-f:])", rf"(?P<ip6>(?<![\w.])(?<!::)(?<!\b[0-9A-Fa-f]:)(?<!\b[0-9A-Fa-f]{{2}}:)(?<!\b[0-9A-Fa-f]{{3}}:)(?<!\b[0-9A-Fa-f]{{4}}:)(?=[A-Fa-f:]*\d|(?:[0-9A-Fa-f]+:+){{2}})(?:{_IP6})(?![\w:]|\.\d))"),
    ("digits", r"(?=[\d(+])", r"(?:(?P<ip>(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\d]|\.\d))"
     r"|(?P<card>(?<![\d.])\d(?:[ \-]?\d){12,18}(?![\d]))"
     r"|(?P<ssn>(?<![\d\-])\d{3}-\d{2}-\d{4}(?![\d\-]))"
     r"|(?P<phone>(?<![\w+])(?:\+[1-9](?:[ .\-]?\(?\d\)?){6,14}(?![\d]|[.\-]\d)|(?:\+\d{1,3}[ .\-]?)?(?:\(\d{2,4}\)[ .\-]?|\d{2,4}[ .\-])\d{3,4}[ .\-]\d{3,4}(?![\d\-]))))"),
    ("names", f"(?=[{_FIRST}])", rf"(?:(?P<lady>\b(?:{TITLES['f']})\s+(?P<lady_name>{_NAME}(?:[ \-]{_NAME})?))"
     rf"|(?P<sir>\b(?:{TITLES['m']})\s+(?P<sir_name>{_NAME}(?:[ \-]{_NAME})?))"
     rf"|(?P<titled>\b(?:{TITLES['']})\s+(?P<titled_name>{_NAME}(?:[ \-]{_NAME})?))"
     rf"|(?P<person>\b(?:{_GIVEN})\s+{_NAME}))"),
]
#: Calling codes of one and two digits; all others have three.
CALLING = re.compile(r"\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|\d{1,3})")
#: Capitalised words that follow a name but are none, so their other occurrences stay.
NO_NAMES = set("The This That These Those And But Or Of In On At For From To By With As If When Then He She It They We You His Her Our Der Die Das Und Le La Les El Los Et".split())
_DIGIT = re.compile(r"\d")


@lru_cache(maxsize=None)
def entity(rules: tuple[str, ...]) -> re.Pattern:
    return re.compile("|".join(guard + body for name, guard, body in RULES if name in rules))


ENTITY = entity(tuple(name for name, _, _ in RULES))


def possible(text: str) -> tuple[str, ...]:
    """The rules that the text's characters allow to match; those left out can't."""
    folded = text.casefold()
    out = ["names"]
    if "@" in text:
        out.append("email")
    if any(k in folded for k in ("passw", "pwd", "token", "secret", "key")):
        out.append("secret")
    if "AKIA" in text or "ASIA" in text:
        out.append("aws")
    if "::" in text or text.count(":") > 6:
        out.append("ip6")
    if "name" in folded:
        out.append("labelled")
    if _DIGIT.search(text):
        out += ["iban", "told", "digits"]
    return tuple(out)


@lru_cache(maxsize=4096)
def _block(c: str) -> str | None:
    """The letters or digits of one case around ``c`` in its Unicode block: an alphabet for scripts without one above."""
    kind = unicodedata.category(c)
    if kind[0] != "L" and kind != "Nd":
        return None
    wide = 10 if kind == "Nd" else 128
    first = ord(c) - unicodedata.decimal(c) if kind == "Nd" else ord(c) & ~127
    same = "".join(x for x in map(chr, range(first, first + wide)) if unicodedata.category(x) == kind and (kind != "Lo" or unicodedata.name(x, "").split()[0] == unicodedata.name(c, "").split()[0]))
    return same if len(same) > 1 else None


class Keyed:
    """Permutations under one key. All methods are injective on their formats."""

    def __init__(self, key: str):
        self.key = hashlib.blake2b(key.encode(), digest_size=32).digest()
        self.alphabet = {c: a for a in ALPHABETS for c in a}
        self.memo: dict[tuple[str, str], str] = {}

    def _prf(self, label: str, value: int, modulus: int) -> int:
        d = hashlib.blake2b(f"{label}|{value}".encode(), key=self.key, digest_size=48).digest()
        return int.from_bytes(d, "big") % modulus

    def vector(self, kind: str, digits: list[int], radices: list[int]) -> list[int]:
        """One step along a cycle through all values in mixed radices: a Feistel network over two halves, plus one, and back."""
        half = len(digits) // 2
        size = [1, 1]
        number = [0, 0]
        for i, (d, r) in enumerate(zip(digits, radices)):
            side = int(i >= half)
            number[side], size[side] = number[side] * r + d, size[side] * r
        label = f"{kind}|{size[0]}|{size[1]}"

        def rounds(order: range, sign: int) -> None:
            for k in order:
                a = k % 2
                number[a] = (number[a] + sign * self._prf(f"{label}|{k}", number[1 - a], size[a])) % size[a]

        rounds(range(ROUNDS), 1)
        number[:] = divmod((number[0] * size[1] + number[1] + 1) % (size[0] * size[1]), size[1])
        rounds(range(ROUNDS - 1, -1, -1), -1)
        out = [0] * len(digits)
        for i in range(len(digits) - 1, -1, -1):
            side = int(i >= half)
            number[side], out[i] = divmod(number[side], radices[i])
        return out

    def text(self, kind: str, value: str, alphabet: str | None = None) -> str:
        """Permutes each character within its alphabet; others stay where they are."""
        sets = [alphabet if alphabet and c in alphabet else None if alphabet else self.alphabet.get(c) or _block(c) for c in value]
        at = [i for i, a in enumerate(sets) if a]
        if not at:
            return value
        shape = "".join("." if a else c for c, a in zip(value, sets))
        moved = self.vector(f"{kind}|{shape}", [sets[i].index(value[i]) for i in at], [len(sets[i]) for i in at])
        out = list(value)
        for i, d in zip(at, moved):
            out[i] = sets[i][d]
        return "".join(out)

    @staticmethod
    def walked(value: str, group, step) -> str:
        """Repeats a permutation until the result is of the value's group again: a permutation within each group."""
        new, own = step(value), group(value)
        while group(new) != own:
            new = step(new)
        return new

    def surrogate(self, kind: str, value: str) -> str:
        found = self.memo.get((kind, value))
        if found is None:
            if len(self.memo) > 200_000:
                self.memo.clear()
            found = self.memo[kind, value] = getattr(self, kind)(value)
        return found

    def email(self, value: str) -> str:
        local, _, domain = value.rpartition("@")
        host, _, top = domain.rpartition(".")
        return f"{self.text('local', local)}@{self.text('host', host.lower())}.{top}"

    def secret_value(self, value: str) -> str:
        group = lambda v: next((a for a in (HEX, HEX_UPPER) if set(v) <= set(a)), None)
        return self.walked(value, group, lambda v: self.text("secret", v, group(value)))

    def aws(self, value: str) -> str:
        return value[:4] + self.text("aws", value[4:], KEY36)

    def ip(self, value: str) -> str:
        def step(v: str) -> str:
            return ".".join(map(str, self.vector("ip", [int(x) for x in v.split(".")], [256] * 4)))

        return self.walked(value, _public, step)

    def ip6(self, value: str) -> str:
        """Over the address, however it is written; the first 16 bits stay, as they tell its type."""
        digits = [int(c, 16) for c in f"{int(ipaddress.IPv6Address(value)):032x}"]
        moved = digits[:4] + self.vector("ip6", digits[4:], [16] * 28)
        return str(ipaddress.IPv6Address(int("".join(f"{d:x}" for d in moved), 16)))

    def card(self, value: str) -> str:
        digits = [int(c) for c in value if c.isdigit()]
        valid = luhn(digits)

        def step(d: list[int]) -> list[int]:
            new = [d[0], *self.vector("card", d[1:], [10] * (len(d) - 1))]
            while luhn(new) != valid:
                new = [new[0], *self.vector("card", new[1:], [10] * (len(d) - 1))]
            return new

        moved = iter(step(digits))
        return "".join(str(next(moved)) if c.isdigit() else c for c in value)

    def ssn(self, value: str) -> str:
        return self.text("ssn", value)

    def phone(self, value: str) -> str:
        """Over the number without calling code and trunk zero, so that both ways to write it agree."""
        m = CALLING.match(value)
        at = len(m.group(0)) if m else len(re.match(r"[^\d]*0?", value).group(0))
        moved = iter(self.text("phone", "".join(c for c in value[at:] if c in _DIGITS), _DIGITS))
        return value[:at] + "".join(next(moved) if c in _DIGITS else c for c in value[at:])

    told_phone = phone

    def iban(self, value: str) -> str:
        """Over the number without its spaces, which are put back."""
        packed = value.replace(" ", "")
        body = self.text("iban", packed[4:], _DIGITS) if packed[4:].isdigit() else self.text("iban", packed[4:])
        if iban_valid(packed):
            number = int("".join(str(int(c, 36)) for c in f"{body}{packed[:2]}00"))
            new = f"{packed[:2]}{98 - number % 97:02d}{body}"
        else:
            new = self.walked(packed, iban_valid, lambda v: v[:2] + self.text("iban", v[2:]))
        moved = iter(new)
        return "".join(c if c == " " else next(moved) for c in value)

    def _name(self, value: str, gender: str) -> str:
        parts = re.split(r"([ \-])", value)
        for (g, _), names in GIVEN.items():
            if parts[0] in names and (g == gender or not gender):
                parts[0] = names[self.vector(f"given|{g}|{names[0]}", [names.index(parts[0])], [len(names)])[0]]
                return "".join([parts[0], *(p if p in " -" else self.text("name", p) for p in parts[1:])])
        return "".join(p if p in " -" else self.text("name", p) for p in parts)

    def lady_name(self, value: str) -> str:
        return self._name(value, "f")

    def sir_name(self, value: str) -> str:
        return self._name(value, "m")

    def person(self, value: str) -> str:
        return self._name(re.sub(r"\s+", " ", value), "")

    titled_name = labelled_name = person


def luhn(digits: list[int]) -> bool:
    return sum(d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for i, d in enumerate(reversed(digits))) % 10 == 0


def iban_valid(value: str) -> bool:
    return int("".join(str(int(c, 36)) for c in value[4:] + value[:4])) % 97 == 1


def _public(ip: str) -> bool:
    return ip.split(".")[0] not in ("0", "10", "127") and int(ip.split(".")[0]) < 224


def rewrite(text: str | None, keyed: Keyed) -> tuple[str | None, list[tuple[str, str, str]]]:
    """The text with surrogates, and (kind, original, surrogate) of each entity in order."""
    if not text:
        return text, []
    spans: list[tuple[int, int, tuple[str, str, str]]] = []
    names: dict[str, str] = {}
    for m in entity(possible(text)).finditer(text):
        inner = {"secret": "secret_value", "lady": "lady_name", "sir": "sir_name", "titled": "titled_name", "labelled": "labelled_name", "told": "told_phone"}.get(m.lastgroup, m.lastgroup)
        value = m.group(inner)
        new = keyed.surrogate(inner, value)
        spans.append((*m.span(inner), (inner, value, new)))
        if inner in ("lady_name", "sir_name", "titled_name", "labelled_name", "person"):
            for old, part in zip(re.split(r"[\s\-]+", value), re.split(r"[ \-]", new), strict=True):
                names.setdefault(old, part)
    bare = [re.escape(n) for n in names if n not in NO_NAMES]
    if bare:
        taken = [x[:2] for x in spans]
        i = 0
        for m in re.finditer(rf"\b(?:{'|'.join(bare)})\b", text):
            while i < len(taken) and taken[i][1] <= m.start():
                i += 1
            if i == len(taken) or m.end() <= taken[i][0]:
                spans.append((*m.span(), ("mention", m.group(), names[m.group()])))
        spans.sort()
    out, at = [], 0
    for start, end, (_, _, new) in spans:
        out += [text[at:start], new]
        at = end
    return "".join([*out, text[at:]]), [x for _, _, x in spans]


def _same(kind: str, value: str) -> str:
    """What tells two originals apart: emails compare without the host's case, IPv6 as addresses, names with plain spaces."""
    if kind == "email":
        return value.rpartition("@")[0] + "@" + value.rpartition("@")[2].lower()
    if kind == "ip6":
        return str(ipaddress.ip_address(value))
    return re.sub(r"\s+", " ", value)


def _collisions(found: list[tuple[str, str, str]]) -> int:
    """Surrogates of one kind that stand for two originals."""
    seen: dict[tuple[str, str], str] = {}
    return sum(seen.setdefault((k, new), _same(k, old)) != _same(k, old) for k, old, new in found)


def key_of(spark: SparkSession) -> str:
    """The session's key, or one drawn for this call."""
    return spark.conf.get(KEY_SETTING, None) or secrets.token_hex(32)


def replaced(text: Column | str, key: str) -> Column:
    """struct<text, n_entities, n_distinct, n_collisions, kinds> of a text column."""

    @F.pandas_udf("text string, n_entities int, n_distinct int, n_collisions int, kinds string")
    def swap(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        keyed = Keyed(key)
        for texts in parts:
            rows = [rewrite(t, keyed) for t in texts]
            yield pd.DataFrame({
                "text": [t for t, _ in rows], "n_entities": [len(f) for _, f in rows], "n_distinct": [len({x[:2] for x in f}) for _, f in rows],
                "n_collisions": [_collisions(f) for _, f in rows], "kinds": [",".join(sorted({x[0].partition("_")[0] for x in f})) for _, f in rows],
            })

    return swap(text)


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """``docs`` with surrogates in ``text``, and the counts; other columns pass through."""
    refuse(docs, "n_entities", "n_distinct", "n_collisions", "kinds", "_pii")
    swapped = docs.withColumn("_pii", replaced(F.col(f"`{text}`"), key))
    return swapped.withColumns({text: F.col("_pii.text"), **{c: F.col(f"_pii.{c}") for c in ("n_entities", "n_distinct", "n_collisions", "kinds")}}).drop("_pii")


def collisions(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """kind, surrogate and n_originals of surrogates that stand for several originals anywhere in the table; the permutations leave none.

    Originals leave their task as keyed digests only, one per task and entity.
    """

    def entities(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        keyed = Keyed(key)
        for pdf in parts:
            rows = {(k, hashlib.blake2b(_same(k, old).encode(), key=keyed.key, digest_size=16).hexdigest(), new) for t in pdf["text"] for k, old, new in rewrite(t, keyed)[1] if k != "mention"}
            yield pd.DataFrame(list(rows), columns=["kind", "original", "surrogate"])

    found = docs.select(F.col(f"`{text}`").alias("text")).mapInPandas(entities, "kind string, original string, surrogate string")
    return found.groupBy("kind", "surrogate").agg(F.count_distinct("original").alias("n_originals")).where("n_originals > 1")
