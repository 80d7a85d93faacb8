"""Pseudonyms for personal data that keep its format.

A Feistel network over decimal (or other) digits permutes the values of one format under a key: equal values get equal
pseudonyms in all documents, different values different ones, and nothing has to be stored or joined. Values that
are out of range are walked on through the network until they are in range, which keeps the permutation.

What is found is validated where its kind has a rule: card and account numbers by their check digits (which the
pseudonym satisfies too), internet addresses by their ranges, dates by the calendar.
"""

from __future__ import annotations

import hashlib
import hmac
import re
import string
from collections.abc import Callable, Iterator
from datetime import date, timedelta
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

ROUNDS = 8
FIRST_DAY, LAST_DAY = date(1900, 1, 1), date(2099, 12, 31)


class Feistel:
    """A keyed permutation of 0..size-1 for each tweak."""

    def __init__(self, key: bytes):
        self.key = key

    def _mix(self, tweak: bytes, turn: int, half: int, size: int) -> int:
        digest = hmac.new(self.key, b"%b|%d|%d" % (tweak, turn, half), hashlib.sha256).digest()
        return int.from_bytes(digest, "big") % size

    def _walk(self, tweak: bytes, value: int, size: int, turns: range, sign: int) -> int:
        if size < 2:
            return value
        # Halves of a and b values, a * b >= size; what falls outside is permuted again.
        a = 1
        while a * a < size:
            a += a
        b = -(-size // a)
        tweak = b"%b|%d" % (tweak, size)
        while True:
            left, right = divmod(value, b)
            for turn in turns:
                if turn % 2:
                    left = (left + sign * self._mix(tweak, turn, right, a)) % a
                else:
                    right = (right + sign * self._mix(tweak, turn, left, b)) % b
            value = left * b + right
            if value < size:
                return value

    def permute(self, tweak: bytes, value: int, size: int) -> int:
        return self._walk(tweak, value, size, range(ROUNDS), 1)

    def restore(self, tweak: bytes, value: int, size: int) -> int:
        return self._walk(tweak, value, size, range(ROUNDS - 1, -1, -1), -1)

    def turn(self, tweak: bytes, value: int, size: int, back: bool) -> int:
        return (self.restore if back else self.permute)(tweak, value, size)

    def symbols(self, tweak: bytes, text: str, alphabet: str, back: bool = False) -> str:
        """text with its characters of alphabet permuted together, whatever stands between them."""
        order = {c: i for i, c in enumerate(alphabet)}
        places = [i for i, c in enumerate(text) if c in order]
        value = 0
        for i in places:
            value = value * len(alphabet) + order[text[i]]
        value = self.turn(b"%b|%d" % (tweak, len(places)), value, len(alphabet) ** len(places), back)
        out = list(text)
        for i in reversed(places):
            value, digit = divmod(value, len(alphabet))
            out[i] = alphabet[digit]
        return "".join(out)


def luhn_digit(body: str) -> str:
    """The check digit that follows the digits of body."""
    total = sum(d if i % 2 else (2 * d - 9 * (d > 4)) for i, d in enumerate(map(int, reversed(body))))
    return str(-total % 10)


def iban_digits(country: str, body: str) -> str:
    number = "".join(str(int(c, 36)) for c in body + country + "00")
    return f"{98 - int(number) % 97:02d}"


def _digits(text: str) -> str:
    return "".join(c for c in text if c.isdigit())


def _put(text: str, digits: str) -> str:
    given = iter(digits)
    return "".join(next(given) if c.isdigit() else c for c in text)


def _email(cipher: Feistel, text: str, back: bool = False) -> str:
    name, _, host = text.rpartition("@")
    head, dot, top = host.rpartition(".")
    new = cipher.symbols(b"name-digits", cipher.symbols(b"name", name.lower(), string.ascii_lowercase, back), string.digits, back)
    new += "@" + cipher.symbols(b"host-digits", cipher.symbols(b"host", head.lower(), string.ascii_lowercase, back), string.digits, back)
    # Addresses that differ in case alone are one; each keeps its own capitals' places.
    return "".join(c.upper() if o.isupper() else c for c, o in zip(new, f"{name}@{head}", strict=True)) + dot + top


def _iban(cipher: Feistel, text: str, back: bool = False) -> str | None:
    plain = text.replace(" ", "")
    country, check, body = plain[:2], plain[2:4], plain[4:]
    if not 11 <= len(body) <= 30 or iban_digits(country, body) != check:
        return None
    new = cipher.symbols(b"iban-letters", cipher.symbols(b"iban" + country.encode(), body, string.digits, back), string.ascii_uppercase, back)
    given = iter(country + iban_digits(country, new) + new)
    return "".join(c if c == " " else next(given) for c in text)


def _address(cipher: Feistel, text: str, back: bool = False) -> str | None:
    parts = [int(x) for x in text.split(".")]
    if max(parts) > 255:
        return None
    value = cipher.turn(b"ip4", int.from_bytes(bytes(parts), "big"), 1 << 32, back)
    return ".".join(map(str, value.to_bytes(4, "big")))


@lru_cache(maxsize=16)
def _dates(form: tuple[str, str]) -> tuple[list[date], dict[date, int]]:
    """The dates that are written in one form, and the place of each: `form` says of day and month which width and, if alone, which values."""
    fits = {"1": lambda x: x < 10, "0": lambda x: x < 10, "2": lambda x: x >= 10, "any": lambda x: True}
    every = (FIRST_DAY + timedelta(n) for n in range((LAST_DAY - FIRST_DAY).days + 1))
    dates = [d for d in every if fits[form[0]](d.day) and fits[form[1]](d.month)]
    return dates, {d: i for i, d in enumerate(dates)}


def _form(day: str, month: str) -> tuple[str, str]:
    """How day and month are written: one digit, a zero and a digit, or two digits. Where both have two, zeros may lead and any date is in that form."""
    if len(day) == len(month) == 2:
        return "any", "any"
    return tuple("1" if len(x) == 1 else "0" if x[0] == "0" else "2" for x in (day, month))


def _date(cipher: Feistel, text: str, back: bool = False) -> str | None:
    parts = re.split(r"[-./]", text)
    order = (0, 1, 2) if len(parts[0]) == 4 else (2, 1, 0)  # year first, or day first
    # The month may come first: where only that gives a date, and in all such dates alike (day over 12), that is how it is read.
    if order[0] and int(parts[1]) > 12:
        order = (2, 0, 1)
    try:
        value = date(*(int(parts[i]) for i in order))
    except ValueError:
        return None
    if not FIRST_DAY <= value <= LAST_DAY:
        return None
    form = _form(parts[order[2]], parts[order[1]])
    month_first = order == (2, 0, 1)
    dates, place = _dates(form) if not month_first else _late(form)
    new = dates[cipher.turn(b"date|%s|%s|%d" % (form[0].encode(), form[1].encode(), month_first), place[value], len(dates), back)]
    written = {order[0]: f"{new.year:04d}", order[1]: f"{new.month:0{len(parts[order[1]])}d}", order[2]: f"{new.day:0{len(parts[order[2]])}d}"}
    marks = re.findall(r"[-./]", text)
    return f"{written[0]}{marks[0]}{written[1]}{marks[1]}{written[2]}"


@lru_cache(maxsize=16)
def _late(form: tuple[str, str]) -> tuple[list[date], dict[date, int]]:
    """Of _dates(), those that can only be read with the month first."""
    dates = [d for d in _dates(form)[0] if d.day > 12]
    return dates, {d: i for i, d in enumerate(dates)}


def _social(cipher: Feistel, text: str, back: bool = False) -> str | None:
    area, group, serial = text.split("-")
    if area in ("000", "666") or area[0] == "9" or group == "00" or serial == "0000":
        return None
    areas = [x for x in range(1, 900) if x != 666]
    value = (areas.index(int(area)) * 99 + int(group) - 1) * 9999 + int(serial) - 1
    value = cipher.turn(b"social", value, len(areas) * 99 * 9999, back)
    value, last = divmod(value, 9999)
    first, middle = divmod(value, 99)
    return f"{areas[first]:03d}-{middle + 1:02d}-{last + 1:04d}"


def _phone(cipher: Feistel, text: str, back: bool = False) -> str | None:
    digits = _digits(text)
    if not 8 <= len(digits) <= 15:
        return None
    # The country code (one digit, or what stands alone after the plus) stays.
    code = re.match(r"(?:\+|00)?(\d{1,3})(?=[ (.-])", text)
    kept = len(code[1]) + (text.startswith("00") and 2) if code and text[0] in "+0" else 0
    return _put(text, digits[:kept] + cipher.symbols(b"phone" + digits[:kept].encode(), digits[kept:], string.digits, back))


def _card(cipher: Feistel, text: str, back: bool = False) -> str | None:
    digits = _digits(text)
    if not 13 <= len(digits) <= 19:
        return None
    if luhn_digit(digits[:-1]) == digits[-1]:
        body = cipher.symbols(b"card", digits[:-1], string.digits, back)
        return _put(text, body + luhn_digit(body))
    # Another long number: its own permutation, away from the numbers that pass the check.
    value, size = int(digits), 10 ** len(digits)
    while True:
        value = cipher.turn(b"number|%d" % len(digits), value, size, back)
        new = str(value).zfill(len(digits))
        if luhn_digit(new[:-1]) != new[-1]:
            return _put(text, new)


def _secret(cipher: Feistel, text: str, back: bool = False) -> str:
    hexadecimal = re.fullmatch(r"(?=[0-9]*[a-f])(?=[a-f]*[0-9])[0-9a-f]+", text)
    if hexadecimal:
        # The permutation goes on until there are letters and digits again, so that the result is told as hexadecimal too.
        while True:
            text = cipher.symbols(b"hex", text, string.digits + "abcdef", back)
            if re.fullmatch(r"(?=[0-9]*[a-f])(?=[a-f]*[0-9])[0-9a-f]+", text):
                return text
    prefix = re.match(r"(?:AKIA|ASIA|gh[pousr]_|sk-|xox[abp]-|AIza)?", text)[0]
    while True:
        rest = text[len(prefix) :]
        for kind, alphabet in ((b"secret-d", string.digits), (b"secret-l", string.ascii_lowercase), (b"secret-u", string.ascii_uppercase)):
            rest = cipher.symbols(kind, rest, alphabet, back)
        text = prefix + rest
        if prefix or not re.match(r"AKIA|ASIA|gh[pousr]_|sk-|xox[abp]-|AIza|(?=[0-9]*[a-f])(?=[a-f]*[0-9])[0-9a-f]+$", text):
            return text


_NAMES = [f"{name}{sign}" for name in ("password", "passwd", "pwd", "secret", "api_key", "apikey", "token") for sign in ("=", ": ", " = ", '="', ' = "', '": "')]
_ASSIGNED = "(?:" + "|".join(f"(?<={re.escape(x)})" for x in _NAMES) + r")(?=[^\s\"']*\d)[^\s\"',;]{6,}"
#: Kinds in the order in which they are tried at one place: name, pattern, a sign every match holds, pseudonym.
KINDS: tuple[tuple[str, str, Callable[..., str | None]], ...] = (
    ("email", r"[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?(?:\.[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?)*\.[A-Za-z]{2,}", _email),
    ("password", _ASSIGNED, _secret),
    ("secret", r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])|(?<![A-Za-z0-9])(?:gh[pousr]_[A-Za-z0-9]{20,}|sk-[A-Za-z0-9_-]{20,}|xox[abp]-[A-Za-z0-9-]{10,}|AIza[A-Za-z0-9_-]{30,})|(?<![0-9a-z])(?=[0-9a-f]*[a-f])(?=[a-f]*[0-9])[0-9a-f]{32,}(?![0-9a-z])", _secret),
    ("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])", _iban),
    ("date", r"(?<![\d.])(?:\d{4}([-./])\d{1,2}\1\d{1,2}|\d{1,2}([-./])\d{1,2}\2\d{4})(?![\d]|\.\d)", _date),
    ("ip4", r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?!\d|\.\d)", _address),
    ("social", r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])", _social),
    ("card", r"(?<![\d.])(?:\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{1,7}|\d{4}[ -]\d{6}[ -]\d{5}|\d{13,19})(?![\d])", _card),
    ("phone", r"(?<![\w.])(?:\+|00)\d{1,3}[ .-]?(?:\(\d{1,4}\)[ .-]?)?\d{1,4}(?:[ .-]?\d{2,4}){1,4}(?!\d)|(?<![\w.])\(?\d{3}\)?[ .-]\d{3}[ .-]\d{4}(?!\d)|(?<![\w.])0\d{2,4}[ /-]\d{3,4}[ -]?\d{3,5}(?!\d)", _phone),
)
#: Every match of KINDS holds one of these: an e-mail address its @, a secret with a prefix the prefix, all others a digit.
_MAYBE = re.compile(r"\d|@|AKIA|ASIA|gh[pousr]_|sk-|xox[abp]-|AIza")
_PATTERNS = tuple((kind, re.compile(pattern), make) for kind, pattern, make in KINDS)


def found_in(text: str | None, cipher: Feistel, memory: dict[tuple[str, str], str | None] | None = None) -> list[tuple[int, int, str, str]]:
    """(start, stop, pseudonym, kind) of each value, in the order of the text. Of values that overlap, the kind that is tried first has it."""
    if not text or not _MAYBE.search(text):
        return []
    memory = {} if memory is None else memory
    taken: list[tuple[int, int, str, str]] = []
    for kind, pattern, make in _PATTERNS:
        for found in pattern.finditer(text):
            a, b = found.span()
            if any(x < b and a < y for x, y, _, _ in taken):
                continue
            key = kind, found[0]
            if key not in memory:
                if len(memory) > 100_000:
                    memory.clear()
                memory[key] = make(cipher, found[0])
            if memory[key] is not None:
                taken.append((a, b, memory[key], kind))
    return sorted(taken)


def _replaced(text: str, spans: list[tuple[int, int, str]]) -> str:
    parts, at = [], 0
    for a, b, new in spans:
        parts += [text[at:a], new]
        at = b
    return "".join([*parts, text[at:]])


def pseudonymise(text: str | None, cipher: Feistel, memory: dict[tuple[str, str], str | None] | None = None) -> tuple[str | None, dict[str, int]]:
    """The text with pseudonyms, and how many of each kind. Null stays null."""
    counts: dict[str, int] = {}
    taken = found_in(text, cipher, memory)
    for *_, kind in taken:
        counts[kind] = counts.get(kind, 0) + 1
    return (_replaced(text, [x[:3] for x in taken]) if taken else text), counts


def restored(text: str, spans: list[tuple[int, int, str]], cipher: Feistel) -> str:
    """The original of a text with pseudonyms, by the key: spans are (start, stop, kind) in the text."""
    makers = {kind: make for kind, _, make in KINDS}
    return _replaced(text, [(a, b, makers[kind](cipher, text[a:b], True)) for a, b, kind in spans])


def pseudonyms(docs: DataFrame, key: bytes, text: str = "text", counts: str | None = "pii_counts") -> DataFrame:
    """docs with pseudonyms in the text and, if named, a map of kind to number found (replaced if docs has it).

    Null texts stay null with an empty map; texts without personal data come back as they are, to the byte. Rows are
    treated each for itself, so repeated rows come out equal; ids are not read, other columns are kept whatever their names. Where
    values overlap, the kind listed first in KINDS has them. Texts of any length are read whole. One pass, no shuffle.
    """
    names = [c for c in docs.columns if c != counts]
    held = {c: f"_c{i}" for i, c in enumerate(names)}
    source = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in held.items()))
    column = held[text]
    kinds = [k for k, _, _ in KINDS]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cipher, memory = Feistel(key), {}
        for batch in slices(batches, column):
            made = [pseudonymise(t, cipher, memory) for t in batch.column(column).to_pylist()]
            texts = pa.array([t for t, _ in made], pa.string())
            found = pa.array([[(k, m[k]) for k in kinds if k in m] for _, m in made], pa.map_(pa.string(), pa.int32()))
            yield pa.RecordBatch.from_arrays([*(texts if n == column else batch.column(n) for n in held.values()), found], [*held.values(), "_found"])

    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in source.schema)
    out = source.mapInArrow(run, f"{schema}, _found map<string,int>")
    return out.select(*(F.col(n).alias(c) for c, n in held.items()), *([F.col("_found").alias(counts)] if counts else []))
