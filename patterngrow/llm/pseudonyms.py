"""Format-preserving pseudonyms for personal numbers and dates.

What a validator accepts (card numbers, bank account numbers, social security
numbers, telephone numbers, IPv4 addresses, dates, local parts of e-mail
addresses) is replaced by another valid value of the same format. The map is a
keyed Feistel permutation of the format's values, so equal values get equal
pseudonyms in every document, different values different ones, and who has the
key can invert it. Check digits are recomputed. Separators stay as written.

A value is a number below the size of its format; numbers outside are walked
through the permutation until they fall inside (cycle walking). Nothing is
stored or shuffled: every text is rewritten where it is read.

Odd input: null texts stay null with no replacement; empty texts, long texts,
repeated rows and further columns pass through; an empty table gives an empty
result; numbers that fail their check stay as they are.
"""

from __future__ import annotations

import datetime as dt
import hashlib
import math
import re
from collections.abc import Callable, Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .shared import modest_batches

ROUNDS = 8
DIGITS = "0123456789"
LOWER = "abcdefghijklmnopqrstuvwxyz"
UPPER = LOWER.upper()

#: Days that the date format covers.
FIRST_DAY, LAST_DAY = dt.date(1900, 1, 1).toordinal(), dt.date(2099, 12, 31).toordinal()


class Permutation:
    """A keyed permutation of range(size); ``kind`` separates formats."""

    def __init__(self, key: bytes, kind: str, size: int):
        self.size, self.side = size, max(math.isqrt(size - 1) + 1, 1)
        self.width = (self.side.bit_length() + 7) // 8 + 8
        self.key, self.kind = hashlib.blake2b(key, digest_size=32).digest(), kind.encode()[:16]

    def _round(self, k: int, half: int) -> int:
        said = bytes([k]) + half.to_bytes(self.width, "big")
        return int.from_bytes(hashlib.blake2b(said, key=self.key, person=self.kind, digest_size=min(self.width, 64)).digest(), "big") % self.side

    def _once(self, x: int, back: bool) -> int:
        left, right = divmod(x, self.side)
        for k in reversed(range(ROUNDS)) if back else range(ROUNDS):
            if back:
                left, right = (right - self._round(k, left)) % self.side, left
            else:
                left, right = right, (left + self._round(k, right)) % self.side
        return left * self.side + right

    def apply(self, x: int, back: bool = False, allowed: Callable[[int], bool] | None = None) -> int:
        """The image of ``x``; with ``allowed``, within the values that it accepts (``x`` among them)."""
        while True:
            x = self._once(x, back)
            if x < self.size and (allowed is None or allowed(x)):
                return x


def luhn_digit(payload: str) -> str:
    total = 0
    for k, ch in enumerate(reversed(payload)):
        d = int(ch) * (2 if k % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return str(-total % 10)


def with_digits(pattern: str, digits: str) -> str:
    """``pattern`` with its digits replaced in order."""
    it = iter(digits)
    return "".join(next(it) if ch in DIGITS else ch for ch in pattern)


def iban_check(country: str, account: str) -> str:
    number = "".join(str(int(ch, 36)) for ch in account + country + "00")
    return f"{98 - int(number) % 97:02d}"


#: Further digits of an international number, each after at most one separator, so that digits are counted whatever their groups.
_NEXT = r"(?:(?:[ ./-]?\(|\)[ ./-]?|[ ./-])?\d)"
_DAY = r"(?:\d{4}[/-]\d{2}[/-]\d{2}|\d{1,2}[/.]\d{1,2}[/.]\d{4})(?!\d)"
#: Country codes have one digit (1, 7), two (these), or three.
_TWO_DIGIT_CODES = frozenset("20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split())

#: Kinds in order of precedence; what an earlier one accepts is not looked at again.
PATTERNS = {
    "iban": r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?!\w)",
    "card": r"(?<![\w+])(?:\d{13,19}|\d{4}(?P<s1>[ -])\d{4}(?P=s1)\d{4}(?P=s1)\d{1,7}|\d{4}(?P<s2>[ -])\d{6}(?P=s2)\d{5})(?!\w)",
    "phone": rf"(?<!\w)\+(?:1{_NEXT}{{10}}(?!\w)|(?!{_DAY})[1-9]{_NEXT}{{7,14}}(?<=\d\d)(?!\w|[./-]\d))|(?<!\w)\+\d{{1,3}}(?:[ .-]?\(\d{{1,4}}\)|[ .-]\d{{1,4}})(?:[ .-]?\d{{2,4}}){{2,3}}(?!\w)|(?<!\w)\(\d{{3}}\) ?\d{{3}}-\d{{4}}(?!\w)|(?<![\w-])\d{{3}}[.-]\d{{3}}[.-]\d{{4}}(?![\w-])",
    "ssn": r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])",
    "ipv4": r"(?<![\w.])\d{1,3}\.\d{1,3}\.\d{1,3}\.\d{1,3}(?!\w|\.\d)",
    "date": r"(?<![\w/.-])(?:\d{4}-\d{2}-\d{2}|\d{4}/\d{2}/\d{2}|\d{1,2}/\d{1,2}/\d{4}|\d{1,2}\.\d{1,2}\.\d{4})(?!\w|[/-]\d)",
    "email": r"(?<![\w.+-])[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}(?!\w)",
}
_ANY = re.compile("|".join(f"(?P<{kind}>{p})" for kind, p in PATTERNS.items() if kind != "email"))
_EMAIL = re.compile(PATTERNS["email"])
_MAY_HOLD = re.compile(r"\d[\d ().:/A-Z-]{4}")


def _date(text: str) -> tuple[str, dt.date] | None:
    """(format, day): the format has the order of the parts, separators and padding."""
    parts = re.split(r"[-/.]", text)
    try:
        if len(parts[0]) == 4:
            return "ymd", dt.date(*map(int, parts))
        a, b, year = map(int, parts)
        if 1 <= b <= 12:
            return "dmy", dt.date(year, b, a)
        return "mdy", dt.date(year, a, b)
    except ValueError:
        return None


def _write_date(order: str, day: dt.date, like: str) -> str:
    sep = re.search(r"[-/.]", like)[0]
    pad = "02d" if re.match(r"\d\d", like) else "d"
    if order == "ymd":
        return f"{day.year:04d}{sep}{day.month:02d}{sep}{day.day:02d}"
    first, second = (day.day, day.month) if order == "dmy" else (day.month, day.day)
    wide = "02d" if re.search(r"[-/.](\d+)[-/.]", like)[1].startswith("0") or pad == "02d" else "d"
    return f"{first:{pad}}{sep}{second:{wide}}{sep}{day.year:04d}"


class Pseudonymiser:
    """Replaces validated values; ``back`` inverts with the same key."""

    def __init__(self, key: bytes, back: bool = False, cache: int = 100_000):
        self.key, self.back = key, back
        self.made: dict[tuple[str, int], Permutation] = {}
        self.replace = lru_cache(cache)(self._replace)

    def _permuted(self, kind: str, size: int, x: int, allowed=None) -> int:
        made = self.made.get((kind, size))
        if made is None:
            made = self.made[kind, size] = Permutation(self.key, f"{kind}", size)
        return made.apply(x, self.back, allowed)

    def _digits(self, kind: str, digits: str) -> str:
        return f"{self._permuted(f'{kind}{len(digits)}', 10 ** len(digits), int(digits)):0{len(digits)}d}"

    def _classes(self, kind: str, text: str) -> str:
        """Permutes a string within the class (digit, lower, upper) of each character."""
        alphabets = [next((a for a in (DIGITS, LOWER, UPPER) if ch in a), ch) for ch in text]
        size, value = 1, 0
        for ch, a in zip(text, alphabets):
            size, value = size * len(a), value * len(a) + a.index(ch)
        if size == 1:
            return text
        shape = hashlib.blake2b("".join(a[0] for a in alphabets).encode(), digest_size=6).hexdigest()
        value, out = self._permuted(f"{kind[:3]}{shape}", size, value), []
        for a in reversed(alphabets):
            value, k = divmod(value, len(a))
            out.append(a[k])
        return "".join(reversed(out))

    def card(self, text: str) -> str | None:
        digits = re.sub(r"\D", "", text)
        if luhn_digit(digits[:-1]) != digits[-1] or len(set(digits)) == 1:
            return None
        body = digits[0] + self._digits("card", digits[1:-1])
        return with_digits(text, body + luhn_digit(body))

    def iban(self, text: str) -> str | None:
        plain = text.replace(" ", "")
        country, account = plain[:2], plain[4:]
        if not 15 <= len(plain) <= 34 or iban_check(country, account) != plain[2:4]:
            return None
        new = self._classes("iban", account)
        it = iter(country + iban_check(country, new) + new)
        return "".join(ch if ch == " " else next(it) for ch in text)

    def phone(self, text: str) -> str | None:
        digits = re.sub(r"\D", "", text)
        if not 8 <= len(digits) <= 15:
            return None
        keep = len(re.match(r"\+(\d+)", text)[1]) if text[0] == "+" else 0
        if keep > 3:  # nothing stands between the country code and the rest
            keep = 1 if digits[0] in "17" else 2 if digits[:2] in _TWO_DIGIT_CODES else 3
        return with_digits(text, digits[:keep] + self._digits("phone", digits[keep:]))

    def ssn(self, text: str) -> str | None:
        area, group, serial = map(int, text.split("-"))
        if area in (0, 666) or area >= 900 or not group or not serial:
            return None
        a = area - 1 - (area > 666)
        x = self._permuted("ssn", 898 * 99 * 9999, (a * 99 + group - 1) * 9999 + serial - 1)
        x, serial = divmod(x, 9999)
        a, group = divmod(x, 99)
        return f"{a + 1 + (a >= 665):03d}-{group + 1:02d}-{serial + 1:04d}"

    def ipv4(self, text: str) -> str | None:
        parts = text.split(".")
        if any(int(p) > 255 or (len(p) > 1 and p[0] == "0") for p in parts):
            return None
        x = self._permuted("ipv4", 1 << 32, int.from_bytes(bytes(map(int, parts)), "big"))
        return ".".join(map(str, x.to_bytes(4, "big")))

    def date(self, text: str) -> str | None:
        found = _date(text)
        if found is None or not FIRST_DAY <= found[1].toordinal() <= LAST_DAY:
            return None
        order, day = found
        # month first is only seen where the day cannot be a month; so days up to 12 stay so in
        # every notation, and equal dates are linked whatever their notation
        late = day.day > 12
        x = self._permuted("date", LAST_DAY - FIRST_DAY + 1, day.toordinal() - FIRST_DAY, lambda x: (dt.date.fromordinal(FIRST_DAY + x).day > 12) == late)
        return _write_date(order, dt.date.fromordinal(FIRST_DAY + x), text)

    def email(self, text: str) -> str | None:
        local, at, host = text.partition("@")
        return self._classes("mail", local) + at + host

    def _replace(self, kind: str, text: str) -> str | None:
        return getattr(self, kind)(text)

    def rewrite(self, text: str) -> tuple[str, dict[str, int]]:
        """The text with pseudonyms, and how many values of each kind it had."""
        counts: dict[str, int] = {}

        def put(m: re.Match, kind: str) -> str:
            new = self.replace(kind, m[0])
            if new is None:
                return m[0]
            counts[kind] = counts.get(kind, 0) + 1
            return new

        if "@" in text:
            text = _EMAIL.sub(lambda m: put(m, "email"), text)
        if _MAY_HOLD.search(text):
            text = _ANY.sub(lambda m: put(m, next(k for k in PATTERNS if k != "email" and m[k] is not None)), text)
        return text, counts


def pseudonymise(docs: DataFrame, key: bytes, back: bool = False) -> DataFrame:
    """``docs`` with rewritten ``text`` and ``replaced``, a map of counts by kind."""
    modest_batches(docs.sparkSession)
    names = docs.columns
    at = names.index("text")
    extra = next(n for n in ("replaced", *(f"replaced_{k}" for k in range(len(names) + 1))) if n not in names)
    schema = T.StructType([*docs.schema.fields, T.StructField(extra, T.MapType(T.StringType(), T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = Pseudonymiser(key, back)
        for batch in batches:
            done = [(None, {}) if t is None else work.rewrite(t) for t in batch.column(at).to_pylist()]
            columns = list(batch.columns)
            columns[at] = pa.array([d[0] for d in done], columns[at].type)
            counts = pa.array([list(d[1].items()) for d in done], pa.map_(pa.string(), pa.int32()))
            yield pa.RecordBatch.from_arrays([*columns, counts], names=[*names, extra])

    return docs.mapInArrow(run, schema)
