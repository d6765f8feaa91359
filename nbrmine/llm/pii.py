"""Format-preserving pseudonyms for personal data, by a keyed Feistel permutation.

Values are found by their form and validated: card numbers (the check digit is kept valid), other long numbers,
phone numbers, IBANs, IP addresses, dates, e-mail addresses and long hexadecimal secrets. Each is permuted among the
valid values of its written format, so that length, separators, letter case and validity stay, equal values get equal
pseudonyms in all documents, different ones different pseudonyms, and the owner of the key can invert it.

The format of a date is its order of fields, its separator and the width of each field. Of d/m/yyyy and m/d/yyyy the
text doesn't say which one is meant, so they are one format: all strings that are a day of the years 1800 to 2199 in
one reading or the other. An IP address keeps the width of each of its numbers.

A form can reach beyond a value or begin before it. So a match that fails its check is tried at the length that its
country's IBANs have, then the other forms at its place are, and then the scan goes on at the next character.

The permutation of 0..m-1 is a Feistel network of ``ROUNDS`` rounds over the next larger even number of bits, with a
keyed BLAKE2 round function; results outside 0..m-1 are permuted again until they fall inside (cycle walking).

Nulls: a null text stays null and has no values; an empty text has none. Texts are scanned whole. Repeated rows get
equal results, an empty table gives an empty one. Columns with one of the new names are replaced.
"""

from __future__ import annotations

import calendar
import hashlib
import re
from bisect import bisect_right
from functools import lru_cache
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import held, texts_of, with_arrow

ROUNDS = 8


class Feistel:
    """Keyed permutations of the numbers below m; ``tweak`` separates the kinds of values."""

    def __init__(self, key: bytes):
        self.key = hashlib.blake2b(key, digest_size=32).digest()

    def _round(self, tweak: bytes, m: int, k: int, half: int, bits: int) -> int:
        size = -(-bits // 8)
        body = b"%b|%d|%d|%d" % (tweak, m, k, half)
        out, block = b"", 0
        while len(out) < size:
            out += hashlib.blake2b(body + b"|%d" % block, key=self.key, digest_size=32).digest()
            block += 1
        return int.from_bytes(out[:size], "big") & ((1 << bits) - 1)

    def _pass(self, x: int, m: int, tweak: bytes, rounds) -> int:
        bits = max(1, -(-(m - 1).bit_length() // 2))
        low = (1 << bits) - 1
        a, b = x >> bits, x & low
        for k in rounds:
            a, b = b, a ^ self._round(tweak, m, k, b, bits)
        return (a << bits) | b

    def encrypt(self, x: int, m: int, tweak: bytes = b"") -> int:
        if m < 2:
            return x
        while True:
            x = self._pass(x, m, tweak, range(ROUNDS))
            if x < m:
                return x

    def decrypt(self, y: int, m: int, tweak: bytes = b"") -> int:
        if m < 2:
            return y
        bits = max(1, -(-(m - 1).bit_length() // 2))
        low = (1 << bits) - 1
        while True:
            swapped = ((y & low) << bits) | (y >> bits)
            swapped = self._pass(swapped, m, tweak, reversed(range(ROUNDS)))
            y = ((swapped & low) << bits) | (swapped >> bits)
            if y < m:
                return y


def luhn_digit(payload: str) -> int:
    """The check digit that completes a card number."""
    total = 0
    for i, c in enumerate(reversed(payload)):
        d = int(c) * (2 if i % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return -total % 10


def luhn_valid(digits: str) -> bool:
    return luhn_digit(digits[:-1]) == int(digits[-1])


def iban_checks(country: str, account: str) -> str:
    number = "".join(str(int(c, 36)) for c in account + country + "00")
    return f"{98 - int(number) % 97:02d}"


#: Characters of an IBAN by country (fixed values).
_LENGTHS = {
    15: "NO", 16: "BE", 18: "DK FI FK FO GL NL SD", 19: "MK SI", 20: "AT BA EE KZ LT LU MN XK", 21: "CH HR LI LV", 22: "BG BH CR DE GB GE IE ME RS VA",
    23: "AE GI IL IQ OM SO TL", 24: "AD CZ ES MD PK RO SA SE SK TN VG", 25: "LY PT ST", 26: "IS TR", 27: "BI DJ FR GR IT MC MR SM",
    28: "AL AZ BY CY DO GT HN HU LB NI PL SV", 29: "BR EG PS QA UA", 30: "JO KW MU YE", 31: "MT SC", 32: "LC", 33: "RU",
}
IBAN_LENGTHS = {country: n for n, countries in _LENGTHS.items() for country in countries.split()}

#: Years whose days are dates.
FIRST_YEAR, LAST_YEAR = 1800, 2199
_MONTH_DAYS = (31, 28, 31, 30, 31, 30, 31, 31, 30, 31, 30, 31)


def _is_day(month: int, day: int, leap: bool) -> bool:
    return 1 <= month <= 12 and 1 <= day <= _MONTH_DAYS[month - 1] + (leap and month == 2)


class DateForm:
    """All dates of one written form, numbered. ``order``: "ymd", "dmy", or "any" where day and month may come first."""

    def __init__(self, order: str, widths: tuple[int, int]):
        values = [[*range(1, 10)] if w == 1 else [*range(1, 32)] for w in widths]
        reads = {"ymd": lambda a, b, p: _is_day(a, b, p), "dmy": lambda a, b, p: _is_day(b, a, p), "any": lambda a, b, p: _is_day(a, b, p) or _is_day(b, a, p)}[order]
        self.pairs = [[(a, b) for a in values[0] for b in values[1] if reads(a, b, leap)] for leap in (False, True)]
        self.at = [{x: i for i, x in enumerate(p)} for p in self.pairs]
        self.leap = [calendar.isleap(y) for y in range(FIRST_YEAR, LAST_YEAR + 1)]
        self.first = [0, *accumulate(len(self.pairs[p]) for p in self.leap)]

    @property
    def size(self) -> int:
        return self.first[-1]

    def number(self, year: int, a: int, b: int) -> int | None:
        k = year - FIRST_YEAR
        place = self.at[self.leap[k]].get((a, b)) if 0 <= k < len(self.leap) else None
        return None if place is None else self.first[k] + place

    def date(self, number: int) -> tuple[int, int, int]:
        k = bisect_right(self.first, number) - 1
        return (FIRST_YEAR + k, *self.pairs[self.leap[k]][number - self.first[k]])


_date_form = lru_cache(maxsize=None)(DateForm)  # a dozen forms

#: Alphabets within which characters are permuted (fixed values): a character keeps its kind.
KINDS = ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
HEX = ("0123456789abcdef", "0123456789ABCDEF")


class Pseudonyms:
    """Replaces the values of a text. Patterns are tried in the order of ``FORMS`` at each place."""

    FORMS = (
        ("email", r"[^\W_](?:[\w.+%-]*\w)?@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"),
        ("iban", r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?!\w)"),
        ("secret", r"(?<!\w)(?=[0-9a-f]*[a-f])(?=[0-9a-f]*\d)[0-9a-f]{20,}(?!\w)|(?<!\w)(?=[0-9A-F]*[A-F])(?=[0-9A-F]*\d)[0-9A-F]{20,}(?!\w)"),
        ("ip", r"(?<![\w.])\d{1,3}(?:\.\d{1,3}){3}(?!\w|\.\d)"),
        ("date", r"(?<![\w.])(?:\d{4}-\d{2}-\d{2}|\d{4}/\d{2}/\d{2}|\d{1,2}\.\d{1,2}\.\d{4}|\d{1,2}/\d{1,2}/\d{4})(?!\w|\.\d)"),
        ("phone", r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{1,4}\)[ .-]?)?\d{2,4}(?:[ .-]?\d{2,4}){1,3}(?!\w)|(?<!\w)\(\d{3}\) ?\d{3}-\d{4}(?!\w)|(?<!\w)\d{3}-\d{3}-\d{4}(?!\w)"),
        ("ssn", r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])"),
        ("card", r"(?<!\w)\d{4}([ -])\d{4}\1\d{4}\1\d{1,7}(?!\w)|(?<!\d)\d{13,19}(?!\d)"),
        ("number", r"(?<!\d)\d{7,12}(?!\d)|(?<!\d)\d{20,}(?!\d)"),
    )
    NAMES = tuple(n for n, _ in FORMS)

    def __init__(self, key: bytes, invert: bool = False):
        feistel = Feistel(key)
        self.permuted = feistel.decrypt if invert else feistel.encrypt
        self.pattern = re.compile("|".join(f"(?P<{n}>{p.replace(chr(92) + '1', '(?P=sep)').replace('([ -])', '(?P<sep>[ -])')})" for n, p in self.FORMS))
        self.single = {n: re.compile(p) for n, p in self.FORMS}
        self.replace = lru_cache(maxsize=50_000)(self._replace)

    def _string(self, text: str, kind: str, alphabets=KINDS) -> str:
        """Permute the characters that an alphabet has; the others stay."""
        places = [(i, a) for i, c in enumerate(text) for a in alphabets if c in a]
        x, m = 0, 1
        for i, a in places:
            x, m = x * len(a) + a.index(text[i]), m * len(a)
        y = self.permuted(x, m, kind.encode())
        out = list(text)
        for i, a in reversed(places):
            y, d = divmod(y, len(a))
            out[i] = a[d]
        return "".join(out)

    def _digits(self, text: str, kind: str, skip: int = 0, fixed_last: int = 0) -> str:
        spots = [i for i, c in enumerate(text) if c in KINDS[0]]
        spots = spots[skip : len(spots) - fixed_last]
        new = self._string("".join(text[i] for i in spots), kind, KINDS[:1])
        out = list(text)
        for i, c in zip(spots, new):
            out[i] = c
        return "".join(out)

    def _date(self, text: str) -> str | None:
        parts = re.split(r"\D", text)
        year_first = len(parts[0]) == 4
        fields = parts[1:] if year_first else parts[:2]
        order = "ymd" if year_first else "any" if "/" in text else "dmy"
        form = _date_form(order, (len(fields[0]), len(fields[1])))
        number = form.number(int(parts[0] if year_first else parts[2]), *map(int, fields))
        if number is None:
            return None
        tweak = f"date {order} {len(fields[0])} {len(fields[1])}".encode()
        year, *new = form.date(self.permuted(number, form.size, tweak))
        new = [str(v).zfill(len(f)) for v, f in zip(new, fields)]
        values = iter([str(year), *new] if year_first else [*new, str(year)])
        return re.sub(r"\d+", lambda _: next(values), text)

    def _ip(self, text: str) -> str | None:
        """Each number stays among those of its width; one with a leading zero keeps one."""
        spans = []
        for part in text.split("."):
            zero = len(part) > 1 and part[0] == "0"
            low = 0 if zero or len(part) == 1 else 10 ** (len(part) - 1)
            high = 10 ** (len(part) - 1) if zero else min(256, 10 ** len(part))
            if not low <= int(part) < high:
                return None
            spans.append((int(part) - low, low, high - low, len(part)))
        x, m = 0, 1
        for v, _, n, _ in spans:
            x, m = x * n + v, m * n
        y, out = self.permuted(x, m, b"ip" + bytes(w for *_, w in spans)), []
        for _, low, n, width in reversed(spans):
            y, d = divmod(y, n)
            out.append(str(low + d).zfill(width))
        return ".".join(reversed(out))

    def _until(self, text: str, new, valid) -> str:
        """Permutes again until the result is of the same form, so that the form is closed."""
        text = new(text)
        while not valid(text):
            text = new(text)
        return text

    def _replace(self, kind: str, text: str) -> str | None:
        """The pseudonym, or None if the value isn't valid for its form."""
        if kind == "email":
            user, _, domain = text.partition("@")
            host, _, top = domain.rpartition(".")
            return f"{self._string(user, 'email')}@{self._string(host, 'host') if host.count('.') == 0 else self._string(host.split('.')[0], 'host') + '.' + host.split('.', 1)[1]}.{top}"
        if kind == "iban":
            plain = text.replace(" ", "")
            if plain[2:4] != iban_checks(plain[:2], plain[4:]):
                return None
            account = self._string(plain[4:], "iban")
            new = iter(plain[:2] + iban_checks(plain[:2], account) + account)
            return "".join(c if c == " " else next(new) for c in text)
        if kind == "secret":
            alphabet = HEX[:1] if text == text.lower() else HEX[1:]
            return self._until(text, lambda t: self._string(t, "secret", alphabet), lambda t: not t.isdigit() and not t.isalpha())
        if kind == "ip":
            return self._ip(text)
        if kind == "date":
            return self._date(text)
        if kind == "phone":
            skip = len(re.match(r"\+(\d{1,3})[ .(-]", text)[1]) if re.match(r"\+\d{1,3}[ .(-]", text) else 0
            return self._digits(text, "phone", skip)
        if kind == "card":
            valid = lambda t: luhn_valid(re.sub(r"\D", "", t))
            if not valid(text):
                return self._until(text, lambda t: self._digits(t, "number"), lambda t: not valid(t))
            new = self._digits(text, "card", fixed_last=1)
            last = max(i for i, c in enumerate(new) if c.isdigit())
            return new[:last] + str(luhn_digit(re.sub(r"\D", "", new[:last]))) + new[last + 1 :]
        return self._digits(text, kind)

    def _ends(self, kind: str, text: str) -> list[int]:
        """Where a value that starts like ``text`` may end: an IBAN first where its country says, if a word ends there."""
        if kind == "iban":
            least = IBAN_LENGTHS.get(text[:2], 0)
            places = [i + 1 for i, c in enumerate(text) if c != " "]
            if 0 < least < len(places) and text[places[least - 1]] == " ":
                return [places[least - 1], len(text)]
        return [len(text)]

    def _value(self, text: str, m: re.Match) -> tuple[str, int, str] | None:
        """Kind, end and pseudonym of the first valid value at the place of a match."""
        first = m.lastgroup if m.lastgroup != "sep" else "card"
        for kind in self.NAMES[self.NAMES.index(first) :]:
            found = m if kind == first else self.single[kind].match(text, m.start())
            if not found:
                continue
            for end in self._ends(kind, found.group()):
                new = self.replace(kind, found.group()[:end])
                if new is not None:
                    return kind, m.start() + end, new
        return None

    def apply(self, text: str) -> tuple[str, list[tuple[str, int, int]]]:
        """The new text, and kind, start and end of each value (in the text as it was)."""
        out, at, place, found = [], 0, 0, []
        while m := self.pattern.search(text, place):
            value = self._value(text, m)
            place = m.start() + 1
            if value is not None:
                kind, end, new = value
                out += [text[at : m.start()], new]
                at = place = end
                found.append((kind, m.start(), end))
        return ("".join([*out, text[at:]]), found) if found else (text, found)


_HAS_VALUE = re.compile(r"[0-9@]")
def _pseudonyms(key: bytes, invert: bool = False) -> Pseudonyms:
    return held(("pii", key, invert), lambda: Pseudonyms(key, invert))


def pseudonymise(docs: DataFrame, key: bytes, *, text: str = "text", invert: bool = False) -> DataFrame:
    """The text with its values replaced, and pii: kind, start and end of each value in the text as it was.

    ``invert`` puts the values back into a text of pseudonyms that the same key made.
    """
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def work(batch):
        maker, texts, found = _pseudonyms(key, invert), [], []
        for body in texts_of(batch, text):
            new, values = maker.apply(body) if body and _HAS_VALUE.search(body) else (body, [])
            texts.append(new)
            found.append([{"kind": k, "start": a, "end": b} for k, a, b in values])
        return [pa.array(texts, pa.string()), pa.array(found, kind)]

    return with_arrow(docs, [(text, "string"), ("pii", "array<struct<kind:string,start:int,end:int>>")], work)
