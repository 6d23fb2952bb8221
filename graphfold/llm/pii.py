"""Personal data: validated numbers, dates and addresses are replaced by keyed permutations within their format.

A Feistel network over the values of a format, walked until it lands in the format again, is a permutation: equal values
stay equal in all documents, different ones stay different, and the key undoes it. Check digits are computed anew, so
the result is as valid as what it replaces. Kinds: card (13-19 digits, Luhn), iban (mod 97), ssn (3-2-4 digits, issued
ranges), phone (in groups, or + and 8 to 15 digits), ip (four octets), date (year, month, day or the reverse, with
hyphens or slashes), mail (letters and digits before the at sign). Cards and
IBANs may be written in their usual groups, with one space or hyphen between all of them; separators stay in place, and
a value has one pseudonym however it is grouped.
"""

from __future__ import annotations

import datetime
import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

KINDS = ("card", "iban", "ssn", "phone", "ip", "date", "mail")
ROUNDS = 8


def permute(n: int, size: int, key: bytes, tweak: str, back: bool = False) -> int:
    """A keyed permutation of 0 .. size - 1 (back: its inverse)."""
    if size < 2:
        return n
    half = max(1, ((size - 1).bit_length() + 1) // 2)
    mask, width = (1 << half) - 1, (half + 7) // 8
    turns = range(ROUNDS - 1, -1, -1) if back else range(ROUNDS)

    def f(r: int, x: int) -> int:
        h = hashlib.blake2b(b"%d|%s|" % (r, tweak.encode()) + x.to_bytes(width, "big"), key=key, digest_size=min(64, width + 8))
        return int.from_bytes(h.digest(), "big") & mask

    while True:
        a, b = n >> half, n & mask
        for r in turns:
            a, b = (b ^ f(r, a), a) if back else (b, a ^ f(r, b))
        n = a << half | b
        if n < size:
            return n


def _bare(s: str) -> str:
    """A value without the separators of its groups."""
    return s.replace(" ", "").replace("-", "")


def luhn(digits: str) -> bool:
    return luhn_digit(digits[:-1]) == digits[-1]


def luhn_digit(payload: str) -> str:
    total = sum(sum(divmod(int(c) * (2 - i % 2), 10)) for i, c in enumerate(reversed(payload)))
    return str(-total % 10)


def iban_check(country: str, rest: str) -> str:
    return f"{98 - int(''.join(str(int(c, 36)) for c in f'{rest}{country}00')) % 97:02d}"


def _digits(s: str, key: bytes, tweak: str, back: bool) -> str:
    """The digits of s permuted together, in their places."""
    own = [i for i, c in enumerate(s) if c in "0123456789"]
    if not own:
        return s
    n = permute(int("".join(s[i] for i in own)), 10 ** len(own), key, f"{tweak}{len(own)}", back)
    out = list(s)
    for i, c in zip(own, str(n).rjust(len(own), "0"), strict=True):
        out[i] = c
    return "".join(out)


def _letters(s: str, key: bytes, back: bool) -> str:
    own = [i for i, c in enumerate(s) if "a" <= c <= "z" or "A" <= c <= "Z"]
    if not own:
        return s
    n = 0
    for i in own:
        n = n * 26 + ord(s[i].lower()) - 97
    n, out = permute(n, 26 ** len(own), key, f"letters{len(own)}", back), list(s)
    for i in reversed(own):
        n, c = divmod(n, 26)
        out[i] = chr(c + (97 if s[i].islower() else 65))
    return "".join(out)


FIRST, LAST = datetime.date(1900, 1, 1).toordinal(), datetime.date(2099, 12, 31).toordinal()


def _day(day: datetime.date, key: bytes, back: bool) -> datetime.date:
    """Days of 1900-2099 among themselves, all others among themselves."""
    n, most = day.toordinal(), datetime.date.max.toordinal()
    if FIRST <= n <= LAST:
        return datetime.date.fromordinal(FIRST + permute(n - FIRST, LAST - FIRST + 1, key, "day", back))
    others = most - (LAST - FIRST + 1)
    n = permute(n - 1 if n < FIRST else n - 1 - (LAST - FIRST + 1), others, key, "far day", back)
    return datetime.date.fromordinal(n + 1 if n + 1 < FIRST else n + 1 + (LAST - FIRST + 1))


@lru_cache(maxsize=200_000)
def pseudonym(kind: str, s: str, key: bytes, back: bool = False) -> str:
    """What stands for a validated value (back: the value that s stands for)."""
    if kind == "card":
        body = _digits(s[:-1], key, "card", back)
        return body + luhn_digit(_bare(body))
    if kind == "iban":
        if _bare(s) != s:
            new = iter(pseudonym(kind, _bare(s), key, back))
            return "".join(c if c in " -" else next(new) for c in s)
        body = _digits(s[4:], key, f"iban{s[:2]}{re.sub('[0-9]', '#', s[4:])}", back)
        return s[:2] + iban_check(s[:2], body) + body
    if kind == "ssn":
        while True:
            s = _digits(s, key, "ssn", back)
            if _ssn(s):
                return s
    if kind == "phone":
        at = re.match(r"\+\d{1,3}(?=[ (.-])|\+\d\d(?=\d+$)", s)
        at = at.end() if at else 0
        return s[:at] + _digits(s[at:], key, "phone", back)
    if kind == "ip":
        n = permute(int.from_bytes(bytes(map(int, s.split("."))), "big"), 1 << 32, key, "ip", back)
        return ".".join(map(str, n.to_bytes(4, "big")))
    if kind == "date":
        first = s[4] in "-/"
        new = _day(_parsed(s), key, back)
        parts = [f"{new.year:04d}", f"{new.month:02d}", f"{new.day:02d}"]
        return (s[4] if first else s[2]).join(parts if first else parts[::-1])
    return _letters(_digits(s, key, "mail", back), key, back) if not back else _digits(_letters(s, key, back), key, "mail", back)


def _ssn(s: str) -> bool:
    return s[:3] not in ("000", "666") and s[0] != "9" and s[4:6] != "00" and s[7:] != "0000"


def _parsed(s: str) -> datetime.date:
    """Year, month, day or day, month, year, with hyphens or slashes."""
    a, b, c = map(int, re.split("[-/]", s))
    return datetime.date(a, b, c) if s[4] in "-/" else datetime.date(c, b, a)


def _date(s: str) -> bool:
    try:
        return bool(_parsed(s))
    except ValueError:
        return False


# Formats. A run of digits and what may stand between them is looked at more closely.
RUN = re.compile(r"[+(0-9][0-9+(). /\-]{6,}")
IBAN = re.compile(r"(?<![^\W_])[A-Z]{2}[0-9]{2}[A-Z0-9]{11,30}(?![^\W_])")
IBAN_GROUPS = re.compile(r"(?<![^\W_])[A-Z]{2}[0-9]{2}([ \-])[A-Z0-9]{4}(?:\1[A-Z0-9]{4}){1,6}(?:\1[A-Z0-9]{1,4})?(?![^\W_])")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"@[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)+")
#: A date may be followed by T and a time.
INSIDE = re.compile(
    r"(?<![^\W_])(?:(?P<ip>(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?!\.?[0-9]))|(?P<date>(?<![0-9/\-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}(?=T[0-9]{2}:?[0-9]{2}|(?![^\W_]))|[0-9]{4}/[0-9]{2}/[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}-[0-9]{2}-[0-9]{4})(?![0-9/\-]))"
    r"|(?P<ssn>(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-]))|(?P<phone>\+[1-9][0-9]{7,14}(?![0-9])|(?:\+[0-9]{1,3}[ .\-]?)?(?:\([0-9]{2,4}\)[ .\-]?|(?<![0-9])[0-9]{3}[ .\-])[0-9]{3,4}[ .\-][0-9]{4}(?![0-9]))"
    r"|(?P<card>(?<![0-9])[0-9]{13,19}(?![0-9])))"
)
#: Cards in groups, the longer forms first: 4-4-4-4-3, 4-4-4-4 and shorter last groups, 4-6-5, 4-6-4.
CARDS = [re.compile(rf"(?<![^\W_])[0-9]{{4}}([ \-]){form}(?![^\W_])") for form in (r"(?:[0-9]{4}\1){3}[0-9]{1,3}", r"(?:[0-9]{4}\1){2}[0-9]{1,4}", r"[0-9]{6}\1[0-9]{4,5}")]
CHECKS = {"card": lambda s: luhn(_bare(s)), "ip": lambda s: all(x == str(int(x)) and int(x) < 256 for x in s.split(".")), "ssn": _ssn, "date": _date, "phone": lambda s: True}


def _valid(rule: re.Pattern, text: str, kind: str | None, start: int = 0, end: int | None = None) -> Iterator[tuple[int, int, str]]:
    """Valid matches. After one that isn't, the search goes on at its next character, as a valid one may start inside it."""
    end = len(text) if end is None else end
    m = rule.search(text, start, end)
    while m:
        what = kind or m.lastgroup
        ok = CHECKS[what](m[0]) and (what == "date" or not text[m.end() : m.end() + 1].isalnum())
        if ok:
            yield m.start(), m.end(), what
        m = rule.search(text, m.end() if ok else m.start() + 1, end)


def _iban(m: re.Match) -> tuple[int, int, str] | None:
    """The longest whole groups of a match with right check digits."""
    s = m[0]
    while len(_bare(s)) >= 15:
        bare = _bare(s)
        if iban_check(bare[:2], bare[4:]) == bare[2:4]:
            return m.start(), m.start() + len(s), "iban"
        if s == bare:
            break
        s = s.rpartition(m[1])[0]
    return None


def find(text: str | None) -> list[tuple[int, int, str]]:
    """(start, end, kind) of validated values, in order, not overlapping: the one that starts first stays, then the longer."""
    if not text:
        return []
    found = []
    for run in RUN.finditer(text):
        # a time follows the run of its date, so matches may look beyond a run's end but not reach there
        found += [f for f in _valid(INSIDE, text, None, run.start(), min(len(text), run.end() + 6)) if f[1] <= run.end()]
        if run.end() - run.start() >= 15:
            for rule in CARDS:
                found += _valid(rule, text, "card", run.start(), run.end())
    for rule in (IBAN, IBAN_GROUPS):
        m = rule.search(text)
        while m:
            own = _iban(m)
            found += [own] if own else []
            m = rule.search(text, own[1] if own else m.start() + 1)
    at = text.find("@")
    while at >= 0:
        start = at
        while start and text[start - 1] in LOCAL:
            start -= 1
        if start < at and DOMAIN.match(text, at):
            found.append((start, at, "mail"))
        at = text.find("@", at + 1)
    out, end = [], 0
    for f in sorted(found, key=lambda f: (f[0], -f[1])):
        if f[0] >= end:
            out.append(f)
            end = f[1]
    return out


def replace(text: str | None, key: bytes) -> tuple[str | None, list[tuple[int, int, str]]]:
    spans = find(text)
    if not spans:
        return text, spans
    parts, at = [], 0
    for a, b, kind in spans:
        parts += [text[at:a], pseudonym(kind, text[a:b], key)]
        at = b
    return "".join([*parts, text[at:]]), spans


class _Replace:
    def __init__(self, key: bytes):
        self.key = key

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [replace(t.as_py(), self.key) for t in b.column(1)]
            n = [pa.array([sum(s[2] == k for s in g[1]) for g in got], pa.int64()) for k in KINDS]
            spans = pa.array([",".join(f"{k}:{a}:{e}" for a, e, k in g[1]) for g in got], pa.string())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([g[0] for g in got], pa.string()), *n, spans], names=["doc_id", "text", *(f"n_{k}" for k in KINDS), "spans"])


def pseudonymize(docs: DataFrame, key: bytes = b"graphfold") -> DataFrame:
    """doc_id, text with pseudonyms, a count per kind, and spans (kind:start:end in code points of the old text).

    The key is a parameter that production keeps secret. Null and empty texts stay, without spans; each row is treated
    by itself. Spans that overlap: the one that starts first stays."""
    out = f"doc_id long, text string, {', '.join(f'n_{k} long' for k in KINDS)}, spans string"
    return docs.select("doc_id", "text").mapInArrow(_Replace(key), out)
