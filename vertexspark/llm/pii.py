"""Personal data replaced by format-preserving pseudonyms.

Numbers and dates are found by pattern and validated (check digits, ranges,
calendar), then permuted within their own format by a keyed Feistel network, so
that a value always becomes the same other value of the same form: equal values
stay linked across documents, and the pseudonym passes the same validation.
E-mail addresses, keys and passwords are permuted character class by character
class in the same way.

Defined results: null texts stay null; texts of any length are searched whole;
repeated rows are changed alike; an empty table gives an empty result; extra
columns are kept by :func:`pseudonymise`, and columns of the result's names are
replaced.
"""

from __future__ import annotations

import calendar
import datetime
import hashlib
import math
import re
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from vertexspark.llm.common import annotate

ROUNDS = 8
PIECE = 48  # characters permuted in one go: halves stay below the 128 bits of a round
KEY = b"change this key"  # where neither a caller nor the session names one, as in tests
KEY_SETTING = "spark.vertexspark.pii.key"
DIGITS = "0123456789"
LOWER = "abcdefghijklmnopqrstuvwxyz"
UPPER = LOWER.upper()


class Feistel:
    """Keyed permutations of {0 .. size-1}."""

    def __init__(self, key: bytes = KEY):
        self.key = key

    def _round(self, tweak: bytes, k: int, half: int, modulus: int) -> int:
        raw = hashlib.blake2b(b"%d:%d:%s" % (k, half, tweak), key=self.key[:64], digest_size=16).digest()
        return int.from_bytes(raw, "big") % modulus

    def permute(self, value: int, size: int, tweak: bytes) -> int:
        """An alternating network over the smallest a*b >= size, walked until it lands inside."""
        if size < 2:
            return value
        a = math.isqrt(size - 1) + 1
        b = -(-size // a)
        while True:
            left, right = divmod(value, b)
            for k in range(ROUNDS):
                if k % 2 == 0:
                    left = (left + self._round(tweak, k, right, a)) % a
                else:
                    right = (right + self._round(tweak, k, left, b)) % b
            value = left * b + right
            if value < size:
                return value

    def restore(self, value: int, size: int, tweak: bytes) -> int:
        """Inverse of :meth:`permute`."""
        if size < 2:
            return value
        a = math.isqrt(size - 1) + 1
        b = -(-size // a)
        while True:
            left, right = divmod(value, b)
            for k in reversed(range(ROUNDS)):
                if k % 2 == 0:
                    left = (left - self._round(tweak, k, right, a)) % a
                else:
                    right = (right - self._round(tweak, k, left, b)) % b
            value = left * b + right
            if value < size:
                return value

    def spelled(self, text: str, tweak: bytes, undo: bool = False) -> str:
        """Permute the letters and digits of a text within their classes, or undo that; the rest stays."""
        size, value = 1, 0
        classes = [next((c for c in (DIGITS, LOWER, UPPER) if x in c), None) for x in text]
        for x, c in zip(text, classes, strict=True):
            if c:
                value, size = value * len(c) + c.index(x), size * len(c)
        value = (self.restore if undo else self.permute)(value, size, tweak)
        out = []
        for x, c in zip(reversed(text), reversed(classes), strict=True):
            if c:
                value, k = divmod(value, len(c))
                x = c[k]
            out.append(x)
        return "".join(reversed(out))

    def long(self, text: str, tweak: bytes, undo: bool = False) -> str:
        """:meth:`spelled` in pieces, for texts of any length; a piece depends on the pseudonym before it."""
        out, last = [], ""
        for at in range(0, len(text), PIECE):
            part = text[at : at + PIECE]
            out.append(self.spelled(part, tweak + last.encode("utf-8", "surrogatepass"), undo))
            last = part if undo else out[-1]
        return "".join(out)

    def digits(self, text: str, tweak: bytes) -> str:
        """Permute the digits of a text; its other characters stay in place."""
        own = "".join(x for x in text if x in DIGITS)
        new = iter(str(self.permute(int(own), 10 ** len(own), tweak)).zfill(len(own))) if own else iter("")
        return "".join(next(new) if x in DIGITS else x for x in text)


def luhn(digits: str) -> bool:
    total = 0
    for k, x in enumerate(reversed(digits)):
        d = int(x) * (1 + k % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _card(f: Feistel, m: re.Match) -> str | None:
    own = re.sub(r"\D", "", m[0])
    if not 13 <= len(own) <= 19:
        return None
    body = own[1:-1]  # the first digit names the kind of card
    new = own[0] + f.digits(body, b"card%d" % len(own))
    check = next(c for c in DIGITS if luhn(new + c)) if luhn(own) else f.digits(own[-1], b"tail" + new.encode())
    spread = iter(new + check)
    return "".join(next(spread) if x in DIGITS else x for x in m[0])


def _iban_number(text: str) -> int:
    return int("".join(str(int(x, 36)) for x in text))


def _iban(f: Feistel, m: re.Match) -> str | None:
    own = m[0].replace(" ", "")
    if not 15 <= len(own) <= 34:
        return None
    valid = _iban_number(own[4:] + own[:4]) % 97 == 1
    body = f.spelled(own[4:], b"iban" + own[:2].encode())
    check = f"{98 - _iban_number(body + own[:2] + '00') % 97:02d}" if valid else f.digits(own[2:4], b"check" + body.encode())
    spread = iter(own[:2] + check + body)
    return "".join(next(spread) if x != " " else x for x in m[0])


def _spaced_iban(f: Feistel, m: re.Match) -> str | None:
    """In groups of four; groups that follow a valid number are not part of it."""
    groups = m[0].split(" ")
    for n in range(len(groups), 3, -1):
        part = " ".join(groups[:n])
        own = part.replace(" ", "")
        if 15 <= len(own) <= 34 and _iban_number(own[4:] + own[:4]) % 97 == 1:
            return _iban(f, re.match(".*", part)) + m[0][len(part) :]
    return None


def _ip(f: Feistel, m: re.Match) -> str | None:
    parts = [int(x) for x in m[0].split(".")]
    if max(parts) > 255:
        return None
    value = 0
    for x in parts:
        value = value * 256 + x
    value = f.permute(value, 1 << 32, b"ip")
    return ".".join(str(value >> s & 255) for s in (24, 16, 8, 0))


def _phone(f: Feistel, m: re.Match) -> str | None:
    head, tail = re.match(r"(\+\d{1,3}[ .-]?)?(.*)", m[0], re.S).groups()
    n = sum(x in DIGITS for x in tail)
    if not (7 if head or "(" in tail else 10) <= n <= 12:  # short numbers need a prefix or an area code
        return None
    return (head or "") + f.digits(tail, b"phone")


def _ssn(f: Feistel, m: re.Match) -> str | None:
    area, group, serial = (int(x) for x in m[0].split("-"))
    if not (1 <= area <= 899 and area != 666 and group and serial):
        return None
    place = ((area - 1 - (area > 666)) * 99 + group - 1) * 9999 + serial - 1
    place = f.permute(place, 898 * 99 * 9999, b"ssn")
    place, serial = divmod(place, 9999)
    area, group = divmod(place, 99)
    area += 1
    return f"{area + (area >= 666):03d}-{group + 1:02d}-{serial + 1:04d}"


_FIRST, _LAST = datetime.date(1900, 1, 1).toordinal(), datetime.date(2099, 12, 31).toordinal()


def _day(f: Feistel, year: int, month: int, day: int) -> datetime.date | None:
    if not (1900 <= year <= 2099 and 1 <= month <= 12 and 1 <= day <= calendar.monthrange(year, month)[1]):
        return None
    at = datetime.date(year, month, day).toordinal() - _FIRST
    return datetime.date.fromordinal(_FIRST + f.permute(at, _LAST - _FIRST + 1, b"date"))


def _iso(f: Feistel, m: re.Match) -> str | None:
    new = _day(f, int(m[0][:4]), int(m[0][5:7]), int(m[0][8:]))
    return new and f"{new.year:04d}{m[0][4]}{new.month:02d}{m[0][4]}{new.day:02d}"


def _slashed(f: Feistel, m: re.Match) -> str | None:
    """Day first, or month first where only that is a date."""
    sep = re.search(r"\D", m[0])[0]
    a, b, year = (int(x) for x in m[0].split(sep))
    if new := _day(f, year, b, a):
        return f"{new.day:02d}{sep}{new.month:02d}{sep}{new.year:04d}"
    new = _day(f, year, a, b)
    return new and f"{new.month:02d}{sep}{new.day:02d}{sep}{new.year:04d}"


def _mail(f: Feistel, m: re.Match) -> str | None:
    name, _, host = m[0].rpartition("@")
    stem, dot, top = host.rpartition(".")
    return f"{f.long(name, b'mail')}@{f.long(stem, b'host')}{dot}{top}"


def _secret(f: Feistel, m: re.Match) -> str | None:
    return m[1] + f.long(m[2], b"secret")


#: What follows the name: to the closing quote if there is one, else a word.
_VALUE = (
    r"(?<!\\\")(?<=\")(?:\\.|[^\"\\\n])+(?=\")|(?<!\\')(?<=')(?:\\.|[^'\\\n])+(?=')"
    r"|(?<=\\\")[^\"\n]+(?=\")|(?<=\\')[^'\n]+(?=')|[^\s,;\"']+"
)


#: kind, pattern, pseudonym; earlier kinds win where two begin at the same place.
KINDS: list[tuple[str, str, Callable[[Feistel, re.Match], str | None]]] = [
    # tried only where a run of name characters begins, so that a long run is read once
    ("email", r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}", _mail),
    ("secret", r"((?i:password|passwd|secret|token|api[_-]?key)(?:\\?[\"'])?\s*[=:]\s*(?:\\?[\"'])?|AKIA(?=[A-Z0-9]{16}\b)|gh[opsu]_(?=\w{20})|sk-(?=\w{20}))(" + _VALUE + ")", _secret),
    ("iban", r"\b[A-Z]{2}\d{2}[A-Z0-9]{11,30}\b", _iban),
    ("iban", r"\b[A-Z]{2}\d{2}(?: [A-Z0-9]{4}){2,7}(?: [A-Z0-9]{1,3})?\b", _spaced_iban),
    ("date", r"(?<![\d./-])\d{4}([-/.])\d{2}\3\d{2}(?![\d/-])", _iso),
    ("date", r"(?<![\d./-])\d{1,2}([-/.])\d{1,2}\4\d{4}(?![\d/-])", _slashed),
    ("ssn", r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])", _ssn),
    ("ip", r"(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d]|\.\d)", _ip),
    ("card", r"(?<![\d+])\d(?:[ -]?\d){12,18}(?!\d)", _card),
    ("phone", r"(?<![\w+])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\) ?|\d{2,4}[ .-])(?:\d{2,4}[ .-]){0,3}\d{3,4}(?![\w])|\+\d{8,15}(?!\d)", _phone),
]
#: Every pattern above needs one of these, so a text without them holds nothing to replace.
_HINT = re.compile(r"[0-9@]|passw|secret|token|api|AKIA|gh[opsu]_|sk-", re.IGNORECASE)


class Scrubber:
    def __init__(self, key: bytes = KEY):
        self.feistel = Feistel(key)
        self.names = [f"k{i}" for i in range(len(KINDS))]
        numbered = []
        for i, (_, pattern, _) in enumerate(KINDS):
            # a back reference counts groups of its own kind: name what it refers to
            own = re.sub(r"\(\[-/\.\]\)", f"(?P<s{i}>[-/.])", pattern)
            own = re.sub(r"\\[34]", f"(?P=s{i})", own)
            numbered.append(f"(?P<k{i}>{own})")
        self.pattern = re.compile("|".join(numbered))
        self.single = [re.compile(re.sub(r"\\[34]", r"\\1", p)) for _, p, _ in KINDS]

    def __call__(self, text: str | None) -> tuple[str | None, list[dict]]:
        """The text with pseudonyms, and what was replaced: kind, start, end (in the given text), pseudonym."""
        if text is None or not _HINT.search(text):
            return text, []
        out, spans, done, at = [], [], 0, 0
        while m := self.pattern.search(text, at):
            i = int(m.lastgroup[1:]) if m.lastgroup and m.lastgroup[0] == "k" else next(k for k, n in enumerate(self.names) if m[n] is not None)
            kind, _, pseudonym = KINDS[i]
            one = self.single[i].match(text, m.start())
            new = pseudonym(self.feistel, one) if one else None
            if new is None:
                at = m.start() + 1
                while at < len(text) and text[at].isalnum() and text[at - 1].isalnum():
                    at += 1
                continue
            out += [text[done : m.start()], new]
            spans.append({"kind": kind, "start": m.start(), "end": m.end(), "pseudonym": new})
            done = at = m.end()
        return "".join(out) + text[done:], spans


SPANS = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType()), T.StructField("pseudonym", T.StringType())]))


def pseudonymise(docs: DataFrame, key: bytes = KEY, text: str = "text", spans: str | None = "pii") -> DataFrame:
    """``docs`` with pseudonyms in the text and, if wanted, a column that lists them."""

    def start():
        scrub = Scrubber(key)

        def work(values: list) -> list:
            pairs = [scrub(v) for v in values]
            return [[p[0] for p in pairs], *([[p[1] for p in pairs]] if spans else [])]

        return work

    fields = [T.StructField(text, T.StringType()), *([T.StructField(spans, SPANS)] if spans else [])]
    out = annotate(docs, text, fields, start)
    return out.select(*docs.columns, *([spans] if spans and spans not in docs.columns else []))


def key_of(spark) -> bytes:
    """The secret key that the session names, else the public one."""
    named = spark.conf.get(KEY_SETTING, None)
    return named.encode() if named else KEY


def op7(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = pseudonymise(docs, key_of(spark))
    return out.select("doc_id", "text", F.size("pii").cast("long").alias("n_pii"), F.transform("pii", lambda x: x["kind"]).alias("kinds"))
