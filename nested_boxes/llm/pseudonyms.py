"""Format-preserving pseudonyms for personal data, by keyed Feistel permutations.

Found values are validated (checksums, calendar, ranges), mapped to a number of their format's domain, permuted there by
a Feistel network (cycle-walking keeps the result inside the domain) and written back in the same format, so equal values
get equal pseudonyms in every document and different values different ones. Check digits are set anew.

Kinds: email (local part and domain, letter for letter and digit for digit), phone, ip, card (Luhn), iban (mod 97), ssn, date
(1900 to 2099), and credentials: access keys, passwords and tokens after their customary marks.

Defined results: null stays null with no finds; empty texts stay empty; values that fail validation stay; overlapping
finds resolve to the first; repeated rows are treated alike.
"""

from __future__ import annotations

import datetime
import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, StringType, StructField, StructType

from .textcore import named, pieces, prepare, unpacked, with_rest

ROUNDS = 8
DAY_ONE = datetime.date(1900, 1, 1).toordinal()
DAYS = datetime.date(2099, 12, 31).toordinal() - DAY_ONE + 1

NUMBER = re.compile(
    r"(?<![0-9A-Za-z.+])(?:"
    r"(?P<date>[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})"
    r"|(?P<ip>[0-9]{1,3}(?:\.[0-9]{1,3}){3})"
    r"|(?P<ssn>[0-9]{3}-[0-9]{2}-[0-9]{4})"
    r"|(?P<phone>\+?[0-9]{1,3}[ .-]?\([0-9]{3}\)[ .-]?[0-9]{3}[ .-][0-9]{4}|\+?(?:[0-9]{1,3}[ .-])?[0-9]{3}[ .-][0-9]{3}[ .-][0-9]{4}|\([0-9]{3}\) ?[0-9]{3}[ .-][0-9]{4}|\+[0-9]{8,15})"
    r"|(?P<card>[0-9](?:[ -]?[0-9]){12,18})"
    r")(?![0-9A-Za-z]|\.[0-9])"
)
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)*\.[A-Za-z]{2,}")
MARKED = re.compile(r"(?P<key>AKIA[0-9A-Z]{16}(?![0-9A-Z]))|(?P<iban>[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?)(?![0-9A-Za-z])|(?:password|passwd|secret|token|api_key)(?: ?[=:] ?\"?)(?P<secret>[0-9A-Za-z]{8,})")
#: A cheap test that a text can hold a marked value at all.
MARKS = re.compile(r"AKIA|passw|secret|token|api_key|[A-Z]{2}[0-9]{2}")


def permute(value: int, size: int, key: bytes, tweak: str) -> int:
    """A keyed permutation of range(size)."""
    if size < 2:
        return value
    half = max(1, ((size - 1).bit_length() + 1) // 2)
    mask, width = (1 << half) - 1, half // 8 + 1
    while True:
        left, right = value >> half, value & mask
        for turn in range(ROUNDS):
            noise = hashlib.blake2b(right.to_bytes(width, "big") + turn.to_bytes(1, "big") + tweak.encode(), key=key, digest_size=min(64, width + 1)).digest()
            left, right = right, left ^ (int.from_bytes(noise, "big") & mask)
        value = left << half | right
        if value < size:
            return value


def by_class(text: str, key: bytes, tweak: str) -> str:
    """Permutes letters among letters of their case and digits among digits, jointly; other characters stay."""
    value, size, bases = 0, 1, []
    for c in text:
        base, zero = (10, 48) if "0" <= c <= "9" else (26, 97) if "a" <= c <= "z" else (26, 65) if "A" <= c <= "Z" else (0, 0)
        bases.append((base, zero, c))
        if base:
            value, size = value * base + ord(c) - zero, size * base
    value = permute(value, size, key, f"{tweak}:{''.join(str(b) for b, _, _ in bases)}")
    out = []
    for base, zero, c in reversed(bases):
        if base:
            value, digit = divmod(value, base)
            out.append(chr(zero + digit))
        else:
            out.append(c)
    return "".join(reversed(out))


def put_digits(form: str, digits: str) -> str:
    """`form` with its digits replaced in turn."""
    own = iter(digits)
    return "".join(next(own) if c.isdigit() else c for c in form)


def _digits(text: str) -> str:
    return "".join(c for c in text if c.isdigit())


def luhn(digits: str) -> int:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 if d > 9 else d
    return total % 10


def _card(text: str, key: bytes) -> str | None:
    d = _digits(text)
    if not 13 <= len(d) <= 19 or d[0] == "0":
        return None
    if luhn(d):
        return None
    middle = str(permute(int(d[1:-1]), 10 ** (len(d) - 2), key, f"card{len(d)}{d[0]}")).zfill(len(d) - 2)
    return put_digits(text, d[0] + middle + str((10 - luhn(d[0] + middle + "0")) % 10))


def _account(text: str, key: bytes) -> str | None:
    d = _digits(text)
    return put_digits(text, str(permute(int(d), 10 ** len(d), key, f"number{len(d)}")).zfill(len(d)))


def _ip(text: str, key: bytes) -> str | None:
    parts = [int(p) for p in text.split(".")]
    if max(parts) > 255:
        return None
    v = permute(int.from_bytes(bytes(parts), "big"), 1 << 32, key, "ip")
    return ".".join(str(b) for b in v.to_bytes(4, "big"))


def _ssn(text: str, key: bytes) -> str | None:
    def valid(d: str) -> bool:
        return d[:3] not in ("000", "666") and d[0] != "9" and d[3:5] != "00" and d[5:] != "0000"

    d = _digits(text)
    if not valid(d):
        return None
    while True:  # walks along the permutation's cycle to the next valid number
        d = str(permute(int(d), 10**9, key, "ssn")).zfill(9)
        if valid(d):
            return put_digits(text, d)


def _phone(text: str, key: bytes) -> str | None:
    d = _digits(text)
    keep = max(0, len(d) - 10) if text[0] == "+" or len(d) > 10 else 0
    tail = str(permute(int(d[keep:]), 10 ** (len(d) - keep), key, f"phone{len(d) - keep}")).zfill(len(d) - keep)
    return put_digits(text, d[:keep] + tail)


def _date(text: str, key: bytes) -> str | None:
    a = [int(x) for x in re.split(r"[-/.]", text)]
    iso = text[4] == "-"
    for year, month, day in [(a[0], a[1], a[2])] if iso else [(a[2], a[1], a[0]), (a[2], a[0], a[1])]:
        try:
            number = datetime.date(year, month, day).toordinal() - DAY_ONE
        except ValueError:
            continue
        if not 0 <= number < DAYS:
            return None
        new = datetime.date.fromordinal(permute(number, DAYS, key, "date") + DAY_ONE)
        if iso:
            return f"{new.year:04d}-{new.month:02d}-{new.day:02d}"
        first, second = (new.day, new.month) if (month, day) == (a[1], a[0]) else (new.month, new.day)
        return f"{first:02d}{text[2]}{second:02d}{text[5]}{new.year:04d}"
    return None


def _iban(text: str, key: bytes) -> str | None:
    d = text.replace(" ", "")
    if not 15 <= len(d) <= 34 or int("".join(str(int(c, 36)) for c in d[4:] + d[:4])) % 97 != 1:
        return None
    body = by_class(d[4:], key, f"iban{d[:2]}")
    check = 98 - int("".join(str(int(c, 36)) for c in body + d[:2] + "00")) % 97
    own = iter(d[:2] + f"{check:02d}" + body)
    return "".join(c if c == " " else next(own) for c in text)


def _secret(text: str, key: bytes) -> str | None:
    """Digits and letters among themselves; hexadecimal stays hexadecimal."""
    if re.fullmatch("[0-9a-f]+", text):
        return format(permute(int(text, 16), 16 ** len(text), key, f"hex{len(text)}"), f"0{len(text)}x")
    return by_class(text, key, "secret")


def _email(text: str, key: bytes) -> str | None:
    """Local part and domain, each in its classes of characters; the top-level domain stays."""
    local, _, domain = text.rpartition("@")
    labels, _, top = domain.rpartition(".")
    return f"{by_class(local, key, 'email')}@{by_class(labels, key, 'domain')}.{top}"


KINDS: dict[str, Callable[[str, bytes], str | None]] = {"date": _date, "ip": _ip, "ssn": _ssn, "phone": _phone, "card": _card, "iban": _iban, "secret": _secret, "key": lambda t, k: "AKIA" + by_class(t[4:], k, "key"), "email": _email}


def finds(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of candidate values, in order and without overlap."""
    out: list[tuple[int, int, str]] = []
    at = text.find("@")
    while at >= 0:
        left, right = at, DOMAIN.match(text, at + 1)
        while right and left and text[left - 1] in LOCAL:
            left -= 1
        if right and left < at:
            out.append((left, right.end(), "email"))
        at = text.find("@", at + 1)
    if MARKS.search(text):
        for m in MARKED.finditer(text):
            out.append((*m.span(m.lastgroup), m.lastgroup))
    out += [(*m.span(), m.lastgroup) for m in NUMBER.finditer(text)]
    out.sort(key=lambda x: (x[0], -x[1]))
    kept: list[tuple[int, int, str]] = []
    for x in out:
        if not kept or x[0] >= kept[-1][1]:
            kept.append(x)
    return kept


def pseudonymise(text: str, key: bytes) -> tuple[str, list[str]]:
    """The text with pseudonyms, and the kinds replaced, in order."""
    left, out, kinds = 0, [], []
    for start, end, kind in finds(text):
        new = KINDS[kind](text[start:end], key)
        if new is not None:
            out += [text[left:start], new]
            left = end
            kinds.append(kind)
    return "".join([*out, text[left:]]) if kinds else text, kinds


def hide_private(docs: DataFrame, key: bytes, text: str = "text", kinds_as: str = "__kinds") -> DataFrame:
    """All columns, the text with pseudonyms, plus the kinds replaced as array<string> (a column of that name is replaced)."""
    prepare(docs.sparkSession)
    both = with_rest(docs, text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in pieces(batches, "text"):
            new, kinds = [], []
            for t in part.column(0).to_pylist():
                a, b = (None, []) if t is None else pseudonymise(t, key)
                new.append(a)
                kinds.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(new, pa.string()), part.column(1), pa.array(kinds, pa.list_(pa.string()))], ["text", "rest", "kinds"])

    hidden = both.mapInArrow(run, StructType([*both.schema.fields, StructField("kinds", ArrayType(StringType()))]))
    return hidden.select(*(c for c, name in zip(unpacked(docs, text), docs.columns, strict=True) if name.lower() != kinds_as.lower()), F.col("kinds").alias(kinds_as))


def digest(hidden: DataFrame, doc_id: str = "doc_id", text: str = "text", kinds_as: str = "__kinds") -> DataFrame:
    kinds = named(kinds_as)
    return hidden.select(named(doc_id).alias("doc_id"), F.size(kinds).cast("long").alias("n_replaced"), F.concat_ws(",", F.array_sort(F.array_distinct(kinds))).alias("kinds"), named(text).alias("text"))
