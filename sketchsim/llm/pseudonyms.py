"""Format-preserving pseudonyms for personal data.

A value that validates (a card number by its check digit, an IBAN by its remainder, a
date by the calendar, an address by its octets, ...) is turned into an integer of its
own format, sent through a keyed Feistel permutation of exactly that format's values,
and written back.  Being a permutation, it maps equal values to equal pseudonyms and
different ones to different ones, in every document; check digits come out valid and
dates are dates.  Values that do not validate stay as they are.

Null text stays null and has no pseudonyms; empty and very long texts are handled
whole; repeated rows, rows with null ids and other columns pass unchanged; an empty table
gives an empty one.  Where the table has a column of the name given for the counts, that
column is replaced.

The key is the caller's secret: with it, and only with it, `back` undoes the pseudonyms.
"""

from __future__ import annotations

import datetime
import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices

#: Session setting that holds the secret key, and the stand-in used where it is unset.
KEY_SETTING, TEST_KEY = "spark.sketchsim.pseudonym.key", b"replace this key"
ROUNDS = 8
KINDS = ("email", "iban", "ipv4", "phone", "date", "ssn", "card")

_PATTERN = re.compile(
    r"(?P<email>(?<![\w.%+-])\w[\w.%+-]*@[^\W_](?:[\w-]*[^\W_])?(?:\.[^\W_](?:[\w-]*[^\W_])?)+)"
    r"|(?P<iban>(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:[A-Z0-9]{11,30}|(?: [A-Z0-9]{4}){2,7}(?: [A-Z0-9]{1,3})?)(?![A-Za-z0-9]))"
    r"|(?P<ipv4>(?<![0-9A-Za-z.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9A-Za-z]|\.[0-9]))"
    r"|(?P<phone>(?<![0-9A-Za-z+])(?:\+1[ .-]?(?:\([0-9]{3}\)|[0-9]{3})[ .-]?[0-9]{3}[ .-]?[0-9]{4}|\+[0-9][0-9 ().-]{6,18}[0-9]|\([0-9]{3}\) ?[0-9]{3}-[0-9]{4}|[0-9]{3}-[0-9]{3}-[0-9]{4}|0[1-9][0-9]{1,4}[ /-][0-9]{5,8})(?![0-9A-Za-z]|[.-][0-9]))"
    r"|(?P<date>(?<![0-9A-Za-z./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9A-Za-z/]|[.-][0-9]))"
    r"|(?P<ssn>(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z]|-[0-9]))"
    r"|(?P<card>(?<![0-9A-Za-z])(?:[0-9]{13,19}|[0-9]{4}(?P<gap4>[ -])[0-9]{4}(?P=gap4)[0-9]{4}(?P=gap4)[0-9]{1,7}|[0-9]{4}(?P<gap6>[ -])[0-9]{6}(?P=gap6)[0-9]{5})(?![0-9A-Za-z]))"
)


class Feistel:
    """Keyed permutations of [0, size).  The halves of an even number of bits swap
    through a keyed hash; values outside the range walk on along their cycle."""

    def __init__(self, key: bytes) -> None:
        self.key = hashlib.blake2b(key, digest_size=32).digest()

    def _once(self, x: int, half: int, tweak: bytes, back: bool) -> int:
        mask = (1 << half) - 1
        left, right = x >> half, x & mask
        size = max(8, -(-half // 8))
        for r in reversed(range(ROUNDS)) if back else range(ROUNDS):
            seen = left if back else right
            data = bytes([r]) + tweak + b"\0" + seen.to_bytes(-(-half // 8) or 1, "big")
            mix = b"".join(hashlib.blake2b(data + bytes([i]), key=self.key, digest_size=min(64, size)).digest() for i in range(-(-size // 64)))
            mix = int.from_bytes(mix, "big") & mask
            left, right = (right ^ mix, left) if back else (right, left ^ mix)
        return left << half | right

    def permute(self, x: int, size: int, tweak: str, valid: Callable[[int], bool] = lambda _: True, back: bool = False) -> int:
        """Image of x within the values below `size` that are `valid` (x is one)."""
        if size < 2:
            return x
        half = -(-(size - 1).bit_length() // 2) or 1
        label = f"{tweak}/{size}".encode()
        while True:
            x = self._once(x, half, label, back)
            if x < size and valid(x):
                return x


def _luhn(digits: str) -> int:
    """The sum that a valid number leaves at zero modulo ten."""
    d = [int(c) for c in reversed(digits)]
    return (sum(d[::2]) + sum(2 * x - 9 * (x > 4) for x in d[1::2])) % 10


def _relaid(text: str, digits: str) -> str:
    """`digits` in the places where text has digits."""
    it = iter(digits)
    return "".join(next(it) if "0" <= c <= "9" else c for c in text)


_ALPHABETS = {c: s for s in ("0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ") for c in s}


def _mixed(f: Feistel, text: str, kind: str, back: bool) -> str:
    """Permute letters and digits of a text, each within its own alphabet, as one number."""
    x, size = 0, 1
    for c in text:
        if s := _ALPHABETS.get(c):
            x, size = x * len(s) + s.index(c), size * len(s)
    shape = "".join("9" if c.isdigit() else "a" if c.islower() else "A" if c in _ALPHABETS else c for c in text)
    x = f.permute(x, size, f"{kind}:{shape}", back=back)
    out = []
    for c in reversed(text):
        if s := _ALPHABETS.get(c):
            x, r = divmod(x, len(s))
            c = s[r]
        out.append(c)
    return "".join(reversed(out))


def _email(f: Feistel, v: str, back: bool) -> str:
    local, _, domain = v.partition("@")
    return f"{_mixed(f, local, 'email', back)}@{domain}"


def _iban_rest(v: str) -> int:
    return int("".join(str(int(c, 36)) for c in v[4:] + v[:4])) % 97


def _iban(f: Feistel, v: str, back: bool) -> str:
    flat = v.replace(" ", "")
    if not 15 <= len(flat) <= 34 or _iban_rest(flat) != 1:
        head, gap, tail = v.rpartition(" ")  # groups that follow may not belong to it
        return _iban(f, head, back) + gap + tail if head else v
    body = flat[:2] + "00" + _mixed(f, flat[4:], "iban", back)
    out = iter(flat[:2] + f"{98 - _iban_rest(body):02d}" + body[4:])
    return "".join(c if c == " " else next(out) for c in v)


def _ipv4(f: Feistel, v: str, back: bool) -> str:
    parts = v.split(".")
    if any(int(p) > 255 or (p != "0" and p[0] == "0") for p in parts):
        return v
    x = f.permute(int.from_bytes(bytes(map(int, parts)), "big"), 1 << 32, "ipv4", back=back)
    return ".".join(map(str, x.to_bytes(4, "big")))


def _phone(f: Feistel, v: str, back: bool) -> str:
    digits = re.sub("[^0-9]", "", v)
    if not 8 <= len(digits) <= 15:
        return v
    keep = 1 if v[0] in "+0" else 0
    if len(digits) == 10 + keep and digits[:keep] in ("", "1"):
        plan = lambda x: x // 10**9 >= 2 and x // 10**6 % 10 >= 2  # noqa: E731  area and exchange start at 2
        x = int(digits[keep:])
        ok = plan(x)
        y = f.permute(x, 10**10, "phone", lambda z: plan(z) == ok, back)
        return _relaid(v, digits[:keep] + f"{y:010d}")
    n = len(digits) - keep
    return _relaid(v, digits[:keep] + f"{f.permute(int(digits[keep:]), 10**n, f'phone{digits[:keep]}', back=back):0{n}d}")


#: Dates of these years are permuted among themselves, all others among the rest.
_FIRST, _LAST, _END = datetime.date(1900, 1, 1).toordinal(), datetime.date(2099, 12, 31).toordinal(), datetime.date.max.toordinal()


def _date(f: Feistel, v: str, back: bool) -> str:
    a = [int(x) for x in re.split("[-./]", v)]
    mark = v[2] if v[2] in "./" else "-"
    orders = [(0, 1, 2)] if mark == "-" else [(2, 1, 0), (2, 0, 1)] if mark == "/" else [(2, 1, 0)]
    for y, m, d in orders:  # month first only where day first is no date
        try:
            day = datetime.date(a[y], a[m], a[d]).toordinal()
        except ValueError:
            continue
        usual = _FIRST <= day <= _LAST
        lo, hi = (_FIRST, _LAST) if usual else (1, _END)

        def valid(x: int, lo=lo, usual=usual, late=(y, m) == (2, 0)) -> bool:
            return (usual or not _FIRST <= lo + x <= _LAST) and not (late and datetime.date.fromordinal(lo + x).day <= 12)

        new = datetime.date.fromordinal(lo + f.permute(day - lo, hi - lo + 1, f"date{mark}{m}", valid, back))
        out = {y: f"{new.year:04d}", m: f"{new.month:02d}", d: f"{new.day:02d}"}
        return mark.join(out[i] for i in range(3))
    return v


def _ssn(f: Feistel, v: str, back: bool) -> str:
    issued = lambda x: 0 < x // 10**6 < 900 and x // 10**6 != 666 and x // 10**4 % 100 and x % 10**4
    x = int(v.replace("-", ""))
    return _relaid(v, f"{f.permute(x, 10**9, 'ssn', lambda z: bool(issued(z)), back):09d}") if issued(x) else v


def _card(f: Feistel, v: str, back: bool) -> str:
    digits = re.sub("[^0-9]", "", v)
    if _luhn(digits):
        return v
    n = len(digits) - 1
    body = f"{f.permute(int(digits[:n]), 10**n, 'card', back=back):0{n}d}"
    return _relaid(v, body + str(-_luhn(body + "0") % 10))


_RULES: dict[str, Callable[[Feistel, str, bool], str]] = {
    "email": _email, "iban": _iban, "ipv4": _ipv4, "phone": _phone, "date": _date, "ssn": _ssn, "card": _card,
}


def session_key(spark: SparkSession) -> bytes:
    """The key in the session's settings; a stand-in that protects nothing where unset."""
    own = spark.conf.get(KEY_SETTING, None)
    return own.encode() if own else TEST_KEY


def pseudonymise(text: str, key: bytes, back: bool = False) -> tuple[str, dict[str, int]]:
    """The text with pseudonyms and their count by kind; `back` undoes it."""
    f, counts = Feistel(key), dict.fromkeys(KINDS, 0)

    def swap(m: re.Match) -> str:
        kind, old = next(k for k in KINDS if m[k]), m.group()
        new = _RULES[kind](f, old, back)
        counts[kind] += new != old
        return new

    return _PATTERN.sub(swap, text), counts


def pseudonymise_texts(docs: DataFrame, key: bytes, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """docs with its texts pseudonymised; count_col, if named, holds replacements by kind,
    as the last column.

    One pass without shuffle: texts without a digit or an at sign are passed through
    as they came, in Arrow."""
    if count_col:
        docs = docs.drop(count_col)
    at, out = docs.columns.index(text_col), docs.schema
    if count_col:
        out = docs.withColumn(count_col, F.create_map().cast("map<string,int>")).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 512):
            col = batch.column(at)
            might = pc.fill_null(pc.match_substring_regex(col, "[0-9@]"), False).to_pylist()
            texts, tallies = col.to_pylist() if any(might) else None, [{}] * len(col)
            if texts is not None:
                tallies = []
                for i, m in enumerate(might):
                    got: dict[str, int] = {}
                    if m:
                        texts[i], got = pseudonymise(texts[i], key)
                    tallies.append({k: n for k, n in got.items() if n})
                col = pa.array(texts, col.type)
            columns = [*batch.columns]
            columns[at] = col
            if count_col:
                columns.append(pa.array([list(t.items()) for t in tallies], pa.map_(pa.string(), pa.int32())))
            yield pa.RecordBatch.from_arrays(columns, names=out.names)

    return docs.mapInArrow(run, out)
