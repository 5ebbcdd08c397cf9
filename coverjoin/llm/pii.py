"""Format-preserving pseudonyms by a keyed Feistel permutation.

A value that passes its check (Luhn, mod 97, ranges, calendar) is permuted among the valid values of its own format, so a
card stays a card and a date a date, and equal values get equal pseudonyms in every document. With the key the
permutation can be undone. Digits and letters of identifiers without a check (mail names, secrets) are permuted in place.
Where values of several kinds overlap, the one that starts first counts, of those the first kind in the order of the pattern;
a run of 32 to 64 hexadecimal digits counts as a secret by its form alone. A value that fails its check stays as it is.
A null text stays null, an empty one empty; null ids pass; texts of any length are searched whole; rows are independent, so
repeated rows give repeated results; other columns aren't read; an empty table gives no rows.
"""

from __future__ import annotations

import datetime
import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import id_text, small_batches

ROUNDS = 8
KINDS = ("card", "iban", "ssn", "phone", "ip", "date", "email", "secret")
SCHEMA = "doc_id long, n_private long, kinds string, text string"


class Feistel:
    """A keyed permutation of 0 .. size-1: an unbalanced Feistel network over two factors, walked until it lands inside."""

    def __init__(self, key: bytes, tweak: str, size: int):
        self.size, self.left = size, max(1, int(size**0.5))
        while self.left * self.left < size:
            self.left += 1
        self.right = -(-size // self.left)
        self.base = hashlib.blake2b(tweak.encode(), key=key, digest_size=32)

    def _round(self, i: int, half: int) -> int:
        h = self.base.copy()
        h.update(b"%d:%d" % (i, half))
        return int.from_bytes(h.digest(), "big")

    def _pass(self, x: int, back: bool) -> int:
        a, b = divmod(x, self.right)
        for i in range(ROUNDS - 1, -1, -1) if back else range(ROUNDS):
            sign = -1 if back else 1
            if i % 2:
                a = (a + sign * self._round(i, b)) % self.left
            else:
                b = (b + sign * self._round(i, a)) % self.right
        return a * self.right + b

    def __call__(self, x: int, back: bool = False) -> int:
        while True:
            x = self._pass(x, back)
            if x < self.size:
                return x


def luhn(digits: str) -> bool:
    return sum(int(d) if i % 2 == 0 else (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)[int(d)] for i, d in enumerate(reversed(digits))) % 10 == 0


def mod97(iban: str) -> int:
    return int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97


def _pour(digits: str, form: str) -> str:
    """Digits into the places that digits have in form."""
    it = iter(digits)
    return "".join(next(it) if c.isdigit() else c for c in form)


class Pseudonyms:
    """What replaces each kind of value under one key."""

    def __init__(self, key: bytes):
        self.key, self.made = key, {}

    def _walk(self, tweak: str, size: int, x: int, fits: Callable[[int], bool], back: bool) -> int:
        if (tweak, size) not in self.made:
            self.made[tweak, size] = Feistel(self.key, tweak, size)
        f = self.made[tweak, size]
        x = f(x, back)
        while not fits(x):
            x = f(x, back)
        return x

    def card(self, v: str, back: bool = False) -> str | None:
        d = re.sub(r"\D", "", v)
        if not 13 <= len(d) <= 19 or len(set(d)) == 1 or not luhn(d):
            return None
        n = len(d) - 7  # the issuer stays, and the check digit follows from the rest
        body = d[:6] + str(self._walk("card", 10**n, int(d[6:-1]), lambda _: True, back)).zfill(n)
        return _pour(body + next(c for c in "0123456789" if luhn(body + c)), v)

    def iban(self, v: str, back: bool = False) -> str | None:
        d = v.replace(" ", "")
        if not 15 <= len(d) <= 34 or mod97(d) != 1:
            return None
        body = d[4:]
        tail = self.spelt("iban", body, back)
        check = 98 - mod97(d[:2] + "00" + tail)
        out = iter(f"{d[:2]}{check:02d}{tail}")
        return "".join(c if c == " " else next(out) for c in v)

    def ssn(self, v: str, back: bool = False) -> str | None:
        d = re.sub(r"\D", "", v)

        def fits(x: int) -> bool:
            area, group, serial = x // 10**6, x // 10**4 % 100, x % 10**4
            return 0 < area < 900 and area != 666 and group > 0 and serial > 0

        return _pour(f"{self._walk('ssn', 10**9, int(d), fits, back):09d}", v) if fits(int(d)) else None

    def phone(self, v: str, back: bool = False) -> str | None:
        d = re.sub(r"\D", "", v)
        lead, d = d[:-10], d[-10:]

        def fits(x: int) -> bool:
            return x >= 2 * 10**9 and x // 10**6 % 10 >= 2

        return _pour(f"{lead}{self._walk('phone', 10**10, int(d), fits, back):010d}", v) if len(d) == 10 and fits(int(d)) else None

    def ip(self, v: str, back: bool = False) -> str | None:
        parts = [int(p) for p in v.split(".")]
        if max(parts) > 255:
            return None
        x = self._walk("ip", 1 << 32, int.from_bytes(bytes(parts), "big"), lambda _: True, back)
        return ".".join(map(str, x.to_bytes(4, "big")))

    def date(self, v: str, back: bool = False) -> str | None:
        m = DATE.fullmatch(v)
        y, mo, d = (m["y1"], m["m1"], m["d1"]) if m["y1"] else (m["y2"], m["m2"], m["d2"])
        first, last = datetime.date(1900, 1, 1).toordinal(), datetime.date(2099, 12, 31).toordinal()
        try:
            at = datetime.date(int(y), int(mo), int(d)).toordinal()
        except ValueError:
            return None
        if not first <= at <= last:
            return None
        new = datetime.date.fromordinal(first + self._walk("date", last - first + 1, at - first, lambda _: True, back))
        sep = m["s1"] or m["s2"]
        return f"{new.year:04d}{sep}{new.month:02d}{sep}{new.day:02d}" if m["y1"] else f"{new.day:02d}{sep}{new.month:02d}{sep}{new.year:04d}"

    def spelt(self, tweak: str, v: str, back: bool = False, hexadecimal: bool = False) -> str:
        """Digits to digits, small letters to small, capitals to capitals; with hexadecimal, 0-9a-f as one alphabet."""
        sizes = [16 if hexadecimal and c in "0123456789abcdef" else 10 if "0" <= c <= "9" else 26 if "a" <= c <= "z" or "A" <= c <= "Z" else 1 for c in v]
        x, size = 0, 1
        for c, n in zip(v, sizes):
            x = x * n + (int(c, 16) if n in (10, 16) else ord(c.lower()) - 97 if n == 26 else 0)
            size *= n
        if size < 2:
            return v
        x = self._walk(f"{tweak}:{''.join('x' if n == 1 else 'd' if n == 10 else 'h' if n == 16 else 'a' for n in sizes)}", size, x, lambda _: True, back)
        out = []
        for c, n in zip(reversed(v), reversed(sizes)):
            x, r = divmod(x, n)
            out.append(c if n == 1 else "0123456789abcdef"[r] if n in (10, 16) else chr(r + (97 if c.islower() else 65)))
        return "".join(reversed(out))

    def email(self, v: str, back: bool = False) -> str:
        name, at, host = v.partition("@")
        return self.spelt("email", name, back) + at + host

    def secret(self, v: str, back: bool = False) -> str:
        head = re.match(r"AKIA|(?i:password|passwd|pwd|secret|token|api_?key)\s*[=:]\s*|", v)[0]
        body = v[len(head) :]
        return head + self.spelt("secret", body, back, bool(re.fullmatch("[0-9a-f]+", body)))


DATE = re.compile(r"(?P<y1>(?:19|20)\d\d)(?P<s1>[-/.])(?P<m1>\d\d)(?P=s1)(?P<d1>\d\d)|(?P<d2>\d\d)(?P<s2>[-/.])(?P<m2>\d\d)(?P=s2)(?P<y2>(?:19|20)\d\d)")
_DATE = r"(?:19|20)\d\d([-/.])\d\d\5\d\d|\d\d([-/.])\d\d\6(?:19|20)\d\d"
FIND = re.compile(
    r"((?i:password|passwd|pwd|secret|token|api_?key)\s*[=:]\s*[^\s\"']{6,}|\bAKIA[0-9A-Z]{16}\b|\b(?=[0-9a-f]*\d)[0-9a-f]{32,64}\b)"
    r"|([A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+)"
    r"|(\b[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b)"
    r"|((?<![\d.+-])(?:" + _DATE + r")(?![\d-]))"
    r"|((?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d]|\.\d))"
    r"|((?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-]))"
    r"|((?:\+\d{1,2}[ .-]?)?(?:\(\d{3}\) ?|(?<!\d)\d{3}[ .-])\d{3}[ .-]\d{4}(?!\d))"
    r"|((?<![\d])\d{4}(?:[ -]?\d{4}){2}[ -]?\d{1,7}(?![\d]))"
)
_GROUPS = {1: "secret", 2: "email", 3: "iban", 4: "date", 7: "ip", 8: "ssn", 9: "phone", 10: "card"}
_DIGIT = re.compile("[0-9]")


def pseudonymise(text: str, names: Pseudonyms) -> tuple[str, list[str]]:
    """The text with every valid value replaced, and the kinds found."""
    found: list[str] = []
    if "@" not in text and not _DIGIT.search(text) and "=" not in text and ":" not in text:
        return text, found

    def swap(m: re.Match) -> str:
        kind = _GROUPS[m.lastindex if m.lastindex not in (5, 6) else 4]
        new = getattr(names, kind)(m[0])
        if new is None:
            return m[0]
        found.append(kind)
        return new

    return FIND.sub(swap, text), found


def pseudonymise_documents(docs: DataFrame, key: bytes, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every document with its private values replaced, their number and their kinds with counts."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = Pseudonyms(key)
        for batch in batches:
            made = [(None, []) if t is None else pseudonymise(t, names) for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    pa.array([len(f) for _, f in made], pa.int64()),
                    pa.array([",".join(f"{k}={f.count(k)}" for k in KINDS if k in f) for _, f in made], pa.string()),
                    pa.array([t for t, _ in made], pa.string()),
                ],
                names=["doc_id", "n_private", "kinds", "text"],
            )

    return id_text(docs, id_col, text_col).mapInArrow(run, SCHEMA)
