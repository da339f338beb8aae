"""Format-preserving pseudonyms: validated personal values are permuted, under a key, within their own format.

A value's variable part is a number below the size of its format's domain; a Feistel network over the smallest even
number of bits that holds the domain, walked until it lands inside, permutes it. Equal values get equal pseudonyms in
every document, different ones different pseudonyms; check digits, punctuation and lengths stay valid, and the key's
holder can walk back. Kinds: e-mail addresses, card numbers (Luhn), IBANs (mod 97), IPv4 addresses, telephone numbers,
social security numbers, calendar dates.
"""

from __future__ import annotations

import datetime as dt
import hashlib
import hmac
import re
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from dagview.llm._common import map_texts, table

ROUNDS = 8
KINDS = ("email", "iban", "card", "ip", "phone", "ssn", "date")
#: Tried in this order; a card goes last, as its digits may run over values that stand side by side.
FORMS = {
    "email": r"(?<![\w.+-])[A-Za-z0-9][\w.+-]*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}(?![\w-])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "date": r"(?<![A-Za-z0-9./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}[./][0-9]{1,2}[./][0-9]{4})(?![0-9/-]|\.[0-9])",
    "ip": r"(?<![A-Za-z0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![A-Za-z0-9]|\.[0-9])",
    "ssn": r"(?<![A-Za-z0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "phone": r"(?<![A-Za-z0-9])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{2,4}\)[ .-]?|[0-9]{2,4}[ .-])?[0-9]{3}[ .-][0-9]{4}(?![A-Za-z0-9-])",
    "card": r"(?<![A-Za-z0-9.])[0-9](?:[ -]?[0-9]){12,18}(?![A-Za-z0-9])",
}
ONE = {k: re.compile(p, re.ASCII) for k, p in FORMS.items()}
PATTERN = re.compile("|".join(f"(?P<{k}>{p})" for k, p in FORMS.items()), re.ASCII)
_SIGNS = re.compile("[0-9@]")


def luhn_sum(digits: str) -> int:
    return sum((d if i % 2 == 0 else d * 2 - 9 * (d > 4)) for i, d in enumerate(map(int, reversed(digits)))) % 10


def luhn_digit(body: str) -> str:
    return str((10 - luhn_sum(body + "0")) % 10)


def iban_ok(s: str) -> bool:
    s = s.replace(" ", "")
    return 15 <= len(s) <= 34 and int("".join(str(int(c, 36)) for c in s[4:] + s[:4])) % 97 == 1


class Feistel:
    """Keyed permutations of the numbers below a given size; `back` inverts."""

    def __init__(self, key: bytes):
        self.key = key

    def _round(self, label: str, size: int, i: int, half: int, bits: int) -> int:
        h = hmac.digest(self.key, f"{label}/{size}/{i}/{half}".encode(), hashlib.sha256)
        return int.from_bytes((h * (1 + bits // 256))[: (bits + 7) // 8], "big") & ((1 << bits) - 1)

    def _once(self, label: str, size: int, x: int, back: bool) -> int:
        bits = max(1, ((size - 1).bit_length() + 1) // 2)
        left, right = x >> bits, x & ((1 << bits) - 1)
        if back:
            for i in reversed(range(ROUNDS)):
                left, right = right ^ self._round(label, size, i, left, bits), left
        else:
            for i in range(ROUNDS):
                left, right = right, left ^ self._round(label, size, i, right, bits)
        return left << bits | right

    def permute(self, label: str, size: int, x: int, back: bool = False) -> int:
        if size < 2:
            return x
        x = self._once(label, size, x, back)
        while x >= size:
            x = self._once(label, size, x, back)
        return x


class Pseudonyms:
    """Turns one value of a kind into its pseudonym, or gives None where the value doesn't pass its kind's check."""

    def __init__(self, key: str, room: int = 100_000):
        self.f, self.room = Feistel(key.encode()), room
        self.made: dict[tuple[str, str, bool], str | None] = {}

    def digits(self, label: str, s: str, back: bool) -> str:
        return str(self.f.permute(f"{label}{len(s)}", 10 ** len(s), int(s), back)).zfill(len(s)) if s else s

    def _refill(self, shape: str, digits: str) -> str:
        """digits put into the digit places of shape."""
        it = iter(digits)
        return "".join(next(it) if c.isdigit() else c for c in shape)

    def _mixed(self, label: str, s: str, back: bool) -> str:
        """Letters stay letters of their case, digits digits, the rest stands."""
        classes = [("0", 10) if c in "0123456789" else ("a", 26) if "a" <= c <= "z" else ("A", 26) if "A" <= c <= "Z" else None for c in s]
        x = size = 0
        size = 1
        for c, k in zip(s, classes, strict=True):
            if k:
                x, size = x * k[1] + ord(c) - ord(k[0]), size * k[1]
        x = self.f.permute(label + "".join(k[0] if k else "." for k in classes), size, x, back)
        out = []
        for c, k in zip(reversed(s), reversed(classes), strict=True):
            if k:
                x, r = divmod(x, k[1])
                c = chr(ord(k[0]) + r)
            out.append(c)
        return "".join(reversed(out))

    def email(self, s: str, back: bool) -> str | None:
        local, _, domain = s.rpartition("@")
        labels = domain.split(".")
        # The last two labels are the public part of the address.
        return ".".join([self._mixed("email", local, back) + "@" + self._mixed("host", ".".join(labels[:-2]), back), *labels[-2:]]) if len(labels) > 2 else self._mixed("email", local, back) + "@" + domain

    def card(self, s: str, back: bool) -> str | None:
        """The Luhn sum one place further left stays too: a run of digits that is no card is none with the pseudonym in it."""
        d = re.sub("[ -]", "", s)
        if not 13 <= len(d) <= 19 or luhn_sum(d):
            return None
        further = luhn_sum(d + "0")
        d = self._walk(d, back)
        while luhn_sum(d + "0") != further:
            d = self._walk(d, back)
        return self._refill(s, d)

    def _walk(self, d: str, back: bool) -> str:
        body = self.digits("card", d[:-1], back)
        return body + luhn_digit(body)

    def iban(self, s: str, back: bool) -> str | None:
        if not iban_ok(s):
            return None
        flat = s.replace(" ", "")
        body = self._mixed("iban" + flat[:2], flat[4:], back)
        check = 98 - int("".join(str(int(c, 36)) for c in body + flat[:2] + "00")) % 97
        it = iter(flat[:2] + f"{check:02d}" + body)
        return "".join(" " if c == " " else next(it) for c in s)

    def ip(self, s: str, back: bool) -> str | None:
        parts = [int(p) for p in s.split(".")]
        if max(parts) > 255 or s != ".".join(map(str, parts)):
            return None
        x = self.f.permute("ip", 1 << 32, int.from_bytes(bytes(parts), "big"), back)
        return ".".join(map(str, x.to_bytes(4, "big")))

    def phone(self, s: str, back: bool) -> str | None:
        plus = re.match(r"\+[0-9]{1,3}[ .-]?", s)
        head, rest = (plus[0], s[plus.end() :]) if plus else ("", s)
        return head + self._refill(rest, self.digits("phone", re.sub("[^0-9]", "", rest), back))

    def ssn(self, s: str, back: bool) -> str | None:
        a, b, c = map(int, s.split("-"))
        areas = [x for x in range(1, 900) if x != 666]
        if a not in areas or not b or not c:
            return None
        x = self.f.permute("ssn", len(areas) * 99 * 9999, (areas.index(a) * 99 + b - 1) * 9999 + c - 1, back)
        x, c = divmod(x, 9999)
        a, b = divmod(x, 99)
        return f"{areas[a]:03d}-{b + 1:02d}-{c + 1:04d}"

    def date(self, s: str, back: bool) -> str | None:
        """Days of 1900-2099 are permuted among those that the format writes with as many digits."""
        n = [int(x) for x in re.split("[-./]", s)]
        y, m, d = n if s[4:5] == "-" else n[::-1]
        try:
            day = dt.date(y, m, d).toordinal() - dt.date(1900, 1, 1).toordinal()
        except ValueError:
            return None
        total = dt.date(2100, 1, 1).toordinal() - dt.date(1900, 1, 1).toordinal()
        if not 0 <= day < total:
            return None
        sign, widths = s[4] if s[4:5] == "-" else re.search("[./]", s)[0], [len(x) for x in re.split("[-./]", s)]

        def write(k: int) -> str:
            t = dt.date.fromordinal(k + dt.date(1900, 1, 1).toordinal())
            parts = [t.year, t.month, t.day] if sign == "-" else [t.day, t.month, t.year]
            return sign.join(str(p).zfill(w) for p, w in zip(parts, widths, strict=True))

        k = self.f.permute(f"date{widths}", total, day, back)
        while len(write(k)) != len(s):
            k = self.f.permute(f"date{widths}", total, k, back)
        return write(k)

    def of(self, kind: str, value: str, back: bool = False) -> str | None:
        at = (kind, value, back)
        if at not in self.made:
            if len(self.made) > self.room:
                self.made.clear()
            make: Callable[[str, bool], str | None] = getattr(self, kind)
            self.made[at] = make(value, back)
        return self.made[at]

    def _inside(self, text: str, at: int, back: bool) -> bool:
        """Whether a value that is neither card nor IBAN starts at a place."""
        return any((m := ONE[k].match(text, at)) and self.of(k, m[0], back) is not None for k in ("email", "date", "ip", "ssn", "phone"))

    def read(self, text: str, start: int, back: bool) -> tuple[str, int, str] | None:
        """(kind, end, pseudonym) of the first reading at a place that passes its check; cards and IBANs get shorter blank by blank."""
        for kind, form in ONE.items():
            m = form.match(text, start)
            if not m:
                continue
            ends = [m.end()]
            if kind in ("card", "iban"):
                gaps = [i for i in range(start, m.end()) if text[i] in " -"]
                stop = next((i for i in gaps if self._inside(text, i + 1, back)), m.end()) if kind == "card" else m.end()
                ends = [i for i in [m.end(), *reversed(gaps)] if i <= stop]
            for end in ends:
                v = form.fullmatch(text, start, end)
                new = self.of(kind, v[0], back) if v else None
                if new is not None:
                    return kind, end, new
        return None

    def rewrite(self, text: str, back: bool = False) -> tuple[str, dict[str, int], list[str]]:
        """(text with pseudonyms, count by kind, "kind:start:end" of the original spans)."""
        counts, spans = dict.fromkeys(KINDS, 0), []
        if not _SIGNS.search(text):
            return text, counts, spans
        out, at, place = [], 0, 0
        while m := PATTERN.search(text, place):
            start = m.start()
            got = self.read(text, start, back)
            if got is None:
                place = start + 1
                continue
            kind, end, new = got
            out += [text[at:start], new]
            at = place = end
            counts[kind] += 1
            spans.append(f"{kind}:{start}:{end}")
        return "".join([*out, text[at:]]), counts, spans


_MADE: dict[str, Pseudonyms] = {}


def pseudonyms(key: str) -> Pseudonyms:
    if key not in _MADE:
        _MADE[key] = Pseudonyms(key)
    return _MADE[key]


def pseudonymise(docs: DataFrame, key: str, back: bool = False) -> DataFrame:
    """doc_id, text (with pseudonyms), changed, n_private, one count for each kind, spans (of the values in the original).

    Null texts stay null and unchanged, empty ones empty; equal rows give equal rows; an empty table gives an empty
    result; extra columns are ignored. `back` undoes an earlier run under the same key. No shuffle. Where a candidate fails
    its check, the other kinds and shorter cards and IBANs are tried at its start, then one place further on. `back` may
    misread an IBAN with blanks before further groups of capitals or digits, once in 97 such places.
    """

    def fn(batch: pa.RecordBatch) -> pa.RecordBatch:
        p, texts, counts, spans = pseudonyms(key), [], [], []
        for t in batch.column("text").to_pylist():
            new, n, s = p.rewrite(t or "", back)
            texts.append(None if t is None else new)
            counts.append(n)
            spans.append(",".join(s))
        total = [sum(n.values()) for n in counts]
        return pa.RecordBatch.from_arrays(
            [batch.column("doc_id"), pa.array(texts, pa.string()), pa.array([n > 0 for n in total]), pa.array(total, pa.int64()), *[pa.array([n[k] for n in counts], pa.int64()) for k in KINDS], pa.array(spans, pa.string())],
            ["doc_id", "text", "changed", "n_private", *[f"n_{k}" for k in KINDS], "spans"],
        )

    counts = ", ".join(f"n_{k} long" for k in KINDS)
    return map_texts(docs.select("doc_id", "text"), fn, f"doc_id {dict(docs.dtypes)['doc_id']}, text string, changed boolean, n_private long, {counts}, spans string")


def op1_pii_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudonymise(table(spark, sf_dir, "documents"), key="dagview-pseudonyms-1")
