"""Personal data replaced by format-preserving pseudonyms.

Found values are checked (Luhn sums, octets, calendar days, IBAN remainders and the like) and then
permuted within their own format by a keyed Feistel network with cycle walking: a card number becomes
another card number of the same length and grouping with a right check digit, a day another day, an
address another address. Values are normalised before they are permuted (a number to its digits, a phone
number to its national digits after the country's code, a mail address to small letters, a date to its day)
and get their own layout back after it. The permutation depends on the key and the kind alone, so equal
values stay equal across documents and layouts, and different values stay different. Where a match fails its check, its shorter
forms that end between two groups, the other kinds from the same start and then all later starts are tried;
values that fail their check are left as they are, and text without findings is returned unchanged.

Null texts stay null with zero findings; empty ones stay empty. All other columns pass through; input
columns named like the two result columns are replaced by them. Repeated rows give repeated results; an
empty table gives an empty one.
"""

from __future__ import annotations

import datetime
import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from flowmine import shipping

ROUNDS = 8
_DIGITS = "0123456789"
_LOWER = "abcdefghijklmnopqrstuvwxyz"
_EPOCH, _DAYS = datetime.date(1900, 1, 1).toordinal(), 73_049  # 1900 to 2099


#: country codes of one and of two digits; all others have three (fixed values of the public numbering plan)
ZONES = "17"
TWO_DIGITS = frozenset("20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 53 54 55 56 57 58 60 61 62 63 64 65 66 81 82 84 86 90 91 92 93 94 95 98".split())


class Feistel:
    """Keyed permutations of the integers below any size."""

    def __init__(self, key: bytes):
        self.key = key

    def permute(self, kind: str, value: int, size: int) -> int:
        if size < 2:
            return value
        half = max(1, ((size - 1).bit_length() + 1) // 2)
        mask, tag = (1 << half) - 1, f"{kind}/{size}".encode()
        while True:
            left, right = value >> half, value & mask
            for i in range(ROUNDS):
                h = hashlib.blake2b(right.to_bytes(half // 8 + 1, "big"), key=self.key, digest_size=32, salt=bytes([i]), person=hashlib.blake2b(tag, digest_size=16).digest())
                left, right = right, left ^ (int.from_bytes(h.digest()[: half // 8 + 1], "big") & mask)
            value = left << half | right
            if value < size:
                return value


def luhn_digit(body: str) -> str:
    total = 0
    for k, c in enumerate(reversed(body)):
        d = int(c) * (2 if k % 2 == 0 else 1)
        total += d - 9 if d > 9 else d
    return str(-total % 10)


def country_code(digits: str) -> str:
    """The country's code at the beginning of an international number."""
    if digits[0] in ZONES:
        return digits[0]
    return digits[:2] if digits[:2] in TWO_DIGITS else digits[:3]


def _refill(shape: str, symbols: str, alphabet: str) -> str:
    """shape with its characters of the alphabet replaced in turn."""
    it = iter(symbols)
    return "".join(next(it) if c in alphabet else c for c in shape)


def _iban_value(x: str) -> int:
    return int("".join(str(int(c, 36)) for c in x))


class Pseudonyms:
    """Finds, validates and replaces; `apply` gives the new text and the number of findings by kind."""

    # what a value looks like, the more specific kinds first
    PATTERN = re.compile(
        r"(?P<email>(?<![\w.+-])[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}(?![A-Za-z0-9]))"
        r"|(?P<aws>(?<![A-Za-z0-9])A[KS]IA[A-Z0-9]{16}(?![A-Za-z0-9]))"
        r"|(?P<secret>(?<![A-Za-z0-9])(?i:password|passwd|pwd|token|secret|api[_-]?key)\b[\"']?\s{0,3}[=:]\s{0,3}[\"']?(?P<value>[A-Za-z0-9_\-+/.]{8,}))"
        r"|(?P<iban>(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?(?![A-Za-z0-9]))"
        r"|(?P<ip>(?<![\d.])\d{1,3}(?:\.\d{1,3}){3}(?![\d]|\.\d))"
        r"|(?P<date>(?<![\d/.-])(?:\d{4}-\d{2}-\d{2}|\d{1,2}\.\d{1,2}\.\d{4}|\d{1,2}/\d{1,2}/\d{4})(?![\d/-]|\.\d))"
        r"|(?P<ssn>(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-]))"
        r"|(?P<card>(?<![\w.+-])\d(?:[ -]?\d){12,18}(?![\w-]))"
        r"|(?P<phone>(?<![\w.])(?:\+\d{1,3}[ .-]?(?:\(\d{1,4}\)[ .-]?)?\d{2,4}(?:[ .-]?\d{2,4}){1,4}|\(\d{3}\) ?\d{3}[ .-]\d{4}|\d{3}[.-]\d{3}[.-]\d{4})(?!\d))"
    )
    #: each kind alone, in the same order
    ALONE = {k: re.compile(p) for k, p in re.findall(r"\(\?P<(\w+)>(.*)\)\|?$", PATTERN.pattern.replace(")|(?P<", ")\n(?P<"), re.M)}
    #: a text without any of these holds nothing of the above
    TRIGGER = re.compile(r"[0-9@]|(?i:password|passwd|pwd|token|secret|api[_-]?key)")

    def __init__(self, key: bytes):
        self.feistel = Feistel(key)
        self.kinds = ("email", "aws", "secret", "iban", "ip", "date", "ssn", "card", "phone")

    def _text(self, kind: str, text: str) -> str:
        """Digits, small and capital letters permuted each among their own."""
        out = text
        for name, alphabet in (("d", _DIGITS), ("l", _LOWER), ("u", _LOWER.upper())):
            own = [c for c in text if c in alphabet]
            if own:
                value = 0
                for c in own:
                    value = value * len(alphabet) + alphabet.index(c)
                value = self.feistel.permute(f"{kind}:{name}", value, len(alphabet) ** len(own))
                fresh = []
                for _ in own:
                    value, r = divmod(value, len(alphabet))
                    fresh.append(alphabet[r])
                out = _refill(out, "".join(reversed(fresh)), alphabet)
        return out

    def _number(self, kind: str, digits: str) -> str:
        return str(self.feistel.permute(kind, int(digits), 10 ** len(digits))).zfill(len(digits))

    def email(self, x: str) -> str | None:
        name, _, domain = x.lower().rpartition("@")
        host, _, top = domain.rpartition(".")
        new = f"{self._text('email', name)}@{self._text('host', host)}.{top}"
        return "".join(b.upper() if a.isupper() else b for a, b in zip(x, new))

    def aws(self, x: str) -> str | None:
        return x[:4] + self._text("aws", x[4:])

    def secret(self, x: str) -> str | None:
        if not re.search(r"\d", x) or (len(set(x)) < 4):
            return None
        if re.fullmatch("[0-9a-f]+", x):
            return f"{self.feistel.permute('hex', int(x, 16), 16 ** len(x)):0{len(x)}x}"
        return self._text("secret", x)

    def iban(self, x: str) -> str | None:
        plain = x.replace(" ", "")
        if not 15 <= len(plain) <= 34 or _iban_value(plain[4:] + plain[:4]) % 97 != 1:
            return None
        body = self._text("iban", plain[4:])
        check = 98 - _iban_value(body + plain[:2] + "00") % 97
        return _refill(x, f"{plain[:2]}{check:02d}{body}", _DIGITS + _LOWER.upper())

    def ip(self, x: str) -> str | None:
        parts = x.split(".")
        if any(int(p) > 255 or (len(p) > 1 and p[0] == "0") for p in parts):
            return None
        value = self.feistel.permute("ip", int.from_bytes(bytes(map(int, parts)), "big"), 1 << 32)
        return ".".join(map(str, value.to_bytes(4, "big")))

    def date(self, x: str) -> str | None:
        sign = "-" if "-" in x else "." if "." in x else "/"
        p = [int(v) for v in x.split(sign)]
        tries = [(p[0], p[1], p[2])] if sign == "-" else [(p[2], p[1], p[0])] if sign == "." else [(p[2], p[0], p[1]), (p[2], p[1], p[0])]
        for order, (y, m, d) in enumerate(tries):
            try:
                day = datetime.date(y, m, d).toordinal() - _EPOCH
            except ValueError:
                continue
            if not 0 <= day < _DAYS:
                return None
            new = datetime.date.fromordinal(_EPOCH + self.feistel.permute("date", day, _DAYS))
            pad = "02d" if re.search(r"\b0\d\b", x) or all(len(v) > 1 for v in x.split(sign)) else "d"
            if sign == "-":
                return new.isoformat()
            first, second = (new.day, new.month) if sign == "." or order else (new.month, new.day)
            return f"{first:{pad}}{sign}{second:{pad}}{sign}{new.year}"
        return None

    def ssn(self, x: str) -> str | None:
        area, group, serial = x.split("-")
        if area in ("000", "666") or area[0] == "9" or group == "00" or serial == "0000":
            return None
        size = 898 * 99 * 9999  # areas 001 to 899 without 666
        place = int(area) - 1 - (int(area) > 666)
        value = self.feistel.permute("ssn", (place * 99 + int(group) - 1) * 9999 + int(serial) - 1, size)
        value, s = divmod(value, 9999)
        a, g = divmod(value, 99)
        return f"{a + 1 + (a >= 665):03d}-{g + 1:02d}-{s + 1:04d}"

    def card(self, x: str) -> str | None:
        digits = re.sub(r"\D", "", x)
        if luhn_digit(digits[:-1]) != digits[-1] or len(set(digits)) == 1:
            return None
        body = self._number("card", digits[:-1])
        return _refill(x, body + luhn_digit(body), _DIGITS)

    def phone(self, x: str) -> str | None:
        digits = re.sub(r"\D", "", x)
        if not 7 <= len(digits) <= 15:
            return None
        head = len(country_code(digits)) if x[0] == "+" else 0
        trunk = "0" * (x[0] == "+" and re.fullmatch(r"\+[\d .-]*\(0\).*", x) is not None and digits[head] == "0")
        rest = digits[head + len(trunk) :]
        return _refill(x, digits[:head] + trunk + self._number("phone", rest), _DIGITS)

    def first_valid(self, text: str, start: int) -> tuple[str, int, int, str] | None:
        """(kind, from, to, new value) of the first valid value at start: kinds in order, longer forms first."""
        for kind in self.kinds:
            m = self.ALONE[kind].match(text, start)
            if not m:
                continue
            lo, hi = m.span("value") if kind == "secret" else m.span()
            new = getattr(self, kind)(text[lo:hi])
            if new is not None:
                return kind, lo, hi, new
            if kind == "phone" and self._card_inside(text, start + 1, hi):
                continue
            for end in self._shorter(kind, text, lo, hi):
                new = getattr(self, kind)(text[lo:end])
                if new is not None:
                    return kind, lo, end, new
        return None

    def _shorter(self, kind: str, text: str, lo: int, hi: int) -> list[int]:
        """Ends of the shorter forms of a value in groups, longest first; rows of single digits are no groups."""
        if kind not in ("card", "iban", "phone"):
            return []
        ends = [k for k in range(hi - 1, lo, -1) if text[k] in " -." and text[k - 1].isalnum() and (text[k - 2].isalnum() or k - 1 == lo)]
        least = {"card": 13, "iban": 15, "phone": 7}[kind]
        return [k for k in ends if sum(c.isalnum() for c in text[lo:k]) >= least]

    def _card_inside(self, text: str, lo: int, hi: int) -> bool:
        starts = (k for k in range(lo, hi) if text[k].isdigit() and not text[k - 1].isdigit())
        cards = (m for k in starts if (m := self.ALONE["card"].match(text, k)))
        return any(self.card(text[m.start() : k]) for m in cards for k in [m.end(), *self._shorter("card", text, *m.span())])

    def apply(self, text: str) -> tuple[str, dict[str, int]]:
        if not self.TRIGGER.search(text):
            return text, {}
        found: dict[str, int] = {}

        out, last, at = [], 0, 0
        while m := self.PATTERN.search(text, at):
            hit = self.first_valid(text, m.start())
            if hit is None:
                at = m.start() + 1  # the patterns do not start inside a word
                continue
            kind, lo, hi, new = hit
            found[kind] = found.get(kind, 0) + 1
            out += [text[last:lo], new]
            last = at = hi
        return "".join([*out, text[last:]]), found


def pseudonymise(docs: DataFrame, key: bytes, text_column: str = "text") -> DataFrame:
    """docs with replaced texts, pii_found (long) and pii_kinds ('card:1,email:2')."""
    shipping.ensure(docs.sparkSession)
    kept = docs.drop("pii_found", "pii_kinds")
    schema = T.StructType([*kept.schema.fields, T.StructField("pii_found", T.LongType()), T.StructField("pii_kinds", T.StringType())])
    at = kept.columns.index(text_column)

    def run(batches):
        worker = Pseudonyms(key)
        for batch in batches:
            texts, totals, kinds = [], [], []
            for text in batch.column(at):
                text = text.as_py()
                new, found = worker.apply(text) if text else (text, {})
                texts.append(new)
                totals.append(sum(found.values()))
                kinds.append(",".join(f"{k}:{n}" for k, n in sorted(found.items())))
            columns = [pa.array(texts, batch.schema.field(at).type) if k == at else batch.column(k) for k in range(batch.num_columns)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(totals, pa.int64()), pa.array(kinds, pa.string())], names=[*batch.schema.names, "pii_found", "pii_kinds"])

    return kept.mapInArrow(run, schema)
