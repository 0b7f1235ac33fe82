"""Format-preserving pseudonyms for personal data.

Found values are permuted within their own format by a keyed Feistel network over mixed digits
and letters, so equal values get equal pseudonyms in all documents and only the key's holder can
undo them. Kinds, in the order in which they are looked for:

* ``secret``: access keys (a fixed prefix and 16 capitals or digits) and runs of 24 to 64 hex digits;
* ``email``: the local part and the domain's name are permuted, the last label stays;
* ``card``: 13 to 19 digits, blanks or hyphens between, with a right check digit; the pseudonym has one too;
* ``iban``: two letters, two check digits, 11 to 30 characters, with a right remainder of 97; the pseudonym's is right;
* ``ssn``: nine digits as 3-2-4 with valid areas; the pseudonym's are valid;
* ``phone``: international or bracketed numbers of 10 to 15 digits;
* ``ip``: four numbers up to 255, and so are the pseudonym's;
* ``date``: valid days as year-month-day, or day and month with a year behind, from 1900 to 2099; the pseudonym is a valid day.

A match that fails its test is tried again without its last groups, and the search goes on right
behind its start; numbers that fail even then (such as digits without a right check digit) stay. Null
text stays null, empty text empty. All other columns pass unchanged; no row depends on another.
"""

from __future__ import annotations

import datetime
import hashlib
import hmac
import math
import re
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame

from quillgrid.llm.textcore import held, slices
from quillgrid.session import ship

KINDS = ("secret", "email", "card", "iban", "ssn", "phone", "ip", "date")
ROUNDS = 10
_DIGITS, _LOWER, _UPPER = "0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"

_PATTERN = re.compile(
    r"(?P<secret>(?<![A-Za-z0-9])(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])|(?<![A-Za-z0-9])(?=[0-9a-f]*[a-f])(?=[0-9a-f]*[0-9])[0-9a-f]{24,64}(?![A-Za-z0-9]))"
    r"|(?P<email>[A-Za-z0-9._%+\-]{1,64}@(?:[A-Za-z0-9\-]{1,63}\.){1,8}[A-Za-z]{2,24})"
    r"|(?P<iban>(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9]))"
    r"|(?P<date>(?<![0-9./\-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{4}/[0-9]{2}/[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}|[0-9]{2}\.[0-9]{2}\.[0-9]{4})(?![0-9/\-]))"
    r"|(?P<ssn>(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-]))"
    r"|(?P<ip>(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?![0-9]|\.[0-9]))"
    r"|(?P<phone>(?<![0-9A-Za-z+])\+[0-9]{1,3}[ .\-]?(?:\([0-9]{2,4}\)[ .\-]?)?[0-9]{2,4}(?:[ .\-]?[0-9]{2,4}){1,4}(?![0-9])|(?<![0-9A-Za-z+])\([0-9]{3}\) ?[0-9]{3}[ .\-][0-9]{4}(?![0-9])|(?<![0-9A-Za-z+\-])[0-9]{3}-[0-9]{3}-[0-9]{4}(?![0-9\-]))"
    r"|(?P<card>(?<![0-9A-Za-z])(?:[0-9]{13,19}|[0-9]{4}(?P<gap>[ \-])[0-9]{4}(?P=gap)[0-9]{4}(?P=gap)(?:[0-9]{4}(?P=gap)[0-9]{3}|[0-9]{1,7})|[0-9]{4}[ \-][0-9]{6}[ \-][0-9]{5})(?![0-9A-Za-z]))"
)
#: Characters of an IBAN by country.
_IBAN_SIZES = {c: int(x[:2]) for x in "15:NO 16:BE 18:DK,FO,FI,GL,NL,SD,FK 19:MK,SI 20:AT,BA,EE,KZ,LT,LU,XK,MN 21:CH,HR,LI,LV 22:BG,BH,CR,DE,GB,GE,IE,ME,RS,VA 23:AE,GI,IL,IQ,OM,TL,SO 24:AD,CZ,ES,MD,PK,RO,SA,SE,SK,TN,VG 25:LY,PT,ST 26:IS,TR 27:BI,DJ,FR,GR,IT,MC,MR,SM 28:AL,AZ,BY,CY,DO,GT,HU,LB,NI,PL,SV 29:BR,EG,PS,QA,UA 30:JO,KW,MU,YE 31:MT,SC 32:LC 33:RU".split() for c in x[3:].split(",")}
_MAYBE = re.compile(r"[0-9@]|AKIA|ASIA")


def cuts(kind: str, text: str) -> list[int]:
    """Ends to try for a match: for an IBAN first its country's; the whole; then shorter ones at group borders."""
    ends = [len(text)]
    if kind in ("iban", "card", "phone"):
        ends += [m.start() for m in re.finditer(r"(?<=[0-9A-Z])[ .\-]", text)][::-1]
    if kind == "iban":
        own = [e for e in ends if len(text[:e].replace(" ", "")) == _IBAN_SIZES.get(text[:2])]
        ends = [*own, *(e for e in ends if e not in own)]
    return ends


class Feistel:
    """Keyed permutations of the integers below a bound: an alternating unbalanced network over two parts, walked until the value is below the bound."""

    def __init__(self, key: bytes):
        self.key = key

    def _round(self, tweak: bytes, i: int, value: int, below: int) -> int:
        return int.from_bytes(hmac.new(self.key, b"%d|%s|%d" % (i, tweak, value), hashlib.sha512).digest(), "big") % below

    def permute(self, value: int, bound: int, tweak: bytes, back: bool = False) -> int:
        if bound < 2:
            return value
        a = math.isqrt(bound - 1) + 1
        b = -(-bound // a)
        while True:
            left, right = divmod(value, b)
            for i in reversed(range(ROUNDS)) if back else range(ROUNDS):
                sign = -1 if back else 1
                if i % 2:
                    right = (right + sign * self._round(tweak, i, left, b)) % b
                else:
                    left = (left + sign * self._round(tweak, i, right, a)) % a
            value = left * b + right
            if value < bound:
                return value


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _iban_rest(text: str) -> int:
    return int("".join(str(int(c, 36)) for c in text[4:] + text[:4])) % 97


class Pseudonyms:
    """Permutes values of each kind; back undoes it. Each method returns None for a value that fails its test."""

    def __init__(self, key: bytes, back: bool = False):
        self.feistel, self.back = Feistel(key), back

    def letters(self, text: str, kind: str) -> str:
        """Digits to digits, small letters to small, capitals to capitals, the rest stays; as one number in mixed radix."""
        sets = [next((s for s in (_DIGITS, _LOWER, _UPPER) if c in s), None) for c in text]
        value, bound = 0, 1
        for c, s in zip(text, sets, strict=True):
            if s:
                value, bound = value * len(s) + s.index(c), bound * len(s)
        shape = "".join("." if s is None else s[0] for s in sets)
        value = self.feistel.permute(value, bound, f"{kind}:{shape}".encode(), self.back)
        out = list(text)
        for i in reversed(range(len(text))):
            if s := sets[i]:
                value, at = divmod(value, len(s))
                out[i] = s[at]
        return "".join(out)

    def hexes(self, text: str) -> str:
        value = self.feistel.permute(int(text, 16), 16 ** len(text), b"hex:%d" % len(text), self.back)
        return f"{value:0{len(text)}x}"

    def secret(self, text: str) -> str:
        return text[:4] + self.letters(text[4:], "key") if text[0] == "A" else self.hexes(text)

    def email(self, text: str) -> str:
        local, domain = text.split("@")
        name, _, top = domain.rpartition(".")
        return f"{self.letters(local, 'local')}@{self.letters(name, 'domain')}.{top}"

    def _digits(self, text: str, digits: str) -> str:
        it = iter(digits)
        return "".join(next(it) if c in _DIGITS else c for c in text)

    def card(self, text: str) -> str | None:
        digits = re.sub("[^0-9]", "", text)
        if not luhn(digits) or not 13 <= len(digits) <= 19:
            return None
        body = f"{self.feistel.permute(int(digits[:-1]), 10 ** (len(digits) - 1), b'card:%d' % len(digits), self.back):0{len(digits) - 1}d}"
        return self._digits(text, body + next(c for c in _DIGITS if luhn(body + c)))

    def iban(self, text: str) -> str | None:
        plain = text.replace(" ", "")
        if not 15 <= len(plain) <= 34 or _iban_rest(plain) != 1:
            return None
        body = self.letters(plain[4:], "iban:" + plain[:2])
        new = plain[:2] + f"{98 - _iban_rest(plain[:2] + '00' + body):02d}" + body
        it = iter(new)
        return "".join(c if c == " " else next(it) for c in text)

    def ssn(self, text: str) -> str | None:
        area, group, serial = map(int, text.split("-"))
        if area in (0, 666) or area > 899 or not group or not serial:
            return None
        value = ((area - 1 - (area > 666)) * 99 + group - 1) * 9999 + serial - 1
        value, serial = divmod(self.feistel.permute(value, 898 * 99 * 9999, b"ssn", self.back), 9999)
        area, group = divmod(value, 99)
        return f"{area + 1 + (area >= 665):03d}-{group + 1:02d}-{serial + 1:04d}"

    def phone(self, text: str) -> str | None:
        """The country's code, the first number after +, stays."""
        head = re.match(r"\+[0-9]{1,3}(?=[ .\-(])", text)
        at = head.end() if head else 0
        digits = re.sub("[^0-9]", "", text[at:])
        if not 10 <= len(re.sub("[^0-9]", "", text)) <= 15:
            return None
        new = self.feistel.permute(int(digits), 10 ** len(digits), f"phone:{text[:at]}:{len(digits)}".encode(), self.back)
        return text[:at] + self._digits(text[at:], f"{new:0{len(digits)}d}")

    def ip(self, text: str) -> str | None:
        parts = text.split(".")
        if any(int(p) > 255 or str(int(p)) != p for p in parts):
            return None
        value = self.feistel.permute(int.from_bytes(bytes(map(int, parts)), "big"), 1 << 32, b"ip", self.back)
        return ".".join(map(str, value.to_bytes(4, "big")))

    def date(self, text: str) -> str | None:
        form = "%Y-%m-%d" if text[4] == "-" else "%Y/%m/%d" if text[4] == "/" else "%d/%m/%Y" if text[2] == "/" else "%d.%m.%Y"
        first, last = datetime.date(1900, 1, 1), datetime.date(2099, 12, 31)
        for f in (form, "%m/%d/%Y") if form == "%d/%m/%Y" else (form,):
            try:
                day = datetime.datetime.strptime(text, f).date()
            except ValueError:
                continue
            if not first <= day <= last:
                return None
            n = (last - first).days + 1
            value = (day - first).days
            while True:  # a pseudonym is read in the same order of day and month again
                value = self.feistel.permute(value, n, b"date", self.back)
                new = first + datetime.timedelta(value)
                if f == form or new.day > 12:
                    return f"{new:{f}}"
        return None


class Scrubber:
    """Finds and replaces; memory: pseudonyms of values seen lately."""

    def __init__(self, key: bytes, back: bool = False, memory: int = 100_000):
        self.names, self.memory, self.known = Pseudonyms(key, back), memory, {}

    def forget(self) -> None:
        self.known = {}

    def pseudonym(self, kind: str, text: str) -> str | None:
        if (kind, text) not in self.known:
            if len(self.known) >= self.memory:
                self.known.clear()
            self.known[kind, text] = getattr(self.names, kind)(text)
        return self.known[kind, text]

    def scrub(self, text: str | None, note: Callable[[str, int, int], None] = lambda *_: None) -> str | None:
        """The text with pseudonyms; note gets each one's kind and its place in the text."""
        if not text or not _MAYBE.search(text):
            return text

        out, at, m = [], 0, _PATTERN.search(text)
        while m:
            kind = next(k for k in KINDS if m[k] is not None)
            size, new = self.first_valid(kind, m[0])
            if size:
                out += [text[at : m.start()], new]
                at = m.start() + size
                note(kind, m.start(), at)
            m = _PATTERN.search(text, m.start() + (size or 1))
        return "".join([*out, text[at:]])

    def first_valid(self, kind: str, text: str) -> tuple[int, str]:
        """Length of the first of a match's cuts that passes its test, and its pseudonym; 0 if none does."""
        tried: list[int] = []
        for end in cuts(kind, text):
            new = self.pseudonym(kind, text[:end])
            if new is None:
                tried.append(end)
                continue
            # permuted on until the cuts that failed fail again, so that it can be undone
            while any(self.pseudonym(kind, (new + text[end:])[:e]) is not None for e in tried):
                new = self.pseudonym(kind, new)
            return end, new
        return 0, ""


def _scrubber(key: bytes) -> Scrubber:
    return held(("scrubber", key), lambda: Scrubber(key))


def pseudonymise(df: DataFrame, key: bytes, text_col: str = "text", counts_col: str | None = None) -> DataFrame:
    """df with its text replaced in place; counts_col, if given and new, gets the number of replacements by kind."""
    ship(df.sparkSession)
    schema = df.schema
    at = df.columns.index(text_col)
    if counts_col in df.columns:
        raise ValueError(f"{counts_col} is a column already")
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema.fields)
    kinds = ", ".join(f"{k}: int" for k in KINDS)
    struct = pa.struct([(k, pa.int32()) for k in KINDS])

    def run(batches):
        scrubber = _scrubber(key)
        for part, texts in slices(batches, text_col):
            new, counts = [], []
            for t in texts:
                n = dict.fromkeys(KINDS, 0)

                def note(kind, *_, n=n):
                    n[kind] += 1

                new.append(scrubber.scrub(t, note))
                counts.append(n)
            cols = [pa.array(new, pa.string()) if i == at else c for i, c in enumerate(part.columns)]
            extra = [pa.array(counts, struct)] if counts_col else []
            yield pa.RecordBatch.from_arrays([*cols, *extra], names=[*part.schema.names, *([counts_col] if counts_col else [])])

    return df.mapInArrow(run, fields + (f", `{counts_col}` struct<{kinds}>" if counts_col else ""))
