"""Format-preserving Feistel pseudonyms for numbers, dates and other identifiers in texts.

A detected value is first validated (check digit, octets, calendar, number plan). Its variable part is then mapped by a keyed
permutation of exactly the values of that format: a balanced Feistel network over two mixed-radix halves, walked on until the
result is valid again. Equal values of a kind get equal pseudonyms in all documents, whatever their punctuation, and the
separators stay in place. Without the key nothing links a pseudonym to its value.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Callable
from datetime import date, timedelta

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ROUNDS = 8
# Calendar range of dates that are permuted among themselves, as are all days outside it.
FIRST_DAY, LAST_DAY = date(1900, 1, 1), date(2099, 12, 31)
#: Characters permuted at once; longer values go in pieces, each under what stands before it.
PIECE = 24


class Permutation:
    """Keyed permutation of ``range(size)``: alternating Feistel over the two factors next to the square root, with cycle walking."""

    def __init__(self, key: bytes, kind: str, size: int):
        self.size = size
        self.a = max(2, math.isqrt(max(0, size - 1)) + 1)
        self.b = -(-size // self.a) if size > 1 else 1
        self.salt = [hashlib.blake2b(f"{kind}/{size}/{r}".encode(), key=key, digest_size=32).digest() for r in range(ROUNDS)]

    def once(self, x: int, tweak: bytes = b"") -> int:
        left, right = divmod(x, self.b)
        for r in range(0, ROUNDS, 2):
            left = (left + self._mix(r, right, tweak)) % self.a
            right = (right + self._mix(r + 1, left, tweak)) % self.b
        return left * self.b + right

    def undo_once(self, x: int, tweak: bytes = b"") -> int:
        left, right = divmod(x, self.b)
        for r in range(ROUNDS - 2, -1, -2):
            right = (right - self._mix(r + 1, left, tweak)) % self.b
            left = (left - self._mix(r, right, tweak)) % self.a
        return left * self.b + right

    def _mix(self, r: int, v: int, tweak: bytes) -> int:
        return int.from_bytes(hashlib.blake2b(v.to_bytes((v.bit_length() + 8) // 8, "big") + tweak, key=self.salt[r], digest_size=16).digest(), "big")

    def walk(self, x: int, valid: Callable[[int], bool] | None = None, back: bool = False, tweak: bytes = b"") -> int:
        step = self.undo_once if back else self.once
        x = step(x, tweak)
        while x >= self.size or (valid is not None and not valid(x)):
            x = step(x, tweak)
        return x


def luhn_digit(body: str) -> str:
    """Check digit of the digits before it."""
    total = sum(d if i % 2 else (2 * d if d < 5 else 2 * d - 9) for i, d in enumerate(map(int, reversed(body))))
    return str(-total % 10)


def luhn_ok(digits: str) -> bool:
    return luhn_digit(digits[:-1]) == digits[-1]


def iban_check(country: str, body: str) -> str:
    return f"{98 - int(''.join(str(int(c, 36)) for c in body + country + '00')) % 97:02d}"


def plan_ok(n: int) -> bool:
    """A ten-digit number of the North American plan: area and exchange do not begin with 0 or 1."""
    s = f"{n:010d}"
    return s[0] > "1" and s[3] > "1"


def ssn_ok(n: int) -> bool:
    s = f"{n:09d}"
    return s[:3] not in ("000", "666") and s[0] != "9" and s[3:5] != "00" and s[5:] != "0000"


def put_back(shape: str, digits: str) -> str:
    """The digits of ``shape`` replaced one by one, its other characters kept."""
    it = iter(digits)
    return "".join(next(it) if c.isdigit() else c for c in shape)


# The patterns of the formats. One alternation; the group that matched names the kind.
EMAIL = r"[._%+-]*+(?P<email>[A-Za-z0-9][A-Za-z0-9._%+-]*+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+)"
#: An address that begins where the value before it ended, inside a run of its characters.
NEXT = re.compile(EMAIL)
PATTERN = re.compile(
    rf"(?<![A-Za-z0-9._%+-]){EMAIL}"  # from the begin of a run only, or a long run would be read from each of its characters
    r"|(?P<access>\b(?:AKIA|ASIA)[A-Z0-9]{16}\b)"
    r"|(?P<hex>\b(?=[0-9a-f]*[0-9])(?=[0-9a-f]*[a-f])[0-9a-f]{32,64}\b)"
    r"|(?P<iban>\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b)"
    r"|(?P<ip>(?<![\w.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![\w]|\.[0-9]))"
    r"|(?P<ssn>(?<![\w-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\w-]))"
    r"|(?P<iso>(?<![\w.-])[0-9]{4}[-/.][0-9]{2}[-/.][0-9]{2}(?![\w-]))"
    r"|(?P<dmy>(?<![\w.-])[0-9]{1,2}[-/.][0-9]{1,2}[-/.][0-9]{4}(?![\w-]))"
    r"|(?P<phone>(?<![\w.-])(?:\+?1[ .-]?)?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![\w-]))"
    r"|(?P<intl>(?<!\w)\+[1-9][0-9]{0,2}(?:[ .-]?\(?[0-9]{2,4}\)?){2,5}(?![\w]))"
    r"|(?P<card>(?<![\w.-])[0-9](?:[ -]?[0-9]){12,18}(?![\w-]))"
)
#: Cheap look before the pattern: a text with none of this has nothing to find.
HINT = re.compile(r"[0-9]{3}|@|[0-9]+[./-][0-9]|\+[0-9]|AKIA|ASIA|[0-9a-f]{32}|[A-Z]{2}[0-9]{2}|[0-9](?:[ -]?[0-9]){12}")
#: How many digits or characters the shorter span of a rejected match must keep.
LEAST = {"card": 13, "iban": 15}


class Pseudonyms:
    """Replaces the values of one text after another; permutations and seen values are kept. ``back`` undoes what the same key has done."""

    def __init__(self, key: bytes, cache_entries: int = 200_000, back: bool = False):
        self.key, self.perms, self.seen, self.limit, self.back = key, {}, {}, cache_entries, back

    def perm(self, kind: str, size: int) -> Permutation:
        if (kind, size) not in self.perms:
            if len(self.perms) > 4096:
                self.perms.clear()
            self.perms[kind, size] = Permutation(self.key, kind, size)
        return self.perms[kind, size]

    def walk(self, kind: str, size: int, x: int, valid: Callable[[int], bool] | None = None, tweak: bytes = b"") -> int:
        return self.perm(kind, size).walk(x, valid, self.back, tweak)

    def classes(self, kind: str, value: str, classes: tuple[str, ...]) -> str:
        """Permute the characters that belong to one of the classes, each staying in its class; all others stay.

        A long value goes in pieces of ``PIECE`` characters: each is permuted under the plain pieces before it, in time linear in the length.
        """
        out, before = [], hashlib.blake2b(digest_size=16)
        for at in range(0, len(value), PIECE):
            piece = value[at : at + PIECE]
            new = self._piece(kind, piece, classes, before.digest() if at else b"")
            before.update((new if self.back else piece).encode())
            out.append(new)
        return "".join(out)

    def _piece(self, kind: str, value: str, classes: tuple[str, ...], tweak: bytes) -> str:
        size, x, sets = 1, 0, []
        for c in value:
            own = next((s for s in classes if c in s), None)
            sets.append(own)
            if own:
                size, x = size * len(own), x * len(own) + own.index(c)
        if size < 2:
            return value
        x = self.walk(f"{kind}:{''.join('-' if s is None else s[0] for s in sets)}", size, x, tweak=tweak)
        out = []
        for c, own in zip(reversed(value), reversed(sets), strict=True):
            if own:
                x, r = divmod(x, len(own))
                c = own[r]
            out.append(c)
        return "".join(reversed(out))

    def day(self, y: str, m: str, d: str, fits: Callable[[date], bool]) -> date | None:
        """Another day for which ``fits`` holds as it does for the given one: such spellings are permuted among themselves."""
        try:
            day = date(int(y), int(m), int(d))
        except ValueError:
            return None
        usual = FIRST_DAY <= day <= LAST_DAY
        of = lambda n: date.fromordinal(n + 1)
        valid = lambda n: (FIRST_DAY <= of(n) <= LAST_DAY) == usual and fits(of(n))
        if usual:
            low = FIRST_DAY.toordinal() - 1
            return of(low + self.walk("day", LAST_DAY.toordinal() - low, day.toordinal() - 1 - low, lambda n: fits(of(low + n))))
        return of(self.walk("far day", date.max.toordinal(), day.toordinal() - 1, valid))

    def value(self, kind: str, v: str) -> str | None:
        """Pseudonym of a matched value, or None if it does not validate."""
        digits = "".join(c for c in v if c.isdigit())
        low, up, num = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
        if kind == "card":
            if not luhn_ok(digits) or len(set(digits)) == 1:
                return None
            size, put = len(digits) - 2, lambda n: digits[0] + f"{n:0{len(digits) - 2}d}"
            whole = lambda n: put(n) + luhn_digit(put(n))
            return put_back(v, whole(self.walk(f"card{digits[0]}", 10**size, int(digits[1:-1]), lambda n: len(set(whole(n))) > 1)))
        if kind == "ip":
            octets = v.split(".")
            if max(map(int, octets)) > 255:
                return None
            padded = lambda spelt: any(len(o) > 1 and o[0] == "0" for o in spelt)
            if padded(octets):
                # spellings with leading zeros are permuted among those of the same lengths
                radix = [(10, 100, 256)[len(o) - 1] for o in octets]

                def spell(n: int) -> list[str]:
                    out = []
                    for o, r in zip(reversed(octets), reversed(radix), strict=True):
                        n, x = divmod(n, r)
                        out.append(f"{x:0{len(o)}d}")
                    return out[::-1]

                x = 0
                for o, r in zip(octets, radix, strict=True):
                    x = x * r + int(o)
                return ".".join(spell(self.walk(f"ip{radix}", math.prod(radix), x, lambda n: padded(spell(n)))))
            x = self.walk("ip", 1 << 32, int.from_bytes(bytes(map(int, octets)), "big"))
            return ".".join(map(str, x.to_bytes(4, "big")))
        if kind == "phone":
            ten = int(digits[-10:])
            fits = plan_ok(ten)
            if not fits and len(digits) == 10 and "(" not in v:
                return None
            # numbers outside the plan that are written as telephone numbers are permuted among themselves
            same = (lambda n: plan_ok(n) == fits)
            return put_back(v, digits[:-10] + f"{self.walk('phone', 10**10, ten, same):010d}")
        if kind == "intl":
            if not 8 <= len(digits) <= 15:
                return None
            head, body = digits[:2], digits[2:]
            return put_back(v, head + f"{self.walk(f'intl{head}', 10 ** len(body), int(body)):0{len(body)}d}")
        if kind == "ssn":
            if not ssn_ok(int(digits)):
                return None
            return put_back(v, f"{self.walk('ssn', 10**9, int(digits), ssn_ok):09d}")
        if kind == "iso":
            if v[4] != v[7] or (new := self.day(v[:4], v[5:7], v[8:], lambda d: True)) is None:
                return None
            return f"{new.year:04d}{v[4]}{new.month:02d}{v[7]}{new.day:02d}"
        if kind == "dmy":
            a, s, b, t, y = re.fullmatch(r"(\d+)(\D)(\d+)(\D)(\d+)", v).groups()
            if s != t:
                return None
            # with slashes the month stands first, unless the first number can only be a day
            month_first = s == "/" and int(a) <= 12
            spelt = lambda d: (d.month, d.day) if month_first else (d.day, d.month)
            fits = lambda d: (len(a) == 2 or spelt(d)[0] < 10) and (len(b) == 2 or spelt(d)[1] < 10) and (s != "/" or month_first or d.day > 12)
            new = self.day(y, a, b, fits) if month_first else self.day(y, b, a, fits)
            if new is None:
                return None
            one, two = spelt(new)
            return f"{one:0{len(a)}d}{s}{two:0{len(b)}d}{s}{new.year:04d}"
        if kind == "iban":
            plain = v.replace(" ", "")
            if not 15 <= len(plain) <= 34 or iban_check(plain[:2], plain[4:]) != plain[2:4]:
                return None
            body = self.classes(f"iban{plain[:2]}", plain[4:], (num, up))
            new = iter(plain[:2] + iban_check(plain[:2], body) + body)
            return "".join(next(new) if c != " " else c for c in v)
        if kind == "email":
            local, host = v.split("@")
            head, _, top = host.rpartition(".")
            return f"{self.classes('local', local, (low, up, num))}@{self.classes('host', head, (num,)) if any(map(str.isdigit, head)) else head}.{top}"
        if kind == "access":
            return v[:4] + self.classes("access", v[4:], (up + num,))
        return self.classes("hex", v, (num + low[:6],))

    def shorter(self, kind: str, v: str) -> tuple[str, str] | None:
        """Longest valid part of a rejected match that begins and ends at a separator or an end of it, with its pseudonym; the leftmost of several."""
        if kind not in LEAST or (" " not in v and "-" not in v):
            return None
        cuts = [m.start() for m in re.finditer("[ -]", v)]
        spans = [(a, b) for a in [0, *(c + 1 for c in cuts)] for b in [*cuts, len(v)] if a < b and (a, b) != (0, len(v))]
        for a, b in sorted(spans, key=lambda x: (x[0] - x[1], x[0])):
            part = v[a:b]
            if sum(map(str.isalnum, part)) < LEAST[kind] or (new := self.known(kind, part)) is None:
                continue
            # the part must be of the format by itself
            m = PATTERN.fullmatch(part)
            if m and m.lastgroup == kind:
                return part, new
        return None

    def known(self, kind: str, v: str) -> str | None:
        if len(v) > 128:
            return self.value(kind, v)
        if (kind, v) not in self.seen:
            if len(self.seen) > self.limit:
                self.seen.clear()
            self.seen[kind, v] = self.value(kind, v)
        return self.seen[kind, v]

    def text(self, text: str | None) -> tuple[str | None, int]:
        """The text with pseudonyms and how many values were replaced."""
        if not text or not HINT.search(text):
            return text, 0
        out, at, n, look = [], 0, 0, 0
        while m := (look and NEXT.match(text, look)) or PATTERN.search(text, look):
            kind = m.lastgroup
            v, start, look = m.group(kind), m.start(kind), m.end()
            new = self.known(kind, v)
            if new is None:
                if part := self.shorter(kind, v):
                    start, (v, new) = start + v.index(part[0]), part
                    look = start + len(v)
                else:
                    # something of another kind may begin inside a rejected match, at its next separator
                    look = next((start + k + 1 for k, c in enumerate(v) if not c.isalnum()), look)
                    continue
            out += [text[at:start], new]
            at, n = look, n + 1
        return ("".join([*out, text[at:]]), n) if n else (text, 0)


def pseudonymise(docs: DataFrame, key: str | bytes, id_col: str = "doc_id", text_col: str = "text", back: bool = False) -> DataFrame:
    """Texts with pseudonyms: ``doc_id long, text string, n_replaced long`` for every row.

    A value is an exact spelling: each spelling is permuted among those of its format, so nothing falls together and the same key undoes it with ``back``.
    A null text stays null with 0 replaced; texts without a valid value are unchanged. Repeated rows give repeated results, an empty table an
    empty one; other columns are ignored. The key is sent with the plan and never written.
    """
    secret = key.encode() if isinstance(key, str) else key
    secret = hashlib.blake2b(secret, digest_size=32).digest()

    def over(batches):
        own = Pseudonyms(secret, back=back)
        for b in batches:
            got = [own.text(t.as_py()) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.int64())], ["doc_id", "text", "n_replaced"])

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return src.mapInArrow(over, "doc_id long, text string, n_replaced long")
