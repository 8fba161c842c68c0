"""Personal data with offset-preserving deobfuscation.

Base spans come from four patterns on the text as it is. Then transducers rewrite disguises
(homoglyphs, full-width and foreign digits, invisible characters, character references,
"[at]", "(dot)", "name at host dot tld", spelled digits, letters that stand for digits) and
keep, for every rewritten piece, where it came from. The same patterns run on the
rewritten text; a match that holds a rewritten piece is mapped back to the source characters
and added. Base spans always stay; an added span equal to or inside a base span of its
kind is not repeated. All patterns and scanners pass over a text in time that grows with its length alone:
runs are taken whole (possessive) and only looked at from their beginning.

"name at host.tld" without any said dot is an address only if the name isn't a mere word, or a word such as
"mail" or "contact" stands before it. Where the host of one "at" is the name of the next, the next one counts.

Offsets are code points, end exclusive. Null and empty texts have no spans. Texts
are read whole; a text without any disguise skips the rewriting.
"""

from __future__ import annotations

import hashlib
import html
import re
import unicodedata
from bisect import bisect_right
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame

from uniqwin.llm.common import doc_texts, lean, table

KINDS = ("email", "ip", "card", "phone")

#: The patterns of the four kinds (fixed values).
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

LOCAL = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789._%+-")

#: Characters that look like an ASCII one (fixed values), beside what compatibility decomposition gives.
LOOKALIKES = {
    **dict(zip("АВЕЅІЈКМНОРСТХУаеѕіјкорсухԁһԛԝ", "ABESIJKMHOPCTXYaesijkopcyxdhqw", strict=True)),
    **dict(zip("ΑΒΕΖΗΙΚΜΝΟΡΤΥΧαοινρυ", "ABEZHIKMNOPTYXaoivpu", strict=True)),
    **dict(zip("‐‑‒–—―−﹣", "--------", strict=True)),
    **dict(zip("․‧∙。｡", ".....", strict=True)),
    **dict(zip("           ", " " * 11, strict=True)),
    **dict.fromkeys("​‌‍⁠﻿­᠎", ""),
    "ı": "i", "ɡ": "g", "ɑ": "a", "ⅼ": "l", "∣": "l", "﹢": "+", "➕": "+",
}

#: Spelled digits in the languages of the tables (fixed values).
DIGITS = {
    w: str(d)
    for row in (
        "zero one two three four five six seven eight nine",
        "null eins zwei drei vier fünf sechs sieben acht neun",
        "zéro un deux trois quatre cinq six sept huit neuf",
        "cero uno dos tres cuatro cinco seis siete ocho nueve",
    )
    for d, w in enumerate(row.split())
} | {"oh": "0", "zwo": "2", "fuenf": "5"}
LETTERS = {"O": "0", "o": "0", "l": "1", "I": "1", "|": "1", "S": "5", "B": "8", "Z": "2"}
#: Top-level domains that make "name at host.tld" an address (fixed values).
TLDS = "com|org|net|edu|gov|mil|int|info|biz|io|ai|co|eu|uk|us|de|fr|es|at|ch|it|nl|example|test|invalid"

_AT, _DOT = r"(?:at|ät|arroba|arobase|@)", r"(?:dot|punkt|punto|point|period|\.)"
_OPEN, _CLOSE = r"[\[({<«]", r"[\])}>»]"
BRACKETED = re.compile(rf"(?:(?<!\s)\s++)?{_OPEN}\s*+(?:(?P<at>{_AT})|(?P<dot>{_DOT})|(?P<dash>dash|hyphen|minus|-)|(?P<line>underscore|_)|(?P<plus>plus|\+))\s*+{_CLOSE}\s*+", re.I)
REFERENCE = re.compile(r"&(?:#[0-9]{1,7}|#[xX][0-9a-fA-F]{1,6}|commat|period|nbsp|hyphen|plus|lowbar);|%40")
#: The "at" between name and host, and the host after it, dots said or written.
AT_WORD = re.compile(r"(?<!\s)\s++(?:(?P<word>at|AT|At|arroba|arobase)\s++|@\s*+)|@\s++")
HOST = re.compile(r"[A-Za-z0-9-]++(?:(?:\s++(?:dot|DOT|Dot|punto|punkt|point)\s++|\.)[A-Za-z0-9-]++)++")
TLD = re.compile(rf"\.(?:{TLDS})(?![A-Za-z0-9-])")
SAID_DOT = re.compile(r"(?<!\s)\s++(?:dot|punto|punkt|point)\s++", re.I)
NAME_PART = LOCAL - {"."}
DOT_WORDS = ("dot", "DOT", "punto", "punkt", "point")
#: Words that announce an address (fixed values).
CUE = re.compile(r"(?:mail|contact|write|reach|address|kontakt|schreib|adress|correo|courriel|escrib)\w*\W{1,3}(?:\w+\W{1,3}){0,3}$", re.I)
_WORD = "|".join(sorted(map(re.escape, DIGITS), key=len, reverse=True))
#: A run of at least four digits, of which some are words.
SPELLED = re.compile(
    rf"(?<!\w)(?:(?:plus|\+)[\s.,-]*+)?(?:(?:double|triple)\s++)?(?:{_WORD}|[0-9]++)(?:(?:[\s,()./-]++|\b(?:dot|point|punto|punkt|dash|hyphen|minus)\b)++(?:(?:double|triple)\s++)?(?:{_WORD}|[0-9]++)){{3,}}(?!\w)",
    re.I,
)
SPELLED_PART = re.compile(rf"(?P<many>double|triple)\s+(?P<what>{_WORD}|[0-9])|(?P<word>{_WORD})(?!\w)|(?P<plus>plus)[\s.,-]*|\s*\b(?P<dot>dot|point|punto|punkt)\b\s*|\s*\b(?P<dash>dash|hyphen|minus)\b\s*|(?P<gap>\s*,\s*|\s+)", re.I)
MIXED = re.compile(r"[0-9OolI|SBZ .()+-]{8,}+")
MIXED_FIRST, MIXED_LAST = frozenset("0123456789OolI|SBZ+("), frozenset("0123456789OolI|SBZ")
HAS_WORD = re.compile(rf"\b(?:{_WORD})\b", re.I)


class Rewriter:
    """Collects a rewritten text and, for each piece, its place in the source."""

    def __init__(self, text: str, pieces: list[tuple[int, int, str]]):
        """pieces: (start, stop, replacement), in order, not overlapping."""
        self.at, self.source, self.changed = [], [], []
        out, to, n = [], 0, 0
        for start, stop, new in pieces:
            if start > to:
                self._piece(n, to, start, False)
                out.append(text[to:start])
                n += start - to
            self._piece(n, start, stop, True)
            out.append(new)
            n += len(new)
            to = stop
        if to < len(text) or not self.at:
            self._piece(n, to, len(text), False)
            out.append(text[to:])
        self.text = "".join(out)

    def _piece(self, at: int, start: int, stop: int, changed: bool) -> None:
        self.at.append(at)
        self.source.append((start, stop))
        self.changed.append(changed)

    def back(self, start: int, stop: int) -> tuple[int, int, bool]:
        """The source span of a span of the rewritten text, and whether it holds a rewritten piece."""
        i, j = bisect_right(self.at, start) - 1, bisect_right(self.at, stop - 1) - 1
        a = self.source[i][0] if self.changed[i] else self.source[i][0] + start - self.at[i]
        b = self.source[j][1] if self.changed[j] else self.source[j][0] + stop - self.at[j]
        return a, b, any(self.changed[i : j + 1])


class Chain:
    """Rewriters applied one after another."""

    def __init__(self, text: str):
        self.text, self.steps = text, []

    def apply(self, pieces: list[tuple[int, int, str]]) -> None:
        if pieces:
            self.steps.append(Rewriter(self.text, pieces))
            self.text = self.steps[-1].text

    def back(self, start: int, stop: int) -> tuple[int, int, bool]:
        changed = False
        for step in reversed(self.steps):
            start, stop, new = step.back(start, stop)
            changed |= new
        return start, stop, changed


def plain_character(c: str) -> str | None:
    """The ASCII text that a character stands for, or None if it stands for itself."""
    if (to := LOOKALIKES.get(c)) is not None:
        return to
    if c < "ɐ" and c not in "²³¹":
        return None
    if (d := unicodedata.decimal(c, None)) is not None:
        return str(d)
    if len(to := unicodedata.normalize("NFKC", c)) == 1 and to.isascii():
        return to
    return None


_ODD = re.compile("[^\\x00-\\x9f¡-¬®-ɏ‘’“”„…€]|[­ ı²³¹]")
_FOUND: dict[str, str | None] = {}


def characters(text: str) -> list[tuple[int, int, str]]:
    out = []
    if not text.isascii():
        for m in _ODD.finditer(text):
            c = m[0]
            if c not in _FOUND:
                _FOUND[c] = plain_character(c)
            if (to := _FOUND[c]) is not None:
                out.append((m.start(), m.end(), to))
    return out


def references(text: str) -> list[tuple[int, int, str]]:
    return [(m.start(), m.end(), "@" if m[0] == "%40" else html.unescape(m[0])) for m in REFERENCE.finditer(text)] if "&" in text or "%40" in text else []


def bracketed(text: str) -> list[tuple[int, int, str]]:
    names = {"at": "@", "dot": ".", "dash": "-", "line": "_", "plus": "+"}
    return [(m.start(), m.end(), names[m.lastgroup]) for m in BRACKETED.finditer(text)]


def name_start(text: str, stop: int, free: int) -> int:
    """Where the name that stops at ``stop`` starts: words joined by dots, written or said."""
    start = at = stop
    while True:
        while at > free and text[at - 1] in NAME_PART:
            at -= 1
        if at == start:
            break
        start = at
        if at > free and text[at - 1] == ".":
            at -= 1
        else:
            while at > free and text[at - 1].isspace():
                at -= 1
            word = next((w for w in DOT_WORDS if at < start and text.endswith(w, free, at) and at - len(w) > free and text[at - len(w) - 1].isspace()), None)
            if word is None:
                break
            at -= len(word)
            while at > free and text[at - 1].isspace():
                at -= 1
        if at == free or text[at - 1] not in NAME_PART:
            break
        start = at  # a word precedes; it is taken by the next turn
    while start < stop and not (text[start].isascii() and text[start].isalnum()):
        start += 1
    return start


def said(text: str) -> list[tuple[int, int, str]]:
    """At and dot words of "name at host dot tld"."""
    found: list[tuple[int, int, int, int]] = []
    free = 0
    for m in AT_WORD.finditer(text):
        start = name_start(text, m.start(), free)
        host = HOST.match(text, m.end()) if start < m.start() else None
        free = m.end()
        if host is None:
            continue
        stop = host.end()
        if not SAID_DOT.search(host[0]):
            tlds = [t.end() for t in TLD.finditer(host[0])]
            if not tlds or (m["word"] and text[start : m.start()].isalpha() and not CUE.search(text, max(0, start - 60), start)):
                continue
            stop = m.end() + tlds[-1]
        if found and found[-1][3] == m.start():
            found.pop()  # its host is this one's name
        found.append((start, m.start(), m.end(), stop))
    out = []
    for start, at, host, stop in found:
        out += [(start + d.start(), start + d.end(), ".") for d in SAID_DOT.finditer(text[start:at])]
        out.append((at, host, "@"))
        out += [(host + d.start(), host + d.end(), ".") for d in SAID_DOT.finditer(text[host:stop])]
    return out


#: A host after an @, dots said or written.
AFTER = re.compile(r"@[A-Za-z0-9-]++(?:(?:\s++(?:dot|punto|punkt|point)\s++|\.)[A-Za-z0-9-]++)++", re.I)


def said_hosts(text: str) -> list[tuple[int, int, str]]:
    """Dot words after an @ that stands in the text: "name@host dot tld"."""
    out = []
    for m in AFTER.finditer(text):
        out += [(m.start() + d.start(), m.start() + d.end(), ".") for d in SAID_DOT.finditer(m[0])]
    return out


def spelled(text: str) -> list[tuple[int, int, str]]:
    """Digit words in runs of digits. Words with no mark between them join without a space."""
    out = []
    for run in SPELLED.finditer(text) if HAS_WORD.search(text) else ():
        if not HAS_WORD.search(run[0]):
            continue
        for m in SPELLED_PART.finditer(text, run.start(), run.end()):
            if m["many"]:
                new = DIGITS.get(m["what"].lower(), m["what"]) * (2 if m["many"].lower() == "double" else 3)
            elif m["word"]:
                new = DIGITS[m["word"].lower()]
            else:
                new = "+" if m["plus"] else "." if m["dot"] else "-" if m["dash"] else ""
            out.append((m.start(), m.end(), new))
    return out


def letters(text: str) -> list[tuple[int, int, str]]:
    """Letters that stand for digits inside of runs that are mostly digits."""
    out = []
    for run in MIXED.finditer(text):
        a, b = run.span()
        while a < b and (text[a] not in MIXED_FIRST or (a and text[a - 1].isascii() and text[a - 1].isalpha())):
            a += 1
        while b > a and (text[b - 1] not in MIXED_LAST or (b < len(text) and text[b].isascii() and text[b].isalpha())):
            b -= 1
        if b - a >= 8 and sum(c.isdigit() for c in text[a:b]) >= 5:
            out += [(i, i + 1, LETTERS[text[i]]) for i in range(a, b) if text[i] in LETTERS]
    return out


_PARTS = re.compile(r"[0-9]+")


def luhn(digits: str) -> bool:
    total = sum(map(int, digits[-1::-2]))
    return (total + sum((2 * int(d) - 9 if d > "4" else 2 * int(d)) for d in digits[-2::-2])) % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """The pattern's leftmost matches. Every match starts where the run of local characters before an @ starts."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := EMAIL.match(text, start)):
            out.append(m.span())
            free = m.end()
        at = text.find("@", max(free, at + 1))
    return out


def find(text: str) -> dict[str, list[tuple[int, int]]]:
    out: dict[str, list[tuple[int, int]]] = {"email": emails(text), "ip": [], "card": [], "phone": []}
    if text.count(".") > 2:
        out["ip"] = [m.span() for m in IP.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 14 and 14 <= len(digits := m[0].replace(" ", "").replace("-", "")) <= 19 and luhn(digits):
            out["card"].append(m.span())
    if "+" in text:
        out["phone"] = [m.span() for m in PHONE.finditer(text) if 10 <= sum(map(len, _PARTS.findall(m[0]))) <= 15]
    return out


def inside(spans: list[tuple[int, int]], start: int, stop: int) -> bool:
    """Whether a span is in one of sorted spans that don't overlap."""
    at = bisect_right(spans, (start, 1 << 62)) - 1
    return at >= 0 and stop <= spans[at][1]


def added(text: str, base: dict[str, list[tuple[int, int]]]) -> dict[str, list[tuple[int, int]]]:
    """Spans that only show in the rewritten text."""
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    known = {k: [base[k]] for k in KINDS}

    def collect(chain: Chain, kinds: tuple[str, ...]) -> None:
        if not chain.steps:
            return
        found = find(chain.text)
        for kind in kinds:
            new: list[tuple[int, int]] = []
            for a, b in found[kind]:
                start, stop, changed = chain.back(a, b)
                while stop > start and text[stop - 1].isspace():
                    stop -= 1
                while start < stop and text[start].isspace():
                    start += 1
                if changed and not any(inside(spans, start, stop) for spans in known[kind]):
                    new.append((start, stop))
            known[kind].append(sorted(new))
            out[kind] += new

    first = Chain(text)
    for rule in (characters, references, bracketed):
        first.apply(rule(first.text))
    collect(first, KINDS)
    words = Chain(text)
    words.steps, words.text = first.steps[:], first.text
    for rule in (said, said_hosts):
        words.apply(rule(words.text))
    if len(words.steps) > len(first.steps):
        collect(words, ("email",))
    digits = Chain(text)
    digits.steps, digits.text = first.steps[:], first.text
    for rule in (spelled, letters):
        digits.apply(rule(digits.text))
    if len(digits.steps) > len(first.steps):
        collect(digits, ("ip", "card", "phone"))
    return out


def joined(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in sorted({(a, k, b) for k, kind in enumerate(KINDS) for a, b in spans[kind]}))


SCHEMA = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"


def personal_data(docs: DataFrame) -> DataFrame:
    """Per row of ``docs``: base counts by kind, digest of the base spans, all spans, and how many were added."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for cell in batch.column(1):
                base = find(text := cell.as_py())
                more = added(text, base)
                both = {k: base[k] + more[k] for k in KINDS}
                rows.append((*(len(base[k]) for k in KINDS), hashlib.sha256(joined(base).encode()).hexdigest(), joined(both), sum(map(len, more.values()))))
            kinds = [pa.int64()] * 4 + [pa.string(), pa.string(), pa.int64()]
            names = ["doc_id", *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds))], names)

    return doc_texts(docs).mapInArrow(lean(run), SCHEMA)


def op1_deobfuscated_pii(spark, sf_dir):
    """Spans of personal data of the whole documents table."""
    return personal_data(table(spark, sf_dir, "documents"))
