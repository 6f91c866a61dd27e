"""Personal data in plain and disguised form, with spans of the original text.

Plain identifiers are found in the text as it is. For disguises, a chain of transducers
rewrites the text: lookalike letters and digits of other scripts, invisible characters, letters that
stand for digits, at/dot words, spelled digits. Each output character carries the source span it
came from, so identifiers found in the rewritten text map back to source characters. A mapped span
counts if a rewritten character is in it and no plain span of its kind overlaps it.

Every step is linear in the text: bracketed signs and at words are found first, and blanks and
dot-words around them are read outwards from there, so chains and blanks are read a bounded number of times.

Defined cases: a null or empty text has no spans; texts of any length are searched whole;
repeated rows are searched one by one; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import small_slices

KINDS = ("email", "ip", "card", "phone")
Span = tuple[int, int]

_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")


def find_emails(text: str) -> list[Span]:
    """From each domain leftwards to the start of its local part or the end of the match before."""
    spans, free = [], 0
    for m in _DOMAIN.finditer(text):
        start = at = m.start()
        while start > free and text[start - 1] in _LOCAL:
            start -= 1
        if start < at:
            free = m.end()
            spans.append((start, free))
    return spans


def find_ips(text: str) -> list[Span]:
    def small(part: str) -> bool:
        part = part.lstrip("0")
        return len(part) <= 3 and int(part or 0) <= 255

    return [m.span() for m in _IP.finditer(text) if all(map(small, m[0].split(".")))]


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) << (k & 1)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def find_cards(text: str) -> list[Span]:
    spans = []
    for m in _CARD.finditer(text):
        if 13 <= m.end() - m.start() <= 37:
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                spans.append(m.span())
    return spans


def find_phones(text: str) -> list[Span]:
    return [m.span() for m in _PHONE.finditer(text) if 9 <= sum(map(m[0].count, "0123456789")) <= 15] if "+" in text else []


FINDERS: dict[str, Callable[[str], list[Span]]] = {"email": find_emails, "ip": find_ips, "card": find_cards, "phone": find_phones}


def find_plain(text: str) -> dict[str, list[Span]]:
    return {kind: find(text) for kind, find in FINDERS.items()}


# Lookalike characters and the Latin characters they stand for.
LOOKALIKES = dict(
    zip(
        "АВЕЅІЈКМНОРСТУХаеоріјсухѕһԁԛԝ" + "ΑΒΕΖΗΙΚΜΝΟΡΤΥΧοιαν" + "․。｡﹒﹫ꓸ‐‑‒–—−",
        "ABESIJKMHOPCTYXaeopijcyxshdqw" + "ABEZHIKMNOPTYXoiav" + "....@.------",
        strict=True,
    )
)
LOOKALIKES |= {chr(0xFF01 + k): chr(0x21 + k) for k in range(94)}
LOOKALIKES |= {chr(zero + k): str(k) for zero in (0x0660, 0x06F0, 0x0966, 0x1D7CE, 0x1D7D8, 0x1D7E2, 0x1D7EC, 0x1D7F6) for k in range(10)}
LOOKALIKES |= {chr(first + k): chr(a + k) for first in (0x1D400, 0x1D5A0, 0x1D5D4, 0x1D670) for a, first in ((0x41, first), (0x61, first + 26)) for k in range(26)}
LOOKALIKES |= {" ": " ", " ": " ", " ": " "}
#: Characters that are not seen.
INVISIBLE = "­​‌‍⁠﻿"
# Words for the digits 0 to 9 in four languages, and for signs.
DIGIT_WORDS = {
    w: str(k)
    for k, words in enumerate(("zero oh null cero zéro", "one eins uno un", "two zwei dos deux", "three drei tres trois", "four vier cuatro quatre", "five fünf cinco cinq", "six sechs seis", "seven sieben siete sept", "eight acht ocho huit", "nine neun nueve neuf"))
    for w in words.split()
}
SIGN_WORDS = {"plus": "+", "dash": "-", "hyphen": "-", "minus": "-", "dot": ".", "point": ".", "punkt": ".", "punto": "."}
REPEATS = {"double": 2, "triple": 3}

#: Top-level domains that a spoken address may end with; others are taken as prose.
TOP_DOMAINS = "com|org|net|edu|gov|mil|int|info|biz|name|pro|io|ai|app|dev|co|me|tv|eu|de|at|ch|fr|be|es|it|pt|nl|uk|ie|us|ca|mx|ar|br|au|nz|in|jp|cn|ru|pl|se|fi|dk|cz|example|test|local"
_TOPS = frozenset(TOP_DOMAINS.split("|"))
#: Characters beyond plain and accented Latin letters; the table decides which of them are rewritten.
_ODD = re.compile("[^\x00-\x9f\xa1-\xac\xae-\xff]")
_BRACKETED = re.compile(r"\[\s*+(at|dot|@|\.)\s*+\]|\(\s*+(at|dot|@|\.)\s*+\)|\{\s*+(at|dot|@|\.)\s*+\}|<\s*+(at|dot|@|\.)\s*+>", re.I)
_AT_MARK = re.compile(r"@|(?<=\s)at(?=\s)", re.I)
_DOT = r"\s++(?:dot|punkt|punto|point)\s++"
_LABEL_AFTER = re.compile(rf"(\.|{_DOT})([A-Za-z0-9-]++)", re.I)
_LABEL = re.compile(r"[A-Za-z0-9-]++")
_AT_DOMAIN = re.compile(rf"(?:\s[aA][tT]\s++|@\s*+)[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]|{_DOT})", re.I)
_DOT_WORDS = frozenset(("dot", "punkt", "punto", "point"))
#: A local part that prose hardly has: a name with dots, underscores, plus signs or digits within or after letters.
_MARKED = re.compile(r"[A-Za-z][A-Za-z0-9%+_-]*(?:[._+]|\s(?:dot|punkt|punto|point)\s|[0-9]).*(?<=[A-Za-z0-9])|[A-Za-z]{2,}[0-9]+", re.I | re.S)
#: Words after which a plain name before 'at' is a local part.
_CUE = re.compile(r"(?:e-?mails?|mail|contact|reach|write\s+to|address(?:\s+is)?)\s*:?\s*$", re.I)
_PROSE = frozenset("a all am an and any are as available be been but by can do for found get go had has have he her here him his i if in is it its just listed located look me meet more my no not now of off on once one only or our out page posted published see she so some that the their them then there they this those to up us visit was we were what when where which who will with you your".split())
#: Longer local parts are in no address.
LONGEST_LOCAL = 256
_SPACED_AT = re.compile(r"(?<=[A-Za-z0-9])[ \t]{1,3}@[ \t]{1,3}(?=[A-Za-z0-9-]+\.[A-Za-z])|(?<=[A-Za-z0-9])[ \t]{1,3}@(?=[A-Za-z0-9-]+\.[A-Za-z])|(?<=[A-Za-z0-9])@[ \t]{1,3}(?=[A-Za-z0-9-]+\.[A-Za-z])")
_WORD = "|".join(sorted([*DIGIT_WORDS, *SIGN_WORDS, *REPEATS], key=len, reverse=True))
_SPELLED = re.compile(rf"(?<!\w)(?:(?:{_WORD})(?!\w)|[0-9+](?!\w))(?:[\s,-]++(?:(?:{_WORD})(?!\w)|[0-9](?!\w))){{5,}}+", re.I)
_SPELLED_PART = re.compile(rf"({_WORD})(?!\w)|[\s,-]+", re.I)
_DIGIT_LETTER = re.compile(r"(?<=[0-9])[OolI]{1,4}(?=[ ().-]{0,2}[0-9])|(?<=[0-9][ (.-])[OolI]{1,4}(?=[0-9])|(?<=[0-9])[OolI]{1,4}(?![A-Za-z])")


class Tape:
    """A rewritten text; each character knows its source span and whether it was rewritten."""

    __slots__ = ("text", "start", "end", "new")

    def __init__(self, text: str):
        self.text, self.start, self.end, self.new = text, range(len(text)), range(1, len(text) + 1), bytes(len(text))

    def rewrite(self, edits: Iterator[tuple[int, int, str]]) -> None:
        """Replace each [from, to) by a text, whose characters all come from that span."""
        edits = list(edits)
        if not edits:
            return
        text, start, end, new, at = [], [], [], bytearray(), 0
        for a, b, put in edits:
            text += (self.text[at:a], put)
            start.extend(self.start[at:a])
            end.extend(self.end[at:a])
            new += self.new[at:a]
            start.extend([self.start[a]] * len(put))
            end.extend([self.end[b - 1]] * len(put))
            new += b"\x01" * len(put)
            at = b
        text.append(self.text[at:])
        start.extend(self.start[at:])
        end.extend(self.end[at:])
        new += self.new[at:]
        self.text, self.start, self.end, self.new = "".join(text), start, end, bytes(new)


def lookalikes(text: str) -> Iterator[tuple[int, int, str]]:
    if text.isascii():
        return
    for m in _ODD.finditer(text):
        put = LOOKALIKES.get(m[0])
        if put is not None or m[0] in INVISIBLE:
            yield m.start(), m.end(), put or ""


def blanks_before(text: str, at: int, least: int = 0) -> int:
    """Where the blanks that end at ``at`` begin."""
    while at > least and text[at - 1].isspace():
        at -= 1
    return at


def blanks_after(text: str, at: int) -> int:
    while at < len(text) and text[at].isspace():
        at += 1
    return at


def bracketed(text: str) -> Iterator[tuple[int, int, str]]:
    done = 0
    for m in _BRACKETED.finditer(text):
        start = blanks_before(text, m.start(), done)
        done = blanks_after(text, m.end())
        yield start, done, "@" if (m[1] or m[2] or m[3] or m[4]).lower() in ("at", "@") else "."


def addressed(text: str, start: int, local: str, domain: str, top: str) -> bool:
    """Whether a spoken address beyond the list of top domains is one: by its local part, the words before it, or a dot word."""
    if top.lower() in _PROSE or domain.split()[0].lower() in _PROSE or len(local) > LONGEST_LOCAL:
        return False
    if _MARKED.fullmatch(local):
        return True
    if not local.isalpha() or local.lower() in _PROSE:
        return False
    return bool(_CUE.search(text, max(0, start - 30), start) or re.search(r"\sdot\s", domain, re.I))


def local_part(text: str, end: int, least: int) -> tuple[int, list[tuple[int, int]]]:
    """The start of the local part that ends at ``end``, and its dot-words with their blanks, read leftwards."""
    start, dots = end, []
    while True:
        at = start
        while at > least and text[at - 1] in _LOCAL:
            at -= 1
        if at == start:  # no label before this dot-word
            return (dots.pop()[1] if dots else end), dots
        start = at
        if "." in text[start:end if not dots else dots[-1][0]]:
            return start, dots
        gap = blanks_before(text, start, least)
        word = gap
        while word > least and text[word - 1].isalpha() and gap - word < 6:
            word -= 1
        before = blanks_before(text, word, least)
        if gap == start or before == word or text[word:gap].lower() not in _DOT_WORDS:
            return start, dots
        dots.append((before, start))
        start = before


def domain_part(text: str, start: int) -> list[tuple[int, int, int, int]]:
    """Labels of the domain that starts here: (start of the dot, start, end, whether a dot-word stands before)."""
    m = _LABEL.match(text, start)
    labels = [(start, start, m.end(), 0)] if m else []
    while m and (m := _LABEL_AFTER.match(text, m.end())):
        labels.append((m.start(), m.start(2), m.end(), int(m[1] != ".")))
    return labels


def spoken(text: str) -> Iterator[tuple[int, int, str]]:
    """Bare at and dot words, only where both make up an address."""
    if not _AT_DOMAIN.search(text):
        return
    done = 0
    for mark in _AT_MARK.finditer(text):
        if mark.start() < done:
            continue
        end, domain_start = blanks_before(text, mark.start(), done), blanks_after(text, mark.end())
        labels = domain_part(text, domain_start)
        start, dots = local_part(text, end, done) if len(labels) > 1 else (end, [])
        if start == end:
            continue
        # The last label after a dot-word that is a known top domain, and the last of two and more letters.
        known = next((k for k in range(len(labels) - 1, 0, -1) if labels[k][3] and text[labels[k][1] : labels[k][2]].partition("-")[0].lower() in _TOPS), 0)
        other = next((k for k in range(len(labels) - 1, 0, -1) if labels[k][2] - labels[k][1] > 1 and text[labels[k][1] : labels[k][2]].isalpha()), 0)
        longer = not known or other > known and all(x[3] for x in labels[known + 1 : other + 1])
        if other and longer and addressed(text, start, text[start:end], text[domain_start : labels[other][2]], text[labels[other][1] : labels[other][2]]):
            known = other
        if not known:
            continue
        yield from ((a, b, ".") for a, b in reversed(dots))
        yield end, domain_start, "@"
        yield from ((a, b, ".") for a, b, _, word in labels[1 : known + 1] if word)
        done = labels[known][2]


def spaced_at(text: str) -> Iterator[tuple[int, int, str]]:
    return ((m.start(), m.end(), "@") for m in _SPACED_AT.finditer(text))


def spelled(text: str) -> Iterator[tuple[int, int, str]]:
    """Runs of six and more spelled digits and signs; the space between them goes."""
    for m in _SPELLED.finditer(text):
        times = 1
        for part in _SPELLED_PART.finditer(text, m.start(), m.end()):
            word = (part[1] or "").lower()
            if word in REPEATS:
                times = REPEATS[word]
                yield part.start(), part.end(), ""
            elif word:
                yield part.start(), part.end(), DIGIT_WORDS.get(word, SIGN_WORDS.get(word, "")) * (times if word in DIGIT_WORDS else 1)
                times = 1
            else:
                yield part.start(), part.end(), ""


def digit_letters(text: str) -> Iterator[tuple[int, int, str]]:
    return ((m.start(), m.end(), "".join("0" if c in "Oo" else "1" for c in m[0])) for m in _DIGIT_LETTER.finditer(text))


CHAIN = (lookalikes, bracketed, spaced_at, spoken, spelled, digit_letters)


def find_disguised(text: str, plain: dict[str, list[Span]]) -> dict[str, list[Span]]:
    tape = Tape(text)
    for step in CHAIN:
        tape.rewrite(step(tape.text))
    if tape.text is text or 1 not in tape.new and len(tape.text) == len(text):
        return {}
    found: dict[str, list[Span]] = {}
    for kind, find in FINDERS.items():
        for a, b in find(tape.text):
            source = (tape.start[a], tape.end[b - 1])
            if (1 in tape.new[a:b] or source[1] - source[0] != b - a) and not any(s < source[1] and source[0] < e for s, e in plain[kind]):
                found.setdefault(kind, []).append(source)
    return found


def find_all(text: str | None) -> tuple[dict[str, list[Span]], dict[str, list[Span]]]:
    """(plain, disguised) spans by kind, in code points, end exclusive."""
    if not text:
        return {k: [] for k in KINDS}, {}
    plain = find_plain(text)
    return plain, find_disguised(text, plain)


def listed(spans: dict[str, list[Span]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in sorted(set(spans.get(k, ()))))


SCHEMA = "n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_disguised long, found array<struct<kind:string,start:int,end:int,disguised:boolean>>"
_FOUND = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("disguised", pa.bool_())]))


def scan_pii(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document: counts and digest of the plain spans, all spans as text and as structs. Map-only."""
    source = docs.select(F.col(key), F.col(text).alias("__body"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_slices(batches):
            counts: list[list[int]] = [[] for _ in KINDS]
            digests, joined, extra, found = [], [], [], []
            for body in batch.column(1).to_pylist():
                plain, more = find_all(body)
                for k, kind in enumerate(KINDS):
                    counts[k].append(len(plain[kind]))
                digests.append(hashlib.sha256(listed(plain).encode()).hexdigest())
                joined.append(listed({k: plain[k] + more.get(k, []) for k in KINDS}))
                extra.append(sum(map(len, more.values())))
                found.append([{"kind": k, "start": a, "end": b, "disguised": d} for d, spans in ((False, plain), (True, more)) for k in KINDS for a, b in spans.get(k, ())])
            arrays = [batch.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests, pa.string()), pa.array(joined, pa.string()), pa.array(extra, pa.int64()), pa.array(found, _FOUND)]
            yield pa.RecordBatch.from_arrays(arrays, names=[key, *(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_disguised", "found"])

    return source.mapInArrow(run, f"`{key}` {source.schema[key].dataType.simpleString()}, {SCHEMA}")
