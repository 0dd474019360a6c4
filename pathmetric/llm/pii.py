"""PII with offset-preserving deobfuscation.

A disguised text runs through a cascade of transducers (look-alikes, spelled digits, signs); each rewrites
by patterns and composes the map from its output's characters to spans of the source.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata
from collections.abc import Iterator

from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .textops import slices, spans

#: Kinds in the order that breaks ties of the start.
KINDS = ("email", "ip", "card", "phone")

# Identifier patterns (fixed values); runs are possessive, so that every search is linear in the text.
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost matches, found from each at sign outwards."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            yield start, m.end()
            done = m.end()
        at = text.find("@", max(at + 1, done))


def _valid_ip(s: str) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in s.split("."))


def _valid_card(s: str) -> bool:
    digits = [ord(c) - 48 for c in s if "0" <= c <= "9"]
    if not 12 <= len(digits) <= 19:
        return False
    return sum(d if k % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for k, d in enumerate(reversed(digits))) % 10 == 0


def _valid_phone(s: str) -> bool:
    return 9 <= sum("0" <= c <= "9" for c in s) <= 15


def detect(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind, end)`` of identifiers written plainly, in order."""
    found = [(a, 0, b) for a, b in _emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        if "." in text:
            found += [(m.start(), 1, m.end()) for m in _IP.finditer(text) if _valid_ip(m.group())]
        found += [(m.start(), 2, m.end()) for m in _CARD.finditer(text) if _valid_card(m.group())]
        if "+" in text:
            found += [(m.start(), 3, m.end()) for m in _PHONE.finditer(text) if _valid_phone(m.group())]
    return sorted(found)


# Look-alikes of ASCII letters and signs (fixed values): Cyrillic, Greek, dashes, dots, at signs.
_LOOKALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y", "і": "i", "ј": "j", "ѕ": "s", "һ": "h", "ԁ": "d", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h",
    "А": "A", "В": "B", "Е": "E", "К": "K", "М": "M", "Н": "H", "О": "O", "Р": "P", "С": "C", "Т": "T", "Х": "X", "І": "I", "Ѕ": "S", "Ј": "J",
    "α": "a", "ο": "o", "ρ": "p", "ν": "v", "ι": "i", "κ": "k", "τ": "t", "υ": "u", "Α": "A", "Β": "B", "Ε": "E", "Η": "H", "Ι": "I", "Κ": "K", "Μ": "M", "Ν": "N", "Ο": "O", "Ρ": "P", "Τ": "T", "Χ": "X", "Ζ": "Z",
    "ı": "i", "ɑ": "a", "ɡ": "g", "‐": "-", "‑": "-", "‒": "-", "–": "-", "—": "-", "−": "-", "․": ".", "。": ".", "·": ".", "•": ".", "∙": ".", "⋅": ".", " ": " ", " ": " ", " ": " ",
}
#: Characters without a width, dropped.
_UNSEEN = frozenset("­​‌‍⁠﻿")
#: Digit words (fixed values), with the word for a leading plus.
_DIGIT_WORDS = dict(zip("zero one two three four five six seven eight nine oh".split(), "01234567890"))
_LEAST_SPELLED = 4

_SPELLED = re.compile(
    r"(?<![A-Za-z])(?:plus[\s,]+)?(?:%s)(?:[\s,-]{1,3}(?:%s|dot|point))*(?![A-Za-z])" % (("|".join(_DIGIT_WORDS),) * 2), re.I
)
_WORD = re.compile("[A-Za-z]+")
_OPEN, _CLOSE = r"[\[({<]", r"[\])}>]"
_BRACKET_CORE = re.compile(rf"{_OPEN}\s{{0,3}}(?:(?P<at>at|@|arroba)|(?P<dot>dot|\.|punkt|point|punto))\s{{0,3}}{_CLOSE}", re.I)
_BRACKETED = re.compile(rf"\s{{0,3}}{_BRACKET_CORE.pattern}\s{{0,3}}", re.I)
_ENTITY = re.compile(r"&(?:#64|#x40|commat);|(&(?:#46|#x2e|period);)", re.I)
_BARE_AT = re.compile(r"(?<=[A-Za-z0-9])(?P<at>\s{1,3}at\s{1,3}|[_-]at[_-])(?=[A-Za-z0-9-]{1,63}(?:\s{1,3}dot\s{1,3}|[_-]dot[_-]|\.)[A-Za-z])", re.I)
_BARE_DOT = re.compile(r"(?<=[A-Za-z0-9])(?:\s{1,3}dot\s{1,3}|[_-]dot[_-])(?=[A-Za-z0-9])", re.I)


def _plain(c: str) -> str:
    """What a character reads as: itself, an ASCII look-alike, or nothing."""
    if c < "\x80":
        return c
    if c in _UNSEEN:
        return ""
    if c in _LOOKALIKES:
        return _LOOKALIKES[c]
    wide = unicodedata.normalize("NFKC", c)
    if len(wide) == 1 and wide < "\x80":
        return wide
    digit = unicodedata.decimal(c, None)
    return c if digit is None else str(digit)


class Normalised:
    """A text under rewriting; every character remembers the source span it stands for."""

    def __init__(self, text: str):
        self.text, self.source = text, [(k, k + 1) for k in range(len(text))]

    def rewrite(self, edits: list[tuple[int, int, str]]) -> None:
        """Replace disjoint ascending spans; a replacement's characters stand for the span's whole source."""
        if not edits:
            return
        text, source, at = [], [], 0
        for a, b, put in edits:
            text.append(self.text[at:a]), source.extend(self.source[at:a])
            whole = (self.source[a][0], self.source[b - 1][1])
            text.append(put), source.extend([whole] * len(put))
            at = b
        text.append(self.text[at:]), source.extend(self.source[at:])
        self.text, self.source = "".join(text), source

    def characters(self) -> None:
        read = {c: _plain(c) for c in set(self.text) if c >= "\x80"}
        self.rewrite([(k, k + 1, read[c]) for k, c in enumerate(self.text) if c >= "\x80" and read[c] != c])

    def spelled_digits(self) -> None:
        edits = []
        for m in _SPELLED.finditer(self.text):
            words = [w.group().lower() for w in _WORD.finditer(m.group())]
            if sum(w in _DIGIT_WORDS for w in words) >= _LEAST_SPELLED:
                put = "".join("+" if w == "plus" else _DIGIT_WORDS.get(w, ".") for w in words)
                edits.append((m.start(), m.end(), put))
        self.rewrite(edits)

    def signs(self) -> None:
        self.rewrite([(m.start(), m.end(), "." if m.group(1) else "@") for m in _ENTITY.finditer(self.text)])
        self.rewrite([(m.start(), m.end(), "@" if m.group("at") else ".") for m in _BRACKETED.finditer(self.text)])
        self.rewrite([(m.start(), m.end(), "@") for m in _BARE_AT.finditer(self.text)])
        # A bare dot word counts only after an at sign, inside what may be one address.
        edits = []
        for m in _BARE_DOT.finditer(self.text):
            start = edits[-1][1] if edits and re.fullmatch(r"[A-Za-z0-9-]*", self.text[edits[-1][1] : m.start()]) else None
            before = re.search(r"@[A-Za-z0-9.-]*$", self.text[max(0, m.start() - 255) : m.start()])
            if before or start is not None:
                edits.append((m.start(), m.end(), "."))
        self.rewrite(edits)


# What a text must hold for a transducer to apply, over bytes with A-Z lowered, white space as a space and _ as a hyphen.
_FLAT = np.arange(256, dtype=np.uint8)
_FLAT[65:91] += 32
_FLAT[[*range(9, 14), *range(28, 32)]] = 32
_FLAT[ord("_")] = ord("-")
_DIGITS = "|".join(_DIGIT_WORDS)
_MAY_SPELL = re.compile(rf"(?:{_DIGITS})(?:[ ,-]{{1,3}}(?:{_DIGITS}|dot|point)){{{_LEAST_SPELLED - 1}}}".encode())
_MAY_BRACKET = re.compile(rb"[\[({<] {0,3}(?:at|@|arroba|dot|\.|punkt|point|punto) {0,3}[\])}>]")
_MAY_AT = re.compile(rb"[ -]at[ -]{1,3}[a-z0-9-]{1,63}(?: {1,3}dot {1,3}|-dot-|\.)[a-z]")
_IS_DIGIT = np.zeros(256, bool)
_IS_DIGIT[48:58] = True
_OPENS = np.isin(np.arange(256), [ord(c) for c in "[({<"])


@cache
def rewritten_characters() -> np.ndarray:
    """Which code points read as something else; those that only the patterns' case folding or white space take are among them."""
    out = np.zeros(0x110000, bool)
    for k in range(0x80, 0x110000):
        c = chr(k)
        out[k] = _plain(c) != c or c.isspace() or c == "İ"
    return out


def _places(data: bytes, part: bytes) -> Iterator[int]:
    at = data.find(part)
    while at >= 0:
        yield at
        at = data.find(part, at + 1)


def disguised_rows(raw: np.ndarray, off: np.ndarray, odd: np.ndarray) -> np.ndarray:
    """Whether any transducer may apply to each text of a slice.

    Each test is weaker than the transducer's own pattern; a later transducer that needs an earlier one's
    output is covered by the test of the earlier one.  ``odd`` is ``rewritten_characters()``.
    """
    n = len(off) - 1
    out = np.zeros(n, bool)
    if not len(raw):
        return out
    owner = lambda at: np.searchsorted(off, at, "right") - 1
    flat = _FLAT[raw].tobytes()
    if raw.max() > 127:
        lead = np.flatnonzero((raw & 0xC0) != 0x80)
        codes = np.frombuffer(raw.tobytes().decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
        # Broken encoding can't come out of Spark; should it, the whole slice is looked at.
        out[owner(lead[odd[codes]]) if len(codes) == len(lead) else slice(None)] = True
    hits = []
    for at in np.flatnonzero(raw == 38).tolist():
        if _ENTITY.match(flat[at : at + 8].decode("latin-1")):
            hits.append(at)
    for at in np.flatnonzero(_OPENS[raw]).tolist():
        if _MAY_BRACKET.match(flat, at):
            hits.append(at)
    for word in (b" at ", b"-at-", b" at-", b"-at "):
        hits += [at for at in _places(flat, word) if _MAY_AT.match(flat, at)]
    if hits:
        out[owner(np.array(hits))] = True
    for k in np.unique(owner(np.flatnonzero(raw == 64))).tolist():
        if not out[k] and any(flat.find(x, off[k], off[k + 1]) >= 0 for x in (b" dot ", b"-dot-", b" dot-", b"-dot ")):
            out[k] = True
    for k in np.flatnonzero(~out).tolist():
        out[k] = _MAY_SPELL.search(flat, off[k], off[k + 1]) is not None
    return out


def _disguised(text: str) -> bool:
    raw = np.frombuffer(text.encode("utf-8", "replace"), np.uint8)
    return bool(disguised_rows(raw, np.array([0, len(raw)]), rewritten_characters())[0])


def _chains(joined: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First and last members of runs in which each member is joined to the next."""
    first = np.flatnonzero(np.concatenate([[True], ~joined]))
    return first, np.append(first[1:], len(joined) + 1) - 1


def detect_rows(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Plain identifiers of a slice of texts: ``row, start, kind, end`` in bytes of the slice, in order.

    Runs of digits and what stands between them give numbered kinds for all texts at once; at and plus
    signs lead to the others.
    """
    found = []
    data = raw.tobytes()
    ends_at = lambda k: int(off[np.searchsorted(off, k, "right")])
    starts, ends, doc = spans(raw, off, _IS_DIGIT)
    if len(starts) > 1:
        between = raw[np.minimum(ends[:-1], len(raw) - 1)]
        close = (starts[1:] - ends[:-1] == 1) & (doc[1:] == doc[:-1])
        first, last = _chains(close & (between == 46))
        for a, z in zip(*(x[last - first >= 3].tolist() for x in (first, last))):
            found += [(int(starts[k]), 1, int(ends[k + 3])) for k in range(a, z - 2, 4)]
        found = [f for f in found if _valid_ip(data[f[0] : f[2]].decode())]
    else:
        close = between = np.zeros(0, np.uint8)
    if len(starts):
        first, last = _chains((close > 0) & ((between == 32) | (between == 45)))
        total = np.concatenate([[0], np.cumsum(ends - starts)])
        digits = total[last + 1] - total[first]
        for k in np.flatnonzero((digits >= 12) & (digits <= 19)):
            a, b = int(starts[first[k]]), int(ends[last[k]])
            if _valid_card(data[a:b].decode()):
                found.append((a, 2, b))
    for at in np.flatnonzero(raw == 43).tolist():
        m = _PHONE_BYTES.match(data, at, ends_at(at))
        if m and _valid_phone(m.group().decode()):
            found.append((at, 3, m.end()))
    done = 0
    for at in np.flatnonzero(raw == 64).tolist():
        least = max(done, int(off[np.searchsorted(off, at, "right") - 1]))
        start = at
        while start > least and _LOCAL_BYTE[data[start - 1]]:
            start -= 1
        m = _DOMAIN_BYTES.match(data, at + 1, ends_at(at)) if least <= start < at else None
        if m:
            found.append((start, 0, m.end()))
            done = m.end()
    found.sort()
    start, kind, end = (np.array(x, np.int64) for x in zip(*found)) if found else (np.zeros(0, np.int64),) * 3
    return np.searchsorted(off, start, "right") - 1, start, kind, end


_DOMAIN_BYTES, _PHONE_BYTES = (re.compile(p.pattern.encode()) for p in (_DOMAIN, _PHONE))
_LOCAL_BYTE = [chr(k) in _LOCAL for k in range(256)]


def find_spans(text: str) -> tuple[list, list]:
    """Plain spans, and those that deobfuscation adds; both ``(start, kind, end)`` in code points of the source.

    An added span was rewritten somewhere and overlaps no plain span of its kind.
    """
    base = detect(text)
    if not _disguised(text):
        return base, []
    n = Normalised(text)
    n.characters()
    n.spelled_digits()
    n.signs()
    if n.text == text:
        return base, []
    added = []
    taken = {k: [(a, b) for a, kind, b in base if kind == k] for k in range(len(KINDS))}
    for a, kind, b in detect(n.text):
        start, end = n.source[a][0], n.source[b - 1][1]
        if n.text[a:b] != text[start:end]:
            if not any(x < end and start < y for x, y in taken[kind]):
                added.append((start, kind, end))
    return base, sorted(set(added))


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def found_spans(column, odd: np.ndarray) -> Iterator[tuple[int, int, list]]:
    """Per slice ``(first row, end row, spans)``: of each text that holds any, ``(row, plain, added)`` with rows from 0."""
    for at, end, raw, off in slices(column):
        row, start, kind, stop = detect_rows(raw, off)
        place = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])  # code points before a byte
        base = place[off[:-1]]
        cut = np.searchsorted(row, np.arange(end - at + 1))
        out = []
        disguised = disguised_rows(raw, off, odd)
        for k in np.flatnonzero(disguised | (np.diff(cut) > 0)).tolist():
            if disguised[k]:
                out.append((k, *find_spans(column[at + k].as_py())))
            else:
                part = slice(cut[k], cut[k + 1])
                out.append((k, list(zip((place[start[part]] - base[k]).tolist(), kind[part].tolist(), (place[stop[part]] - base[k]).tolist())), []))
        yield at, end, out


_NO_SPANS = hashlib.sha256(b"").hexdigest()


def find_pii(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` plus ``n_email, n_ip, n_card, n_phone`` (plain spans), ``n_added, base_spans, base_sha256, spans``.

    Spans are ``kind:start:end`` in code points of the whole text, end exclusive.  Plain identifiers are
    looked up for a slice of texts at once; only texts that a transducer may rewrite are rewritten.
    Null text counts as empty: no spans.  Very long texts are searched in linear time; repeated rows give
    equal rows; an empty table stays empty; columns named like the results are replaced.  No shuffle.
    """
    counts = [f"n_{k}" for k in KINDS]
    names = [*counts, "n_added", "base_spans", "base_sha256", "spans"]
    docs = docs.drop(*names)
    kinds = [LongType()] * 5 + [StringType()] * 3
    schema = StructType([*docs.schema.fields, *(StructField(n, t) for n, t in zip(names, kinds))])
    shared = docs.sparkSession.sparkContext.broadcast(np.packbits(rewritten_characters()))

    def found(batches):
        odd = np.unpackbits(shared.value).astype(bool)
        for b in batches:
            for at, end, rows in found_spans(b.column(text_col), odd):
                number = np.zeros((5, end - at), np.int64)
                line, digest, both = [""] * (end - at), [_NO_SPANS] * (end - at), [""] * (end - at)
                for k, base, added in rows:
                    for _, kind, _ in base:
                        number[kind, k] += 1
                    number[4, k] = len(added)
                    line[k] = written(base)
                    digest[k] = hashlib.sha256(line[k].encode()).hexdigest()
                    both[k] = written(sorted(base + added)) if added else line[k]
                cols = [*(pa.array(x) for x in number), *(pa.array(x, pa.string()) for x in (line, digest, both))]
                part = b.slice(at, end - at)
                yield pa.RecordBatch.from_arrays([*part.columns, *cols], [*part.schema.names, *names])

    return docs.mapInArrow(found, schema)


def mask_pii(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with every span of ``find_pii`` replaced by its kind in angle brackets.

    Overlapping spans are masked once, under the kind that begins first.  Null text stays null, empty
    text empty; repeated rows give equal rows; an empty table stays empty; other columns pass.  No shuffle.
    """
    shared = docs.sparkSession.sparkContext.broadcast(np.packbits(rewritten_characters()))

    def masked(batches):
        odd = np.unpackbits(shared.value).astype(bool)
        for b in batches:
            out = b.column(text_col).to_pylist()
            for at, _, rows in found_spans(b.column(text_col), odd):
                for k, base, added in rows:
                    text, parts, done = out[at + k], [], 0
                    for a, kind, e in sorted(base + added):
                        if a >= done:
                            parts += [text[done:a], f"<{KINDS[kind]}>"]
                        done = max(done, e)
                    out[at + k] = "".join([*parts, text[done:]])
            cols = [pa.array(out, pa.string()) if c == text_col else b.column(c) for c in b.schema.names]
            yield pa.RecordBatch.from_arrays(cols, b.schema.names)

    return docs.mapInArrow(masked, docs.schema)
