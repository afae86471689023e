"""Personal data by offset-preserving deobfuscation (operator 4).

Four base patterns run over the text as it is. A transducer then rewrites disguises (look-alike letters and digits,
invisible characters, spelled digits, "at" and "dot" in words or brackets) and keeps, for every rewritten piece, the
source characters it came from. The same detectors run over the rewritten text; what they find across a rewritten
piece is mapped back to source characters and added, unless a base span of its kind is already there.

All scans are linear in the text: runs of characters are entered at their left end only.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subsetsum.llm.common import map_batches

KINDS = ("email", "ip", "card", "phone")
Span = tuple[int, int, int]  # start, index of the kind, end

DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]*[\x20().0-9-][0-9]")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

# Letters that look like an ASCII letter, each followed by it.
LOOK_ALIKE = dict(
    pair
    for pair in (
        "аa еe оo рp сc уy хx іi јj ѕs һh ԁd ԛq ԝw ҽe ӏl "
        "АA ВB ЕE КK МM НH ОO РP СC ТT ХX УY ІI ЈJ ЅS "
        "αa οo ρp νv ιi κk τt υu ΑA ΒB ΕE ΖZ ΗH ΙI ΚK ΜM ΝN ΟO ΡP ΤT ΥY ΧX "
        "ıi ɑa ɡg ․. 。. ‐- ‑- ‒- –- −-"
    ).split(" ")
)
# Names of the digits 0 to 9 in four languages.
DIGIT_NAMES = (
    "zero one two three four five six seven eight nine",
    "null eins zwei drei vier fünf sechs sieben acht neun",
    "zéro un deux trois quatre cinq six sept huit neuf",
    "cero uno dos tres cuatro cinco seis siete ocho nueve",
)
DIGITS = {name: str(d) for names in DIGIT_NAMES for d, name in enumerate(names.split())}
INVISIBLE = "­​‌‍⁠﻿"
_names = "|".join(sorted(DIGITS, key=len, reverse=True))
_open, _close = r"[\[({<]", r"[\])}>]"
# A run of blanks is entered at its left end only, so that many of them in a row are read once.
_blanks = r"(?:(?<![ \t])[ \t]++)?+"
_digit = rf"(?:{_names}|[0-9]{{1,3}})"
SITE = re.compile(
    rf"(?P<hidden>[{INVISIBLE}]+)"
    rf"|(?P<at>{_blanks}{_open}[ \t]*+(?:at|@)[ \t]*+{_close}[ \t]*+)"
    rf"|(?P<dot>{_blanks}{_open}[ \t]*+(?:dot|\.)[ \t]*+{_close}[ \t]*+)"
    rf"|(?P<chain>\b{_digit}(?:[ \t]+dot[ \t]+{_digit}){{3}}\b)"
    r"|(?P<wordat>(?<=[A-Za-z0-9_])[ \t]+at[ \t]+(?=[A-Za-z0-9-]+[ \t]*(?:[\[({<][ \t]*)?dot\b))"
    r"|(?P<worddot>(?<=[A-Za-z0-9-])[ \t]+dot[ \t]+(?=[A-Za-z0-9-]))"
    r"|(?P<plus>\bplus[ \t]+(?=[0-9]))"
    rf"|(?P<spelled>\b(?:plus[ \t]+)?(?:{_names})(?:[ \t-]+(?:{_names}))+\b)"
    rf"|(?P<wide>[^\x00-ɏ{INVISIBLE}]+)",
    re.I,
)
#: Cheap sign that a text has any site at all.
SIGN = re.compile(rf"[^\x00-\xac\xae-ɏ]|{_open}[ \t]*(?:at|dot|@|\.)|\bdot\b|\bplus[ \t]+[0-9]|\b(?:{_names})[ \t-]+(?:{_names})\b", re.I)


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = 2 * d - 9 * (d > 4)
        total += d
    return total % 10 == 0


def detect(text: str) -> list[Span]:
    """Spans of the base patterns: leftmost, not overlapping within a kind; those failing their check are dropped."""
    found: list[Span] = []
    done = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            found.append((start, 0, m.end()))
            done = m.end()
        else:
            done = at + 1
        at = text.find("@", done)
    for m in IP.finditer(text):
        if all(len(p) <= 3 and int(p or "0") <= 255 for p in (x.lstrip("0") for x in m[0].split("."))):
            found.append((m.start(), 1, m.end()))
    for m in CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 14 <= len(digits) <= 19 and luhn(digits):
            found.append((m.start(), 2, m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 10 <= sum(c.isdigit() for c in m[0]) <= 15:
                found.append((m.start(), 3, m.end()))
    return found


def plain(chars: str) -> list[str]:
    """Each character's ASCII look-alike, or itself."""
    out = []
    for c in chars:
        if c in LOOK_ALIKE:
            out.append(LOOK_ALIKE[c])
            continue
        digit = unicodedata.digit(c, None)
        if digit is not None:
            out.append(str(digit))
            continue
        folded = unicodedata.normalize("NFKC", c)
        out.append(folded if len(folded) == 1 and folded.isascii() else c)
    return out


def rewrite(text: str) -> tuple[str, list[tuple[int, int, int, int]]]:
    """The text without disguises, and its rewritten pieces as (start, end) there and (start, end) in the source."""
    out: list[str] = []
    pieces: list[tuple[int, int, int, int]] = []
    size = at = 0

    def put(new: str, start: int, end: int) -> None:
        nonlocal size
        pieces.append((size, size + len(new), start, end))
        out.append(new)
        size += len(new)

    for m in SITE.finditer(text):
        start, end = m.span()
        kind = m.lastgroup
        if kind == "wide":
            new = plain(m[0])
            if all(a == b for a, b in zip(new, m[0])):
                continue
        out.append(text[at:start])
        size += start - at
        at = end
        if kind == "hidden":
            put("", start, end)
        elif kind in ("at", "wordat"):
            put("@", start, end)
        elif kind in ("dot", "worddot"):
            put(".", start, end)
        elif kind == "chain":
            put(".".join(DIGITS.get(w, w) for w in re.split(r"[ \t]+dot[ \t]+", m[0].lower())), start, end)
        elif kind == "plus":
            put("+", start, end)
        elif kind == "spelled":
            words = re.split(r"[ \t-]+", m[0].lower())
            put("".join("+" if w == "plus" else DIGITS[w] for w in words), start, end)
        else:
            for i, (new_char, old) in enumerate(zip(new, m[0])):
                if new_char == old:
                    out.append(old)
                    size += 1
                else:
                    put(new_char, start + i, start + i + 1)
    out.append(text[at:])
    return "".join(out), pieces


def disguised(text: str) -> list[Span]:
    """Spans, in source characters, that show only after rewriting."""
    if not SIGN.search(text):
        return []
    new, pieces = rewrite(text)
    if not pieces:
        return []
    starts, ends = [p[0] for p in pieces], [p[1] for p in pieces]

    def source(pos: int, right: bool) -> int:
        """Source place of a border: a border inside or beside a rewritten piece goes to the piece's own border."""
        if right:
            k = bisect.bisect_left(starts, pos) - 1
            if k < 0:
                return pos
            _, end, _, src_end = pieces[k]
            return src_end if pos <= end else src_end + pos - end
        k = bisect.bisect_right(starts, pos) - 1
        while k >= 0 and pieces[k][0] == pieces[k][1] == pos and k + 1 < len(pieces) and pieces[k + 1][0] == pos:
            k += 1
        if k < 0:
            return pos
        start, end, src, src_end = pieces[k]
        return src if start <= pos < end else src_end + pos - end

    found = []
    for start, kind, end in detect(new):
        k = bisect.bisect_right(ends, start)
        while k < len(pieces) and pieces[k][1] <= start and pieces[k][0] < pieces[k][1]:
            k += 1
        if k == len(pieces) or pieces[k][0] >= end:
            continue
        if kind == 0 and not re.search(r"\.[A-Za-z]{2,}$", new[start:end]):
            continue
        found.append((source(start, False), kind, source(end, True)))
    return found


def all_spans(text: str) -> tuple[list[Span], list[Span]]:
    """Base spans, and base and added spans together, both by start, then kind as listed."""
    base = sorted(detect(text))
    taken: dict[int, list[tuple[int, int]]] = {}
    for start, kind, end in base:
        taken.setdefault(kind, []).append((start, end))
    added = []
    for start, kind, end in disguised(text):
        have = taken.get(kind, [])
        k = bisect.bisect_left(have, (end, -1)) - 1
        if k < 0 or have[k][1] <= start:
            added.append((start, kind, end))
    return base, sorted({*base, *added})


def shown(spans: list[Span]) -> str:
    return ",".join(f"{KINDS[kind]}:{start}:{end}" for start, kind, end in spans)


def find_personal_data(docs: DataFrame) -> DataFrame:
    """Personal data in ``docs(doc_id, text)``.

    Returns doc_id, n_email, n_ip, n_card, n_phone (base spans of each kind), base_sha256 (digest of the base spans),
    spans (base and added, as kind:start:end in code points) and n_added. Null or empty text has no spans; repeated
    rows give repeated rows; an empty table an empty result; other columns are ignored; a text of any length is one row.
    """

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for text in batch.column("text"):
            base, every = all_spans(text.as_py() or "")
            n = [0] * 4
            for _, kind, _ in base:
                n[kind] += 1
            rows.append((*n, hashlib.sha256(shown(base).encode()).hexdigest(), shown(every), len(every) - len(base)))
        kinds = [pa.int64()] * 4 + [pa.string(), pa.string(), pa.int64()]
        names = [*(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added"]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(c, t) for c, t in zip(zip(*rows), kinds))], ["doc_id", *names])

    schema = f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"
    return map_batches(docs.select("doc_id", "text"), kernel, schema)


def mask(text: str) -> str:
    """Text with each run of overlapping spans replaced by the name of its first kind."""
    _, every = all_spans(text)
    out, at = [], 0
    for start, kind, end in every:
        if start >= at:
            out += [text[at:start], f"[{KINDS[kind].upper()}]"]
        at = max(at, end)
    return "".join([*out, text[at:]]) if every else text


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with personal data in ``text`` masked; rows and other columns stay, n_chars (if there) follows the new text.

    Null text stays null and empty text empty; null ids, repeated rows and columns of any name stay as they are; an empty table gives an empty one; long texts are read whole.
    """

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = pa.array([None if t is None else mask(t) for t in (v.as_py() for v in batch.column("text"))], pa.string())
        return pa.RecordBatch.from_arrays([texts if n == "text" else batch.column(n) for n in batch.schema.names], names=batch.schema.names)

    out = map_batches(docs, kernel, docs.schema)
    return recount(out) if "n_chars" in docs.columns else out


def recount(docs: DataFrame) -> DataFrame:
    return docs.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
