"""Personal data: plain patterns, and disguised forms found through transducers.

Plain matches are searched in the text as it stands.  Then the text goes through
two transducers, each of which rewrites it and keeps, for every rewritten stretch,
the source stretch it came from:

1. characters, of any script: look-alike letters, full-width and other compatible
   forms, digits of all scripts, spaces and dashes become ASCII; invisible
   characters vanish;
2. words, in the corpus' four languages.  One automaton reads spelled digits
   (with numerals, "double", "plus", "dot" among them) and writes numerals.
   Another stands at each word or sign for *at*: bracketed words for *at* and *dot*
   become signs wherever they stand; a bare word becomes one where a chain of
   labels with at least one disguised dot follows and a name goes before.

The same patterns run on the result.  A match counts when it holds a rewritten
stretch and its source span does not touch a plain one; spans are mapped back to
the source's code points.  A text that no transducer changes is not searched again.

Map-only; whole texts; names, labels, chains and gaps of any length, each read
once, so time is linear in a text's length.  Defined results: a null or empty text
has no spans; repeated rows are searched each; an empty table gives an empty
result; other columns are ignored by ``find`` and passed through by ``redact``.
"""

from __future__ import annotations

import re
import unicodedata
from bisect import bisect_right
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from condrules.llm.common import doc_text, small_batches, trimmed

KINDS = ("email", "ip", "card", "phone")

Span = tuple[int, int]

# ---- plain patterns ---------------------------------------------------------

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_HOST = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")
_NOT_DIGIT = re.compile("[^0-9]+")


def _emails(text: str) -> list[Span]:
    """Around each at sign; what precedes it cannot hold another one."""
    out: list[Span] = []
    end, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        host = _HOST.match(text, at) if start < at else None
        if host:
            end = host.end()
            out.append((start, end))
        at = text.find("@", max(at + 1, end))
    return out


def _octet(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) < 4 and int(part or 0) <= 255


def _luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) << (i & 1)
        total += n - 9 if n > 9 else n
    return total % 10 == 0


def _card(match: str) -> bool:
    digits = _NOT_DIGIT.sub("", match)
    return 16 <= len(digits) <= 19 and _luhn(digits)


def plain_spans(text: str) -> dict[str, list[Span]]:
    """Leftmost matches of each kind that do not overlap; failing ones dropped."""
    found: dict[str, list[Span]] = {k: [] for k in KINDS}
    if "@" in text:
        found["email"] = _emails(text)
    if _DIGIT.search(text):
        found["ip"] = [m.span() for m in _IP.finditer(text) if all(map(_octet, m[0].split(".")))]
        found["card"] = [m.span() for m in _CARD.finditer(text) if _card(m[0])]
        if "+" in text:
            found["phone"] = [m.span() for m in _PHONE.finditer(text) if 8 <= len(_NOT_DIGIT.sub("", m[0])) <= 15]
    return found


# ---- transducers ------------------------------------------------------------

# Letters of other scripts that look like ASCII ones, pairwise.
_ALIKE = "аa еe оo рp сc уy хx ѕs іi јj ԁd ԛq ԝw һh ӏl АA ВB ЕE КK МM НH ОO РP СC ТT ХX ЅS ІI ЈJ " \
    "οo αa νv ρp τt υu ιi κk ΑA ΒB ΕE ΖZ ΗH ΙI ΚK ΜM ΝN ΟO ΡP ΤT ΥY ΧX ıi ɡg ℓl"  # fmt: skip
# Characters that show nothing.
_INVISIBLE = "­​‌‍⁠﻿"
# Signs in other shapes.
_SIGNS = {"。": ".", "․": ".", "·": ".", "•": ".", "﹫": "@"}
_SIGNS |= dict.fromkeys("‐‑‒–—−", "-")
_PAIRS = {p[0]: p[1] for p in _ALIKE.split()}


def ascii_of(ch: str) -> str | None:
    """What a character is rewritten to; None where it stays."""
    if ch in _INVISIBLE:
        return ""
    if ch in _PAIRS:
        return _PAIRS[ch]
    if ch in _SIGNS:
        return _SIGNS[ch]
    digit = unicodedata.decimal(ch, None)
    if digit is not None:
        return str(digit)
    if unicodedata.category(ch) == "Zs":
        return " "
    plain = unicodedata.normalize("NFKC", ch)
    return plain if plain and all("!" <= x <= "~" for x in plain) else None


class _Characters(dict):
    """The character transducer: every character outside ASCII with its output, made on demand."""

    def __missing__(self, ch: str) -> str | None:
        self[ch] = new = ascii_of(ch)
        return new


_OUTPUT = _Characters()


class _Rewritten:
    """A text, and where its stretches stand in the text it was made of."""

    def __init__(self):
        self.parts: list[str] = []
        self.starts: list[int] = []  # in the new text
        self.sources: list[tuple[int, int, bool]] = []  # source span; rewritten?
        self.size = 0

    def put(self, new: str, start: int, end: int, changed: bool) -> None:
        if new or changed:
            self.parts.append(new)
            self.starts.append(self.size)
            self.sources.append((start, end, changed))
            self.size += len(new)

    def text(self) -> str:
        return "".join(self.parts)

    def source(self, start: int, end: int) -> tuple[int, int, bool]:
        """Source span of a span of the new text, and whether it was rewritten."""
        i, j = bisect_right(self.starts, start) - 1, bisect_right(self.starts, end - 1) - 1
        a, _, c = self.sources[i]
        d, e, f = self.sources[j]
        first = a if c else a + start - self.starts[i]
        last = e if f else d + end - self.starts[j]
        return first, last, any(x[2] for x in self.sources[i : j + 1])


def rewrite_characters(text: str) -> _Rewritten | None:
    """The text in ASCII look; None where no character is rewritten."""
    if text.isascii():
        return None
    odd = [ch for ch in set(text) if ch > "\x7f" and _OUTPUT[ch] is not None]
    if not odd:
        return None
    out, at = _Rewritten(), 0
    for m in re.finditer("[" + "".join(map(re.escape, odd)) + "]", text):
        i = m.start()
        out.put(text[at:i], at, i, False)
        out.put(_OUTPUT[m[0]], i, i + 1, True)
        at = i + 1
    out.put(text[at:], at, len(text), False)
    return out


# Digits spelled in the corpus' four languages.
_SPELLED = {
    "zero": "0", "oh": "0", "one": "1", "two": "2", "three": "3", "four": "4", "five": "5", "six": "6", "seven": "7",
    "eight": "8", "nine": "9", "null": "0", "eins": "1", "zwei": "2", "drei": "3", "vier": "4", "fünf": "5",
    "sechs": "6", "sieben": "7", "acht": "8", "neun": "9", "zéro": "0", "deux": "2", "trois": "3", "quatre": "4",
    "cinq": "5", "sept": "7", "huit": "8", "neuf": "9", "cero": "0", "uno": "1", "dos": "2", "tres": "3",
    "cuatro": "4", "cinco": "5", "seis": "6", "siete": "7", "ocho": "8", "nueve": "9", "un": "1",
}
_TIMES = {"double": 2, "triple": 3, "doble": 2}
# Words for the signs, in the same languages.
_DOT_WORDS = ("dot", "punkt", "point", "punto")
_AT_WORDS = ("at", "ät", "arobase", "arobas", "arroba", "klammeraffe")
_NAMED = {"plus": "+", "más": "+", "dash": "-", "tiret": "-", "strich": "-", "guion": "-", **dict.fromkeys(_DOT_WORDS, ".")}
#: Digits that a chain must spell to be rewritten.
_LEAST = 3
_ONE = "|".join(sorted(_SPELLED, key=len, reverse=True))
_TOKEN = re.compile(r"[^\W_]+")
_GAP = " \t,-"
_SEVERAL = re.compile(rf"(?<!\w)(?:{_ONE})(?!\w)(?:[ \t,\-]+(?:\w+[ \t,\-]+)?(?:{_ONE})(?!\w)){{2}}", re.I)


def _number_edits(text: str) -> Iterator[tuple[int, int, str]]:
    """Spelled digits as numerals: ``start, end, new`` of each word and the gap before it."""
    if not _SEVERAL.search(text):
        return
    chain: list[tuple[int, int, str]] = []
    spelled = end = useful = 0
    times = 1
    for m in _TOKEN.finditer(text):
        word = m[0].lower()
        new = _SPELLED.get(word)
        sign = _NAMED.get(word)
        known = new is not None or sign is not None or word in _TIMES or (word.isascii() and word.isdigit())
        gap = text[end : m.start()]
        if chain and not (known and gap and not gap.strip(_GAP)):
            if spelled >= _LEAST:
                yield from chain[:useful]
            chain, spelled, useful, times = [], 0, 0, 1
        if not known:
            end = m.end()
            continue
        if new is not None:
            out, spelled = new * times, spelled + 1
        elif word in _TIMES:
            out = ""
        else:
            out = sign or m[0]
        times = _TIMES.get(word, 1)
        # what stands before the first word of a chain is not part of it
        chain.append((end if chain else m.start(), m.end(), out))
        if out and out != "." and out != "-":
            useful = len(chain)
        end = m.end()
    if spelled >= _LEAST:
        yield from chain[:useful]


_AT = "|".join(_AT_WORDS)
_DOT = "|".join(_DOT_WORDS)
_OPEN, _CLOSE = r"[\[({<]", r"[\])}>]"


def _boxed(words: str) -> str:
    """A word in brackets, or between dashes that stand apart, with the space around it."""
    return rf"(?<!\s)\s*+(?:{_OPEN}\s*+(?:{words})\s*+{_CLOSE}|(?<=\s)[-_*]++(?:{words})[-_*]++(?=\s))\s*+"


def _bare(words: str) -> str:
    return rf"(?<!\s)\s++(?:{words})\s++"


_AT_SIGN = re.compile(rf"(?P<boxed>{_boxed(_AT + '|@')})|(?P<bare>{_bare(_AT)})|@", re.I)
_DOT_SIGN = re.compile(rf"(?P<boxed>{_boxed(_DOT + '|[.]')})|(?P<bare>{_bare(_DOT)})|[.]", re.I)
_BOXED_DOT = re.compile(_boxed(_DOT + "|[.]"), re.I)
_LABEL = re.compile(r"[A-Za-z0-9-]++")
_NAME_SIGNS = _LOCAL - {"."}
_SIGN_WORD = re.compile(rf"(?<!\w)(?:{_AT}|{_DOT})(?!\w)|{_OPEN}\s*[@.]\s*{_CLOSE}", re.I)


def _labels_after(text: str, at: int) -> list[tuple[int, int, bool]]:
    """Dots between the labels that begin at ``at``: ``start, end, disguised``; empty without a disguised one."""
    dots: list[tuple[int, int, bool]] = []
    label = _LABEL.match(text, at)
    while label:
        dot = _DOT_SIGN.match(text, label.end())
        if dot is None:
            break
        label = _LABEL.match(text, dot.end())
        if label:
            dots.append((dot.start(), dot.end(), dot[0] != "."))
    return dots if any(d for _, _, d in dots) else []


def _dots_before(text: str, at: int, least: int) -> list[tuple[int, int]] | None:
    """Disguised dots of the name that ends at ``at``; None without a name."""
    dots: list[tuple[int, int]] = []
    start = at
    while True:
        end = start
        while start > least and text[start - 1] in _LOCAL:
            start -= 1
        if start == end:
            return dots[:-1] if dots else None
        # a word for a dot, between spaces, and a name before it
        right = start
        while right > least and text[right - 1].isspace():
            right -= 1
        left = right
        while left > least and text[left - 1].isalpha():
            left -= 1
        outer = left
        while outer > least and text[outer - 1].isspace():
            outer -= 1
        spaced = right < start and outer < left
        if not spaced or text[left:right].lower() not in _DOT_WORDS or outer == least or text[outer - 1] not in _NAME_SIGNS:
            return dots
        dots.append((outer, start))
        start = outer


def _sign_edits(text: str) -> Iterator[tuple[int, int, str]]:
    """Words and boxes for *at* and *dot* as signs."""
    if not _SIGN_WORD.search(text):
        return
    for m in _BOXED_DOT.finditer(text):
        yield m.start(), m.end(), "."
    least = 0
    for m in _AT_SIGN.finditer(text):
        dots = _labels_after(text, m.end())
        if m["bare"]:
            before = _dots_before(text, m.start(), least) if dots else None
            if before is None:
                continue
            yield from ((a, b, ".") for a, b in before)
        if m["bare"] or m["boxed"]:
            yield m.start(), m.end(), "@"
        for a, b, disguised in dots:
            if disguised:
                yield a, b, "."
            least = b


def rewrite_words(text: str) -> _Rewritten | None:
    """The text with signs and numerals for words; None where nothing is rewritten."""
    edits = sorted({*_number_edits(text), *_sign_edits(text)})
    if not edits:
        return None
    out, at = _Rewritten(), 0
    for start, end, new in edits:
        if start >= at:
            out.put(text[at:start], at, start, False)
            out.put(new, start, end, True)
            at = end
    out.put(text[at:], at, len(text), False)
    return out


def disguised_spans(text: str, plain: dict[str, list[Span]]) -> dict[str, list[Span]]:
    """Spans that only the rewritten text shows, apart from the plain ones."""
    found: dict[str, list[Span]] = {k: [] for k in KINDS}
    first = rewrite_characters(text)
    seen = first.text() if first else text
    words = rewrite_words(seen)
    if first is None and words is None:
        return found
    final = words.text() if words else seen
    taken = sorted(s for spans in plain.values() for s in spans)
    starts = [s for s, _ in taken]
    furthest = list(accumulate((e for _, e in taken), max))
    for kind, spans in plain_spans(final).items():
        for start, end in spans:
            changed = False
            for step in (words, first):
                if step:
                    start, end, altered = step.source(start, end)
                    changed |= altered
            if not changed:
                continue
            i = bisect_right(starts, start)
            before = i and furthest[i - 1] > start
            if not before and not (i < len(taken) and taken[i][0] < end):
                found[kind].append((start, end))
    return found


# ---- operators --------------------------------------------------------------

_SPANS = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32()), ("plain", pa.bool_())]))
_DDL = "array<struct<kind:string,start:int,end:int,plain:boolean>>"


def spans_of(text: str) -> list[dict]:
    """All spans of a text, by kind and then by start."""
    plain = plain_spans(text)
    more = disguised_spans(text, plain)
    out = []
    for kind in KINDS:
        own = [(s, e, True) for s, e in plain[kind]] + [(s, e, False) for s, e in more[kind]]
        out += [{"kind": kind, "start": s, "end": e, "plain": p} for s, e, p in sorted(own)]
    return out


def find(docs: DataFrame) -> DataFrame:
    """``doc_id, spans`` of every row of ``docs``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = [spans_of(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(spans, _SPANS)], names=["doc_id", "spans"])

    return doc_text(docs).mapInArrow(trimmed(run), f"doc_id long, spans {_DDL}")


def listed(spans: Column) -> Column:
    """``kind:start:end`` of each span, joined by commas."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def _of_kind(kind: str):
    return lambda s: s["kind"] == kind


def digest(found: DataFrame) -> DataFrame:
    """Counts and digest of the plain spans, and the list of all spans."""
    plain = F.filter("spans", lambda s: s["plain"])
    counts = [F.size(F.filter(plain, _of_kind(k))).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(listed(plain), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def redact(docs: DataFrame) -> DataFrame:
    """``docs`` with every span replaced by its kind in brackets."""
    at = small_batches(docs).columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for value in batch.column(at):
                text = value.as_py()
                end, out = 0, []
                for s in sorted(spans_of(text or ""), key=lambda s: (s["start"], -s["end"])):
                    if s["start"] >= end:
                        out += [text[end : s["start"]], f"[{s['kind']}]"]
                        end = s["end"]
                texts.append(None if text is None else "".join(out) + text[end:])
            columns = list(batch.columns)
            columns[at] = pa.array(texts, batch.schema.field(at).type)
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema)

    return docs.mapInArrow(trimmed(run), docs.schema)
