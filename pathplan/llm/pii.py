"""Personal data in plain and disguised form, with spans in the source text.

Plain matches follow fixed patterns.  Disguised ones are looked for in a normal form that two transducers make: the first
drops invisible characters and turns look-alikes into ASCII, the second turns bracketed or spoken "at" and "dot" into
signs and runs of spelled digits into digits.  Both keep a map of what they replaced, so that a match in the normal form
is carried back to the characters of the source that it came from.
"""

from __future__ import annotations

import re
import unicodedata
from bisect import bisect_right

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_map, texts

KINDS = ("email", "ip", "card", "phone")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
#: A match can only start where a run of digits starts, so runs are never scanned digit by digit.
IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
DOTTED = re.compile(r"[0-9]\.[0-9]")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])++")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")

# Characters of other scripts that look like ASCII ones.
LOOK_ALIKE = dict(zip("аеорсухіјѕԁһӏвкмнтАВЕКМНОРСТУХІЈЅοανρτυκιΑΒΕΖΗΙΚΜΝΟΡΤΥΧ", "aeopcyxijsdhlbkmhtABEKMHOPCTYXIJSoavptukiABEZHIKMNOPTYX", strict=True))
SPOKEN = {
    "zero": 0, "oh": 0, "one": 1, "two": 2, "three": 3, "four": 4, "five": 5, "six": 6, "seven": 7, "eight": 8, "nine": 9,
    "null": 0, "eins": 1, "zwei": 2, "drei": 3, "vier": 4, "fünf": 5, "sechs": 6, "sieben": 7, "acht": 8, "neun": 9,
    "zéro": 0, "un": 1, "deux": 2, "trois": 3, "quatre": 4, "cinq": 5, "sept": 7, "huit": 8, "neuf": 9,
    "cero": 0, "uno": 1, "dos": 2, "tres": 3, "cuatro": 4, "cinco": 5, "seis": 6, "siete": 7, "ocho": 8, "nueve": 9,
}
POINTS = frozenset(("plus", "dot", "point", "punkt", "punto"))
SPOKEN_OR_DIGIT = frozenset(SPOKEN) | POINTS | frozenset("0123456789")
INVISIBLE = "­​‌‍⁠﻿"


def _character_table() -> dict[int, str]:
    """Look-alikes, and what compatibility decomposition turns into one ASCII character (Latin-1 stays as it is)."""
    table = {ord(k): v for k, v in LOOK_ALIKE.items()}
    for low, high in ((0x2000, 0x2070), (0x2460, 0x2500), (0xFF00, 0xFFF0), (0x1D400, 0x1D800), (0x0660, 0x066A), (0x06F0, 0x06FA), (0x0966, 0x0970)):
        for code in range(low, high):
            c = chr(code)
            plain = unicodedata.normalize("NFKC", c)
            if len(plain) == 1 and plain.isascii() and plain != c:
                table[code] = plain
            elif (digit := unicodedata.digit(c, None)) is not None and len(plain) == 1:
                table[code] = str(digit)
    return table | dict.fromkeys(range(0x2010, 0x2016), "-") | {0x2212: "-", 0x3002: ".", 0x2024: ".", 0xA0: " ", 0x2F: "/"}


TABLE = _character_table()
ODD = frozenset(chr(c) for c in TABLE if c > 127) | frozenset(INVISIBLE)
HIDDEN = re.compile(f"[{INVISIBLE}]+")
_WORDS = "|".join(sorted(SPOKEN, key=len, reverse=True))
_ITEM = rf"(?:{_WORDS}|[0-9])"
#: At least four digits, one after the other; "dot" may stand between them and "plus" before them.
SPELLED = re.compile(rf"(?<!\w)(?:plus[ -])?{_ITEM}(?:[ ,-]{{1,2}}(?:(?:dot|point|punkt|punto)[ ])?{_ITEM}){{3,}}(?!\w)", re.IGNORECASE)
SPELLED_PART = re.compile(rf"plus|dot|point|punkt|punto|{_WORDS}|[0-9]", re.IGNORECASE)
AT_WORDS = "at|arroba|arobase|klammeraffe"
DOT_WORDS = "dot|punkt|punto|point"
BRACKET = re.compile(rf"[ \t]*[\[({{<][ \t]*({AT_WORDS}|{DOT_WORDS}|@|\.)[ \t]*[\])}}>][ \t]*", re.IGNORECASE)
MAY_BRACKET = re.compile(rf"[\[({{<][ \t]*(?:{AT_WORDS}|{DOT_WORDS}|@|\.)")
_DOTS = rf"((?:[ \t]+(?:{DOT_WORDS})[ \t]+[A-Za-z0-9-]++)+)(?!\w)"
SPOKEN_ADDRESS = re.compile(rf"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++([ \t]+({AT_WORDS})[ \t]+)([A-Za-z0-9-]++){_DOTS}", re.IGNORECASE)
SPOKEN_DOT = re.compile(rf"[ \t]+({DOT_WORDS})[ \t]+([A-Za-z0-9-]++)", re.IGNORECASE)
#: An address with one sign and spoken dots: name@mail dot example dot com.
HALF_SPOKEN = re.compile(rf"@([A-Za-z0-9-]++)((?:\.[A-Za-z0-9-]++)*+){_DOTS}", re.IGNORECASE)
#: Far cheaper than the two patterns: what any match of one of them has inside.
MAY_SPEAK = re.compile(rf"(?:[ \t](?:{AT_WORDS})[ \t]+|@)[a-z0-9.-]++[ \t]+(?:{DOT_WORDS})[ \t]")
#: All these are words of texts too.  A spoken domain ends in a label of two or more letters that is none of COMMON, or in one
#: of TOP_LEVEL; it does not start with one of BEFORE_NOUN.
LABEL = re.compile(r"[a-z]{2,63}|xn--[a-z0-9-]{2,59}")
TOP_LEVEL = frozenset("com org net edu gov info biz io co me app dev eu de fr es it nl uk us ch at be pl ru in jp cn br au ca mx test example invalid localhost".split())
COMMON = frozenset(
    "the an and or but nor if then than that this these those there here when where which who whom whose what why how all any each every some no not only just also too very so such as at by for from in into of off on onto out over to up"
    " with without within about after again against before below above under until while during between through because is am are was were be been being do does did has have had can could will would shall should may might must it its he him his"
    " she her they them their we us our you your my me one two three more most less least many much few both either neither own same other another now once ever never still yet well even almost away back down where near next like per via"
    " und oder aber nicht der die das den dem des ein eine einen einem einer ist sind war waren wird werden hat haben mit von zu zum zur auf aus bei nach vor im am als wie auch noch nur schon dass weil wenn wir ihr sie er ich man sich"
    " le les des du et ou mais ne pas que qui dans sur pour par avec sans sous est sont ce cette ces il elle ils elles nous vous je tu on plus au aux"
    " el los las una unos unas del al y pero que en con por para sin sobre es son fue su sus lo como este esta ese esa yo tu nosotros ellos final".split()
)
BEFORE_NOUN = frozenset(
    "the an this that these those some any each every no one which what such our my his her its their your another same certain other first last next single little big small large tiny red blue black white green yellow brown grey polka bright dark".split()
) | {"a"}
#: "at this point": with the English word for the sign and the French one for the dot only these end a domain.
SURE_END = TOP_LEVEL - COMMON - {"co", "test", "example", "app", "info", "invalid", "net"}

Span = tuple[int, int, int]


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        n = int(c)
        total += n if i % 2 == 0 else n * 2 - 9 * (n > 4)
    return total % 10 == 0


def plain_spans(text: str) -> list[Span]:
    """(kind, start, end) of plain matches, by kind, then start."""
    found: list[Span] = []
    at, free = text.find("@"), 0
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            found.append((0, start, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    for m in IP.finditer(text) if DOTTED.search(text) else ():
        if all(len(p := x.lstrip("0")) < 4 and int(p or 0) <= 255 for x in m.group().split(".")):
            found.append((1, m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13:
            digits = m.group().replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                found.append((2, m.start(), m.end()))
    if "+" in text:
        for m in PHONE.finditer(text):
            if 9 <= sum(c in "0123456789" for c in m.group()) <= 15:
                found.append((3, m.start(), m.end()))
    return found


class Rewriting:
    """A text, some stretches of it replaced, and the way back."""

    def __init__(self, text: str, edits: list[tuple[int, int, str]]):
        self.source, out, at, size = text, [], 0, 0
        self.begin: list[int] = []  # of each edit, in the new text
        self.edits = edits
        for start, end, new in edits:
            out += [text[at:start], new]
            size += start - at
            self.begin.append(size)
            size += len(new)
            at = end
        out.append(text[at:])
        self.text = "".join(out)

    def back(self, start: int, end: int) -> tuple[int, int]:
        return self._one(start, False), self._one(end - 1, True)

    def _one(self, at: int, last: bool) -> int:
        """Where the source of the character at this place starts, or ends."""
        i = bisect_right(self.begin, at) - 1
        while i >= 0 and not self.edits[i][2] and self.begin[i] == at and i and self.begin[i - 1] == at:
            i -= 1
        if i < 0:
            return at + last
        start, end, new = self.edits[i]
        into = at - self.begin[i]
        if into < len(new):
            return end if last else start
        return end + into - len(new) + last


def _may_spell(low: str) -> bool:
    """Whether two words or digits of SPELLED stand side by side, as inside any four they do; far cheaper than its pattern."""
    words = low.replace("-", " ").replace(",", " ").split()
    before = False
    for w in words:
        if w not in POINTS:
            now = w in SPOKEN_OR_DIGIT
            if now and before:
                return True
            before = now
    return False


def _domain_dots(text: str, start: int, end: int, sign: str) -> list[tuple[int, int, str]]:
    """Edits of the spoken dots of a domain, up to the last label that can end one; none if there is none.

    After a sign and a domain that is whole already ("@.") the labels must be known ones, as after "at" and "point"."""
    parts = [(m.start(), m.start(2), m[1].lower(), m[2].lower()) for m in SPOKEN_DOT.finditer(text, start, end)]
    for i in range(len(parts) - 1, -1, -1):
        _, _, dot, label = parts[i]
        if sign == "@.":
            ends = label in (TOP_LEVEL if dot == "dot" else SURE_END)
        elif sign == "at" and dot == "point":
            ends = label in SURE_END
        else:
            ends = label in TOP_LEVEL or (LABEL.fullmatch(label) is not None and label not in COMMON)
        if ends and not (i and parts[i - 1][3] in BEFORE_NOUN):
            return [(a, b, ".") for a, b, _, _ in parts[: i + 1]]
    return []


def _spoken_edits(text: str) -> list[tuple[int, int, str]]:
    edits: list[tuple[int, int, str]] = []
    low = text.lower()
    for m in BRACKET.finditer(text) if MAY_BRACKET.search(low) else ():
        edits.append((m.start(), m.end(), "." if m[1].lower() in DOT_WORDS.split("|") or m[1] == "." else "@"))
    if MAY_SPEAK.search(low):
        for m in SPOKEN_ADDRESS.finditer(text):
            dots = _domain_dots(text, m.start(4), m.end(4), m[2].lower()) if m[3].lower() not in BEFORE_NOUN else []
            if dots:
                edits += [(m.start(1), m.end(1), "@"), *dots]
        for m in HALF_SPOKEN.finditer(text):
            edits += _domain_dots(text, m.start(3), m.end(3), "@." if m[2] else "@")
    for m in SPELLED.finditer(text) if _may_spell(low) else ():
        if not any(c.isalpha() for c in m.group()):
            continue
        parts = [p.lower() for p in SPELLED_PART.findall(m.group())]
        edits.append((m.start(), m.end(), "".join("+" if p == "plus" else "." if p not in SPOKEN and not p.isdigit() else str(SPOKEN.get(p, p)) for p in parts)))
    edits.sort()
    kept, free = [], 0
    for e in edits:
        if e[0] >= free:
            kept.append(e)
            free = e[1]
    return kept


def hidden_spans(text: str, plain: list[Span]) -> list[Span]:
    """Spans that only the normal form shows; each reaches beyond any plain span of its kind."""
    odd = not text.isascii() and not ODD.isdisjoint(text)
    first = Rewriting(text, [(m.start(), m.end(), "") for m in HIDDEN.finditer(text)] if odd else [])
    ascii_like = first.text.translate(TABLE) if odd else first.text
    second = Rewriting(ascii_like, _spoken_edits(ascii_like))
    if not odd and not second.edits:
        return []
    extra = []
    for kind, a, b in plain_spans(second.text):
        start, end = first.back(*second.back(a, b))
        if text[start:end] != second.text[a:b] and not any(k == kind and s <= start and end <= e for k, s, e in plain):
            extra.append((kind, start, end))
    return extra


def find_spans(text: str) -> tuple[list[Span], list[Span]]:
    """Plain spans, and all spans, by kind, then start."""
    plain = plain_spans(text)
    return plain, sorted({*plain, *hidden_spans(text, plain)})


def redact_text(text: str) -> str:
    """The text with a mark of its kind in the place of each span; overlapping spans become one."""
    spans = sorted((s, e, k) for k, s, e in find_spans(text)[1])
    out, at, i = [], 0, 0
    while i < len(spans):
        start, end, kind = spans[i]
        while i + 1 < len(spans) and spans[i + 1][0] < end:
            i += 1
            end = max(end, spans[i][1])
        out += [text[at:start], f"[{KINDS[kind].upper()}]"]
        at, i = end, i + 1
    return "".join([*out, text[at:]]) if out else text


SPAN = "array<struct<kind: string, start: int, end: int>>"
SPAN_TYPE = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))


def find_pii(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, base, spans) of every row: plain spans and all spans, in code points, ends exclusive.

    A null or empty text has none; rows with equal or null ids stay apart; other columns are ignored; an empty table gives
    an empty result."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            both = [find_spans(t) for t in part.column("text").to_pylist()]
            listed = [pa.array([[{"kind": KINDS[k], "start": s, "end": e} for k, s, e in row[i]] for row in both], SPAN_TYPE) for i in (0, 1)]
            return pa.RecordBatch.from_arrays([part.column("doc_id"), *listed], ["doc_id", "base", "spans"])

        return each

    return arrow_map(texts(docs, id_col, text_col), "text", kernel, f"doc_id long, base {SPAN}, spans {SPAN}")


def redact(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of docs with every span replaced in the text; all other columns as they are, null texts stay null."""

    def kernel():
        def each(part: pa.RecordBatch) -> pa.RecordBatch:
            at = part.schema.get_field_index(text_col)
            new = pa.array([t if t is None else redact_text(t) for t in part.column(at).to_pylist()], pa.string())
            return part.set_column(at, text_col, new)

        return each

    return arrow_map(docs, text_col, kernel, docs.schema)


def digest(found: DataFrame) -> DataFrame:
    """Counts and texts of find_pii's rows: n_ columns and base_sha256 tell of plain spans, spans and n_spans of all."""
    text = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    counts = [F.expr(f"cast(size(filter(base, s -> s.kind = '{k}')) as bigint)").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(text("base").cast("binary"), 256).alias("base_sha256"), text("spans").alias("spans"), F.size("spans").cast("long").alias("n_spans"))
