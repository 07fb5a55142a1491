"""Personal data: plain patterns, and the same patterns after an offset-preserving deobfuscation.

The deobfuscation is a chain of small transducers. Each one rewrites what it recognises (lookalike characters, spelled
digits, disguised at signs and dots) and keeps, for every piece of its output, the piece of the source that it stands
for, so that a span found in the rewritten text maps back to source characters.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata
from bisect import bisect_right
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from prefrank.llm.common import arrow_rows, slices, table

KINDS = ("email", "ip", "card", "phone")

AT_AND_DOMAIN = re.compile(r"@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(?:\.[0-9]+)(?:\.[0-9]+)(?:\.[0-9]+)")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
DIGIT = re.compile("[0-9]")
NOT_DIGIT = re.compile("[^0-9]+")

Span = tuple[int, int]


def emails(text: str) -> Iterator[Span]:
    """[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\\.[A-Za-z0-9-]+)+, found from its at signs: long runs without one cost nothing."""
    last = 0
    for m in AT_AND_DOMAIN.finditer(text):
        start = m.start()
        while start > last and (text[start - 1] in "._%+-" or (text[start - 1].isascii() and text[start - 1].isalnum())):
            start -= 1
        if start < m.start():
            yield start, m.end()
            last = m.end()


def luhn(digits: str) -> bool:
    total = sum(int(d) if k % 2 == 0 else sum(divmod(2 * int(d), 10)) for k, d in enumerate(reversed(digits)))
    return total % 10 == 0


def base_spans(text: str) -> dict[str, list[Span]]:
    """Leftmost, non-overlapping matches of each kind; those that fail their check are dropped without another try."""
    found: dict[str, list[Span]] = {k: [] for k in KINDS}
    if "@" in text:
        found["email"] = list(emails(text))
    if not DIGIT.search(text):
        return found
    if text.count(".") > 2:
        found["ip"] = [m.span() for m in IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
    for m in CARD.finditer(text):
        if 13 <= m.end() - m.start() and 13 <= len(d := NOT_DIGIT.sub("", m[0])) <= 19 and luhn(d):
            found["card"].append(m.span())
    if "+" in text:
        found["phone"] = [m.span() for m in PHONE.finditer(text) if 9 <= len(NOT_DIGIT.sub("", m[0])) <= 15]
    return found


class Rewritten:
    """A text with the source span of each of its pieces: equal-length pieces map one to one, others as wholes."""

    def __init__(self, text: str, pieces: list[tuple[int, int, int, int]] | None = None):
        self.text = text
        self.pieces = pieces if pieces is not None else [(0, len(text), 0, len(text))]
        self.starts = [p[0] for p in self.pieces]

    def source(self, start: int, end: int) -> Span:
        """The source span of text[start:end], which is not empty."""
        a, a_end, s, s_end = self.pieces[bisect_right(self.starts, start) - 1]
        first = s + start - a if a_end - a == s_end - s else s
        a, a_end, s, s_end = self.pieces[bisect_right(self.starts, end - 1) - 1]
        return first, s + end - a if a_end - a == s_end - s else s_end

    def apply(self, pattern: re.Pattern, to: Callable[[re.Match], str]) -> Rewritten:
        """The next text of the chain: pattern's matches are replaced, and all of it still maps to the first source."""
        out: list[str] = []
        pieces: list[tuple[int, int, int, int]] = []
        at = made = 0

        def put(piece: str, start: int, end: int, whole: bool) -> None:
            nonlocal made
            if not piece:
                return
            if whole:
                pieces.append((made, made + len(piece), *self.source(start, end)))
            else:  # an unchanged stretch keeps the pieces below it
                for k in range(bisect_right(self.starts, start) - 1, len(self.pieces)):
                    a, a_end, s, s_end = self.pieces[k]
                    lo, hi = max(a, start), min(a_end, end)
                    if lo >= end:
                        break
                    one = a_end - a == s_end - s
                    pieces.append((made + lo - start, made + hi - start, s + lo - a if one else s, s + hi - a if one else s_end))
            out.append(piece)
            made += len(piece)

        for m in pattern.finditer(self.text):
            if (new := to(m)) == m[0]:
                continue
            put(self.text[at : m.start()], at, m.start(), False)
            put(new, m.start(), m.end(), True)
            at = m.end()
        if not at:
            return self
        put(self.text[at:], at, len(self.text), False)
        return Rewritten("".join(out), pieces)


# Cyrillic, Greek, Armenian and Latin letters that look like an ASCII letter.
LOOKALIKES = dict(zip(
    "аАВсСеЕНіІјЈкКМоОрРѕЅТхХуУѵԛԝһԁɡӏΑΒΕΖΗΙΚΜΝΟοΡρΤΥΧχνιαկօսոհցıɑᴏ",
    "aABcCeEHiIjJkKMoOpPsSTxXyYvqwhdglABEZHIKMNOoPpTYXxviakounhgiao",
    strict=True,
))
# Marks that stand for an at sign, a dot, a hyphen, a plus or a space; invisible ones stand for nothing.
MARKS = {"。": ".", "․": ".", "‧": ".", "·": ".", "∙": ".", "•": ".", "‐": "-", "‑": "-", "‒": "-", "–": "-", "—": "-", "−": "-", "➕": "+", " ": " "} | dict.fromkeys("​‌‍⁠﻿­‎‏", "")
# Digits in words, English, German, French and Spanish.
SPELLED = (
    "zero one two three four five six seven eight nine", "null eins zwei drei vier fünf sechs sieben acht neun",
    "zéro un deux trois quatre cinq six sept huit neuf", "cero uno dos tres cuatro cinco seis siete ocho nueve",
)
DIGIT_OF = {word: str(k) for line in SPELLED for k, word in enumerate(line.split())} | {"oh": "0", "zwo": "2", "fuenf": "5"}
AT_WORDS, DOT_WORDS = "at|arroba|arobase|ät", "dot|punkt|punto|point|period"
TOP = "com|net|org|edu|gov|info|biz|io|co|ai|app|dev|me|de|fr|es|uk|us|eu|ch|at|it|nl|example|test|invalid"


def folded(c: str) -> str:
    """The ASCII character that c looks like, or c itself. Accented letters are themselves."""
    if c in LOOKALIKES or c in MARKS:
        return LOOKALIKES.get(c, MARKS.get(c, ""))
    plain = unicodedata.normalize("NFKC", c)
    if len(plain) == 1 and plain.isascii():
        return plain
    digit = unicodedata.digit(c, None)
    return c if digit is None else str(digit)


ODD = re.compile("[^\x00-\x7f\xc0-\xffŒ-Ÿ‘-‟…€]")
ENTITY = re.compile(r"&#0*64;|&#x0*40;|&commat;|&#0*46;|&#x0*2e;|&period;|%40", re.I)
OPEN, CLOSE = r"[\[({<]", r"[\])}>]"
AT_MARK = re.compile(rf"\s{{0,3}}{OPEN}\s{{0,2}}(?:{AT_WORDS}|@|a)\s{{0,2}}{CLOSE}\s{{0,3}}|(?<=\w)\s{{1,3}}@\s{{0,3}}(?=\w)|(?<=\w)@\s{{1,3}}(?=\w)|(?<=[a-z0-9])[_*-]{{1,2}}at[_*-]{{1,2}}(?=[a-z0-9-]+\.[a-z0-9])", re.I)
DOT_MARK = re.compile(rf"\s{{0,3}}{OPEN}\s{{0,2}}(?:{DOT_WORDS}|\.)\s{{0,2}}{CLOSE}\s{{0,3}}|(?<=\w)\s{{1,3}}(?:{DOT_WORDS})\s{{1,3}}(?=\w)|(?<=[a-z0-9])[_*-]{{1,2}}dot[_*-]{{1,2}}(?=[a-z0-9])", re.I)
SPACED_DOT = re.compile(rf"(?<=@)([A-Za-z0-9-]+)((?:\s{{0,2}}\.\s{{0,2}}[A-Za-z0-9-]+)*?\s{{0,2}}\.\s{{0,2}}(?:{TOP}))(?![A-Za-z0-9-])")
BARE_AT = re.compile(rf"(?<=[A-Za-z0-9_%+-])\s{{1,3}}(?:at|AT|At|arroba|arobase|ät)\s{{1,3}}(?=([A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.(?:{TOP}))(?![A-Za-z0-9-]))")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]{1,64}$")
# Words that announce an address.
CUE = re.compile(r"(?:e-?mail(?:s|ed)?|mail|contact|reach|write|address|kontakt|schreib\w*|adresse|courriel|correo|escrib\w*|contactez)(?:\s+(?:me|us|to|him|her|them|an|uns|mir|à|a))?\W{1,3}$", re.I)
NUMBER = "|".join(sorted(DIGIT_OF, key=len, reverse=True))
NUMBERS = re.compile(rf"(?<!\w)(?:(?:plus|\+)[\s-]{{0,2}})?(?:{NUMBER}|[0-9]+)(?:[\s,.-]{{1,3}}(?:(?:dot|point|punkt|punto|dash|hyphen|minus)[\s,-]{{1,3}})?(?:{NUMBER}|[0-9]+))+(?!\w)", re.I)
NUMBER_TOKEN = re.compile(rf"plus|\+|dot|point|punkt|punto|dash|hyphen|minus|{NUMBER}|[0-9]+", re.I)


def spelled(m: re.Match) -> str:
    """A run of digits in words: words become digits and join each other; figures keep their separators."""
    out, before, was_word = [], None, True
    words = sum(t[0].lower() in DIGIT_OF for t in NUMBER_TOKEN.finditer(m[0]))
    if words < 2:
        return m[0]
    for t in NUMBER_TOKEN.finditer(m[0]):
        token = t[0].lower()
        gap = m[0][before : t.start()] if before is not None else ""
        before = t.end()
        if token in ("plus", "+"):
            out.append("+")
        elif token in ("dash", "hyphen", "minus"):
            out.append("-")
        elif token.isalpha() and token not in DIGIT_OF:
            out.append(".")
        else:
            is_word = token in DIGIT_OF
            if out and out[-1] not in "+-." and not (is_word and was_word):
                out.append("." if "." in gap else "-" if "-" in gap else " ")
            elif "." in gap:
                out.append(".")
            out.append(DIGIT_OF.get(token, token))
            was_word = is_word
    return "".join(out)


def reads_as_address(own: Rewritten, text: str, m: re.Match) -> bool:
    """Whether a bare "at" before a domain stands for an at sign, which in prose it mostly doesn't: the name before it has a
    digit or a mark, a word that announces an address stands before that, or the domain's dots were disguised too."""
    name = LOCAL.search(own.text, max(0, m.start() - 64), m.start())
    if not name:
        return False
    if any(c in "._%+-" or c.isdigit() for c in name[0].strip(".-")):
        return True
    start, end = own.source(*m.span(1))
    return text[start:end] != m[1] or CUE.search(own.text, max(0, name.start() - 40), name.start()) is not None


def deobfuscated(text: str) -> Rewritten | None:
    """The text without its disguises; None where there is none. No gate stands before the patterns: each one searches."""
    out = Rewritten(text)
    if not text.isascii():
        out = out.apply(ODD, lambda m: folded(m[0]))
    out = out.apply(ENTITY, lambda m: "." if re.search("46|2e|period", m[0], re.I) else "@")
    out = out.apply(NUMBERS, spelled)
    out = out.apply(DOT_MARK, lambda m: ".")
    out = out.apply(AT_MARK, lambda m: "@")
    out = out.apply(BARE_AT, lambda m, own=out: "@" if reads_as_address(own, text, m) else m[0])
    out = out.apply(SPACED_DOT, lambda m: re.sub(r"\s+", "", m[0]))
    return None if out.text == text else out


def find_pii(text: str | None) -> tuple[dict[str, list[Span]], dict[str, list[Span]]]:
    """Base spans, and those that the deobfuscation adds, by kind; the latter lie in no base span of their kind."""
    base = base_spans(text or "")
    added: dict[str, list[Span]] = {k: [] for k in KINDS}
    if text and (plain := deobfuscated(text)):
        for kind, spans in base_spans(plain.text).items():
            for start, end in (plain.source(*x) for x in spans):
                if not any(a <= start and end <= b for a, b in base[kind]):
                    added[kind].append((start, end))
    return base, added


def printed(spans: dict[str, list[Span]]) -> str:
    return ",".join(f"{kind}:{a}:{b}" for kind in KINDS for a, b in sorted(spans[kind]))


RESULT = "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base_sha256 string, spans string, n_added long"


def detect(docs: DataFrame) -> DataFrame:
    """Personal data in every row of docs (doc_id, text).

    Null and empty texts hold none. The counts and base_sha256 are those of the plain patterns; spans lists these and
    what the deobfuscation adds (n_added of them). Repeated rows get equal results; other columns are not read; an
    empty table gives an empty result. Offsets are code points, ends exclusive.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch):
                rows = []
                for text in part["text"].to_pylist():
                    base, added = find_pii(text)
                    every = {k: base[k] + added[k] for k in KINDS}
                    rows.append([len(base[k]) for k in KINDS] + [hashlib.sha256(printed(base).encode()).hexdigest(), printed(every), sum(map(len, added.values()))])
                columns = list(zip(*rows)) or [[]] * 7
                kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.int64()]
                yield pa.RecordBatch.from_arrays([part["doc_id"].cast(pa.int64()), *(pa.array(c, k) for c, k in zip(columns, kinds))], ["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans", "n_added"])

    return arrow_rows(docs.select("doc_id", "text"), run, RESULT)


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return detect(table(spark, sf_dir, "documents", "doc_id", "text"))
