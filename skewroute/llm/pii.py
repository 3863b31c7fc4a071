"""Personal data in texts, also where it is disguised, with offsets into the source.

Two passes over a whole text. The plain pass finds e-mail addresses, IPv4
addresses, payment cards (Luhn) and international phone numbers. The second
pass runs the text through three transducers, each of which returns its output
together with a piecewise map back to its input: look-alike characters become
ASCII (and zero-width ones vanish), spelled digits become digits, and written
"at" and "dot" become their signs where the result has the form of an address.
Identifiers found in the last output are mapped back through the three maps to
source offsets. Spans that meet a plain span of their kind are dropped, so the
plain ones always stay.

Offsets count code points; ends are exclusive. Matching is linear in the text:
possessive groups, no start inside a run of digits or of address characters, and
disguised addresses grow from their signs.

Defined results: a null or empty text has no spans; repeated rows give repeated
rows; a null id stays null; other columns of the input do not matter.

Scale: a map over rows; nothing is shuffled, memory is one batch of texts.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import unicodedata
from collections.abc import Iterator
from functools import cache

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Kinds in report order, and the patterns of plain identifiers.
KINDS = ("email", "ip", "card", "phone")
LOCAL = "[A-Za-z0-9._%+-]"
DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++")
IP = re.compile(r"[0-9](?<![0-9][0-9])[0-9]*+\.([0-9]++)\.([0-9]++)\.([0-9]++)")
CARD = re.compile(r"[0-9](?<![0-9][0-9])(?:[\x20-]?+[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_ATOM_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789_%+-")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")

# Letters of other scripts that look like Latin ones, in pairs.
LOOKALIKES = dict(zip("аеорсухіјѕһԁԛԝкмтвнАВЕКМНОРСТХІЈЅУοανρτυικΑΒΕΖΗΙΚΜΝΟΡΤΥΧ", "aeopcyxijshdqwkmtbhABEKMHOPCTXIJSYoavptuikABEZHIKMNOPTYX", strict=True))
INVISIBLE = "­​‌‍⁠﻿"
DASHES = "‐‑‒–—−"
SPELLED = {
    "0": "zero oh null zéro cero", "1": "one eins un uno", "2": "two zwei zwo deux dos", "3": "three drei trois tres", "4": "four vier quatre cuatro",
    "5": "five fünf cinq cinco", "6": "six sechs seis", "7": "seven sieben sept siete", "8": "eight acht huit ocho", "9": "nine neun neuf nueve",
}
ENDINGS = "com org net edu gov mil int info biz name pro app dev online site shop store tech cloud blog wiki email".split()

_DIGIT_OF = {w: d for d, words in SPELLED.items() for w in words.split()}
_DIGIT_NAME = "(?:" + "|".join(sorted(_DIGIT_OF, key=len, reverse=True)) + ")"
_DIGIT_WORD = rf"(?:(?:double|triple)[\x20-])?{_DIGIT_NAME}"
_GAP = r"[\x20,-]{1,3}"
_DOT_WORD = r"(?:dot|punkt|punto|point)"
_AT_WORD = r"(?:at|arroba|arobase)"
_BETWEEN = rf"{_GAP}(?:{_DOT_WORD}{_GAP})?"
_ITEM = rf"(?:{_DIGIT_WORD}|[0-9]++)(?![^\W_])"
DIGIT_RUN = re.compile(rf"(?i)(?<![^\W_])(?:(?:plus[\x20-]+|\+[\x20]+)(?={_DIGIT_WORD}))?{_ITEM}(?:{_BETWEEN}{_ITEM})++")
#: What any run with a spelled digit in it has (of a text in lower case).
DIGIT_TRIGGER = re.compile(rf"(?<![^\W_]){_DIGIT_WORD}{_BETWEEN}(?:{_DIGIT_WORD}(?![^\W_])|[0-9])|[0-9]{_BETWEEN}{_DIGIT_WORD}(?![^\W_])")
_DIGIT_ITEM = re.compile(rf"(?i)(?:(double|triple)[\x20-])?({_DIGIT_NAME})|([0-9]+)|{_DOT_WORD}")
_OPEN, _CLOSE = r"[\[({<]\s*+", r"\s*+[\])}>]"
#: Written signs without the white space around them; names: how they are written.
AT_SIGN = re.compile(rf"(?i)(?P<hard>{_OPEN}(?:at|@|ät|arroba|arobase){_CLOSE})|(?P<bare>(?<=\s){_AT_WORD}(?=\s))|(?P<plain>@)|&#64;|&commat;")
DOT_SIGN = re.compile(rf"(?i)(?P<hard>{_OPEN}(?:dot|\.|punkt|punto|point){_CLOSE})|(?P<bare>(?<=\s){_DOT_WORD}(?=\s))|(?P<plain>\.)|&#46;|&period;")
SIGN_TRIGGER = re.compile(rf"(?i){_OPEN}(?:at|@|ät|arroba|arobase|dot|\.|punkt|punto|point){_CLOSE}|\s(?:dot|punkt|punto|point|@|\.)\s|&#(?:64|46);|&(?:commat|period);|\s{_AT_WORD}\s+[a-z0-9-]++\.[a-z0-9]")
_LOCAL_ATOM = re.compile(r"[A-Za-z0-9_%+-]++")
_DOMAIN_ATOM = re.compile(r"[A-Za-z0-9-]++")
_SHORT_NUMBER = re.compile(r"(?<![0-9])[0-9]{1,3}+(?![0-9])")


# ---------------------------------------------------------------- plain identifiers

def _emails(text: str) -> Iterator[tuple[int, int]]:
    last, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL_CHARS:
            start -= 1
        if start < at and (m := DOMAIN.match(text, at + 1)):
            yield start, m.end()
            last = m.end()
        at = text.find("@", max(at + 1, last))


def _luhn(digits: str) -> bool:
    odd, even = digits[-1::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10 == 0


def _small(part: str) -> bool:
    return int(part[-4:]) <= 255 and (len(part) <= 4 or not part[:-4].strip("0"))


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def plain_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    """Spans of each kind by the fixed patterns, leftmost and not overlapping."""
    out: dict[str, list[tuple[int, int]]] = {k: [] for k in KINDS}
    if "@" in text:
        out["email"] = list(_emails(text))
    for m in IP.finditer(text):
        if all(_small(p) for p in m[0].split(".")):
            out["ip"].append(m.span())
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(d := _digits(m[0])) <= 19 and _luhn(d):
            out["card"].append(m.span())
    if "+" in text:
        for m in PHONE.finditer(text):
            if 9 <= len(_digits(m[0])) <= 15:
                out["phone"].append(m.span())
    return out


# ---------------------------------------------------------------- transducers

class Rewrite:
    """A text after edits, and the way back to offsets before them."""

    def __init__(self, source: str, edits: list[tuple[int, int, str]]):
        parts, at, here = [], 0, 0
        self.begin: list[int] = []
        self.end: list[int] = []
        self.src: list[tuple[int, int]] = []
        for s, e, new in edits:
            parts += (source[at:s], new)
            here += s - at
            self.begin.append(here)
            here += len(new)
            self.end.append(here)
            self.src.append((s, e))
            at = e
        parts.append(source[at:])
        self.text = "".join(parts)

    def start_of(self, p: int) -> int:
        i = bisect.bisect_right(self.begin, p) - 1
        if i < 0:
            return p
        return self.src[i][0] if p < self.end[i] else self.src[i][1] + p - self.end[i]

    def end_of(self, p: int) -> int:
        """Where the character before ``p`` ends in the source."""
        i = bisect.bisect_right(self.begin, p - 1) - 1
        while i >= 0 and self.begin[i] == self.end[i] and self.begin[i] == p:  # deleted at the very end
            i -= 1
        if i < 0:
            return p
        return self.src[i][1] if p - 1 < self.end[i] else self.src[i][1] + p - self.end[i]


@cache
def _ascii_of() -> dict[str, str]:
    to = dict(LOOKALIKES)
    for cp in [*range(0x80, 0x3000), *range(0xFE00, 0x10000), *range(0x1D400, 0x1D800), *range(0x1F100, 0x1F200)]:
        c = chr(cp)
        if c in to:
            continue
        n = unicodedata.normalize("NFKC", c)
        if n != c and n.isascii() and len(n) <= 3:
            to[c] = n
        elif unicodedata.category(c) == "Nd":
            to[c] = str(unicodedata.digit(c))
    to |= dict.fromkeys(INVISIBLE, "") | dict.fromkeys(DASHES, "-") | {"。": ".", "․": "."}
    return to


def plain_characters(text: str) -> Rewrite | None:
    """Look-alikes to ASCII; invisible characters away."""
    if text.isascii():
        return None
    to = _ascii_of()
    here = to.keys() & set(text)
    if not here:
        return None
    seek = re.compile("[" + "".join(map(re.escape, sorted(here))) + "]")
    return Rewrite(text, [(m.start(), m.end(), to[m[0]]) for m in seek.finditer(text)])


def digits_from_words(text: str) -> Rewrite | None:
    """Runs of at least two digits, spelled ones and numerals mixed, to digits without gaps.

    Runs of numerals alone are left as they are. "plus" before a run becomes its
    sign, and a "dot" between digits a point.
    """
    if not DIGIT_TRIGGER.search(text.lower()):
        return None
    edits = []
    for m in DIGIT_RUN.finditer(text):
        items = _DIGIT_ITEM.findall(m[0])
        if any(word for _, word, _ in items):
            plus = "+" if m[0][:1] == "+" or m[0][:4].lower() == "plus" else ""
            times = {"double": 2, "triple": 3}
            edits.append((m.start(), m.end(), plus + "".join(_DIGIT_OF[w.lower()] * times.get(n.lower(), 1) if w else number or "." for n, w, number in items)))
    return Rewrite(text, edits) if edits else None


def _signs(pattern: re.Pattern, text: str) -> list[tuple[int, int, str]]:
    """(start, end, how written) of each sign with the white space that belongs to it, in order."""
    out = []
    for m in pattern.finditer(text):
        s, e, how = m.start(), m.end(), m.lastgroup or "code"
        if how in ("hard", "bare"):
            while s and text[s - 1].isspace():
                s -= 1
            while e < len(text) and text[e].isspace():
                e += 1
        elif how == "plain" and (m[0] == "@" or text[s - 1 : s] == text[e : e + 1] == " "):
            s, e = s - (text[s - 1 : s] == " "), e + (text[e : e + 1] == " ")
        out.append((s, e, how))
    return out


def _local_start(text: str, end: int, low: int, dot_to: dict[int, int]) -> int | None:
    """Where the name that ends at ``end`` begins, over written points but not before ``low``."""
    start = None
    while True:
        at = end
        while at > low and text[at - 1] in _ATOM_CHARS:
            at -= 1
        if at == end:
            return start
        start = at
        end = dot_to.get(at, -1)
        if end < low:
            return start


def _domain_end(text: str, start: int, dot_from: dict[int, int]) -> tuple[int, int]:
    """(end, points) of the domain that begins at ``start``."""
    end, points = -1, -1
    while m := _DOMAIN_ATOM.match(text, start):
        end, points = m.end(), points + 1
        if (start := dot_from.get(end, -1)) < 0:
            break
    return end, points


def signs_from_words(text: str) -> Rewrite | None:
    """Written signs of addresses to "@" and "."; running text is left alone.

    A sign in brackets always counts. Bare words count only where the whole has
    an address's form and ends in a known generic name or in two letters (a
    country's), and a bare "at" only with "dot" or "punkt" after it: other
    languages' words for the point are common words beside it. A word of letters
    alone before a bare "at" and a plainly written domain ("met at example.com")
    is taken for running text.

    Signs are found first, and addresses grow from them in both directions: no
    stretch between two at-signs is looked at more than twice.
    """
    if not SIGN_TRIGGER.search(text):
        return None
    dots = _signs(DOT_SIGN, text)
    dot_to, dot_from = {e: s for s, e, _ in dots}, {s: e for s, e, _ in dots}
    how_dot = {s: how for s, _, how in dots}
    starts = [s for s, _, _ in dots]
    edits: list[tuple[int, int, str]] = []

    def within(lo: int, hi: int) -> list[int]:
        return starts[bisect.bisect_left(starts, lo) : bisect.bisect_left(starts, hi)]

    low = 0
    for s, e, how in _signs(AT_SIGN, text):
        if s < low or (start := _local_start(text, s, low, dot_to)) is None or text[start - 1 : start] == ".":
            continue
        end, points = _domain_end(text, e, dot_from)
        if points < 1:
            continue
        inner = within(start, end)
        last = re.split(r"[^A-Za-z0-9-]+", text[e:end])[-1].lower()
        word = text[s:e].strip().lower()
        romance = any(how_dot[d] == "bare" and text[d : dot_from[d]].strip().lower() in ("point", "punto") for d in within(e, end))
        site = how == "bare" and not re.search(r"\s", text[e:end]) and not re.search(r"[._+0-9-]", text[start:s])
        hard = how == "hard" or any(how_dot[d] == "hard" for d in inner)
        known = last in ENDINGS or len(last) == 2 and last.isalpha()
        low = end
        if known and not (how == "bare" and word == "at" and romance) and not site or last.isalpha() and hard:
            edits.extend((d, dot_from[d], ".") for d in inner if text[d : dot_from[d]] != ".")
            if text[s:e] != "@":
                edits.append((s, e, "@"))
    chain: list[int] = []  # points between numbers of up to three digits, one after the other
    for m in _SHORT_NUMBER.finditer(text):
        if not chain or dot_from[chain[-1]] != m.start():
            chain = []
        if len(chain) == 3:
            edits.extend((d, dot_from[d], ".") for d in chain if text[d : dot_from[d]] != ".")
            chain = []
        elif m.end() in dot_from:
            chain.append(m.end())
        else:
            chain = []
    kept: list[tuple[int, int, str]] = []
    for x in sorted(set(edits)):
        if not kept or x[0] >= kept[-1][1]:
            kept.append(x)
    return Rewrite(text, kept) if kept else None


TRANSDUCERS = (plain_characters, digits_from_words, signs_from_words)


def all_spans(text: str | None) -> tuple[dict[str, list[tuple[int, int]]], dict[str, list[tuple[int, int]]]]:
    """(plain spans, all spans) by kind, each sorted by start."""
    text = text or ""
    plain = plain_spans(text)
    chain: list[Rewrite] = []
    for t in TRANSDUCERS:
        if (r := t(chain[-1].text if chain else text)) is not None:
            chain.append(r)
    if not chain:
        return plain, plain
    every = {k: list(v) for k, v in plain.items()}
    for kind, found in plain_spans(chain[-1].text).items():
        own = plain[kind]
        for s, e in found:
            for r in reversed(chain):
                s, e = r.start_of(s), r.end_of(e)
            i = bisect.bisect_left(own, (e, 0))
            if e > s and (i == 0 or own[i - 1][1] <= s):
                every[kind].append((s, e))
        every[kind].sort()
    return plain, every


def told(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for k in KINDS for s, e in spans[k])


def redact(text: str | None) -> str | None:
    """The text with each span (outermost where they overlap) replaced by its kind."""
    if not text:
        return text
    cut = sorted((s, -e, k) for k, v in all_spans(text)[1].items() for s, e in v)
    out, at = [], 0
    for s, e, k in cut:
        if s >= at:
            out += (text[at:s], f"[{k.upper()}]")
            at = -e
    return "".join([*out, text[at:]]) if out else text


# ---------------------------------------------------------------- on Spark

FOUND = pa.schema([("doc_id", pa.int64()), *[(f"n_{k}", pa.int64()) for k in KINDS], ("base_sha256", pa.string()), ("spans", pa.string()), *[(f"n_{k}_all", pa.int64()) for k in KINDS]])
FOUND_DDL = "doc_id bigint, " + ", ".join(f"n_{k} bigint" for k in KINDS) + ", base_sha256 string, spans string, " + ", ".join(f"n_{k}_all bigint" for k in KINDS)


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a document: counts of plain spans, their digest, and all spans.

    ``n_<kind>`` count plain spans, ``n_<kind>_all`` the disguised ones too.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows: list[list] = [[] for _ in FOUND]
            for text in b.column(1):
                plain, every = all_spans(text.as_py())
                new = [*(len(plain[k]) for k in KINDS), hashlib.sha256(told(plain).encode()).hexdigest(), told(every), *(len(every[k]) for k in KINDS)]
                for held, x in zip(rows[1:], new, strict=True):
                    held.append(x)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(x, f.type) for x, f in zip(rows[1:], list(FOUND)[1:], strict=True))], schema=FOUND)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, FOUND_DDL)


def redact_documents(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with personal data in the text replaced by the name of its kind."""

    @F.pandas_udf("string")
    def clean(texts: pd.Series) -> pd.Series:
        return texts.map(redact, na_action="ignore")

    return docs.withColumn(text_col, clean(F.col(text_col)))
