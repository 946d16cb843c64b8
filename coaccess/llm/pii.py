"""Personal data in whole texts, with disguises undone and spans mapped back (operator 5).

Base detectors run on the text as it is. Then transducers rewrite the text: look-alike letters and digits
to ASCII, spelled digits to figures, "at"/"dot" disguises to ``@`` and ``.``. Every rewritten character
keeps the source span that it stands for, the same detectors run on the rewritten text, and what they find
is mapped back to source characters. Spans that lie inside a base span of their kind, or that no rewriting
touched, add nothing; a span that reaches further than the base span it overlaps is listed beside it.

Offsets are code points, ends exclusive. Defined results: a null or empty text has no spans; repeated rows
get equal results; an empty table gives an empty table; other columns pass through and columns named like an
output are replaced. Every scan is linear in the text.
"""

from __future__ import annotations

import hashlib
import re
import unicodedata

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from coaccess.llm.common import append_columns, load

KINDS = ("email", "ip", "card", "phone")
FIELDS = [
    *[T.StructField(f"n_{k}", T.LongType()) for k in KINDS],
    T.StructField("base_sha256", T.StringType()),
    T.StructField("spans", T.StringType()),
    T.StructField("n_disguised", T.LongType()),
]

# ---- base detectors -------------------------------------------------------------------------------

LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
#: A match cannot start inside a run of digits whose first digit starts none, so one look back keeps scans linear.
IP = re.compile(r"(?<![0-9])[0-9]+(?:\.[0-9]+){3}")
CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
NON_DIGITS = re.compile("[^0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def emails(text: str) -> list[tuple[int, int]]:
    """Leftmost, non-overlapping: each ``@`` decides for all starts before it."""
    out, free, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > free and text[start - 1] in LOCAL:
            start -= 1
        m = DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
        # nothing before this @ can belong to a later local part
        free = m.end() if m else at + 1
        at = text.find("@", free)
    return out


def base_spans(text: str) -> dict[str, list[tuple[int, int]]]:
    ips, cards, phones = [], [], []
    for m in IP.finditer(text):
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split(".")):
            ips.append(m.span())
    for m in CARD.finditer(text):
        if 13 <= m.end() - m.start() <= 37:
            digits = NON_DIGITS.sub("", m[0])
            if 13 <= len(digits) <= 19 and luhn(digits):
                cards.append(m.span())
    if "+" in text:
        for m in PHONE.finditer(text):
            if 9 <= sum(c.isdigit() for c in m[0]) <= 15:
                phones.append(m.span())
    return dict(zip(KINDS, (emails(text), ips, cards, phones), strict=True))


# ---- transducers ----------------------------------------------------------------------------------

#: Letters of other scripts that look like ASCII ones, and separators in disguise.
LOOK_ALIKES = dict(
    zip(
        "аеорсухіјѕԁһԛԝАВЕКМНОРСТХІЈЅαοινρτυκΑΒΕΖΗΙΚΜΝΟΡΤΥΧ" + "‐‑‒–—−․。·﹒﹫",
        "aeopcyxijsdhqwABEKMHOPCTXIJSaoivptukABEZHIKMNOPTYX" + "------....@",
        strict=True,
    )
)
#: Spelled digits.
SPELLED = {w: str(d) for d, words in enumerate(("zero oh", "one", "two", "three", "four", "five", "six", "seven", "eight", "nine")) for w in words.split()}
SPELLED |= {w: str(d) for d, w in enumerate("null eins zwei drei vier fünf sechs sieben acht neun".split())}
SPELLED |= {w: str(d) for d, w in enumerate("zéro un deux trois quatre cinq six sept huit neuf".split())}
SPELLED |= {w: str(d) for d, w in enumerate("cero uno dos tres cuatro cinco seis siete ocho nueve".split())}
#: Words for the separators, and endings that a domain spelled in bare words must have.
AT_WORDS, DOT_WORDS = r"at|arobase|arroba|klammeraffe", r"dot|punkt|punto"
ENDINGS = "com|org|net|edu|gov|info|io|de|fr|es|uk|eu|ch|at|mx|ca|us|co|ai|app|dev"

SPELLED_RUN = re.compile(
    r"(?<!\w)(?:plus[\s-]+)?(?:(?:%s|point|dot|punkt|punto|dash|[0-9])(?:[\s,-]+|(?=[0-9])|(?!\w))){7,}" % "|".join(sorted(SPELLED, key=len, reverse=True)), re.I
)
RUN_WORD = re.compile(r"\w+", re.I)
#: White space is taken from its first character on, so that long runs of it are read once.
BRACKETED = re.compile(r"(?:(?<!\s)\s+)?[\[({<]\s*(?:(?P<at>%s|@)|(?P<dot>%s|\.))\s*[\])}>]\s*" % (AT_WORDS, DOT_WORDS), re.I)
BARE = re.compile(
    r"(?<![\w.%%+-])[A-Za-z0-9][A-Za-z0-9._%%+-]*(?P<at>\s+(?:%s)\s+)[A-Za-z0-9-]+(?:(?:\s+(?:%s)\s+|\.)[A-Za-z0-9-]+)*?(?:\s+(?:%s)\s+)(?:%s)(?!\w)"
    % (AT_WORDS, DOT_WORDS, DOT_WORDS, ENDINGS), re.I,
)
BARE_SEPARATOR = re.compile(r"\s+(?:(?P<at>%s)|(?P<dot>%s))\s+" % (AT_WORDS, DOT_WORDS), re.I)
SPACED_AT = re.compile(r"(?<=[A-Za-z0-9]) ?@ (?=[A-Za-z0-9-]+(?: ?\. ?[A-Za-z0-9-]+)*\.[A-Za-z]{2,})|(?<=[A-Za-z0-9]) @(?=[A-Za-z0-9-]+\.)")
ODD = re.compile("[" + "".join(map(re.escape, LOOK_ALIKES)) + "٠-٩۰-۹०-९！-～\U0001d400-\U0001d7ff​-‍⁠﻿­]")
INVISIBLE = frozenset("​‌‍⁠﻿­")


class Rewritten:
    """A text and, for each of its characters, the source span that it stands for."""

    def __init__(self, text: str):
        self.text, self.start, self.end = text, range(len(text)), range(1, len(text) + 1)

    def replace(self, edits: list[tuple[int, int, str]]) -> None:
        """Put ``new`` for [a, b), in order; all new characters stand for the whole of [a, b)."""
        if not edits:
            return
        text, start, end, at = [], [], [], 0
        for a, b, new in edits:
            text += [self.text[at:a], new]
            start += [*self.start[at:a], *[self.start[a]] * len(new)]
            end += [*self.end[at:a], *[self.end[b - 1]] * len(new)]
            at = b
        self.text = "".join(text) + self.text[at:]
        self.start, self.end = start + list(self.start[at:]), end + list(self.end[at:])


def plain_character(c: str) -> str:
    if c in LOOK_ALIKES:
        return LOOK_ALIKES[c]
    if c in INVISIBLE:
        return ""
    digit = unicodedata.decimal(c, None)
    if digit is not None:
        return str(digit)
    wide = unicodedata.normalize("NFKC", c)
    return wide if len(wide) == 1 and wide.isascii() else c


def undo_look_alikes(r: Rewritten) -> None:
    r.replace([(m.start(), m.end(), new) for m in ODD.finditer(r.text) if (new := plain_character(m[0])) != m[0]])


def undo_spelled_digits(r: Rewritten) -> None:
    edits = []
    for run in SPELLED_RUN.finditer(r.text):
        words = list(RUN_WORD.finditer(r.text, run.start(), run.end()))
        said = [w[0].lower() for w in words]
        spelled, dots = sum(w in SPELLED for w in said), sum(w in ("point", "dot", "punkt", "punto") for w in said)
        figures = sum(w.isdigit() for w in said)
        # four spelled digits, or the spelled dots of an address, or a spelled plus
        if spelled < 4 and not (dots >= 3 and spelled + figures >= 4) and not (said[0] == "plus" and spelled):
            continue
        for i, w in enumerate(words):
            low = w[0].lower()
            new = SPELLED.get(low) or ("+" if low == "plus" else "." if low in ("point", "dot", "punkt", "punto") else "" if low == "dash" else w[0])
            stop = words[i + 1].start() if i + 1 < len(words) else w.end()
            edits.append((w.start(), stop, new) if low in SPELLED or new != w[0] else (w.start(), stop, w[0]))
    r.replace(edits)


def undo_separators(r: Rewritten) -> None:
    r.replace([(m.start(), m.end(), "@" if m["at"] else ".") for m in BRACKETED.finditer(r.text)])
    edits = []
    for m in BARE.finditer(r.text):
        edits += [(s.start(), s.end(), "@" if s["at"] else ".") for s in BARE_SEPARATOR.finditer(r.text, m.start(), m.end())]
    # after a bracketed "@", bare words may still spell the dots of the domain
    r.replace(edits)
    dots = re.compile(r"(?<=@)([A-Za-z0-9-]+)((?:\s+(?:%s)\s+[A-Za-z0-9-]+)*?)(\s+(?:%s)\s+)(?=(?:%s)(?!\w))" % (DOT_WORDS, DOT_WORDS, ENDINGS), re.I)
    edits = []
    for m in dots.finditer(r.text):
        edits += [(s.start(), s.end(), ".") for s in BARE_SEPARATOR.finditer(r.text, m.start(), m.end()) if s["dot"]]
    r.replace(edits)
    r.replace([(m.start(), m.end(), "@") for m in SPACED_AT.finditer(r.text)])


def disguised_spans(text: str, base: dict[str, list[tuple[int, int]]]) -> dict[str, list[tuple[int, int]]]:
    """Spans that show only after rewriting, in source offsets."""
    # every transducer runs on every text: none of its patterns may depend on what else the text holds
    r = Rewritten(text)
    if not text.isascii():
        undo_look_alikes(r)
    undo_spelled_digits(r)
    undo_separators(r)
    if r.text == text:
        return {k: [] for k in KINDS}
    out = {}
    for kind, spans in base_spans(r.text).items():
        found, taken = [], base[kind]
        for a, b in spans:
            s, e = r.start[a], r.end[b - 1]
            if text[s:e] != r.text[a:b] and not any(x <= s and e <= y for x, y in taken) and not any(x <= s and e <= y for x, y in found):
                found.append((s, e))
        out[kind] = found
    return out


def find(text: str | None) -> tuple[dict, dict]:
    """Base spans and disguised spans by kind."""
    text = text or ""
    base = base_spans(text)
    return base, disguised_spans(text, base)


def listed(spans: dict[str, list[tuple[int, int]]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k in KINDS for a, b in sorted(spans[k]))


def detect(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` with counts of base spans, their digest, all spans, and how many of them were disguised."""

    def start():
        def compute(texts):
            columns: list[list] = [[] for _ in FIELDS]
            for t in texts.to_pylist():
                base, more = find(t)
                whole = {k: base[k] + more[k] for k in KINDS}
                row = [*[len(base[k]) for k in KINDS], hashlib.sha256(listed(base).encode()).hexdigest(), listed(whole), sum(map(len, more.values()))]
                for column, value in zip(columns, row, strict=True):
                    column.append(value)
            return [pa.array(c, pa.string() if f.dataType == T.StringType() else pa.int64()) for c, f in zip(columns, FIELDS, strict=True)]

        return compute

    return append_columns(df, [text], FIELDS, start)


def redact(df: DataFrame, text: str = "text", mask: str = "<{}>") -> DataFrame:
    """``df`` with ``redacted``: ``text`` with all spans, disguised ones too, replaced by their kind."""

    def start():
        def clean(t):
            if t is None:
                return None
            base, more = find(t)
            spans = sorted(((a, b, k) for k in KINDS for a, b in base[k] + more[k]), key=lambda x: (x[0], -x[1]))
            out, at, last = [], 0, None
            for a, b, k in spans:
                if b > at:
                    # what runs on from the span before, of the same kind, is the same mask
                    out += [t[at : max(a, at)], mask.format(k)] if a >= at or k != last else []
                    at, last = b, k
            return "".join(out) + t[at:]

        return lambda texts: [pa.array([clean(t) for t in texts.to_pylist()], pa.string())]

    return append_columns(df, [text], [T.StructField("redacted", T.StringType())], start)


def op5_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    return detect(docs).drop("text")
