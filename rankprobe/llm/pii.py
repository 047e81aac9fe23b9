"""Personal data: base rules, and a character tagger whose spans are added to theirs.

The tagger (`pii_model`) is trained on labelled spans that a seeded generator plants into made-up
text, half of them in forms that the base rules miss: addresses with a spelled or bracketed at and
dot, addresses of hosts with blanks or brackets around their dots, card numbers in other groupings or
run together, telephone numbers without a country's prefix. A text is cut into overlapping windows;
each is decoded on its own, every position takes its tag from the window whose borders are farther
away, and runs of a tag over the whole text become spans. A tagger's span is added where it meets its
kind's plausibility test and touches no base span, so nothing that the base rules find is lost or
changed.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.pii_model import KINDS, Tagger, symbols
from rankprobe.session import map_arrow

WINDOW, OVERLAP, BATCH = 512, 64, 2048
#: Characters between runs of a tag that may belong together.
GAP = 8

# The base patterns, in forms that need no more than linear time and give the same spans.
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_DIGIT = re.compile("[0-9]")
_NO_DIGIT = re.compile("[^0-9]+")


def luhn(digits: str) -> bool:
    odd, even = digits[-1::-2], digits[-2::-2]
    return (sum(map(int, odd)) + sum(sum(divmod(2 * int(d), 10)) for d in even)) % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        domain = _DOMAIN.match(text, at + 1) if start < at else None
        if domain:
            yield start, domain.end()
            done = domain.end()
        at = text.find("@", at + 1)


def _is_ip(s: str) -> bool:
    parts = s.split(".")
    return len(parts) == 4 and all(p.isascii() and p.isdigit() and int(p[-4:]) <= 255 and not p[:-4].strip("0") for p in parts)


def _is_card(s: str) -> bool:
    digits = _NO_DIGIT.sub("", s)
    return 12 <= len(digits) <= 19 and luhn(digits)


def _is_phone(s: str) -> bool:
    return 9 <= len(_NO_DIGIT.sub("", s)) <= 15


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end) by start, then kind."""
    found = [(a, 0, b) for a, b in _emails(text)] if "@" in text else []
    if _DIGIT.search(text):
        for k, pattern, fine in ((1, _IP, _is_ip), (2, _CARD, _is_card), (3, _PHONE, _is_phone)):
            found += [(m.start(), k, m.end()) for m in pattern.finditer(text) if fine(m[0])]
    return sorted(found)


# --- training ------------------------------------------------------------------------------------


class _Writer:
    """Made-up text with labelled spans."""

    def __init__(self, seed: int):
        self.r = np.random.default_rng(seed)

    def digits(self, n: int) -> str:
        return "".join(map(str, self.r.integers(0, 10, n)))

    def pick(self, *x):
        return x[self.r.integers(len(x))]

    def word(self) -> str:
        w = "".join(self.pick("th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha", "at", "en", "es", "of", "or", "nt", "ea", "ti", "to", "it", "é", "ü", "ción", "ment", "keit", "a", "b", "c", "k", "x", "y", "z") for _ in range(self.r.integers(1, 5)))
        return self.pick(w, w, w, w.capitalize(), w.upper())

    def noise(self) -> str:
        """What is no personal data though it looks a little like it."""
        d = self.digits
        return self.pick(d(1), d(2), d(4), f"{d(1)}.{d(1)}", f"{d(2)},{d(3)}.{d(2)}", f"{d(1)}.{d(1)}.{d(1)}", f"{d(4)}-{d(2)}-{d(2)}", f"${d(3)}.{d(2)}", f"{d(1)}%", f"({d(1)})", f"{d(2)}:{d(2)}", f"@{self.word()}", f"{self.word()} @ {self.word()}", "https://www." + self.word() + ".org/" + d(3), hashlib.md5(d(9).encode()).hexdigest(), "AKIA" + d(3) + "QXWZ" + d(5), f"token={d(3)}{self.word()}{d(4)}", f"#{d(5)}")

    def planted(self) -> tuple[int, str]:
        d, k = self.digits, int(self.r.integers(4))
        if k == 0:
            name = self.pick(self.word(), d(2), f"{self.word()}.{self.word()}", f"{self.word()}_{d(2)}", f"{self.word()}+{self.word()}")
            host = self.pick("mail" + d(1), self.word(), "x-" + self.word()) + self.pick(".example", "", ".co")
            return k, f"{name}@{host}.{self.pick('com', 'org', 'net', 'de', 'fr', 'io')}"
        if k == 1:
            return k, ".".join(str(x) for x in self.r.integers(1, 256, 4))
        if k == 2:
            sep = self.pick("", "", " ", "-", ".")
            return k, sep.join(d(4) for _ in range(4))
        a, b, c = d(3), d(3), d(4)
        local = self.pick(f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"{a} {b} {c}", f"({a}) {b} {c}")
        return k, self.pick(f"+{d(1)} ", f"+{d(2)} ", f"+{d(2)}", "", "") + local

    def veiled(self) -> tuple[int, str]:
        """Personal data in a form that the base rules miss."""
        d, k = self.digits, int(self.r.integers(4))
        if k == 0:
            at, dot = self.pick((" at ", " dot "), (" (at) ", " (dot) "), ("[at]", "[dot]"), (" [at] ", "."), ("(at)", "."), (" {at} ", " {dot} "))
            name = self.pick(self.word(), f"{self.word()}{d(2)}", f"{self.word()}.{self.word()}")
            return k, f"{name}{at}{self.word()}{dot}{self.pick('com', 'org', 'net', 'de', 'fr', 'io')}"
        if k == 1:
            return k, self.pick(" . ", "[.]", "(.)", " .", ". ").join(str(x) for x in self.r.integers(1, 256, 4))
        if k == 2:
            sep = self.pick(".", "/", "_", "  ", " - ")
            number = self.card(16)
            one = sep.join(number[i : i + 4] for i in range(0, 16, 4))
            return k, self.pick(one, one, f"{self.card(16)} {self.card(16)}", f"{self.card(16)} {self.card(16)} {self.card(16)}")
        a, b, c = d(3), d(3), d(4)
        return k, self.pick(f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"({a}) {b} {c}", f"{a}/{b}-{c}", f"0{d(2)} {d(3)} {d(2)} {d(2)}", f"00{d(2)} {a} {b}{c}")

    def card(self, n: int) -> str:
        """A number of n digits that passes Luhn's test."""
        head = self.digits(n - 1)
        return next(head + x for x in "0123456789" if luhn(head + x))

    def window(self, size: int) -> tuple[str, np.ndarray]:
        text, tags = "", []
        for _ in range(size):
            x, tag = self.word(), 0
            p = self.r.random()
            if p < 0.08:
                tag, x = self.veiled() if self.r.random() < 0.5 else self.planted()
                tag += 1
            elif p < 0.17:
                x = self.noise()
            before, after = self.pick("", "", "", "", "(", '"', ". ", "."), self.pick(" ", " ", " ", ", ", ". ", "\n", "!! ", "### ", " | ", ".\n")
            text += before + x + after
            tags += [0] * len(before) + [tag] * len(x) + [0] * len(after)
            if len(text) >= size:
                break
        return text[:size], np.array(tags[:size], np.int64)


@lru_cache(maxsize=2)
def trained_tagger(windows: int = 2400, size: int = 128, epochs: int = 8, hidden: int = 8) -> Tagger:
    """The tagger, fitted to ``windows`` made-up windows; the same for the same arguments."""
    w = _Writer(11)
    made = [w.window(size) for _ in range(windows)]
    tagger = Tagger(hidden)
    tagger.fit(np.array([symbols(t) for t, _ in made]), np.array([y for _, y in made]), epochs)
    return tagger


# --- tagging -------------------------------------------------------------------------------------


def tag_texts(tagger: Tagger, texts: list[str]) -> list[np.ndarray]:
    """Tag of every code point of every text, from overlapping windows."""
    codes = [symbols(t) for t in texts]
    out = [np.zeros(len(c), np.uint8) for c in codes]
    step = WINDOW - OVERLAP
    windows = [(min(WINDOW, len(c) - a), n, a) for n, c in enumerate(codes) for a in range(0, max(1, len(c) - OVERLAP), step) if len(c)]
    windows.sort()
    for at in range(0, len(windows), BATCH):
        part = windows[at : at + BATCH]
        x = np.zeros((part[-1][0], len(part)), np.uint8)
        for k, (size, n, a) in enumerate(part):
            x[:size, k] = codes[n][a : a + size]
        path = tagger.decode(x, np.array([size for size, _, _ in part]))
        for k in np.flatnonzero(path.any(axis=0)).tolist():
            size, n, a = part[k]
            lo = 0 if a == 0 else OVERLAP // 2
            hi = size if a + size == len(codes[n]) else size - OVERLAP // 2
            out[n][a + lo : a + hi] = path[lo:hi, k]
    return out


# How an at and a dot are written out, forms of dates, what telephone numbers consist of.
_BRACKETED = r"\s?[\[({]\s?at\s?[\])}]\s?"
_SPELLED_DOT = r"(?:\s?[\[({]\s?(?:dot|\.)\s?[\])}]\s?|\s+dot\s+)"
_ADDRESS = re.compile(rf"[\w.%+-]+(?:{_BRACKETED}[\w-]+(?:(?:\.|{_SPELLED_DOT})[\w-]+)*(?:\.|{_SPELLED_DOT})|\s+at\s+[\w-]+(?:{_SPELLED_DOT}[\w-]+)*{_SPELLED_DOT})[A-Za-z]{{2,}}", re.IGNORECASE)
_DOT = re.compile(r"\s*[\[({]\s*\.\s*[\])}]\s*|\s*\.\s*")
_DATE = re.compile(r"(?<![0-9])(?:[0-9]{4}[-/.][0-9]{1,2}[-/.][0-9]{1,2}|[0-9]{1,2}[-/.][0-9]{1,2}[-/.][0-9]{2,4})(?![0-9])")
_NUMBER = re.compile(r"\(?[0-9]{2,4}\)?(?:[ ./-]{1,2}[0-9]{2,4}){2,4}(?<=[0-9]{4})|0[0-9]{2} [0-9]{3} [0-9]{2} [0-9]{2}|00?[0-9]{1,3}(?: [0-9]{2,8}){2,4}")
_DIGITS = re.compile("[0-9]+")


def _dealt(sizes: list[int]) -> bool:
    """Whether a card's digits are written in groups of such sizes: as one, by fours, or 4-6-5."""
    return len(sizes) == 1 or sizes == [4, 6, 5] or (set(sizes[:-1]) == {4} and sizes[-1] <= 4)


def _card_parts(s: str) -> Iterator[tuple[int, int]]:
    """Neighbouring groups of digits that make up a card number, from the left, the longest first."""
    groups = [m.span() for m in _DIGITS.finditer(s)]
    at = 0
    while at < len(groups):
        ends = [n for n in range(at, len(groups)) if _dealt([b - a for a, b in groups[at : n + 1]]) and _is_card(s[groups[at][0] : groups[n][1]])]
        if ends:
            yield groups[at][0], groups[ends[-1]][1]
        at = ends[-1] + 1 if ends else at + 1


def _plausible(s: str, kind: int) -> Iterator[tuple[int, int, int]]:
    """(start, kind, end) of the parts of a tagged run that can be what the tag says, or the other kind of number."""
    if kind == 0:
        yield from ((m.start(), 0, m.end()) for m in _ADDRESS.finditer(s))
    elif kind == 1 and _is_ip(_DOT.sub(".", s)):
        yield 0, 1, len(s)
    elif kind > 1 and not s.strip("0123456789 ()./_-"):
        cards = list(_card_parts(s))
        yield from ((a, 2, b) for a, b in cards)
        if not cards and kind == 3 and _NUMBER.fullmatch(s) and 9 <= len(_NO_DIGIT.sub("", s)) <= 15 and not _DATE.search(s):
            yield 0, 3, len(s)


def added_spans(text: str, tags: np.ndarray, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    """Plausible runs of a tag that touch no base span; blanks and punctuation at their ends are cut."""
    if not tags.any():
        return []
    taken = np.zeros(len(tags) + 1, bool)
    for a, _, b in base:
        taken[a:b] = True
    cuts = np.flatnonzero(np.diff(np.r_[0, tags, 0].astype(np.int16)))
    runs = [(a, b, int(tags[a]) - 1) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True) if tags[a]]
    out, at = [], 0
    while at < len(runs):
        last, kind = at, runs[at][2]
        while last + 1 < len(runs) and runs[last + 1][2] == kind and runs[last + 1][0] - runs[last][1] <= GAP:
            last += 1
        # runs close together are read as one where that is plausible, the most of them first
        for end in range(last, at - 1, -1):
            a, b = _trimmed(text, tags, runs[at][0], runs[end][1], kind)
            if a < b and not taken[a:b].any() and (found := list(_plausible(text[a:b], kind))):
                out += [(a + x, k, a + y) for x, k, y in found]
                break
        at = end + 1
    return out


def _trimmed(text: str, tags: np.ndarray, a: int, b: int, kind: int) -> tuple[int, int]:
    """A run with the rest of the word or number that it ends within, but no blanks and punctuation at its ends."""
    while 0 < a < b and text[a].isalnum() and text[a - 1].isalnum() and not tags[a - 1]:
        a -= 1
    while b < len(text) and text[b - 1].isalnum() and text[b].isalnum() and not tags[b]:
        b += 1
    while a < b and not (text[a].isalnum() or (text[a] == "(" and kind == 3)):
        a += 1
    while a < b and not text[b - 1].isalnum():
        b -= 1
    whole = not (a and text[a - 1].isalnum()) and not (b < len(text) and text[b].isalnum())
    return (a, b) if whole else (a, a)


def _text_of(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def _find(batches: Iterator[pa.RecordBatch], tagger: Tagger) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at in range(0, batch.num_rows, 400):
            part = batch.slice(at, 400)
            texts = [t or "" for t in part.column(1).to_pylist()]
            base = [base_spans(t) for t in texts]
            more = [added_spans(t, g, b) for t, g, b in zip(texts, tag_texts(tagger, texts), base, strict=True)]
            counts = np.array([[sum(s[1] == k for s in b) for k in range(4)] for b in base], np.int64).reshape(-1, 4)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), *(pa.array(counts[:, k]) for k in range(4)), pa.array([_text_of(b) for b in base], pa.string()), pa.array([_text_of(sorted(b + m)) for b, m in zip(base, more, strict=True)], pa.string())],
                names=["doc_id", "n_email", "n_ip", "n_card", "n_phone", "base", "spans"],
            )


def find_personal_data(docs: DataFrame) -> DataFrame:
    """``doc_id, n_email, n_ip, n_card, n_phone, base, spans`` for every row of ``docs``.

    ``base`` and ``spans`` are kind:start:end, comma-joined, by start then kind; positions are code
    points, ends exclusive. A null or empty text has no spans; null or repeated ids pass through;
    other columns are not read. Memory is bounded by 400 texts and one batch of windows.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_arrow(rows, partial(_find, tagger=trained_tagger()), "doc_id long, n_email long, n_ip long, n_card long, n_phone long, base string, spans string")


def op1_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_personal_data(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", F.sha2("base", 256).alias("base_sha256"), "spans")
