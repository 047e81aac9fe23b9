"""Benchmark decontamination by the q-gram lemma.

A passage within e edits of an item of n characters shares at least n + 1 - q * (e + 1) of its
q-grams, and they lie on at most e + 1 neighbouring diagonals (position in the text less position
in the item). Shared q-grams are counted in overlapping bands of diagonals; regions whose count
reaches the lemma's bound are verified by an alignment that stays within the band.

Texts and items are compared with Latin capitals lower-cased and runs of white space as one blank.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.shingles import fmix
from rankprobe.session import map_arrow

Q = 8
#: Edits allowed, as a share of an item's length; fewer where the lemma's bound would fall below LEAST_SHARED.
EDIT_SHARE, LEAST_SHARED = 0.1, 4
#: Shorter items are no evidence of a leak and take no part.
LEAST_LENGTH = 20
#: Items go to the workers as one index of at most so many characters; a larger benchmark is searched in parts.
INDEX_CHARS = 4_000_000
_U, _FILTER_BITS = np.uint64, 22
_SPACES = np.array([9, 10, 11, 12, 13, 32, 0x85, 0xA0])
#: Code points from BREAK on stand between and around texts; no passage reaches into them, as one costs _BEYOND edits.
BREAK, _BEYOND = 0x110000, 1 << 20


def _fold_table() -> np.ndarray:
    table = np.arange(256, dtype=np.uint32)
    upper = np.r_[65:91, 0xC0:0xD7, 0xD8:0xDF]
    table[upper] += 32
    table[_SPACES] = 32
    return table


_FOLD = _fold_table()


def folded(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Code points as they are compared, and where each stands in the text."""
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    codes = np.where(codes < 256, _FOLD[np.minimum(codes, 255)], codes)
    blank = codes == 32
    keep = ~blank
    keep[1:] |= ~blank[:-1]
    keep[:1] = True
    return (codes, np.arange(len(codes))) if keep.all() else (codes[keep], np.flatnonzero(keep))


def gram_hashes(codes: np.ndarray) -> np.ndarray:
    """Hash of the Q = 8 code points from each position on, by doubling."""
    h = codes.astype(_U) * _U(0x9E3779B97F4A7C15)
    for span, factor in ((1, 0xBF58476D1CE4E5B9), (2, 0x94D049BB133111EB), (4, 0xD6E8FEB86659FD93)):
        if len(h) <= span:
            return np.empty(0, _U)
        h = h[:-span] * _U(factor) + (h[span:] ^ (h[span:] >> _U(29)))
    return fmix(h)


def budget(length: int) -> int:
    return max(0, min(int(EDIT_SHARE * length), (length + 1 - Q - LEAST_SHARED) // Q))


class GramIndex:
    """Postings of the items' q-grams."""

    def __init__(self, items: list[tuple[int, str]]):
        kept = [(i, folded(t.strip())[0]) for i, t in items if t]
        kept = [(i, c) for i, c in kept if len(c) >= LEAST_LENGTH]
        self.ids, self.codes = [i for i, _ in kept], [c for _, c in kept]
        self.length = np.array([len(c) for c in self.codes], np.int64)
        self.edits = np.array([budget(n) for n in self.length], np.int64)
        self.least = self.length + 1 - Q * (self.edits + 1)
        grams = [gram_hashes(c) for c in self.codes]
        h = np.concatenate(grams) if grams else np.empty(0, _U)
        item = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
        at = np.concatenate([np.arange(len(g)) for g in grams]) if grams else np.empty(0, np.int64)
        order = np.argsort(h, kind="stable")
        self.item, self.at = item[order].astype(np.int64), at[order].astype(np.int64)
        self.grams, self.first = np.unique(h[order], return_index=True)
        self.count = np.diff(np.r_[self.first, len(h)])
        self.filter = np.zeros(1 << _FILTER_BITS, bool)
        self.filter[(self.grams >> _U(64 - _FILTER_BITS)).astype(np.int64)] = True

    def candidates(self, codes: np.ndarray) -> list[tuple[int, int, int]]:
        """(item, first diagonal, one beyond the last) of the bands that hold enough shared q-grams."""
        h = gram_hashes(codes)
        hits = np.flatnonzero(self.filter[(h >> _U(64 - _FILTER_BITS)).astype(np.int64)])
        if not len(hits) or not len(self.grams):
            return []
        place = np.minimum(np.searchsorted(self.grams, h[hits]), len(self.grams) - 1)
        true = self.grams[place] == h[hits]
        hits, place = hits[true], place[true]
        n = self.count[place]
        entry = np.repeat(self.first[place] - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(n.sum())
        item = self.item[entry]
        width = self.edits[item] + 1
        band = (np.repeat(hits, n) - self.at[entry] + (1 << 20)) // width
        # band b covers the diagonals of b and of b + 1, so each hit counts in two bands; each q-gram
        # of the item counts once, where the bits of a key leave room for its place
        key, at = np.concatenate([item << 27 | band, item << 27 | (band - 1)]), np.tile(self.at[entry], 2)
        found, shared = np.unique(key, return_counts=True)
        enough = shared >= self.least[found >> 27]
        if len(self.length) < 1 << 20 and self.length.max() < 1 << 16 and len(codes) < 1 << 26:
            left = np.isin(key, found[enough])
            once = np.sort(key[left] << 16 | at[left])
            found, shared = np.unique(once[np.r_[True, once[1:] != once[:-1]][: len(once)]] >> 16, return_counts=True)
        item, band = found >> 27, found & ((1 << 27) - 1)
        enough = shared >= self.least[item]
        return [(i, b * w - (1 << 20), (b + 2) * w - (1 << 20)) for i, b, w in zip(item[enough].tolist(), band[enough].tolist(), (self.edits[item[enough]] + 1).tolist(), strict=True)]

    def align(self, item: int, codes: np.ndarray, low: int, high: int) -> tuple[int, int, int] | None:
        """(start, end, edits) of the best passage whose path stays near diagonals low to high, if close enough.

        Row i holds, for each diagonal, the least edits of the item's first i characters against text
        ending there, and where that text began; a passage may begin and end on any diagonal.
        """
        pattern, most = self.codes[item], int(self.edits[item])
        low, high = low - most, high + most
        width, n = high - low, len(pattern)
        padded = np.full(width + n + 1, BREAK + 1, np.uint32)
        a, b = max(0, low), min(len(codes), high + n)
        if b > a:
            padded[a - low : b - low] = codes[a:b]
        there = padded.tobytes().find(pattern.tobytes())
        if there >= 0 and there % 4 == 0:
            return low + there // 4, low + there // 4 + n, 0
        if self._edits(pattern, padded, most) > most:
            return None
        columns, each = np.arange(width), np.where(padded >= BREAK, _BEYOND, 1)
        passed = np.cumsum(each)
        # column k of row i stands for text position low + k + i
        cost, start = np.zeros(width + 1, np.int64), np.append(low + columns, 0)
        cost[-1] = _BEYOND
        for i in range(n):
            step, begun = cost[:-1] + (padded[i : i + width] != pattern[i]) * each[i : i + width], start[:-1]
            steps = passed[i : i + width]
            gone = cost[1:] + 1  # the item's character has no counterpart
            better = gone < step
            step, begun = np.where(better, gone, step), np.where(better, start[1:], begun)
            run = step - steps  # characters of the text without counterpart, any number of them
            least = np.minimum.accumulate(run)
            source = np.maximum.accumulate(np.where(run == least, columns, 0))
            cost[:-1], start[:-1] = least + steps, begun[source]
        best = int(cost[:-1].argmin())
        return int(start[best]), low + best + n, int(cost[best])

    @staticmethod
    def _edits(pattern: np.ndarray, padded: np.ndarray, most: int) -> int:
        """Least edits of a path within the band; early out once all exceed ``most``."""
        width = len(padded) - len(pattern) - 1
        each, cost = np.where(padded >= BREAK, _BEYOND, 1), np.zeros(width + 1, np.int64)
        passed = np.cumsum(each)
        cost[-1] = _BEYOND
        for i, c in enumerate(pattern):
            step, steps = cost[:-1] + (padded[i : i + width] != c) * each[i : i + width], passed[i : i + width]
            np.minimum(step, cost[1:] + 1, out=step)
            step -= steps
            np.minimum.accumulate(step, out=step)
            np.add(step, steps, out=cost[:-1])
            if i % 8 == 7 and cost.min() > most:
                break
        return int(cost.min())

    def matches(self, texts: list[str]) -> list[tuple[int, int, int, int, int]]:
        """(text number, item id, start, end, edits), positions in code points of the text as given.

        Of overlapping passages of one item the one with the fewest edits stays.
        """
        parts = [folded(t) for t in texts]
        gap = np.full(Q + 2, BREAK, np.uint32)
        sizes = np.array([len(c) + len(gap) for c, _ in parts], np.int64)
        codes = np.concatenate([x for c, _ in parts for x in (c, gap)]) if parts else np.empty(0, np.uint32)
        begins = np.r_[0, np.cumsum(sizes)[:-1]] if parts else np.empty(0, np.int64)
        found: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
        for item, low, high in self.candidates(codes):
            hit = self.align(item, codes, low, high)
            if hit:
                n = int(np.searchsorted(begins, hit[0], side="right")) - 1
                found.setdefault((n, item), []).append((hit[2], hit[0] - int(begins[n]), hit[1] - int(begins[n])))
        out = []
        for (n, item), hits in sorted(found.items()):
            chosen: list[tuple[int, int]] = []
            for edits, a, b in sorted(hits):
                if all(b <= c or d <= a for c, d in chosen):
                    chosen.append((a, b))
                    place = parts[n][1]
                    out.append((n, self.ids[item], int(place[a]), int(place[b - 1]) + 1, edits))
        return out


def _slices(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Runs of rows of about a million characters."""
    for batch in batches:
        texts, at, held = [t or "" for t in batch.column(column).to_pylist()], 0, 0
        for n, t in enumerate(texts):
            held += len(t)
            if held > 1_000_000 or n + 1 == len(texts):
                yield batch.slice(at, n + 1 - at), texts[at : n + 1]
                at, held = n + 1, 0


def _find(batches: Iterator[pa.RecordBatch], index: GramIndex) -> Iterator[pa.RecordBatch]:
    for part, texts in _slices(batches, 1):
        hits = index.matches(texts)
        if hits:
            n, item, start, end, edits = zip(*hits)
            yield pa.RecordBatch.from_arrays([part.column(0).take(pa.array(n)), pa.array(item, pa.int64()), *(pa.array(x, pa.int64()) for x in (start, end, edits))], names=["doc_id", "item_id", "start", "stop", "edits"])


def _clean(batches: Iterator[pa.RecordBatch], index: GramIndex, column: int) -> Iterator[pa.RecordBatch]:
    for part, texts in _slices(batches, column):
        leaked = {hit[0] for hit in index.matches(texts)}
        yield part.filter(pa.array([n not in leaked for n in range(part.num_rows)])) if leaked else part


def indexes(benchmark: DataFrame) -> list[GramIndex]:
    """One index, or as many as keep each within INDEX_CHARS; null ids and texts take no part."""
    rows = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), "text")
    size = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    parts = max(1, -(-size // INDEX_CHARS))
    chosen = [rows.where(F.pmod(F.xxhash64("item_id"), F.lit(parts)) == p) if parts > 1 else rows for p in range(parts)]
    return [GramIndex(sorted((r.item_id, r.text) for r in part.collect())) for part in chosen]


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``doc_id, item_id, start, stop, edits`` of every passage of a text that is an item but for a few edits.

    Edits allowed: a tenth of the item's length, as far as the lemma still asks for LEAST_SHARED
    common q-grams. Null and empty texts have none; null and repeated ids pass through; other
    columns are not read; items shorter than LEAST_LENGTH take no part.
    """
    rows, found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), None
    for index in indexes(benchmark):
        part = map_arrow(rows, partial(_find, index=index), "doc_id long, item_id long, start long, stop long, edits long")
        found = part if found is None else found.unionAll(part)
    return found


def without_benchmark(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs``, all columns, whose text holds no passage of the benchmark.

    Each row is judged by its own text, so repeated and null ids make no difference; null and empty
    texts stay, as do all rows where the benchmark is empty. An empty table stays empty.
    """
    for index in indexes(benchmark):
        docs = map_arrow(docs, partial(_clean, index=index, column=docs.columns.index("text")), docs.schema)
    return docs


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
