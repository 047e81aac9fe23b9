"""Word shingle sets and their similarity sketches, computed in Arrow batches.

Words are runs of anything but ASCII white space, with A-Z lower-cased. A set holds the
64 bit hashes of the distinct five-word shingles; a text of fewer words has one element for
its whole sequence, a text without words (or a null one) has none.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

from rankprobe.llm.memo import hold

WORDS = 5
#: Words whose hash a Python worker remembers; past that it starts anew (memory bound only).
CACHE_WORDS = 300_000
_U = np.uint64


def fmix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64 bit numbers that spreads every input bit."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(33))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


FACTORS = fmix(np.arange(1, WORDS + 2, dtype=_U) * _U(0x9E3779B97F4A7C15)) | _U(1)


class _WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > CACHE_WORDS:
            self.clear()
        found = self[word] = xxhash.xxh64_intdigest(word)
        return found


_HASHES = _WordHashes()


def word_hashes(text: bytes) -> np.ndarray:
    words = text.split()
    return np.fromiter(map(_HASHES.__getitem__, words), _U, len(words))


def shingle_set(text: bytes | None) -> np.ndarray:
    """Sorted distinct hashes of the shingles of a UTF-8 text."""
    if not text:
        return np.empty(0, _U)
    w = word_hashes(text.lower())
    if not len(w):
        return w
    if len(w) < WORDS:
        return fmix((w * FACTORS[: len(w)]).sum(dtype=_U, keepdims=True) + FACTORS[WORDS] * _U(len(w)))
    n = len(w) - WORDS + 1
    total = w[:n] * FACTORS[0]
    for j in range(1, WORDS):
        total += w[j : j + n] * FACTORS[j]
    return np.unique(fmix(total))


def fast_sketches(sets: list[np.ndarray], bins: int) -> np.ndarray:
    """Fast similarity sketches, one row of ``bins`` coordinates for each non-empty set.

    In round i every element draws a value and a bin; a bin keeps the least value of the first
    round that reached it. The first ``bins`` rounds draw bins at random, round ``bins + j``
    puts every element into bin j, so after twice ``bins`` rounds every coordinate is filled.
    A set leaves as soon as its bins are full: one or two rounds for sets larger than
    bins * ln(bins).
    """
    n = len(sets)
    out = np.full(n * bins, np.iinfo(_U).max, _U)
    sizes = np.array([len(s) for s in sets])
    elements, owner = np.concatenate(sets), np.repeat(np.arange(n), sizes)
    for i in range(2 * bins):
        h = fmix(elements ^ fmix(np.array([i + 1], _U) * _U(0x9E3779B97F4A7C15)))
        bin_ = ((h >> _U(32)) * _U(bins) >> _U(32)).astype(np.int64) if i < bins else i - bins
        np.minimum.at(out, owner * bins + bin_, (_U(i) << _U(32)) | (h & _U(0xFFFFFFFF)))
        full = (out.reshape(n, bins) != np.iinfo(_U).max).all(axis=1)
        if full.all():
            break
        left = ~full[owner]
        elements, owner = elements[left], owner[left]
    return out.reshape(n, bins)


def band_keys(sketches: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """One 64 bit key for each band of ``rows`` coordinates; bands never share keys but by chance."""
    s = sketches.reshape(len(sketches), bands, rows)
    key = np.broadcast_to(fmix(np.arange(bands, dtype=_U) + _U(77)), (len(sketches), bands)).copy()
    for r in range(rows):
        key = fmix(key + s[:, :, r])
    return key


def sketch_batches(batches: Iterator[pa.RecordBatch], bands: int, rows: int) -> Iterator[pa.RecordBatch]:
    """(doc_id, text_hash, text as binary) to (doc_id, text_hash, n_shingles, digest, keys)."""
    hold("shingles", _HASHES.clear)
    for batch in batches:
        for at in range(0, batch.num_rows, 500):
            part = batch.slice(at, 500)
            sets = [shingle_set(t) for t in part.column(2).to_pylist()]
            full = [i for i, s in enumerate(sets) if len(s)]
            keys: list[np.ndarray | None] = [None] * len(sets)
            if full:
                for i, k in zip(full, band_keys(fast_sketches([sets[i] for i in full], bands * rows), bands, rows), strict=True):
                    keys[i] = k.view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [part.column(0), part.column(1), pa.array([len(s) for s in sets], pa.int64()), pa.array([xxhash.xxh3_128_digest(s.tobytes()) for s in sets], pa.binary()), pa.array(keys, pa.list_(pa.int64()))],
                names=["doc_id", "text_hash", "n_shingles", "digest", "keys"],
            )


def set_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, text as binary) to (id, shingles)."""
    hold("shingles", _HASHES.clear)
    for batch in batches:
        for at in range(0, batch.num_rows, 500):
            part = batch.slice(at, 500)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([shingle_set(t).view(np.int64) for t in part.column(1).to_pylist()], pa.list_(pa.int64()))], names=["id", "shingles"])
