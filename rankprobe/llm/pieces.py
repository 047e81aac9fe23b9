"""SentencePiece encoding and decoding as a relational lattice.

A text begins with a blank, blanks are written U+2581, and no piece holds a blank behind another
character or a line feed, so a text's best segmentation is that of its words one after another.
Each distinct word is segmented once: all its substrings up to the longest piece's length are
exploded and joined to the piece table, the edges found are grouped by word, and Viterbi is folded
over them. Characters that no piece covers become byte pieces at the usual penalty.

The segmentation is the one of greatest summed score, that is the best of the library's lattice for
a unigram model over the same piece table. Decoding restores every text.

Two forms of the same lattice give the same ids. `dictionary` and `encode_documents` are relations
from end to end, the fold a higher-order aggregate; their words, edges and look-ups cross the
network. `encoded_sizes`, which the query and the pipeline run, builds the relation for the words of
a batch of texts inside the task that holds them, in columns: nothing is shuffled.
"""

from __future__ import annotations

import re
import struct
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.memo import hold
from rankprobe.llm.shingles import fmix
from rankprobe.session import map_arrow, materialise

BLANK = "▁"
#: Score of a character outside the table, below the least score of a piece (the library's constant).
PENALTY = 10.0
#: Rows of a piece table that may be broadcast.
BROADCAST_PIECES = 1_000_000


def piece_table(spark: SparkSession, model: str) -> DataFrame:
    """``piece, id, score, bytes`` of a model file: pieces with their text's bytes in hexadecimal.

    Byte pieces have a null ``piece`` (they are never met as text) and their one byte; control and
    unknown pieces are left out.
    """
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=model)
    rows = []
    for i in range(m.vocab_size()):
        if m.is_byte(i):
            rows.append((None, i, None, m.id_to_piece(i)[3:5]))
        elif not (m.is_control(i) or m.is_unknown(i) or m.is_unused(i)):
            piece = m.id_to_piece(i)
            rows.append((piece, i, float(m.get_score(i)), piece.replace(BLANK, " ").encode().hex().upper()))
    return spark.createDataFrame(rows, "piece string, id int, score double, bytes string")


def _small(pieces: DataFrame) -> DataFrame:
    """The piece table, broadcast where its size (that of a model, not of the corpus) allows."""
    return F.broadcast(pieces) if pieces.count() <= BROADCAST_PIECES else pieces


def tokens(text: Column) -> Column:
    """Words of a text; none if null or empty.

    A word is a run of blanks with what follows up to the next blank or line feed, or a line feed
    with what follows. The text counts as having one more blank before it, and each word's first
    blank is left out here: a token that begins with a line feed stands for itself, any other for a
    blank and itself. Only texts with neighbouring blanks need the regular expression.
    """
    simple = F.split(F.replace(text, F.lit("\n"), F.lit(" \n")), " ", -1)
    runs = F.regexp_extract_all(F.concat(F.lit(" "), text), F.lit(" +[^ \n]*|\n[^ \n]*"), F.lit(0))
    runs = F.transform(runs, lambda w: F.when(w.startswith(" "), F.substring(w, F.lit(2), F.length(w))).otherwise(w))
    return F.when(F.length(text) > 0, F.when(F.contains(text, F.lit("  ")) | text.startswith(" "), runs).otherwise(simple)).otherwise(F.array().cast("array<string>"))


def as_written(token: Column) -> Column:
    """The word that a token stands for, as the piece table spells it."""
    return F.when(token.startswith("\n"), token).otherwise(F.concat(F.lit(BLANK), F.replace(token, F.lit(" "), F.lit(BLANK))))


def _keys(token: Column) -> list[Column]:
    return [F.xxhash64(token).alias("k1"), F.xxhash64(token, F.lit(1)).alias("k2")]


def encode_words(words: DataFrame, pieces: DataFrame) -> DataFrame:
    """``k1, k2, ids``: ids of each distinct word of ``words`` (``k1, k2, token``).

    Rows are first dealt by key, and exploding and broadcast joins keep them there, so edges are
    grouped without another exchange. A word's edges are at most its length times the longest
    piece's, and travel as windows of that length.
    """
    spark = words.sparkSession
    known = pieces.where("piece is not null").select("piece", "id", "score")
    longest, least = known.agg(F.max(F.length("piece")), F.min("score")).first()
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), words.count() // 20_000)
    dealt = words.select("k1", "k2", as_written(F.col("token")).alias("word")).repartition(parts, "k1", "k2")
    windows = dealt.select("k1", "k2", F.posexplode(F.transform(F.sequence(F.lit(1), F.length("word")), lambda s: F.substring(F.col("word"), s, F.lit(longest)))).alias("start", "window"))
    spans = windows.select("k1", "k2", "start", "window", F.explode(F.sequence(F.lit(1), F.length("window"))).alias("size"))
    spans = spans.select("k1", "k2", "start", "size", F.substring("window", F.lit(1), F.col("size")).alias("piece"))
    met = spans.join(_small(known), "piece", "left").where("id is not null or size = 1")
    hexed = F.hex(F.encode("piece", "UTF-8"))
    as_bytes = F.transform(F.sequence(F.lit(0), F.octet_length("piece") - 1), lambda i: F.conv(F.substring(hexed, 2 * i + 1, F.lit(2)), 16, 10).cast("int"))
    first_byte = pieces.where("piece is null").agg(F.min("id")).first()[0] or 0
    edge = F.struct((F.col("start") + F.col("size")).alias("end"), "start", F.coalesce("score", F.lit((least or 0.0) - PENALTY)).alias("score"), F.when(F.col("id").isNotNull(), F.array("id")).otherwise(F.transform(as_bytes, lambda b: b + F.lit(first_byte))).alias("ids"))
    grouped = met.groupBy("k1", "k2").agg(F.array_sort(F.collect_list(edge)).alias("edges"))  # one word's edges
    return grouped.select("k1", "k2", _best_path(F.col("edges")).alias("ids"))


def _best_path(edges: Column) -> Column:
    """Ids along the best path; edges are sorted by end, then start, so bests are settled in order.

    The forward fold keeps, for each position, the best score and the edge it came by; of equal
    scores the edge that begins first stays.
    """
    blank = F.expr("cast(array() as array<struct<start:int,ids:array<int>>>)")

    def step(state, x):
        score = F.get(state["best"], x["start"]) + x["score"]
        came = F.struct(x["start"].alias("start"), x["ids"].alias("ids"))
        size = F.size(state["best"])
        fresh = size == x["end"]
        better = fresh | (score > F.get(state["best"], x["end"]))
        keep = F.when(fresh, size).otherwise(size - 1)
        grown = F.struct(F.concat(F.slice(state["best"], F.lit(1), keep), F.array(score)).alias("best"), F.concat(F.slice(state["back"], F.lit(1), keep - 1), F.array(came)).alias("back"))
        return F.when(better, grown).otherwise(state)

    forward = F.aggregate(edges, F.struct(F.array(F.lit(0.0)).alias("best"), blank.alias("back")), step, lambda s: s["back"])

    def back_step(state, _):
        edge = F.get(state["back"], state["at"] - 1)
        moved = F.struct(edge["start"].alias("at"), F.concat(edge["ids"], state["ids"]).alias("ids"), state["back"].alias("back"))
        return F.when(state["at"] > 0, moved).otherwise(state)

    start = lambda back: F.struct(F.size(back).alias("at"), F.array().cast("array<int>").alias("ids"), back.alias("back"))
    return F.get(F.transform(F.array(forward), lambda back: F.aggregate(back, start(back), back_step, lambda s: s["ids"])), F.lit(0))


def decode_words(encoded: DataFrame, pieces: DataFrame) -> DataFrame:
    """``k1, k2, decoded``: the text of each row's ids, blanks as such, by a join to the piece table."""
    each = encoded.select("k1", "k2", F.posexplode("ids").alias("at", "id")).join(_small(pieces.select("id", "bytes")), "id")
    joined = each.groupBy("k1", "k2").agg(F.array_sort(F.collect_list(F.struct("at", "bytes"))).alias("x"))  # one word's pieces
    return joined.select("k1", "k2", F.decode(F.unhex(F.array_join(F.col("x.bytes"), "")), "UTF-8").alias("decoded"))


def dictionary(docs: DataFrame, pieces: DataFrame) -> DataFrame:
    """``k1, k2, token, uses, ids, exact``: every distinct word of all texts, written to the shared folder.

    ``exact`` says that decoding gave the word back (U+2581 in a text counts as a blank).
    """
    counted = docs.select(F.explode(tokens(F.col("text"))).alias("token")).groupBy("token").agg(F.count("*").alias("uses"))
    words = materialise(counted.select(*_keys(F.col("token")), "token", "uses"), "words")
    encoded = materialise(encode_words(words, pieces), "encoded")
    both = words.join(encoded, ["k1", "k2"]).join(decode_words(encoded, pieces), ["k1", "k2"])
    return materialise(both.select("k1", "k2", "token", "uses", "ids", (F.col("decoded") == F.replace(as_written(F.col("token")), F.lit(BLANK), F.lit(" "))).alias("exact")), "dictionary")


def _rows(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("doc_key"), "text")


def encode_documents(docs: DataFrame, words: DataFrame) -> DataFrame:
    """``doc_id, doc_key, ids``: the ids of every text, in order (rows that repeat both id and text are one)."""
    rows = _rows(docs)
    each = rows.select("doc_id", "doc_key", F.posexplode(tokens(F.col("text"))).alias("at", "token")).distinct()
    met = each.select("doc_id", "doc_key", "at", *_keys(F.col("token"))).join(words.select("k1", "k2", "ids"), ["k1", "k2"])
    held = met.groupBy("doc_id", "doc_key").agg(F.flatten(F.array_sort(F.collect_list(F.struct("at", "ids")))["ids"]).alias("ids")).alias("b")  # one text
    empty = F.array().cast("array<int>")
    joined = rows.select("doc_id", "doc_key").distinct().alias("a").join(held, F.col("a.doc_id").eqNullSafe(F.col("b.doc_id")) & (F.col("a.doc_key") == F.col("b.doc_key")), "left")
    return joined.select("a.doc_id", "a.doc_key", F.coalesce("b.ids", empty).alias("ids"))


# --- the lattice of a batch, in columns ----------------------------------------------------------

_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)
#: Words that one Python worker remembers the ids of; past that it starts anew (memory bound only).
CACHE_WORDS = 400_000
#: Positions whose edges are held at once.
BLOCK = 100_000
_RUNS = re.compile(" +[^ \n]*|\n[^ \n]*")


def split_tokens(text: str) -> list[str]:
    """What `tokens` gives, for one text."""
    if not text:
        return []
    if "  " in text or text[0] == " ":
        return [w[1:] if w[0] == " " else w for w in _RUNS.findall(" " + text)]
    return text.replace("\n", " \n").split(" ")


def spelled(token: str) -> str:
    return token if token[:1] == "\n" else BLANK + token.replace(" ", BLANK)


class Lattice:
    """A piece table ready for joins: for each length, the pieces' hashes in order."""

    def __init__(self, rows: list[tuple]):
        """rows: (piece or None, id, score, bytes in hexadecimal), as in `piece_table`."""
        known = [(p, i, s) for p, i, s, _ in rows if p is not None]
        self.bytes_of = {i: bytes.fromhex(x) for _, i, _, x in rows}
        self.byte_id = {bytes.fromhex(x)[0]: i for p, i, _, x in rows if p is None}
        self.longest = max(len(p) for p, _, _ in known)
        self.unknown = min(s for _, _, s in known) - PENALTY
        self.tables = []
        for size in range(1, self.longest + 1):
            own = [(p, i, s) for p, i, s in known if len(p) == size]
            h = np.array([self._sums(self._codes(p))[-1] for p, _, _ in own], _U)
            order = np.argsort(h)
            met = np.zeros(1 << 16, bool)
            met[(h >> _U(48)).astype(np.int64)] = True
            self.tables.append((met, h[order], np.array([i for _, i, _ in own], np.int32)[order], np.array([s for _, _, s in own])[order]))
        self.known: dict[str, bytes] = {}
        self.inexact: set[str] = set()

    @staticmethod
    def _codes(text: str) -> np.ndarray:
        return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)

    @staticmethod
    def _powers(n: int, base: int) -> np.ndarray:
        powers = np.full(n, base, _U)
        powers[:1] = 1
        return np.cumprod(powers)

    def _sums(self, codes: np.ndarray) -> np.ndarray:
        return np.concatenate([np.zeros(1, _U), np.cumsum(fmix(codes.astype(_U) + _U(1)) * self._powers(len(codes), _BASE))])

    def edges(self, codes: np.ndarray, left: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(score, id) of the piece of each size at each position; left: characters up to the word's end.

        Substrings are compared by 64 bit hashes of their characters. A character that is no piece
        has an edge of its own with the id -1.
        """
        n = len(codes)
        score, ids = np.full((n, self.longest), -np.inf), np.full((n, self.longest), -1, np.int32)
        sums, back = self._sums(codes), self._powers(n, _INVERSE)
        for size, (met, hashes, piece, value) in enumerate(self.tables, 1):
            if len(hashes):
                at = np.flatnonzero(left >= size)
                h = (sums[at + size] - sums[at]) * back[at]
                maybe = met[(h >> _U(48)).astype(np.int64)]
                at, h = at[maybe], h[maybe]
                k = np.minimum(np.searchsorted(hashes, h), len(hashes) - 1)
                true = hashes[k] == h
                score[at[true], size - 1], ids[at[true], size - 1] = value[k[true]], piece[k[true]]
        lone = np.isneginf(score[:, 0])
        score[lone, 0] = self.unknown
        return score, ids

    def segment(self, words: list[str]) -> list[list[int]]:
        """Ids of each word; -1 - code point for a character that is no piece.

        All words of a batch advance together, one character at a time. Of equal scores the edge
        that begins first stays.
        """
        out: list[list[int]] = []
        at = 0
        while at < len(words):
            upto, held = at, 0
            while upto < len(words) and (upto == at or held + len(words[upto]) <= BLOCK):
                held += len(words[upto])
                upto += 1
            out += self._long(words[at]) if held > BLOCK else self._batch(words[at:upto])
            at = upto
        return out

    def _batch(self, words: list[str]) -> list[list[int]]:
        sizes = np.array([len(w) for w in words])
        codes, ends = self._codes("".join(words)), np.cumsum(sizes)
        left = np.repeat(ends, sizes) - np.arange(len(codes))
        score, ids = self.edges(codes, left)
        order = np.argsort(-sizes, kind="stable")
        starts, sorted_sizes = (ends - sizes)[order], sizes[order]
        best = np.zeros((len(words), int(sizes.max(initial=0)) + 1))
        came = np.zeros(best.shape, np.int8 if self.longest < 128 else np.int32)
        for k in range(1, best.shape[1]):
            live = int(np.searchsorted(-sorted_sizes, -k, side="right"))  # words of at least k characters
            spans = np.arange(min(k, self.longest), 0, -1)
            total = best[:live, k - spans] + score[starts[:live, None] + k - spans, spans - 1]
            pick = total.argmax(axis=1)
            best[:live, k] = total[np.arange(live), pick]
            came[:live, k] = spans[pick]
        # all paths are walked back together; a word's steps come last piece first
        at, n_steps, taken = sizes[order].copy(), np.zeros(len(words), np.int64), []
        live = np.flatnonzero(at)
        while len(live):
            step = came[live, at[live]]
            begin = starts[live] + at[live] - step
            i = ids[begin, step - 1]
            taken.append((live, np.where(i >= 0, i, -1 - codes[begin].astype(np.int64))))
            n_steps[live] += 1
            at[live] -= step
            live = live[at[live] > 0]
        offsets = np.concatenate([[0], np.cumsum(n_steps)])
        flat = np.empty(int(offsets[-1]), np.int64)
        for k, (rows, i) in enumerate(taken):
            flat[offsets[rows + 1] - 1 - k] = i
        flat, bounds, paths = flat.tolist(), offsets.tolist(), [[]] * len(words)
        for row, word in enumerate(order.tolist()):
            paths[word] = flat[bounds[row] : bounds[row + 1]]
        return paths

    def _long(self, word: str) -> list[list[int]]:
        """One word of any length: edges block by block, one step back kept for each character."""
        codes, n, reach = self._codes(word), len(word), self.longest
        best, came, chosen = np.full(n + 1, -np.inf), np.zeros(n + 1, np.int32), np.zeros(n + 1, np.int32)
        best[0] = 0
        for a in range(0, n, BLOCK):
            b = min(n, a + BLOCK)
            score, ids = self.edges(codes[a : min(n, b + reach)], np.minimum(n - np.arange(a, min(n, b + reach)), min(n, b + reach) - np.arange(a, min(n, b + reach))))
            for s in range(a, b):  # in order of begin, so of equal scores the first begun stays
                m = min(reach, n - s)
                reached = best[s] + score[s - a, :m]
                better = np.flatnonzero(reached > best[s + 1 : s + 1 + m])
                best[s + 1 + better], came[s + 1 + better], chosen[s + 1 + better] = reached[better], better + 1, ids[s - a, better]
        path, k = [], n
        while k:
            i = int(chosen[k])
            path.append(i if i >= 0 else -1 - int(codes[k - 1]))
            k -= int(came[k])
        return [path[::-1]]

    def learn(self, tokens_: list[str]) -> None:
        for token, path in zip(tokens_, self.segment([spelled(t) for t in tokens_]), strict=True):
            if path and min(path) < 0:
                path = [j for i in path for j in ((i,) if i >= 0 else (self.byte_id[b] for b in chr(-1 - i).encode("utf-8", "surrogatepass")))]
            if self.decode(path) != spelled(token).replace(BLANK, " ").encode("utf-8", "surrogatepass"):
                self.inexact.add(token)
            self.known[token] = struct.pack(f"<{len(path)}I", *path)

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))

    def encode(self, texts: list[str]) -> list[tuple[int, bytes, bool]]:
        """(number of words, ids as little-endian 32 bit numbers, whether they decode to the text)."""
        if len(self.known) > CACHE_WORDS:
            self.known, self.inexact = {}, set()
        split = [split_tokens(t) for t in texts]
        self.learn(list(set().union(*split).difference(self.known)))
        exact = (lambda words: self.inexact.isdisjoint(words)) if self.inexact else (lambda words: True)
        return [(len(words), b"".join(map(self.known.__getitem__, words)), exact(words)) for words in split]


_LATTICES: dict[int, Lattice] = {}


def _encode(batches: Iterator[pa.RecordBatch], rows: list[tuple]) -> Iterator[pa.RecordBatch]:
    hold("pieces", _LATTICES.clear)
    key = hash(tuple(rows))
    if key not in _LATTICES:
        _LATTICES.clear()
        _LATTICES[key] = Lattice(rows)
    lattice = _LATTICES[key]
    for batch in batches:
        for at in range(0, batch.num_rows, 200):
            part = batch.slice(at, 200)
            found = lattice.encode([t or "" for t in part.column(1).to_pylist()])
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([n for n, _, _ in found], pa.int64()), pa.array([ids for _, ids, _ in found], pa.binary()), pa.array([ok for _, _, ok in found], pa.bool_())], names=["doc_id", "n_words", "ids", "round_trip"])


def encode_rows(docs: DataFrame, model: str) -> DataFrame:
    """``doc_id, n_words, ids, round_trip`` for every row of ``docs``; ids little-endian 32 bit numbers.

    ``round_trip``: the ids decode to the text (U+2581 in a text counts as a blank). A null or empty
    text has no words and no ids. Null and repeated ids pass through; other columns are not read.
    """
    rows = [tuple(r) for r in piece_table(docs.sparkSession, model).collect()]  # a model's pieces
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return map_arrow(texts, partial(_encode, rows=rows), "doc_id long, n_words long, ids binary, round_trip boolean")


def encoded_sizes(docs: DataFrame, model: str) -> DataFrame:
    """``doc_id, n_words, n_pieces, ids_crc32, round_trip``: `encode_rows` with a digest of the ids."""
    return encode_rows(docs, model).select("doc_id", "n_words", (F.length("ids") / 4).cast("long").alias("n_pieces"), F.crc32("ids").alias("ids_crc32"), "round_trip")


def op8_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankprobe import _tokenizer_assets

    return encoded_sizes(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("piece_bpe_32k.model"))
