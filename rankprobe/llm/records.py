"""Token ids as length-delimited binary records, with an offset index beside them.

File: an 8 byte header (``RPTOK`` + id width in bytes + two zero bytes), then records::

    u64 payload length | u32 masked crc32 of those 8 bytes | payload | u32 masked crc32 of the payload

A payload is: 1 byte (1 if the document id is null), i64 document id, then the ids. All
numbers are little-endian. The mask is the usual one of record files, a rotation plus a
constant, so that a checksum over data holding checksums stays meaningful; the sum below it
is zlib's crc32.

The index is a Parquet table ``(shard, path, doc_id, ordinal, offset, n_bytes, n_tokens)``,
so a shuffled read asks for any set of records by file and offset.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.llm.memo import hold
from rankprobe.session import fresh_path, map_arrow

MAGIC = b"RPTOK"
HEAD, TAIL, KEY = struct.Struct("<QI"), struct.Struct("<I"), struct.Struct("<Bq")
#: Words, and words of letters without a mark behind them, that one Python worker remembers the ids of; past that it
#: starts anew (memory bound only). Words start anew without the library, from the others.
CACHE_WORDS, CACHE_STEMS = 800_000, 800_000

INDEX_SCHEMA = "shard int, path string, doc_id long, ordinal long, offset long, n_bytes long, n_tokens long"


def masked(data: bytes) -> int:
    c = zlib.crc32(data)
    return (((c >> 15) | (c << 17)) + 0xA282EAD8) & 0xFFFFFFFF


def open_at(uri: str) -> tuple[pafs.FileSystem, str]:
    """File system and path of a uri; a plain path is local."""
    return pafs.FileSystem.from_uri(uri) if "://" in uri or uri.startswith("file:") else (pafs.LocalFileSystem(), uri)


class WordEncoder:
    """Ids of texts under a tokenizer that lower-cases, drops white space and ends words with a suffix.

    Its pre-tokens never hold a blank or a line feed, so a text's ids are those of its
    blank-separated words one after another; a word of letters is one pre-token, and a full stop or
    comma behind it another. Each distinct word is handed to the library once for as long as the
    worker remembers it, many words of letters in one call (only the last id of each carries the
    suffix, which tells them apart).
    """

    def __init__(self, path: str, width: int):
        from tokenizers import Tokenizer

        self.tokenizer, self.dtype, self.known, self.stems = Tokenizer.from_file(path), f"<u{width}", {}, {}
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for piece, i in vocabulary.items() if piece.endswith("</w>")]] = True
        self.marks = {mark: self._ids(mark) for mark in ".,"}

    def _ids(self, word: str) -> bytes:
        return np.array(self.tokenizer.encode(word, add_special_tokens=False).ids, self.dtype).tobytes()

    def _learn_stems(self, stems: list[str]) -> None:
        for at in range(0, len(stems), 500):
            part = stems[at : at + 500]
            ids = np.array(self.tokenizer.encode(" ".join(part), add_special_tokens=False).ids, self.dtype)
            cuts = np.flatnonzero(self.ends[ids]) + 1
            if len(cuts) == len(part):
                data, width, start = ids.tobytes(), ids.itemsize, 0
                for stem, cut in zip(part, cuts.tolist(), strict=True):
                    self.stems[stem] = data[start * width : cut * width]
                    start = cut
            else:  # some word is not one pre-token after all
                self.stems.update((x, self._ids(x)) for x in part)

    def _learn(self, words: list[bytes]) -> None:
        texts, marks, known = b"\n".join(words).decode().split("\n") if words else [], self.marks, self.known
        stems = [t[:-1] if t[-1:] in marks else t for t in texts]
        self._learn_stems([s for s in set(stems).difference(self.stems) if s.isalpha()])
        found, other = self.stems.get, []
        for word, text, stem in zip(words, texts, stems, strict=True):
            ids = found(stem)
            if ids is None:
                other.append((word, text))
            else:
                known[word] = ids if stem is text else ids + marks[text[-1]]
        for (word, _), e in zip(other, self.tokenizer.encode_batch_fast([t for _, t in other], add_special_tokens=False), strict=True):
            known[word] = np.array(e.ids, self.dtype).tobytes()

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """Ids of UTF-8 texts, as bytes; only A-Z are lower-cased here, the library does the rest."""
        if len(self.known) > CACHE_WORDS:
            self.known = {}
        if len(self.stems) > CACHE_STEMS:
            self.stems = {}
        split = [t.lower().replace(b"\n", b" ").split(b" ") for t in texts]
        self._learn(list(set().union(*split).difference(self.known)))
        return [b"".join(map(self.known.__getitem__, words)) for words in split]


_ENCODERS: dict[tuple[str, int], WordEncoder] = {}


def encoder(path: str, width: int) -> WordEncoder:
    if (path, width) not in _ENCODERS:
        _ENCODERS[path, width] = WordEncoder(path, width)
    return _ENCODERS[path, width]


def id_width(tokenizer_path: str) -> int:
    from tokenizers import Tokenizer

    return 2 if Tokenizer.from_file(tokenizer_path).get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4


def _write_shard(batches: Iterator[pa.RecordBatch], out_uri: str, tokenizer_path: str, end_id: int, width: int) -> Iterator[pa.RecordBatch]:
    hold("records", _ENCODERS.clear)
    end = np.array([end_id], f"<u{width}").tobytes()
    at, out, words = TaskContext.get(), None, encoder(tokenizer_path, width)
    shard, offset, ordinal = at.partitionId(), 8, 0
    path = f"{out_uri}/shard-{shard:07d}-{at.taskAttemptId()}.rec"
    try:
        for batch in (b.slice(k, 200) for b in batches for k in range(0, b.num_rows, 200)):
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            if out is None:
                fs, name = open_at(path)
                fs.create_dir(name.rsplit("/", 1)[0], recursive=True)
                out = fs.open_output_stream(name)
                out.write(MAGIC + bytes([width, 0, 0]))
            rows = []
            for doc_id, data in zip(ids, words.encode(texts), strict=True):
                payload = KEY.pack(doc_id is None, doc_id or 0) + data + end
                size = struct.pack("<Q", len(payload))
                out.write(size + TAIL.pack(masked(size)) + payload + TAIL.pack(masked(payload)))
                rows.append((shard, path, doc_id, ordinal, offset, len(payload), len(data) // width + 1))
                offset, ordinal = offset + len(payload) + 16, ordinal + 1
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.string(), *[pa.int64()] * 5), strict=True)], names=["shard", "path", "doc_id", "ordinal", "offset", "n_bytes", "n_tokens"])
    finally:
        if out is not None:
            out.close()


def write_records(docs: DataFrame, out_uri: str, tokenizer_path: str, end_id: int, shards: int | None = None) -> DataFrame:
    """Encode every text, append ``end_id``, and write shards in ascending ``doc_id``.

    Documents are dealt by ranges of ``doc_id``, so shard after shard is in order; null ids come
    first, rows that repeat an id are ordered by text. A null text counts as empty (only the end
    id is written). An empty table gives an empty index. Each task streams its shard to a file
    named after its attempt; the index only names files of attempts that ended well, so lost or
    repeated tasks leave no wrong record behind. Columns other than doc_id and text are not read.

    Returns the offset index, read from the Parquet table it was written to.
    """
    spark, width = docs.sparkSession, id_width(tokenizer_path)
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("text"))
    dealt = dealt.repartitionByRange(shards, "doc_id").sortWithinPartitions("doc_id", "text")
    map_arrow(dealt, partial(_write_shard, out_uri=out_uri, tokenizer_path=tokenizer_path, end_id=end_id, width=width), INDEX_SCHEMA).write.parquet(f"{out_uri}/index")
    return spark.read.schema(INDEX_SCHEMA).parquet(f"{out_uri}/index")


def parse_records(stream, size: int) -> Iterator[tuple[int | None, np.ndarray]]:
    """Document id and ids of each record of an open file; raises where a checksum is wrong."""
    head = stream.read(8)
    if head[:5] != MAGIC:
        raise ValueError("not a record file")
    at = 8
    while at < size:
        doc_id, ids, used = read_record(stream, head[5])
        at += used
        yield doc_id, ids


def read_record(stream, width: int) -> tuple[int | None, np.ndarray, int]:
    """Document id, ids and the bytes that the record takes."""
    head = stream.read(HEAD.size)
    length, check = HEAD.unpack(head)
    if masked(head[:8]) != check:
        raise ValueError("a record's length is damaged")
    payload = stream.read(length)
    if len(payload) != length or TAIL.unpack(stream.read(4))[0] != masked(payload):
        raise ValueError("a record is damaged")
    null, doc_id = KEY.unpack_from(payload)
    return None if null else doc_id, np.frombuffer(payload, f"<u{width}", offset=KEY.size), length + HEAD.size + TAIL.size


def _read_shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for shard, path in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            fs, name = open_at(path)
            size, rows, start = fs.get_file_info(name).size, [], 0
            with fs.open_input_stream(name, buffer_size=1 << 22) as stream:
                for n, (doc_id, ids) in enumerate(parse_records(stream, size)):
                    rows.append((shard, doc_id, n, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes())))
                    start += len(ids)
                    if len(rows) == 5000:
                        yield _rows(rows)
                        rows = []
            if rows:
                yield _rows(rows)


def read_shards(index: DataFrame) -> DataFrame:
    """Read every shard from its first byte to its last: one row for each record.

    Returns ``shard, doc_id, ordinal, start_in_shard, n_tokens, ids_crc32`` (the checksum is that of
    the ids as unsigned 32 bit numbers).
    """

    files = index.select("shard", "path").distinct()
    files = files.repartition(int(index.sparkSession.conf.get("spark.sql.shuffle.partitions")), "shard")
    return map_arrow(files, _read_shards, "shard int, doc_id long, ordinal long, start_in_shard long, n_tokens long, ids_crc32 long")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), *[pa.int64()] * 5), strict=True)], names=["shard", "doc_id", "ordinal", "start_in_shard", "n_tokens", "ids_crc32"])


def _read_at(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        out, paths = [], batch.column(0).to_pylist()
        files = {}
        for path, offset in zip(paths, batch.column(1).to_pylist(), strict=True):
            if path not in files:
                fs, name = open_at(path)
                files[path] = fs.open_input_file(name)
                files[path].seek(5)
                files[path] = files[path], files[path].read(1)[0]
            stream, width = files[path]
            stream.seek(offset)
            out.append((path, offset, *read_record(stream, width)[:2]))
        for stream, _ in files.values():
            stream.close()
        if out:
            a, b, c, d = zip(*out)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.string()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array([x.tolist() for x in d], pa.list_(pa.int64()))], names=["path", "offset", "doc_id", "ids"])


def read_at(wanted: DataFrame) -> DataFrame:
    """Shuffled read: the records of any rows of the index, in the order they come in.

    ``wanted`` needs ``path`` and ``offset``; returns ``path, offset, doc_id, ids array<long>``.
    """

    return map_arrow(wanted.select("path", "offset"), _read_at, "path string, offset long, doc_id long, ids array<long>")


def token_layout(index: DataFrame) -> DataFrame:
    """Where each document's ids begin in the sequence of all ids, from the files themselves.

    Sums are made inside each shard while it is read; only one total for each shard (as many rows
    as there are files) is summed over shards.
    """
    read = read_shards(index)
    totals = index.groupBy("shard").agg(F.sum("n_tokens").alias("n"))
    order = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("shard", F.coalesce(F.sum("n").over(order), F.lit(0)).alias("base"))
    return read.join(bases, "shard").select("doc_id", (F.col("base") + F.col("start_in_shard")).alias("start"), "n_tokens", "ids_crc32")


def op9_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from rankprobe import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return token_layout(write_records(docs, fresh_path(spark, "records"), _tokenizer_assets.path("word_bpe_49k.json"), end_id=2))
