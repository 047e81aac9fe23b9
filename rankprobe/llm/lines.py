"""Line deduplication: a deletion-neighbourhood join for lines within one edit of another.

Equal lines form a class, ordered by its earliest occurrence. Two lines are within one edit if
and only if one is a deletion variant of the other, or both give the same variant by deleting the
same place. So the variants of a line, hashed, are keys, and an equi-join finds all neighbours; a
group of members that meet by the same place is settled by its earliest, without pairs.

A line of n characters has n variants, so a filter that loses no pair comes first: of two lines
within one edit, the first or the last half of the shorter one's length is the same in both. Only
lines that share a half with a line of a fitting length emit their variants. Found pairs are
verified by their edit distance, and a line goes if an earlier line is within the bound.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.llm.names import unused
from rankprobe.session import map_arrow, materialise, scratch

#: Every line that is not blank takes part; lines from FUZZY on are also matched within one edit.
LEAST, FUZZY = 1, 10
_U = np.uint64
_BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(_BASE, -1, 1 << 64)


def half_keys(line: str) -> list[int]:
    """Hashes of the halves that a line shares with lines of its own length, one more or one less."""
    n, x = len(line), xxhash.xxh64_intdigest
    h, g = n // 2, (n - 1) // 2
    return [x(line[:h], 2 * n), x(line[n - h :], 2 * n + 1), x(line[:g], 2 * n - 2), x(line[n - g :], 2 * n - 1)]


def _lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, doc_key, text) to a row for each line that takes part."""
    for batch in batches:
        for at in range(0, batch.num_rows, 500):
            part = batch.slice(at, 500)
            owner, number, digests, keys = [], [], [], []
            for n, text in enumerate(part.column(2).to_pylist()):
                for k, line in enumerate(text.split("\n") if text else ()):
                    if len(line) >= LEAST and not line.isspace():
                        owner.append(n)
                        number.append(k)
                        digests.append(xxhash.xxh3_128_digest(line))
                        keys.append(half_keys(line) if len(line) >= FUZZY else ())
            both = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
            sizes = np.fromiter(map(len, keys), np.int64, len(keys))
            flat = np.fromiter((k for x in keys for k in x), _U, int(sizes.sum())).view(np.int64)
            offsets = pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32))
            picked = pa.array(owner, pa.int64())
            yield pa.RecordBatch.from_arrays([part.column(0).take(picked), part.column(1).take(picked), pa.array(number, pa.int32()), pa.array(both[:, 0]), pa.array(both[:, 1]), pa.ListArray.from_arrays(offsets, pa.array(flat))], names=["doc_id", "doc_key", "line", "h1", "h2", "keys"])


def _texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(h1, h2, text, line) to (h1, h2, the text's line)."""
    for batch in batches:
        found = [t.split("\n")[k] for t, k in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.string())], names=["h1", "h2", "content"])


def variant_hashes(line: str) -> tuple[int, np.ndarray]:
    """Hash of a line and those of the lines it becomes by deleting each of its characters."""
    codes = np.frombuffer(line.encode("utf-32-le", "surrogatepass"), np.uint32).astype(_U) * _U(0xD6E8FEB86659FD93) + _U(1)
    powers = np.full(len(codes), _BASE, _U)
    powers[:1] = 1
    sums = np.concatenate([np.zeros(1, _U), np.cumsum(codes * np.cumprod(powers))])
    return int(sums[-1].view(np.int64)), (sums[:-1] + (sums[-1] - sums[1:]) * _U(_INVERSE)).view(np.int64)


def _variants(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(h1, h2, first, content) to (key, place, h1, h2, first), place -1 for the line itself."""
    for batch in batches:
        held: list[tuple[int, np.ndarray]] = []
        count = 0
        for n, content in enumerate(batch.column(3).to_pylist()):
            whole, less = variant_hashes(content)
            held.append((n, np.concatenate([np.array([whole], np.int64), less])))
            count += len(less)
            if count > 200_000 or n + 1 == batch.num_rows:
                picked = pa.array(np.repeat([k for k, _ in held], [len(x) for _, x in held]))
                places = np.concatenate([np.arange(-1, len(x) - 1, dtype=np.int32) for _, x in held])
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([x for _, x in held])), pa.array(places), *(batch.column(c).take(picked) for c in range(3))], names=["key", "place", "h1", "h2", "first"])
                held, count = [], 0


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("doc_key"), "text")


def _same_row(a: str, b: str) -> F.Column:
    return F.col(f"{a}.doc_id").eqNullSafe(F.col(f"{b}.doc_id")) & (F.col(f"{a}.doc_key") == F.col(f"{b}.doc_key"))


def removed_lines(docs: DataFrame) -> DataFrame:
    """``doc_id, doc_key, removed array<int>``: numbers of the lines to remove, of documents that have any.

    Lines are what line feeds part, numbered from 0. The earliest line is that of the least
    (doc_id, doc_key, number), null ids first, doc_key being a hash of the text. Rows that repeat
    both id and text are one document here: each copy is treated alike. Blank lines always stay;
    lines shorter than FUZZY code points are only matched exactly.
    """
    with scratch(docs.sparkSession) as keep:
        rows = _keyed(docs)
        order = F.struct("doc_id", "doc_key", "line")
        seen = materialise(map_arrow(rows, _lines, "doc_id long, doc_key long, line int, h1 long, h2 long, keys array<long>"), "lines")
        classes = materialise(seen.groupBy("h1", "h2").agg(F.min(order).alias("first"), F.first("keys").alias("keys")), "classes")

        # lines that may have a neighbour: some half meets that of another class
        halves = classes.select("h1", "h2", F.explode("keys").alias("key"))
        met = halves.groupBy("key").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi")).where("lo <> hi").select("key")
        chosen = classes.select("h1", "h2", "first").join(halves.join(met, "key", "left_semi").select("h1", "h2").distinct(), ["h1", "h2"], "left_semi")
        chosen = materialise(chosen, "chosen")
        wanted = chosen.select("h1", "h2", F.col("first.doc_id").alias("doc_id"), F.col("first.doc_key").alias("doc_key"), F.col("first.line").alias("line"))
        held = rows.alias("a").join(wanted.alias("b").hint("shuffle_hash"), _same_row("a", "b")).select("h1", "h2", "text", "line")
        contents = materialise(map_arrow(held, _texts, "h1 long, h2 long, content string").dropDuplicates(["h1", "h2"]).join(chosen, ["h1", "h2"]), "contents")

        pieces = contents.select("h1", "h2", F.struct(F.col("first.doc_id").alias("doc_id"), F.col("first.doc_key").alias("doc_key"), F.col("first.line").alias("line")).alias("first"), "content")
        variants = map_arrow(pieces, _variants, "key long, place int, h1 long, h2 long, first struct<doc_id:long,doc_key:long,line:int>")
        who = F.struct("first", "h1", "h2")
        by_key, by_place = Window.partitionBy("key"), Window.partitionBy("key", "place")
        grouped = variants.select("key", "place", who.alias("who")).withColumn("whole", F.max(F.when(F.col("place") == -1, F.col("who"))).over(by_key)).withColumn("lead", F.min("who").over(by_place))
        edits = grouped.where("place >= 0").select("who", F.explode(F.array("whole", "lead")).alias("other")).where("other is not null and other <> who")
        pairs = edits.select(F.greatest("who", "other").alias("late"), F.least("who", "other").alias("early")).distinct()
        texts = contents.select("h1", "h2", "content")
        one = pairs.select(F.col("late.h1").alias("h1"), F.col("late.h2").alias("h2"), F.col("early.h1").alias("e1"), F.col("early.h2").alias("e2")).join(texts, ["h1", "h2"])
        two = one.join(texts.select(F.col("h1").alias("e1"), F.col("h2").alias("e2"), F.col("content").alias("earlier")), ["e1", "e2"])
        gone = materialise(two.where(F.levenshtein("content", "earlier", 1) >= 0).select("h1", "h2").distinct(), "gone")

        decided = classes.select("h1", "h2", "first").join(gone.withColumn("gone", F.lit(True)), ["h1", "h2"], "left")
        lost = seen.select("h1", "h2", order.alias("at")).join(decided, ["h1", "h2"]).where(F.coalesce("gone", F.lit(False)) | (F.col("at") != F.col("first")))
        removed = lost.select("at.*").groupBy("doc_id", "doc_key").agg(F.array_sort(F.collect_set("line")).alias("removed"))  # one document's lines
        return keep(materialise(removed, "removed"))


def _without(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column(column).to_pylist()
        for n, gone in enumerate(batch.column(batch.num_columns - 1).to_pylist()):
            if gone:
                drop = set(gone)
                texts[n] = "\n".join(x for k, x in enumerate(texts[n].split("\n")) if k not in drop)
        names = batch.schema.names[:-1]
        columns = [pa.array(texts, pa.string()) if k == column else batch.column(k) for k in range(len(names))]
        yield pa.RecordBatch.from_arrays(columns, names=names)


def without_repeated_lines(docs: DataFrame) -> DataFrame:
    """``docs``, all rows and columns, their texts without the removed lines; null texts stay null."""
    gone = removed_lines(docs).alias("b")
    own = [F.col(f"a.`{c}`") for c in docs.columns]
    keyed = docs.alias("a").join(gone.hint("shuffle_hash"), F.col("a.doc_id").cast("long").eqNullSafe(F.col("b.doc_id")) & (F.xxhash64("a.text") == F.col("b.doc_key")), "left")
    return map_arrow(keyed.select(*own, F.col("b.removed").alias(unused("removed", docs.columns))), lambda batches, at=docs.columns.index("text"): _without(batches, at), docs.schema)


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with its number of lines, how many go, and which (numbers from 0, comma-joined).

    A null text has no lines, an empty one a single blank line, which stays. Rows that repeat a doc_id
    with the same text are one document.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    gone = removed_lines(docs).alias("b")
    sizes = _keyed(docs).select("doc_id", "doc_key", F.when(F.col("text").isNull(), 0).otherwise(F.length("text") - F.length(F.translate("text", "\n", "")) + 1).cast("long").alias("n_lines")).alias("a")
    joined = sizes.join(gone, _same_row("a", "b"), "left").select("a.doc_id", "a.n_lines", "b.removed")
    return joined.select("doc_id", "n_lines", F.coalesce(F.size("removed"), F.lit(0)).cast("long").alias("n_removed"), F.array_join(F.coalesce("removed", F.array().cast("array<int>")).cast("array<string>"), ",").alias("removed"))
