"""Near-duplicate documents: fast similarity sketches, banding, and exact confirmation.

Texts with equal shingle sets form a class with a number of its own. Each class is sketched once
and cut into bands; classes that share a band key meet in that bucket. A bucket never emits all its
pairs: its members are compared with one leader, and the confirmed links are merged into
components. A pair of classes in one component needs no link of its own, so no component changes
by leaving it out.

What stays open are buckets that still span several components. Their members are met anew by the
rarest shingles of their sets: of two sets that similar, some shingle lies within both's first
(1 - 0.75) parts when shingles are ordered by how many open members hold them, so passages that
thousands of texts share bring nobody together. Members of such a bucket are compared with
leaders, then with one another: in small buckets as pairs, in large ones as blocks of members
whose common shingles are counted inside one task, which returns links only.

32 bands of 3 coordinates miss a pair at exactly the bound of 0.75 with a probability of about
2e-8; everything after the bands is exact, and every link is confirmed on the full sets. A bucket
that very many members share is dealt to several tasks wherever its members meet an aggregate
(`session.beside`).
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.components import connected_components
from rankprobe.llm.names import unused
from rankprobe.llm.shingles import set_batches, sketch_batches
from rankprobe.session import beside, discard, map_arrow, materialise, scratch, ship_code

BANDS, ROWS = 32, 3
#: A link needs 100 * intersection >= PERCENT * union.
PERCENT = 75
#: Rounds with one leader for a bucket of open members before they are compared with one another.
LEADER_ROUNDS = 2
#: Buckets of more members are compared in blocks of about this many.
SMALL, BLOCK = 64, 256
#: Shingles that a block may hold about, so that a task's memory does not grow with the texts.
BLOCK_SHINGLES = 500_000


def _texts(docs: DataFrame) -> DataFrame:
    """``doc_id, text_hash, text`` of every row; the hash tells apart texts that share a doc_id."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("text_hash"), F.col("text").cast("binary").alias("text"))


def sketches(docs: DataFrame, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """``doc_id, text_hash, n_shingles, digest, keys`` of every row, written to the shared folder."""
    return materialise(map_arrow(_texts(docs), partial(sketch_batches, bands=bands, rows=rows), "doc_id long, text_hash long, n_shingles long, digest binary, keys array<long>"), "sketches")


def confirm(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Of the pairs (a, b), those whose full sets are similar enough; with the intersection's size."""
    one = pairs.join(sets.select(F.col("id").alias("a"), F.col("shingles").alias("x")), "a")
    two = one.join(sets.select(F.col("id").alias("b"), F.col("shingles").alias("y")), "b")
    both = two.select("a", "b", F.size(F.array_intersect("x", "y")).alias("common"), (F.size("x") + F.size("y")).alias("total"))
    return both.where((100 + percent) * F.col("common") >= percent * F.col("total")).select("a", "b", "common")


def _leader_pairs(members: DataFrame, turn: int, percent: int) -> DataFrame:
    """Each member of a bucket with the bucket's leader, where components and sizes leave a link open."""
    order = {0: F.col("id"), 1: -F.col("id")}.get(turn, F.xxhash64("id", F.lit(turn)))
    met = beside(members, "key", "id", {"lead": F.min(F.struct(order.alias("o"), "id", "label", "n"))}, {"lead": F.min("lead")})
    sizes = 100 * F.least("n", "lead.n") >= percent * F.greatest("n", "lead.n")
    return met.where("label <> lead.label").where(sizes).select(F.least("id", "lead.id").alias("a"), F.greatest("id", "lead.id").alias("b")).distinct()


def _relabel(members: DataFrame, labels: DataFrame) -> DataFrame:
    """Members with their present label, of buckets that still span several components."""
    now = members.drop("label").join(labels.select("id", F.col("component").alias("label")), "id", "left").withColumn("label", F.coalesce("label", "id"))
    spans = beside(now, "key", "id", {"lo": F.min("label"), "hi": F.max("label")}, {"lo": F.min("lo"), "hi": F.max("hi")}, "lo <> hi")
    found = materialise(spans.drop("lo", "hi"), "members")
    discard(members)
    return found


def _rare_buckets(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """``key, id, n, label, at``: open members by each shingle of their rarest part that others hold too."""
    ids = members.select("id", "label").distinct()
    held = sets.join(ids, "id", "left_semi").select("id", F.explode("shingles").alias("key"))
    held = beside(held, "key", "id", {"holders": F.count("*")}, {"holders": F.sum("holders")})
    ordered = held.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("holders", "key"))).alias("all"))  # one text's set
    n = F.size("all")
    first = F.slice("all", 1, n - F.ceil(n * percent / 100).cast("int") + 1)
    rare = ordered.select("id", n.alias("n"), F.posexplode(first).alias("at", "x")).where("x.holders > 1")
    return materialise(rare.select("id", "n", "at", F.col("x.key").alias("key")).join(ids, "id"), "rare")


def _small_pairs(members: DataFrame, percent: int) -> DataFrame:
    """Pairs of a small bucket's members in different components that sizes and places leave open."""
    x, y = members.alias("x"), members.alias("y")
    most = F.least("x.at", "y.at") + F.least(F.col("x.n") - F.col("x.at"), F.col("y.n") - F.col("y.at"))
    fits = (100 + percent) * most >= percent * (F.col("x.n") + F.col("y.n"))
    met = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.id") < F.col("y.id")) & (F.col("x.label") != F.col("y.label")) & fits)
    return met.select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()


def _block_links(rows: pa.Table, percent: int) -> pa.Table:
    """Links between the two blocks of members in ``rows`` (within it, where both are the same)."""
    ids, labels, block = (rows[c].to_numpy() for c in ("id", "label", "block"))
    tokens = rows["shingles"].combine_chunks()
    sizes = np.diff(tokens.offsets.to_numpy())
    owner = np.repeat(np.arange(len(ids)), sizes)
    values = tokens.flatten().to_numpy()
    order = np.argsort(values, kind="stable")
    values, owner = values[order], owner[order]
    common = np.zeros((len(ids), len(ids)), np.int32)
    starts = np.flatnonzero(np.r_[True, values[1:] != values[:-1]])
    for a, b in zip(starts, np.r_[starts[1:], len(values)], strict=True):
        if b - a > 1:
            common[np.ix_(owner[a:b], owner[a:b])] += 1
    total = sizes[:, None] + sizes[None, :]
    linked = ((100 + percent) * common.astype(np.int64) >= percent * total) & (ids[:, None] < ids[None, :]) & (labels[:, None] != labels[None, :])
    if len(set(block.tolist())) > 1:
        linked &= block[:, None] != block[None, :]
    x, y = np.nonzero(linked)
    return pa.table([pa.array(ids[x]), pa.array(ids[y])], names=["a", "b"])


def _large_links(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links among members of large buckets: buckets that overlap are one cluster, cut into blocks.

    A block holds about BLOCK members, or fewer where their sets are large.
    """
    edges = beside(members, "key", "id", {"lead": F.min("id")}, {"lead": F.min("lead")}).select(F.col("id").alias("a"), F.col("lead").alias("b"))
    cluster = connected_components(edges).withColumnRenamed("component", "cluster")
    who = cluster.join(members.select("id", "label", "n").distinct(), "id")
    cuts = F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("n") / BLOCK_SHINGLES)).cast("int")
    rows = who.join(who.groupBy("cluster").agg(cuts.alias("blocks")), "cluster").join(sets, "id")
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = rows.select("cluster", F.least("block", "other").alias("p"), F.greatest("block", "other").alias("q"), "id", "label", "block", "shingles")
    ship_code(members.sparkSession)
    return rows.groupBy("cluster", "p", "q").applyInArrow(lambda block: _block_links(block, percent), "a long, b long")


def _classes(made: DataFrame) -> DataFrame:
    """``id, digest, n, keys, rep, rows``: texts with equal sets under a number of their own.

    ``rep`` is the (null, doc_id, text_hash) of the row whose text stands for the class: the least
    doc_id, null last.
    """
    place = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "text_hash")
    grouped = made.groupBy("digest").agg(F.first("n_shingles").alias("n"), F.first("keys").alias("keys"), F.min(place).alias("rep"))  # equal in a group
    return materialise(grouped.withColumn("id", F.monotonically_increasing_id()), "classes")


def _same_row(a: str, b: str):
    """Rows of the two tables with one doc_id (or none) and one text."""
    return F.col(f"{a}.doc_id").eqNullSafe(F.col(f"{b}.doc_id")) & (F.col(f"{a}.text_hash") == F.col(f"{b}.text_hash"))


def _class_sets(docs: DataFrame, classes: DataFrame, wanted: DataFrame, repeats: bool) -> DataFrame:
    """``id, shingles`` of the wanted classes, from one text each."""
    reps = classes.join(wanted, "id", "left_semi").select("id", F.col("rep.doc_id").alias("doc_id"), F.col("rep.text_hash").alias("text_hash"))
    texts = _texts(docs).alias("t").join(reps.hint("shuffle_hash").alias("r"), _same_row("t", "r")).select("id", "text")
    texts = texts.dropDuplicates(["id"]) if repeats else texts
    return materialise(map_arrow(texts, set_batches, "id long, shingles array<long>"), "sets")


def text_links(docs: DataFrame, made: DataFrame, classes: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``a, b``: confirmed links between classes, enough of them to span every component."""
    banded = classes.select("id", "n", F.explode("keys").alias("key"))
    shared = beside(banded, "key", "id", {"size": F.count("*")}, {"size": F.sum("size")}, "size > 1")
    members = materialise(shared.drop("size").withColumn("label", F.col("id")), "members")
    repeats = not made.groupBy("doc_id", "text_hash").agg(F.count("*").alias("rows")).where("rows > 1").isEmpty()
    sets = _class_sets(docs, classes, members.select("id").distinct(), repeats)

    links = materialise(confirm(_leader_pairs(members, 0, percent), sets, percent).select("a", "b").distinct(), "links")
    labels = materialise(connected_components(links), "labels")
    members = _relabel(members, labels)
    if not members.isEmpty():
        rare = _rare_buckets(members, sets, percent)
        discard(members)
        members = _relabel(rare, labels)
        for turn in range(LEADER_ROUNDS):
            links = links.union(materialise(confirm(_leader_pairs(members, turn, percent), sets, percent).select("a", "b"), "links"))
            labels = materialise(connected_components(links), "labels")
            members = _relabel(members, labels)
        sized = beside(members, "key", "id", {"size": F.count("*")}, {"size": F.sum("size")})
        small, large = sized.where(f"size <= {SMALL}").drop("size"), sized.where(f"size > {SMALL}").drop("size")
        found = confirm(_small_pairs(small, percent), sets, percent).select("a", "b")
        if not large.isEmpty():
            found = found.union(_large_links(large, sets, percent))
        links = links.union(materialise(found, "links"))
    discard(members)
    discard(sets)
    return links


def _shared_ids(filled: DataFrame, classes: DataFrame) -> DataFrame:
    """``a, b``: links between the classes of one doc_id, which makes all its texts one node."""
    several = filled.groupBy("doc_id").agg(F.min("digest").alias("lo"), F.max("digest").alias("hi")).where("lo <> hi").select("doc_id")
    own = filled.select("doc_id", "digest").join(several, "doc_id", "left_semi").distinct().join(classes.select("id", "digest"), "digest")
    return beside(own, "doc_id", "id", {"least": F.min("id")}, {"least": F.min("least")}).select(F.col("id").alias("a"), F.col("least").alias("b")).where("a <> b")


def _grouped(classes: DataFrame, links: DataFrame) -> DataFrame:
    """``digest, component, first``: each class with its component's number and least representative."""
    labels = classes.select("id", "digest", "rep").join(connected_components(links), "id", "left").withColumn("component", F.coalesce("component", "id"))
    return beside(labels, "component", "id", {"first": F.min("rep")}, {"first": F.min("first")}).select("digest", "component", "first")


def near_duplicates(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, percent: int = PERCENT) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every row of ``docs``.

    Texts that are null, empty or without words have an empty set and are linked with nothing.
    Rows that repeat a doc_id are one node: a doc_id with several texts links what each of them
    links. A null doc_id is linked with nothing (component_id null, kept). Of a component the rows
    with the least doc_id are kept. Columns other than doc_id and text are not read. An empty table
    gives no rows.
    """
    made = sketches(docs, bands, rows)
    filled = made.where("n_shingles > 0 and doc_id is not null")
    classes = _classes(filled)
    links = materialise(text_links(docs, filled, classes, percent).union(_shared_ids(filled, classes)), "links")
    found = made.select("doc_id", "n_shingles", "digest").join(_grouped(classes, links).select("digest", F.col("first.doc_id").alias("first")), "digest", "left")
    component = F.when(F.col("doc_id").isNotNull() & (F.col("n_shingles") > 0), F.col("first")).otherwise(F.col("doc_id"))
    return found.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def without_near_duplicates(docs: DataFrame) -> DataFrame:
    """Of each group of near-duplicate texts one row, with all columns.

    Here the nodes are texts, whatever doc_id they bear, so no text is lost but near another that
    stays. The row with the least doc_id stays (one without a doc_id only where none has one; of a
    doc_id's texts in one group the one with the least hash; of rows equal in both any one). Texts
    that are null, empty or without words are no duplicates and all stay. An empty table stays empty.
    """
    with scratch(docs.sparkSession) as keep:
        made = sketches(docs)
        filled = made.where("n_shingles > 0")
        classes = _classes(filled)
        groups = _grouped(classes, text_links(docs, filled, classes))
        rows = filled.groupBy("digest", "doc_id", "text_hash").agg(F.count("*").alias("rows")).join(groups, "digest")
        stays = F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("text_hash") == F.col("first.text_hash"))
        rows = keep(materialise(rows.select("doc_id", "text_hash", "rows", stays.alias("stays")), "rows"))

    key, mark = unused("key", docs.columns), unused("mark", docs.columns)
    own = docs.withColumn(key, F.col("doc_id").cast("long")).withColumn(mark, F.xxhash64("text"))
    same = lambda t: F.col(f"o.{key}").eqNullSafe(F.col(f"{t}.doc_id")) & (F.col(f"o.{mark}") == F.col(f"{t}.text_hash"))
    gone = rows.where("not stays").select("doc_id", "text_hash").hint("shuffle_hash")
    kept = own.alias("o").join(gone.alias("g"), same("g"), "left_anti")
    again = rows.where("stays and rows > 1").select("doc_id", "text_hash")
    if not again.isEmpty():
        one = kept.alias("o").join(again.alias("g"), same("g"), "left_semi").dropDuplicates([key, mark])
        kept = kept.alias("o").join(again.alias("g"), same("g"), "left_anti").unionByName(one)
    return kept.select(*(F.col(f"`{c}`") for c in docs.columns))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))
