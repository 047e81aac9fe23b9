"""Workloads on the given tables: lists and queries that stand in for the experiments' own."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from rankprobe.lists import UNIT, micro, positioned, ranked
from rankprobe.lists import category, numeric, text
from rankprobe.lists.blocks import StoredLists, store
from rankprobe.plans.query import numbered
from rankprobe.session import materialise, small
from rankprobe.sources.tables import table

N_QUERIES = 50


@dataclass
class Workload:
    lists: DataFrame
    queries: DataFrame
    n_items: int

    def stored(self, block_rows: int = 65_536, buckets: int = 64) -> StoredLists:
        """The same lists as sorted blocks on disk."""
        return store(self.lists, block_rows, buckets)


def keyword_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text.term_counts(table(spark, sf_dir, "documents"))


def n_english(spark: SparkSession, sf_dir: str) -> int:
    return table(spark, sf_dir, "documents").where("lang = 'en'").count()


def ranked_terms(frequencies: DataFrame, n: int = 220) -> DataFrame:
    """``list_id, rk`` of the n most frequent terms, from 0; only those rows are numbered."""
    head = frequencies.orderBy(F.desc("df"), "list_id").limit(n)
    return head.select("list_id", (F.row_number().over(Window.orderBy(F.desc("df"), "list_id")) - 1).alias("rk"))


def keyword_queries(frequencies: DataFrame, n: int = N_QUERIES) -> DataFrame:
    """Two to five terms each, chosen by rank: 20 + (37 q + 61 j) mod 200 for j up to 1 + q mod 4."""
    spark = frequencies.sparkSession
    grid = spark.range(n).select(F.col("id").cast("int").alias("query_id"), F.explode(F.expr("sequence(0, 1 + cast(id % 4 as int))")).alias("j"))
    wanted = grid.select("query_id", (20 + (37 * F.col("query_id") + 61 * F.col("j")) % 200).alias("rk"))
    return numbered(wanted.join(ranked_terms(frequencies), "rk"))


def only(lists: DataFrame, queries: DataFrame) -> DataFrame:
    return lists.join(small(queries.select("list_id").distinct()), "list_id", "left_semi")


def keyword(spark: SparkSession, sf_dir: str, scores: str = "tfidf", expanded: bool = False) -> Workload:
    """Keyword queries with original, uniform or Zipf scores; expanded ones have about twice the terms."""
    counts = materialise(keyword_counts(spark, sf_dir), "counts")
    frequencies = materialise(text.document_frequencies(counts), "frequencies")
    n = n_english(spark, sf_dir)
    queries = keyword_queries(frequencies)
    if expanded:
        queries = expand(queries, counts, frequencies)
    queries = materialise(queries, "queries")
    if scores != "tfidf":
        counts = only(counts, queries)  # these scores follow from an entry alone
    own = materialise(only(scored(counts, n, frequencies, scores), queries), "scores")  # the range exchange reads its input twice
    return Workload(materialise(positioned(own), "lists"), queries, n)


def scored(counts: DataFrame, n: int, frequencies: DataFrame, scores: str) -> DataFrame:
    if scores == "tfidf":
        return text.tfidf_scores(counts, n, frequencies)
    return {"uniform": text.uniform_scores, "zipf": text.zipf_scores}[scores](counts)


#: Numbers that a task may hold to count pairs of terms in (4 bytes each); for more terms pairs are rows.
PAIR_CELLS = 25_000_000
#: Frequent terms that are counted with the asked ones first; mostly no others can be among the related ones.
FIRST_TERMS = 4096


def shared_items(terms: DataFrame, n_terms: int, n_asked: int) -> DataFrame:
    """``a, b, both``: items that asked term a and another term b share; of distinct ``item_id, i``, asked terms first.

    An item gives as many pairs as it has terms times asked ones, so tasks count them in a matrix.
    """
    terms = terms.where("item_id is not null")
    if n_terms * n_asked > PAIR_CELLS:
        mine = terms.where(F.col("i") < n_asked).select("item_id", F.col("i").alias("a"))
        return mine.join(terms.withColumnRenamed("i", "b"), "item_id").where("a <> b").groupBy("a", "b").agg(F.count("*").alias("both"))

    def counted(batches):
        found = np.zeros((n_terms, n_asked), np.int32)
        for batch in batches:
            lists = batch.column(0)
            ends, numbers = lists.offsets.to_numpy(), lists.values.to_numpy()
            for begin, end in zip(ends[:-1], ends[1:], strict=True):
                own = numbers[begin:end]
                asked = np.bincount(own[own < n_asked], minlength=n_asked).astype(np.int32)
                if asked.any():
                    found[own] += asked
        b, a = np.nonzero(found)
        kept = a != b
        a, b = a[kept], b[kept]
        for at in range(0, len(a), 100_000):
            x, y = a[at : at + 100_000], b[at : at + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int32)), pa.array(y.astype(np.int32)), pa.array(found[y, x].astype(np.int64))], ["a", "b", "n"])

    items = terms.groupBy("item_id").agg(F.collect_list("i").alias("own")).select("own")  # one item's terms
    return items.mapInArrow(counted, "a int, b int, n long").groupBy("a", "b").agg(F.sum("n").alias("both"))


def dice_of(both: DataFrame, often: DataFrame) -> DataFrame:
    """``list_id, other, dice_u`` of pairs ``a, b, both`` of numbered terms ``list_id, df, i``."""
    named = lambda key, term, df: often.select(F.col("i").alias(key), F.col("list_id").alias(term), F.col("df").alias(df))
    pairs = both.join(small(named("a", "list_id", "df")), "a").join(small(named("b", "other", "df2")), "b")
    return pairs.select("list_id", "other", micro(2 * F.col("both") / (F.col("df") + F.col("df2"))).alias("dice_u"))


def least_df_of(dice: DataFrame, asked: DataFrame, need: int) -> float:
    """What a further term's df must be at least to be among the ``need`` best of any asked term ``list_id, df``; 0 if all may.

    A term shares no more items than it has, so its Dice value with a term of df n is at most 2 df / (n + df).
    """
    order = Window.partitionBy("list_id").orderBy(F.desc("dice_u"))
    last = dice.withColumn("r", F.row_number().over(order)).where(F.col("r") == need).select("list_id", ((F.col("dice_u") - 1) / UNIT).alias("x"))
    return asked.join(last, "list_id", "left").agg(F.min(F.coalesce(F.col("x") * F.col("df") / (2 - F.col("x")), F.lit(0.0)))).first()[0]


def related(counts: DataFrame, often: DataFrame, n_terms: int, n_asked: int, need: int) -> DataFrame:
    """``list_id, other, dice_u``: the ``need`` best other terms of each asked one, all ties, and more that share items with it.

    ``often`` numbers the asked terms first and the others by falling df. These are taken in parts, until the
    df of all that are left is too small for them to be among the best.
    """
    parts, begin, room = [], n_asked, PAIR_CELLS // max(1, n_asked) - n_asked
    size, upto = min(FIRST_TERMS, room) if room > 0 else n_terms, n_terms
    while not parts or begin < upto:
        end = min(upto, begin + size)
        part = often.where((F.col("i") < n_asked) | (F.col("i") >= begin) & (F.col("i") < end))
        own = part.withColumn("j", F.when(F.col("i") < n_asked, F.col("i")).otherwise(F.col("i") - (begin - n_asked)))
        met = shared_items(counts.join(small(own), "list_id").select("item_id", F.col("j").alias("i")), n_asked + end - begin, n_asked)
        met = met if not parts else met.where(F.col("b") >= n_asked)
        parts.append(materialise(dice_of(met, own.drop("i").withColumnRenamed("j", "i")), "dice"))
        begin, size = end, room if room > 0 else n_terms
        if begin < upto:
            least = least_df_of(reduce(DataFrame.unionAll, parts), often.where(F.col("i") < n_asked), need)
            upto = begin + often.where((F.col("i") >= begin) & (F.col("df") >= least)).count()
    return reduce(DataFrame.unionAll, parts)


def expand(queries: DataFrame, counts: DataFrame, frequencies: DataFrame, most: int = 20, least_df: int = 5) -> DataFrame:
    """Adds to each query as many related terms as it has (up to ``most`` in all), by their best Dice value."""
    asked = small(queries.select("list_id").distinct().withColumn("asked", F.lit(1)))
    often = frequencies.where(F.col("df") >= least_df).join(asked, "list_id", "left").select(F.lit(0).alias("all"), "list_id", "df", F.coalesce("asked", F.lit(0)).alias("asked"))
    often = materialise(ranked(often, "all", [F.desc("asked"), F.desc("df"), F.col("list_id")], "i").select("list_id", "df", "asked", (F.col("i") - 1).cast("int").alias("i")), "terms")
    n_terms, n_asked = often.agg(F.count("*"), F.coalesce(F.sum("asked"), F.lit(0))).first()
    sizes = queries.groupBy("query_id").agg(F.count("*").alias("m"))
    largest = sizes.agg(F.max("m")).first()[0] or 0
    # a term that a query takes comes after its own terms and the other chosen ones at most, in the order of one of its terms
    dice = related(counts, often.select("list_id", "df", "i"), n_terms, n_asked, most + largest)
    near = queries.select("query_id", "list_id").join(dice, "list_id").groupBy("query_id", "other").agg(F.max("dice_u").alias("dice_u"))
    near = near.join(queries.select("query_id", F.col("list_id").alias("other")), ["query_id", "other"], "left_anti")
    order = Window.partitionBy("query_id").orderBy(F.desc("dice_u"), "other")
    # no query gets more than ``most`` terms, so this fixed bound comes before the query's own
    chosen = near.withColumn("r", F.row_number().over(order)).where(F.col("r") <= most).join(small(sizes), "query_id").where(F.col("r") <= F.least(F.col("m"), most - F.col("m")))
    return numbered(queries.select("query_id", "list_id").unionAll(chosen.select("query_id", F.col("other").alias("list_id"))))


# --- catalogue -----------------------------------------------------------------------------------


def order_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct ``item_id, member``: words of the names of an order's parts."""
    lines, parts = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part")
    return lines.join(parts, lines.l_partkey == parts.p_partkey).select(F.col("l_orderkey").alias("item_id"), F.explode(F.split("p_name", " ")).alias("member")).distinct()


def order_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, parts = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part")
    return lines.join(parts, lines.l_partkey == parts.p_partkey).select(F.col("l_orderkey").alias("item_id"), F.col("p_type").alias("member")).distinct()


def order_suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("item_id"), F.col("l_suppkey").alias("member")).distinct()


def _indexed(values: DataFrame, column: str) -> DataFrame:
    """Distinct values with their index in sorted order, from 0."""
    rows = values.select(F.lit(0).alias("all"), F.col(column).alias("value")).distinct()
    return ranked(rows, "all", [F.col("value")], "i").select("value", (F.col("i") - 1).alias("i"))


def catalogue_queries(spark: SparkSession, sf_dir: str, frequencies: DataFrame) -> DataFrame:
    """20 queries: a title word, one or two types, a supplier, two words of the description."""
    q = spark.range(20).select(F.col("id").cast("int").alias("query_id"))
    parts, suppliers = table(spark, sf_dir, "part"), table(spark, sf_dir, "supplier")
    words = _indexed(parts.select(F.explode(F.split("p_name", " ")).alias("w")), "w")
    types, supp = _indexed(parts, "p_type"), _indexed(suppliers, "s_suppkey")
    n_words, n_types, n_supp = words.count(), types.count(), supp.count()
    terms = ranked_terms(frequencies).select(F.col("list_id").alias("value"), F.col("rk").alias("i"))

    def pick(index, values, prefix, where=F.lit(True)):
        return q.where(where).select("query_id", index.cast("int").alias("i")).join(small(values), "i").select("query_id", F.concat(F.lit(prefix), F.col("value").cast("string")).alias("list_id"))

    n = F.col("query_id")
    chosen = [pick(n % n_words, words, "title:"), pick(n % n_types, types, "type:"), pick((n + 2) % n_types, types, "type:", n % 2 == 1), pick((7 * n + 3) % n_supp, supp, "supplier:"), pick(20 + (13 * n) % 200, terms, "term:"), pick(20 + (13 * n + 57) % 200, terms, "term:")]
    out = chosen[0]
    for c in chosen[1:]:
        out = out.unionAll(c)
    return numbered(out)


def catalogue(spark: SparkSession, sf_dir: str) -> Workload:
    counts = materialise(keyword_counts(spark, sf_dir), "counts")
    frequencies = materialise(text.document_frequencies(counts), "frequencies")
    queries = materialise(catalogue_queries(spark, sf_dir, frequencies), "queries")
    asked = lambda prefix: queries.where(F.col("list_id").startswith(prefix)).select(F.expr(f"substring(list_id, {len(prefix) + 1})").alias("member")).distinct()
    words = order_words(spark, sf_dir)
    sizes = words.groupBy("item_id").agg(F.count("*").alias("n"))
    titles = words.join(small(asked("title:")), "member").join(sizes, "item_id").select(F.concat(F.lit("title:"), "member").alias("list_id"), "item_id", micro(1 / F.col("n")).alias("score_u"))
    types = category.dice_lists(order_types(spark, sf_dir), wanted=asked("type:"), prefix="type:")
    supp = category.dice_lists(order_suppliers(spark, sf_dir), wanted=asked("supplier:").select(F.col("member").cast("long").alias("member")), prefix="supplier:")
    n_docs = table(spark, sf_dir, "documents").count()
    described = text.tfidf_scores(counts, n_english(spark, sf_dir), frequencies).withColumnRenamed("item_id", "doc_id").withColumn("list_id", F.concat(F.lit("term:"), "list_id"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("item_id"), (F.col("o_orderkey") % n_docs).alias("doc_id"))
    described = only(described, queries).join(orders, "doc_id").select("list_id", "item_id", "score_u")
    lists = positioned(titles.unionAll(types).unionAll(supp).unionAll(described))
    return Workload(materialise(lists, "lists"), queries, table(spark, sf_dir, "orders").count())


# --- preferences and vectors ---------------------------------------------------------------------


def preference_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten queries for a price, a size and a brand."""
    brands = _indexed(table(spark, sf_dir, "part"), "p_brand")
    n = brands.count()
    q = spark.range(10).select(F.col("id").cast("int").alias("query_id"))
    named = lambda prefix, value: q.select("query_id", F.concat(F.lit(prefix), value.cast("string")).alias("list_id"))
    brand = q.select("query_id", (F.col("query_id") % n).cast("int").alias("i")).join(small(brands), "i").select("query_id", F.concat(F.lit("brand:"), "value").alias("list_id"))
    return numbered(named("price:", 900 + 10 * F.col("query_id")).unionAll(named("size:", 1 + (5 * F.col("query_id")) % 50)).unionAll(brand))


def preference(spark: SparkSession, sf_dir: str) -> Workload:
    parts = table(spark, sf_dir, "part")
    queries = materialise(preference_queries(spark, sf_dir), "queries")

    def asked(prefix):
        return queries.where(F.col("list_id").startswith(prefix)).select("list_id", F.expr(f"substring(list_id, {len(prefix) + 1})").alias("x")).distinct()

    price = numeric.numeric_list(parts.select(F.col("p_partkey").alias("item_id"), F.col("p_retailprice").alias("value")), asked("price:").select("list_id", F.col("x").cast("double").alias("asked")), 100.0)
    size = numeric.numeric_list(parts.select(F.col("p_partkey").alias("item_id"), F.col("p_size").cast("double").alias("value")), asked("size:").select("list_id", F.col("x").cast("double").alias("asked")), 50.0)
    brand = category.categorical_list(parts.select(F.col("p_partkey").alias("item_id"), F.col("p_brand").alias("value")), small(asked("brand:").select("list_id", F.col("x").alias("value"), F.lit(UNIT).cast("long").alias("score_u"))))
    return Workload(materialise(positioned(price.unionAll(size).unionAll(brand)), "lists"), queries, parts.count())


def vectors(spark: SparkSession, sf_dir: str, kind: str = "closeness") -> Workload:
    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("item_id"), F.col("embedding").alias("v"))
    asked = rows.where("item_id between 0 and 9")
    make = numeric.vector_lists if kind == "closeness" else numeric.cosine_lists
    lists = materialise(positioned(make(rows, asked)), "lists")
    number = F.regexp_extract("list_id", "^[vc]([0-9]+)d", 1).cast("int")
    return Workload(lists, numbered(lists.select(number.alias("query_id"), "list_id").distinct()), rows.count())


# --- text as queries -----------------------------------------------------------------------------


def passage_queries(frequencies: DataFrame, passages: DataFrame, n_docs: int, terms: int = 5) -> DataFrame:
    """For each passage ``item_id, text``: its terms of greatest tf times idf, ties by term."""
    asked = text.term_counts(passages, id_column="item_id", language=None)
    value = micro(F.col("tf") * F.log(n_docs / F.col("df")) / 100)
    order = Window.partitionBy("item_id").orderBy(F.desc("value"), "list_id")
    best = asked.join(frequencies, "list_id").withColumn("value", value).withColumn("r", F.row_number().over(order)).where(F.col("r") <= terms)
    return numbered(best.select(F.col("item_id").cast("int").alias("query_id"), "list_id"))


def turn_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``item_id, text``: all user turns of a conversation as one text."""
    turns = table(spark, sf_dir, "conversations").where("role = 'user'")
    return turns.groupBy(F.col("conv_id").alias("item_id")).agg(F.array_join(F.array_sort(F.collect_list(F.struct("turn", "text")))["text"], " ").alias("text"))  # one conversation's turns


def passages(spark: SparkSession, sf_dir: str, kind: str = "benchmark") -> Workload:
    counts = materialise(keyword_counts(spark, sf_dir), "counts")
    frequencies = materialise(text.document_frequencies(counts), "frequencies")
    n = n_english(spark, sf_dir)
    asked = table(spark, sf_dir, "benchmark").select("item_id", "text") if kind == "benchmark" else turn_texts(spark, sf_dir)
    queries = materialise(passage_queries(frequencies, asked, n), "queries")
    return Workload(materialise(positioned(only(text.tfidf_scores(counts, n, frequencies), queries)), "lists"), queries, n)


# --- authority -----------------------------------------------------------------------------------


def authority_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two query-independent lists over pages: popularity of the host, and of the pages' link targets."""
    pages = table(spark, sf_dir, "pages")
    host = pages.select(F.col("page_id").alias("item_id"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"))
    hosts = host.join(host.groupBy("host").agg(F.count("*").alias("value")), "host").select("item_id", "value")
    links = pages.select(F.col("page_id").alias("item_id"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))
    targets = links.join(links.groupBy("target").agg(F.count("*").alias("n")), "target").groupBy("item_id").agg(F.max("n").alias("value"))
    return numeric.ranked_by(hosts, "value", "host").unionAll(numeric.ranked_by(targets, "value", "links"))


def labelled_list(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = table(spark, sf_dir, "labels").select(F.col("doc_id").alias("item_id"), F.col("quality").alias("value"))
    return labels.select(F.lit("quality").alias("list_id"), "item_id", (F.col("value") * UNIT).cast("long").alias("score_u"))


def page_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``item_id, text`` of pages without their tags."""
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("item_id"), F.regexp_replace("html", "<[^>]*>", " ").alias("text"))


def authority(spark: SparkSession, sf_dir: str) -> Workload:
    """Ten queries for two words of a page's text, its host's popularity, and its links' popularity."""
    counts = materialise(text.term_counts(page_text(spark, sf_dir), id_column="item_id", language=None), "counts")
    frequencies = materialise(text.document_frequencies(counts), "frequencies")
    n = table(spark, sf_dir, "pages").count()
    grid = spark.range(10).select(F.col("id").cast("int").alias("query_id"), F.explode(F.array(F.lit(0), F.lit(1))).alias("j"))
    words = grid.select("query_id", (20 + (37 * F.col("query_id") + 61 * F.col("j")) % 200).alias("rk")).join(ranked_terms(frequencies), "rk").select("query_id", F.concat(F.lit("term:"), "list_id").alias("list_id"))
    static = grid.select("query_id", F.when(F.col("j") == 0, "host").otherwise("links").alias("list_id"))
    queries = materialise(numbered(words.unionAll(static)), "queries")
    scores = text.tfidf_scores(counts, n, frequencies).withColumn("list_id", F.concat(F.lit("term:"), "list_id"))
    lists = only(scores, queries).unionAll(authority_lists(spark, sf_dir))
    return Workload(materialise(positioned(lists), "lists"), queries, n)


def events(spark: SparkSession, sf_dir: str) -> Workload:
    """Users ranked over event types by their summed values, five queries that leave one type out."""
    rows = table(spark, sf_dir, "events")
    sums = rows.groupBy(F.col("event_type").alias("list_id"), F.col("user_id").alias("item_id")).agg(F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents"))
    most = sums.groupBy("list_id").agg(F.max("cents").alias("most"))
    lists = sums.join(most, "list_id").select("list_id", "item_id", micro(F.col("cents") / F.col("most")).alias("score_u"))
    kinds = _indexed(rows, "event_type")
    queries = spark.range(5).select(F.col("id").cast("int").alias("query_id")).join(small(kinds), F.col("i") != F.col("query_id")).select("query_id", F.col("value").alias("list_id"))
    return Workload(materialise(positioned(lists), "lists"), materialise(numbered(queries), "queries"), rows.select("user_id").distinct().count())
