"""Secret scan: a trigram inverted index chooses candidate texts, regular expressions verify them.

Each rule's pattern is read once on the driver and turned into a Boolean query over trigrams that
every match must hold. The index holds a posting (trigram, text) for each trigram that any rule asks
for and each text that holds it, texts named by a 64 bit hash, so repeated texts share their
postings; it is written by trigram. Postings are intersected and united by text: the trigrams of a
text are gathered as bits by a partial aggregate, on which the rules' queries are evaluated. Texts
that satisfy a rule's query, by chance of equal hashes or truly, are then searched for it. A rule
without mandatory trigrams scans every text. Everything runs as built-in column expressions.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce
from re import _constants as sre
from re import _parser as parser

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from rankprobe.llm.names import unused
from rankprobe.session import SALTS, fresh_path, materialise

# A query: True (any text), a trigram, ("and", queries) or ("or", queries).
MOST_STRINGS = 64
#: Candidate texts that may be broadcast, of 16 bytes each.
FEW = 500_000


@dataclass(frozen=True)
class Rule:
    """A kind of secret; ``group`` is the group whose length must reach ``least`` code points."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


# The patterns that the base spans are defined by. A run of 24 or more hexadecimal
# digits is written with its least length in the pattern, which gives the same spans as dropping
# shorter runs afterwards.
BASE_RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 20),
    Rule("hex", r"[0-9a-f]{24,}", 0, 24),
)
# Rules of ours, added to the base ones.
MORE_RULES = (
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("forge_token", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("web_token", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}"),
)


def _both(x, y):
    if x is True or y is True:
        return y if x is True else x
    return ("and", (x, y))


def _either(queries):
    queries = list(queries)
    return True if any(q is True for q in queries) or not queries else ("or", tuple(queries))


def _of_strings(strings: set[str]):
    """What a text needs to hold one of the strings."""
    return _either(reduce(_both, sorted({s[i : i + 3] for i in range(len(s) - 2)}), True) for s in sorted(strings))


def _sequence(items):
    """(exact strings or None, query) of a sequence of parsed items, all folded to lower case."""
    strings, query, whole = {""}, True, True
    for item in items:
        exact, more = _item(*item)
        query = _both(query, more)
        if exact is not None and len(strings) * len(exact) <= MOST_STRINGS:
            strings = {a + b for a in strings for b in exact}
        else:
            query, strings, whole = _both(query, _of_strings(strings)), exact or {""}, False
    return (strings, query) if whole else (None, _both(query, _of_strings(strings)))


def _item(op, value):
    if op is sre.LITERAL:
        return {chr(value).lower()}, True
    if op is sre.IN:
        chars: set[str] = set()
        for kind, x in value:
            if kind is sre.LITERAL:
                chars.add(chr(x).lower())
            elif kind is sre.RANGE and x[1] - x[0] < 8:
                chars |= {chr(c).lower() for c in range(x[0], x[1] + 1)}
            else:
                return None, True
        return (chars, True) if len(chars) <= 8 else (None, True)
    if op is sre.SUBPATTERN:
        return _sequence(value[-1])
    if op is sre.BRANCH:
        parts = [_sequence(x) for x in value[1]]
        if all(e is not None for e, _ in parts):
            strings = set().union(*(e for e, _ in parts))
            if len(strings) <= MOST_STRINGS:
                return strings, True
        return None, _either(_both(q, True if e is None else _of_strings(e)) for e, q in parts)
    if op in (sre.MAX_REPEAT, sre.MIN_REPEAT):
        least, most, inner = value
        exact, query = _sequence(inner)
        if least == 0:
            return ({""} | exact, True) if most == 1 and exact is not None else (None, True)
        return (exact, query) if least == most == 1 else (None, _both(query, True if exact is None else _of_strings(exact)))
    return None, True


def trigram_query(pattern: str):
    """Boolean query over lower-case trigrams that each text with a match satisfies; True if none."""
    strings, query = _sequence(parser.parse(pattern))
    return query if strings is None else _both(query, _of_strings(strings))


def trigrams_of(query) -> set[str]:
    if query is True:
        return set()
    return {query} if isinstance(query, str) else set().union(*(trigrams_of(q) for q in query[1]))


def holds(query, text: str) -> bool:
    """The query's meaning, for one text (used by tests)."""
    if query is True or isinstance(query, str):
        return query is True or query in text.lower()
    return (all if query[0] == "and" else any)(holds(q, text) for q in query[1])


def inverted_index(docs: DataFrame, grams: list[str]) -> DataFrame:
    """``gram int, text_key long``: which texts hold which of the trigrams, written by trigram.

    ``gram`` is the place in ``grams``. A null or empty text has no postings.
    """
    folded = docs.select(F.xxhash64("text").alias("text_key"), F.lower("text").alias("folded")).where("folded is not null")
    held = F.array_compact(F.array(*(F.when(F.contains("folded", F.lit(g)), F.lit(n)) for n, g in enumerate(grams))))
    path = fresh_path(docs.sparkSession, "postings")
    folded.select("text_key", F.explode(held).alias("gram")).write.partitionBy("gram").parquet(path)
    return docs.sparkSession.read.schema("text_key long, gram int").parquet(path)


def _satisfied(query, bit: dict[str, int], held: list[Column]) -> Column:
    """Whether a text's gathered trigrams, 62 to a word of bits, meet a query."""
    if isinstance(query, str):
        return held[bit[query] // 62].bitwiseAND(F.lit(1 << bit[query] % 62)) != 0
    return reduce(lambda a, b: a & b if query[0] == "and" else a | b, (_satisfied(q, bit, held) for q in query[1]))


def candidates(postings: DataFrame, queries: list, grams: list[str]) -> DataFrame:
    """``text_key, rules``: the texts whose postings satisfy a rule's query, the rules as bits; written."""
    bit = {g: n for n, g in enumerate(grams)}
    words = (len(grams) + 61) // 62
    place = F.expr("shiftleft(1L, gram % 62)")
    gathered = postings.groupBy("text_key").agg(*(F.bit_or(F.when(F.floor(F.col("gram") / 62) == w, place).otherwise(0)).alias(f"held{w}") for w in range(words)))
    held = [F.col(f"held{w}") for w in range(words)]
    bits = [F.when(_satisfied(q, bit, held), F.lit(1 << nr)).otherwise(F.lit(0)).cast("long") for nr, q in enumerate(queries) if q is not True]
    return materialise(gathered.select("text_key", reduce(lambda a, b: a.bitwiseOR(b), bits).alias("rules")).where("rules <> 0"), "candidates")


def _matches(text: Column, rule: Rule) -> Column:
    """Array of (start, kind number aside, end) of the rule's matches: what stands between matches and the
    matches themselves are laid end to end, their lengths summed up."""
    pattern = F.lit(rule.pattern)
    found = F.regexp_extract_all(text, pattern, F.lit(0))
    group = F.regexp_extract_all(text, pattern, F.lit(rule.group)) if rule.group else found
    gaps = F.split(text, rule.pattern, -1)
    none = F.expr("cast(array() as array<struct<start:int,stop:int,size:int>>)")

    def step(state, x):
        start = state["at"] + F.length(x["gap"])
        stop = start + F.length(x["found"])
        return F.struct(stop.alias("at"), F.concat(state["out"], F.array(F.struct(start.alias("start"), stop.alias("stop"), F.length(x["group"]).alias("size")))).alias("out"))

    rows = F.zip_with(F.zip_with(F.slice(gaps, 1, F.size(found)), found, lambda g, f: F.struct(g.alias("gap"), f.alias("found"))), group, lambda x, g: F.struct(x["gap"].alias("gap"), x["found"].alias("found"), g.alias("group")))
    spans = F.aggregate(rows, F.struct(F.lit(0).alias("at"), none.alias("out")), step, lambda s: s["out"])
    return F.when(text.rlike(rule.pattern), F.filter(spans, lambda s: s["size"] >= rule.least)).otherwise(none)


def _named(nr: int, kind: str):
    return lambda s: F.struct(s["start"].alias("start"), F.lit(nr).alias("nr"), s["stop"].alias("stop"), F.lit(kind).alias("kind"))


def _is(nr: int):
    return lambda s: s["nr"] == nr


def find_secrets(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES) -> DataFrame:
    """``docs`` with a column ``secrets``: array of (start, nr, stop, kind), by start, then the rules' order.

    Positions are code points, the end is exclusive. A null text counts as empty and has no spans.
    All other columns pass through, so repeated rows, null ids and extra columns are untouched; a
    column called secrets is replaced. An empty table stays empty.

    At most FEW candidate texts are broadcast. More of them meet their rows in a shuffle by hash and one
    of SALTS copies, so rows of one text that is repeated very often are dealt to several tasks.
    """
    queries = [trigram_query(r.pattern) for r in rules]
    grams = sorted(set().union(*(trigrams_of(q) for q in queries)))
    own = [c for c in docs.columns if c.lower() != "secrets"]
    text = F.coalesce(F.col("text"), F.lit(""))
    at, flags = docs.drop("secrets"), unused("rules", own)
    if grams:
        key, salt = unused("text_key", own), unused("salt", own)
        found = candidates(inverted_index(docs, grams), queries, grams)
        found = found.select(F.col("text_key").alias(key), F.col("rules").alias(flags))
        at = at.withColumn(key, F.xxhash64("text"))
        if found.limit(FEW + 1).count() <= FEW:
            at = at.join(F.broadcast(found), key, "left").drop(key)
        else:
            copies = found.withColumn(salt, F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
            at = at.withColumn(salt, F.floor(F.rand(7) * SALTS).cast("int"))
            at = at.join(copies.hint("shuffle_hash"), [key, salt], "left").drop(key, salt)
    else:
        at = at.withColumn(flags, F.lit(0).cast("long"))
    spans = []
    for nr, (rule, query) in enumerate(zip(rules, queries, strict=True)):
        found = _matches(text, rule)
        if query is not True:
            asked = F.coalesce(F.col(flags), F.lit(0)).bitwiseAND(F.lit(1 << nr)) != 0
            found = F.when(asked, found).otherwise(F.expr("cast(array() as array<struct<start:int,stop:int,size:int>>)"))
        spans.append(F.transform(found, _named(nr, rule.kind)))
    return at.withColumn("secrets", F.array_sort(F.concat(*spans))).select(*(F.col(f"`{c}`") for c in own), "secrets")


def op7_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).select("doc_id", "secrets")
    base = F.filter("secrets", lambda s: s["nr"] < len(BASE_RULES))
    joined = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")
    counts = [F.size(F.filter("secrets", _is(nr))).cast("long").alias(f"n_{r.kind}") for nr, r in enumerate(BASE_RULES)]
    return found.select("doc_id", *counts, F.sha2(joined(base), 256).alias("base_sha256"), joined(F.col("secrets")).alias("spans"))
