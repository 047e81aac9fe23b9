"""The queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

import re
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from rankprobe.llm import chat, decontaminate, lines, neardup, neighbours, pieces, pii, quality, records, secrets


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_personal_data": pii.op1_personal_data,
        "op2_decontaminate": decontaminate.op2_decontaminate,
        "op3_near_duplicates": neardup.op3_near_duplicates,
        "op4_line_dedup": lines.op4_line_dedup,
        "op5_neighbours": neighbours.op5_neighbours,
        "op6_quality": quality.op6_quality,
        "op7_secrets": secrets.op7_secrets,
        "op8_pieces": pieces.op8_pieces,
        "op9_token_records": records.op9_token_records,
        "op10_chat": chat.op10_chat,
    }


_WORDS = "regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^ \\t\\n\\v\\f\\r]+')"

NEAR_DUPLICATES = f"""WITH RECURSIVE w AS (SELECT doc_id, {_WORDS} AS w FROM documents),
s AS (SELECT DISTINCT doc_id, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i:i + 4], ' ') END AS x FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
m AS (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a)
SELECT m.doc_id, coalesce(n.n, 0) AS n_shingles, component_id, m.doc_id = component_id AS kept FROM m LEFT JOIN n USING (doc_id)"""

LINE_DEDUP = """WITH t AS (SELECT doc_id, string_split(text, chr(10)) AS a FROM documents),
l AS (SELECT doc_id, unnest(range(len(a))) AS n, unnest(a) AS line FROM t),
c AS (SELECT line, length(line) AS size, min(doc_id * 1000000 + n) AS first FROM l WHERE NOT regexp_full_match(line, '\\s*') GROUP BY line),
k AS (SELECT line, first, size - d AS least, substr(line, 1, (size - d) // 2) AS head, right(line, (size - d) // 2) AS tail FROM c, (VALUES (0), (1)) v(d) WHERE size >= 10),
g AS (SELECT DISTINCT a.line FROM k a JOIN k b ON a.least = b.least AND a.head = b.head AND a.first > b.first WHERE levenshtein(a.line, b.line) <= 1
  UNION SELECT DISTINCT a.line FROM k a JOIN k b ON a.least = b.least AND a.tail = b.tail AND a.first > b.first WHERE levenshtein(a.line, b.line) <= 1),
x AS (SELECT doc_id, n FROM l JOIN c USING (line) WHERE line IN (SELECT line FROM g) OR doc_id * 1000000 + n <> first),
y AS (SELECT doc_id, count(*) AS n, string_agg(CAST(n AS VARCHAR), ',' ORDER BY n) AS removed FROM x GROUP BY doc_id)
SELECT doc_id, len(a) AS n_lines, coalesce(n, 0) AS n_removed, coalesce(removed, '') AS removed FROM t LEFT JOIN y USING (doc_id)"""


def _spans_sql(rule: secrets.Rule, nr: int) -> str:
    """Spans of one rule: what stands between matches and the matches, laid end to end."""
    pattern = rule.pattern.replace("'", "''")
    return f"""m{nr} AS (SELECT doc_id, regexp_extract_all(text, '{pattern}') AS f, regexp_extract_all(text, '{pattern}', {rule.group}) AS g, string_split_regex(text, '{pattern}') AS b FROM d),
s{nr} AS (SELECT doc_id, {nr} AS nr, '{rule.kind}' AS kind, list_sum(list_transform(b[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(f[1:i - 1], lambda x: length(x))), 0) AS a, length(f[i]) AS n, length(g[i]) AS size FROM m{nr}, range(1, 100000) r(i) WHERE i <= len(f))"""


def _secrets_sql() -> str:
    rules = secrets.BASE_RULES + secrets.MORE_RULES
    parts = ", ".join(_spans_sql(r, n) for n, r in enumerate(rules))
    spans = " UNION ALL ".join(f"SELECT * FROM s{n} WHERE size >= {r.least}" for n, r in enumerate(rules))
    text = "string_agg(kind || ':' || CAST(a AS BIGINT) || ':' || CAST(a + n AS BIGINT), ',' ORDER BY a, nr)"
    counts = ", ".join(f"count(*) FILTER (nr = {n}) AS n_{r.kind}" for n, r in enumerate(secrets.BASE_RULES))
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents), {parts}, s AS ({spans}),
j AS (SELECT doc_id, {counts}, {text} FILTER (nr < {len(secrets.BASE_RULES)}) AS base, {text} AS spans FROM s GROUP BY doc_id)
SELECT doc_id, {", ".join(f"coalesce(n_{r.kind}, 0) AS n_{r.kind}" for r in secrets.BASE_RULES)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN j USING (doc_id)"""


def _chat_sql() -> str:
    """Turns and trained text by their hashes; rendered length from the escapes and control strings."""
    control = "|".join(re.escape(c) for c in sorted(chat.CONTROLS, key=len, reverse=True)).replace("/", "/")
    size = {n: len(chat.CONTROLS[n]) for n in range(len(chat.CONTROLS))}
    escaped = f"length(text) + length(text) - length(replace(text, chr(92), '')) + len(regexp_extract_all(replace(text, chr(92), chr(92) || chr(92)), '{control}'))"
    around = f"CASE role WHEN 'user' THEN {size[chat.USER] + size[chat.USER_END]} WHEN 'system' THEN {size[chat.SYSTEM] + size[chat.SYSTEM_END]} WHEN 'assistant' THEN {size[chat.ASSISTANT] + size[chat.END]} ELSE length(role) + {size[chat.ROLE] + size[chat.ROLE_END] + size[chat.END]} END"
    return f"""WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256, CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256, CAST(sum({escaped} + {around}) + {size[chat.BEGIN]} AS BIGINT) AS formatted_chars FROM c GROUP BY conv_id"""


def oracle_sql() -> dict[str, str]:
    return {"op3_near_duplicates": NEAR_DUPLICATES, "op4_line_dedup": LINE_DEDUP, "op7_secrets": _secrets_sql(), "op10_chat": _chat_sql()}
