"""DuckDB SQL for the queries that SQL can express, written apart from the library's own code."""

from __future__ import annotations

_TEXT = """
tok AS (SELECT doc_id AS item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS list_id FROM documents WHERE lang = 'en'),
tf AS MATERIALIZED (SELECT list_id, item_id, count(*) AS tf FROM tok WHERE length(list_id) > 2 GROUP BY list_id, item_id),
df AS (SELECT list_id, count(*) AS df FROM tf GROUP BY list_id),
big AS (SELECT item_id, max(tf) AS most FROM tf GROUP BY item_id),
nd AS (SELECT CAST(count(*) AS DOUBLE) AS n, (SELECT min(df) FROM df) AS least FROM documents WHERE lang = 'en'),
sc_tfidf AS (SELECT tf.list_id, tf.item_id, CAST(round(CAST(tf AS DOUBLE) / most * (ln(n / df) / ln(n / least)) * 1000000) AS BIGINT) AS score_u FROM tf JOIN big USING (item_id) JOIN df USING (list_id), nd),
draw AS (SELECT list_id, item_id, (('0x' || substr(md5(item_id || ':' || list_id), 1, 8))::BIGINT + 1) / 4294967296.0::DOUBLE AS u FROM tf),
sc_uniform AS (SELECT list_id, item_id, CAST(round(u * 1000000) AS BIGINT) AS score_u FROM draw),
harm AS (SELECT i AS level, sum(1.0::DOUBLE / i) OVER (ORDER BY i) AS h FROM range(1, 1001) r(i)),
lev AS (SELECT level, CASE WHEN level = 1000 THEN 1.0::DOUBLE ELSE h / (SELECT max(h) FROM harm) END AS high FROM harm),
sc_zipf AS (SELECT list_id, item_id, CAST(level * 1000 AS BIGINT) AS score_u FROM draw ASOF JOIN lev ON draw.u <= lev.high),
rk AS (SELECT list_id, row_number() OVER (ORDER BY df DESC, list_id) - 1 AS rk FROM df),
q_keyword AS (SELECT DISTINCT q AS query_id, list_id FROM range(50) a(q), range(5) b(j), rk WHERE j <= 1 + q % 4 AND rk = 20 + (37 * q + 61 * j) % 200)
"""
_SMALL = "(SELECT list_id FROM q)"


def _number(queries: str) -> str:
    return f"q AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY list_id) - 1 AS INT) AS ordinal, list_id FROM {queries})"


def _positions(scores: str, where: str = "") -> str:
    return f"lists AS MATERIALIZED (SELECT list_id, item_id, score_u, row_number() OVER (PARTITION BY list_id ORDER BY score_u DESC, item_id) AS pos FROM {scores} {where})"


_FEED = """
feed AS MATERIALIZED (SELECT query_id, ordinal, item_id, score_u, pos, row_number() OVER (PARTITION BY query_id ORDER BY pos, ordinal) AS step FROM q JOIN lists USING (list_id))
"""


def _keyword(scores: str = "tfidf") -> str:
    """Lists, queries and feed of the keyword workload."""
    return "WITH " + ",".join([_TEXT, _number("q_keyword"), _positions(f"sc_{scores}", f"WHERE list_id IN {_SMALL}"), _FEED])


_EXPANDED = """
mine AS (SELECT item_id, list_id FROM tf WHERE list_id IN (SELECT list_id FROM q_keyword)),
often AS (SELECT list_id, df FROM df WHERE df >= 5),
pairs AS (SELECT a.list_id, b.list_id AS other, count(*) AS n FROM mine a JOIN (SELECT * FROM tf WHERE list_id IN (SELECT list_id FROM often)) b ON a.item_id = b.item_id AND a.list_id <> b.list_id GROUP BY ALL),
dice AS (SELECT p.list_id, other, CAST(round(CAST(2 * n AS DOUBLE) / (x.df + y.df) * 1000000) AS BIGINT) AS dice_u FROM pairs p JOIN often x ON x.list_id = p.list_id JOIN often y ON y.list_id = p.other),
near AS (SELECT query_id, other, max(dice_u) AS dice_u FROM q_keyword JOIN dice USING (list_id) WHERE (query_id, other) NOT IN (SELECT (query_id, list_id) FROM q_keyword) GROUP BY ALL),
size AS (SELECT query_id, count(*) AS m FROM q_keyword GROUP BY query_id),
q_expanded AS (SELECT query_id, list_id FROM q_keyword UNION ALL SELECT query_id, other FROM (SELECT query_id, other, m, row_number() OVER (PARTITION BY query_id ORDER BY dice_u DESC, other) AS r FROM near JOIN size USING (query_id)) WHERE r <= least(m, 20 - m))
"""


def _expanded() -> str:
    return "WITH " + ",".join([_TEXT, _EXPANDED, _number("q_expanded"), _positions("sc_tfidf", f"WHERE list_id IN {_SMALL}"), _FEED])


def _dice(members: str, name: str) -> str:
    return f"""
{name}_m AS ({members}),
{name}_n AS (SELECT member, count(*) AS n FROM {name}_m GROUP BY member HAVING count(*) >= 5),
{name}_k AS (SELECT * FROM {name}_m WHERE member IN (SELECT member FROM {name}_n)),
{name}_b AS (SELECT a.member, b.member AS other, count(*) AS n FROM {name}_k a JOIN {name}_k b USING (item_id) GROUP BY ALL),
{name}_d AS (SELECT b.member, other, CAST(round(CAST(2 * b.n AS DOUBLE) / (x.n + y.n) * 1000000) AS BIGINT) AS dice_u FROM {name}_b b JOIN {name}_n x ON x.member = b.member JOIN {name}_n y ON y.member = b.other),
{name}_l AS (SELECT CAST(d.member AS VARCHAR) AS list_id, item_id, max(dice_u) AS score_u FROM {name}_d d JOIN {name}_m m ON m.member = d.other GROUP BY ALL)
"""


_TYPES = "SELECT DISTINCT l_orderkey AS item_id, p_type AS member FROM lineitem JOIN part ON l_partkey = p_partkey"
_SUPPLIERS = "SELECT DISTINCT l_orderkey AS item_id, l_suppkey AS member FROM lineitem"
_CATALOGUE = f"""
{_dice(_TYPES, "ty")}, {_dice(_SUPPLIERS, "su")},
words AS (SELECT DISTINCT l_orderkey AS item_id, unnest(string_split(p_name, ' ')) AS member FROM lineitem JOIN part ON l_partkey = p_partkey),
nwords AS (SELECT item_id, count(*) AS n FROM words GROUP BY item_id),
wi AS (SELECT w, row_number() OVER (ORDER BY w) - 1 AS i FROM (SELECT DISTINCT unnest(string_split(p_name, ' ')) AS w FROM part)),
ti AS (SELECT w, row_number() OVER (ORDER BY w) - 1 AS i FROM (SELECT DISTINCT p_type AS w FROM part)),
si AS (SELECT w, row_number() OVER (ORDER BY w) - 1 AS i FROM (SELECT DISTINCT s_suppkey AS w FROM supplier)),
q_cat AS (SELECT DISTINCT * FROM (
  SELECT q AS query_id, 'title:' || w AS list_id FROM range(20) r(q), wi WHERE i = q % (SELECT count(*) FROM wi)
  UNION ALL SELECT q, 'type:' || w FROM range(20) r(q), ti WHERE i = q % (SELECT count(*) FROM ti)
  UNION ALL SELECT q, 'type:' || w FROM range(20) r(q), ti WHERE q % 2 = 1 AND i = (q + 2) % (SELECT count(*) FROM ti)
  UNION ALL SELECT q, 'supplier:' || w FROM range(20) r(q), si WHERE i = (7 * q + 3) % (SELECT count(*) FROM si)
  UNION ALL SELECT q, 'term:' || list_id FROM range(20) r(q), rk WHERE rk = 20 + (13 * q) % 200
  UNION ALL SELECT q, 'term:' || list_id FROM range(20) r(q), rk WHERE rk = 20 + (13 * q + 57) % 200)),
sc_cat AS (SELECT 'title:' || member AS list_id, item_id, CAST(round(1.0::DOUBLE / n * 1000000) AS BIGINT) AS score_u FROM words JOIN nwords USING (item_id)
  UNION ALL SELECT 'type:' || list_id, item_id, score_u FROM ty_l UNION ALL SELECT 'supplier:' || list_id, item_id, score_u FROM su_l
  UNION ALL SELECT 'term:' || list_id, o_orderkey, score_u FROM sc_tfidf s JOIN orders ON s.item_id = o_orderkey % (SELECT count(*) FROM documents))
"""


def _catalogue() -> str:
    return "WITH " + ",".join([_TEXT, _CATALOGUE, _number("q_cat"), _positions("sc_cat", f"WHERE list_id IN {_SMALL}"), _FEED])


_PREFERENCE = """
bi AS (SELECT w, row_number() OVER (ORDER BY w) - 1 AS i FROM (SELECT DISTINCT p_brand AS w FROM part)),
q_pref AS (SELECT q AS query_id, 'price:' || (900 + 10 * q) AS list_id FROM range(10) r(q) UNION ALL SELECT q, 'size:' || (1 + (5 * q) % 50) FROM range(10) r(q)
  UNION ALL SELECT q, 'brand:' || w FROM range(10) r(q), bi WHERE i = q % (SELECT count(*) FROM bi)),
sc_pref AS (SELECT DISTINCT 'price:' || (900 + 10 * q) AS list_id, p_partkey AS item_id, CAST(round(greatest(0.0::DOUBLE, 1 - abs(p_retailprice - (900 + 10 * q)::DOUBLE) / 100.0::DOUBLE) * 1000000) AS BIGINT) AS score_u FROM part, range(10) r(q) WHERE abs(p_retailprice - (900 + 10 * q)::DOUBLE) < 100
  UNION ALL SELECT DISTINCT 'size:' || (1 + (5 * q) % 50), p_partkey, CAST(round(greatest(0.0::DOUBLE, 1 - abs(p_size::DOUBLE - (1 + (5 * q) % 50)::DOUBLE) / 50.0::DOUBLE) * 1000000) AS BIGINT) FROM part, range(10) r(q) WHERE abs(p_size - (1 + (5 * q) % 50)) < 50
  UNION ALL SELECT 'brand:' || p_brand, p_partkey, 1000000 FROM part)
"""


def _preference() -> str:
    return "WITH " + ",".join([_PREFERENCE.strip(), _number("q_pref"), _positions("sc_pref", f"WHERE list_id IN {_SMALL}"), _FEED])


_VECTOR = """
comp AS (SELECT vec_id AS item_id, unnest(range(len(embedding))) AS dim, unnest(embedding)::DOUBLE AS x FROM embeddings),
dims AS (SELECT dim FROM (SELECT dim, sum(CAST(round(x * x * 1000000) AS BIGINT)) AS e FROM comp GROUP BY dim) ORDER BY e DESC, dim LIMIT 8),
part8 AS (SELECT * FROM comp WHERE dim IN (SELECT dim FROM dims)),
span AS (SELECT dim, max(x) - min(x) AS span FROM part8 GROUP BY dim),
sc_vec AS (SELECT 'v' || a.item_id || 'd' || a.dim AS list_id, b.item_id, CAST(round(greatest(0.0::DOUBLE, 1 - abs(b.x - a.x) / span) * 1000000) AS BIGINT) AS score_u FROM part8 a JOIN part8 b USING (dim) JOIN span USING (dim) WHERE a.item_id BETWEEN 0 AND 9),
q_vec AS (SELECT DISTINCT CAST(regexp_extract(list_id, '^v([0-9]+)d', 1) AS INT) AS query_id, list_id FROM sc_vec WHERE score_u > 0)
"""


def _vector() -> str:
    return "WITH " + ",".join([_VECTOR.strip(), _number("q_vec"), _positions("sc_vec", "WHERE score_u > 0"), _FEED])


_COSINE = """
comp AS (SELECT vec_id AS item_id, unnest(range(len(embedding))) AS dim, unnest(embedding)::DOUBLE AS x FROM embeddings),
dims AS (SELECT dim FROM (SELECT dim, sum(CAST(round(x * x * 1000000) AS BIGINT)) AS e FROM comp GROUP BY dim) ORDER BY e DESC, dim LIMIT 8),
norms AS (SELECT vec_id AS item_id, sqrt(list_reduce(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE), lambda a, b: a + b)) AS norm FROM embeddings),
unit8 AS (SELECT item_id, dim, x / norm AS x FROM comp JOIN norms USING (item_id) WHERE dim IN (SELECT dim FROM dims)),
sc_cos AS (SELECT 'c' || a.item_id || 'd' || a.dim AS list_id, b.item_id, CAST(round(b.x * a.x * 1000000) AS BIGINT) AS score_u FROM unit8 a JOIN unit8 b USING (dim) WHERE a.item_id BETWEEN 0 AND 9),
q_cos AS (SELECT DISTINCT CAST(regexp_extract(list_id, '^c([0-9]+)d', 1) AS INT) AS query_id, list_id FROM sc_cos WHERE score_u > 0)
"""


def _cosine() -> str:
    return "WITH " + ",".join([_COSINE.strip(), _number("q_cos"), _positions("sc_cos", "WHERE score_u > 0"), _FEED])


_AUTHORITY = """
ptok AS (SELECT page_id AS item_id, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[a-z]+')) AS list_id FROM pages),
tf AS MATERIALIZED (SELECT list_id, item_id, count(*) AS tf FROM ptok WHERE length(list_id) > 2 GROUP BY list_id, item_id),
df AS (SELECT list_id, count(*) AS df FROM tf GROUP BY list_id),
big AS (SELECT item_id, max(tf) AS most FROM tf GROUP BY item_id),
nd AS (SELECT CAST(count(*) AS DOUBLE) AS n, (SELECT min(df) FROM df) AS least FROM pages),
rk AS (SELECT list_id, row_number() OVER (ORDER BY df DESC, list_id) - 1 AS rk FROM df),
h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages),
hv AS (SELECT page_id, count(*) OVER (PARTITION BY host) AS v FROM h),
t AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages),
tv AS (SELECT page_id, max(n) AS v FROM (SELECT page_id, count(*) OVER (PARTITION BY target) AS n FROM t) GROUP BY page_id),
q_aut AS (SELECT CAST(x AS INT) AS query_id, list_id FROM (SELECT DISTINCT x, 'term:' || list_id AS list_id FROM range(10) a(x), range(2) b(j), rk WHERE rk = 20 + (37 * x + 61 * j) % 200 UNION ALL SELECT x, l FROM range(10) a(x), (VALUES ('host'), ('links')) v(l))),
sc_aut AS (SELECT 'term:' || tf.list_id AS list_id, tf.item_id, CAST(round(CAST(tf AS DOUBLE) / most * (ln(n / df) / ln(n / least)) * 1000000) AS BIGINT) AS score_u FROM tf JOIN big USING (item_id) JOIN df USING (list_id), nd
  UNION ALL SELECT 'host', page_id, CAST(round(CAST(v AS DOUBLE) / (SELECT max(v) FROM hv) * 1000000) AS BIGINT) FROM hv UNION ALL SELECT 'links', page_id, CAST(round(CAST(v AS DOUBLE) / (SELECT max(v) FROM tv) * 1000000) AS BIGINT) FROM tv)
"""


def _authority() -> str:
    return "WITH " + ",".join([_AUTHORITY.strip(), _number("q_aut"), _positions("sc_aut", f"WHERE list_id IN {_SMALL}"), _FEED])


def _passage(source: str) -> str:
    asked = {"benchmark": "SELECT item_id, text FROM benchmark", "turns": "SELECT conv_id AS item_id, string_agg(text, ' ' ORDER BY turn) AS text FROM conversations WHERE role = 'user' GROUP BY conv_id"}[source]
    middle = f"""
asked AS ({asked}),
atok AS (SELECT item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS list_id FROM asked),
atf AS (SELECT item_id, list_id, count(*) AS tf FROM atok WHERE length(list_id) > 2 GROUP BY ALL),
q_pas AS (SELECT CAST(item_id AS INT) AS query_id, list_id FROM (SELECT item_id, list_id, row_number() OVER (PARTITION BY item_id ORDER BY CAST(round(CAST(tf AS DOUBLE) * ln(n / df) / 100 * 1000000) AS BIGINT) DESC, list_id) AS r FROM atf JOIN df USING (list_id), nd) WHERE r <= 5)
"""
    return "WITH " + ",".join([_TEXT, middle, _number("q_pas"), _positions("sc_tfidf", f"WHERE list_id IN {_SMALL}"), _FEED])


_EVENTS = """
raw AS (SELECT event_type AS list_id, user_id AS item_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL),
sc_ev AS (SELECT list_id, item_id, CAST(round(CAST(cents AS DOUBLE) / max(cents) OVER (PARTITION BY list_id) * 1000000) AS BIGINT) AS score_u FROM raw),
kinds AS (SELECT list_id, row_number() OVER (ORDER BY list_id) - 1 AS i FROM (SELECT DISTINCT list_id FROM raw)),
q_ev AS (SELECT CAST(x AS INT) AS query_id, list_id FROM range(5) r(x), kinds WHERE i <> x)
"""


def _events() -> str:
    return "WITH " + ",".join([_EVENTS.strip(), _number("q_ev"), _positions("sc_ev"), _FEED])


_QUERIES = " SELECT query_id, ordinal, list_id FROM q"
_TRUTH = " SELECT query_id, rank, item_id, true_u FROM (SELECT query_id, item_id, true_u, row_number() OVER (PARTITION BY query_id ORDER BY true_u DESC, item_id) AS rank FROM (SELECT query_id, item_id, CAST({agg}(score_u) AS BIGINT) AS true_u FROM feed GROUP BY ALL)) WHERE rank <= {k}"

# state of a scan at the steps of a table ck (query_id, t)
_STATE = """
wst AS (SELECT query_id, t, item_id, CAST(sum(score_u) AS BIGINT) AS worst_u, bit_or(1::BIGINT << ordinal) AS seen FROM feed JOIN ck USING (query_id) WHERE step <= t GROUP BY ALL),
hi AS MATERIALIZED (SELECT query_id, t, ordinal, CASE WHEN count(*) FILTER (step <= t) = count(*) THEN 0 ELSE coalesce(min(score_u) FILTER (step <= t), max(score_u)) END AS high_u FROM feed JOIN ck USING (query_id) GROUP BY ALL),
rem AS (SELECT query_id, t, seen, CAST(sum(CASE WHEN (seen >> ordinal) & 1 = 0 THEN high_u ELSE 0 END) AS BIGINT) AS rest_u FROM (SELECT DISTINCT query_id, t, seen FROM wst) JOIN hi USING (query_id, t) GROUP BY ALL),
bst AS MATERIALIZED (SELECT *, worst_u + rest_u AS best_u, row_number() OVER (PARTITION BY query_id, t ORDER BY worst_u DESC, item_id) AS rank FROM wst JOIN rem USING (query_id, t, seen)),
vir AS (SELECT query_id, t, CAST(sum(high_u) AS BIGINT) AS virtual_u FROM hi GROUP BY ALL)
"""
_AT60 = "ck AS (SELECT DISTINCT query_id, 60::BIGINT AS t FROM feed)"
_EVERY20 = "ck AS (SELECT query_id, least(i * 20, last) AS t FROM (SELECT query_id, max(step) AS last FROM feed GROUP BY query_id), range(1, 100000) r(i) WHERE i <= ceil(last / 20.0))"
_LAST = "las AS (SELECT query_id, max(step) AS last FROM feed GROUP BY query_id)"
_EXACT = """
tst AS (SELECT query_id, t, virtual_u, max(best_u) FILTER (rank > 10) AS out_u, max(worst_u) FILTER (rank = 10) AS kth FROM vir JOIN bst USING (query_id, t) GROUP BY ALL),
stp AS (SELECT query_id, min(t) AS first FROM tst WHERE greatest(virtual_u, coalesce(out_u, 0)) <= coalesce(kth, 0) AND (kth IS NOT NULL OR virtual_u = 0) GROUP BY query_id),
acc AS (SELECT query_id, coalesce(first, last) AS accesses FROM las LEFT JOIN stp USING (query_id))
"""
_RANDOM = """
tot AS (SELECT query_id, item_id, CAST(sum(score_u) AS BIGINT) AS total_u, min(step) AS first FROM feed GROUP BY ALL),
met AS (SELECT query_id, t, total_u, row_number() OVER (PARTITION BY query_id, t ORDER BY total_u DESC, item_id) AS rank FROM tot JOIN ck USING (query_id) WHERE first <= t),
kth AS (SELECT query_id, t, total_u AS kth FROM met WHERE rank = 10),
stp AS (SELECT query_id, min(t) AS first FROM kth JOIN vir USING (query_id, t) WHERE virtual_u <= kth GROUP BY query_id),
acc AS (SELECT query_id, coalesce(stp.first, last) AS accesses FROM las LEFT JOIN stp USING (query_id)),
ran AS (SELECT query_id, accesses, count(*) * ((SELECT count(*) FROM q WHERE q.query_id = acc.query_id) - 1) AS lookups FROM acc JOIN tot USING (query_id) WHERE tot.first <= accesses GROUP BY query_id, accesses)
"""
def _strategy(name: str, columns: str, k: int = 10, period: int = 20, bound: int = 20, eps: float = 0.1, edges: bool = True) -> str:
    """A scan as recursion over its checkpoints, under the law of scores spread evenly up to the highs.

    Rows of s are the items of a query after checkpoint c, and one row for the query itself (item -1).
    Gaps are tested at edges of hundredths, or for an item not met yet as they are.
    """
    resume = "true" if name == "bounded" else "false"
    drops = {
        "grouped": "worst_u <= min_k AND max(worst_u) OVER (PARTITION BY query_id, seen) <= cut",
        "single_queue": "worst_u <= cut",
        "bounded": f"row_number() OVER (PARTITION BY query_id ORDER BY best_u DESC, worst_u DESC, item) > {bound}",
        "unseen_only": "false",
    }[name]
    stale = "WHEN enough AND NOT still AND stale < min_k THEN 'stale_top'" if name == "single_queue" else ""
    early = {"bounded": "WHEN enough AND min_k >= head_cut THEN 'unlikely'", "unseen_only": "WHEN enough AND min_k >= cut0 THEN 'unlikely'"}.get(name, "")
    if not edges:
        early = f"WHEN enough AND min_k > 0 AND coalesce((SELECT 1 - sum(p.sgn * pow(greatest(0.0::DOUBLE, ctl.min_k / 1e6::DOUBLE - p.x), l.t)) / (any_value(l.vol) * CAST(factorial(CAST(any_value(l.t) AS INT)) AS DOUBLE)) FROM rem v JOIN zs l ON l.query_id = v.query_id AND l.c = v.c AND l.z = v.live JOIN zs p ON p.query_id = l.query_id AND p.c = l.c AND (p.z & l.z) = p.z WHERE v.query_id = ctl.query_id AND v.c = ctl.c AND v.seen = 0 AND v.live > 0), 0) < {eps} THEN 'unlikely'"
    admits = "admit AND NOT (enough AND NOT met AND (min_k >= cut0 OR virtual_u <= min_k))" if name in ("grouped", "single_queue") else "admit"
    empty = "WHEN enough AND NOT still AND n_left = 0 THEN 'empty'" if name in ("grouped", "single_queue") else ""
    return f"""
ck AS MATERIALIZED (SELECT query_id, CAST(i AS BIGINT) AS c, CAST((i - 1) * {period} AS BIGINT) AS a, CAST(least(i * {period}, last) AS BIGINT) AS t, i * {period} >= last AS at_end FROM (SELECT query_id, max(step) AS last FROM feed GROUP BY query_id), range(1, 1000000) r(i) WHERE (i - 1) * {period} < last),
hi AS MATERIALIZED (SELECT query_id, c, ordinal, CAST(CASE WHEN count(*) FILTER (step <= t) = count(*) THEN 0 ELSE coalesce(min(score_u) FILTER (step <= t), max(score_u)) END AS BIGINT) AS high_u FROM feed JOIN ck USING (query_id) GROUP BY ALL),
sets AS (SELECT query_id, CAST(z AS BIGINT) AS z FROM (SELECT query_id, max(ordinal) AS o FROM q GROUP BY query_id), range(64) r(z) WHERE z < (1 << (o + 1))),
zs AS MATERIALIZED (SELECT query_id, c, z, sum(CASE WHEN (z >> ordinal) & 1 = 1 THEN high_u ELSE 0 END) / 1e6::DOUBLE AS x, CASE WHEN bit_count(z) % 2 = 1 THEN -1 ELSE 1 END AS sgn, bit_count(z) AS t, product(CASE WHEN (z >> ordinal) & 1 = 1 THEN high_u / 1e6::DOUBLE ELSE 1 END) AS vol FROM sets JOIN hi USING (query_id) GROUP BY query_id, c, z HAVING count(*) FILTER ((z >> ordinal) & 1 = 1 AND high_u = 0) = 0),
rem AS MATERIALIZED (SELECT query_id, c, z AS seen, CAST(sum(CASE WHEN (z >> ordinal) & 1 = 0 THEN high_u ELSE 0 END) AS BIGINT) AS rest_u, CAST(sum(CASE WHEN (z >> ordinal) & 1 = 0 AND high_u > 0 THEN 1 << ordinal ELSE 0 END) AS BIGINT) AS live FROM sets JOIN hi USING (query_id) GROUP BY ALL),
edge AS (SELECT l.query_id, l.c, l.z AS live, e, 1 - sum(p.sgn * pow(greatest(0.0::DOUBLE, e / 100.0::DOUBLE - p.x), l.t)) / (any_value(l.vol) * CAST(factorial(CAST(l.t AS INT)) AS DOUBLE)) AS tail FROM zs l JOIN zs p ON p.query_id = l.query_id AND p.c = l.c AND (p.z & l.z) = p.z, range(1, 502) r(e) WHERE l.z > 0 AND e <= ceil(l.x * 100) GROUP BY l.query_id, l.c, l.z, l.t, e),
cuts AS MATERIALIZED (SELECT query_id, c, live, CAST(coalesce(min(e) FILTER (tail < {eps}), max(e)) * 10000 AS BIGINT) AS gap_u FROM edge GROUP BY ALL),
msk AS MATERIALIZED (SELECT query_id, c, seen, rest_u, coalesce(gap_u, 0) AS gap_u FROM rem LEFT JOIN cuts USING (query_id, c, live)),
dense AS (SELECT query_id, step, o.ordinal, last_value(CASE WHEN f.ordinal = o.ordinal THEN score_u END IGNORE NULLS) OVER w AS got, count(CASE WHEN f.ordinal = o.ordinal THEN 1 END) OVER w AS done, o.n, o.first FROM feed f JOIN (SELECT query_id, ordinal, count(*) AS n, max(score_u) AS first FROM feed GROUP BY ALL) o USING (query_id) WINDOW w AS (PARTITION BY query_id, o.ordinal ORDER BY step)),
touch AS MATERIALIZED (SELECT query_id, step, ordinal, CAST(CASE WHEN done = n THEN 0 ELSE coalesce(got, first) END AS BIGINT) AS high_u FROM dense),
s AS (
SELECT query_id, 0::BIGINT AS c, -1::BIGINT AS item, 0::BIGINT AS worst_u, 0::BIGINT AS seen, false AS dead, 0::BIGINT AS queued, true AS admit, '' AS reason, 0::BIGINT AS accesses FROM ck WHERE c = 1
UNION ALL (
WITH now AS (SELECT query_id, ck.c, ck.a, ck.t, ck.at_end, s.admit FROM s JOIN ck USING (query_id) WHERE s.item = -1 AND s.reason = '' AND ck.c = s.c + 1),
gain AS (SELECT query_id, item_id AS item, CAST(sum(score_u) AS BIGINT) AS g, CAST(bit_or(1::BIGINT << ordinal) AS BIGINT) AS mk, max(step) AS step FROM feed JOIN now USING (query_id) WHERE step > a AND step <= t GROUP BY ALL),
old AS (SELECT query_id, item, worst_u, seen, dead, queued FROM s WHERE item >= 0 AND query_id IN (SELECT query_id FROM now)),
grown AS (SELECT query_id, item, coalesce(o.worst_u, 0) + CASE WHEN coalesce(o.dead, false) AND NOT {resume} THEN 0 ELSE coalesce(g, 0) END AS worst_u, coalesce(o.seen, 0) | CASE WHEN coalesce(o.dead, false) AND NOT {resume} THEN 0 ELSE coalesce(mk, 0) END AS seen, coalesce(o.dead, false) AND NOT ({resume} AND g IS NOT NULL) AS dead, o.queued, CASE WHEN NOT coalesce(o.dead, false) THEN gain.step END AS step, o.item IS NOT NULL AS known FROM old o FULL JOIN gain USING (query_id, item)),
kept AS (SELECT g.*, now.c, now.admit FROM grown g JOIN now USING (query_id) WHERE known OR now.admit),
prio AS (SELECT k.query_id, k.item, CAST(sum(CASE WHEN (k.seen >> h.ordinal) & 1 = 0 THEN h.high_u ELSE 0 END) AS BIGINT) AS more FROM kept k JOIN touch h ON h.query_id = k.query_id AND h.step = k.step GROUP BY ALL),
full_ AS (SELECT query_id, (1::BIGINT << (max(ordinal) + 1)) - 1 AS whole FROM q GROUP BY query_id),
ranked AS (SELECT k.query_id, k.c, k.item, k.worst_u, k.seen, k.dead, coalesce(k.worst_u + p.more, k.queued, 0) AS queued, k.worst_u + m.rest_u AS best_u, m.gap_u, f.whole, CASE WHEN NOT k.dead THEN row_number() OVER (PARTITION BY k.query_id, k.dead ORDER BY k.worst_u DESC, k.item) END AS rank FROM kept k JOIN full_ f USING (query_id) JOIN msk m ON m.query_id = k.query_id AND m.c = k.c AND m.seen = k.seen LEFT JOIN prio p ON p.query_id = k.query_id AND p.item = k.item),
ends AS (SELECT now.query_id, now.c, now.t, now.at_end, now.admit, count(*) FILTER (rank = {k}) = 1 AS enough, coalesce(max(worst_u) FILTER (rank = {k}), 0) AS min_k, coalesce(max(best_u) FILTER (rank > {k} AND r.seen <> whole), 0) AS out_u FROM now LEFT JOIN ranked r USING (query_id) GROUP BY ALL),
tests AS (SELECT e.*, CASE WHEN admit THEN v.rest_u ELSE 0 END AS virtual_u, v.gap_u AS cut0, greatest(CASE WHEN admit THEN v.rest_u ELSE 0 END, out_u) <= min_k AND enough AS met FROM ends e JOIN msk v ON v.query_id = e.query_id AND v.c = e.c AND v.seen = 0),
cand AS (SELECT r.query_id, r.item, r.worst_u, r.seen, r.best_u, r.queued, r.gap_u, t.min_k, t.min_k - r.gap_u AS cut FROM ranked r JOIN tests t USING (query_id) WHERE NOT r.dead AND r.rank > {k} AND r.seen <> r.whole AND t.enough AND NOT t.met),
failed AS (SELECT *, best_u <= min_k OR ({drops}) AS fails FROM cand),
heads AS (SELECT t.query_id, CASE WHEN h.best_u >= t.virtual_u THEN h.worst_u + h.gap_u ELSE t.cut0 END AS head_cut FROM tests t LEFT JOIN (SELECT query_id, best_u, worst_u, gap_u FROM cand QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY best_u DESC, worst_u DESC, item) = 1) h USING (query_id)),
left_ AS (SELECT query_id, count(*) FILTER (NOT fails) AS n_left, coalesce(max(queued) FILTER (NOT fails), 0) AS stale FROM failed GROUP BY query_id),
ctl AS (SELECT t.*, {admits} AS still, coalesce(n_left, 0) AS n_left, coalesce(stale, 0) AS stale, head_cut FROM tests t JOIN heads USING (query_id) LEFT JOIN left_ USING (query_id))
SELECT query_id, c, -1, 0, 0, false, 0, still, CASE WHEN met THEN 'threshold' {early} {empty} {stale} WHEN at_end THEN 'exhausted' ELSE '' END, t FROM ctl
UNION ALL SELECT r.query_id, r.c, r.item, r.worst_u, r.seen, r.dead OR coalesce(f.fails, false), r.queued, false, '', 0 FROM ranked r LEFT JOIN failed f USING (query_id, item))),
fin AS (SELECT query_id, c, reason, accesses FROM s WHERE item = -1 AND reason <> ''),
top AS (SELECT s.query_id, s.item, s.worst_u, s.seen, s.c, row_number() OVER (PARTITION BY s.query_id ORDER BY s.worst_u DESC, s.item) AS rank FROM s JOIN fin USING (query_id, c) WHERE s.item >= 0 AND NOT s.dead)
{columns.format(k=k)}"""


_ANSWERS = "SELECT query_id, rank, item AS item_id, worst_u, accesses, fin.reason AS stop_reason FROM top JOIN fin USING (query_id) WHERE rank <= {k}"


def _recursive(name: str, columns: str = _ANSWERS, **options) -> str:
    return _keyword("uniform").replace("WITH ", "WITH RECURSIVE ", 1) + "," + _strategy(name, columns, **options)



def _exact(scores: str, middle: str) -> str:
    return _keyword(scores) + "," + ",".join([_EVERY20, _STATE, _LAST, middle])


_RANKING = "rnk AS (SELECT query_id, item_id, true_u, row_number() OVER (PARTITION BY query_id ORDER BY true_u DESC, item_id) AS tr FROM (SELECT query_id, item_id, CAST(sum(score_u) AS BIGINT) AS true_u FROM feed GROUP BY ALL))"
_GOOD = """
row_ AS (SELECT r.query_id, r.rank, r.worst_u, t.tr, t.true_u, x.true_u AS exact_u FROM res r LEFT JOIN rnk t ON t.query_id = r.query_id AND t.item_id = r.item_id LEFT JOIN rnk x ON x.query_id = r.query_id AND x.tr = r.rank),
want AS (SELECT query_id, count(*) AS wanted FROM rnk WHERE tr <= 10 GROUP BY query_id),
good AS (SELECT query_id, round(CAST(count(*) FILTER (tr <= 10) AS DOUBLE) / any_value(wanted), 6) AS precision, round(avg(abs(rank - tr)), 6) AS rank_distance, round(avg(abs(true_u - exact_u)), 6) AS score_error, count(*) FILTER (tr <= 10) AS hits, any_value(wanted) AS wanted FROM row_ JOIN want USING (query_id) GROUP BY query_id)
"""


def _hist(cut: str = "") -> str:
    """Ten-cell histograms of the first lists of each Zipf-scored query, as cells with shares."""
    return _keyword("zipf") + f""",
cel AS (SELECT list_id, greatest(0, (score_u * 10 + 999999) // 1000000 - 1) AS c, count(*) AS f FROM lists GROUP BY ALL),
shr AS (SELECT list_id, c, CAST(f AS DOUBLE) / sum(f) OVER (PARTITION BY list_id) AS p FROM cel {cut})"""


_CONV2 = "cv AS (SELECT a.query_id, x.c + y.c AS cell, sum(x.p * y.p) AS p FROM q a JOIN q b ON a.query_id = b.query_id AND a.ordinal = 0 AND b.ordinal = 1 JOIN shr x ON x.list_id = a.list_id JOIN shr y ON y.list_id = b.list_id GROUP BY ALL)"
_CONV3 = "cv AS (SELECT a.query_id, x.c + y.c + z.c AS cell, sum(x.p * y.p * z.p) AS p FROM q a JOIN q b ON a.query_id = b.query_id AND a.ordinal = 0 AND b.ordinal = 1 JOIN q d ON d.query_id = a.query_id AND d.ordinal = 2 JOIN shr x ON x.list_id = a.list_id JOIN shr y ON y.list_id = b.list_id JOIN shr z ON z.list_id = d.list_id GROUP BY ALL)"


def _dense(cells: int) -> str:
    return f" SELECT query_id, r.c AS cell, round(coalesce(p, 0), 9) AS p FROM (SELECT DISTINCT query_id FROM cv) CROSS JOIN range({cells}) r(c) LEFT JOIN cv USING (query_id) WHERE cv.cell = r.c OR cv.cell IS NULL"


def _dense_of(cells: int) -> str:
    return f" SELECT k.query_id, k.c AS cell, round(coalesce(cv.p, 0), 9) AS p FROM (SELECT query_id, c FROM (SELECT DISTINCT query_id FROM cv), range({cells}) r(c)) k LEFT JOIN cv ON cv.query_id = k.query_id AND cv.cell = k.c"


_WANTED = """
wanted AS (SELECT query_id, CAST(least(20, count(DISTINCT item_id)) AS INT) AS k FROM q_keyword JOIN tf USING (list_id) GROUP BY query_id),
cell AS (SELECT query_id, k, CAST(i AS INT) AS r FROM wanted, range(21) x(i) WHERE i <= k)
"""
#: Logarithms of binomial coefficients, by sums of logarithms.
_PMF = """
f AS (SELECT i, coalesce(sum(ln(i::DOUBLE)) FILTER (i > 0) OVER (ORDER BY i), 0) AS s FROM range(21) r(i)),
pmf AS (SELECT query_id, k, r, round(exp(a.s - b.s - c.s + r * ln(0.9::DOUBLE) + (k - r) * ln(0.1::DOUBLE)), 9) AS p FROM cell JOIN f a ON a.i = k JOIN f b ON b.i = r JOIN f c ON c.i = k - r)
"""


def oracle_sql() -> dict[str, str]:
    text = "WITH " + _TEXT
    lists = ", lists AS (SELECT list_id, item_id, score_u, row_number() OVER (PARTITION BY list_id ORDER BY score_u DESC, item_id) AS pos FROM {}) SELECT * FROM lists"
    o = {f"lists_{s}": text + lists.format(f"sc_{s}") for s in ("tfidf", "uniform", "zipf")}
    o["lists_dice_genre"] = "WITH " + _dice(_TYPES, "ty") + " SELECT * FROM ty_l"
    o["lists_dice_cast"] = "WITH " + _dice(_SUPPLIERS, "su") + " SELECT * FROM su_l"
    o["lists_numeric"] = _preference() + " SELECT * FROM lists"
    o["lists_vector"] = _vector() + " SELECT * FROM lists"
    o["lists_catalogue"] = _catalogue() + " SELECT * FROM lists"
    o["lists_labelled"] = "SELECT 'quality' AS list_id, doc_id AS item_id, CAST(quality * 1000000 AS BIGINT) AS score_u FROM labels"
    o["lists_authority"] = """WITH h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages), hn AS (SELECT host, count(*) AS v FROM h GROUP BY host), hv AS (SELECT page_id, v FROM h JOIN hn USING (host)),
t AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS target FROM pages), tn AS (SELECT target, count(*) AS n FROM t GROUP BY target), tv AS (SELECT page_id, max(n) AS v FROM t JOIN tn USING (target) GROUP BY page_id)
SELECT 'host' AS list_id, page_id AS item_id, CAST(round(CAST(v AS DOUBLE) / (SELECT max(v) FROM hv) * 1000000) AS BIGINT) AS score_u FROM hv UNION ALL SELECT 'links', page_id, CAST(round(CAST(v AS DOUBLE) / (SELECT max(v) FROM tv) * 1000000) AS BIGINT) FROM tv"""
    o["lists_product"] = text + " SELECT list_id, item_id, CAST(round(ln(greatest(score_u / 1e6::DOUBLE, 0.001::DOUBLE) / 0.001::DOUBLE) * 1000000) AS BIGINT) AS score_u FROM sc_uniform"
    o["list_stats"] = text + " SELECT list_id, count(*) AS n, max(score_u) AS max_u, min(score_u) AS min_u FROM sc_tfidf GROUP BY list_id"
    o["list_histograms"] = _keyword() + ", cel AS (SELECT list_id, greatest(0, (score_u * 10 + 999999) // 1000000 - 1) AS cell, count(*) AS freq FROM lists GROUP BY ALL) SELECT k.list_id, k.cell, coalesce(freq, 0) AS freq FROM (SELECT list_id, c AS cell FROM (SELECT DISTINCT list_id FROM lists), range(10) r(c)) k LEFT JOIN cel ON cel.list_id = k.list_id AND cel.cell = k.cell"
    o["list_blocks_meta"] = _keyword() + " SELECT list_id, (pos - 1) // 64 AS block_no, min(pos) AS first_pos, max(score_u) AS hi_u, min(score_u) AS lo_u, count(*) AS n FROM lists GROUP BY ALL"
    loads = {"keyword": _keyword(), "expanded": _expanded(), "catalogue": _catalogue(), "preference": _preference(), "vector": _vector(), "passages": _passage("benchmark"), "turns": _passage("turns")}
    o |= {f"queries_{n}": sql + _QUERIES for n, sql in loads.items()}
    o |= {f"truth_{n}": sql + _TRUTH.format(agg="sum", k=10) for n, sql in (loads | {"uniform": _keyword("uniform"), "zipf": _keyword("zipf"), "events": _events()}).items()}
    o["truth_max"] = _keyword("uniform") + _TRUTH.format(agg="max", k=10)
    weighted = ", weighed AS (SELECT query_id, item_id, CASE WHEN ordinal = 0 THEN score_u ELSE CAST(round(score_u * (1.0::DOUBLE / (ordinal + 1))) AS BIGINT) END AS score_u FROM feed)"
    o["truth_weighted"] = _keyword("uniform") + weighted + _TRUTH.format(agg="sum", k=10).replace("FROM feed", "FROM weighed")
    product = ", prod AS (SELECT query_id, item_id, CAST(round(ln(greatest(score_u / 1e6::DOUBLE, 0.001::DOUBLE) / 0.001::DOUBLE) * 1000000) AS BIGINT) AS score_u FROM feed)"
    o["truth_product"] = _keyword("uniform") + product + _TRUTH.format(agg="sum", k=10).replace("FROM feed", "FROM prod")
    shown = "SELECT query_id, step, ordinal, item_id, score_u FROM {}"
    o["schedule_round_robin"] = _keyword() + " " + shown.format("feed")
    o["schedule_merged"] = _keyword() + ", m AS (SELECT query_id, ordinal, item_id, score_u, row_number() OVER (PARTITION BY query_id ORDER BY score_u DESC, ordinal, pos) AS step FROM feed) " + shown.format("m")
    at = _keyword() + "," + _AT60 + "," + _STATE
    o["state_worst_seen"] = at + " SELECT query_id, t, item_id, worst_u, seen FROM wst"
    o["state_highs"] = at + " SELECT query_id, t, ordinal, CAST(high_u AS BIGINT) AS high_u FROM hi"
    o["state_best"] = at + " SELECT query_id, t, seen, item_id, worst_u, best_u FROM bst"
    o["state_min_k"] = at + " SELECT query_id, t, CASE WHEN count(*) = 10 THEN min(worst_u) ELSE 0 END AS min_k_u FROM bst WHERE rank <= 10 GROUP BY ALL"
    o["state_groups"] = at + " SELECT query_id, t, seen, count(*) AS size, max(best_u) AS top_best_u FROM bst WHERE rank > 10 GROUP BY ALL"
    exact = _exact("zipf", _EXACT)
    o["exact_sorted_accesses"] = o["exact_sorted_kernel"] = exact + " SELECT query_id, accesses FROM acc"
    o["exact_sorted_topk"] = exact + " SELECT query_id, rank, item_id, worst_u FROM bst JOIN acc USING (query_id) WHERE t = accesses AND rank <= 10"
    o["exact_random_accesses"] = o["exact_random_kernel"] = _exact("zipf", _RANDOM) + " SELECT query_id, accesses, lookups FROM ran"
    o["unseen_only_accesses"] = _recursive("unseen_only", "SELECT query_id, accesses FROM fin", edges=False)
    o["unseen_only_topk"] = _recursive("unseen_only", "SELECT query_id, rank, item AS item_id, worst_u FROM top WHERE rank <= {k}", edges=False)
    o |= {f"{n}_uniform": _recursive(n) for n in ("grouped", "single_queue", "bounded", "unseen_only")}
    o |= {f"rounds_{n}": _recursive(n, period=200) for n in ("single_queue", "bounded")}
    zipf_truth = _keyword("zipf") + _TRUTH.format(agg="sum", k=10).replace("SELECT query_id, rank, item_id, true_u", "SELECT query_id, rank, true_u", 1)
    o |= {f"{s}_eps0": zipf_truth for s in ("grouped", "single_queue", "exact_sorted")}
    asked = at + ", mk AS (SELECT query_id, (CASE WHEN count(*) = 10 THEN min(worst_u) ELSE 0 END) / 1e6::DOUBLE AS d FROM bst WHERE rank <= 10 GROUP BY query_id), hx AS (SELECT query_id, ordinal, high_u / 1e6::DOUBLE AS h FROM hi)"
    o["pred_uniform1"] = asked + " SELECT query_id, round(CASE WHEN d / 2 >= h THEN 0.0 ELSE (h - d / 2) / h END, 6) AS p FROM mk JOIN hx USING (query_id) WHERE ordinal = 0"
    two = "CASE WHEN d <= 0 THEN 1.0 WHEN d >= a + b THEN 0.0 WHEN a = 0 THEN (CASE WHEN d >= b THEN 0.0 ELSE (b - d) / b END) WHEN d <= a THEN 1 - d * d / 2 / (a * b) WHEN d <= b THEN 1 - (d - a / 2) / b ELSE (a + b - d) * (a + b - d) / 2 / (a * b) END"
    o["pred_uniform2"] = asked + f" SELECT query_id, round({two}, 6) AS p FROM (SELECT query_id, d, least(x.h, y.h) AS a, greatest(x.h, y.h) AS b FROM mk JOIN hx x USING (query_id) JOIN hx y USING (query_id) WHERE x.ordinal = 0 AND y.ordinal = 1)"
    subsets = ", ss AS (SELECT query_id, z, sum(CASE WHEN (z >> ordinal) & 1 = 1 THEN h ELSE 0 END) AS x FROM hx, range(64) r(z) GROUP BY ALL), liv AS (SELECT query_id, sum(CASE WHEN h > 0 THEN 1 << ordinal ELSE 0 END) AS l, count(*) FILTER (h > 0) AS t, product(CASE WHEN h > 0 THEN h ELSE 1 END) AS vol, sum(h) AS total FROM hx GROUP BY query_id)"
    o["pred_uniform_exact"] = asked + subsets + " SELECT query_id, round(CASE WHEN d <= 0 THEN 1.0 WHEN d >= total THEN 0.0 ELSE least(1.0, greatest(0.0, 1 - f / (vol * CAST(factorial(CAST(t AS INT)) AS DOUBLE)))) END, 6) AS p FROM (SELECT query_id, d, l.t, l.vol, l.total, sum((CASE WHEN bit_count(z) % 2 = 1 THEN -1 ELSE 1 END) * pow(greatest(0.0::DOUBLE, d - x), l.t)) AS f FROM mk JOIN liv l USING (query_id) JOIN ss USING (query_id) WHERE (z & CAST(l AS BIGINT)) = z GROUP BY ALL)".replace("CAST(l AS BIGINT)", "CAST(l.l AS BIGINT)")
    cdf = "(SELECT least(1.0, coalesce(sum(exp(j * ln({r}) - {r} - lgamma(j + 1.0::DOUBLE))), 0)) FROM range(0, 60) r(j) WHERE j <= {k})"
    rates = ", al AS (SELECT list_id, CAST(sum(f * (9 - c)) AS DOUBLE) / sum(f) AS r FROM cel GROUP BY list_id), pr AS (SELECT a.query_id, x.r AS r0, y.r AS r1, x.r + y.r AS r, i * 100000 AS delta_u, CAST(ceil(round((2 - i / 10.0::DOUBLE) * 10, 9)) AS INT) - 1 AS k FROM q a JOIN q b USING (query_id) JOIN al x ON x.list_id = a.list_id JOIN al y ON y.list_id = b.list_id, range(1, 13) g(i) WHERE a.ordinal = 0 AND b.ordinal = 1)"
    over_sql = "SELECT query_id, delta_u, {0} AS upper, (1 - {1}) * (1 - {2}) AS within FROM pr".format(cdf.format(r="pr.r", k="pr.k"), cdf.format(r="pr.r0", k="3"), cdf.format(r="pr.r1", k="3"))
    o["pred_poisson_tail"] = _hist() + rates + f" SELECT query_id, delta_u, round(upper, 6) AS upper, round(CASE WHEN within <= 0 THEN 0.0 ELSE least(1.0, greatest(0.0, 1 - (1 - upper) / within)) END, 6) AS lower FROM ({over_sql})"
    o["pred_hist_conv2"] = _hist() + "," + _CONV2 + _dense_of(19)
    o["pred_hist_conv3"] = _hist() + "," + _CONV3 + _dense_of(28)
    over = "SELECT query_id, sum(CASE WHEN cell >= 4 THEN p ELSE 0 END) AS p FROM cv GROUP BY query_id"
    o["pred_hist_truncated"] = _hist("WHERE c < 6") + "," + _CONV2 + f" SELECT query_id, round(p, 9) AS p FROM ({over})"
    o["pred_undo"] = o["pred_hist_truncated"]
    mass = ", mas AS (SELECT list_id, sum(p) FILTER (c < 6) AS m FROM shr GROUP BY list_id)"
    o["pred_hist_lower"] = _hist() + "," + _CONV2 + mass + f" SELECT o.query_id, round(greatest(0.0, 1 - (1 - o.p) / (x.m * y.m)), 9) AS p FROM ({over}) o JOIN q a ON a.query_id = o.query_id AND a.ordinal = 0 JOIN q b ON b.query_id = o.query_id AND b.ordinal = 1 JOIN mas x ON x.list_id = a.list_id JOIN mas y ON y.list_id = b.list_id"
    low = ", mas AS (SELECT list_id, sum(p) FILTER (c < 5) AS m FROM shr GROUP BY list_id)"
    o["pred_max"] = _hist() + low + " SELECT a.query_id, round(1 - x.m * y.m, 9) AS p FROM q a JOIN q b ON a.query_id = b.query_id AND a.ordinal = 0 AND b.ordinal = 1 JOIN mas x ON x.list_id = a.list_id JOIN mas y ON y.list_id = b.list_id"
    results = "WITH " + _TEXT + "," + _WANTED
    o["precision_pmf"] = results + "," + _PMF + " SELECT query_id, k, r, p FROM pmf"
    o["expected_precision"] = results + "," + _PMF + " SELECT query_id, k, round(sum(p * r / k), 6) AS mean FROM pmf GROUP BY query_id, k"
    o["precision_tail_bound"] = results + ", b AS (SELECT query_id, k, r, r / CAST(k AS DOUBLE) AS s FROM cell WHERE r < k * 0.9::DOUBLE) SELECT query_id, k, r, round(exp(-2 * k * (0.9::DOUBLE - s) * (0.9::DOUBLE - s)), 9) AS hoeffding, round(exp(-k * CASE WHEN r = 0 THEN -ln(0.1::DOUBLE) ELSE s * ln(s / 0.9::DOUBLE) + (1 - s) * ln((1 - s) / 0.1::DOUBLE) END), 9) AS relative_entropy FROM b"
    good = "res AS (SELECT query_id, rank, item AS item_id, worst_u FROM top WHERE rank <= {k})," + _RANKING + "," + _GOOD
    of_unseen = lambda columns: _recursive("unseen_only", "SELECT * FROM fin", edges=False).rsplit("SELECT * FROM fin", 1)[0].rstrip() + "," + good.format(k=10) + columns
    o["measure_quality"] = of_unseen(" SELECT query_id, precision, precision AS recall, rank_distance, score_error FROM good")
    o["measure_macro_micro"] = of_unseen(" SELECT round(avg(precision), 6) AS macro, round(CAST(sum(hits) AS DOUBLE) / sum(wanted), 6) AS micro FROM good")
    sums = lambda middle, scores: _exact(scores, middle)
    o["measure_totals"] = f"SELECT 'exact_sorted' AS strategy, CAST(sum(accesses) AS BIGINT) AS accesses FROM ({sums(_EXACT, 'zipf')} SELECT accesses FROM acc) UNION ALL SELECT 'exact_random', CAST(sum(accesses) AS BIGINT) FROM ({sums(_RANDOM, 'zipf')} SELECT accesses FROM acc)"
    wide = lambda scores: f"SELECT '{scores}' AS scores, m, accesses FROM ({sums(_EXACT, scores)} SELECT accesses, (SELECT count(*) FROM q WHERE q.query_id = acc.query_id) AS m FROM acc)"
    o["measure_cube"] = f"SELECT scores, m, CAST(sum(accesses) AS BIGINT) AS accesses, count(*) AS queries FROM ({wide('uniform')} UNION ALL {wide('zipf')}) GROUP BY CUBE (scores, m)"
    o["lists_cosine"] = _cosine() + " SELECT * FROM lists"
    o["truth_cosine"] = _cosine() + _TRUTH.format(agg="sum", k=10)
    o["truth_authority"] = _authority() + _TRUTH.format(agg="sum", k=10)
    cell = "greatest(0, (score_u * 10 + 999999) // 1000000 - 1)"
    o["list_joint"] = _keyword() + f", a AS (SELECT query_id, item_id, {cell} AS c FROM feed WHERE ordinal = 0), b AS (SELECT query_id, item_id, {cell} AS c FROM feed WHERE ordinal = 1) SELECT query_id, coalesce(a.c, 0) AS a, coalesce(b.c, 0) AS b, count(*) AS n FROM a FULL JOIN b USING (query_id, item_id) GROUP BY ALL"
    o["list_equi_depth"] = _keyword() + " SELECT list_id, CAST(i AS INT) AS cell, CAST(edges[i + 1] AS BIGINT) AS edge_u FROM (SELECT list_id, quantile_disc(score_u, [0.25, 0.5, 0.75, 1.0]) AS edges FROM lists GROUP BY list_id), range(4) r(i)"
    o["list_neighbours"] = "SELECT p_partkey AS item_id, round(abs(p_retailprice - 1200), 6) AS distance FROM part ORDER BY abs(p_retailprice - 1200), p_partkey LIMIT 20"
    return o | _surrounding()


def _surrounding() -> dict[str, str]:
    return {
        "op_semi_anti": "WITH b AS (SELECT DISTINCT o_custkey FROM orders WHERE o_totalprice > 300000) SELECT c_mktsegment, nullif(count(*) FILTER (c_custkey IN (SELECT o_custkey FROM b)), 0) AS with_order, nullif(count(*) FILTER (c_custkey NOT IN (SELECT o_custkey FROM b)), 0) AS without_order FROM customer GROUP BY 1",
        "op_range_join": "SELECT band, count(*) AS parts FROM part JOIN range(20) r(band) ON p_retailprice BETWEEN 895 + 5 * band AND 905 + 5 * band GROUP BY band",
        "op_asof": "WITH k AS (SELECT event_type, row_number() OVER (ORDER BY event_type) AS i FROM (SELECT DISTINCT event_type FROM events)), a AS (SELECT * FROM events WHERE event_type = (SELECT event_type FROM k WHERE i = 1)), b AS (SELECT user_id, ts, max(value) AS v FROM events WHERE event_type = (SELECT event_type FROM k WHERE i = 2) GROUP BY ALL) SELECT event_id, round(v, 6) AS before FROM a ASOF LEFT JOIN b ON a.user_id = b.user_id AND a.ts >= b.ts",
        "op_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(round(l_quantity) AS BIGINT)) AS BIGINT) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
        "op_grouping_sets": "SELECT o_orderstatus, o_orderpriority, CAST(grouping(o_orderstatus) AS INT) AS all_status, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))",
        "op_pivot": "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1",
        "op_unpivot": "SELECT l_returnflag, s AS status, count(*) FILTER (lower(l_linestatus) = s) AS n FROM lineitem, (VALUES ('f'), ('o')) v(s) GROUP BY ALL",
        "op_window_frames": "WITH o AS (SELECT o_custkey, o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders) SELECT o_orderkey, lag(cents) OVER w AS before, CAST(sum(cents) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS 2 PRECEDING) AS BIGINT) AS last_three, CAST(dense_rank() OVER (PARTITION BY o_custkey ORDER BY cents DESC) AS INT) AS rank, CAST(ntile(3) OVER w AS INT) AS third FROM o WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)",
        "op_set_ops": "SELECT 'both' AS what, n FROM (SELECT c_nationkey AS n FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'customers', n FROM (SELECT DISTINCT c_nationkey AS n FROM customer EXCEPT SELECT s_nationkey FROM supplier)",
        "op_string": "SELECT p_partkey, upper(substr(p_name, 1, 5)) AS head, CAST(levenshtein(p_name, p_type) AS INT) AS distance, md5(p_brand) AS digest, regexp_replace(p_name, '[aeiou]', '', 'g') AS bare FROM part",
        "op_date": "SELECT CAST(year(o_orderdate) AS INT) AS year, CAST(quarter(o_orderdate) AS INT) AS quarter, count(*) AS n, CAST(max(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01')) AS INT) AS age FROM orders GROUP BY ALL",
        "op_recency": "SELECT 'recent' AS list_id, user_id AS item_id, CAST(round(exp(-(epoch_us(TIMESTAMP '2024-02-01') - epoch_us(max(ts))) / 86400e6::DOUBLE / 30.0::DOUBLE) * 1000000) AS BIGINT) AS score_u FROM events GROUP BY user_id",
        "op_array": "WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(round(CAST(x AS DOUBLE) * 1000) AS BIGINT)) AS v FROM embeddings) SELECT vec_id, CAST(list_sum(v) AS BIGINT) AS total, list_max(v) AS top, CAST(len(list_filter(v, lambda x: x > 0)) AS INT) AS positive, v[-1] AS last FROM v",
        "op_json": "SELECT event_type, CAST(sum(CAST(props->>'k' AS BIGINT)) AS BIGINT) AS k, count(props->>'k') AS n FROM events GROUP BY event_type",
        "op_group_limit": "SELECT o_custkey, CAST(r AS INT) AS r, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer)) WHERE r <= 2",
        "stream_tumbling": "SELECT time_bucket(INTERVAL 1 DAY, ts) AS day, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL",
        "stream_sliding": "SELECT time_bucket(INTERVAL 6 HOURS, ts) - k * INTERVAL 6 HOURS AS start, event_type, count(*) AS n FROM events, range(4) r(k) GROUP BY ALL",
        "stream_session": "WITH g AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOURS THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM g) SELECT user_id, min(ts) AS start, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM s GROUP BY user_id, s.s",
        "stream_list_stats": "SELECT event_type, CAST(least(9, floor(value / 50)) AS INT) AS cell, count(*) AS n FROM events GROUP BY ALL",
        "stream_static_join": "WITH s AS (SELECT user_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY user_id) SELECT event_type, count(*) AS n FROM events JOIN s USING (user_id) WHERE value * 100 * 20 > total GROUP BY event_type",
        "stream_dedup": "SELECT event_type, count(*) AS n FROM events GROUP BY event_type",
        **dict.fromkeys(("events_topk", "stream_stateful_topk"), "SELECT event_type, CAST(rank AS INT) AS rank, user_id, cents FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY cents DESC, user_id) AS rank FROM (SELECT event_type, user_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY ALL)) WHERE rank <= 5"),
    }
