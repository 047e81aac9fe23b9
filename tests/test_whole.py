"""Queries that once left part of their job out: the whole of it, and the old part where SQL has that only."""

from collections import defaultdict
from pathlib import Path

import duckdb
import pytest

from rankprobe import catalog, oracle
from rankprobe import workloads as W
from rankprobe.functions.predictors import uniform_tail_exact
from rankprobe.plans.query import bind

SMALL, LARGER = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
QUERIES, SQL = catalog.queries(), oracle.oracle_sql()


def connected(sf_dir):
    c = duckdb.connect()
    for p in Path(sf_dir).glob("*.parquet"):
        c.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    return c


@pytest.fixture(scope="module")
def con():
    return connected(SMALL)


def sql_rows(con, name, columns):
    result = con.execute(SQL[name])
    names = [d[0] for d in result.description]
    return {tuple(r[names.index(c)] for c in columns) for r in result.fetchall()}


def test_all_members_and_customers_take_part(spark, con):
    dice = [tuple(r) for r in QUERIES["lists_dice_cast"](spark, SMALL).select("list_id", "item_id", "score_u").collect()]
    suppliers = {str(n) for (n,) in con.execute("SELECT l_suppkey FROM (SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem) GROUP BY 1 HAVING count(*) >= 5").fetchall()}
    assert {x[0] for x in dice} == suppliers
    assert set(dice) == sql_rows(con, "lists_dice_cast", ("list_id", "item_id", "score_u"))
    limit = {tuple(r) for r in QUERIES["op_group_limit"](spark, SMALL).select("o_custkey", "r", "o_orderkey").collect()}
    buyers = {n for (n,) in con.execute("SELECT DISTINCT o_custkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer)").fetchall()}
    assert {x[0] for x in limit} == buyers and limit == sql_rows(con, "op_group_limit", ("o_custkey", "r", "o_orderkey"))


@pytest.mark.parametrize(("name", "ids"), [("passages", "SELECT item_id FROM benchmark"), ("turns", "SELECT conv_id FROM conversations WHERE role = 'user'")])
def test_every_passage_and_conversation_is_asked(spark, name, ids):
    con = connected(LARGER)
    asked = {tuple(r) for r in QUERIES[f"queries_{name}"](spark, LARGER).select("query_id", "ordinal", "list_id").collect()}
    assert {x[0] for x in asked} == {n for (n,) in con.execute(ids).fetchall()} and max(asked)[0] > 20
    assert asked == sql_rows(con, f"queries_{name}", ("query_id", "ordinal", "list_id"))
    ranked = {tuple(r) for r in QUERIES[f"truth_{name}"](spark, LARGER).select("query_id", "rank", "item_id", "true_u").collect()}
    assert {x[0] for x in ranked} == {x[0] for x in asked}
    assert ranked == sql_rows(con, f"truth_{name}", ("query_id", "rank", "item_id", "true_u"))


def brute_unseen(feed):
    """{query: (accesses, [(item, worst)])} of a scan in turn that tests the item not met yet."""
    lists = defaultdict(lambda: defaultdict(list))
    for r in feed:
        lists[r.query_id][r.ordinal].append((r.pos, r.item_id, r.score_u))
    out = {}
    for q, of in lists.items():
        steps = sorted((pos, o, item, u) for o, entries in of.items() for pos, item, u in entries)
        left, high, worst = {o: len(e) for o, e in of.items()}, {o: max(u for *_, u in e) for o, e in of.items()}, defaultdict(int)
        for n, (_, o, item, u) in enumerate(steps, 1):
            worst[item] += u
            left[o] -= 1
            high[o] = u if left[o] else 0
            best = sorted((-w, i) for i, w in worst.items())[: catalog.K]
            if n % catalog.PERIOD == 0 and len(best) == catalog.K and uniform_tail_exact(-best[-1][0] / 1e6, [h / 1e6 for h in high.values()]) < catalog.EPS:
                break
        out[q] = n, [(i, -w) for w, i in best]
    return out


def test_unseen_only_runs_queries_of_any_number_of_lists(spark, con):
    w = W.keyword(spark, SMALL, "uniform")
    want = brute_unseen(bind(w.lists, w.queries).collect())
    sizes = {r.query_id: r["count"] for r in w.queries.groupBy("query_id").count().collect()}
    assert max(sizes[q] for q in want) > 2
    accesses = {r.query_id: r.accesses for r in QUERIES["unseen_only_accesses"](spark, SMALL).collect()}
    assert accesses == {q: n for q, (n, _) in want.items()}
    found = {(r.query_id, r.rank, r.item_id, r.worst_u) for r in QUERIES["unseen_only_topk"](spark, SMALL).collect()}
    assert found == {(q, n, i, u) for q, (_, best) in want.items() for n, (i, u) in enumerate(best, 1)}
    assert found == sql_rows(con, "unseen_only_topk", ("query_id", "rank", "item_id", "worst_u"))
    quality = QUERIES["measure_quality"](spark, SMALL).collect()
    assert {r.query_id for r in quality} == set(want)


@pytest.mark.parametrize("kind", ["round_robin", "merged"])
def test_schedules_hold_every_entry(spark, con, kind):
    w = W.keyword(spark, SMALL)
    entries = defaultdict(list)
    for r in bind(w.lists, w.queries).collect():
        entries[r.query_id].append(((r.pos, r.ordinal) if kind == "round_robin" else (-r.score_u, r.ordinal, r.pos), r.ordinal, r.item_id, r.score_u))
    want = {(q, n, *x[1:]) for q, rows in entries.items() for n, x in enumerate(sorted(rows), 1)}
    assert max(n for _, n, *_ in want) > 100
    columns = ("query_id", "step", "ordinal", "item_id", "score_u")
    got = {tuple(r) for r in QUERIES[f"schedule_{kind}"](spark, SMALL).select(*columns).collect()}
    assert got == want
    assert got == sql_rows(con, f"schedule_{kind}", columns)
