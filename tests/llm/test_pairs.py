"""Near duplicates, line dedup and decontamination against brute force, and on awkward rows."""

from collections import defaultdict

import numpy as np
import pandas as pd

from rankprobe.llm import decontaminate, lines, neardup
from rankprobe.llm.shingles import band_keys, fast_sketches, shingle_set

SMALL = "/root/testdata/sf0.001"


def words_of(text):
    return (text or "").encode().lower().split()


def brute_components(rows):
    sets = {}
    for i, t in rows:
        w = words_of(t)
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                n = len(sets[a] & sets[b])
                if 100 * n >= 75 * (len(sets[a]) + len(sets[b]) - n):
                    x, y = find(a), find(b)
                    root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def check_components(spark, rows):
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    want = brute_components(rows)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got) and len(got) == len(rows)


def test_near_duplicates_match_brute_force(spark):
    docs = pd.read_parquet(f"{SMALL}/documents.parquet")
    check_components(spark, list(zip(docs.doc_id.tolist(), docs.text, strict=True)))


def test_chains_and_large_groups(spark, monkeypatch):
    """Families around the bound, more members than a small bucket, compared in several blocks."""
    monkeypatch.setattr(neardup, "SMALL", 4)
    monkeypatch.setattr(neardup, "BLOCK", 8)
    r = np.random.default_rng(0)
    rows, base = [], [f"w{i}" for i in range(120)]
    for n in range(60):  # each differs from the base, and more from its siblings
        w = list(base)
        for p in r.choice(120, 3, replace=False):
            w[p] = f"n{n}_{p}"
        rows.append((n + 10, " ".join(w)))
    for n in range(40):  # a shared passage with texts of their own: similar but not linked
        rows.append((n + 200, " ".join(base[:60]) + " " + " ".join(f"o{n}_{i}" for i in range(25))))
    chain = [f"c{i}" for i in range(60)]
    for n in range(8):  # neighbours link, ends do not
        rows.append((n + 300, " ".join(chain[n * 4 :] + [f"t{n}_{i}" for i in range(2)])))
    check_components(spark, rows)


def test_near_duplicates_on_awkward_rows(spark, edge, nothing):
    got = neardup.near_duplicates(edge).collect()
    assert len(got) == edge.count()
    by = defaultdict(set)
    for r in got:
        by[r.doc_id].add((r.n_shingles, r.component_id, r.kept))
    assert by[1] == {(15, 1, True)} and by[2] == {(15, 1, False)} and {x[1:] for x in by[3]} == {(1, False)}
    assert by[4] == {(0, 4, True)} and by[5] == {(0, 5, True)} and by[10] == {(0, 10, True)} and by[None] == {(5, None, True)}
    assert {x[1] for x in by[6]} == {6} and neardup.near_duplicates(nothing).count() == 0
    kept = neardup.without_near_duplicates(edge)
    rows = kept.collect()
    assert kept.columns == edge.columns and 2 not in {r.doc_id for r in rows}
    # the other text of document 3 is no copy, and of the repeated rows one stays
    assert [r.text for r in rows if r.doc_id == 3] == ["twice the same identifier with another text in this row"]
    assert [r.doc_id for r in rows].count(6) == 1 and len(rows) == edge.count() - 3
    assert neardup.without_near_duplicates(nothing).count() == 0


def test_ids_with_several_texts(spark):
    """An id's texts are one node of the search; the stage goes by texts and loses none."""
    a, b, c = ("".join(f"{x}{i} " for i in range(20)) for x in "abc")
    table = lambda rows: spark.createDataFrame(rows, "doc_id long, text string")
    got = lambda rows: sorted((r.doc_id, r.component_id, r.kept) for r in neardup.near_duplicates(table(rows)).collect())
    left = lambda rows: sorted((r.doc_id, r.text) for r in neardup.without_near_duplicates(table(rows)).collect())
    bridge = [(3, a), (5, a), (5, b), (7, b)]
    assert got(bridge) == [(3, 3, True), (5, 3, False), (5, 3, False), (7, 3, False)]
    assert left(bridge) == [(3, a), (5, b)]
    unique = [(1, a), (2, a), (2, b)]
    assert got(unique) == [(1, 1, True), (2, 1, False), (2, 1, False)]
    assert left(unique) == [(1, a), (2, b)]
    chain = [(9, a), (9, b), (8, b), (8, c), (4, c), (4, None), (6, "")]
    assert got(chain) == [(4, 4, True), (4, 4, True), (6, 6, True), (8, 4, False), (8, 4, False), (9, 4, False), (9, 4, False)]


def test_copies_without_an_id(spark):
    """Rows without a doc_id link nothing in the search, but the stage keeps one text of a group."""
    a, b = ("".join(f"{x}{i} " for i in range(20)) for x in "ab")
    docs = spark.createDataFrame([(None, a), (None, a), (None, b), (4, a), (4, a), (None, None), (None, None)], "doc_id long, text string")
    got = neardup.near_duplicates(docs).collect()
    assert sorted((r.doc_id or 0, r.component_id or 0, r.kept) for r in got) == [(0, 0, True)] * 5 + [(4, 4, True)] * 2
    left = [(r.doc_id, r.text) for r in neardup.without_near_duplicates(docs).collect()]
    assert len(left) == 4 and left.count((None, None)) == 2 and (4, a) in left and (None, b) in left


def test_sketch_estimates_similarity():
    a, b = shingle_set(" ".join(f"w{i}" for i in range(400)).encode()), shingle_set(" ".join(f"w{i}" for i in range(100, 500)).encode())
    s = fast_sketches([a, b, a[:1]], 96)
    true = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
    assert abs((s[0] == s[1]).mean() - true) < 0.15 and band_keys(s, 32, 3).shape == (3, 32)
    assert (s != np.iinfo(np.uint64).max).all()  # every coordinate is filled, even for a set of one


def brute_lines(spark, rows):
    keys = {r.doc_id: r.k for r in spark.createDataFrame(rows, "doc_id long, text string").selectExpr("doc_id", "xxhash64(text) k").collect()}
    first, found = {}, []
    for i, t in rows:
        for k, line in enumerate((t or "").split("\n")):
            if len(line) >= lines.LEAST and not line.isspace():
                at = (i, keys[i], k)
                found.append((line, at))
                first[line] = min(first.get(line, at), at)

    def near(a, b):
        if abs(len(a) - len(b)) > 1 or min(len(a), len(b)) < lines.FUZZY:
            return False
        p = 0
        while p < min(len(a), len(b)) and a[p] == b[p]:
            p += 1
        return a[p + 1 :] == b[p + 1 :] or a[p:] == b[p + 1 :] or a[p + 1 :] == b[p:]

    gone = {a for a in first if any(first[b] < first[a] and near(a, b) for b in first)}
    out = defaultdict(list)
    for line, at in found:
        if line in gone or at != first[line]:
            out[at[0]].append(at[2])
    return dict(out)


def test_line_dedup_matches_brute_force(spark):
    r = np.random.default_rng(1)
    base = ["".join(r.choice(list("abcd e"), 40)) for _ in range(12)]
    rows = []
    for i in range(60):
        text = []
        for _ in range(5):
            line = list(base[r.integers(12)])
            p, kind = r.integers(40), r.integers(5)
            if kind == 0:
                line[p] = "z"
            elif kind == 1:
                del line[p]
            elif kind == 2:
                line.insert(p, "y")
            text.append("".join(line)[: 40 if kind < 4 else 15])
        rows.append((i, "\n".join(text)))
    got = {x.doc_id: x.removed for x in lines.removed_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_lines(spark, rows)


def test_short_lines_are_deduplicated(spark):
    """Exact repeats of any length go, one edit counts from ten code points on, blank lines stay."""
    rows = [(1, "x\nEnd.\n\n \nWith to to."), (2, "End.\n\n \nWith, to to.\ny"), (3, "x\nend.\nx")]
    got = {x.doc_id: x.removed for x in lines.removed_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {2: [0, 3], 3: [0, 2]} == brute_lines(spark, rows)


def test_line_dedup_on_awkward_rows(edge, nothing):
    out = lines.without_repeated_lines(edge)
    rows = out.collect()
    assert out.columns == edge.columns and len(rows) == edge.count()
    texts = defaultdict(list)
    for r in rows:
        texts[r.doc_id].append(r.text)
    assert texts[2] == [""] and texts[5] == [None] and texts[4] == [""] and texts[6] == ["repeated row"] * 2
    assert texts[3][0] != texts[3][1] and "" in texts[3]  # one edit away from document 1, in both lines
    assert lines.without_repeated_lines(nothing).count() == 0


def test_planted_passages_are_found(spark):
    bench = pd.read_parquet(f"{SMALL}/benchmark.parquet")
    docs = pd.read_parquet(f"{SMALL}/documents.parquet")
    index = decontaminate.GramIndex(list(zip(bench.item_id.tolist(), bench.text, strict=True)))
    r = np.random.default_rng(3)
    for n in range(60):
        item = int(r.integers(len(bench)))
        text = list(bench.text[item])
        for _ in range(int(r.integers(0, max(1, index.edits[item] // 2)))):
            text[int(r.integers(len(text)))] = "#"
        whole = docs.text[n][:200] + "\n" + "".join(text).upper() + " " + docs.text[n + 60][:300]
        assert (bench.item_id[item]) in {m[1] for m in index.matches([whole])}
    clean = [t for t in docs.text if not any(b in t for b in bench.text)]
    assert not [m for m in index.matches(clean) if m[4] == 0 and bench.text[m[1]].lower() not in clean[m[0]].lower()]


def test_items_cut_at_either_end_of_a_text_are_found():
    """Up to the allowed edits may be missing where the first or a later text of a batch begins or ends."""
    bench = pd.read_parquet(f"{SMALL}/benchmark.parquet")
    index = decontaminate.GramIndex(list(zip(bench.item_id.tolist(), bench.text, strict=True)))
    for item in range(0, len(index.ids), 7):
        whole = "".join(map(chr, index.codes[item]))
        for cut in range(1, int(index.edits[item]) + 1):
            head, tail = whole[cut:], whole[:-cut]
            texts = [head + " 0123456789", "9876543210 " + whole[:cut], head, "", "9876543210 " + tail, tail]
            found = {m[0]: m for m in index.matches(texts) if m[1] == index.ids[item]}
            assert set(found) == {0, 2, 4, 5}, (item, cut)
            assert all(0 <= a < b <= len(texts[n]) and edits <= cut for n, _, a, b, edits in found.values())


def test_passages_equal_an_exhaustive_alignment():
    """Least edits of each item against every place of a text, by the full table of edits."""
    r = np.random.default_rng(5)
    items = [(n, "".join(r.choice(list("abcdefgh "), 60)).strip()) for n in range(4)]
    index = decontaminate.GramIndex(items)

    def least(pattern, text):
        row = np.zeros(len(text) + 1, int)  # a passage may begin anywhere
        for i, c in enumerate(pattern, 1):
            now = np.empty_like(row)
            now[0] = i
            for j, x in enumerate(text, 1):
                now[j] = min(row[j] + 1, now[j - 1] + 1, row[j - 1] + (c != x))
            row = now
        return int(row.min())

    for _ in range(25):
        item = int(r.integers(len(items)))
        text = list(items[item][1])
        for _ in range(int(r.integers(0, 9))):
            p, kind = int(r.integers(len(text))), int(r.integers(3))
            text[p : p + 1] = [[], [text[p], "z"], ["z"]][kind]
        whole = "".join(r.choice(list("mnopq "), 40)) + "".join(text) + "".join(r.choice(list("mnopq "), 40))
        folded = "".join(map(chr, decontaminate.folded(whole)[0]))
        found = {m[1]: m[4] for m in index.matches([whole])}
        for n, i in enumerate(index.ids):
            pattern = "".join(map(chr, index.codes[n]))
            edits = least(pattern, folded)
            assert (i in found) == (edits <= index.edits[n]) and (i not in found or found[i] == edits)


def test_decontamination_on_awkward_rows(spark, edge, nothing):
    bench = spark.createDataFrame([(1, "A second line that is long enough to match."), (2, None), (None, "x"), (3, "short"), (4, "")], "item_id long, text string")
    hits = decontaminate.contaminated(edge, bench).collect()
    assert sorted((h.doc_id, h.item_id, h.edits) for h in hits) == [(1, 1, 0), (2, 1, 0), (3, 1, 1)]
    assert all(h.start == 50 for h in hits)
    kept = decontaminate.without_benchmark(edge, bench)
    assert kept.columns == edge.columns and kept.count() == edge.count() - 3
    assert decontaminate.contaminated(nothing, bench).count() == 0 and decontaminate.contaminated(edge, bench.where("false")).count() == 0
