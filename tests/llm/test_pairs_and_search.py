import random

import numpy as np
from pyspark.sql import functions as F

from relmend.llm import jaccard_join, line_dedup, topk


def _sets(rows):
    out = {}
    for i, text in rows:
        w = (text or "").encode().lower().split()
        out[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    return out


def _components(sets):
    low = {i: i for i in sets}
    find = lambda i: i if low[i] == i else find(low[i])
    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                low[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def _near(words, n_groups=12, seed=5):
    rnd, rows, i = random.Random(seed), [], 0
    common = words(60, 999)
    for g in range(n_groups):
        base = words(rnd.choice([7, 30, 80, 200]), g, 5000)
        for k in range(rnd.choice([1, 2, 6])):
            w = list(base)
            for _ in range(rnd.choice([0, 1, 1, 3])):
                w[rnd.randrange(len(w))] = f"x{rnd.randrange(10**6)}"
            if k % 4 == 3:
                w += common
            rows.append((i, " ".join(w)))
            i += 1
    return rows


def test_components_match_brute_force(docs, words):
    rows = _near(words) + [(900, None), (901, ""), (902, "a b"), (903, "A  B"), (904, "a b c"), (905, " ")]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.near_groups(docs(rows)).collect()}
    sets = _sets(rows)
    want = _components(sets)
    assert got == {i: (len(sets[i]), want[i]) for i in sets}


def test_near_copies_of_one_text_in_a_chain(docs, words):
    base = words(120, 3, 5000)
    rows = []
    for i in range(60):
        base = list(base)
        base[(i * 7) % 120] = f"y{i}"
        rows.append((i + 1, " ".join(base)))
    got = {r.doc_id: r.component_id for r in jaccard_join.near_groups(docs(rows)).collect()}
    assert got == _components(_sets(rows))


def test_crowded_tiles_and_small_blocks_lose_no_link(docs, words, monkeypatch):
    monkeypatch.setattr(jaccard_join, "CROWD", 3)
    monkeypatch.setattr(jaccard_join, "TILE", 8)
    rnd, base, rows = random.Random(11), words(90, 17, 5000), []
    for i in range(70):
        w = list(base)
        for _ in range(rnd.randrange(0, 5)):
            w[rnd.randrange(90)] = f"z{rnd.randrange(10**6)}"
        rows.append((i + 1, " ".join(w[: rnd.randrange(60, 91)])))
    got = {r.doc_id: r.component_id for r in jaccard_join.near_groups(docs(rows)).collect()}
    assert got == _components(_sets(rows)) and 1 < len(set(got.values())) < 70


def test_frequent_shingles_go_last_and_prefixes_still_meet():
    rnd = np.random.default_rng(1)
    for _ in range(200):
        pool = np.unique(rnd.integers(0, 2**63, 60, dtype=np.uint64))
        a, b = (np.sort(rnd.choice(pool, rnd.integers(30, 50), replace=False)) for _ in range(2))
        both = jaccard_join.overlap(a, b)
        assert both == len(set(a.tolist()) & set(b.tolist()))
        hot = np.sort(rnd.choice(pool, 20, replace=False))
        rank = rnd.permutation(20)
        if 100 * both >= 75 * (len(a) + len(b) - both):
            assert set(jaccard_join.prefix(a, hot, rank).tolist()) & set(jaccard_join.prefix(b, hot, rank).tolist())


def test_near_edge_rows(docs, odd_rows):
    out = jaccard_join.near_groups(docs(odd_rows)).collect()
    assert len(out) == len(odd_rows)
    by = {r.doc_id: r for r in out}
    assert by[None].component_id is None and by[6].component_id == 5 and by[1].n_shingles == 0
    assert jaccard_join.near_groups(docs([])).count() == 0
    assert {r.doc_id for r in jaccard_join.near_dedup(docs(odd_rows)).collect()} == {1, 2, 3, 4, 5, 7, 8, None}


def test_top_k_matches_brute_force(spark):
    rnd = random.Random(2)
    rows = [(i, [rnd.choice([0.0, 0.5, -0.25, rnd.uniform(-1, 1)]) for _ in range(6)]) for i in range(0, 900)]
    rows += [(1000, None), (1001, [None] * 6), (1100, [float("nan")] * 6), (1200, [float("inf")] + [0.0] * 5), (1300, [1e20] * 6), (None, [1.0] * 6)]
    frame = spark.createDataFrame([(i, v, 0) for i, v in rows], "vec_id long, embedding array<float>, label int").repartition(3)
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk.top_k_digest(frame.where("vec_id is null or vec_id < 1300")).collect()}
    good = {r.vec_id: [int(np.floor(1024 * float(x))) for x in r.embedding] for r in frame.where("vec_id < 1000").collect()}
    want = {}
    for q in good:
        if q % 100 == 0:
            scored = sorted((-sum(a * b for a, b in zip(good[q], good[c], strict=True)), c) for c in good if c != q)[:10]
            want |= {(q, n): (c, -s) for n, (s, c) in enumerate(scored, 1)}
    assert got == want
    assert topk.top_k_digest(frame.limit(0)).count() == 0


def test_vectors_of_any_length_take_part(spark):
    rows = [(i, [((i * 7 + k) % 11 - 5) / 8 for k in range(1 + i % 4)]) for i in range(120)] + [(200, []), (300, None)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk.top_k_digest(frame).collect()}
    good = {i: [int(np.floor(1024 * x)) for x in v] for i, v in rows if v is not None}
    for q in (0, 100, 200):
        order = sorted((-sum(a * b for a, b in zip(good[q], good[c], strict=False)), c) for c in good if c != q)
        assert [got[q, n] for n in range(1, 11)] == [(c, -s) for s, c in order[:10]]


def test_accumulation_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(topk, "QUERIES", 3)
    monkeypatch.setattr(topk, "CANDIDATES", 40)
    frame = spark.range(200).select(F.col("id").alias("vec_id"), F.array(*[(F.pmod(F.col("id") * k, F.lit(17)) / 17 - 0.5).cast("float") for k in (1, 3, 5, 7)]).alias("embedding"))
    got = topk.top_k_digest(frame, every=10, k=4).collect()
    assert len(got) == 20 * 4 and len({(r.query_id, r.rank) for r in got}) == 80
    v = {r.vec_id: [int(np.floor(1024 * float(x))) for x in r.embedding] for r in frame.collect()}
    for r in got:
        order = sorted((-sum(a * b for a, b in zip(v[r.query_id], v[c], strict=True)), c) for c in v if c != r.query_id)
        assert order[r["rank"] - 1] == (-r.score, r.vec_id)


def test_patience_finds_common_subsequence():
    a, b = list("abcxdefg"), list("zabcdefyg")
    pairs = line_dedup.patience(a, b)
    assert all(a[i] == b[j] for i, j in pairs) and [a[i] for i, _ in pairs] == list("abcdefg")
    assert line_dedup.patience([], [1]) == [] and line_dedup.patience([1, 1], [1, 1]) == [(0, 0), (1, 1)]


def test_line_dedup_deletes_from_the_later_document(docs, odd_rows):
    passage = "this is a passage of more than twelve words that stands in several documents\nand it has a second line too"
    rows = [(1, f"alpha first line here\n{passage}\nomega"), (2, f"another opening line stands\n{passage}\nclosing words only here"), (3, "a clean document of its own\nwith lines of its own"), (4, "short\nshared"), (5, "short\nshared"), *[(10 + i, f"copy {passage}") for i in range(9)], *[(40 + i, f"clean line number {i} here\nand number {i} again here") for i in range(12)]]
    got = {r.doc_id: r.text for r in line_dedup.line_dedup(docs(rows)).collect()}
    assert got[1] == rows[0][1] and got[3] == rows[2][1] and got[5] == "short\nshared"
    assert got[2] == "another opening line stands\nclosing words only here" and got[10] == rows[5][1]
    assert [got[10 + i] for i in range(1, 9)] == [""] * 8
    out = line_dedup.line_dedup(docs(odd_rows))
    assert out.count() == len(odd_rows) and out.columns == docs(odd_rows).columns
    assert line_dedup.repeated_lines(docs([])).count() == 0
