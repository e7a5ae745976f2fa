"""Line dedup against brute force over all earlier documents."""

import random

from relmend.llm import line_dedup as ld


def _standing(rows, least=ld.BLOCK_WORDS):
    """Of each document the lines in a stretch of at least so many words that stands, line after line, in an earlier one."""
    facts = [(i, [" ".join(x.split()) for x in t.split("\n")] if t else []) for i, t in rows]
    out = {}
    for d, lines in facts:
        gone = set()
        for e, earlier in facts:
            if e < d:
                for a in range(len(lines)):
                    for b in range(a + 1, len(lines) + 1):
                        if sum(len(x.split()) for x in lines[a:b]) >= least and any(earlier[k : k + b - a] == lines[a:b] for k in range(len(earlier))):
                            gone.update(range(a, b))
        out[d] = sorted(gone)
    return out


def _all_pairs(rows):
    """What alignment alone deletes, over all pairs of documents."""
    facts = {i: ld.line_hashes(t) for i, t in rows}
    return {d: {j for e, (earlier, _) in facts.items() if e < d for j in ld.common_blocks(ld.patience(earlier, lines), n)} for d, (lines, n) in facts.items()}


def test_partners_beyond_the_nearest_are_met(docs):
    a, b, c = ("one two three four five", "six seven eight nine ten", "red green blue grey black")
    rows = [(1, "\n".join((a, b, c))), (2, a + "\nx"), (3, b + "\ny"), (4, c + "\nz"), (5, "\n".join((a, b, c)))] + [(i, f"other {i}") for i in range(10, 16)]
    got = {r.doc_id: r.gone for r in ld.repeated_lines(docs(rows)).collect()}
    assert got == _standing(rows) and got[5] == [0, 1, 2]


def test_all_earlier_documents_match_brute_force(docs):
    for seed in range(3):
        rnd = random.Random(seed)
        pool = [" ".join(f"w{k}" for _ in range(n)) for k, n in enumerate([0, 1, 1, 2, 3, 3, 4, 4, 5, 5, 6, 7, 9, 12, 15])]
        rows = []
        for i in range(90):
            row = [rnd.choice(pool) if rnd.random() < 0.8 else f"own {i} {rnd.random()}" for _ in range(rnd.randrange(9))]
            rows.append((i, "\n".join(["the top line everyone has here", "of every page"] * (rnd.random() < 0.7) + row)))
        rows += [(200 + i, rnd.choice(rows)[1]) for i in range(15)]
        got = {r.doc_id: r.gone for r in ld.repeated_lines(docs(rows)).collect()}
        assert got == _standing(rows)
        assert all(found <= set(got[d]) for d, found in _all_pairs(rows).items())


def test_what_all_documents_share_goes_from_all_but_the_first(docs):
    text = "a line of five words\nanother line of some words\nand a third one of more words"
    rows = [(i, text) for i in range(1, 6)]
    assert {r.doc_id: r.gone for r in ld.repeated_lines(docs(rows)).collect()} == {1: [], 2: [0, 1, 2], 3: [0, 1, 2], 4: [0, 1, 2], 5: [0, 1, 2]}


def test_blocks_that_change_places_go_too(docs):
    one, two = ("\n".join(f"{x} line {k} with seven words in it" for k in range(3)) for x in "ab")
    rows = [(1, f"{one}\nmiddle\n{two}"), (2, f"{two}\nother\n{one}")]
    assert {r.doc_id: r.gone for r in ld.repeated_lines(docs(rows)).collect()}[2] == [0, 1, 2, 4, 5, 6]


def test_rows_that_repeat_an_id_are_read_each_by_itself(spark):
    shared = "this line has seven words in it\nand this line has some more words"
    rows = [(1, shared, 0, "x"), (2, f"{shared}\nown", 1, "y"), (2, f"first\n{shared}", 2, "z"), (None, shared, 3, "n"), (2, None, 4, "q"), (2, f"{shared}\nown", 5, "y")]
    frame = spark.createDataFrame(rows, "doc_id long, text string, _id long, gone string")
    assert sorted((r.doc_id or 0, r.n_lines, tuple(r.gone)) for r in ld.repeated_lines(frame).collect()) == [(0, 2, ()), (1, 2, ()), (2, 0, ()), (2, 3, (0, 1)), (2, 3, (0, 1)), (2, 3, (1, 2))]
    out = ld.line_dedup(frame)
    assert out.columns == frame.columns and {r["_id"]: (r.text, r.gone) for r in out.collect()} == {0: (shared, "x"), 1: ("own", "y"), 2: ("first", "z"), 3: (shared, "n"), 4: (None, "q"), 5: ("own", "y")}
