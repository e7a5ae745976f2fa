import hashlib
import re
from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from relmend.llm import exact_dedup, mixing


def test_chunks_are_a_partition_and_shift_with_their_content():
    data = " ".join(f"token{i * i * 7919 % 100_003}" for i in range(9000)).encode()
    parts = list(exact_dedup.chunks(data))
    assert b"".join(parts) == data and max(map(len, parts)) <= exact_dedup.MOST
    again = list(exact_dedup.chunks(b"something else first " + data))
    assert len(set(parts) & set(again)) > 0.9 * len(set(parts)) > 30
    assert list(exact_dedup.chunks(b"")) == []


def test_exact_groups_match_brute_force(docs, odd_rows):
    rows = [*odd_rows, (9, "a  b"), (10, "a\tb"), (11, " a b"), (12, "a b ")]
    got = {(r.doc_id, r.text_sha256): r for r in exact_dedup.exact_groups(docs(rows)).collect()}
    groups = defaultdict(list)
    for r in rows:
        groups[re.sub("[\x20\x09-\x0d]+", " ", r[1] or "")].append(r[0])
    for text, ids in groups.items():
        sha, low = hashlib.sha256(text.encode()).hexdigest(), min((i for i in ids if i is not None), default=None)
        for i in ids:
            assert (got[i, sha].keep_id, got[i, sha].group_size) == (low, len(ids)) and got[i, sha].kept == (i == low)


def test_exact_dedup_keeps_columns_and_null_ids(docs, odd_rows):
    out = exact_dedup.exact_dedup(docs(odd_rows))
    assert out.columns == docs(odd_rows).columns
    assert sorted(r.doc_id or 0 for r in out.collect()) == [0, 1, 3, 4, 4, 5, 7, 8]
    assert exact_dedup.exact_dedup(docs([])).count() == 0


def test_chunk_store_verifies_its_identifiers(docs, odd_rows):
    store = exact_dedup.chunk_store(docs(odd_rows), identifier=exact_dedup.IDENTIFIERS[1]).collect()
    assert all(r.verified and hashlib.sha256(r.payload).digest() == bytes(r.chunk_id) for r in store)
    assert any(r.n_refs > 1 for r in store)


def test_identifiers_that_collide_are_found_out(docs, odd_rows):
    weak = lambda chunk: b"%d" % (len(chunk) % 2)
    rows = [*odd_rows, (9, "a  b"), (10, "a\tb"), (11, "xyz"), (13, "xyz")]
    want = sorted(map(str, exact_dedup.exact_groups(docs(rows)).collect()))
    assert any(not r.verified for r in exact_dedup.chunk_store(docs(rows), identifier=weak).collect())
    assert sorted(map(str, exact_dedup.exact_groups(docs(rows), identifiers=(weak, exact_dedup.IDENTIFIERS[1])).collect())) == want
    with pytest.raises(ValueError):
        exact_dedup.exact_groups(docs(rows), identifiers=(weak,))


def test_mixing_takes_any_column_names(spark):
    frame = spark.createDataFrame([(i, "a b c", f"s{i % 2}", i, "t") for i in range(20)], "doc_id long, text string, source string, mix_size long, mix_source string")
    out = mixing.mix(frame)
    assert out.columns == frame.columns and all(r.mix_size == r.doc_id and r.mix_source == "t" for r in out.collect())


def _filled(sizes, weights, budget, cap):
    target = {s: 0.0 for s in sizes}
    left, pool = budget * sum(sizes.values()), set(sizes)
    while pool and left > 1e-9:
        total, spare = sum(weights[s] for s in pool), 0.0
        for s in sorted(pool, key=str):
            share = left * weights[s] / total
            if target[s] + share >= cap * sizes[s]:
                spare += target[s] + share - cap * sizes[s]
                target[s] = cap * sizes[s]
                pool = pool - {s}
            else:
                target[s] += share
        left = spare
    return target


def test_targets_match_iterative_resharing(spark):
    sizes = {"a": 100, "b": 5000, "c": 40, "d": 9000, "e": 0, None: 700}
    names = ["a", "b", "c", "d", "e", None]
    weights = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    rows = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    got = {r.source: r.target for r in mixing.source_targets(rows).collect()}
    want = _filled(sizes, weights, 1.5, 2.0)
    assert all(abs(got[s] - want[s]) < 1e-6 * max(1, want[s]) for s in names)
    assert abs(sum(got.values()) - 1.5 * sum(sizes.values())) < 1e-6


def test_mix_repeats_rows_and_comes_near_its_targets(spark, docs, odd_rows):
    rows = [(i, "word " * (5 + i % 40), "en", "abcd"[i % 4] if i % 3 else "a") for i in range(4000)]
    out = mixing.with_copies(docs(rows)).groupBy("source").agg(F.sum(F.col("mix_size") * F.col("mix_copies")).alias("got"), F.first("mix_target").alias("want")).collect()
    assert all(abs(r.got - r.want) < 0.08 * r.want for r in out)
    mixed = mixing.mix(docs(rows))
    assert mixed.columns == docs(rows).columns
    assert mixed.groupBy("doc_id").count().agg(F.max("count")).first()[0] <= 2
    assert mixing.mix_digest(docs(odd_rows)).count() == len(odd_rows) and mixing.mix(docs([])).count() == 0
    assert sorted(map(str, mixing.mix(docs(odd_rows)).collect())) == sorted(map(str, mixing.mix(docs(odd_rows)).collect()))


def test_mixing_is_native(docs, odd_rows):
    plan = mixing.mix(docs(odd_rows))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
