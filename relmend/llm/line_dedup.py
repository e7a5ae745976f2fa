"""Line dedup by pairwise alignment of overlapping documents.

A common block is a stretch of lines with enough words that stands in both documents, line after line. Each is made of
smallest runs: from each line on, or up to it, as few lines as have enough words. Such runs are far rarer than their single
lines, so documents are found by the hashes of their lines' runs: for each run a later document meets the first one that
holds it. Such a pair is aligned by patience diff on line hashes, and common blocks are deleted from the later document; a
block that moved, and so crosses the alignment, is aligned by itself.

So a line goes exactly where a smallest run around it stands in an earlier document. A document meets at most as many
others as it has runs, a group of m copies makes m - 1 pairs, and only lines of shared runs move with a pair.
"""

from __future__ import annotations

from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.llm.names import free
from relmend.scratch import keep, release

BLOCK_WORDS = 12


def line_hashes(text: str | None) -> tuple[list[int], list[int]]:
    """Hash and word count of each line of a whole text; white space within a line does not count, null has no lines."""
    rows = [(line.split()) for line in text.encode().split(b"\n")] if text else []
    return [xxhash.xxh3_64_intdigest(b" ".join(r)) - 2**63 for r in rows], [len(r) for r in rows]


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Pairs (i, j) of equal lines in both orders: unique common lines by longest rising run, then outwards and between."""
    out, todo = [], [(0, len(a), 0, len(b))]
    while todo:
        a0, a1, b0, b1 = todo.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            out.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            out.append((a1, b1))
        if a0 >= a1 or b0 >= b1:
            continue
        na, nb = Counter(a[a0:a1]), Counter(b[b0:b1])
        where = {x: j for j, x in enumerate(b[b0:b1], b0) if nb[x] == 1}
        unique = [(i, where[a[i]]) for i in range(a0, a1) if na[a[i]] == 1 and a[i] in where]
        tails, heads, back = [], [], []
        for n, (_, j) in enumerate(unique):
            at = bisect_left(tails, j)
            tails[at:at + 1], heads[at:at + 1] = [j], [n]
            back.append(heads[at - 1] if at else -1)
        anchors, n = [], heads[-1] if heads else -1
        while n >= 0:
            anchors.append(unique[n])
            n = back[n]
        pi, pj = a0, b0
        for i, j in reversed(anchors):
            todo.append((pi, i, pj, j))
            out.append((i, j))
            pi, pj = i + 1, j + 1
        if anchors:
            todo.append((pi, a1, pj, b1))
    return sorted(out)


def common_blocks(pairs: list[tuple[int, int]], n_words: list[int], least: int = BLOCK_WORDS) -> list[int]:
    """Lines of the later document in runs of aligned lines that hold ``least`` words together."""
    out, run = [], []
    for n, (i, j) in enumerate(pairs):
        if n and (i, j) != (pairs[n - 1][0] + 1, pairs[n - 1][1] + 1):
            out += run if sum(n_words[x] for x in run) >= least else []
            run = []
        run.append(j)
    return out + (run if sum(n_words[x] for x in run) >= least else [])


def smallest_runs(n_words: list[int], least: int = BLOCK_WORDS) -> set[tuple[int, int]]:
    """(first, end) of the shortest runs of ``least`` words from each line on, and up to each line: a block of that many words is made of them."""
    out, first, end, total = set(), 0, 0, 0
    for first in range(len(n_words)):
        while end < len(n_words) and total < least:
            total += n_words[end]
            end += 1
        if total < least:
            break
        out.add((first, end))
        total -= n_words[first]
    first, total = 0, 0
    for end, n in enumerate(n_words, 1):
        total += n
        while total - n_words[first] >= least:
            total -= n_words[first]
            first += 1
        if total >= least:
            out.add((first, end))
    return out


def _hash(run: list[int]) -> int:
    return xxhash.xxh3_64_intdigest(np.array(run, np.int64).tobytes()) - 2**63


def run_keys(lines: list[int], n_words: list[int], least: int = BLOCK_WORDS) -> dict[tuple[int, int], int]:
    """Hash of each smallest run, by its place."""
    return {(a, b): _hash(lines[a:b]) for a, b in smallest_runs(n_words, least)}


def signature(lines: list[int], n_words: list[int], shared: set[int]) -> tuple[list[int | None], list[int], list[int]]:
    """Lines of shared runs, with each stretch of other lines between as one null; their positions, and their words."""
    mine: set[int] = set()
    for (a, b), key in run_keys(lines, n_words).items():
        if key in shared:
            mine.update(range(a, b))
    out, at = [], []
    for i, x in enumerate(lines):
        if i in mine or not out or out[-1] is not None:
            out.append(x if i in mine else None)
            at.append(i)
    return out, at, [0 if x is None else n_words[i] for x, i in zip(out, at, strict=True)]


def gone_lines(earlier: list[int | None], later: list[int | None], n_words: list[int]) -> list[int]:
    """Places in ``later`` that fall to ``earlier``: aligned blocks, then runs of both that the alignment crosses."""
    apart = lambda items, side: [(side, i) if x is None else x for i, x in enumerate(items)]
    gone = set(common_blocks(patience(apart(earlier, 0), apart(later, 1)), n_words))
    whole = {n: set() for n in {b - a for a, b in smallest_runs(n_words)}}
    for n, found in whole.items():
        found.update(tuple(earlier[i : i + n]) for i in range(len(earlier) - n + 1))
    for a, b in smallest_runs(n_words):
        run = tuple(later[a:b])
        if None not in run and not gone.issuperset(range(a, b)) and run in whole[b - a]:
            gone.update(range(a, b))
    return sorted(gone)


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [line_hashes(t.as_py()) for t in batch.column(2)]
        keys = [sorted(set(run_keys(*r).values())) for r in rows]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([h for h, _ in rows], pa.list_(pa.int64())), pa.array([n for _, n in rows], pa.list_(pa.int32())), pa.array(keys, pa.list_(pa.int64()))], ["doc_id", "version", "lines", "n_words", "runs"])


def _signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [signature(*(batch.column(i)[k].as_py() for i in (2, 3)), set(batch.column(4)[k].as_py())) for k in range(len(batch))]
        columns = [pa.array([r[i] for r in rows], pa.list_(t)) for i, t in enumerate((pa.int64(), pa.int32(), pa.int32()))]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *columns, batch.column(5)], ["doc_id", "version", "signature", "at", "words", "partners"])


def _aligned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        gone = [[at[i] for i in gone_lines(a, b, n)] for a, b, at, n in zip(*(batch.column(i).to_pylist() for i in range(2, 6)), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(gone, pa.list_(pa.int32()))], ["doc_id", "version", "gone"])


def repeated_lines(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, version, n_lines, n_partners, gone): the positions of the lines to delete, ascending, for each row.

    The earlier document is the one of the smaller doc_id. Rows that repeat a doc_id are read each by itself (``version`` is
    the hash of the text) and are no partners of each other; rows without a doc_id have no partner. Null and empty texts have
    no lines. ``n_partners`` counts the earlier documents that a row was aligned with. An empty table gives no rows.
    """
    source = docs.select(F.col(key).cast("long").alias("doc_id"), F.xxhash64(F.col(text)).alias("version"), F.col(text).alias("text"))
    facts = keep(source.mapInArrow(_facts, "doc_id long, version long, lines array<long>, n_words array<int>, runs array<long>"), "lines")
    runs = facts.where("doc_id is not null").select("doc_id", "version", F.explode("runs").alias("run"))
    firsts = runs.groupBy("run").agg(F.min(F.struct("doc_id", "version")).alias("first"), F.max("doc_id").alias("last")).where("first.doc_id < last")
    firsts = keep(firsts.select(F.col("run").bitwiseXOR(F.lit(1)).alias("k"), "first"), "firsts")
    # the key is rebuilt, so both sides are dealt anew and a run that a third of all documents hold can be split
    met = runs.withColumn("k", F.col("run").bitwiseXOR(F.lit(1))).join(firsts, "k")
    others = F.collect_set(F.when(F.col("first.doc_id") < F.col("doc_id"), F.col("first")))
    mine = met.groupBy("doc_id", "version").agg(F.collect_set("run").alias("shared"), others.alias("partners"))
    one = facts.drop("runs").dropDuplicates(["doc_id", "version"]).join(mine, ["doc_id", "version"])
    signatures = keep(one.select("doc_id", "version", "lines", "n_words", "shared", "partners").mapInArrow(_signatures, "doc_id long, version long, signature array<long>, at array<int>, words array<int>, partners array<struct<doc_id: long, version: long>>"), "signatures")
    earlier = signatures.select(F.col("doc_id").alias("p"), F.col("version").alias("pv"), F.col("signature").alias("earlier"))
    pairs = signatures.select("doc_id", "version", "signature", "at", "words", F.explode("partners").alias("x"))
    both = pairs.join(earlier, (F.col("x.doc_id") == F.col("p")) & (F.col("x.version") == F.col("pv"))).select("doc_id", "version", "earlier", "signature", "at", "words")
    gone = both.mapInArrow(_aligned, "doc_id long, version long, gone array<int>").groupBy("doc_id", "version").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("gone")))).alias("gone"), F.count("*").alias("n_partners"))
    out = keep(facts.select("doc_id", "version", F.size("lines").alias("n")).join(gone, ["doc_id", "version"], "left"), "gone")
    release(facts, firsts, signatures)
    return out.select("doc_id", "version", F.col("n").cast("long").alias("n_lines"), F.coalesce("n_partners", F.lit(0)).cast("long").alias("n_partners"), F.coalesce("gone", F.array().cast("array<int>")).alias("gone"))


def line_dedup(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with the repeated lines deleted from ``text``; rows and columns stay, null texts too."""
    id_, version, gone = free(docs.columns, "id", "version", "gone")
    found = repeated_lines(docs, key, text).where(F.size("gone") > 0).select(F.col("doc_id").alias(id_), F.col("version").alias(version), F.col("gone").alias(gone)).distinct()
    lines = F.split(F.col(text), "\n", -1)
    cut = F.array_join(F.filter(lines, lambda x, i: ~F.array_contains(F.col(gone), i)), "\n")
    out = docs.join(found, (docs[key].cast("long") == found[id_]) & (F.xxhash64(docs[text]) == found[version]), "left")
    return out.select(*[(F.when(F.col(gone).isNotNull(), cut).otherwise(F.col(text)).alias(text) if c == text else F.col(f"`{c}`")) for c in docs.columns])


def line_digest(docs: DataFrame) -> DataFrame:
    out = repeated_lines(docs)
    return out.select("doc_id", "n_lines", "n_partners", F.size("gone").cast("long").alias("n_deleted"), F.array_join(F.col("gone").cast("array<string>"), ",").alias("deleted"))
