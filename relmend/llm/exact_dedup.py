"""Exact dedup by content-defined chunk recipes.

One pass turns each text into its recipe, the ordered list of the identifiers of its chunks. Chunk borders depend on the
bytes around them alone (a gear hash over 32 bytes), so equal texts have equal recipes. Documents with equal recipes are
candidates; their chunks, deduplicated, are compared byte by byte, and verified identifiers make equal recipes equal texts.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.scratch import keep, release

LEAST, MOST, BITS = 256, 8192, 10
#: Bytes of distinct chunks that a task holds before it sends them on.
HELD = 16_000_000
#: Up to so many ids of documents with a partner are broadcast (8 bytes each); beyond it that join is shuffled.
BROADCAST_IDS = 500_000
Identifier = Callable[[bytes], bytes]
SPACE = b" \t\n\x0b\x0c\r"
GEAR = np.random.default_rng(20240601).integers(0, 2**32, 256, dtype=np.uint32)


def normalise(text: str | None) -> bytes:
    """UTF-8 with each run of ASCII white space as one blank; null is empty."""
    raw = (text or "").encode()
    core = b" ".join(raw.split())
    if not core:
        return raw[:1] and b" "
    return (b" " if raw[0] in SPACE else b"") + core + (b" " if raw[-1] in SPACE else b"")


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks of ``data``: borders where the gear hash has BITS leading zeros, LEAST to MOST bytes apart."""
    n = len(data)
    if n <= LEAST:
        return [n] if n else []
    h = GEAR[np.frombuffer(data, np.uint8)]
    for step in (1, 2, 4, 8, 16):
        h[step:] = h[step:] + (h[:-step] << np.uint32(step))
    out, last = [], 0
    for p in np.flatnonzero(h < 2 ** (32 - BITS)).tolist():
        while p + 1 - last > MOST:
            last += MOST
            out.append(last)
        if p + 1 - last >= LEAST:
            last = p + 1
            out.append(last)
    while n - last > MOST:
        last += MOST
        out.append(last)
    return out + [n] if last < n else out


def chunks(data: bytes) -> Iterator[bytes]:
    last = 0
    for end in cuts(data):
        yield data[last:end]
        last = end


#: Identifiers of chunks, tried in this order: eight bytes, and SHA-256 where chunks of one identifier turn out to differ.
IDENTIFIERS = (lambda chunk: xxhash.xxh3_64_digest(chunk), lambda chunk: hashlib.sha256(chunk).digest())


def recipes(docs: DataFrame, key: str = "doc_id", text: str = "text", identifier: Identifier = IDENTIFIERS[0]) -> DataFrame:
    """(doc_id, text_sha256, recipe): the recipe is the chunks' identifiers in order, the hash is of the normalised text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            shas, lists = [], []
            for text in batch.column(1):
                data = normalise(text.as_py())
                shas.append(hashlib.sha256(data).hexdigest())
                lists.append(b"".join(map(identifier, chunks(data))))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shas, pa.string()), pa.array(lists, pa.binary())], ["doc_id", "text_sha256", "recipe"])

    return docs.select(F.col(key).cast("long"), F.col(text)).mapInArrow(run, "doc_id long, text_sha256 string, recipe binary")


def chunk_store(docs: DataFrame, text: str = "text", identifier: Identifier = IDENTIFIERS[0]) -> DataFrame:
    """Distinct chunks: (chunk_id, payload, n_refs, verified). ``verified`` is false where one identifier stands for two payloads.

    A task sends a chunk that it meets again only once, with its count, so neither a text nor a hot chunk moves repeatedly.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, int] = {}
        size = 0

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([identifier(c) for c in held], pa.binary()), pa.array(list(held), pa.binary()), pa.array(list(held.values()), pa.int64())], ["chunk_id", "payload", "n"])

        for batch in batches:
            for text in batch.column(0):
                for c in chunks(normalise(text.as_py())):
                    size += 0 if c in held else len(c)
                    held[c] = held.get(c, 0) + 1
                if size > HELD:
                    yield out()
                    held, size = {}, 0
        yield out()

    rows = docs.select(F.col(text)).mapInArrow(run, "chunk_id binary, payload binary, n long")
    return rows.groupBy("chunk_id").agg(F.min("payload").alias("payload"), F.sum("n").alias("n_refs"), (F.min("payload") == F.max("payload")).alias("verified"))


def exact_groups(docs: DataFrame, key: str = "doc_id", text: str = "text", identifiers: tuple[Identifier, ...] = IDENTIFIERS) -> DataFrame:
    """One row per row of ``docs``: doc_id, keep_id, group_size, kept, text_sha256.

    Documents are equal when their ordered lists of chunk identifiers are. The chunks of documents that share a list are
    deduplicated and each identifier is verified against the bytes; if one stands for two payloads, all is done again with
    the next, longer identifier. Only lists move, and once the chunks of documents that have a partner.

    Null counts as the empty text, and all empty texts are one group. Rows that repeat a doc_id count towards the group's
    size and are all kept where their id is the smallest. A null doc_id is kept only where its whole group has none.
    Groups are counted by partial sums; the join back splits a hot group, as both its sides come from a shuffle.
    """
    for identifier in identifiers:
        facts = keep(recipes(docs, key, text, identifier), "recipes")
        groups = keep(facts.groupBy("recipe").agg(F.min("doc_id").alias("keep_id"), F.count("*").alias("group_size")).where("group_size > 1"), "groups")
        # a key that only equals the grouped one is dealt out again, and a join of two shuffles can be split where it is hot
        groups = groups.select(F.substring("recipe", 1, 2**31 - 1).alias("g_recipe"), "keep_id", "group_size")
        out = keep(facts.join(groups, facts["recipe"] == groups["g_recipe"], "left").drop("recipe", "g_recipe"), "grouped")
        release(facts)
        ids = keep(out.where("group_size > 1").select(F.col("doc_id").alias("g_id")).distinct(), "shared")
        shared = docs.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, docs[key].cast("long").eqNullSafe(ids["g_id"]), "left_semi")
        fine = chunk_store(shared, text, identifier).where(~F.col("verified")).isEmpty()
        release(ids)
        if fine:
            break
        release(out)
    else:
        raise ValueError("chunks of one identifier differ")
    return out.select("doc_id", F.coalesce("keep_id", "doc_id").alias("keep_id"), F.coalesce("group_size", F.lit(1)).alias("group_size"), F.coalesce(F.col("doc_id") == F.col("keep_id"), F.col("keep_id").isNull()).alias("kept"), "text_sha256")


def exact_dedup(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` without the rows whose doc_id is dropped by :func:`exact_groups`; columns unchanged."""
    gone = exact_groups(docs, key, text).where(~F.col("kept")).select(F.col("doc_id").alias("gone_id")).where("gone_id is not null").distinct()
    return docs.join(gone, docs[key] == gone["gone_id"], "left_anti")


ORACLE = r"""
WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '[ \t\n\x0B\f\r]+', ' ', 'g')) AS text_sha256 FROM documents),
g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY text_sha256)
SELECT d.doc_id, g.keep_id, g.group_size, d.doc_id = g.keep_id AS kept, d.text_sha256 FROM d JOIN g USING (text_sha256)
"""


def exact_digest(docs: DataFrame) -> DataFrame:
    return exact_groups(docs)
