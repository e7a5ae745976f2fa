"""Mixing sources to target weights, with DataFrame functions only.

Tokens are summed per source, each source gets a target by weighted water filling under a cap, and a document is emitted
floor(rate) times plus one hash-seeded Bernoulli copy whose probability is the rate's fraction.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from relmend.llm.names import free
from relmend.scratch import keep

#: A source table up to this many rows is broadcast (a name and three numbers each); beyond it the join is shuffled.
BROADCAST_SOURCES = 50_000
WORD = "[^ \\t\\n\\x0B\\f\\r]+"


def word_count(text: str = "text") -> Column:
    """Words between ASCII white space; null text has none."""
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("long")


def draw(key: Column, seed: int) -> Column:
    """A number in [0, 1) that depends on the key and the seed alone."""
    text = F.concat(F.coalesce(key.cast("string"), F.lit("null")), F.lit(f":{seed}"))
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def source_targets(sizes: DataFrame, weights: Sequence[float] = (5, 2, 1), budget: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(source, source_size) to (source, source_size, target).

    Sources in code-point order, null last, take the weights in turn. The budget is a share of all sizes. A target never
    exceeds ``cap`` times its source; with sources sorted by cap over weight the level that shares out the rest is the
    largest of (budget - caps before) / (weights from here), so no loop is needed. Only one row per source is sorted.
    """
    by_name, by_fill = Window.orderBy(F.asc_nulls_last("source")), Window.orderBy("fill", F.asc_nulls_last("source"))
    n = F.lit(len(weights))
    ranked = sizes.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, n) + 1).cast("int")))
    ranked = ranked.withColumn("most", F.lit(float(cap)) * F.col("source_size")).withColumn("fill", F.col("most") / F.col("weight"))
    before = F.coalesce(F.sum("most").over(by_fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    after = F.sum("weight").over(by_fill.rowsBetween(0, Window.unboundedFollowing))
    whole = Window.partitionBy()
    level = ranked.withColumn("level", (F.lit(float(budget)) * F.sum("source_size").over(whole) - before) / after)
    return level.withColumn("target", F.least(F.col("most"), F.col("weight") * F.max("level").over(whole))).select("source", "source_size", "target")


def with_copies(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), budget: float = 1.5, cap: float = 2.0, seed: int = 9, key: str = "doc_id", text: str = "text", source: str = "source", names: Sequence[str] = ("mix_size", "mix_source_size", "mix_target", "mix_copies")) -> DataFrame:
    """``docs`` with four more columns, ``names``: size, size of the source, its target, and copies.

    A null source is a source of its own; null or empty text has size 0; a source without words has target 0 and no
    copies; rows that repeat a key draw alike, and a null key draws as the text 'null'. An empty table gives no rows.
    Columns of the input with the names of the new ones are replaced; any other name may stand in the input.
    """
    size, source_size, target, copies = names
    sized = docs.drop(*names).withColumn(size, word_count(text))
    (name,) = free(sized.columns, "mix_source")
    sums = docs.select(F.col(source).alias("source"), word_count(text).alias("size")).groupBy("source").agg(F.sum("size").alias("source_size"))
    table = keep(source_targets(sums, weights, budget, cap), "sources").select(F.col("source").alias(name), F.col("source_size").alias(source_size), F.col("target").alias(target))
    if table.count() <= BROADCAST_SOURCES:
        table = F.broadcast(table)
    rate = F.when(F.col(source_size) > 0, F.col(target) / F.col(source_size)).otherwise(F.lit(0.0))
    times = F.floor(rate) + F.when(draw(F.col(key), seed) < rate - F.floor(rate), 1).otherwise(0)
    return sized.join(table, sized[source].eqNullSafe(table[name]), "left").drop(name).withColumn(copies, times.cast("int"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: ``docs`` with each row as often as the mix takes it, columns unchanged."""
    *names, turn = free(docs.columns, "mix_size", "mix_source_size", "mix_target", "mix_copies", "mix_turn")
    out = with_copies(docs, names=names, **options)
    out = out.withColumn(turn, F.explode(F.array_repeat(F.lit(1), F.col(names[3]))))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])


def mix_digest(docs: DataFrame) -> DataFrame:
    out = with_copies(docs)
    return out.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_size") * F.col("mix_copies")).alias("taken"))


ORACLE = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^ \t\n\x0B\f\r]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight, 2.0::DOUBLE * source_size AS most FROM s),
l AS (SELECT *, (1.5::DOUBLE * sum(source_size) OVER () - coalesce(sum(most) OVER (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0::DOUBLE))
   / sum(weight) OVER (ORDER BY most / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
t AS (SELECT source, source_size, least(most, weight * max(level) OVER ()) AS target FROM l),
r AS (SELECT d.doc_id, d.size, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0::DOUBLE END AS rate,
   CAST('0x' || substr(md5(coalesce(CAST(d.doc_id AS VARCHAR), 'null') || ':9'), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE AS u
   FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, CAST(size * (floor(rate) + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM r
"""
