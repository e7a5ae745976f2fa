"""Language identification: sparse multinomial logistic regression on TF-IDF character n-grams.

Weights are learned by follow-the-regularised-leader with elastic-net penalties, and a temperature is fitted on examples
that the weights have not seen.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from relmend.llm.names import free

UNKNOWN = "und"
BITS = 16
MIX = tuple(np.uint32(x) for x in (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D))


@dataclass(frozen=True)
class LanguageModel:
    """Learned languages, their weights by hashed n-gram (IDF folded in), the IDF itself, and the temperature."""

    langs: tuple[str, ...]
    weights: np.ndarray
    bias: np.ndarray
    idf: np.ndarray
    temperature: float

    def predict(self, text: str | None) -> tuple[str, float]:
        if not self.langs or not has_letter(text):
            return UNKNOWN, 0.0
        ids, tf = features(text)
        scale = np.sqrt(np.square(tf * self.idf[ids]).sum())
        logits = (tf @ self.weights[ids]) / (scale or 1.0) + self.bias
        p = softmax(logits / self.temperature)
        best = int(p.argmax())
        return self.langs[best], float(min(1.0, max(0.0, p[best])))


def has_letter(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


def features(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Hashed character 1- to 3-grams of the whole lower-cased text with 1 + log of their counts."""
    c = np.frombuffer(text.lower().encode("utf-32-le"), np.uint32)
    one = c * MIX[0]
    grams = [one]
    if len(c) > 1:
        two = (one[:-1] ^ (one[:-1] >> np.uint32(15))) * MIX[1] + c[1:]
        grams.append(two * MIX[0])
        if len(c) > 2:
            grams.append(((two[:-1] ^ (two[:-1] >> np.uint32(13))) * MIX[2] + c[2:]) * MIX[0])
    counts = np.bincount(np.concatenate(grams) >> np.uint32(32 - BITS), minlength=2**BITS)
    ids = np.flatnonzero(counts)
    return ids, 1.0 + np.log(counts[ids])


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def train(examples: list[tuple[str, str]], alpha: float = 0.3, beta: float = 1.0, l1: float = 2e-4, l2: float = 1e-3, epochs: int = 3, hold_every: int = 5, seed: int = 7) -> LanguageModel:
    """Fit on (text, lang) pairs. No examples give a model that answers ``und``; one language gives that language."""
    langs = tuple(sorted({lang for _, lang in examples}))
    n_lang, size = len(langs), 2**BITS
    rows = [(*features(t), langs.index(lang)) for t, lang in examples]
    df = np.zeros(size)
    for ids, _, _ in rows:
        df[ids] += 1
    idf = np.log((1.0 + len(rows)) / (1.0 + df)) + 1.0
    rows = [(ids, (x := tf * idf[ids]) / np.sqrt(np.square(x).sum()), y) for ids, tf, y in rows]
    order = np.random.default_rng(seed).permutation(len(rows)).tolist()
    held, seen = order[::hold_every], [k for i, k in enumerate(order) if i % hold_every]
    z, g2, w_all = np.zeros((size, n_lang)), np.zeros((size, n_lang)), np.zeros((size, n_lang))
    bias, bias_g2 = np.zeros(n_lang), np.zeros(n_lang)
    for _ in range(epochs if n_lang > 1 else 0):
        for k in seen or held:
            ids, x, y = rows[k]
            zi, ni = z[ids], g2[ids]
            w = np.where(np.abs(zi) <= l1, 0.0, -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(ni)) / alpha + l2))
            p = softmax(x @ w + bias)
            p[y] -= 1.0
            g = x[:, None] * p[None, :]
            grown = ni + g * g
            z[ids] = zi + g - (np.sqrt(grown) - np.sqrt(ni)) / alpha * w
            g2[ids] = grown
            bias_g2 += p * p
            bias -= alpha * p / (beta + np.sqrt(bias_g2))
    w_all = np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((beta + np.sqrt(g2)) / alpha + l2))
    temperature = 1.0
    if n_lang > 1 and held:
        logits = np.array([rows[k][1] @ w_all[rows[k][0]] + bias for k in held])
        truth = np.array([rows[k][2] for k in held])
        grid = np.geomspace(0.05, 20.0, 121)
        loss = [-np.log(np.maximum(softmax(logits / t)[np.arange(len(truth)), truth], 1e-12)).mean() for t in grid]
        temperature = float(grid[int(np.argmin(loss))])
    return LanguageModel(langs, (w_all * idf[:, None]).astype(np.float32), bias, idf.astype(np.float32), temperature)


def training_sample(docs: DataFrame, usable: Column, key: str = "doc_id", text: str = "text", lang: str = "lang", per_language: int = 600, languages: int = 200) -> list[tuple[str, str]]:
    """At most ``per_language`` whole texts of each of the ``languages`` most frequent labels, in the order of a hash of the key.

    Both bounds (600 texts of each of 200 languages) hold for the fit alone. A label's rows are counted first, and only
    those whose hash lies in the share that holds four times as many as needed are put in order, so a hot label does not
    gather in one task. Of rows that repeat a key and label one text counts. Texts follow by a join with the chosen keys.
    """
    span = 2**31
    rows = docs.where(usable & F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).alias("l"), F.col(key).alias("k"), F.col(text).alias("t"))
    top = rows.groupBy(F.col("l").alias("top")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "top").limit(languages)
    ids = rows.select("l", "k", F.pmod(F.xxhash64("k"), F.lit(span)).alias("h")).join(F.broadcast(top), F.col("l") == F.col("top"))
    ids = ids.where(F.col("h") * F.col("n") < 4 * per_language * span).select("l", "k", "h").distinct()
    ids = ids.withColumn("r", F.row_number().over(Window.partitionBy("l").orderBy("h", "k"))).where(F.col("r") <= per_language)
    ids = ids.select(F.col("l").alias("il"), F.col("k").alias("ik"))  # at most per_language * languages keys
    found = rows.join(F.broadcast(ids), (F.col("k") == F.col("ik")) & (F.col("l") == F.col("il")), "left_semi").groupBy("l", "k").agg(F.min("t").alias("t"))
    return [(r.t, r.l) for r in found.collect() if has_letter(r.t)]


def identify(docs: DataFrame, model: LanguageModel, text: str = "text", names: tuple[str, str] = ("lang_pred", "lang_score")) -> DataFrame:
    """``docs`` with the predicted language and its probability in two columns, ``names``, which replace such ones of the input.

    Null texts, texts without a letter, and all texts where the model knows no language, get ``und`` and 0. Repeated rows
    are treated alike; an empty table gives no rows.
    """
    kept = docs.drop(*names)
    schema = StructType([*kept.schema.fields, StructField(names[0], StringType()), StructField(names[1], DoubleType())])
    at = kept.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [model.predict(t.as_py()) for t in batch.column(at)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x for x, _ in got], pa.string()), pa.array([x for _, x in got], pa.float64())], [*batch.schema.names, *names])

    return kept.mapInArrow(run, schema)


def held_out(key: str = "doc_id") -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col(key).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def fit(docs: DataFrame) -> LanguageModel:
    """A model of the labels of ``docs``; rows that :func:`held_out` marks are never learned from."""
    examples = sorted(training_sample(docs, ~held_out() & F.col("doc_id").isNotNull()))
    return train(examples)


def language_digest(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every row; a null doc_id counts as not held out, but is never learned from."""
    model = fit(docs)
    out = identify(docs.select("doc_id", "text"), model)
    return out.select("doc_id", held_out().alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


def crc32_held_out(key: int) -> bool:
    """The same rule in plain Python, for tests."""
    return zlib.crc32(str(key).encode()) % 3 == 1


def keep_identified(docs: DataFrame, lang: str = "lang", sure: float = 0.99) -> DataFrame:
    """``docs`` without the rows that the model rejects; columns unchanged.

    Rejected are texts whose language cannot be told (``und``), and texts whose label the prediction contradicts with a
    calibrated probability of ``sure`` or more. A text that is merely uncertain stays, and so does one without a label.
    Where no row carries a label there is no model, and nothing is rejected.
    """
    model = fit(docs)
    if not model.langs:
        return docs
    pred, score = free(docs.columns, "lang_pred", "lang_score")
    wrong = F.col(lang).isin(*model.langs) & (F.col(lang) != F.col(pred)) & (F.col(score) >= sure)
    fine = (F.col(pred) != UNKNOWN) & ~F.coalesce(wrong, F.lit(False))
    return identify(docs, model, names=(pred, score)).where(fine).select(*[F.col(f"`{c}`") for c in docs.columns])
