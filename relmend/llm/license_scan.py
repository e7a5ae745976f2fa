"""Licence scan by a positional index of rare tokens.

Templates are word lists with mandatory key phrases. The index keeps the positions of every template's words, by inverse
document frequency, counted over all documents. Of a template that a file can hold, the file looks up those of its own words
that are rarest; each hit votes for the place where the template would begin, and a template stands where enough of its words
follow each other. Key phrases decide.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator, Mapping
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.llm.licences import TEMPLATES

# Bytes that are no word characters after A-Z is lower-cased, and the phrases with their labels.
DELIMITERS = bytes([*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)])
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
ANCHORS = 3
ENOUGH = 0.75


@dataclass(frozen=True)
class Template:
    label: str
    words: tuple[bytes, ...]
    keys: tuple[tuple[bytes, ...], ...]
    base: bool


_TABLE = bytes(0x20 if b in DELIMITERS else b for b in range(256))


def words(text: str | None) -> list[bytes]:
    """Words of a whole text: A-Z lower-cased; null has none."""
    return (text or "").encode().lower().translate(_TABLE).split()


def library(base: Mapping[str, str] = BASE, more: Mapping[str, tuple[str, tuple[str, ...]]] = TEMPLATES) -> list[Template]:
    rows = [Template(label, tuple(words(p)), (tuple(words(p)),), True) for p, label in base.items()]
    return rows + [Template(name.split("/")[0], tuple(words(t)), tuple(tuple(words(k)) for k in keys), False) for name, (t, keys) in more.items()]


def document_frequencies(docs: DataFrame, vocabulary: frozenset[bytes], text: str = "text") -> tuple[int, Counter]:
    """Documents, and how many of all of them hold each word of the (bounded) licence vocabulary."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()
        for batch in batches:
            for t in batch.column(0):
                counts.update(vocabulary.intersection(words(t.as_py())))
                counts[b""] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.binary()), pa.array(list(counts.values()), pa.int64())], ["word", "n"])

    found = Counter({bytes(r.word): r.n for r in docs.select(text).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n")).collect()})
    return found.pop(b"", 0), found


class RareTokenIndex:
    """Postings of the templates' words: for each template its words from rare to frequent, with their positions."""

    def __init__(self, templates: list[Template], n_docs: int, df: Mapping[bytes, int], anchors: int = ANCHORS):
        self.templates, self.anchors = templates, anchors
        idf = lambda w: math.log((n_docs + 1) / (df.get(w, 0) + 1))
        self.postings: list[list[tuple[bytes, list[int]]]] = []
        for template in templates:
            at: dict[bytes, list[int]] = defaultdict(list)
            for p, w in enumerate(template.words):
                at[w].append(p)
            self.postings.append(sorted(at.items(), key=lambda x: (-idf(x[0]), x[0])))
        self.vocabulary = frozenset(w for template in templates for w in template.words)

    def _looked_up(self, present: set[bytes]) -> dict[bytes, list[tuple[int, list[int]]]]:
        """Of each template that the words at hand can fill far enough, the rarest of them; of a base phrase its rarest word."""
        out: dict[bytes, list[tuple[int, list[int]]]] = defaultdict(list)
        for t, (template, postings) in enumerate(zip(self.templates, self.postings, strict=True)):
            least = len(template.words) if template.base else ENOUGH * len(template.words)
            if sum(len(at) for w, at in postings if w in present) >= least:
                for w, at in [x for x in postings if x[0] in present][: 1 if template.base else self.anchors]:
                    out[w].append((t, at))
        return out

    def scan(self, text: str | None) -> dict:
        """n_words, places of base phrases with their labels, labels that the key phrases confirm, and the best score."""
        row = words(text)
        out = {"n_words": len(row), "starts": [], "base": set(), "labels": set(), "score": 0.0, "spans": []}
        votes: dict[int, Counter] = defaultdict(Counter)
        for word, postings in self._looked_up(self.vocabulary.intersection(row)).items():
            at = -1
            try:
                while True:
                    at = row.index(word, at + 1)
                    for t, places in postings:
                        for p in places:
                            votes[t][at - p] += 1
            except ValueError:
                pass
        n = len(row)
        for t, offsets in votes.items():
            template = self.templates[t]
            if template.base:
                for start in offsets:
                    if start >= 0 and tuple(row[start : start + len(template.words)]) == template.words:
                        out["starts"].append(start)
                        out["base"].add(template.label)
                        out["spans"].append((template.label, start, start + len(template.words)))
                        out["score"] = 1.0
                continue
            for start in offsets:
                share = sum(0 <= start + i < n and row[start + i] == w for i, w in enumerate(template.words)) / len(template.words)
                out["score"] = max(out["score"], share)
                if share < ENOUGH:
                    continue
                first, end = max(0, start), max(0, start) + len(template.words)
                slack = len(template.words) // 8  # a word put in or left out shifts what stands before it
                span = row[max(0, first - slack) : end + slack]
                if all(any(tuple(span[i : i + len(k)]) == k for i in range(len(span))) for k in template.keys):
                    out["labels"].add(template.label)
                    out["spans"].append((template.label, first, end))
        out["labels"] |= out["base"]
        return out


def build_index(docs: DataFrame, templates: list[Template] | None = None, text: str = "text") -> RareTokenIndex:
    templates = library() if templates is None else templates
    return RareTokenIndex(templates, *document_frequencies(docs, frozenset(w for t in templates for w in t.words), text))


def scan_licenses(docs: DataFrame, index: RareTokenIndex | None = None, key: str = "doc_id", text: str = "text", with_spans: bool = True) -> DataFrame:
    """One row per row of ``docs``: what :meth:`RareTokenIndex.scan` finds, and spans (label, first word, word after the last).

    Null and empty texts have no words and no labels; rows that repeat a key are scanned each; an empty table gives no rows.
    """
    index = index or build_index(docs, text=text)
    schema = "doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double" + ", spans array<struct<label string, first long, end long>>" * with_spans

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [index.scan(t.as_py()) for t in batch.column(1)]
            join = lambda x: ",".join(sorted(x))
            arrays = [batch.column(0), *(pa.array(x, pa.int64()) for x in ([r["n_words"] for r in rows], [len(r["starts"]) for r in rows], [min(r["starts"], default=None) for r in rows], [max(r["starts"], default=None) for r in rows]))]
            arrays += [pa.array([join(r["base"]) for r in rows], pa.string()), pa.array([join(r["labels"]) for r in rows], pa.string()), pa.array([r["score"] for r in rows], pa.float64())]
            names = ["doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score"]
            if with_spans:
                kind = pa.list_(pa.struct([("label", pa.string()), ("first", pa.int64()), ("end", pa.int64())]))
                arrays.append(pa.array([[{"label": x, "first": a, "end": b} for x, a, b in sorted(r["spans"])] for r in rows], kind))
                names.append("spans")
            yield pa.RecordBatch.from_arrays(arrays, names)

    return docs.select(F.col(key).cast("long"), F.col(text)).mapInArrow(run, schema)


def license_digest(docs: DataFrame) -> DataFrame:
    return scan_licenses(docs, with_spans=False)
