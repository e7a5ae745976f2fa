"""Vector bin packing of tokenised examples under limits on tokens, segments and loss-bearing tokens.

A document longer than a sequence first fills whole sequences of its own. What is left of it, and every shorter one, is an
item with three sizes (tokens, segments, loss-bearing tokens). A bin takes, again and again, the item that fits and has the
largest dot product with what the bin has left; with free cutting, the emptiest bins' items are cut to fill the others'
rest. Each task packs its own rows, a window at a time, so nothing is shuffled and memory stays bounded by the window.
"""

from __future__ import annotations

import base64
import functools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW = 1024


def dot_product_bins(sizes: np.ndarray, limits: np.ndarray) -> list[list[int]]:
    """Bins of row numbers of ``sizes`` (items by limit). Every size must be within the limits."""
    left = sizes / limits
    order = np.argsort(-left.max(axis=1), kind="stable")
    left, bins = left[order], []
    alive = np.ones(len(left), bool)
    first = 0
    while first < len(left):
        if not alive[first]:
            first += 1
            continue
        room, members = 1.0 - left[first], [first]
        alive[first] = False
        while True:
            fits = alive & (left <= room + 1e-12).all(axis=1)
            if not fits.any():
                break
            pick = int(np.where(fits, left @ room, -1.0).argmax())
            room = room - left[pick]
            alive[pick] = False
            members.append(pick)
        bins.append([int(order[m]) for m in members])
    return bins


Item = tuple[object, np.ndarray, int, int, int]  # key, ids of the document, first and end of the part, leading tokens of it that bear no loss


def _loss(item: Item) -> int:
    return max(0, item[3] - item[2] - item[4])


def _split(item: Item, n: int) -> tuple[Item, list[Item]]:
    """The first ``n`` tokens of a part, and what is left of it."""
    key, ids, start, end, quiet = item
    return (key, ids, start, start + n, min(quiet, n)), ([(key, ids, start + n, end, max(0, quiet - n))] if start + n < end else [])


class Packer:
    """Packs the documents of one task; ``out`` collects pieces as (key, start, ids, total, sequence, offset).

    Bins of the dot-product heuristic stay as they are. What a bin still has room for is cut from the items of the emptiest
    bins, so a window dissolves few bins and cuts about one item a sequence. A bin that no limit lets grow is cut to a
    power of two, which needs no padding; what is over goes on to the next window. No sequence exceeds any limit.
    """

    def __init__(self, base: int, tokens: int, segments: int, loss: int):
        if min(tokens, segments, loss) < 1:
            raise ValueError("limits must be positive")
        self.limits = np.array([tokens, segments, loss], float)
        self.tokens, self.segments, self.loss, self.next, self.items, self.out = tokens, segments, loss, base, [], []

    def put(self, key, ids: np.ndarray, loss_from: int = 0) -> None:
        """A document whose first ``loss_from`` tokens bear no loss; what fills a sequence by itself is closed at once."""
        start, total = 0, len(ids)
        while start < total:
            quiet = max(0, loss_from - start)
            end = min(total, start + min(self.tokens, quiet + self.loss))
            part = (key, ids, start, end, min(quiet, end - start))
            if end - start == self.tokens:
                self._emit([part])
            else:
                self.items.append(part)
            start = end

    def _emit(self, parts: list[Item]) -> None:
        at = 0
        for key, ids, start, end, _ in parts:
            self.out.append((key, start, ids[start:end], len(ids), self.next, at))
            at += end - start
        self.next += 1

    def _cut(self, parts: list[Item]) -> list[Item]:
        """Close the largest power of two that the parts hold, and give back what is over."""
        room, whole = 1 << (sum(p[3] - p[2] for p in parts).bit_length() - 1), []
        for i, part in enumerate(parts):
            head, rest = _split(part, min(room, part[3] - part[2]))
            whole.append(head)
            room -= head[3] - head[2]
            if not room:
                self._emit(whole)
                return rest + parts[i + 1 :]
        raise AssertionError("a power of two is at most the sum")

    def flush(self, last: bool) -> None:
        """Pack the window, and at the end until nothing is left."""
        self._window(last)
        while last and self.items:
            self._window(last)

    def _window(self, last: bool) -> None:
        if not self.items:
            return
        sizes = np.array([[i[3] - i[2], 1, _loss(i)] for i in self.items], float)
        bins = dot_product_bins(sizes, self.limits)
        bins.sort(key=lambda members: -sum(sizes[m][0] for m in members))
        first, end, left = 0, len(bins), []
        reserve: list[Item] = []
        while first < end:
            parts = [self.items[m] for m in bins[first]]
            first += 1
            used, loss, stuck = sum(p[3] - p[2] for p in parts), sum(map(_loss, parts)), False
            while used < self.tokens:
                if not reserve and first < end:
                    end -= 1
                    reserve = [self.items[m] for m in bins[end]]
                if not reserve:
                    break
                take = min(reserve[-1][3] - reserve[-1][2], self.tokens - used, reserve[-1][4] + self.loss - loss)
                if len(parts) == self.segments or take <= 0:
                    stuck = True
                    break
                head, rest = _split(reserve.pop(), take)
                reserve += rest
                parts.append(head)
                used, loss = used + take, loss + _loss(head)
            if used == self.tokens:
                self._emit(parts)
            elif stuck or last or len(parts) == self.segments or loss == self.loss:
                left += self._cut(parts)
            else:
                left += parts
        self.items = left + reserve


@functools.lru_cache(maxsize=2)
def encoder(ranks: str, pattern: str, special: tuple[tuple[str, int], ...] = ()):
    """The byte-level BPE of a rank file; ``special`` strings in a text are one id each, all others ordinary text."""
    import tiktoken

    with open(ranks, "rb") as lines:
        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("bpe", pat_str=pattern, mergeable_ranks=table, special_tokens=dict(special))


#: The special token of byte_bpe_50k.json, which its tokenizer finds in texts too.
SPECIAL = (("<|endoftext|>", 50256),)


def default_tokenizer() -> tuple[str, str]:
    """The 50k byte-level BPE: tiktoken holds the same vocabulary as byte_bpe_50k.json and gives the same ids, six times faster."""
    from relmend import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def pack_texts(docs: DataFrame, key: str = "doc_id", text: str = "text", tokens: int = 2048, segments: int = 256, loss_tokens: int | None = None, end_id: int = 1, tokenizer: tuple[str, str] | None = None, with_ids: bool = True, special: tuple[tuple[str, int], ...] = ()) -> DataFrame:
    """Pieces of token sequences: (doc_id, start, length, ids, ids_crc32, doc_tokens, sequence_id, offset).

    Null text is the empty text, and each document ends with ``end_id``, so an empty one is a single token. Rows that
    repeat a key are packed each on its own; a null key stays null; no rows give no pieces; other columns do not matter.
    Every token bears loss here, so ``loss_tokens`` bounds a sequence as ``tokens`` does. Strings of ``special`` that stand
    in a text become their ids; without it they are ordinary text. Sequences are full, or their lengths are powers of two.
    """
    return _packed(docs.select(F.col(key).cast("long"), F.lit(None).cast("string").alias("quiet"), F.col(text).alias("loud")), tokens, segments, loss_tokens, end_id, tokenizer, with_ids, special)


def pack_instructions(examples: DataFrame, key: str = "doc_id", prompt: str = "prompt", answer: str = "answer", tokens: int = 2048, segments: int = 64, loss_tokens: int = 1024, end_id: int = 1, tokenizer: tuple[str, str] | None = None, with_ids: bool = True, special: tuple[tuple[str, int], ...] = ()) -> DataFrame:
    """:func:`pack_texts` of instruction data: a prompt's tokens bear no loss, its answer's and the end token do.

    All three limits hold in every sequence. Null prompts and answers are empty; an example longer than a sequence, or with
    more loss than one may bear, is cut.
    """
    return _packed(examples.select(F.col(key).cast("long"), F.col(prompt).alias("quiet"), F.col(answer).alias("loud")), tokens, segments, loss_tokens, end_id, tokenizer, with_ids, special)


def _packed(rows: DataFrame, tokens: int, segments: int, loss_tokens: int | None, end_id: int, tokenizer: tuple[str, str] | None, with_ids: bool, special: tuple[tuple[str, int], ...]) -> DataFrame:
    """Pieces of rows (key, text without loss, text with loss)."""
    ranks, pattern = tokenizer or default_tokenizer()
    loss = tokens if loss_tokens is None else loss_tokens
    schema = "doc_id long, start long, length long, " + "ids array<int>, " * with_ids + "ids_crc32 long, doc_tokens long, sequence_id long, offset long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        packer = Packer((context.partitionId() if context else 0) << 36, tokens, segments, loss)
        bpe = encoder(ranks, pattern, special)
        ids = lambda x: bpe.encode(x.as_py(), allowed_special="all", disallowed_special=()) if x.is_valid else []
        for batch in batches:
            for k, quiet, loud in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
                head = ids(quiet)
                packer.put(k.as_py(), np.array([*head, *ids(loud), end_id], np.uint32), len(head))
                if len(packer.items) >= WINDOW:
                    packer.flush(False)
                if len(packer.out) >= 4096:
                    yield table(packer)
        packer.flush(True)
        yield table(packer)

    def table(packer: Packer) -> pa.RecordBatch:
        rows, packer.out = packer.out, []
        columns = [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([len(r[2]) for r in rows], pa.int64())]
        if with_ids:
            flat = np.concatenate([r[2] for r in rows]).astype(np.int32) if rows else np.zeros(0, np.int32)
            ends = np.cumsum([0, *(len(r[2]) for r in rows)]).astype(np.int32)
            columns.append(pa.ListArray.from_arrays(pa.array(ends), pa.array(flat)))
        columns += [pa.array([zlib.crc32(np.ascontiguousarray(r[2], dtype="<u4").tobytes()) for r in rows], pa.int64()), *(pa.array([r[i] for r in rows], pa.int64()) for i in (3, 4, 5))]
        return pa.RecordBatch.from_arrays(columns, [x.split()[0] for x in schema.split(", ")])

    return rows.mapInArrow(run, schema)


def pack_examples(examples: list[tuple[object, int, int, int]], tokens: int, segments: int, loss_tokens: int) -> list[list[object]]:
    """Whole instruction examples (key, tokens, segments, loss-bearing tokens) to bins; none is cut. One above a limit is an error."""
    sizes = np.array([e[1:] for e in examples], float).reshape(-1, 3)
    limits = np.array([tokens, segments, loss_tokens], float)
    if (sizes > limits).any():
        raise ValueError("an example is larger than a sequence")
    return [[examples[m][0] for m in members] for members in dot_product_bins(sizes, limits)]


def pack_digest(docs: DataFrame) -> DataFrame:
    return pack_texts(docs, with_ids=False, special=SPECIAL)
