"""Main text of pages by wrappers: union-free regular expressions inferred per host.

A page is a stream of tag and text tokens. Neighbouring repeats of a token run fold into a repeated group; streams of the
same host are then aligned one after the other: tokens on one side only become optional, texts that differ become slots,
texts that never differ stay part of the template. A text that stands on half of a host's different pages is a token of
its own, so that it aligns with itself and does not fold into a group of slots. The wrapper's slots and groups then tell where the host keeps its main
text: from the whole template inwards, as long as one container holds most of what its slots hold over all pages of the
host. A page's text is what the alignment puts there, without frames and without the template's own text.

Equal pages count once, pages of equal streams are first made one, and wrappers meet in groups by a hash of their own, in their own order, so
the result does not depend on how rows are dealt to tasks.
"""

from __future__ import annotations

import functools
import hashlib
import html as entities
import json
import re
from collections.abc import Iterable, Iterator
from difflib import SequenceMatcher

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from relmend.llm.names import free
from relmend.scratch import keep, release

# Fixed values of HTML: elements without content, with raw content, with block layout.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea title xmp select".split())
BLOCKS = frozenset("address article aside blockquote body center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html li main menu nav ol p pre section summary table tbody td tfoot th thead tr ul".split())
#: Elements that end an open one of these, unless one of those stands between.
IMPLIED = {
    "li": (("li",), ("ul", "ol", "menu", "dir")),
    "dt": (("dt", "dd"), ("dl",)),
    "dd": (("dt", "dd"), ("dl",)),
    "tr": (("td", "th", "tr"), ("table",)),
    "td": (("td", "th"), ("tr", "table")),
    "th": (("td", "th"), ("tr", "table")),
}
NOTHING: tuple[tuple[str, ...], tuple[str, ...]] = ((), ())
#: Elements, and words of class, id or role, that hold no main text.
FRAME_TAGS = frozenset("nav footer aside form head button label dialog menu header script style".split())
FRAME_WORDS = frozenset("ad ads advert advertisement advertising banner sponsor sponsored promo sidebar comment comments disqus cookie cookies consent notice notices menu nav navbar navigation footer header masthead breadcrumb breadcrumbs share sharing social related newsletter subscribe widget popup modal login".split())
#: Of these words, those that make a paragraph or an inline element a frame too; the others only do so for containers.
ALWAYS_WORDS = frozenset("ad ads advert advertisement advertising banner sponsor sponsored promo comment comments disqus cookie cookies".split())
CONTAINERS = frozenset("html body div section article main table tbody tr td center".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6".split())
#: A container is entered while it holds so much of its parent's slots, and the parent's own slots hold at most so little.
MOST, LITTLE = 0.6, 0.05
#: Text is the template's own when it is the same on all of at least so many pages, and on so much of the host.
SEEN, SHARE = 3, 0.5
GROUP_SIZE = 64
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:\"[^\"]*\"|'[^']*'|[^>\"'])*)>?|[^<]+|<", re.S)
MARKS = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
TEXT = "#="  # begins the label of a text that the host repeats
GROUP, JOINTS, LONGEST = "+", "\x1f\x1e", 16  # a group's label is + and its nesting, then its body joined by that level's joint
#: Wrapper tables up to so many rows and bytes go to the tasks whole; larger ones are joined by host.
BROADCAST_ROWS, BROADCAST_BYTES = 20_000, 32_000_000


def stream(page: str) -> list[tuple[str, str, int]]:
    """(label, text, block) of each token. A text's label is ``#``, in a link ``#a``, in a frame ``#-``; a frame's own tag ends in ``!``.

    Elements left open are closed where HTML closes them, and end tags of nothing open are left out.
    """
    out: list[tuple[str, str, int]] = []
    stack: list[tuple[str, str]] = []
    pos, block, size, last = 0, 0, len(page), -1

    def close(i: int) -> None:
        out.extend(("/" + x, "", block) for x, _ in reversed(stack[i:]))
        del stack[i:]

    def space() -> None:
        """White space between elements belongs to the block's last text outside frames."""
        if last >= 0 and out[last][2] == block:
            out[last] = (out[last][0], out[last][1] + " ", block)

    while pos < size:
        m = TOKEN.match(page, pos)
        pos = m.end()
        name = m[2]
        if name is None:
            if not (m[0].startswith("<!") or m[0].startswith("<?")):
                label = "#" + (stack[-1][1] if stack else "")
                if out and out[-1][0] == label and out[-1][2] == block:
                    out[-1] = (label, out[-1][1] + m[0], block)
                elif m[0].strip():
                    out.append((label, m[0], block))
                    last = last if label == "#-" else len(out) - 1
                elif label != "#-":
                    space()
            continue
        name = name.lower()
        if m[1]:
            if name in BLOCKS:
                block += 1
            at = next((i for i in range(len(stack) - 1, -1, -1) if stack[i][0] == name), None)
            if at is not None:
                close(at)
            continue
        if name in RAW:
            end = re.compile(rf"</{re.escape(name)}\b[^>]*>?", re.I).search(page, pos)
            pos = end.end() if end else size
            out.append((name, "", block))
            continue
        if name in BLOCKS:
            block += 1
            ends, bars = IMPLIED.get(name, NOTHING)
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == "p" or stack[i][0] in ends:
                    close(i)
                    if not ends:
                        break
                elif stack[i][0] in bars or not ends and stack[i][0] in BLOCKS:
                    break
        if name == "br":
            space()
        kind = _kind(name, m[3], stack)
        out.append((name + ("!" if kind == "-" else ""), "", block))
        if name not in VOID:
            stack.append((name, kind))
            if m[3].endswith("/"):
                close(len(stack) - 1)
    close(0)
    return out


def _kind(name: str, attributes: str, stack: list[tuple[str, str]]) -> str:
    """``-`` in a frame, ``a`` in a link, else nothing."""
    outer = stack[-1][1] if stack else ""
    if outer == "-" or name in FRAME_TAGS and not (name == "header" and any(x == "article" for x, _ in stack)):
        return "-"
    if attributes and name not in ("body", "html", "main", "article"):
        marks = {w for m in MARKS.finditer(attributes) for w in re.split(r"[^a-z0-9]+", (m[1] or m[2] or m[3] or "").lower())}
        if marks & (FRAME_WORDS if name in BLOCKS and name != "p" and name not in HEADINGS else ALWAYS_WORDS):
            return "-"
    return "a" if name == "a" else outer


def is_whole(body: list[str]) -> bool:
    """Whether each element of a body begins and ends in it."""
    open_: list[str] = []
    for label in body:
        if label[0] == "/":
            if not open_ or open_.pop() != label[1:]:
                return False
        elif label[0] not in "#+" and (name := label.rstrip("!")) not in VOID and name not in RAW:
            open_.append(name)
    return not open_


def group_of(body: list[str]) -> str | None:
    """The label of a repeated body of whole elements; groups hold groups, but no deeper."""
    if not is_whole(body):
        return None
    level = 1 + max((int(x[1]) for x in body if x[0] == GROUP), default=0)
    return None if level > len(JOINTS) else f"{GROUP}{level}{JOINTS[level - 1].join(body)}"


def body_of(group: str) -> list[str]:
    return group[2:].split(JOINTS[int(group[1]) - 1])


def fold(labels: list[str], known: frozenset[str] = frozenset()) -> list[tuple[str, int, int]]:
    """(label, first, end) of tokens, with runs that repeat, or are a known group's body, as one group."""
    bodies = {g: body_of(g) for g in known}
    ending: dict[str, list[tuple[list[str], str]]] = {}
    for group, body in sorted(bodies.items(), key=lambda x: len(x[1])):
        ending.setdefault(body[-1], []).append((body, group))
    names: list[str] = []
    spans: list[tuple[int, int]] = []

    def close(n: int, group: str, end: int) -> None:
        spans[-n:] = [(spans[-n][0], end)]
        names[-n:] = [group]

    def once(end: int) -> bool:
        last, size = names[-1], len(names)
        for n in range(1, min(LONGEST, size - 1) + 1):
            other = names[-n - 1]
            if other[0] == GROUP:
                body = bodies.get(other) or bodies.setdefault(other, body_of(other))
                if body == names[-n:] or n == 1 and body[-1] == last and last[0] == GROUP:
                    close(n + 1, other, end)  # one more turn, or more of the last turn's own group
                    return True
            if other == last and size >= 2 * n and names[-n:] == names[-2 * n : -n] and (group := group_of(names[-n:])):
                close(2 * n, group, end)
                return True
        for body, group in ending.get(last, ()):
            if names[-len(body) :] == body:
                close(len(body), group, end)
                return True
        return False

    for i, label in enumerate(labels):
        names.append(label)
        spans.append((i, i + 1))
        while once(i + 1):
            pass
    return [(x, a, b) for x, (a, b) in zip(names, spans, strict=True)]


@functools.lru_cache(maxsize=4_000)
def folded(labels: tuple[str, ...], known: frozenset[str]) -> tuple[tuple[str, ...], tuple[tuple[int, int], ...]]:
    """:func:`fold` of pages that share their tokens, once."""
    rows = fold(list(labels), known)
    return tuple(r[0] for r in rows), tuple((a, b) for _, a, b in rows)


def digest(text: str) -> int:
    """A text's number, of 64 bits."""
    return int.from_bytes(hashlib.md5(text.strip().encode("utf-8", "surrogatepass")).digest()[:8], "little", signed=True)


def marked(labels: list[str], numbers: list[int], constants: frozenset[int]) -> list[str]:
    """Labels in which plain texts (``numbers`` has theirs, in order) that are constants of the host carry their number."""
    found = iter(numbers)
    return [f"{TEXT}{x}" if label == "#" and (x := next(found)) in constants else label for label in labels]


def constants_in(labels: Iterable[str]) -> frozenset[int]:
    """Numbers of the constants among a wrapper's labels, those within groups included."""
    out: set[int] = set()
    for label in labels:
        if label[0] == GROUP:
            out |= constants_in(body_of(label))
        elif label.startswith(TEXT):
            out.add(int(label[len(TEXT) :]))
    return frozenset(out)


def own(text: str) -> str:
    """What stands for a whole text in a template: itself, or its SHA-256 where it is long."""
    text = text.strip()
    return text if len(text) <= 200 else "\0" + hashlib.sha256(text.encode("utf-8", "surrogatepass")).hexdigest()


class Wrapper:
    """Items [label, optional, text, chars, seen] and the pages seen.

    ``text`` is the template's own, null in a slot, empty for tags; ``chars`` sums up the text that is neither in a link nor
    in a frame, over the ``seen`` pages that have the item.
    """

    def __init__(self, items: list[list] | None = None, pages: int = 0):
        self.items, self.pages = items or [], pages
        self._describe()

    def _describe(self) -> None:
        self.labels = tuple(x[0] for x in self.items)
        self.groups = frozenset(x for x in self.labels if x[0] == GROUP)
        self.constants = constants_in(self.labels)
        self.cache: dict[tuple[str, ...], list] = {}
        self._main: tuple[int, int] | None = None

    @classmethod
    def of(cls, labels: list[str], texts: list[str], chars: list[int] | None = None) -> Wrapper:
        """The wrapper of one page; ``chars`` are the lengths of its texts where ``texts`` has something that stands for them."""
        names, spans = folded(tuple(labels), frozenset())
        chars = [len(x.strip()) for x in texts] if chars is None else chars
        size = lambda a, b: sum(chars[t] for t in range(a, b) if labels[t] == "#" or labels[t].startswith(TEXT))
        return cls([[x, False, None if x[0] == GROUP else own(texts[a]), size(a, b), 1] for x, (a, b) in zip(names, spans, strict=True)], 1)

    def same(self, other: Wrapper) -> None:
        """Take in a wrapper of the same labels, item by item, in any order."""
        for a, b in zip(self.items, other.items, strict=True):
            a[1:] = _both(a, b)[1:]
        self.pages += other.pages

    def merge(self, other: Wrapper) -> None:
        """Align with another wrapper: what one lacks becomes optional, texts that differ become slots."""
        if not self.pages or not other.pages:
            self.items, self.pages = self.items or other.items, self.pages + other.pages
            self._describe()
            return
        known = self.groups | other.groups
        mine, theirs = ([self._folded(w.items, known) for w in (self, other)])
        ours, yours = [x[0] for x in mine], [x[0] for x in theirs]
        if ours == yours:
            items = [_both(a, b) for a, b in zip(mine, theirs, strict=True)]
        else:
            items = []
            for kind, a0, a1, b0, b1 in SequenceMatcher(None, ours, yours, autojunk=False).get_opcodes():
                if kind == "equal":
                    items += [_both(a, b) for a, b in zip(mine[a0:a1], theirs[b0:b1], strict=True)]
                else:
                    items += [[x[0], True, *x[2:]] for x in mine[a0:a1] + theirs[b0:b1]]
        self.items, self.pages = items, self.pages + other.pages
        self._describe()

    @staticmethod
    def _folded(items: list[list], known: frozenset[str]) -> list[list]:
        rows = fold([x[0] for x in items], known)
        whole = lambda label, part: [label, all(x[1] for x in part), None, sum(x[3] for x in part), max(x[4] for x in part)]
        return [items[a] if b - a == 1 and label == items[a][0] else whole(label, items[a:b]) for label, a, b in rows]

    def place(self, labels: list[str]) -> list[int]:
        """For each token the item it falls on, or -1."""
        key = tuple(labels)
        if key not in self.cache:
            (names, spans), at = folded(key, self.groups), [-1] * len(labels)
            blocks = [(0, 0, len(names))] if names == self.labels else SequenceMatcher(None, self.labels, names, autojunk=False).get_matching_blocks()
            for i, j, n in blocks:
                for k in range(n):
                    for t in range(*spans[j + k]):
                        at[t] = i + k
            if len(self.cache) > 500:
                self.cache.clear()
            self.cache[key] = at
        return self.cache[key]

    def fixed(self, item: int) -> bool:
        """Whether an item's text is the template's own."""
        label, _, text, chars, seen = self.items[item]
        return (label == "#" or label.startswith(TEXT)) and text is not None and seen >= SEEN and seen >= SHARE * self.pages

    def main(self) -> tuple[int, int]:
        """First item of the main container and the one after its last."""
        if self._main is None:
            size = [0 if self.fixed(i) else x[3] for i, x in enumerate(self.items)]
            if not sum(size):
                size = [x[3] for x in self.items]  # pages that are all alike have no slots
            spans, open_ = [], []
            direct: dict[int, int] = {-1: 0}
            heads: dict[int, bool] = {-1: False}
            for i, label in enumerate(self.labels):
                inner = next((k for k, name in reversed(open_) if name in CONTAINERS), -1)
                if size[i]:
                    direct[inner] += size[i]
                    heads[inner] |= any(name in HEADINGS for k, name in open_ if k > inner)
                if label[0] == "/":
                    at = next((n for n in range(len(open_) - 1, -1, -1) if open_[n][1] == label[1:]), None)
                    if at is not None:
                        spans += [(k, i + 1) for k, name in open_[at:] if name in CONTAINERS]
                        del open_[at:]
                elif label[0] not in "#+" and label not in VOID and label[-1] != "!" and label not in RAW:
                    open_.append((i, label))
                    if label in CONTAINERS:
                        direct[i], heads[i] = 0, False
            spans += [(k, len(self.items)) for k, name in open_ if name in CONTAINERS]
            whole, first = (0, len(self.items)), -1
            while not heads[first] and direct[first] <= LITTLE * sum(size[whole[0] : whole[1]]):
                within = [s for s in spans if s != whole and whole[0] <= s[0] and s[1] <= whole[1] and s[0] > first]
                best = max(within, key=lambda s: (sum(size[s[0] : s[1]]), s[1] - s[0], -s[0]), default=None)
                if best is None or sum(size[best[0] : best[1]]) < max(1, MOST * sum(size[whole[0] : whole[1]])):
                    break
                whole, first = best, best[0]
            self._main = whole
        return self._main

    def dump(self) -> str:
        return json.dumps([self.pages, self.items])

    @classmethod
    def load(cls, text: str | None) -> Wrapper:
        pages, items = json.loads(text) if text else (0, [])
        return cls(items, pages)


def _both(a: list, b: list) -> list:
    return [a[0], a[1] or b[1], a[2] if a[2] == b[2] else None, a[3] + b[3], a[4] + b[4]]


def pattern(wrapper: Wrapper) -> str:
    """The wrapper as a regular expression over tokens, for people."""
    show = lambda label: f"( {' '.join(map(show, body_of(label)))} )+" if label[0] == GROUP else label
    return " ".join(f"( {show(x[0])} )?" if x[1] else show(x[0]) for x in wrapper.items)


def main_text(page: str | None, wrapper: Wrapper) -> str:
    """The page's texts that fall into the wrapper's main container, without frames and blocks of the template's own text, a line a block.

    A token that the wrapper lacks belongs there if those placed before and after it do. A page without any token in the
    container is read by its own wrapper.
    """
    tokens = stream(page or "")
    if not any(t[0] in ("#", "#a") for t in tokens):
        return ""
    found = _taken(tokens, wrapper)
    if not found and wrapper.pages != 1:
        found = _taken(tokens, Wrapper.of([t[0] for t in tokens], [t[1] for t in tokens]))
    blocks: list[tuple[int, str]] = []
    for block, text in found:
        if blocks and blocks[-1][0] == block:
            blocks[-1] = (block, blocks[-1][1] + text)
        else:
            blocks.append((block, text))
    done = (" ".join(entities.unescape(text).split()) for _, text in blocks)
    return "\n".join(x for x in done if x)


def _taken(tokens: list[tuple[str, str, int]], wrapper: Wrapper) -> list[tuple[int, str]]:
    first, end = wrapper.main()
    labels = [t[0] for t in tokens]
    if wrapper.constants:
        labels = marked(labels, [digest(t[1]) for t in tokens if t[0] == "#"], wrapper.constants)
    at = wrapper.place(labels)
    inside = lambda item: first <= item < end
    after, following = [False] * len(tokens), False
    for k in range(len(tokens) - 1, -1, -1):
        after[k] = following
        following = inside(at[k]) if at[k] >= 0 else following
    out, before, slots = [], False, set()
    for k, ((label, text, block), item) in enumerate(zip(tokens, at, strict=True)):
        mine = inside(item) if item >= 0 else before and after[k]
        before = inside(item) if item >= 0 else before
        if mine and label in ("#", "#a"):
            out.append((block, text))
            if item < 0 or not wrapper.fixed(item):
                slots.add(block)
    return [x for x in out if x[0] in slots]


def host(url: str = "url") -> Column:
    return F.lower(F.coalesce(F.regexp_extract(F.col(url), "^[A-Za-z]+://([^/?#]*)", 1), F.lit("")))


def repeated(streams: DataFrame) -> DataFrame:
    """(host, constants): the texts of a host that stand on ``SHARE`` of its different pages, ``SEEN`` at least.

    There are at most 1 / ``SHARE`` times as many as a page has texts.
    """
    held = streams.select("host", F.explode(F.array_distinct("texts")).alias("text")).groupBy("host", "text").agg(F.count("*").alias("seen")).where(F.col("seen") >= SEEN)
    of = streams.groupBy("host").agg(F.count("*").alias("pages"))
    return held.join(of, "host").where(F.col("seen") >= SHARE * F.col("pages")).groupBy("host").agg(F.array_sort(F.collect_set("text")).alias("constants"))


def infer(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """(host, wrapper): pages of equal streams are added up, then different ones meet in groups of about 64 until each host has one."""

    def tokens_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hosts, labels, texts, chars = [], [], [], []
            for h, page in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if tokens := stream(page.as_py() or ""):
                    plain = [t[1] for t in tokens if t[0] == "#"]
                    hosts.append(h)
                    labels.append("\n".join(t[0] for t in tokens))
                    texts.append([digest(x) for x in plain])
                    chars.append([len(x.strip()) for x in plain])
            yield pa.RecordBatch.from_arrays([pa.array(hosts, pa.string()), pa.array(labels, pa.string()), pa.array(texts, pa.list_(pa.int64())), pa.array(chars, pa.list_(pa.int32()))], ["host", "labels", "texts", "chars"])

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[tuple[str, tuple[str, ...]], Wrapper] = {}

        def rows() -> pa.RecordBatch:
            sig = [hashlib.md5("\n".join(labels).encode("utf-8", "surrogatepass")).hexdigest() for _, labels in found]
            return pa.RecordBatch.from_arrays([pa.array([h for h, _ in found], pa.string()), pa.array(sig, pa.string()), pa.array([w.dump() for w in found.values()], pa.string())], ["host", "sig", "wrapper"])

        for batch in batches:
            for h, text, numbers, chars, constants in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                labels, at = text.split("\n"), iter(zip(numbers, chars, strict=True))
                plain = [next(at) if x == "#" else ("", 0) for x in labels]
                mine = Wrapper.of(marked(labels, numbers, frozenset(constants or ())), [str(x) for x, _ in plain], [n for _, n in plain])
                key = (h, mine.labels)
                if key in found:
                    found[key].same(mine)
                else:
                    if len(found) >= 2_000:
                        yield rows()
                        found.clear()
                    found[key] = mine
        yield rows()

    @F.pandas_udf(StringType())
    def same(wrappers: pd.Series) -> str:
        out = Wrapper.load(wrappers.iloc[0])
        for text in wrappers.iloc[1:]:
            out.same(Wrapper.load(text))
        return out.dump()

    @F.pandas_udf(StringType())
    def merge(wrappers: pd.Series) -> str:
        out = Wrapper()
        for w in sorted(map(Wrapper.load, wrappers), key=lambda w: (-w.pages, w.dump())):
            out.merge(w)
        return out.dump()

    fields = ["host", "labels", "texts", "chars"]
    streams = pages.select(host(url).alias("host"), F.col(html)).mapInArrow(tokens_of, "host string, labels string, texts array<bigint>, chars array<int>")
    different = keep(streams.groupBy(*fields).agg(F.count("*").alias("copies")).drop("copies"), "streams")
    constants = keep(repeated(different), "constants")
    size = constants.agg(F.count("*").alias("n"), F.coalesce(F.sum(8 * F.size("constants")), F.lit(0)).alias("bytes")).first()
    small = size.n <= BROADCAST_ROWS and size.bytes <= BROADCAST_BYTES
    rows = different.join(F.broadcast(constants) if small else constants, "host", "left").select(*fields, "constants").mapInArrow(partial, "host string, sig string, wrapper string")
    now = keep(rows.groupBy("host", "sig").agg(same("wrapper").alias("wrapper")).select("host", "wrapper"), "templates")
    release(different, constants)
    while True:
        counts = now.groupBy("host").agg(F.count("*").alias("n"))
        most = counts.agg(F.max("n")).first()[0] or 0
        if most <= GROUP_SIZE:
            found = keep(now.groupBy("host").agg(merge("wrapper").alias("wrapper")), "wrappers")
            release(now)
            return found
        part = F.pmod(F.xxhash64("wrapper"), F.ceil(F.col("n") / GROUP_SIZE))
        last, now = now, keep(now.join(counts, "host").groupBy("host", part.alias("part")).agg(merge("wrapper").alias("wrapper")).select("host", "wrapper"), "templates")
        release(last)


def extract(pages: DataFrame, url: str = "url", html: str = "html", text: str = "text", broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """``pages`` with the main text in column ``text`` (replaced where it exists).

    Null and empty pages, and pages without text outside frames, give an empty text; a null URL counts as the host "";
    repeated rows are treated alike; an empty table gives no rows; other columns stay, whatever their names.
    """
    kept = pages.drop(text) if text in pages.columns else pages
    host_, wrapper_ = free(kept.columns, "host", "wrapper")
    wrappers = infer(pages, url, html).select(F.col("host").alias(host_), F.col("wrapper").alias(wrapper_))
    size = wrappers.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.octet_length(wrapper_)), F.lit(0)).alias("bytes")).first()
    known: dict[str, str] | None = None
    if size.n <= broadcast_rows and size.bytes <= BROADCAST_BYTES:
        known = {r[0]: r[1] for r in wrappers.collect()}
        rows = kept.withColumn(wrapper_, host(url))
    else:
        rows = kept.withColumn(host_, host(url)).join(wrappers, host_, "left").select(*[F.col(f"`{c}`") for c in kept.columns], wrapper_)
    schema = StructType([*kept.schema.fields, StructField(text, StringType())])
    at = kept.columns.index(html)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        loaded: dict[str, Wrapper] = {}
        for batch in batches:
            texts = []
            for page, mark in zip(batch.column(at), batch.column(batch.num_columns - 1), strict=True):
                name = mark.as_py() or ""
                if name not in loaded:
                    if len(loaded) > 5_000:
                        loaded.clear()
                    loaded[name] = Wrapper.load(name if known is None else known.get(name))
                texts.append(main_text(page.as_py(), loaded[name]))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(texts, pa.string())], [*batch.schema.names[:-1], text])

    return rows.mapInArrow(run, schema)


def extract_digest(pages: DataFrame) -> DataFrame:
    out = extract(pages.select("page_id", "url", "html"))
    return out.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"))
