"""Benchmark decontamination: Wu-Manber search of many word windows.

Texts are brought to one form (A-Z lower-cased, words of [0-9a-z and all
characters beyond 7 bits] joined by single spaces), so that an occurrence of a
window of words is an occurrence of a byte string between spaces.  For each
length class of windows a table gives, for the block of bytes that ends at a
position, how far the search may jump; where it may not, the hash of the block
selects the few windows that end so, and direct comparison confirms them.

Windows: ten consecutive words of an item; an item of fewer words, but not
none, is one window.  The windows are sent to every task, in as many blocks as the size bound
asks for; every block is matched against all rows, one after the other, and what they find in a row is united.

Null text has no words.  Items with null or wordless text have no windows.
Null item ids are listed as the empty string.  Repeated items count by id once; repeated rows each keep theirs.
Rows with null ids are kept.  Empty tables: no rows, or no hits.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import MODEL_BYTES, checked

WINDOW = 10
BLOCK_BYTES = 8 << 20  # of benchmark text that one search takes

_TO_WORD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))
HITS = "doc_id long, n_words long, n_hit long, items array<string>"


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(_TO_WORD).split()


def windows_of(items: list[tuple[str, str | None]], size: int = WINDOW) -> dict[bytes, list[str]]:
    """Byte string of each window, with spaces on both ends, to the items that hold it."""
    found: dict[bytes, list[str]] = {}
    for item, text in items:
        w = words_of(text)
        for i in range(max(1, len(w) - size + 1) if w else 0):
            own = found.setdefault(b" %b " % b" ".join(w[i : i + size]), [])
            if item not in own:
                own.append(item)
    return found


class WuManber:
    """Search for many byte strings of at least `least` bytes."""

    def __init__(self, patterns: list[bytes], block: int | None = None):
        self.least = m = min(map(len, patterns))
        self.block = b = block or max(2, min(m // 3, 16))
        self.shift: dict[bytes, int] = {}
        self.bucket: dict[bytes, dict[bytes, list[bytes]]] = {}
        for p in patterns:
            for end in range(b, m + 1):  # only the first m bytes count for jumps
                key = p[end - b : end]
                self.shift[key] = min(self.shift.get(key, m), m - end)
            self.bucket.setdefault(p[m - b : m], {}).setdefault(p[:b], []).append(p)

    def search(self, text: bytes) -> Iterator[tuple[int, bytes]]:
        m, b, far = self.least, self.block, self.least - self.block + 1
        shift, at, n = self.shift.get, self.least, len(text)
        while at <= n:
            jump = shift(text[at - b : at], far)
            if jump:
                at += jump
                continue
            begin = at - m
            for p in self.bucket[text[at - b : at]].get(text[begin : begin + b], ()):
                if text.startswith(p, begin):
                    yield begin, p
            at += 1


def length_class(p: bytes) -> int:
    return len(p).bit_length()


def searchers(patterns: list[bytes]) -> list[WuManber]:
    """One search for each class of lengths, so that one short window does not slow the others down."""
    by: dict[int, list[bytes]] = {}
    for p in patterns:
        by.setdefault(length_class(p), []).append(p)
    return [WuManber(ps) for _, ps in sorted(by.items())]


def spans_of(text: bytes, engines: list[WuManber]) -> tuple[list[tuple[int, int]], set[bytes]]:
    """Where windows occur, from a space to the last byte of a word, and which."""
    spans, seen = [], set()
    for e in engines:
        for begin, p in e.search(text):
            seen.add(p)
            spans.append((begin, begin + len(p) - 1))
    return spans, seen


def words_in(text: bytes, spans: list[tuple[int, int]]) -> int:
    """How many words lie in the spans; each counts once."""
    n, done = 0, 0
    for begin, end in sorted(spans):
        begin = max(begin, done)
        if end > begin:
            n += text.count(b" ", begin, end)
            done = end
    return n


def hit_words(text: bytes, engines: list[WuManber]) -> tuple[int, set[bytes]]:
    """How many words lie in an occurrence, and the windows that occur."""
    spans, seen = spans_of(text, engines)
    return words_in(text, spans), seen


def halves(item: str, text: str | None, window: int) -> list[tuple[str, str]]:
    """Two parts of an item that have its windows between them; none if it has one window at most."""
    w = words_of(text)
    m = (len(w) - window + 1) // 2
    return [(item, b" ".join(part).decode("utf-8", "surrogatepass")) for part in (w[: m + window - 1], w[m:])] if m > 0 else []


def blocks(items: Iterable[tuple[str, str | None]], window: int, limit: int = 0) -> Iterator[list[tuple[str, str | None]]]:
    """The items in lists of at most `limit` bytes of text (BLOCK_BYTES if 0); longer items are cut between windows."""
    limit, block, held = limit or BLOCK_BYTES, [], 0
    todo = [iter(items)]
    while todo:
        for item, text in todo[-1]:
            size = len((text or "").encode("utf-8", "surrogatepass"))
            if size > limit and (parts := halves(item, text, window)):
                todo.append(iter(parts))
                break
            if block and held + size > limit:
                yield block
                block, held = [], 0
            block.append((item, text))
            held += size
        else:
            todo.pop()
    if block:
        yield block


def packed(block: list[tuple[str, str | None]], window: int) -> Iterator[bytes]:
    """The block's tables, in as many parts as keep within the bound of what is sent at once."""
    data = pickle_of(block, window)
    if len(data) <= MODEL_BYTES:
        yield data
        return
    parts = [block[: len(block) // 2], block[len(block) // 2 :]] if len(block) > 1 else [[x] for x in halves(*block[0], window)]
    if not parts:
        checked(data, "one window")
    for part in parts:
        yield from packed(part, window)


def pickle_of(items: list[tuple[str, str | None]], window: int) -> bytes:
    found = windows_of(items, window)
    return pickle.dumps((found, [vars(e) for e in searchers(list(found))]))


def shipped_blocks(docs: DataFrame, items: Iterable[tuple[str, str | None]], window: int) -> list:
    """One broadcast for each block; the driver holds one block at a time."""
    return [docs.sparkSession.sparkContext.broadcast(data) for block in blocks(items, window) for data in packed(block, window)]


def opened(shipped: list) -> Iterator[tuple[dict[bytes, list[str]], list[WuManber]]]:
    """The blocks in turn; a worker holds one of them at a time."""
    for one in shipped:
        yield unpacked(one.value)
        if len(shipped) > 1:
            one.__dict__.pop("_value", None)  # read again from the worker's file


def unpacked(data: bytes) -> tuple[dict[bytes, list[str]], list[WuManber]]:
    owners, states = pickle.loads(data)
    own = []
    for state in states:
        own.append(WuManber.__new__(WuManber))
        own[-1].__dict__.update(state)
    return owners, own


def matches(docs: DataFrame, items: Iterable[tuple[str, str | None]], window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """HITS of every row against the windows of items."""
    shipped = shipped_blocks(docs, items, window)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only = list(opened(shipped)) if len(shipped) == 1 else None
        for b in batches:
            texts = [b" %b " % b" ".join(w) if w else b"" for w in (words_of(t.as_py()) for t in b.column(1))]
            spans, hits = [[] for _ in texts], [set() for _ in texts]
            for owners, own in only or opened(shipped):
                for i, text in enumerate(texts):
                    if text:
                        where, seen = spans_of(text, own)
                        spans[i] += where
                        hits[i].update(x for p in seen for x in owners[p])
            n_words = [max(0, t.count(b" ") - 1) for t in texts]
            n_hit = [words_in(t, x) for t, x in zip(texts, spans, strict=True)]
            hit_items = [sorted(x) for x in hits]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array(hit_items, pa.list_(pa.string()))], ["doc_id", "n_words", "n_hit", "items"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(find, HITS)


def items_of(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", limit: int = BLOCK_BYTES) -> list[tuple[str, str | None]]:
    """The benchmark's rows, after a check of their size: they are a stated query set, not corpus rows."""
    size = benchmark.agg(F.coalesce(F.sum(F.octet_length(F.col(text_col))), F.lit(0)).alias("n")).first().n
    if size > limit:
        raise ValueError(f"benchmark texts take {size} bytes, over {limit}: pass them to contaminated() in blocks, or raise the limit")
    return list(streamed(benchmark, id_col, text_col))


def streamed(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text") -> Iterator[tuple[str, str | None]]:
    """The benchmark's rows, a partition at a time."""
    for r in benchmark.select(F.col(id_col).cast("string").alias("item"), F.col(text_col).alias("text")).toLocalIterator():
        yield r.item or "", r.text


def contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, n_words, n_hit, items, n_items, items_sha256, contaminated) for every row of docs."""
    hits = matches(docs, streamed(benchmark), window)
    return hits.select(
        "doc_id", "n_words", "n_hit", "items", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def kept(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of docs, with all their columns, that hold no window of the benchmark."""
    shipped = shipped_blocks(docs, streamed(benchmark), window)
    at = docs.columns.index("text")

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only = list(opened(shipped)) if len(shipped) == 1 else None
        for b in batches:
            texts = [b" %b " % b" ".join(words_of(t.as_py())) for t in b.column(at)]
            clean = [True] * len(texts)
            for _, own in only or opened(shipped):
                clean = [c and not any(True for e in own for _ in e.search(t)) for c, t in zip(clean, texts, strict=True)]
            yield b.filter(pa.array(clean, pa.bool_()))

    return docs.mapInArrow(find, docs.schema)
