"""Substring deduplication by super-k-mer partitioning.

A window is `WINDOW` consecutive words.  The minimiser of a window is its run of
`MINI` words with the smallest hash; neighbouring windows with the same
minimiser form a super-k-mer, whose words travel as one packed string to the
minimiser's bucket.  There the windows are sorted, and each distinct window gets the smallest
document that holds it.  A word goes if a window over it also starts in a smaller document.

Only minimisers that occur in two documents or more are sent on: a window that two
documents share has its minimiser in both.  Equal packed strings are merged before they travel, so copies cost
one string a partition.  A bucket that many different strings share (a common
line within varying text) is split: its windows travel singly, dealt by their own hash.

Words are the runs without the characters 9 to 13 and 32.  Null texts have none.
Rows with null ids come last: they lose words to others, and no row loses words to them.
Repeated rows with one id take nothing from each other.  Very long texts are read whole.  Empty table: no rows.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import saved
from closegroups.llm.neardup import MIX2, MIX3, mixed

WINDOW = 50
MINI = 8
CROWD = 256  # documents with one minimiser from which its windows travel singly
LAST = (1 << 63) - 1  # stands for a null id
MERGED = 20_000  # packed strings that a task holds to merge equal ones
WORD = re.compile(r"[^\x20\x09-\x0D]+")

RUNS = "row long, doc_id long, mini long, start int, n int"
PACKED = "bucket long, packed string, doc_id long"
REFS = "ref binary, row long, doc_id long, start int, n int"


def words_of(text: str | None) -> list[str]:
    return WORD.findall(text or "")


def super_kmers(words: list[str], window: int = WINDOW, mini: int = MINI) -> list[tuple[int, int, int]]:
    """(minimiser hash, first window, number of windows) of each run of windows with one leftmost minimiser."""
    n = len(words) - window + 1
    if n < 1:
        return []
    w = mixed(np.fromiter((zlib.crc32(x.encode("utf-8", "surrogatepass")) for x in words), np.uint64, len(words)) + MIX3)
    h = np.zeros(len(words) - mini + 1, np.uint64)
    for i in range(mini):
        h = h * MIX2 + w[i : i + len(h)]
    h = mixed(h)
    # Smallest of each `span` hashes, by doubling; the leftmost wins where they tie.
    span, size, best, at = window - mini + 1, 1, h, np.arange(len(h))
    while size < span:
        step = min(size, span - size)
        left, right = best[: len(best) - step], best[step:]
        later = right < left
        best, at = np.where(later, right, left), np.where(later, at[step:], at[: len(at) - step])
        size += step
    cuts = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
    return list(zip(best.view(np.int64)[cuts].tolist(), cuts.tolist(), np.diff(np.append(cuts, n)).tolist(), strict=True))


def row_key(id_col: str = "doc_id", text_col: str = "text"):
    """Tells rows of one id apart by their text; equal rows share all results.  Used together with the id, so that texts of different ids never meet."""
    return F.xxhash64(F.col(id_col), F.col(text_col))


def runs(docs: DataFrame, window: int, mini: int) -> DataFrame:
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows, ids, out = [], [], [[], [], []]
            for row, doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                got = super_kmers(words_of(text.as_py()), window, mini)
                rows += [row] * len(got)
                ids += [doc] * len(got)
                for col, v in zip(out, zip(*got, strict=True), strict=False):
                    col += v
            yield pa.RecordBatch.from_arrays([pa.array(rows, pa.int64()), pa.array(ids, pa.int64()), pa.array(out[0], pa.int64()), pa.array(out[1], pa.int32()), pa.array(out[2], pa.int32())], ["row", "doc_id", "mini", "start", "n"])

    return docs.select("row", "doc_id", "text").mapInArrow(read, RUNS)


def cut(words: list[str], mini: int, start: int, n: int, crowd: bool, window: int) -> Iterator[tuple[int, int, int, str]]:
    """(bucket, start, number of windows, packed) of a run: one string, or one a window."""
    if not crowd:
        yield mini, start, n, " ".join(words[start : start + n + window - 1])
        return
    for s in range(start, start + n):
        packed = " ".join(words[s : s + window])
        yield int.from_bytes(hashlib.blake2b(packed.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little", signed=True), s, 1, packed


def ref_of(packed: str) -> bytes:
    return hashlib.blake2b(packed.encode("utf-8", "surrogatepass"), digest_size=16).digest()


def packed_strings(wanted: DataFrame, window: int) -> DataFrame:
    """PACKED: each distinct string with the smallest document of the partition that holds it."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple[int, str], int] = {}

        def flush() -> pa.RecordBatch:
            cols = list(zip(*((k, p, d) for (k, p), d in held.items()), strict=True)) or [(), (), ()]
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.string()), pa.array(cols[2], pa.int64())], ["bucket", "packed", "doc_id"])

        for b in batches:
            for doc, text, own in zip(b.column(1).to_pylist(), b.column(2), b.column(3), strict=True):
                words = words_of(text.as_py())
                for r in own.as_py():
                    for bucket, _, _, packed in cut(words, r["mini"], r["start"], r["n"], r["crowd"], window):
                        key = (bucket, packed)
                        held[key] = min(held.get(key, LAST), doc)
                if len(held) >= MERGED:
                    yield flush()
        yield flush()

    return wanted.mapInArrow(read, PACKED)


def references(wanted: DataFrame, window: int) -> DataFrame:
    """REFS: which rows hold a packed string, and where."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [[], [], [], [], []]
            for row, doc, text, own in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3), strict=True):
                words = words_of(text.as_py())
                for r in own.as_py():
                    for _, start, n, packed in cut(words, r["mini"], r["start"], r["n"], r["crowd"], window):
                        for col, v in zip(out, (ref_of(packed), row, doc, start, n), strict=True):
                            col.append(v)
            kinds = [pa.binary(), pa.int64(), pa.int64(), pa.int32(), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["ref", "row", "doc_id", "start", "n"])

    return wanted.mapInArrow(read, REFS)


def owners(strings: list[tuple[str, int]], window: int) -> Iterator[tuple[str, list[tuple[int, int, int]]]]:
    """For each packed string of one bucket: (first window, number, smallest document) of its runs of windows with one owner."""
    if len(strings) == 1:
        packed, doc = strings[0]
        yield packed, [(0, packed.count(" ") + 2 - window, doc)]
        return
    seen = []
    for i, (packed, doc) in enumerate(strings):
        words = packed.split(" ")
        seen += [(" ".join(words[s : s + window]), doc, i, s) for s in range(len(words) - window + 1)]
    seen.sort()
    found: list[list[tuple[int, int]]] = [[] for _ in strings]
    for _, group in groupby(seen, key=lambda x: x[0]):
        least = None
        for _, doc, i, s in group:  # sorted, so the first is the smallest document
            least = doc if least is None else least
            found[i].append((s, least))
    for (packed, _), own in zip(strings, found, strict=True):
        spans: list[tuple[int, int, int]] = []
        for s, doc in sorted(own):
            if spans and spans[-1][2] == doc and sum(spans[-1][:2]) == s:
                spans[-1] = (spans[-1][0], spans[-1][1] + 1, doc)
            else:
                spans.append((s, 1, doc))
        yield packed, spans


def counted(strings: DataFrame, window: int) -> DataFrame:
    """(ref, spans) of each packed string, from the sorted windows of its bucket."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind = pa.list_(pa.struct([("at", pa.int32()), ("n", pa.int32()), ("owner", pa.int64())]))

        def rows():
            for b in batches:
                yield from zip(*(c.to_pylist() for c in b.columns), strict=True)

        refs, spans = [], []
        for _, group in groupby(rows(), key=lambda r: r[0]):
            merged: dict[str, int] = {}
            for _, packed, doc in group:
                merged[packed] = min(merged.get(packed, LAST), doc)
            for packed, own in owners(list(merged.items()), window):
                refs.append(ref_of(packed))
                spans.append([{"at": a, "n": n, "owner": d} for a, n, d in own])
            if len(refs) >= 4096:
                yield pa.RecordBatch.from_arrays([pa.array(refs, pa.binary()), pa.array(spans, kind)], ["ref", "spans"])
                refs, spans = [], []
        yield pa.RecordBatch.from_arrays([pa.array(refs, pa.binary()), pa.array(spans, kind)], ["ref", "spans"])

    return strings.mapInArrow(read, "ref binary, spans array<struct<at: int, n: int, owner: long>>")


def removals(docs: DataFrame, window: int = WINDOW, mini: int = MINI, crowd: int = CROWD) -> DataFrame:
    """(row, doc_id, cuts): merged spans [first word, end) that leave each row; docs has row, doc_id (never null) and text."""
    own = saved(runs(docs, window, mini), "runs")
    by_mini = own.groupBy("mini").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.approx_count_distinct("doc_id", 0.2).alias("docs"))
    # Written, so that both sides of the next join are plain exchanges, which Spark splits where a minimiser is hot.
    shared = saved(by_mini.where("lo != hi").select("mini", (F.col("docs") >= crowd).alias("crowd")), "shared")
    need = own.join(shared, "mini").groupBy("row", "doc_id").agg(F.collect_set(F.struct("mini", "start", "n", "crowd")).alias("own"))
    wanted = docs.join(need, ["row", "doc_id"]).select("row", "doc_id", "text", "own")
    strings = packed_strings(wanted, window).repartition("bucket").sortWithinPartitions("bucket")
    spans = counted(strings, window)
    hit = references(wanted, window).join(spans, "ref").select("row", "doc_id", F.col("start").alias("base"), F.explode("spans").alias("s")).where(F.col("s.owner") < F.col("doc_id"))
    first = F.col("base") + F.col("s.at")
    pieces = hit.select("row", "doc_id", F.struct(first.alias("a"), (first + F.col("s.n") + F.lit(window - 1)).alias("b")).alias("cut"))
    return pieces.groupBy("row", "doc_id").agg(F.array_sort(F.collect_set("cut")).alias("cuts"))


def kept_words(words: list[str], cuts: list[dict] | None) -> tuple[list[str], int]:
    """Words outside the cuts, and how many are inside."""
    if not cuts:
        return words, 0
    out, done, gone = [], 0, 0
    for c in cuts:
        begin, end = max(done, c["a"]), c["b"]
        out += words[done:begin]
        gone += max(0, end - begin)
        done = max(done, end)
    return out + words[done:], gone


def prepared(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return docs.select(row_key(id_col, text_col).alias("row"), F.coalesce(F.col(id_col).cast("long"), F.lit(LAST)).alias("doc_id"), F.col(text_col).cast("string").alias("text"))


def deduplicated(docs: DataFrame, window: int = WINDOW, mini: int = MINI, crowd: int = CROWD, digest_only: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256, text) of every row; text holds the kept words joined by a space, or null for digest_only."""
    src = prepared(docs)
    cuts = removals(src, window, mini, crowd)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [[], [], [], []]
            for text, own in zip(b.column(1), b.column(2), strict=True):
                words = words_of(text.as_py())
                kept, gone = kept_words(words, own.as_py())
                joined = " ".join(kept)
                for col, v in zip(out, (len(words), gone, hashlib.sha256(joined.encode("utf-8", "surrogatepass")).hexdigest(), None if digest_only else joined), strict=True):
                    col.append(v)
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, k) for c, k in zip(out, kinds, strict=True))], ["doc_id", "n_words", "n_removed", "kept_sha256", "text"])

    both = src.join(cuts, ["row", "doc_id"], "left").select(F.when(F.col("doc_id") != LAST, F.col("doc_id")).alias("doc_id"), "text", "cuts")
    return both.mapInArrow(read, "doc_id long, n_words long, n_removed long, kept_sha256 string, text string")


def cleaned(docs: DataFrame, window: int = WINDOW, mini: int = MINI, crowd: int = CROWD) -> DataFrame:
    """All rows and columns of docs; a text that loses words becomes its kept words joined by a space, and n_chars, if there, its length."""
    cuts = removals(prepared(docs), window, mini, crowd).select(F.col("row").alias("__row"), F.col("doc_id").alias("__id"), F.col("cuts").alias("__cuts"))
    own = docs.withColumn("__row", row_key()).withColumn("__id", F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)))
    both = own.join(cuts, ["__row", "__id"], "left").select(*docs.columns, "__cuts")
    at, size_at = docs.columns.index("text"), docs.columns.index("n_chars") if "n_chars" in docs.columns else None

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = []
            for text, own in zip(b.column(at), b.column(b.num_columns - 1), strict=True):
                text, own = text.as_py(), own.as_py()
                texts.append(" ".join(kept_words(words_of(text), own)[0]) if own else text)
            cols = list(b.columns[:-1])
            cols[at] = pa.array(texts, cols[at].type)
            if size_at is not None:
                cols[size_at] = pa.array([n if c is None else len(t) for t, c, n in zip(texts, b.column(b.num_columns - 1).to_pylist(), cols[size_at].to_pylist(), strict=True)], cols[size_at].type)
            yield pa.RecordBatch.from_arrays(cols, b.schema.names[:-1])

    return both.mapInArrow(read, docs.schema)
