"""Packing: concatenate and cut.

Pass one turns every document into token ids (its text's, then one end id) and
writes them with the number of the partition and the running total in it.
Prefix sums over the partitions' totals then give each document its global
offset.  Pass two cuts the ids at every multiple
of the sequence length; a document that lies across a border gives one piece
on either side, which is the boundary record.  Only the very last sequence is
short, so at most one sequence is padded.

Null text: as the empty text, so only the end id.  Very long texts give many pieces.  Repeated
rows are packed each.  Null ids are kept.  Empty table: no rows.
"""

from __future__ import annotations

import base64
import json
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.llm.common import kept_in_worker, saved

SEQUENCE = 1024
END = 0

TOKENS = "part int, doc_id long, doc_tokens long, before long, ids binary"
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


class Encoder:
    """Ids of a byte-level vocabulary; equal to the tokenizers library on the JSON form of the same vocabulary.

    special: the string of a special token in a text gives that token's id, as the library does by itself; otherwise it is ordinary text.
    """

    def __init__(self, ranks_path: str | None = None, vocabulary_path: str | None = None, special: bool = True):
        from closegroups import _tokenizer_assets
        import tiktoken

        with open(ranks_path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.special = {}
        if special:
            with open(vocabulary_path or _tokenizer_assets.path("byte_bpe_50k.json"), encoding="utf-8") as f:
                self.special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}
        self.encoding = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=self.special)

    def ids(self, text: str) -> np.ndarray:
        """Ids of the text, then the end id."""
        marked = any(t in text for t in self.special)
        return np.array([*(self.encoding.encode(text, allowed_special="all") if marked else self.encoding.encode_ordinary(text)), END], "<u4")


def tokenized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", ranks_path: str | None = None) -> DataFrame:
    """TOKENS of every document; before: the tokens ahead of it in its partition."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, at = kept_in_worker(f"encoder {ranks_path}", lambda: Encoder(ranks_path)), TaskContext.get().partitionId(), 0
        for b in batches:
            ids = [encoder.ids(t.as_py() or "") for t in b.column(1)]
            sizes = np.array([len(x) for x in ids], np.int64)
            ahead = at + np.cumsum(sizes) - sizes
            at += int(sizes.sum())
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(ids), part, np.int32)), b.column(0), pa.array(sizes), pa.array(ahead), pa.array([narrow(x) for x in ids], pa.binary())],
                ["part", "doc_id", "doc_tokens", "before", "ids"],
            )

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(encode, TOKENS)


def narrow(ids: np.ndarray) -> bytes:
    """Two bytes an id where all fit, after a byte that tells the width."""
    return b"\x02" + ids.astype("<u2").tobytes() if ids.max() <= 0xFFFF else b"\x04" + ids.tobytes()


def widened(ids: bytes) -> np.ndarray:
    return np.frombuffer(ids, "<u2" if ids[0] == 2 else "<u4", offset=1).astype("<u4")


def pack(tokens: DataFrame, sequence: int = SEQUENCE, keep_ids: bool = True) -> DataFrame:
    """PIECES of written TOKENS; without keep_ids the ids column stays null."""
    totals = tokens.groupBy("part").agg(F.sum("doc_tokens").alias("total"))
    bases, at = {}, 0
    for r in sorted(totals.collect()):  # a row for each task of pass one, not for each document
        bases[r.part], at = at, at + r.total

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 7 + [pa.binary()]
        for b in batches:
            rows = []
            for part, doc_id, n, before, ids in zip(*(c.to_pylist() for c in b.columns), strict=True):
                x, first, s = widened(ids), bases[part] + before, 0
                while s < n:
                    seq, off = divmod(first + s, sequence)
                    size = min(sequence - off, n - s)
                    raw = x[s : s + size].tobytes()
                    rows.append((doc_id, s, size, zlib.crc32(raw), n, seq, off, raw if keep_ids else None))
                    s += size
            cols = list(zip(*rows, strict=True)) or [()] * 8
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [c.split()[0] for c in PIECES.split(", ")])

    return tokens.select("part", "doc_id", "doc_tokens", "before", "ids").mapInArrow(cut, PIECES)


def packed_pieces(docs: DataFrame, sequence: int = SEQUENCE, keep_ids: bool = True) -> DataFrame:
    """Both passes: tokenise and write, then cut what was written."""
    return pack(saved(tokenized(docs), "tokens"), sequence, keep_ids)


def sequences(pieces: DataFrame, sequence: int = SEQUENCE, pad: int = END) -> DataFrame:
    """Whole sequences as arrays of ids, the last one padded; a sequence gathers at most `sequence` pieces."""
    parts = pieces.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "start", "length", "ids"))).alias("p"))

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = []
            for p in b.column(1).to_pylist():
                x = np.frombuffer(b"".join(q["ids"] for q in p), "<u4").astype(np.int32)
                ids.append(np.pad(x, (0, sequence - len(x)), constant_values=pad))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], ["sequence_id", "ids"])

    return parts.mapInArrow(join, "sequence_id long, ids array<int>")
