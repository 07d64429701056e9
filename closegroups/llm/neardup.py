"""Near-duplicate classes by Order MinHash.

The k-mers of a text are its runs of five words, each labelled with its number of
earlier occurrences.  Each of `HASHES` hash functions picks the `PICK` smallest
labelled k-mers and keeps them in the order of the text; the tuple is a
bucket key.  Texts that share an order of k-mers share buckets, so the sketch follows edit similarity.
Texts of up to `SHORT` k-mers, where the sketch would miss more, go by k-mers of their own instead: the smallest fifth
or so, as many as two texts within the bound can't both avoid, so that no pair of them is missed.

Exact copies are one node.  Candidates come in three steps, each a fixed number of jobs:

1. Each node meets the first node of one of its sketch buckets.  Verified links are joined to components, and a bucket whose
   nodes lie in one component is done.
2. The nodes of the buckets that are not (a common passage makes unlike texts meet, or copies of copies) are dealt anew by
   their rarest k-mers.  Two texts of n and m k-mers that share at least t meet in the first n - t + 1 and m - t + 1 of any common
   order; here the order is by frequency, so that a common passage comes last and what only one text holds comes first.
   Each node meets one first node of these buckets, and components are joined again.
3. In the buckets that still hold several components, the nodes outside the first node's component are compared with all
   others that lie within both prefixes and in another component.  Hot buckets are split into blocks.  Nothing is skipped but pairs that are connected already or can't reach the bound.

A candidate pair is verified by banded alignment of the two k-mer sequences:
with L aligned of n and m, the similarity is L / (n + m - L); pairs of 0.8 or more are links.

Null texts count as empty; all empty texts are one class.  Texts of fewer than
five words are one k-mer.  Rows with null or repeated ids are rows of their own; a class is named by its smallest
id that is not null.  Very long texts are read whole.  Empty table: no rows.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from closegroups.llm.common import saved

K = 5
SIMILARITY = 0.8
#: A pair at 0.8 misses all buckets with a chance of (1 - C(L, PICK) / C(L / 0.8, PICK)) ** HASHES, L k-mers being shared: 12 in a million for L = 16, 3 for long texts.
PICK, HASHES = 4, 24
SHORT = 16  # k-mers up to which a text's pairs are found without chance
CHUNK = 1 << 15
BLOCK = 4096  # nodes of an open bucket that one task compares with the bucket's outsiders

ODD = np.random.default_rng(2024).integers(1, 1 << 63, HASHES, dtype=np.uint64) | np.uint64(1)
MIX1, MIX2, MIX3 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * MIX1
    x = (x ^ (x >> np.uint64(27))) * MIX2
    return x ^ (x >> np.uint64(31))


def kmers(text: str) -> np.ndarray:
    """64-bit hashes of the runs of five words, in text order."""
    words = text.encode("utf-8", "surrogatepass").split()
    if not words:
        return np.zeros(0, np.uint64)
    w = mixed(np.fromiter(map(zlib.crc32, words), np.uint64, len(words)) + MIX3)
    n = max(1, len(w) - K + 1)
    h = np.zeros(n, np.uint64)
    for i in range(min(K, len(w))):
        h = h * MIX3 + w[i : i + n]
    return mixed(h)


def labelled(h: np.ndarray) -> np.ndarray:
    """Each hash with its number of earlier occurrences mixed in."""
    order = np.argsort(h, kind="stable")
    s = h[order]
    first = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
    if len(first) == len(s):
        return h
    nth = np.arange(len(s)) - np.repeat(first, np.diff(np.append(first, len(s))))
    out = np.empty_like(h)
    out[order] = s + nth.astype(np.uint64) * MIX3
    return out


def sketch(text: str) -> list[int]:
    """A bucket key for each hash function; none for a text without words."""
    h = kmers(text)
    if not len(h):
        return []
    x = labelled(h)
    best = None
    for at in range(0, len(x), CHUNK):
        part = x[at : at + CHUNK, None] * ODD[None, :]
        part = (part ^ (part >> np.uint64(32))) * MIX1
        where = np.argpartition(part, PICK - 1, axis=0)[:PICK] if len(part) > PICK else np.broadcast_to(np.arange(len(part))[:, None], part.shape)
        value, where = np.take_along_axis(part, where, 0), where + at
        if best is not None:
            value, where = np.concatenate([best[0], value]), np.concatenate([best[1], where])
            if len(value) > PICK:
                take = np.argpartition(value, PICK - 1, axis=0)[:PICK]
                value, where = np.take_along_axis(value, take, 0), np.take_along_axis(where, take, 0)
        best = (value, where)
    picked = h[np.sort(best[1], axis=0)]  # retained in text order
    key = np.arange(1, HASHES + 1, dtype=np.uint64) * MIX3
    for row in picked:
        key = mixed(key * MIX2 + row)
    return key.view(np.int64).tolist()


def short_keys(text: str, bound: float = SIMILARITY) -> list[int]:
    """The smallest labelled k-mers, one of which is shared with any text of the wanted similarity."""
    x = np.sort(labelled(kmers(text)))
    return x[: len(x) - math.ceil(len(x) * bound - 1e-9) + 1].view(np.int64).tolist()


def keys_of(text: str, bound: float = SIMILARITY) -> list[int]:
    """Bucket keys.  A pair whose smaller text has up to SHORT k-mers meets by short_keys, since the larger has at most SHORT / bound."""
    n = size_of(text)
    return (short_keys(text, bound) if n <= SHORT / bound + 1e-9 else []) + (sketch(text) if n > SHORT else [])


def size_of(text: str) -> int:
    """Number of k-mers."""
    n = len(text.encode("utf-8", "surrogatepass").split())
    return max(1, n - K + 1) if n else 0


# --- verification ------------------------------------------------------------------------------------------------


def aligned(a: list[int], b: list[int], least: int) -> int:
    """Most elements that a and b share in order, or -1 if fewer than `least`.

    Works outward over diagonals; the band is as wide as `least` allows, which leaves
    len(a) + len(b) - 2 * least elements unaligned.
    """
    lo, hi = 0, min(len(a), len(b))
    while lo < hi and a[lo] == b[lo]:
        lo += 1
    tail = 0
    while tail < hi - lo and a[-1 - tail] == b[-1 - tail]:
        tail += 1
    a, b = a[lo : len(a) - tail], b[lo : len(b) - tail]
    n, m, band = len(a), len(b), len(a) + len(b) + 2 * (lo + tail) - 2 * least
    if band < abs(n - m):
        return -1
    reach = {1: 0}
    for d in range(band + 1):
        for k in range(-d, d + 1, 2):
            if k < -m or k > n:
                continue
            x = reach.get(k + 1, -1) if k == -d or (k != d and reach.get(k - 1, -1) < reach.get(k + 1, -1)) else reach.get(k - 1, -1) + 1
            y = x - k
            if x < 0 or x > n or y < 0 or y > m:
                continue
            while x < n and y < m and a[x] == b[y]:
                x += 1
                y += 1
            reach[k] = x
            if x >= n and y >= m:
                return lo + tail + (n + m - d) // 2
    return -1


def similarity(a: list[int], b: list[int], bound: float = SIMILARITY) -> float:
    """Aligned share of two k-mer sequences; 0 where it is below the bound."""
    n, m = len(a), len(b)
    if not n or not m:
        return 1.0 if n == m else 0.0
    least = math.ceil(bound * (n + m) / (1 + bound) - 1e-9)  # rounding must not lift a whole number by one
    if min(n, m) < least:
        return 0.0
    if (Counter(a) & Counter(b)).total() < least:  # an upper bound of what can be aligned
        return 0.0
    shared = aligned(a, b, least)
    s = shared / (n + m - shared) if shared >= 0 else 0.0
    return s if s >= bound - 1e-12 else 0.0


# --- the distributed part ----------------------------------------------------------------------------------------


def digest(text: Column) -> Column:
    return F.unhex(F.substring(F.sha2(F.coalesce(text, F.lit("")).cast("binary"), 256), 1, 32))


def sketched(docs: DataFrame, bound: float, id_col: str, text_col: str) -> DataFrame:
    """(uid, doc_id, digest, keys, size) of every row; uid is fixed once this is written."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([keys_of(t.as_py(), bound) for t in b.column(2)], pa.list_(pa.int64())), pa.array([size_of(t.as_py()) for t in b.column(2)], pa.int64())], ["doc_id", "digest", "keys", "size"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), digest(F.col(text_col)).alias("digest"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    return rows.mapInArrow(read, "doc_id long, digest binary, keys array<long>, size long").select(F.monotonically_increasing_id().alias("uid"), "*")


def verified(pairs: DataFrame, texts: DataFrame, bound: float) -> DataFrame:
    """(a, b, similarity) of the pairs that are links; pairs (a, b) of node ids, texts (node, text)."""

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, seq = None, []
        for b in batches:
            out = [[], [], []]
            for x, y, s, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), b.column(3), strict=True):
                if y != last:  # rows of one leader often follow each other
                    last, seq = y, kmers(t.as_py()).tolist()
                sim = similarity(kmers(s.as_py()).tolist(), seq, bound)
                if sim > 0:
                    for col, v in zip(out, (x, y, sim), strict=True):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], ["a", "b", "similarity"])

    one = pairs.join(texts.select(F.col("node").alias("a"), F.col("text").alias("text_a")), "a")
    two = one.join(texts.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b")
    return two.select("a", "b", "text_a", "text_b").mapInArrow(check, "a long, b long, similarity double")


def needed(n: Column, m: Column, bound: float) -> Column:
    """K-mers that texts of n and m must share; rounding must not lift a whole number by one."""
    return F.ceil((n + m) * F.lit(bound / (1 + bound)) - 1e-9)


def rare_buckets(nodes: DataFrame, texts: DataFrame, bound: float) -> DataFrame:
    """(key, node, size, nth): each node under the rarest of its labelled k-mers, with their places in the order by frequency.

    Of n k-mers at least bound * n must be shared, with the smallest text allowed, so the first n - bound * n + 1 do for any partner.
    """

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([labelled(kmers(t.as_py())).view(np.int64).tolist() for t in b.column(1)], pa.list_(pa.int64()))], ["node", "keys"])

    own = texts.join(nodes, "node", "left_semi").select("node", "text").mapInArrow(read, "node long, keys array<long>")
    one = saved(own.select("node", F.size("keys").cast("long").alias("size"), F.explode("keys").alias("key")), "kmers")
    held = one.groupBy("key").agg(F.count(F.lit(1)).alias("held")).where("held > 1")
    w = Window.partitionBy("node")
    alone = F.col("size") - F.count(F.lit(1)).over(w)  # k-mers of one text alone come before all shared ones
    ranked = one.join(held, "key").withColumn("nth", alone + F.row_number().over(w.orderBy("held", "key")))
    return ranked.where(F.col("nth") <= F.col("size") - F.ceil(F.col("size") * F.lit(bound) - 1e-9) + 1).select("key", "node", "size", "nth")


def may_link(a: str, b: str, bound: float) -> Column:
    """Whether two entries of one bucket lie in different components and within the prefixes of their sizes."""
    n, m = F.col(f"{a}.size"), F.col(f"{b}.size")
    t = needed(n, m, bound)
    return (F.col(f"{a}.comp") != F.col(f"{b}.comp")) & (F.col(f"{a}.nth") <= n - t + 1) & (F.col(f"{b}.nth") <= m - t + 1)


def still_open(dealt: DataFrame, comp: DataFrame) -> DataFrame:
    """Entries of the buckets that hold several components, with their component and the bucket's first entry and count."""
    now = saved(dealt.join(comp, "node", "left").select("key", "node", "size", "nth", F.coalesce("comp", "node").alias("comp")), "dealt")
    apart = now.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.min(F.struct("nth", "node", "size", "comp")).alias("lead"), F.count(F.lit(1)).alias("held"))
    return saved(now.join(apart.where("lo != hi").select("key", "lead", "held"), "key"), "open")


def lead_pairs(entries: DataFrame, bound: float) -> DataFrame:
    """(a, b): each node with one first node of its open buckets."""
    met = entries.alias("x").where(may_link("x", "lead", bound))
    return met.groupBy(F.col("x.node").alias("a")).agg(F.min("lead.node").alias("b"))


def outsider_pairs(entries: DataFrame, bound: float) -> DataFrame:
    """(a, b): all pairs of the open buckets that may link two components.

    Of such a pair, one node at least lies outside the first node's component; these are sent to all blocks of the bucket.
    """
    blocks = F.ceil(F.col("held") / BLOCK).cast("long")
    outside = entries.where(F.col("comp") != F.col("lead.comp")).select("key", "node", "size", "nth", "comp", F.explode(F.sequence(F.lit(0).cast("long"), blocks - 1)).alias("block"))
    everyone = entries.select("key", "node", "size", "nth", "comp", (F.col("comp") == F.col("lead.comp")).alias("inside"), F.pmod(F.xxhash64("node"), blocks).alias("block"))
    x, y = outside.alias("x"), everyone.alias("y")
    once = F.col("y.inside") | (F.col("x.node") > F.col("y.node"))
    met = x.join(y, (F.col("x.key") == F.col("y.key")) & (F.col("x.block") == F.col("y.block")) & once & may_link("x", "y", bound))
    return met.select(F.greatest("x.node", "y.node").alias("a"), F.least("x.node", "y.node").alias("b")).distinct()


def components(links: DataFrame) -> DataFrame:
    """(node, comp) of every node that a link touches: comp is the smallest node connected to it.

    Alternates hooking of each component to its smallest neighbour with pointer jumping.
    """
    ends = F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")
    both = saved(links.select(ends).select("e.a", "e.b").distinct(), "links")
    comp = saved(both.groupBy(F.col("a").alias("node")).agg(F.least("a", F.min("b")).alias("comp")), "comp")
    while True:
        jumped = comp.alias("x").join(comp.alias("y"), F.col("x.comp") == F.col("y.node")).select(F.col("x.node").alias("node"), F.col("y.comp").alias("comp"), (F.col("x.comp") != F.col("y.comp")).alias("moved"))
        jumped = saved(jumped, "comp")
        if jumped.where("moved").limit(1).count():
            comp = jumped.select("node", "comp")
            continue
        comp = jumped.select("node", "comp")
        # Edges between different components, as (component, smallest neighbour component).
        cross = both.join(comp.select(F.col("node").alias("a"), F.col("comp").alias("ca")), "a").join(comp.select(F.col("node").alias("b"), F.col("comp").alias("cb")), "b").where("ca > cb")
        hooks = saved(cross.groupBy(F.col("ca").alias("comp")).agg(F.min("cb").alias("to")), "hooks")
        if not hooks.limit(1).count():
            return comp
        comp = saved(comp.join(hooks, "comp", "left").select("node", F.coalesce("to", "comp").alias("comp")), "comp")


def joined(comp: DataFrame, links: DataFrame) -> DataFrame:
    """Components after more links; only the links between components are gone through."""
    of = lambda end: comp.select(F.col("node").alias(end), F.col("comp").alias(f"c{end}"))
    between = links.join(of("a"), "a", "left").join(of("b"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")).where("a != b")
    merged = components(between)
    known = comp.union(merged.select("node", F.col("node").alias("comp"))).distinct()
    return saved(known.join(merged.select(F.col("node").alias("comp"), F.col("comp").alias("to")), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp")), "comp")


def near_duplicates(docs: DataFrame, bound: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest, class_id, n_class, keep) of every row; keep marks one row's document of each class.

    The class of a text is named by its smallest doc_id; keep is true for the rows with that id and that text.
    """
    rows = saved(sketched(docs, bound, id_col, text_col), "sketches")
    nodes = saved(rows.groupBy("digest").agg(F.min("uid").alias("node"), F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("n"), F.first("keys").alias("keys"), F.first("size").alias("size")), "nodes")
    buckets = nodes.select("node", "size", F.explode("keys").alias("key"))
    shared = saved(buckets.groupBy("key").agg(F.count(F.lit(1)).alias("held"), F.min(F.struct("node", "size")).alias("lead")).where("held > 1"), "buckets")
    member = saved(buckets.join(shared, "key").select("key", "node", "size", "lead"), "members")
    alike = F.least("size", "lead.size") >= needed(F.col("size"), F.col("lead.size"), bound)
    first = member.where((F.col("node") != F.col("lead.node")) & alike).groupBy(F.col("node").alias("a")).agg(F.min("lead.node").alias("b"))
    involved = nodes.join(member.select("node").distinct(), "node", "left_semi").select("node", "rep", "digest")
    source = docs.select(F.col(id_col).cast("long").alias("rep"), digest(F.col(text_col)).alias("digest"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    same = source["rep"].eqNullSafe(involved["rep"]) & (source["digest"] == involved["digest"])
    texts = saved(source.join(involved, same).select("node", "text").dropDuplicates(["node"]), "texts")

    comp = components(saved(verified(first, texts, bound), "verified"))
    now = member.join(comp, "node", "left").select("key", "node", F.coalesce("comp", "node").alias("comp"))
    apart = now.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo != hi").select("key")
    dealt = saved(rare_buckets(member.join(apart, "key", "left_semi").select("node").distinct(), texts, bound), "rare")
    for candidates in (lead_pairs, outsider_pairs):
        comp = joined(comp, saved(verified(candidates(still_open(dealt, comp), bound), texts, bound), "verified"))
    named = nodes.join(comp, "node", "left").select("node", "digest", "rep", "n", F.coalesce("comp", "node").alias("comp"))
    named = saved(named, "named")
    classes = named.groupBy("comp").agg(F.min("rep").alias("class_id"), F.min_by("node", "rep").alias("by_rep"), F.min("node").alias("by_node"), F.sum("n").alias("n_class"))
    of_text = named.join(classes, "comp").select("digest", "class_id", "n_class", (F.col("node") == F.coalesce("by_rep", "by_node")).alias("lead"))
    out = rows.select("doc_id", "digest").join(of_text, "digest")
    keep = F.col("lead") & F.col("doc_id").eqNullSafe(F.col("class_id"))
    return out.select("doc_id", "digest", "class_id", "n_class", keep.alias("keep"))


def deduplicated(docs: DataFrame, bound: float = SIMILARITY) -> DataFrame:
    """One row of each class, with all columns of docs."""
    kept = near_duplicates(docs, bound).where("keep").select(F.col("doc_id").alias("__id"), F.col("digest").alias("__digest"))
    own = docs.withColumn("__own", digest(F.col("text")))
    both = own.join(kept.distinct(), F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__own") == F.col("__digest")))
    return both.dropDuplicates(["__id", "__digest"]).select(*[own[c] for c in docs.columns])
