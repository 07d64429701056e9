"""Closest groups for a great many keyword sets: packed lists of places, each sent once to the block of sets that use it.

A word's list holds each of its places once, with the smallest id there, in a few bytes a place. Sets are dealt to blocks by their
most frequent keyword, so that the longest lists travel once; equal sets are solved once. A block looks for groups within a
distance that grows fourfold until one is found: all groups within it are gone through, so the best of them is the best of all.

Sets of frequent keywords would send long lists to many blocks, but their groups are small. They are looked for by tile first: each
place goes to its tile and to the tiles within a short reach, so a tile sees all groups of that size around its own places. Only
sets without a group within the reach go on to the blocks.
"""

from __future__ import annotations

import math
import re
from collections import OrderedDict, defaultdict
from collections.abc import Iterator
from itertools import count, pairwise

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closegroups.functions.shared import saved

FLUSH = 4_000_000  # postings that a task gathers before it passes them on
CHUNK = 4096  # places a row
PACK_FROM = 64  # places from which a row is compressed
BLOCK = 2_000_000  # places that the lists of a block hold, about
CACHED = 8_000_000  # places that a block keeps in the order of some grid
SLICE = 1_000_000  # partial groups at a time
FINEST = 8  # side of the finest grid
FREQUENT = 500  # rows of a set's keywords but the last, from which tiles are tried first
REACHES = 32  # the reach is this part of the narrowest tile
SMALL = 400_000  # rows up to which a table is sent to all executors
LISTS = "token string, df long, n int, part int, places binary"
FOUND = "terms string, d long, ids array<long>, x double, y double"


class Layout:
    """How a place becomes bytes: whole numbers above the least ones, each as wide as the largest needs."""

    def __init__(self, least: tuple[int, int, int], most: tuple[int, int, int]):
        self.least = least
        self.widths = [max(1, (int(b - a).bit_length() + 7) // 8) for a, b in zip(least, most, strict=True)]
        self.size = sum(self.widths)
        self.extent = max(b - a for a, b in zip(least[:2], most[:2], strict=True))

    def pack(self, cols: list[np.ndarray]) -> np.ndarray:
        """A row of bytes for each place (c0, c1, id)."""
        return np.concatenate([(c - a).astype("<i8").view(np.uint8).reshape(-1, 8)[:, :w] for c, a, w in zip(cols, self.least, self.widths, strict=True)], axis=1)

    def unpack(self, rows: np.ndarray) -> list[np.ndarray]:
        out, at = [], 0
        for a, w in zip(self.least, self.widths, strict=True):
            wide = np.zeros((len(rows), 8), np.uint8)
            wide[:, :w] = rows[:, at : at + w]
            out.append(wide.view("<i8").ravel().astype(np.int64, copy=False) + a)
            at += w
        return out


def layout_of(places: DataFrame) -> Layout | None:
    """None if there are no places."""
    r = places.agg(*[f(c).alias(f"{n}{c}") for n, f in (("l", F.min), ("h", F.max)) for c in ("c0", "c1", "obj_id")]).first()
    return None if r.lc0 is None else Layout((r.lc0, r.lc1, r.lobj_id), (r.hc0, r.hc1, r.hobj_id))


def postings_of(places: DataFrame, lowered: str, token: str, layout: Layout) -> DataFrame:
    """(token, places): each task's places of each word, unmerged; lowered names the column of lower-case texts, token is a pattern."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, number = re.compile(token), defaultdict(count().__next__)
        own: list[np.ndarray] = []
        each: list[int] = []
        docs: list[np.ndarray] = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal held
            nos = np.concatenate(own)
            order = np.argsort(nos, kind="stable")
            rows = np.repeat(np.concatenate(docs), each, axis=0)[order]
            ends = np.append(0, np.cumsum(np.bincount(nos, minlength=len(number)))) * layout.size
            packed = pa.Array.from_buffers(pa.binary(), len(number), [None, pa.py_buffer(ends.astype(np.int32).tobytes()), pa.py_buffer(rows.tobytes())])
            out = pa.RecordBatch.from_arrays([pa.array(list(number), pa.string()), packed], ["token", "places"])
            number.clear()
            number.default_factory = count().__next__
            own.clear(), each.clear(), docs.clear()
            held = 0
            return out

        for b in batches:
            packed = layout.pack([b.column(i).to_numpy(zero_copy_only=False) for i in range(3)])
            for i, text in enumerate(b.column(3)):
                got = list(map(number.__getitem__, set(words.findall(text.as_py() or ""))))
                if got:
                    own.append(np.array(got, np.int32))
                    each.append(len(got))
                    docs.append(packed[i : i + 1])
                    held += len(got)
                    if held >= FLUSH:
                        yield flush()
        if held:
            yield flush()

    return places.select("c0", "c1", "obj_id", lowered).mapInArrow(read, "token string, places binary")


def compressed(rows: np.ndarray) -> bytes:
    flat = np.ascontiguousarray(rows.T).tobytes()
    return flat if len(rows) < PACK_FROM else pa.compress(flat, "zstd", asbytes=True)


def expanded(places: bytes, n: int, size: int) -> np.ndarray:
    flat = places if n < PACK_FROM else pa.decompress(places, n * size, "zstd", asbytes=True)
    return np.frombuffer(flat, np.uint8).reshape(size, n).T


def first_of(cols: list[np.ndarray]) -> np.ndarray:
    """Whether a sorted row differs from the one before."""
    new = np.ones(len(cols[0]), bool)
    if len(new):
        new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in cols])
    return new


def lists_of(postings: DataFrame, vocabulary: DataFrame, layout: Layout) -> DataFrame:
    """LISTS of the vocabulary's words: each place once with its smallest id, sorted by place; df counts distinct ids."""

    def whole(rows: pa.Table) -> Iterator[pa.RecordBatch]:
        """rows: all rows of some words, sorted; the row without places says that the word is asked for."""
        tokens = rows.column(0).combine_chunks()
        starts = np.flatnonzero(np.append(True, pc.not_equal(tokens[1:], tokens[:-1]).to_numpy(zero_copy_only=False))) if len(tokens) > 1 else np.zeros(1, int)
        run = np.zeros(len(tokens), int)
        run[starts[1:]] = 1
        run = np.cumsum(run)
        blobs = rows.column(1).combine_chunks()
        asked = np.zeros(len(starts), bool)
        asked[run[blobs.is_null().to_numpy(zero_copy_only=False)]] = True
        keep = asked[run] & blobs.is_valid().to_numpy(zero_copy_only=False)
        taken = blobs.filter(pa.array(keep))
        if not len(taken):
            return
        data = np.frombuffer(b"".join(taken.to_pylist()), np.uint8).reshape(-1, layout.size)
        of = np.repeat(run[keep], pc.binary_length(taken).to_numpy(zero_copy_only=False) // layout.size)
        c0, c1, ids = layout.unpack(data)
        order = np.lexsort((ids, of))
        ds = np.bincount(of[order][first_of([of[order], ids[order]])], minlength=len(starts))
        order = np.lexsort((ids, c1, c0, of))
        order = order[first_of([of[order], c0[order], c1[order]])]
        ns = np.bincount(of[order], minlength=len(starts))
        data, at = data[order], np.append(0, np.cumsum(ns))
        out: list[tuple] = []
        for r in np.flatnonzero(ns).tolist():
            name, a, n = tokens[int(starts[r])].as_py(), int(at[r]), int(ns[r])
            out += [(name, int(ds[r]), n, p // CHUNK, compressed(data[a + p : a + min(n, p + CHUNK)])) for p in range(0, n, CHUNK)]
        for i in range(0, len(out), 10_000):
            cols = zip(*out[i : i + 10_000], strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.int64(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["token", "df", "n", "part", "places"])

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            last = b.column(0)[b.num_rows - 1]
            if held and held[0].column(0)[0] == last:  # one word goes on
                held.append(b)
                continue
            cut = pc.index(b.column(0), last).as_py()
            rows = pa.Table.from_batches([*held, b.slice(0, cut)])
            if rows.num_rows:
                yield from whole(rows)
            held = [b.slice(cut)]
        if held:
            yield from whole(pa.Table.from_batches(held))

    both = postings.unionByName(vocabulary.select("token", F.lit(None).cast("binary").alias("places")))
    return both.repartition("token").sortWithinPartitions("token").mapInArrow(read, LISTS)


class Tiles:
    """Strips of one axis, each cut along the other, with as many places in each tile."""

    def __init__(self, xs: list[int], ys: list[list[int]], reach: int):
        self.xs, self.ys, self.reach = np.array(xs, np.int64), [np.array(y, np.int64) for y in ys], reach
        self.first = np.append(0, np.cumsum([len(y) + 1 for y in ys]))

    @property
    def count(self) -> int:
        return int(self.first[-1])

    def own(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The tile of each place."""
        strip = np.searchsorted(self.xs, x, "right")
        out = self.first[strip]
        for s in np.unique(strip).tolist():
            out[strip == s] += np.searchsorted(self.ys[s], y[strip == s], "right")
        return out

    def near(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place, tile) with all tiles within reach, sorted by tile, then place."""
        lo = np.searchsorted(self.xs, x - self.reach, "right")
        n = np.searchsorted(self.xs, x + self.reach, "right") - lo + 1
        place, strip = np.repeat(np.arange(len(x)), n), ranged(lo, n)
        places, tiles = [], []
        for s in np.unique(strip).tolist():
            at = place[strip == s]
            lo = np.searchsorted(self.ys[s], y[at] - self.reach, "right")
            n = np.searchsorted(self.ys[s], y[at] + self.reach, "right") - lo + 1
            places.append(np.repeat(at, n))
            tiles.append(ranged(lo + self.first[s], n))
        place, tile = np.concatenate(places), np.concatenate(tiles)
        order = np.lexsort((place, tile))
        return place[order], tile[order]


def tiles_of(places: DataFrame, layout: Layout, total: int) -> Tiles:
    """Tiles for lists of so many places in all; the driver gets the cuts."""
    k = math.ceil(max(-(-total // BLOCK), 2 * places.sparkSession.sparkContext.defaultParallelism) ** 0.5)
    shares = F.array(*[F.lit(i / k) for i in range(1, k)]) if k > 1 else F.array(F.lit(0.5))
    at = places.select("c0", "c1").distinct()
    xs = sorted(set(at.agg(F.percentile_approx("c0", shares)).first()[0]) - {layout.least[0]})
    strip = F.size(F.filter(F.array(*[F.lit(x) for x in xs]).cast("array<long>"), lambda x: x <= F.col("c0")))
    cuts = {r.strip: r.y for r in at.groupBy(strip.alias("strip")).agg(F.percentile_approx("c1", shares).alias("y")).collect()}
    ys = [sorted(set(cuts.get(i, ())) - {layout.least[1]}) for i in range(len(xs) + 1)]
    far = [layout.least[0] + layout.extent, layout.least[1] + layout.extent]
    narrowest = min(b - a for line, i in [(xs, 0), *[(y, 1) for y in ys]] for a, b in pairwise([layout.least[i], *line, max([far[i], *[c + 1 for c in line[-1:]]])]))
    return Tiles(xs, ys, max(1, narrowest // REACHES))


class Points:
    """A word's places, and their orders by cell."""

    def __init__(self, cols: list[np.ndarray], name: str):
        self.x, self.y, self.ids = cols
        self.name = name


def gaps(dx: np.ndarray, dy: np.ndarray, metric: str) -> np.ndarray:
    if metric == "l2":
        return dx * dx + dy * dy
    dx, dy = np.abs(dx), np.abs(dy)
    return dx + dy if metric == "l1" else np.maximum(dx, dy)


def ranged(lo: np.ndarray, n: np.ndarray) -> np.ndarray:
    """lo, lo + 1, .. for n numbers each."""
    return np.arange(int(n.sum())) + np.repeat(lo - (np.cumsum(n) - n), n)


class Solver:
    def __init__(self, least: tuple[int, int], extent: int, metric: str):
        self.least, self.extent, self.metric = least, extent, metric
        self.finest = max(FINEST, extent >> 29)  # cells have numbers of 30 bits
        self.cells: OrderedDict = OrderedDict()
        self.held = 0

    def cell(self, p: Points, side: int) -> tuple[np.ndarray, np.ndarray]:
        return (p.x - self.least[0]) // side + 1, (p.y - self.least[1]) // side + 1

    def sorted_cells(self, p: Points, side: int) -> tuple[np.ndarray, np.ndarray]:
        """Cell numbers in order, and whose they are."""
        key = (p.name, side)
        if key in self.cells:
            self.cells.move_to_end(key)
            return self.cells[key]
        gx, gy = self.cell(p, side)
        k = (gx << 31) + gy
        order = np.argsort(k, kind="stable")
        self.cells[key] = got = (k[order], order)
        self.held += len(order)
        while self.held > CACHED and len(self.cells) > 1:
            self.held -= len(self.cells.popitem(last=False)[1][1])
        return got

    def near(self, a: Points, at: np.ndarray, p: Points, side: int, reach: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(anchor, member, gap), sorted by anchor: the places of p within reach of a's places `at`."""
        keys, order = self.sorted_cells(p, side)
        gx, gy = self.cell(a, side)
        k = (gx[at] << 31) + gy[at]
        lo = np.stack([np.searchsorted(keys, k + (i << 31) - 1, "left") for i in (-1, 0, 1)], axis=1).ravel()
        hi = np.stack([np.searchsorted(keys, k + (i << 31) + 1, "right") for i in (-1, 0, 1)], axis=1).ravel()
        out: list[tuple] = []
        whose, n = np.repeat(at, 3), hi - lo
        ends = np.cumsum(n)
        i = 0
        while i < len(n):  # a slice of the candidates at a time
            j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + 4 * SLICE, "right")))
            who, member = np.repeat(whose[i:j], n[i:j]), order[ranged(lo[i:j], n[i:j])]
            gap = gaps(a.x[who] - p.x[member], a.y[who] - p.y[member], self.metric)
            ok = gap <= reach
            out.append((who[ok], member[ok], gap[ok]))
            i = j
        return tuple(np.concatenate(c) for c in zip(*out, strict=True)) if out else (at[:0], at[:0], at[:0])

    def same_place(self, lists: list[Points]) -> list[int] | None:
        """Members at a place that all lists have, with the smallest ids."""
        if self.extent >> 30:
            return None
        at = None
        first = lists[0]
        keys = (first.x - self.least[0] << 31) + (first.y - self.least[1])
        found = [np.arange(len(keys))]
        for p in lists[1:]:
            own = (p.x - self.least[0] << 31) + (p.y - self.least[1])
            at = np.searchsorted(own, keys)
            ok = np.flatnonzero(at < len(own))
            ok = ok[own[at[ok]] == keys[ok]]
            if not len(ok):
                return None
            keys, found = keys[ok], [f[ok] for f in found] + [at[ok]]
        return [f for f in found]

    def solve(self, lists: list[Points]) -> tuple[int, list[int], list[tuple[int, int]]]:
        """(d, ids, places) of the closest group; ties go to the smaller ids in the lists' order."""
        turn = sorted(range(len(lists)), key=lambda i: len(lists[i].x))  # the shortest list first
        own = [lists[i] for i in turn]
        back = [turn.index(i) for i in range(len(lists))]
        met = self.same_place(own)
        if met is not None:
            return self.best_of([met[i] for i in back], lists, 0)
        side, everything = self.finest, np.arange(len(own[0].x))
        likely = self.extent / math.sqrt(len(own[0].x) * len(own[min(1, len(own) - 1)].x))  # below this, pairs of the two shortest lists are rare
        while 4 * side <= likely:
            side *= 4
        while True:
            got = self.within(own, back, lists, everything, side)
            if got is not None:
                return got
            side *= 4

    def solve_near(self, lists: list[Points], core: np.ndarray, reach: int) -> tuple | None:
        """The same, if it is within reach, for groups whose first member is in the core."""
        if not len(core):
            return None
        met = self.same_place(lists)
        if met is not None:
            return self.best_of(met, lists, 0)
        return self.within(lists, list(range(len(lists))), lists, core, reach) if reach >= self.extent >> 29 else None

    def best_of(self, members: list[np.ndarray], lists: list[Points], d: int) -> tuple:
        ids = [p.ids[m] for p, m in zip(lists, members, strict=True)]
        i = np.lexsort(ids[::-1])[0]
        return d, [int(c[i]) for c in ids], [(int(p.x[m[i]]), int(p.y[m[i]])) for p, m in zip(lists, members, strict=True)]

    def within(self, own: list[Points], back: list[int], lists: list[Points], anchors: np.ndarray, side: int) -> tuple | None:
        """The closest of the groups whose members are at most a side apart."""
        reach = side * side if self.metric == "l2" else side
        near = []
        for p in own[1:]:
            near.append(self.near(own[0], anchors, p, side, reach))
            anchors = np.unique(near[-1][0])
            if not len(anchors):
                return None
        # A group of each anchor's nearest gives a bound; anchors are gone through from the nearest on.
        nearest, members = np.zeros(len(anchors), np.int64), [anchors]
        for t, (who, member, gap) in enumerate(near):
            ok = np.isin(who, anchors)
            who, member, gap = near[t] = who[ok], member[ok], gap[ok]
            order = np.lexsort((gap, who))
            first = order[first_of([who[order]])]
            members.append(member[first])
            nearest = np.maximum(nearest, gap[first])
        bound = min(reach, int(self.diameters(own, members).min()))
        ok = nearest <= bound
        anchors = anchors[ok][np.argsort(nearest[ok], kind="stable")]
        spans = []
        for who, member, gap in near:
            ok = gap <= bound
            who, member, gap = who[ok], member[ok], gap[ok]
            lo = np.searchsorted(who, anchors, "left")
            spans.append((member, gap, lo, np.searchsorted(who, anchors, "right") - lo))
        best: list = [bound, None]
        self.grow([np.arange(len(anchors))], np.zeros(len(anchors), np.int64), anchors, own, spans, back, lists, best)
        return best[1]

    def diameters(self, own: list[Points], members: list[np.ndarray]) -> np.ndarray:
        d = np.zeros(len(members[0]), np.int64)
        for j, b in enumerate(members):
            for i, a in enumerate(members[:j]):
                d = np.maximum(d, gaps(own[i].x[a] - own[j].x[b], own[i].y[a] - own[j].y[b], self.metric))
        return d

    def grow(self, groups: list[np.ndarray], d: np.ndarray, anchors: np.ndarray, own: list[Points], spans: list[tuple], back: list[int], lists: list[Points], best: list) -> None:
        """Adds a member of the next list to each group, a slice of the groups at a time; groups[0] numbers the anchors; best: the bound and what has it."""
        t = len(groups)
        if t == len(own):
            least = int(d.min())
            ok = d == least
            members = [anchors[groups[0][ok]], *[g[ok] for g in groups[1:]]]
            got = self.best_of([members[i] for i in back], lists, least)
            if best[1] is None or got[:2] < best[1][:2]:
                best[:] = [least, got]
            return
        member, gap, lo, n = spans[t - 1]
        ends = np.cumsum(n[groups[0]])
        i = 0
        while i < len(ends):
            j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + SLICE, "right")))
            whose = groups[0][i:j]
            at = ranged(lo[whose], n[whose])
            rows = np.repeat(np.arange(i, j), n[whose])
            new, wide = member[at], np.maximum(d[rows], gap[at])
            ok = wide <= best[0]
            rows, new, wide = rows[ok], new[ok], wide[ok]
            for s in range(1, t):
                old = groups[s][rows]
                wide = np.maximum(wide, gaps(own[s].x[old] - own[t].x[new], own[s].y[old] - own[t].y[new], self.metric))
            ok = wide <= best[0]
            if ok.any():
                self.grow([*[g[rows[ok]] for g in groups], new[ok]], wide[ok], anchors, own, spans, back, lists, best)
            i = j


def dealt(wanted: DataFrame, sizes: DataFrame) -> DataFrame:
    """(terms, block) of the sets of keywords; a keyword whose sets need long lists is dealt to several blocks. sizes: token, n."""
    sets = wanted.select("terms", F.split("terms", " ").alias("t")).select("terms", "t", F.element_at("t", -1).alias("last"))
    weights = saved(sets.select("last", F.explode("t").alias("token")).distinct().join(sizes, "token").groupBy("last").agg(F.sum("n").alias("w")), "weights")
    total = weights.agg(F.sum("w").alias("w")).first().w or 0
    blocks = max(-(-total // BLOCK), 4 * wanted.sparkSession.sparkContext.defaultParallelism)
    share = F.pmod(F.xxhash64("terms"), F.ceil(F.col("w") / BLOCK))
    return sets.join(weights, "last").select("terms", F.pmod(F.xxhash64("last", share), F.lit(blocks)).alias("block"))


def used(lists: DataFrame, needed: DataFrame, name: str) -> DataFrame:
    """lists joined to needed by token; the lists are not dealt anew where what is needed is a small table."""
    needed = saved(needed, name)
    return lists.join(F.broadcast(needed) if needed.count() <= SMALL else needed, "token")


def solved(sent: DataFrame, asked: DataFrame, layout: Layout, metric: str, tiles: Tiles | None) -> DataFrame:
    """FOUND by block. sent: block, token, n, part, places with n places a row; asked: block, terms; tiles: blocks are tiles, and only groups within reach count."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, chunks, points, solver, cores = None, {}, {}, None, {}

        def of(name: str) -> Points:
            if name not in points:
                points[name] = Points(layout.unpack(np.concatenate(chunks.pop(name))), name)
            return points[name]

        def group(names: list[str]) -> tuple | None:
            if tiles is None:
                return solver.solve([of(t) for t in names])
            if not all(t in points or t in chunks for t in names):
                return None
            first = of(names[0])
            if names[0] not in cores:
                cores[names[0]] = np.flatnonzero(tiles.own(first.x, first.y) == block)
            return solver.solve_near([of(t) for t in names], cores[names[0]], tiles.reach)

        for b in batches:
            out: list[tuple] = []
            for own, key, n, places in zip(*(b.column(i).to_pylist() for i in (0, 2, 3, 5)), strict=True):
                if own != block:
                    block, chunks, points, solver, cores = own, {}, {}, Solver(layout.least[:2], layout.extent, metric), {}
                if places is not None:
                    chunks.setdefault(key, []).append(expanded(places, n, layout.size))
                elif (got := group(key.split(" "))) is not None:
                    xs, ys = zip(*got[2], strict=True)
                    out.append((key, got[0], got[1], (min(xs) + max(xs)) / 2, (min(ys) + max(ys)) / 2))
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), pa.int64(), pa.list_(pa.int64()), pa.float64(), pa.float64()), strict=True)], ["terms", "d", "ids", "x", "y"])

    rows = sent.select("block", F.lit(0).alias("kind"), F.col("token").alias("key"), "n", "part", "places")
    sets = asked.select("block", F.lit(1).alias("kind"), F.col("terms").alias("key"), F.lit(0).alias("n"), F.lit(0).alias("part"), F.lit(None).cast("binary").alias("places"))
    return rows.unionByName(sets).repartition("block").sortWithinPartitions("block", "kind", "key", "part").mapInArrow(read, FOUND)


def tiled(lists: DataFrame, layout: Layout, tiles: Tiles) -> DataFrame:
    """(block, token, n, part, places): what each tile gets of the lists."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for token, n, part, places in zip(*(c.to_pylist() for c in b.columns), strict=True):
                rows = expanded(places, n, layout.size)
                x, y, _ = layout.unpack(rows)
                place, tile = tiles.near(x, y)
                at = np.append(np.flatnonzero(first_of([tile])), len(tile)).tolist()
                out += [(int(tile[i]), token, j - i, part, compressed(rows[place[i:j]])) for i, j in pairwise(at)]
            cols = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.string(), pa.int32(), pa.int32(), pa.binary()), strict=True)], ["block", "token", "n", "part", "places"])

    return lists.select("token", "n", "part", "places").mapInArrow(read, "block long, token string, n int, part int, places binary")


def closest_sets(wanted: DataFrame, lists: DataFrame, places: DataFrame, layout: Layout, metric: str = "l2") -> DataFrame:
    """FOUND for each of the wanted sets (terms, weight): terms are words joined by a space, from the rarest to the most frequent; weight: the rows of all but the last.

    lists: LISTS with all the words; places: c0, c1 of what they were made of.
    """
    sizes = lists.where("part = 0").select("token", "n")
    rows = lists.withColumn("n", F.least(F.lit(CHUNK), F.col("n") - F.col("part") * CHUNK))
    words = F.explode(F.split("terms", " ")).alias("token")
    total = sizes.agg(F.sum("n").alias("n")).first().n or 0
    tiles = tiles_of(places, layout, total)
    tried = wanted.where(F.col("weight") >= FREQUENT)
    sent = tiled(used(rows, tried.select(words).distinct(), "frequent"), layout, tiles)
    asked = tried.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(tiles.count - 1).cast("long"))).alias("block"), "terms")
    best = solved(sent, asked, layout, metric, tiles).groupBy("terms").agg(F.min(F.struct("d", "ids", "x", "y")).alias("g"))
    near = saved(best.select("terms", "g.*"), "near")
    blocks = saved(dealt(wanted.join(near, "terms", "left_anti"), sizes), "blocks")
    sent = used(rows, blocks.select("block", words).distinct(), "needed")
    return near.unionByName(solved(sent, blocks, layout, metric, None))
