"""N-gram Jaccard self-join and its components, with skipping by set relations.

1. Every distinct shingle set is one entity, named by a 64-bit hash of its sorted 64-bit shingle hashes; copies fall
   together before anything is joined.
2. Document frequencies of all shingles are counted exactly, by parts of the hash space; the frequent ones, as many as
   ``max_frequent`` allows, go to the workers, and sets are ordered by (frequency class, hash), so that what many
   documents share comes last.  Any common order gives exact results; this one keeps index lists short.
3. Each set sends its prefix to the parts of an inverted index.  A list is cut into blocks by size; a block pair is
   skipped where sizes and positions leave no room for the overlap needed, and of the pairs that remain a list
   passes on a spanning forest, so that a list of m sets gives fewer than m edges.
4. The components of these edges are clusters: sets that could be linked are in one cluster.  A cluster's sets meet in
   one task, or, where they have many elements, in one task for each pair of tiles whose sizes leave room for links;
   never is a pair of sets a row.  A cluster of more than a tile is parted before, by the edges that are left when
   sketches of its sets (parities of hashes) are compared too; they never rule out a link.
5. Within a task sets are taken by size.  A set's links are derived from the answers of a highly similar set taken
   before it: only the elements by which the two differ are looked up.  jaccard_links passes on every link, jaccard_join
   each set's number of links and those that connect something new; jaccard_components, which needs no more than the
   latter, skips pairs that are connected already.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.llm.common import LOWER, ids, per_batch, ready, rows, shuffle_width, stored, texts
from graphsieve.llm.exchange import deflate, inflate

KEY_BITS = 40
BLOCK = 256
CHAIN_FROM = 1 << 14
#: Sets of a tile, each of about so many elements; of larger sets a tile has fewer.
TILE, ELEMENTS = 2048, 256
BATCH_BYTES = 4 << 20


def mix(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


class Threshold:
    """Jaccard similarity of at least percent / 100, in whole numbers."""

    def __init__(self, percent: int):
        if not 1 <= percent <= 100:
            raise ValueError(f"percent must be from 1 to 100, not {percent}")
        self.t = percent

    def overlap(self, a, b):
        """The least intersection of sets of a and b elements that are linked."""
        return -(-self.t * (a + b) // (100 + self.t))

    def prefix(self, n: int) -> int:
        return n - -(-self.t * n // 100) + 1

    def linked(self, a: int, b: int, common: int) -> bool:
        return 100 * common >= self.t * (a + b - common)


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


class Shingler:
    """Sorted distinct shingle hashes of texts; word hashes are kept while a batch lasts."""

    def __init__(self, words: int):
        self.k, self.known = words, WordHashes()

    def of(self, text: bytes) -> np.ndarray:
        w = text.translate(LOWER).split()
        if not w:
            return np.zeros(0, np.uint64)
        h = np.fromiter(map(self.known.__getitem__, w), np.uint64, len(w))
        n = len(h) - self.k + 1
        if n < 1:
            return mix(np.array([xxhash.xxh3_64_intdigest(h.tobytes(), seed=len(h))], np.uint64))
        s = h[:n].copy()
        for j in range(1, self.k):
            s = mix(s * np.uint64(0x9E3779B97F4A7C15) + h[j : j + n])
        return np.unique(s)

    def fresh(self) -> None:
        if len(self.known) > 200_000:
            self.known = WordHashes()


def signed(h: int) -> int:
    return h - 2**64 if h >= 2**63 else h


def signature(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes()) - 2**63


def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Batches of about BATCH_BYTES."""
    for b in batches:
        each = max(1, int(b.num_rows * BATCH_BYTES / max(1, b.nbytes)))
        for a in range(0, b.num_rows, each):
            yield b.slice(a, each)


def keyed(h: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """A shingle's part and what it is known by there; equal keys of different shingles only cost time."""
    low = np.uint64(64 - KEY_BITS)
    return ((h & np.uint64((1 << (64 - KEY_BITS)) - 1)) % np.uint64(width)).astype(np.uint16 if width <= 1 << 16 else np.int64), h >> low


def named(h: np.ndarray, width: int) -> np.ndarray:
    parts, keys = keyed(h, width)
    return keys * np.uint64(width) + parts


def chunked(parts: np.ndarray, columns: list[np.ndarray], width: int) -> list[tuple[int, bytes]]:
    """One compressed chunk for each part; columns[0] must rise, and is kept as steps."""
    order = np.argsort(parts, kind="stable")
    columns, edges = [c[order] for c in columns], np.searchsorted(parts[order], np.arange(width + 1))
    return [(p, deflate(np.diff(columns[0][a:z], prepend=np.uint64(0)), *(c[a:z] for c in columns[1:]))) for p, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]


def opened(chunks: list[bytes]) -> list[np.ndarray]:
    got = [inflate(c) for c in chunks]
    return [np.concatenate([np.cumsum(g[0]) for g in got]), *(np.concatenate([g[i] for g in got]) for i in range(1, len(got[0])))]


# frequencies


def frequent_shingles(docs: DataFrame, k: int, width: int, least: int) -> DataFrame:
    """(part, keys, counts): of all shingles those in `least` documents or more, packed for each part."""
    fields = pa.schema([("part", pa.int32()), ("keys", pa.large_binary())])

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles = Shingler(k)
        held, size = [], 0

        def flush() -> pa.RecordBatch:
            keys, counts = np.unique(np.concatenate(held), return_counts=True)
            parts, keys = keyed(keys, width)
            got = chunked(parts, [keys, counts.astype(np.uint32)], width)
            return rows(fields, [[p for p, _ in got], [c for _, c in got]])

        for b in cut(batches):
            sets = [shingles.of(t) for t in texts(b)]
            held += sets
            size += sum(map(len, sets))
            shingles.fresh()
            if size > 1_500_000:
                yield flush()
                held, size = [], 0
        if held:
            yield flush()

    def count(g: pd.DataFrame) -> pd.DataFrame:
        keys, counts = opened(list(g["keys"]))
        distinct, back = np.unique(keys, return_inverse=True)
        total = np.bincount(back, weights=counts, minlength=len(distinct)).astype(np.int64)
        often = total >= least
        # a histogram by powers of two tells how many keys a higher bound would leave
        by = np.bincount(np.log2(np.maximum(total[often], 1)).astype(np.int64), minlength=64) if often.any() else np.zeros(64, np.int64)
        return pd.DataFrame({"part": [int(g["part"].iloc[0])], "keys": [deflate(np.diff(distinct[often], prepend=np.uint64(0)), total[often])], "by_log": [by[:64].tolist()]})

    ready(docs.sparkSession)
    return stored(docs.mapInArrow(emit, "part int, keys binary").groupBy("part").applyInPandas(count, "part int, keys binary, by_log array<long>"))


def frequency_table(counted: DataFrame, width: int, max_frequent: int) -> tuple[np.ndarray, np.ndarray]:
    """(sorted names, classes) of the most frequent shingles, at most max_frequent of them."""
    by = counted.select(F.posexplode("by_log").alias("b", "n")).groupBy("b").agg(F.sum("n").alias("n")).orderBy(F.desc("b")).collect()
    floor, held = 64, 0
    for r in by:
        if held + r["n"] > max_frequent:
            break
        held, floor = held + r["n"], r["b"]
    names, classes = [np.zeros(0, np.uint64)], [np.zeros(0, np.uint8)]
    if held:
        for r in counted.select("part", "keys").toLocalIterator():
            steps, total = inflate(r["keys"])
            level = np.log2(np.maximum(total, 1)) * 2
            mine = level >= 2 * floor
            names.append(np.cumsum(steps)[mine] * np.uint64(width) + np.uint64(r["part"]))
            classes.append(level[mine].astype(np.uint8))
    name, cls = np.concatenate(names), np.concatenate(classes)
    order = np.argsort(name)
    return name[order], cls[order]


# index


def prefixes(sets: list[np.ndarray], limit: Threshold, width: int, names: np.ndarray, classes: np.ndarray) -> list[np.ndarray]:
    """The places of each set's prefix by (frequency class, hash); classes are looked up for a batch at once."""
    if not sets:
        return []
    name = named(np.concatenate(sets), width)
    cls = np.zeros(len(name), np.uint8)
    if len(names):
        at = np.minimum(np.searchsorted(names, name), len(names) - 1)
        hit = names[at] == name
        cls[hit] = classes[at[hit]]
    # a set rises, so a stable sort by class gives (class, hash)
    return [np.argsort(c, kind="stable")[: limit.prefix(len(c))] if c.any() else np.arange(limit.prefix(len(c))) for c in np.split(cls, np.cumsum([len(s) for s in sets])[:-1])]


def indexed(docs: DataFrame, k: int, limit: Threshold, width: int, table) -> DataFrame:
    """A stored table of two kinds of rows: for each document its set's name and size, and its text's hash, which is Spark's xxhash64; for each batch and part a chunk of index entries."""
    fields = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("sig", pa.int64()), ("text_hash", pa.int64()), ("part", pa.int32()), ("keys", pa.large_binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingles, (names, classes) = Shingler(k), table.value
        seen: set[int] = set()
        entries: list[list[np.ndarray]] = []
        size = 0

        def flush() -> pa.RecordBatch:
            h, sig, n, pos = (np.concatenate([e[i] for e in entries]) for i in range(4))
            up = np.argsort(h)
            h, sig, n, pos = h[up], sig[up], n[up], pos[up]
            parts, keys = keyed(h, width)
            got = chunked(parts, [keys, sig, n, pos], width)
            none = [None] * len(got)
            return rows(fields, [none, none, none, none, [p for p, _ in got], [c for _, c in got]])

        for b in cut(batches):
            sizes, sigs, kept, raw = [], [], [], texts(b)
            for t in raw:
                s = shingles.of(t)
                g = signature(s) if len(s) else None
                sizes.append(len(s))
                sigs.append(g)
                if g is None or g in seen:
                    continue
                seen.add(g)
                kept.append((s, g))
            for (s, g), prefix in zip(kept, prefixes([s for s, _ in kept], limit, width, names, classes), strict=True):
                p = len(prefix)
                entries.append([s[prefix], np.full(p, g, np.int64), np.full(p, len(s), np.uint32), np.arange(p, dtype=np.uint32)])
                size += p
            none = [None] * b.num_rows
            yield rows(fields, [b.column(0), sizes, sigs, [signed(xxhash.xxh64_intdigest(t, seed=42)) for t in raw], none, none])
            shingles.fresh()
            if size > 500_000:
                yield flush()
                entries, size = [], 0
            if len(seen) > 500_000:
                seen = set()
        if entries:
            yield flush()

    ready(docs.sparkSession)
    return stored(docs.mapInArrow(run, "doc_id long, n long, sig long, text_hash long, part int, keys binary"))


class Forest:
    """Union-find over 0..n-1."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def list_edges(n: np.ndarray, pos: np.ndarray, limit: Threshold, near=None) -> list[tuple[int, int]]:
    """A spanning forest of the pairs of a list, sorted by size, whose sizes and positions leave room for the overlap needed, and that near(i, j) does not rule out."""
    m = len(n)
    if m == 2:
        ok = 100 * n[0] >= limit.t * n[1] and 1 + min(n[0] - pos[0] - 1, n[1] - pos[1] - 1) >= limit.overlap(n[0], n[1])
        return [(0, 1)] if ok and (near is None or near(np.array([0]), np.array([1]))[0]) else []
    if m > CHAIN_FROM:  # every pair of fitting sizes lies on a run of neighbours of fitting sizes
        return [(i, i + 1) for i in np.flatnonzero(100 * n[:-1] >= limit.t * n[1:]).tolist()]
    rest = n - pos  # what a common element here may still give, itself included
    forest, out = Forest(m), []
    starts = range(0, m, BLOCK)
    most = [int(rest[a : a + BLOCK].max()) for a in starts]
    for bi, a in enumerate(starts):
        for bj in range(bi, len(most)):
            c = bj * BLOCK
            big, small = int(n[min(a + BLOCK, m) - 1]), int(n[c])
            if 100 * big < limit.t * small and bj > bi:
                break  # sizes: this block and all after it are too large
            if min(most[bi], most[bj]) < limit.overlap(int(n[a]), small):
                continue  # positions: no pair of these blocks has room
            x, y = slice(a, min(a + BLOCK, m)), slice(c, min(c + BLOCK, m))
            room = np.minimum(rest[x, None], rest[None, y]) >= limit.overlap(n[x, None], n[None, y])
            room &= 100 * n[x, None] >= limit.t * n[None, y]
            i, j = np.nonzero(np.triu(room, 1) if bi == bj else room)
            i, j = i + a, j + c
            if near is not None and len(i):
                ok = near(i, j)
                i, j = i[ok], j[ok]
            for p, q in zip(i.tolist(), j.tolist(), strict=True):
                if forest.join(p, q):
                    out.append((p, q))
    return out


def candidate_edges(index: DataFrame, limit: Threshold) -> DataFrame:
    def run(g: pd.DataFrame) -> pd.DataFrame:
        keys, sig, n, pos = opened(list(g["keys"]))
        order = np.lexsort((pos, sig, n, keys))
        keys, sig, n, pos = keys[order], sig[order], n[order].astype(np.int64), pos[order].astype(np.int64)
        first = np.ones(len(keys), bool)  # a set once in each list: from other batches, or by two shingles of one key
        first[1:] = (keys[1:] != keys[:-1]) | (sig[1:] != sig[:-1])
        keys, sig, n, pos = keys[first], sig[first], n[first], pos[first]
        edge = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1], [True]]))
        out: set[tuple[int, int]] = set()
        for i in np.flatnonzero(np.diff(edge) > 1).tolist():
            a, z = edge[i], edge[i + 1]
            for p, q in list_edges(n[a:z], pos[a:z], limit):
                x, y = int(sig[a + p]), int(sig[a + q])
                out.add((x, y) if x < y else (y, x))
        pairs = sorted(out)
        return pd.DataFrame({"a": pd.Series([p for p, _ in pairs], dtype="int64"), "b": pd.Series([q for _, q in pairs], dtype="int64")})

    ready(index.sparkSession)
    return index.filter("part is not null").select("part", "keys").groupBy("part").applyInPandas(run, "a long, b long").distinct()


# sketches


def sketch_words(n: np.ndarray) -> np.ndarray:
    """Words of 64 bits in the sketch of a set of n elements, a power of two: about a bit or half a bit for each element."""
    return np.left_shift(1, np.clip(np.log2(np.maximum(n, 1)).astype(np.int64) - 6, 0, 6))


def sketch(s: np.ndarray) -> np.ndarray:
    """Parities of a set's elements by the low bits of their hashes: the bits by which two sketches differ are no more than the elements by which the sets do."""
    out = np.zeros(int(sketch_words(np.array([len(s)]))[0]), np.uint64)
    at = s & np.uint64(64 * len(out) - 1)
    np.bitwise_xor.at(out, (at >> np.uint64(6)).astype(np.int64), np.uint64(1) << (at & np.uint64(63)))
    return out


class Sketches:
    """Sketches laid one after another; sets of sizes n begin at the places `start`."""

    def __init__(self, words: np.ndarray, start: np.ndarray, n: np.ndarray, limit: Threshold):
        self.words, self.start, self.n, self.w, self.limit = words, start, n, sketch_words(n), limit

    def near(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Whether sets i may be linked with sets j, none of them smaller than its i.  The longer sketch is folded to the shorter one's length."""
        room = self.n[i] + self.n[j] - 2 * self.limit.overlap(self.n[i], self.n[j])
        ok, wi, wj = np.ones(len(i), bool), self.w[i], self.w[j]
        for c, f in set(zip(wi.tolist(), wj.tolist(), strict=True)):
            t = np.flatnonzero((wi == c) & (wj == f))
            x = self.words[self.start[i[t], None] + np.arange(c)]
            y = np.bitwise_xor.reduce(self.words[self.start[j[t], None] + np.arange(f)].reshape(len(t), f // c, c), axis=1)
            ok[t] = np.bitwise_count(x ^ y).sum(axis=1) <= room[t]
        return ok


def sketched_edges(sets: DataFrame, limit: Threshold, width: int, table) -> DataFrame:
    """candidate_edges of (sig, set), without the pairs that sketches rule out."""
    fields = pa.schema([("part", pa.int32()), ("keys", pa.large_binary())])

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, classes = table.value
        for b in cut(batches):
            sigs, held = ids(b, "sig"), [np.frombuffer(x, np.uint64) for x in texts(b, "set")]
            places = prefixes(held, limit, width, names, classes)
            if not held:
                continue
            drawn = [sketch(s) for s in held]
            h, owner = np.concatenate([s[p] for s, p in zip(held, places, strict=True)]), np.repeat(np.arange(len(held)), [len(p) for p in places])
            pos = np.concatenate([np.arange(len(p), dtype=np.uint32) for p in places])
            parts, keys = keyed(h, width)
            order = np.lexsort((keys, parts))
            parts, keys, owner, pos = parts[order], keys[order], owner[order], pos[order]
            sig, n = np.array(sigs, np.int64), np.array([len(s) for s in held], np.uint32)
            edges = np.searchsorted(parts, np.arange(width + 1))
            got = []
            for p, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
                if z > a:  # a part gets each set's sketch once
                    own, back = np.unique(owner[a:z], return_inverse=True)
                    got.append((p, deflate(np.diff(keys[a:z], prepend=np.uint64(0)), back.astype(np.uint32), pos[a:z], sig[own], n[own], np.concatenate([drawn[o] for o in own.tolist()]))))
            yield rows(fields, [[p for p, _ in got], [c for _, c in got]])

    def run(g: pd.DataFrame) -> pd.DataFrame:
        keys, who, pos, sig, n, words, before = [], [], [], [], [], [], 0
        for c in g["keys"]:
            steps, back, at, sigs, sizes, drawn = inflate(c)
            for held, new in zip((keys, who, pos, sig, n, words), (np.cumsum(steps), back.astype(np.int64) + before, at, sigs, sizes, drawn), strict=True):
                held.append(new)
            before += len(sigs)
        keys, who, pos, sig, n, words = map(np.concatenate, (keys, who, pos, sig, n, words))
        n, pos = n.astype(np.int64), pos.astype(np.int64)
        w = sketch_words(n)
        drawn = Sketches(words, np.cumsum(w) - w, n, limit)
        order = np.lexsort((pos, sig[who], n[who], keys))
        keys, who, pos = keys[order], who[order], pos[order]
        first = np.ones(len(keys), bool)
        first[1:] = (keys[1:] != keys[:-1]) | (who[1:] != who[:-1])
        keys, who, pos = keys[first], who[first], pos[first]
        edge = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1], [True]]))
        out: set[tuple[int, int]] = set()
        for i in np.flatnonzero(np.diff(edge) > 1).tolist():
            own = who[edge[i] : edge[i + 1]]
            for p, q in list_edges(n[own], pos[edge[i] : edge[i + 1]], limit, lambda x, y, own=own: drawn.near(own[x], own[y])):
                x, y = int(sig[own[p]]), int(sig[own[q]])
                out.add((x, y) if x < y else (y, x))
        pairs = sorted(out)
        return pd.DataFrame({"a": pd.Series([p for p, _ in pairs], dtype="int64"), "b": pd.Series([q for _, q in pairs], dtype="int64")})

    ready(sets.sparkSession)
    return sets.select("sig", "set").mapInArrow(emit, "part int, keys binary").groupBy("part").applyInPandas(run, "a long, b long").distinct()


def parted(sets: DataFrame, limit: Threshold, width: int, table, tile: int) -> DataFrame:
    """Sets (sig, comp, set) with the clusters of more than a tile parted again by edges that sketches leave; a set without such an edge has no link and is left out.

    By one common shingle of the prefix alone, clusters run together as documents become more, and each of their tiles
    meets each: what moves would grow with the square of the input.
    """
    weight = F.sum(F.greatest((F.octet_length("set") / 8).cast("long"), F.lit(ELEMENTS)))
    large = stored(sets.groupBy("comp").agg(weight.alias("w")).filter(F.col("w") > tile * ELEMENTS).select("comp"))
    if large.isEmpty():
        return sets
    again = sets.join(F.broadcast(large), "comp", "left_semi")
    clusters = components(sketched_edges(again, limit, width, table)).select(F.col("node").alias("sig"), "comp")
    rest = sets.join(F.broadcast(large), "comp", "left_anti")
    return rest.select("sig", "comp", "set").unionByName(stored(again.select("sig", "set").join(clusters, "sig").select("sig", "comp", "set")))


# components


def components(edges: DataFrame) -> DataFrame:
    """(node, comp): comp is the least node reachable.  Each round joins every node's neighbours to their least one, then its smaller neighbours; rounds grow with the logarithm of a component's size."""
    spark = edges.sparkSession
    edges = stored(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select("a", "b", "m")
        edges = stored(small.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(small.select("a", F.col("m").alias("b"))).filter("a <> b").distinct())
        now = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if state == tuple(now):
            break
        state = tuple(now)
    ready(spark)
    return edges.select(F.col("a").alias("node"), F.col("b").alias("comp")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("comp")).distinct())


# verification


class Group:
    """Exact links among sets that meet in a task."""

    def __init__(self, sigs: list[int], arrays: list[np.ndarray], limit: Threshold):
        order = sorted(range(len(sigs)), key=lambda i: (len(arrays[i]), sigs[i]))
        self.order, self.sigs = order, [sigs[i] for i in order]
        self.sets = [frozenset(arrays[i].tolist()) for i in order]
        self.limit, self.derived, self.counted, self.derived_links = limit, 0, 0, 0

    def found(self, whole: bool = True) -> list[tuple[int, int, int, bool]]:
        """(place, place, overlap, whether the link connects something new) of linked sets: each pair if whole, else only those that do."""
        sets, limit, out = self.sets, self.limit, []
        forest = Forest(len(sets))
        common = np.full((len(sets), len(sets)), -1, np.int32)  # overlaps known, both ways
        lists: dict[int, list[int]] = {}
        often: dict[int, int] = {}
        for s in sets:
            for x in s:
                often[x] = often.get(x, 0) + 1
        for y, s in enumerate(sets):
            n = len(s)
            prefix = sorted(s, key=lambda x: (often[x], x))[: limit.prefix(n)]
            # candidates: sets of fitting size that share a prefix element
            near = {x for e in prefix for x in lists.get(e, ()) if 100 * len(sets[x]) >= limit.t * n}
            known, gain, loss = None, (), ()
            for x in sorted(near, key=lambda i: -len(sets[i])):
                if not whole and forest.find(x) == forest.find(y):
                    continue
                base = -1 if known is None else known[x]
                if base < 0:
                    got = len(s & sets[x])
                    self.counted += 1
                else:
                    other = sets[x]
                    got = base + sum(e in other for e in gain) - sum(e in other for e in loss)
                    self.derived += 1
                common[x, y] = common[y, x] = got
                if limit.linked(n, len(sets[x]), got):
                    out.append((x, y, got, forest.join(x, y)))
                    self.derived_links += base >= 0
                    if known is None:  # highly similar: what differs is short, and its answers are all known
                        known, gain, loss = common[x].tolist(), s - sets[x], sets[x] - s
            for e in prefix:
                lists.setdefault(e, []).append(y)
        return out

    def links(self, whole: bool = True) -> list[tuple[int, int]]:
        return [(self.sigs[x], self.sigs[y]) for x, y, *_ in self.found(whole)]


def involved_sets(docs: DataFrame, wanted: DataFrame, k: int, max_broadcast_ids: int) -> DataFrame:
    """(sig, comp, set) for the wanted (doc_id, sig, comp), from the texts of the rows with these ids, null among them; the ids are broadcast while they are few, else the texts are joined.

    A set is known by its own signature and not by the id of its row, so ids may repeat or be null.
    """
    few = wanted.count() <= max_broadcast_ids
    small = (lambda df: F.broadcast(df)) if few else (lambda df: df)
    chosen = docs.filter("doc_id is not null").join(small(wanted.select("doc_id").dropna().distinct()), "doc_id", "left_semi").select("text")
    if not wanted.filter("doc_id is null").isEmpty():
        chosen = chosen.unionByName(docs.filter("doc_id is null").select("text"))
    fields = pa.schema([("sig", pa.int64()), ("set", pa.large_binary())])

    def make():
        shingles = Shingler(k)

        def step(b: pa.RecordBatch) -> list:
            shingles.fresh()
            sets = [s for s in map(shingles.of, texts(b)) if len(s)]
            return [list(map(signature, sets)), [s.tobytes() for s in sets]]

        return step

    found = per_batch(chosen, "sig long, set binary", fields, make)
    return stored(found.join(small(wanted.select("sig", "comp")), "sig").dropDuplicates(["sig"]))


def tiled(sets: DataFrame, limit: Threshold, tile: int) -> DataFrame:
    """(comp, i, j, tiles, t, sig, set): each set once for every pair of tiles in which it meets others.

    A cluster's sets lie in tiles by size, each of about `tile` sets and ELEMENTS elements for each of them.  A tile
    meets those whose sizes leave room for links, and its neighbours.  A cluster of one tile meets in one task.
    """
    sized = sets.withColumn("n", (F.octet_length("set") / 8).cast("long"))
    by_size = sized.groupBy("comp", "n").agg(F.count(F.lit(1)).alias("count")).withColumn("w", F.col("count") * F.greatest("n", F.lit(ELEMENTS)))
    by_size = by_size.withColumn("before", F.sum("w").over(Window.partitionBy("comp").orderBy("n")) - F.col("w"))
    share = F.pmod(F.xxhash64("sig"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    placed = sized.join(by_size, ["comp", "n"]).withColumn("_t", F.floor((F.col("before") + share * F.col("w")) / F.lit(tile * ELEMENTS)).cast("int")).select("comp", "_t", "n", "sig", "set")
    # tiles are numbered without gaps, so that each but the last has a next one
    held = placed.groupBy("comp", "_t").agg(F.min("n").alias("lo"), F.max("n").alias("hi"))
    held = stored(held.withColumns({"t": F.row_number().over(Window.partitionBy("comp").orderBy("_t")) - 1, "tiles": F.count(F.lit(1)).over(Window.partitionBy("comp")).cast("int")}))
    placed = placed.join(held.select("comp", "_t", "t", "tiles"), ["comp", "_t"])
    one = placed.filter("tiles = 1").select("comp", F.lit(0).alias("i"), F.lit(0).alias("j"), "tiles", "t", "sig", "set")
    held = held.filter("tiles > 1")
    x, y = (held.select("comp", F.col("t").alias(a), F.col("lo").alias(f"lo_{a}"), F.col("hi").alias(f"hi_{a}")) for a in "ij")
    meets = (F.col("i") < F.col("j")) & ((F.col("j") - F.col("i") == 1) | (F.col("lo_j") * limit.t <= 100 * F.col("hi_i")))
    pairs = x.join(y, "comp").filter(meets).select("comp", F.explode(F.array("i", "j")).alias("t"), "i", "j")
    many = placed.filter("tiles > 1").join(pairs, ["comp", "t"]).select("comp", "i", "j", "tiles", "t", "sig", "set")
    return one.unionByName(many)


def verified_links(sets: DataFrame, limit: Threshold, tile: int = TILE, give: str = "forest") -> DataFrame:
    """(a, b, common): links that connect each cluster's components ("forest"); each link once ("links"); or the forest of all links, and for each set of a task (a, null, number of its links there), each link once ("counts").  A cluster of more than one tile is met tile pair by tile pair."""

    def run(g: pd.DataFrame) -> pd.DataFrame:
        group = Group([int(s) for s in g["sig"]], [np.frombuffer(b, np.uint64) for b in g["set"]], limit)
        got, sig = group.found(give != "forest"), group.sigs
        i, j, tiles = (int(g[c].iloc[0]) for c in ("i", "j", "tiles"))
        once = got
        if give != "forest" and tiles > 1:  # links inside a tile count in one of its pairs: with the tile after it, the last with the one before
            t = g["t"].to_numpy()[group.order]
            once = [r for r in got if t[r[0]] != t[r[1]] or (j == i + 1 if t[r[0]] == i else i == j - 1 == tiles - 2)]
        ends = [(min(sig[x], sig[y]), max(sig[x], sig[y]), o) for x, y, o, new in (once if give == "links" else got) if new or give == "links"]
        if give == "counts":
            n = np.bincount(np.array([r[:2] for r in once], np.int64).reshape(-1), minlength=len(sig))
            ends += [(sig[x], None, int(n[x])) for x in np.flatnonzero(n).tolist()]
        return pd.DataFrame({c: pd.Series([e[k] for e in ends], dtype="Int64") for k, c in enumerate(("a", "b", "common"))})

    ready(sets.sparkSession)
    return tiled(sets, limit, tile).groupBy("comp", "i", "j").applyInPandas(run, "a long, b long, common long")


def prepared(docs: DataFrame, id_col: str, text_col: str, words: int, limit: Threshold, max_frequent: int, max_broadcast_ids: int, tile: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Each document's set; each set's least document; and the sets of clusters."""
    spark = docs.sparkSession
    width = shuffle_width(docs)
    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    table = spark.sparkContext.broadcast(frequency_table(frequent_shingles(plain.select("text"), words, width, 3), width, max_frequent))
    index = indexed(plain, words, limit, width, table)
    of_docs = index.filter("part is null").select("doc_id", "n", "sig", "text_hash")
    clusters = components(candidate_edges(index, limit))
    sigs = of_docs.filter("sig is not null").groupBy("sig").agg(F.min("doc_id").alias("least"))
    wanted = stored(clusters.select(F.col("node").alias("sig"), "comp").join(sigs, "sig").select(F.col("least").alias("doc_id"), "sig", "comp"))
    sets = parted(involved_sets(plain, wanted, words, max_broadcast_ids), limit, width, table, tile)
    table.destroy()
    return of_docs, sigs, sets


def labelled(of_docs: DataFrame, sigs: DataFrame, links: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, sig, text_hash, comp: the last names the component, null for an empty set."""
    linked = components(links.select("a", "b"))
    # least id of each component of sets, then of each set, then of each document
    named = sigs.join(linked.select(F.col("node").alias("sig"), "comp"), "sig", "left").withColumn("comp", F.coalesce("comp", "sig"))
    best = named.groupBy("comp").agg(F.min("least").alias("component_id"))
    by_sig = named.select("sig", "comp").join(best, "comp").select("sig", "comp", "component_id")
    return of_docs.join(by_sig, "sig", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), "sig", "text_hash", "comp")


def jaccard_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85, max_frequent: int = 4_000_000, max_broadcast_ids: int = 2_000_000, tile: int = TILE) -> DataFrame:
    """doc_id, n_shingles, component_id for each row of docs.

    A text's set is its distinct shingles of `words` words (split at ASCII white space, A-Z lower-cased); a text of
    fewer words is one shingle; null text, or one without words, has an empty set and is linked with nothing.  Sets
    are linked when 100 times their intersection is at least percent times their union.  component_id is the least
    id reachable by links.  Null ids stay null and are no component's name unless all of its ids are null.  Equal
    rows stay rows.  An empty table gives an empty table.  Other columns of docs are not read.
    """
    limit = Threshold(percent)
    of_docs, sigs, sets = prepared(docs, id_col, text_col, words, limit, max_frequent, max_broadcast_ids, tile)
    return labelled(of_docs, sigs, verified_links(sets, limit, tile)).drop("sig", "text_hash", "comp")


def jaccard_representatives(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85, max_frequent: int = 4_000_000, max_broadcast_ids: int = 2_000_000, tile: int = TILE) -> DataFrame:
    """doc_id, text_hash, rows, stays: a row for each different pair of id and text (by Spark's xxhash64; null text is empty), and how many rows of docs it stands for.

    Of each component the row of the least id stays, of rows of that id the one of the least text_hash; rows without
    an id stay only where a component has no other.  Empty sets are no copies of one another and stay.
    """
    limit = Threshold(percent)
    of_docs, sigs, sets = prepared(docs, id_col, text_col, words, limit, max_frequent, max_broadcast_ids, tile)
    named = stored(labelled(of_docs, sigs, verified_links(sets, limit, tile)))
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_hash")
    best = named.filter("comp is not null").groupBy("comp").agg(F.min(place).alias("best"))
    stays = F.col("comp").isNull() | (F.col("doc_id").eqNullSafe(F.col("best.doc_id")) & (F.col("text_hash") == F.col("best.text_hash")))
    return named.join(best, "comp", "left").groupBy("doc_id", "text_hash").agg(F.count(F.lit(1)).alias("rows"), F.bool_or(stays).alias("stays"))


def jaccard_links(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85, max_frequent: int = 4_000_000, max_broadcast_ids: int = 2_000_000, tile: int = TILE) -> DataFrame:
    """a, b, n_common: each linked pair of different sets once, by the least ids of their documents, a < b.

    Documents of equal sets are one class, named by its least id; classes of null ids only are left out.  For the
    rest see jaccard_components.
    """
    limit = Threshold(percent)
    _, sigs, sets = prepared(docs, id_col, text_col, words, limit, max_frequent, max_broadcast_ids, tile)
    least = lambda end: sigs.select(F.col("sig").alias(end), F.col("least").alias(f"_{end}"))
    named = verified_links(sets, limit, tile, "links").join(least("a"), "a").join(least("b"), "b")
    return named.select(F.least("_a", "_b").alias("a"), F.greatest("_a", "_b").alias("b"), F.col("common").alias("n_common"))


def jaccard_join(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4, percent: int = 85, max_frequent: int = 4_000_000, max_broadcast_ids: int = 2_000_000, tile: int = TILE) -> DataFrame:
    """jaccard_components with n_links, the number of other sets that a row's set is linked with: all links are found, and counted where they are found."""
    limit = Threshold(percent)
    of_docs, sigs, sets = prepared(docs, id_col, text_col, words, limit, max_frequent, max_broadcast_ids, tile)
    found = stored(verified_links(sets, limit, tile, "counts"))
    ends = found.filter("b is null").groupBy(F.col("a").alias("sig")).agg(F.sum("common").alias("n_links"))
    named = labelled(of_docs, sigs, found.filter("b is not null"))
    return named.join(ends, "sig", "left").select("doc_id", "n_shingles", "component_id", F.coalesce("n_links", F.lit(0)).alias("n_links"))


def op6_jaccard_join(spark, sf_dir: str) -> DataFrame:
    found = jaccard_join(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_shingles", "component_id")


SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM documents),
sh AS (
  SELECT doc_id, unnest(list_distinct(CASE WHEN len(ws) >= 4 THEN list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], chr(32))) ELSE [array_to_string(ws, chr(32))] END)) AS s
  FROM words WHERE len(ws) > 0),
size AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
shared AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS o FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT x, y FROM shared JOIN size p ON p.doc_id = x JOIN size q ON q.doc_id = y WHERE 100 * o >= 85 * (p.n + q.n - o)),
edge AS (SELECT x, y FROM link UNION ALL SELECT y, x FROM link),
reach AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT r.x, e.y FROM reach r JOIN edge e ON r.y = e.x)
SELECT d.doc_id, CAST(coalesce(z.n, 0) AS BIGINT) AS n_shingles, min(r.y) AS component_id
FROM documents d LEFT JOIN size z ON z.doc_id = d.doc_id JOIN reach r ON r.x = d.doc_id GROUP BY 1, 2
"""
