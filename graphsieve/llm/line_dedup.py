"""Line dedup: a sharded minimal perfect hash over repeated line hashes, probed by documents.

The corpus is read twice.  The first pass hashes the eligible line keys of each document (128 bits) and counts,
with partial aggregation, the documents that hold each key and the largest id among them; keys found in too few
documents end there.  The remaining hashes are split into shards of a fixed number of keys; for each shard a task
builds a minimal perfect hash (a cascade of bit arrays: a key rests on the first level where no other key shares its
bit, its index is the rank of that bit) and lays fingerprints, counts and largest ids out at the keys' indices.
The second pass broadcasts the shards where they fit in ``max_broadcast_bytes``, and each document probes them; where
they do not, each block of documents sends its distinct line hashes to the shards once, and their answers come back.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from graphsieve.llm.common import LOWER, NO_ID, SPACE, ids, per_batch, ready, replaced, rows, stored, texts
from graphsieve.llm.exchange import blocks_of, by_part, deflate, inflate, probed, with_answers

KEY_BYTES = 8 + 4 + 8 + 1  # fingerprint, count, largest id, and the levels' bits
GAMMA = 2.0
#: Shards there are at most; with more keys each shard has more.
MOST_SHARDS = 1 << 15


def line_key(line: bytes) -> bytes:
    return line.strip(SPACE).translate(LOWER)


def eligible(key: bytes, least: int) -> bool:
    return len(key) >= least and (len(key) >= 4 * least or len(key.decode("utf-8", "replace")) >= least)


def mixed(h: np.ndarray, level: int) -> np.ndarray:
    """A fresh 64-bit hash of h for each level."""
    z = h + np.uint64((level + 1) * 0x9E3779B97F4A7C15 & (2**64 - 1))
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


class PerfectHash:
    """Minimal perfect hash of distinct 64-bit hashes: levels of packed bits (width, bytes), each with a running rank for every 64 bits."""

    def __init__(self, levels: list[tuple[int, np.ndarray]]):
        self.levels, self.words, self.ranks, total = levels, [], [], 0
        for _, packed in levels:
            self.words.append(np.concatenate([packed, np.zeros(-len(packed) % 8 + 8, np.uint8)]).view(">u8").astype(np.uint64))
            run = np.cumsum(np.bitwise_count(self.words[-1]), dtype=np.int64)
            self.ranks.append((run - np.bitwise_count(self.words[-1])).astype(np.uint32))
            total += int(run[-1])
        self.before = np.concatenate([[0], np.cumsum([int(np.bitwise_count(w).sum()) for w in self.words])]).astype(np.int64)
        self.size = total

    def rank(self, level: int, at: np.ndarray) -> np.ndarray:
        """How many bits are set before place `at` of a level, and in the levels before it."""
        word, bit = at >> 6, (at & 63).astype(np.uint64)
        ahead = np.where(bit > 0, self.words[level][word] >> ((np.uint64(64) - bit) & np.uint64(63)), np.uint64(0))
        return self.before[level] + self.ranks[level][word] + np.bitwise_count(ahead)

    @staticmethod
    def build(keys: np.ndarray) -> PerfectHash:
        levels, left = [], keys
        while len(left):
            width = max(8, int(GAMMA * len(left)))
            at = mixed(left, len(levels)) % np.uint64(width)
            alone = np.bincount(at.astype(np.int64), minlength=width) == 1
            levels.append((width, np.packbits(alone)))
            left = left[~alone[at.astype(np.int64)]]
        return PerfectHash(levels)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The index of each key; -1 for some keys, and any index for others, that were not built in."""
        out, open_ = np.full(len(keys), -1, dtype=np.int64), np.arange(len(keys))
        for n, (width, packed) in enumerate(self.levels):
            at = (mixed(keys[open_], n) % np.uint64(width)).astype(np.int64)
            hit = (packed[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 > 0
            out[open_[hit]] = self.rank(n, at[hit])
            open_ = open_[~hit]
        return out


class Shard:
    """A perfect hash with the arrays that its indices address."""

    def __init__(self, mph: PerfectHash, prints: np.ndarray, counts: np.ndarray, largest: np.ndarray):
        self.mph, self.prints, self.counts, self.largest = mph, prints, counts, largest

    @staticmethod
    def build(hi: np.ndarray, lo: np.ndarray, counts: np.ndarray, largest: np.ndarray) -> Shard:
        """Of rows with equal hi the perfect hash can hold one; hi is 64 bits wide, so they are told apart by lo first."""
        mph = PerfectHash.build(mixed(hi, 60) ^ mixed(lo, 61))
        at = mph.find(mixed(hi, 60) ^ mixed(lo, 61))
        prints, c, big = np.zeros(len(hi), np.uint64), np.zeros(len(hi), np.uint32), np.zeros(len(hi), np.int64)
        prints[at], c[at], big[at] = lo, np.minimum(counts, 2**32 - 1), largest
        return Shard(mph, prints, c, big)

    def blob(self) -> bytes:
        head = np.array([len(self.prints), len(self.mph.levels), *(w for w, _ in self.mph.levels)], dtype=np.int64)
        return b"".join([np.int64(len(head)).tobytes(), head.tobytes(), *(x.tobytes() for _, x in self.mph.levels), self.prints.tobytes(), self.counts.tobytes(), self.largest.tobytes()])

    @staticmethod
    def load(blob: bytes) -> Shard:
        k = int(np.frombuffer(blob, np.int64, 1)[0])
        head = np.frombuffer(blob, np.int64, k, 8)
        at, levels, n = 8 + 8 * k, [], int(head[0])
        for width in head[2:]:
            size = (int(width) + 7) // 8
            levels.append((int(width), np.frombuffer(blob, np.uint8, size, at)))
            at += size
        return Shard(PerfectHash(levels), np.frombuffer(blob, np.uint64, n, at), np.frombuffer(blob, np.uint32, n, at + 8 * n), np.frombuffer(blob, np.int64, n, at + 12 * n))

    def probe(self, hi: np.ndarray, lo: np.ndarray) -> np.ndarray:
        """Where each line's arrays are, or -1 if its fingerprint is not there."""
        at = self.mph.find(mixed(hi, 60) ^ mixed(lo, 61))
        return np.where((at >= 0) & (self.prints[np.maximum(at, 0)] == lo), at, -1)


def hashes(keys: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    d = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, keys)), dtype=">u8").astype(np.uint64)
    return d[0::2], d[1::2]


def repeated_lines(docs: DataFrame, id_col: str, text_col: str, min_chars: int, min_docs: int) -> DataFrame:
    """(hi, lo, docs, largest) of each line key that is in min_docs documents or more."""
    fields = pa.schema([("hi", pa.int64()), ("lo", pa.int64()), ("docs", pa.int64()), ("largest", pa.int64())])

    def make():
        def step(b: pa.RecordBatch) -> list:
            seen: dict[bytes, list[int]] = {}
            for doc, text in zip(ids(b, id_col), texts(b, text_col), strict=True):
                doc = NO_ID if doc is None else doc
                for key in {k for k in map(line_key, text.split(b"\n")) if eligible(k, min_chars)}:
                    if (s := seen.get(key)) is None:
                        seen[key] = [1, doc]
                    else:
                        s[0] += 1
                        s[1] = max(s[1], doc)
            hi, lo = hashes(list(seen))
            return [hi.view(np.int64), lo.view(np.int64), [s[0] for s in seen.values()], [s[1] for s in seen.values()]]

        return step

    found = per_batch(docs.select(id_col, text_col), "hi long, lo long, docs long, largest long", fields, make)
    return found.groupBy("hi", "lo").agg(F.sum("docs").alias("docs"), F.max("largest").alias("largest")).filter(F.col("docs") >= min_docs)


def build_shards(lines: DataFrame, shards: int) -> DataFrame:
    """(shard, blob): every shard's perfect hash and arrays, built where its rows meet; a shard has a bounded number of keys."""

    def build(g: pd.DataFrame) -> pd.DataFrame:
        s = Shard.build(g["hi"].to_numpy().view(np.uint64), g["lo"].to_numpy().view(np.uint64), g["docs"].to_numpy(), g["largest"].to_numpy())
        return pd.DataFrame({"shard": [g["shard"].iloc[0]], "blob": [s.blob()]})

    ready(lines.sparkSession)
    return lines.withColumn("shard", F.pmod("hi", F.lit(shards))).groupBy("shard").applyInPandas(build, "shard long, blob binary")


def prober(shared, shards: int, min_chars: int):
    """For the lines of many documents: which of them go.  shared: the broadcast group of shards."""
    held = {int(k): Shard.load(v) for k, v in shared.value.items()}

    def drops(docs: list[int], lines: list[list[bytes]]) -> list[list[int]]:
        keys: dict[bytes, int] = {}
        where: list[tuple[int, int, int]] = []
        for d, parts in enumerate(lines):
            for n, line in enumerate(parts):
                if eligible(k := line_key(line), min_chars):
                    where.append((d, n, keys.setdefault(k, len(keys))))
        out: list[list[int]] = [[] for _ in docs]
        if not keys or not held:
            return out
        hi, lo = hashes(list(keys))
        largest, known = np.zeros(len(hi), np.int64), np.zeros(len(hi), bool)
        to = hi.view(np.int64) % shards  # as pmod does
        for s in np.unique(to):
            if (shard := held.get(int(s))) is not None:
                mine = np.flatnonzero(to == s)
                at = shard.probe(hi[mine], lo[mine])
                known[mine] = at >= 0
                largest[mine] = shard.largest[np.maximum(at, 0)]
        for d, n, k in where:
            if known[k] and largest[k] != docs[d]:
                out[d].append(n)
        return out

    return drops


def line_blocks(docs: DataFrame, shards: int, min_chars: int) -> DataFrame:
    """Body: ids, sha256 of texts, how many eligible lines each has, their numbers and the places of their keys.  Chunks: the keys' hashes for each shard."""

    def make():
        def block(batches: list[pa.RecordBatch]):
            keys: dict[bytes, int] = {}
            doc, marks, sizes, number, place = [], [], [], [], []
            for b in batches:
                for d, t in zip(ids(b), texts(b), strict=True):
                    had = len(number)
                    for n, line in enumerate(t.split(b"\n")):
                        if eligible(k := line_key(line), min_chars):
                            number.append(n)
                            place.append(keys.setdefault(k, len(keys)))
                    doc.append(NO_ID if d is None else d)
                    marks.append(hashlib.sha256(t).digest())
                    sizes.append(len(number) - had)
            hi, lo = hashes(list(keys))
            order, at, edges = by_part(hi.view(np.int64) % shards, shards)  # as pmod does
            hi, lo = hi[order], lo[order]
            chunks = [(s, deflate(hi[a:z], lo[a:z])) for s, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]
            where = at[np.array(place, np.int64)] if place else np.zeros(0, np.int64)
            return chunks, deflate(np.array(doc, np.int64), np.frombuffer(b"".join(marks), np.uint8), np.array(sizes, np.int64), np.array(number, np.int32), where)

        return block

    return blocks_of(docs, make)


def shard_answer(shard: Shard | None, keys: bytes) -> bytes:
    """Of each line hash whether the shard holds it, and the largest id."""
    hi, lo = inflate(keys)
    at = shard.probe(hi, lo) if shard is not None else np.full(len(hi), -1)
    return deflate(at >= 0, shard.largest[np.maximum(at, 0)] if shard is not None else np.zeros(len(hi), np.int64))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 20, min_docs: int = 3, keys_per_shard: int = 100_000, max_broadcast_bytes: int = 128 << 20) -> DataFrame:
    """docs with the text of the lines kept, and n_lines and n_dropped.

    A line's key is the line stripped of ASCII white space with A-Z lower-cased.  Keys of min_chars code points or
    more that min_docs rows or more hold go from every row but those with the largest id that holds the key.  Null
    text is one empty line and comes back as an empty text; a null id counts as a document and as the smallest id;
    equal rows are documents each.  Empty tables give empty tables.  Columns of docs named like the added ones are
    replaced; all others stay.
    """
    spark = docs.sparkSession
    lines = stored(repeated_lines(docs, id_col, text_col, min_chars, min_docs))
    n = lines.count()
    shards = min(MOST_SHARDS, max(1, -(-n // keys_per_shard)))
    built = stored(build_shards(lines, shards))
    kept = replaced(docs, {"n_lines", "n_dropped"})
    base = docs.select(*kept)

    def render(shared, dropped_col: str | None):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            drops = prober(shared, shards, min_chars) if shared is not None else None
            for b in batches:
                parts = [t.split(b"\n") for t in texts(b, text_col)]
                if drops is not None:
                    gone = drops([NO_ID if d is None else d for d in ids(b, id_col)], parts)
                else:
                    gone = [g or [] for g in ids(b, dropped_col)]
                new = []
                for p, g in zip(parts, gone, strict=True):
                    if g:
                        g = set(g)
                        p = [x for i, x in enumerate(p) if i not in g]
                    new.append(b"\n".join(p))
                cols = [pa.array(new, pa.binary()).cast(pa.string()) if c == text_col else b.column(b.schema.get_field_index(c)) for c in kept]
                yield pa.RecordBatch.from_arrays([*cols, pa.array([len(p) for p in parts], pa.int64()), pa.array([len(g) for g in gone], pa.int64())], names=[*kept, "n_lines", "n_dropped"])

        return run

    schema = StructType([*base.schema.fields, StructField("n_lines", LongType()), StructField("n_dropped", LongType())])
    ready(spark)
    if 1.2 * KEY_BYTES * n <= max_broadcast_bytes:
        shared = spark.sparkContext.broadcast({r["shard"]: bytes(r["blob"]) for r in built.toLocalIterator()})
        return base.mapInArrow(render(shared, None), schema)

    # more shards than a worker may hold; equal (id, text) rows have equal results
    fields = pa.schema([("_i", pa.int64()), ("_h", pa.binary()), ("_gone", pa.list_(pa.int32()))])
    mark = lambda t: F.unhex(F.sha2(F.coalesce(t, F.lit("")), 256))
    keyed = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))

    blocks = line_blocks(keyed, shards, min_chars)
    told = probed(built.select(F.col("shard").cast("int").alias("part"), "blob"), blocks.filter("part is not null"), Shard.load, shard_answer)

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for body, answers in zip(b.column("body").to_pylist(), b.column("answers").to_pylist(), strict=True):
                doc, marks, sizes, number, place = inflate(body)
                got = [inflate(x) for x in answers or []]
                known = np.concatenate([np.zeros(0, bool), *(g[0] for g in got)])
                largest = np.concatenate([np.zeros(0, np.int64), *(g[1] for g in got)])
                goes = known[place] & (largest[place] != np.repeat(doc, sizes))
                ends = np.concatenate([[0], np.cumsum(sizes)])
                out = [(d, m, number[a:z][goes[a:z]].tolist()) for d, m, a, z in zip(doc.tolist(), marks.reshape(-1, 32), ends[:-1], ends[1:], strict=True) if goes[a:z].any()]
                yield rows(fields, [[x[0] for x in out], [x[1].tobytes() for x in out], [x[2] for x in out]])

    found = with_answers(blocks, told).mapInArrow(gathered, "_i long, _h binary, _gone array<int>")
    gone = stored(found).dropDuplicates(["_i", "_h"])
    joined = base.withColumns({"_i": F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)), "_h": mark(F.col(text_col))}).join(gone, ["_i", "_h"], "left").select(*kept, "_gone")
    return joined.mapInArrow(render(None, "_gone"), schema)


def kept_digest(deduped: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return deduped.select(F.col(id_col).alias("doc_id"), "n_lines", "n_dropped", F.sha2(F.col(text_col), 256).alias("kept_sha256"))


def op9_line_dedup(spark, sf_dir: str) -> DataFrame:
    return kept_digest(dedup_lines(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))


SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS n
  FROM documents),
keyed AS (SELECT doc_id, n, line, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines),
often AS (SELECT k, max(doc_id) AS largest FROM keyed WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3),
marked AS (SELECT a.doc_id, a.n, a.line, (o.k IS NOT NULL AND o.largest <> a.doc_id) AS gone FROM keyed a LEFT JOIN often o ON a.k = o.k)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY n) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
