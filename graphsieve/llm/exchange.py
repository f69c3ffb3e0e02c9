"""Blocks of documents that ask a partitioned dictionary.

A block is a run of documents of one task.  It holds its distinct keys in an order in which the keys of each
dictionary part lie together, and its documents refer to keys by their place there.  Only keys travel to the parts,
one chunk for each block and part, and one answer for each key travels back; so a very frequent key costs a row for
each block and not for each document, and the traffic grows with the blocks' vocabularies.  The number of parts
follows the session's shuffle width and the size of the input.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.llm.common import ready, rows, stored

BLOCK_BYTES = 32 << 20
FIELDS = pa.schema([("block", pa.string()), ("part", pa.int32()), ("keys", pa.large_binary()), ("body", pa.large_binary())])
SCHEMA = "block string, part int, keys binary, body binary"
_pack, _unpack = zstandard.ZstdCompressor(level=3), zstandard.ZstdDecompressor()


def deflate(*arrays: np.ndarray) -> bytes:
    """Arrays, one compressed string; bytes of equal weight lie together, which compresses small numbers well."""
    out = [np.int64(len(arrays)).tobytes()]
    for a in arrays:
        a = np.ascontiguousarray(a)
        plane = a.view(np.uint8).reshape(len(a), a.itemsize).T if a.itemsize > 1 else a.view(np.uint8)
        z = _pack.compress(np.ascontiguousarray(plane).tobytes())
        out += [np.array([len(z), len(a)], np.int64).tobytes(), a.dtype.str.encode().ljust(8), z]
    return b"".join(out)


def inflate(blob: bytes) -> list[np.ndarray]:
    blob, at, out = bytes(blob), 8, []
    for _ in range(int(np.frombuffer(blob, np.int64, 1)[0])):
        size, n = map(int, np.frombuffer(blob, np.int64, 2, at))
        kind = np.dtype(blob[at + 16 : at + 24].decode().strip())
        raw = np.frombuffer(_unpack.decompress(blob[at + 24 : at + 24 + size]), np.uint8)
        out.append((np.ascontiguousarray(raw.reshape(kind.itemsize, int(n)).T).reshape(-1) if kind.itemsize > 1 else raw).view(kind)[:n])
        at += 24 + size
    return out


def by_part(parts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """order: keys sorted by part; place: each key's place in that order; edges: where each part begins."""
    order = np.argsort(parts, kind="stable")
    place = np.empty(len(parts), np.int64)
    place[order] = np.arange(len(parts))
    return order, place, np.searchsorted(parts[order], np.arange(width + 1))


def blocks_of(docs: DataFrame, make: Callable[[], Callable[[list[pa.RecordBatch]], tuple[list[tuple[int, bytes]], bytes]]], block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """A stored table: for each block a row with its body (part null) and a row with the keys for each part that it asks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, held, size, n = make(), [], 0, 0
        task = TaskContext.get().partitionId()

        def flush() -> pa.RecordBatch:
            chunks, body = block(held)
            name = f"{task}-{n}"
            return rows(FIELDS, [[name] * (len(chunks) + 1), [None, *(p for p, _ in chunks)], [None, *(k for _, k in chunks)], [body, *[None] * len(chunks)]])

        for whole in batches:
            each = max(1, int(whole.num_rows * block_bytes / max(1, whole.nbytes)))
            for a in range(0, whole.num_rows, each):
                b = whole.slice(a, each)
                held.append(b)
                size += b.nbytes
                if size >= block_bytes:
                    yield flush()
                    held, size, n = [], 0, n + 1
        if held:
            yield flush()

    ready(docs.sparkSession)
    return stored(docs.mapInArrow(run, SCHEMA))


ASKED = pa.schema([("block", pa.string()), ("part", pa.int32()), ("answer", pa.large_binary())])


def probed(held: DataFrame, questions: DataFrame, load: Callable[[bytes], object], answer: Callable[[object, bytes], bytes]) -> DataFrame:
    """A stored table (block, part, answer): what each part's table, loaded from held (part, blob), says to the questions (block, part, keys) that are put to it; without one, to None.

    A part's questions stream past its table in one task, one at a time, so neither they nor the tables of several
    parts are ever in memory together.
    """
    spark = held.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    both = held.select(F.lit(None).cast("string").alias("block"), F.col("part").cast("int").alias("part"), F.col("blob").alias("keys")).unionByName(questions.select("block", F.col("part").cast("int").alias("part"), "keys"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, table = None, None
        for b in batches:
            for i in range(b.num_rows):
                block, part, keys = (b.column(c)[i].as_py() for c in range(3))
                if block is None:
                    at, table = part, load(keys)
                else:
                    yield rows(ASKED, [[block], [part], [answer(table if at == part else None, keys)]])

    ready(spark)
    # a part's table comes first, then its questions
    return stored(both.repartition(parts, "part").sortWithinPartitions(F.asc("part"), F.asc_nulls_first("block")).mapInArrow(run, "block string, part int, answer binary"))


def with_answers(blocks: DataFrame, answers: DataFrame) -> DataFrame:
    """(block, body, answers): answers (block, part, answer) of each block gathered in the order of parts."""
    own = answers.groupBy("block").agg(F.transform(F.array_sort(F.collect_list(F.struct("part", "answer"))), lambda x: x["answer"]).alias("answers"))
    return blocks.filter(F.col("part").isNull()).select("block", "body").join(own, "block", "left")
