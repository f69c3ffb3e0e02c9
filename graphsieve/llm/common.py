"""What the operators of this subpackage share: scratch tables, batch helpers, block exchange."""

from __future__ import annotations

import os
import re
from collections.abc import Callable, Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphsieve.functions.scratch import new_path

#: ASCII white space: what separates words and what lines are stripped of.
SPACE = b"\x20\x09\x0a\x0b\x0c\x0d"
#: A-Z to a-z, every other byte unchanged.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
#: Bytes of rows that a Python worker is handed at once; without a bound, ten thousand long texts come together.
ARROW_BYTES = 4 << 20
#: Lets workers give freed arrays back to the system, which they else keep from task to task.
WORKER_MEMORY = {"ARROW_DEFAULT_MEMORY_POOL": "system", "MALLOC_ARENA_MAX": "1", "MALLOC_MMAP_THRESHOLD_": "131072", "MALLOC_TRIM_THRESHOLD_": "131072"}
#: The same for workers that make very many arrays of middle size, for which the system's part costs more than it saves.
MANY_ARRAYS = WORKER_MEMORY | {"MALLOC_MMAP_THRESHOLD_": "4194304", "MALLOC_TRIM_THRESHOLD_": "33554432"}
#: Input bytes for each part of a dictionary, and the most parts there are.
PART_BYTES, MOST_PARTS = 128 << 20, 1 << 15
#: Stands for a null id where ids are compared.
NO_ID = -(2**63)


def ready(spark: SparkSession, memory: dict[str, str] = WORKER_MEMORY) -> None:
    """Let Python workers import this package from where the driver has it, and bound their Arrow batches by bytes."""
    root, env = str(Path(__file__).resolve().parents[2]), spark.sparkContext.environment
    paths = [p for p in env.get("PYTHONPATH", "").split(os.pathsep) if p]
    if root not in paths:
        env["PYTHONPATH"] = os.pathsep.join([root, *paths])
    env.update(memory)
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if bytes_of(spark.conf.get(key)) > ARROW_BYTES:
        spark.conf.set(key, str(ARROW_BYTES))


def bytes_of(size: str) -> int:
    """A byte size of Spark's settings; a bare number is bytes, and none or below 1 is without bound."""
    m = re.fullmatch(r"\s*(-?\d+)\s*([kmgt]?)i?b?\s*", (size or "").lower())
    n = int(m[1]) << {"": 0, "k": 10, "m": 20, "g": 30, "t": 40}[m[2]] if m else 0
    return n if n > 0 else 2**62


def stored(df: DataFrame) -> DataFrame:
    """Write df once as a Parquet table in the shared scratch folder and read it back: lineage ends there."""
    spark, path = df.sparkSession, new_path(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def texts(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """The column's values as UTF-8 bytes; null is empty."""
    col = batch.column(batch.schema.get_field_index(name))
    return [x or b"" for x in col.cast(pa.large_binary() if pa.types.is_large_string(col.type) else pa.binary()).to_pylist()]


def ids(batch: pa.RecordBatch, name: str = "doc_id") -> list:
    return batch.column(batch.schema.get_field_index(name)).to_pylist()


def rows(schema: pa.Schema, columns: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def per_batch(df: DataFrame, schema: str, fields: pa.Schema, make: Callable[[], Callable[[pa.RecordBatch], list]]) -> DataFrame:
    """mapInArrow with a column list for each batch; make() runs once in each task and returns the batch function."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for b in batches:
            if b.num_rows:
                yield rows(fields, step(b))

    ready(df.sparkSession)
    return df.mapInArrow(run, schema)


def replaced(docs: DataFrame, taken: set[str]) -> list[str]:
    """Columns of docs whose names do not clash, in any letter case, with the names an operator adds."""
    low = {t.lower() for t in taken}
    return [c for c in docs.columns if c.lower() not in low]


def shuffle_width(docs: DataFrame) -> int:
    """Parts that keys of docs are dealt to: the session's shuffle width, or more where the plan's size of docs asks for it."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), min(MOST_PARTS, size // PART_BYTES) if 0 <= size < 1 << 60 else 0)


def pack(a: np.ndarray) -> bytes:
    return np.ascontiguousarray(a).tobytes()
