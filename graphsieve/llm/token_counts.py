"""Token counts: pieces are counted once for each distinct pre-token and summed over pre-token frequencies.

Each block of documents keeps its documents' pre-token frequencies as a sparse matrix and sends its distinct
pre-tokens to the parts of a dictionary; a part counts the pieces of each pre-token once, however many blocks ask,
and answers with the counts.  The block's matrix times that vector gives the documents' counts.  No ids are made.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.llm.bpe import byte_bpe
from graphsieve.llm.common import ids, per_batch, ready, rows, shuffle_width, texts
from graphsieve.llm.exchange import blocks_of, by_part, deflate, inflate, with_answers


def frequency_blocks(docs: DataFrame, width: int, id_col: str, text_col: str, json_path: str | None, ranks_path: str | None) -> DataFrame:
    def make():
        bpe = byte_bpe(json_path, ranks_path)

        def block(batches: list[pa.RecordBatch]):
            places: dict[str, int] = {}
            doc, size, special, ends, at, freq = [], [], [], [0], [], []
            for b in batches:
                for d, t in zip(ids(b, id_col), texts(b, text_col), strict=True):
                    words, specials = bpe.pretokens(t.decode())
                    counted = Counter(words)
                    doc.append(d)
                    size.append(len(t))
                    special.append(specials)
                    at += [places.setdefault(w, len(places)) for w in counted]
                    freq += counted.values()
                    ends.append(len(at))
            keys = [w.encode() for w in places]
            parts = (np.fromiter(map(xxhash.xxh3_64_intdigest, keys), np.uint64, len(keys)) % np.uint64(width)).astype(np.int64)
            order, place, edges = by_part(parts, width)
            chunks = []
            for p in range(width):
                mine = [keys[i] for i in order[edges[p] : edges[p + 1]]]
                if mine:
                    chunks.append((p, deflate(np.fromiter(map(len, mine), np.uint32, len(mine)), np.frombuffer(b"".join(mine), np.uint8))))
            known = np.array([x is not None for x in doc])
            # a matrix row's places in rising order, as steps
            cols, row = place[np.array(at, np.int64)], np.repeat(np.arange(len(doc)), np.diff(ends))
            up = np.lexsort((cols, row))
            return chunks, deflate(np.array([x or 0 for x in doc], np.int64), known, np.array(size, np.int64), np.array(special, np.int64), np.diff(ends).astype(np.uint32), np.diff(cols[up], prepend=0).astype(np.int32), np.array(freq, np.uint32)[up])

        return block

    return blocks_of(docs.select(id_col, text_col), make)


def piece_answers(blocks: DataFrame, width: int, json_path: str | None, ranks_path: str | None) -> DataFrame:
    fields = pa.schema([("block", pa.string()), ("part", pa.int32()), ("answer", pa.large_binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, counted = byte_bpe(json_path, ranks_path), {}
        for b in batches:
            out = []
            for blob in b.column("keys").to_pylist():
                lengths, data = inflate(blob)
                data, stops = data.tobytes(), np.cumsum(lengths).tolist()
                answer, start = [], 0
                for stop in stops:
                    key = data[start:stop]
                    if (n := counted.get(key)) is None:
                        n = counted[key] = bpe.pieces(key.decode())
                    answer.append(n)
                    start = stop
                out.append(deflate(np.array(answer, np.uint32)))
            yield rows(fields, [b.column("block"), b.column("part"), out])

    ready(blocks.sparkSession)
    return blocks.filter("part is not null").select("block", "part", "keys").repartition(width, "part").mapInArrow(run, "block string, part int, answer binary")


def token_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limit: int = 512, json_path: str | None = None, ranks_path: str | None = None) -> DataFrame:
    """One row for each row of docs: doc_id, n_bytes, n_tokens, over_limit (more tokens than limit).

    Null texts are empty and have no tokens; null ids stay null; equal rows are counted each.  An empty table gives an
    empty table.  Other columns of docs are not read.
    """
    width = shuffle_width(docs)
    docs = docs.select(F.col(id_col).cast("long").alias(id_col), text_col)
    blocks = frequency_blocks(docs, width, id_col, text_col, json_path, ranks_path)
    answered = with_answers(blocks, piece_answers(blocks, width, json_path, ranks_path))
    fields = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_())])

    def make():
        def step(b: pa.RecordBatch) -> list:
            out: list[list] = [[], [], [], []]
            for body, answers in zip(b.column("body").to_pylist(), b.column("answers").to_pylist(), strict=True):
                doc, known, size, special, per_doc, steps, freq = inflate(body)
                pieces = np.concatenate([np.zeros(0, np.uint32), *(inflate(a)[0] for a in answers or [])]).astype(np.int64)
                run = np.concatenate([[0], np.cumsum(pieces[np.cumsum(steps)] * freq.astype(np.int64))])
                ends = np.concatenate([[0], np.cumsum(per_doc, dtype=np.int64)])
                total = run[ends[1:]] - run[ends[:-1]] + special
                out[0] += [d if k else None for d, k in zip(doc.tolist(), known.tolist(), strict=True)]
                out[1] += size.tolist()
                out[2] += total.tolist()
                out[3] += (total > limit).tolist()
            return out

        return step

    return per_batch(answered, "doc_id long, n_bytes long, n_tokens long, over_limit boolean", fields, make)


def op2_token_counts(spark, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
