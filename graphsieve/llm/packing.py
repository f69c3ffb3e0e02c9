"""Vector best-fit packing of token pieces into sequences.

A sequence has three capacities: tokens, documents and attention cost (the sum of squared lengths).  What a piece
takes of each depends on its length alone, so the corpus enters the packing as a histogram of at most ``max_tokens``
counts, whatever its size.  The plan is made on that histogram, longest first: every step takes the open sequences of
one state (residual tokens, documents, attention) that fit the length best, by the least norm of what would remain or
by the largest weighted dot product of demand and residual, and puts as many copies as fit into as many of them as
there are pieces.  The result is a list of recipes with multiplicities.  Pieces then get a rank among those of their
length, by salted counts, and the rank alone tells recipe, copy and offset.
"""

from __future__ import annotations

import itertools
import zlib
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.llm.bpe import byte_bpe
from graphsieve.llm.common import ids, per_batch, stored, texts

END_ID = 2
#: Pieces of one length are ranked in groups of about so many, and groups in runs.
RANK_GROUP, GROUP_RUN = 1024, 4096


@dataclass
class Recipe:
    """Sequences of equal contents: `copies` of them, each with pieces of `lengths` in this order."""

    copies: int
    lengths: list[int] = field(default_factory=list)


class VectorBestFit:
    """rule 'norm': least weighted norm of the residual left; 'dot': largest weighted dot product of demand and residual."""

    def __init__(self, max_tokens: int, max_docs: int | None = None, max_attention: int | None = None, rule: str = "norm", weights: tuple[float, float, float] = (1.0, 1e-3, 1e-3)):
        if rule not in ("norm", "dot"):
            raise ValueError(f"rule must be 'norm' or 'dot', not {rule!r}")
        self.caps = np.array([max_tokens, max_docs or max_tokens, max_attention or max_tokens**2], dtype=np.int64)
        self.rule, self.weights = rule, np.array(weights)

    def demand(self, length: int) -> np.ndarray:
        return np.array([length, 1, length * length], dtype=np.int64)

    def plan(self, histogram: dict[int, int]) -> list[Recipe]:
        recipes: list[Recipe] = []
        left = np.zeros((0, 3), dtype=np.int64)  # residual capacities of each recipe
        for length in sorted(histogram, reverse=True):
            count, need = histogram[length], self.demand(length)
            if (need > self.caps).any():
                raise ValueError(f"a piece of {length} tokens does not fit an empty sequence")
            while count:
                copies = np.array([r.copies for r in recipes], dtype=np.int64)
                fits = np.flatnonzero((left >= need).all(axis=1) & (copies > 0)) if len(recipes) else np.array([], dtype=int)
                if len(fits):
                    share = left[fits] / self.caps
                    goal = -((((share - need / self.caps) ** 2) * self.weights).sum(axis=1)) if self.rule == "norm" else (share * (need / self.caps) * self.weights).sum(axis=1)
                    at = int(fits[np.argmax(goal)])
                    room, have = left[at], recipes[at].copies
                else:
                    at, room, have = -1, self.caps, count
                each = max(1, min(int((room // need).min()), count))
                if self.rule == "dot":
                    each = 1
                bins = min(have, count // each)
                new = Recipe(bins, [*(recipes[at].lengths if at >= 0 else []), *[length] * each])
                count -= bins * each
                if at >= 0 and bins == have:
                    recipes[at], left[at] = new, room - each * need
                    continue
                if at >= 0:
                    recipes[at].copies -= bins
                recipes.append(new)
                left = np.vstack([left, room - each * need])
        return recipes


def slots(recipes: list[Recipe]) -> pd.DataFrame:
    """For pieces of `length` with ranks from lo up to hi: their sequence is seq + rank - lo, their place there offset."""
    seq, used, out = 0, {}, []
    for r in recipes:
        offset = 0
        for length in r.lengths:
            lo = used.get(length, 0)
            used[length] = lo + r.copies
            out.append((length, lo, lo + r.copies, seq, offset))
            offset += length
        seq += r.copies
    return pd.DataFrame(out, columns=["length", "lo", "hi", "seq", "offset"])


def token_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_tokens: int = 1024, json_path: str | None = None, ranks_path: str | None = None) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, row): ids of each text and an end id, cut from the end into max_tokens, so that only the first piece may be shorter; row is a number of its own for each piece, as the table is stored."""
    fields = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("row", pa.int64())])

    def make():
        bpe, end = byte_bpe(json_path, ranks_path), np.array([END_ID], dtype="<u4")
        number = itertools.count(TaskContext.get().partitionId() << 40)

        def step(b: pa.RecordBatch) -> list:
            out: list[list] = [[], [], [], [], [], []]
            for doc, text in zip(ids(b, id_col), texts(b, text_col), strict=True):
                all_ids = np.concatenate([bpe.ids(text.decode()), end])
                first = len(all_ids) % max_tokens or max_tokens
                for k, stop in enumerate(range(first, len(all_ids) + 1, max_tokens)):
                    start = max(0, stop - max_tokens) if k else 0
                    for col, v in zip(out, (doc, k, start, stop - start, zlib.crc32(all_ids[start:stop].tobytes()), next(number)), strict=True):
                        col.append(v)
            return out

        return step

    return per_batch(docs.select(F.col(id_col).cast("long").alias(id_col), text_col), "doc_id long, piece int, start long, length long, ids_crc32 long, row long", fields, make)


def place(pieces: DataFrame, best_fit: VectorBestFit) -> DataFrame:
    """pieces (length, row, ...) with sequence_id and offset.  Reads pieces three times: give a stored table.

    Any order ranks the pieces of a length; that by row splits even a very large number of equal rows.
    """
    spark = pieces.sparkSession
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # max_tokens rows at most
    where = slots(best_fit.plan(histogram))
    if where.empty:
        return pieces.withColumns({"sequence_id": F.lit(None).cast("long"), "offset": F.lit(None).cast("long")})
    groups = pd.DataFrame([(k, -(-n // RANK_GROUP)) for k, n in histogram.items()], columns=["length", "salts"])
    salted = pieces.join(F.broadcast(spark.createDataFrame(groups)), "length").withColumn("_salt", F.pmod(F.xxhash64("row"), F.col("salts"))).drop("salts")
    counts = salted.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("_n")).withColumn("_run", F.floor(F.col("_salt") / GROUP_RUN))
    runs = counts.groupBy("length", "_run").agg(F.sum("_n").alias("_all"))
    runs = runs.select("length", "_run", (F.sum("_all").over(Window.partitionBy("length").orderBy("_run")) - F.col("_all")).alias("_first"))
    in_run = F.sum("_n").over(Window.partitionBy("length", "_run").orderBy("_salt")) - F.col("_n")
    before = counts.withColumn("_in_run", in_run).join(runs, ["length", "_run"]).select("length", "_salt", (F.col("_first") + F.col("_in_run")).alias("_before"))
    within = F.row_number().over(Window.partitionBy("length", "_salt").orderBy("row")) - 1
    ranked = salted.withColumn("_within", within).join(before, ["length", "_salt"]).withColumn("_rank", F.col("_before") + F.col("_within")).drop("_salt", "_before", "_within")
    table = F.broadcast(spark.createDataFrame(where))
    r, s = ranked.alias("r"), table.alias("s")
    hit = (F.col("r.length") == F.col("s.length")) & F.col("r._rank").between(F.col("s.lo"), F.col("s.hi") - 1)
    return r.join(s, hit).select("r.*", (F.col("s.seq") + F.col("r._rank") - F.col("s.lo")).alias("sequence_id"), F.col("s.offset").alias("offset")).drop("_rank")


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_tokens: int = 1024, max_docs: int | None = None, max_attention: int | None = None, rule: str = "norm", json_path: str | None = None, ranks_path: str | None = None) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Null texts are empty and still give the end id; null ids stay null; equal rows are packed each.  An empty table
    gives an empty table.  Other columns of docs are not read.  A document longer than max_tokens is cut; no other is.
    max_docs and max_attention default to bounds that max_tokens implies.
    """
    pieces = stored(token_pieces(docs, id_col, text_col, max_tokens, json_path, ranks_path))
    return place(pieces, VectorBestFit(max_tokens, max_docs, max_attention, rule)).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def op7_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
