"""Language identification by compression: the language whose dictionary makes a text smallest.

Training takes a bounded sample: at most ``docs_per_lang`` labelled texts of each language, chosen by hash, cut into
pieces of ``PIECE`` bytes, of which as many as fill ``dict_bytes`` become the raw content of a zstandard dictionary.
A text is encoded whole, in frames of ``FRAME`` bytes, with each language's dictionary; short frames keep the
dictionary and not the text's own past in charge.  Narrow results are encoded once more in smaller frames; what is
narrow still is rejected.
"""

from __future__ import annotations

import math

import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, StringType, StructField, StructType

from graphsieve.llm.common import ids, per_batch, ready, replaced, texts

PIECE, FRAME, FINE = 600, 600, 120
#: Keeps a-z and every byte of a non-ASCII character.
LETTERS = bytes(b if b >= 128 or 97 <= b <= 122 else 32 for b in range(256))


def normal(text: str) -> bytes:
    return b" ".join(text.lower().encode().translate(LETTERS).split())


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def fit_dictionaries(labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", docs_per_lang: int = 400, dict_bytes: int = 32 << 10) -> dict[str, bytes]:
    """Dictionary content of each language of labelled; rows without text, label or id are not learned from.

    What comes to the driver is bounded by dict_bytes for each language.
    """
    data = labelled.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang")).dropna()
    sizes = data.groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
    # a hash threshold in proportion leaves about twice the rows wanted; the rank among them is exact
    draw = F.xxhash64("id") / F.lit(2.0**64) + 0.5
    near = data.join(F.broadcast(sizes.select("lang", (F.lit(2.0) * docs_per_lang / F.col("n") + 64 / F.col("n")).alias("share"))), "lang").filter(draw < F.col("share"))
    chosen = near.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("id"), "id"))).filter(F.col("r") <= docs_per_lang)
    fields = pa.schema([("lang", pa.string()), ("h", pa.int64()), ("piece", pa.binary())])

    def make():
        def step(b: pa.RecordBatch) -> list:
            out: list[list] = [[], [], []]
            for lang, text in zip(ids(b, "lang"), texts(b), strict=True):
                whole = normal(text.decode())
                for a in range(0, len(whole), PIECE):
                    p = whole[a : a + PIECE]
                    out[0].append(lang)
                    out[1].append(xxhash.xxh3_64_intdigest(p) - 2**63)
                    out[2].append(p)
            return out

        return step

    pieces = per_batch(chosen.select("lang", "text"), "lang string, h long, piece binary", fields, make).distinct()
    top = pieces.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy((F.octet_length("piece") < PIECE).cast("int"), "h"))).filter(F.col("r") <= -(-dict_bytes // PIECE))
    found: dict[str, list] = {}
    for r in top.orderBy("lang", "r").collect():
        found.setdefault(r["lang"], []).append(bytes(r["piece"]))
    return {k: b" ".join(v)[:dict_bytes] for k, v in found.items()}


class Classifier:
    """Compressors of each language, made once for each worker."""

    def __init__(self, content: dict[str, bytes], level: int = 12):
        self.langs = sorted(content)
        self.whole = [self.compressor(content[k], level, FRAME) for k in self.langs]
        self.fine = [self.compressor(content[k], 19, FINE) for k in self.langs]

    @staticmethod
    def compressor(content: bytes, level: int, frame: int):
        params = zstandard.ZstdCompressionParameters.from_level(level, source_size=frame, dict_size=len(content), write_content_size=False, write_checksum=False, write_dict_id=False, format=zstandard.FORMAT_ZSTD1_MAGICLESS)
        raw = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        raw.precompute_compress(compression_params=params)
        return zstandard.ZstdCompressor(dict_data=raw, compression_params=params).compress

    @staticmethod
    def sizes(data: bytes, compressors: list, frame: int) -> list[int]:
        cut = [data[a : a + frame] for a in range(0, len(data), frame)]
        return [sum(map(len, map(c, cut))) for c in compressors]

    def predict(self, text: str, narrow: float) -> tuple[str | None, float, float]:
        """(language, score, margin); no language without a letter or without anything learned."""
        if not self.langs or not has_letter(text):
            return None, 0.0, 0.0
        data = normal(text)
        size = self.sizes(data, self.whole, FRAME)
        low = sorted(size)
        if len(low) > 1 and low[1] - low[0] < narrow * low[1]:
            size = [a + b for a, b in zip(size, self.sizes(data, self.fine, FINE), strict=True)]
            low = sorted(size)
        weights = [math.exp(-(s - low[0]) / (1 + 0.02 * low[0])) for s in size]
        return self.langs[size.index(low[0])], 1 / sum(weights), (low[1] - low[0]) / low[1] if len(low) > 1 and low[1] else 1.0


ADDED = [StructField("lang_pred", StringType()), StructField("score", DoubleType()), StructField("margin", DoubleType()), StructField("rejected", BooleanType())]


def predict_language(docs: DataFrame, content: dict[str, bytes], text_col: str = "text", narrow: float = 0.02, reject_below: float = 0.002) -> DataFrame:
    """docs with lang_pred, score, margin, rejected; columns of docs named like these are replaced, all others stay.

    lang_pred is 'und' where the text is null or has no letter, or nothing was learned; such rows are rejected, and
    those whose relative margin between the two smallest encodings is below reject_below.  Equal texts get equal
    results; a tie goes to the language first in order of name.  An empty table gives an empty table.
    """
    base = docs.select(*replaced(docs, {f.name for f in ADDED}))
    shared = docs.sparkSession.sparkContext.broadcast(content)

    def run(batches):
        c = Classifier(shared.value)
        for b in batches:
            found = [c.predict(t.decode(), narrow) for t in texts(b, text_col)]
            new = [pa.array([f[0] or "und" for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64()), pa.array([f[2] for f in found], pa.float64()), pa.array([f[0] is None or f[2] < reject_below for f in found], pa.bool_())]
            yield pa.RecordBatch.from_arrays([*b.columns, *new], names=[*b.schema.names, *(f.name for f in ADDED)])

    ready(docs.sparkSession)
    return base.mapInArrow(run, StructType([*base.schema.fields, *ADDED]))


def fold(id_col: str, folds: int):
    """The remainder that says which rows are learned from: crc32 of the id as text; null for a null id."""
    return F.crc32(F.col(id_col).cast("string")) % folds


def learned(docs: DataFrame) -> dict[str, bytes]:
    return fit_dictionaries(docs.filter(fold("doc_id", 4) != 2))


def op10_language_id(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    found = predict_language(docs.select("doc_id", "text"), learned(docs))
    return found.select("doc_id", F.coalesce(fold("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "margin", "rejected")
