"""Language-model scores from a log-frequency Bloom filter.

Training texts are counted as word and word-pair counts.  A count c is quantised to q = 1 + floor(log_b c) and the
filter holds the n-gram once for each level 1..q; a reader probes level after level until one is missing, so that
frequent n-grams cost a few more bits and no counter is stored.  The filter is made of segments: an n-gram's hash
names its segment, each segment is filled by one task and sized by what it holds.  Segments are broadcast together
where they fit in ``max_broadcast_bytes``; where they do not, each block's n-grams travel to the segments' parts once
and their levels back.

Exact word counts, which the base score needs, come by the block exchange: a block sends its distinct words, with
their training counts, to the parts of a dictionary, which adds them up and answers.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.llm.common import LOWER, ids, per_batch, ready, rows, shuffle_width, stored, texts
from graphsieve.llm.exchange import blocks_of, deflate, inflate, probed, with_answers

FOLDS, HELD = 7, 2
#: White space is in no word, so this is no word's hash; it ends every text and stands before its first word.
END = xxhash.xxh3_64_intdigest(b"\n")
WORD_BASE, PAIR_BASE = 1.2, 1.5
BITS_PER_ENTRY, PROBES = 10, 5
#: A context seen n times gives the pair estimate the weight n / (n + CONTEXT), at most TRUST.
CONTEXT, TRUST = 400.0, 0.9
PAIR_BITS = 40
#: A block's words and pairs are held as numbers in several arrays at once.
BLOCK_BYTES = 8 << 20


def scramble(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def pair_hash(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return scramble(first * np.uint64(0x9E3779B97F4A7C15) + scramble(second))


def pair_key(h: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """A pair's part and what it is known by there."""
    return (h % np.uint64(width)).astype(np.int64), (h // np.uint64(width)) & np.uint64((1 << PAIR_BITS) - 1)


def level(counts: np.ndarray, base: float) -> np.ndarray:
    return 1 + np.floor(np.log(np.maximum(counts, 1)) / np.log(base) + 1e-9).astype(np.int64)


def value(levels: np.ndarray, base: float) -> np.ndarray:
    """The middle of the counts that share a level; 0 for level 0."""
    low, high = np.ceil(base ** np.maximum(levels - 1, 0) - 1e-9), np.maximum(np.ceil(base**levels - 1e-9) - 1, 1)
    return np.where(levels > 0, (low + np.maximum(high, low)) / 2, 0.0)


def walk(keys: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
    """Where the probes of keys at a level start, and their steps."""
    a = scramble(keys + np.uint64(level * 0xD1B54A32D192ED03 & (2**64 - 1)))
    return a, scramble(a ^ np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def bit_places(start: np.ndarray, step: np.ndarray, size: np.ndarray | np.uint64, probe: int) -> np.ndarray:
    """A place below size, which is below 2**32, for each key."""
    return (((start + np.uint64(probe) * step) >> np.uint64(32)) * size >> np.uint64(32)).astype(np.int64)


def fill(keys: np.ndarray, levels: np.ndarray) -> np.ndarray:
    """The bytes of a segment that holds each key at its levels 1..q."""
    size = max(64, int(levels.sum()) * BITS_PER_ENTRY)
    size += -size % 8
    bits = np.zeros(size, bool)
    for q in range(1, int(levels.max(initial=0)) + 1):
        start, step = walk(keys[levels >= q], q)
        for i in range(PROBES):
            bits[bit_places(start, step, np.uint64(size), i)] = True
    return np.packbits(bits)


def by_code(parts: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """The order of keys (below 2**PAIR_BITS) by part and then by key."""
    return np.argsort(parts.astype(np.uint64) << np.uint64(PAIR_BITS) | keys)


def levels_in(bits: np.ndarray, begin: int, size: int, keys: np.ndarray) -> np.ndarray:
    """Levels of keys in the segment of `size` bits that begins at bit `begin`, by repeated membership probes."""
    out, open_, q, n = np.zeros(len(keys), np.uint8), np.arange(len(keys)), 0, np.uint64(size)
    while len(open_) and q < 255 and size:
        q += 1
        start, step = walk(keys[open_], q)
        for i in range(PROBES):
            at = begin + bit_places(start, step, n, i)
            inside = (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 > 0
            open_, start, step = open_[inside], start[inside], step[inside]
        out[open_] = q
    return out


class Filter:
    """Segments of one kind in a broadcast string, end to end; part numbers not held find nothing."""

    def __init__(self, table: list[tuple[str, int, int]], data: bytes, kind: str, width: int):
        self.start, self.size = np.zeros(width, np.int64), np.zeros(width, np.int64)
        at = 0
        for k, part, n in table:
            if k == kind:
                self.start[part], self.size[part] = at * 8, n * 8
            at += n
        self.bits = np.frombuffer(data, np.uint8)

    def levels(self, parts: np.ndarray, keys: np.ndarray) -> np.ndarray:
        """Levels of keys, one segment after another, which a core's cache can hold."""
        if len(parts) and (np.diff(parts) < 0).any():
            order, out = np.argsort(parts, kind="stable"), np.empty(len(parts), np.uint8)
            out[order] = self.levels(parts[order], keys[order])
            return out
        edges = np.searchsorted(parts, np.arange(len(self.size) + 1))
        return np.concatenate([np.zeros(0, np.uint8), *(levels_in(self.bits, int(self.start[p]), int(self.size[p]), keys[edges[p] : edges[p + 1]]) for p in np.flatnonzero(np.diff(edges)))])


def word_blocks(docs: DataFrame, width: int) -> DataFrame:
    """Body: ids, known, held, learned, end of each text, words in text order by place, words' hashes.  Chunks: hashes and training counts."""

    def make():
        def block(batches: list[pa.RecordBatch]):
            places: dict[bytes, int] = {b"\n": 0}
            doc, fold, ends, seq = [], [], [0], []
            for b in batches:
                for d, t in zip(ids(b), texts(b), strict=True):
                    doc.append(d)
                    fold.append(-1 if d is None else zlib.crc32(str(d).encode()) % FOLDS)
                    words = t.translate(LOWER).split()
                    words.append(b"\n")
                    seq.append(np.fromiter((places.setdefault(w, len(places)) for w in words), np.uint32, len(words)))
                    ends.append(ends[-1] + len(words))
            fold_, tokens = np.array(fold), np.concatenate(seq)
            learned = (fold_ != HELD) & (fold_ >= 0)
            h = np.fromiter(map(xxhash.xxh3_64_intdigest, places), np.uint64, len(places))
            counts = np.bincount(tokens[np.repeat(learned, np.diff(ends))], minlength=len(h)).astype(np.uint32)
            parts = (h % np.uint64(width)).astype(np.int64)
            order = np.lexsort((h, parts))
            place = np.empty(len(h), np.uint32)
            place[order] = np.arange(len(h), dtype=np.uint32)
            h, counts, edges = h[order], counts[order], np.searchsorted(parts[order], np.arange(width + 1))
            chunks = [(p, deflate(np.diff(h[a:z], prepend=np.uint64(0)), counts[a:z])) for p, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]
            body = deflate(np.array([x or 0 for x in doc], np.int64), np.array([x is not None for x in doc]), fold_ == HELD, learned, np.array(ends, np.int64), place[tokens], h)
            return chunks, body

        return block

    return blocks_of(docs, make, BLOCK_BYTES)


def end_place(h: np.ndarray) -> int:
    return int(np.flatnonzero(h == np.uint64(END))[0])


def contexts(tokens: np.ndarray, ends: np.ndarray, start: int) -> np.ndarray:
    """The word before each token; the end mark, at place start, before a text's first."""
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[ends[:-1]] = start
    return before


def pair_chunks(blocks: DataFrame, width: int) -> DataFrame:
    """(part, keys): for each block and part the training pairs' keys, rising, as steps, and their counts."""
    fields = pa.schema([("part", pa.int32()), ("keys", pa.large_binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for body in b.column("body").to_pylist():
                _, _, _, learned, ends, tokens, h = inflate(body)
                mine = np.repeat(learned, np.diff(ends))
                before = contexts(tokens, ends, end_place(h))[mine]
                # pairs by places first: as many hashes as there are distinct pairs
                pairs, counts = np.unique(before.astype(np.uint64) * np.uint64(len(h)) + tokens[mine], return_counts=True)
                parts, keys = pair_key(pair_hash(h[(pairs // np.uint64(len(h))).astype(np.int64)], h[(pairs % np.uint64(len(h))).astype(np.int64)]), width)
                order = by_code(parts, keys)
                keys, counts, edges = keys[order], counts[order].astype(np.uint32), np.searchsorted(parts[order], np.arange(width + 1))
                got = [(p, deflate(np.diff(keys[a:z], prepend=np.uint64(0)), counts[a:z])) for p, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]
                yield rows(fields, [[p for p, _ in got], [k for _, k in got]])

    ready(blocks.sparkSession)
    return blocks.filter("part is null").select("body").mapInArrow(run, "part int, keys binary")


def added(chunks: list[bytes]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct keys of all chunks, their summed counts, and where each chunk's keys are among them."""
    both = [inflate(c) for c in chunks]
    keys = [np.cumsum(k) for k, _ in both]
    all_keys, back = np.unique(np.concatenate(keys), return_inverse=True)
    counts = np.bincount(back, weights=np.concatenate([c for _, c in both]).astype(np.float64), minlength=len(all_keys)).astype(np.int64)
    return all_keys, counts, np.split(back, np.cumsum([len(k) for k in keys])[:-1])


PART_SCHEMA = "kind string, block string, part int, answer binary, tokens long, types long"


def word_parts(blocks: DataFrame) -> DataFrame:
    """Each part's answers to the blocks, its segment of the filter, and how many training tokens and types it has."""

    def run(g: pd.DataFrame) -> pd.DataFrame:
        keys, counts, back = added(list(g["keys"]))
        part, known = int(g["part"].iloc[0]), counts > 0
        out = [("answer", b, part, deflate(counts[i]), 0, 0) for b, i in zip(g["block"], back, strict=True)]
        out.append(("segment", None, part, fill(keys[known], level(counts[known], WORD_BASE)).tobytes(), int(counts.sum()), int(known.sum())))
        return pd.DataFrame(out, columns=["kind", "block", "part", "answer", "tokens", "types"])

    ready(blocks.sparkSession)
    return stored(blocks.filter("part is not null").select("block", "part", "keys").groupBy("part").applyInPandas(run, PART_SCHEMA))


def pair_segments(blocks: DataFrame, width: int, least_pair: int = 1) -> DataFrame:
    def run(g: pd.DataFrame) -> pd.DataFrame:
        keys, counts, _ = added(list(g["keys"]))
        often = counts >= least_pair
        return pd.DataFrame({"part": [int(g["part"].iloc[0])], "answer": [fill(keys[often], level(counts[often], PAIR_BASE)).tobytes()]})

    return stored(pair_chunks(blocks, width).groupBy("part").applyInPandas(run, "part int, answer binary"))


def block_pairs(body: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """A block's distinct pairs as numbers, and which of them each token ends."""
    _, _, _, _, ends, tokens, h = body
    return np.unique(contexts(tokens, ends, end_place(h)).astype(np.uint64) * np.uint64(len(h)) + tokens, return_inverse=True)


def pair_codes(h: np.ndarray, distinct: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order of a block's distinct pairs by part, and their parts and keys in that order."""
    size = np.uint64(len(h))
    parts, keys = pair_key(pair_hash(h[(distinct // size).astype(np.int64)], h[(distinct % size).astype(np.int64)]), width)
    order = by_code(parts, keys)
    return order, parts[order], keys[order]


def found_levels(h: np.ndarray, distinct: np.ndarray, words: Filter, pairs: Filter, width: int) -> list[np.ndarray]:
    """Levels of a block's words, which lie in order of parts, and of its distinct pairs."""
    order, parts, keys = pair_codes(h, distinct, width)
    out = np.empty(len(distinct), np.uint8)
    out[order] = pairs.levels(parts, keys)
    return [words.levels((h % np.uint64(width)).astype(np.int64), h), out]


def questions(blocks: DataFrame, width: int) -> DataFrame:
    """(block, part, keys): a block's word hashes for parts 0 to width - 1, and its pairs' keys for the parts after."""
    fields = pa.schema([("block", pa.string()), ("part", pa.int32()), ("keys", pa.large_binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                body = inflate(b.column(1)[i].as_py())
                h = body[-1]
                _, parts, keys = pair_codes(h, block_pairs(body)[0], width)
                out = []
                for first, p, k in ((0, (h % np.uint64(width)).astype(np.int64), h), (width, parts, keys)):
                    edges = np.searchsorted(p, np.arange(width + 1))
                    out += [(first + x, deflate(np.diff(k[a:z], prepend=np.uint64(0)))) for x, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]
                yield rows(fields, [[b.column(0)[i].as_py()] * len(out), [p for p, _ in out], [k for _, k in out]])

    ready(blocks.sparkSession)
    return blocks.filter("part is null").select("block", "body").mapInArrow(run, "block string, part int, keys binary")


def segment_levels(bits: np.ndarray | None, keys: bytes) -> bytes:
    """A segment's answer to a question."""
    k = np.cumsum(inflate(keys)[0])
    return deflate(np.zeros(len(k), np.uint8) if bits is None else levels_in(bits, 0, 8 * len(bits), k))


def text_scores(body: list[np.ndarray], distinct: np.ndarray, back: np.ndarray, answers: list[bytes], lev: list[np.ndarray], n: int, v: int) -> list[list]:
    """Columns for the texts of a block: base score from exact counts, score from the filter's levels."""
    doc, known, held, _, ends, tokens, h = body
    counts = np.concatenate([inflate(a)[0] for a in answers]).astype(np.float64)
    total = lambda x: np.add.reduceat(x, ends[:-1])
    base = total(np.log10((counts + 1) / (n + v + 1))[tokens])
    seen_words = total((counts > 0)[tokens].astype(np.int64))
    word = value(lev[0].astype(np.float64), WORD_BASE)
    first, second = (distinct // np.uint64(len(h))).astype(np.int64), (distinct % np.uint64(len(h))).astype(np.int64)
    context = word[first]
    pair = np.minimum(value(lev[1].astype(np.float64), PAIR_BASE), context)
    trust = np.minimum(context / (context + CONTEXT), TRUST)
    model = np.log10(trust * (pair / np.maximum(context, 1)) + (1 - trust) * (word[second] + 1) / (n + v + 1))
    return [[d if k else None for d, k in zip(doc.tolist(), known.tolist(), strict=True)], held.tolist(), np.diff(ends).tolist(), seen_words.tolist(), [n] * len(doc), base.tolist(), total(model[back]).tolist()]


def lm_scores(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_broadcast_bytes: int = 128 << 20, least_pair: int = 1) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for each row of docs.

    Rows whose crc32 of the id as text leaves HELD modulo FOLDS are held out; a null id is neither held out nor
    learned from.  Pairs seen fewer than least_pair times are left to the words' part of the model.  Null text is empty and has one token, the end.  Equal rows count and are scored each.  An empty
    table gives an empty table.  Other columns of docs are not read.
    """
    width = shuffle_width(docs)
    blocks = word_blocks(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")), width)
    words, pairs = word_parts(blocks), pair_segments(blocks, width, least_pair)
    total = words.agg(F.sum("tokens").alias("n"), F.sum("types").alias("v")).first()
    n, v = total["n"] or 0, total["v"] or 0
    out = with_answers(blocks, words.filter("kind = 'answer'").select("block", "part", "answer"))
    segments = words.filter("kind = 'segment'").select(F.lit("w").alias("kind"), "part", "answer").unionByName(pairs.select(F.lit("p").alias("kind"), "part", "answer"))
    fields = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    ready(docs.sparkSession)
    if (segments.agg(F.sum(F.octet_length("answer"))).first()[0] or 0) <= max_broadcast_bytes:
        table, shared = load_segments(segments)

        def broadcast(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            words_, pairs_ = (Filter(table, shared.value, k, width) for k in "wp")
            for b in batches:
                for i in range(b.num_rows):
                    body = inflate(b.column("body")[i].as_py())
                    distinct, back = block_pairs(body)
                    yield rows(fields, text_scores(body, distinct, back, b.column("answers")[i].as_py(), found_levels(body[-1], distinct, words_, pairs_, width), n, v))

        return out.mapInArrow(broadcast, schema)

    held = segments.select(F.when(F.col("kind") == "w", F.col("part")).otherwise(F.col("part") + width).alias("part"), F.col("answer").alias("blob"))
    told = probed(held, questions(blocks, width), lambda blob: np.frombuffer(blob, np.uint8), segment_levels)
    own = told.groupBy("block").agg(F.transform(F.array_sort(F.collect_list(F.struct("part", "answer"))), lambda x: x["answer"]).alias("levels"))

    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                body = inflate(b.column("body")[i].as_py())
                distinct, back = block_pairs(body)
                got = np.concatenate([inflate(x)[0] for x in b.column("levels")[i].as_py()])
                words_, pairs_ = got[: len(body[-1])], np.empty(len(distinct), np.uint8)
                pairs_[pair_codes(body[-1], distinct, width)[0]] = got[len(body[-1]) :]
                yield rows(fields, text_scores(body, distinct, back, b.column("answers")[i].as_py(), [words_, pairs_], n, v))

    return out.join(own, "block", "left").mapInArrow(gathered, schema)


def load_segments(segments: DataFrame):
    """(kind, part, bytes) of each segment, and all of them broadcast as one string in that order."""
    table, data = [], []
    for r in segments.orderBy("kind", "part").toLocalIterator():
        data.append(bytes(r["answer"]))
        table.append((r["kind"], r["part"], len(data[-1])))
    return table, segments.sparkSession.sparkContext.broadcast(b"".join(data))


def op4_lm_scoring(spark, sf_dir: str) -> DataFrame:
    return lm_scores(spark.read.parquet(f"{sf_dir}/documents.parquet"))
