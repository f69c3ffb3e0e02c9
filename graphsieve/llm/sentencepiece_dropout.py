"""SentencePiece BPE with seeded merge-dropout, and its decoding.

The model's pieces and scores are read once; merging is done here.  Adjacent symbols whose concatenation is a piece
are candidates on an agenda, best score first and leftmost among equals.  A candidate taken from the agenda is
skipped when a hash keyed by seed, document, the word's place in the document and the candidate's place in the word
falls below the dropout rate, and is not offered again.  So every occurrence of a word draws for itself.  No piece
holds a word mark after another character, so words are merged apart.  The words of a batch are merged side by side,
by length: a column for each occurrence, a row for each character, where the agenda's entry of the symbol that begins
there lies; one round takes the best entry of every occurrence.  Nothing is kept from batch to batch, so a worker's
memory depends on the batch alone.  Every byte of a text stays in its pieces, so all segmentations of a text decode
to it.
"""

from __future__ import annotations

import heapq
import re
from array import array
from functools import lru_cache

import numpy as np
from graphsieve import _tokenizer_assets
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from graphsieve.llm.common import MANY_ARRAYS, ids, ready, texts

MARK = "▁"  # what stands for a space in pieces
#: No piece holds a line break; it goes as a byte and parts words too.
BREAKS = "\n"
WORDS = re.compile(f"{MARK}*[^{MARK}{BREAKS}]+|{MARK}+|[{BREAKS}]+").findall
MASK = 2**64 - 1
#: Words of up to this many characters are merged side by side, longer ones alone with a heap.
SHORT = 31
NONE = 2**31 - 1
BATCH_BYTES = 4 << 20
#: Occurrences that are merged at once; their arrays stay in a core's cache.
AT_ONCE = 16_384
#: A place in a word takes five bits of an agenda entry, behind the piece's rank.
PLACE = 5


class Pairs:
    """What two adjacent pieces make, by a hash table with open addressing: rank and id of the piece."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, made: np.ndarray):
        self.bits = max(10, int(np.ceil(np.log2(max(1, len(left))))) + 3)
        size = 1 << self.bits
        self.key, self.rank, self.made = np.full(size, 2**32 - 1, np.uint32), np.full(size, NONE >> PLACE, np.int32), np.full(size, -1, np.int32)
        for k, r, m in zip((left.astype(np.uint32) << np.uint32(16) | right.astype(np.uint32)).tolist(), rank.tolist(), made.tolist(), strict=True):
            at = (k * 0x9E3779B1 & 0xFFFFFFFF) >> (32 - self.bits)
            while self.key[at] != 2**32 - 1:
                at = (at + 1) & (size - 1)
            self.key[at], self.rank[at], self.made[at] = k, r, m

    def find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Where the pair's entry is; an empty entry where there is none."""
        key = left.astype(np.uint32) << np.uint32(16) | right.astype(np.uint32)
        at = ((key * np.uint32(0x9E3779B1)) >> np.uint32(32 - self.bits)).astype(np.int64)
        there = self.key[at]
        far = np.flatnonzero((there != key) & (there != np.uint32(2**32 - 1)))
        while len(far):
            at[far] = (at[far] + 1) & ((1 << self.bits) - 1)
            there = self.key[at[far]]
            far = far[(there != key[far]) & (there != np.uint32(2**32 - 1))]
        return at


class Pieces:
    """A BPE model's vocabulary: normal pieces with ids and scores, and the ids of single bytes."""

    def __init__(self, path: str | None = None):
        import sentencepiece

        m = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
        n = m.vocab_size()
        self.score, self.id, self.byte = {}, {}, [0] * 256
        self.raw: list[bytes] = [b""] * n
        for i in range(n):
            p = m.id_to_piece(i)
            if m.is_byte(i):
                self.byte[int(p[3:5], 16)] = i
                self.raw[i] = bytes([int(p[3:5], 16)])
            elif not (m.is_control(i) or m.is_unknown(i) or m.is_unused(i)):
                self.score[p], self.id[p] = m.get_score(i), i
                self.raw[i] = p.replace(MARK, " ").encode()
        if n > 1 << 16:
            raise ValueError(f"ids of {n} pieces do not fit 16 bits")
        #: The piece of each character, -1 for characters without one.
        self.char = np.full(0x110000, -1, np.int32)
        for p, i in self.id.items():
            if len(p) == 1:
                self.char[ord(p)] = i
        # what joins to what: for each piece every cut of it into two pieces
        rank = {p: r for r, p in enumerate(sorted(self.id, key=lambda p: (-self.score[p], self.id[p])))}
        cuts = [(self.id[p[:c]], self.id[p[c:]], rank[p], i) for p, i in self.id.items() for c in range(1, len(p)) if p[:c] in self.id and p[c:] in self.id]
        self.pairs = Pairs(*(np.array(c, np.int64) for c in zip(*cuts, strict=True)))
        inside = [p for p in self.id if MARK in p.lstrip(MARK) or set(p) & set(BREAKS)]
        if inside:
            raise ValueError(f"words cannot be merged apart: {inside[:3]}")


def stirred(z: np.ndarray) -> np.ndarray:
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def stirred_one(z: int) -> int:
    z = (z ^ (z >> 30)) * 0xBF58476D1CE4E5B9 & MASK
    z = (z ^ (z >> 27)) * 0x94D049BB133111EB & MASK
    return z ^ (z >> 31)


STEP_WORD, STEP_PLACE = 0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F


class DropoutEncoder:
    def __init__(self, pieces: Pieces, dropout: float, seed: int):
        if not 0 <= dropout <= 1:
            raise ValueError(f"dropout must be from 0 to 1, not {dropout}")
        self.p, self.cut, self.seed = pieces, int(dropout * 2**32), seed
        self.mark = [pieces.byte[b] for b in MARK.encode()]

    def doc_key(self, doc) -> int:
        return xxhash.xxh3_64_intdigest(str(doc), seed=self.seed & MASK)

    def skipped(self, word_key: int, i: int, j: int, k: int) -> bool:
        """Whether the candidate that would join the symbols [i, j) and [j, k) is left out; word_key: of the occurrence."""
        return stirred_one((word_key + (i | j << 21 | k << 42) * STEP_PLACE) & MASK) >> 32 < self.cut

    def word_key(self, doc_key: int, place: int) -> int:
        return (doc_key + place * STEP_WORD) & MASK

    def alone(self, word: str, key: int) -> list[int]:
        """Ids of one word, with a heap for its agenda."""
        score, cut, n = self.p.score, self.cut, len(word)
        end = list(range(1, n + 1))  # where the symbol that begins at i ends; 0 once it is merged away
        before = list(range(-1, n - 1))
        agenda = [(-s, i, i + 1, i + 2) for i in range(n - 1) if (s := score.get(word[i : i + 2])) is not None]
        heapq.heapify(agenda)
        while agenda:
            _, i, j, k = heapq.heappop(agenda)
            if end[i] != j or end[j] != k:
                continue  # one of its symbols has changed
            if cut and self.skipped(key, i, j, k):
                continue
            end[i], end[j] = k, 0
            if k < n:
                before[k] = i
                if (s := score.get(word[i : end[k]])) is not None:
                    heapq.heappush(agenda, (-s, i, k, end[k]))
            if (b := before[i]) >= 0 and (s := score.get(word[b:k])) is not None:
                heapq.heappush(agenda, (-s, b, i, k))
        out, of, byte = array("H"), self.p.id, self.p.byte
        for i in range(n):
            if end[i]:
                got = of.get(word[i : end[i]])
                if got is None:
                    out.extend([byte[x] for x in word[i : end[i]].encode()])
                else:
                    out.append(got)
        return out

    def agendas(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First symbols and agenda entries of words of one length (a column each, a row for each character)."""
        sym = self.p.char[codes]
        entry = np.full(sym.shape, NONE, np.int32)
        for i in range(len(sym) - 1):
            entry[i] = self.entries(self.p.pairs.find(sym[i], sym[i + 1]), i)
        return sym, entry

    def entries(self, at: np.ndarray, place) -> np.ndarray:
        """Agenda entries from the table's, with the place behind the rank; NONE for none."""
        rank = self.p.pairs.rank[at]
        return np.where(rank == NONE >> PLACE, NONE, rank << PLACE | place)

    def together(self, sym: np.ndarray, entry: np.ndarray, key: np.ndarray) -> np.ndarray:
        """Symbols left, by the character they begin at; -1 where none begins.  sym and entry (length, occurrences) are used up."""
        n, count = sym.shape
        pairs, place = self.p.pairs, np.int32((1 << PLACE) - 1)
        end = np.repeat(np.arange(1, n + 1, dtype=np.int32)[:, None], count, axis=1)  # where the symbol that begins here ends
        back = np.repeat(np.arange(-1, n, dtype=np.int32)[:, None], count, axis=1)  # where the symbol that ends here begins
        live = np.arange(count)
        while True:
            best = entry[:, live].min(axis=0) if len(live) < count else entry.min(axis=0)
            going = best < NONE
            if not going.all():
                live, best = live[going], best[going]
            if not len(live):
                return sym
            g = best & place
            j = end[g, live]
            k = end[j, live]
            if self.cut:
                z = key[live] + (g.astype(np.uint64) | j.astype(np.uint64) << np.uint64(21) | k.astype(np.uint64) << np.uint64(42)) * np.uint64(STEP_PLACE)
                drop = (stirred(z) >> np.uint64(32)) < np.uint64(self.cut)
                entry[g[drop], live[drop]] = NONE
                keep = ~drop
                at, g, j, k = live[keep], g[keep], j[keep], k[keep]
            else:
                at = live
            made = pairs.made[pairs.find(sym[g, at], sym[j, at])]
            sym[g, at], sym[j, at] = made, -1
            end[g, at], back[k, at] = k, g
            entry[j, at] = entry[g, at] = NONE
            some = k < n
            x, a, b = at[some], g[some], k[some]
            entry[a, x] = self.entries(pairs.find(made[some], sym[b, x]), a)
            some = g > 0
            x, a = at[some], g[some]
            b = back[a, x]
            entry[b, x] = self.entries(pairs.find(sym[b, x], made[some]), b)

    def encode_batch(self, texts_: list[str], docs: list) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts, end to end, and where each text's end.  A text is taken as it is, with a space put before it.  The word mark itself, if a text holds it, goes as bytes."""
        index: dict[str, int] = {}
        number = lambda w: index.setdefault(w, len(index))
        occ, n_words, marks = [], [], []  # marks: words that literal marks stand behind
        for t in texts_:
            parts = [WORDS(part.replace(" ", MARK)) for part in (" " + t).split(MARK)] if t else []
            for p in parts[:-1]:  # a mark of its own stands for the literal one
                p.append("")
            mine = [w for p in parts for w in p] if len(parts) > 1 else parts[0] if parts else []
            occ.append(np.fromiter(map(number, mine), np.int64, len(mine)))
            n_words.append(len(mine))
        which = np.concatenate([np.zeros(0, np.int64), *occ])
        starts = np.concatenate([[0], np.cumsum(n_words)])
        keys = np.array([self.doc_key(d) for d in docs], np.uint64)
        place = np.arange(len(which)) - np.repeat(starts[:-1], n_words)
        key = np.repeat(keys, n_words) + place.astype(np.uint64) * np.uint64(STEP_WORD)

        words = list(index)
        length = np.fromiter(map(len, words), np.int64, len(words))
        codes = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        begins = np.concatenate([[0], np.cumsum(length)])
        known = np.concatenate([[0], np.cumsum(self.p.char[codes] < 0)])
        fit = (length > 0) & (length <= SHORT) & (known[begins[1:]] == known[begins[:-1]])
        # results of occurrences: how many ids, and chunks of (occurrence, ids) to be laid at their places
        size = np.zeros(len(which), np.int64)
        chunks: list[tuple[np.ndarray, np.ndarray]] = []
        for m in np.unique(length[fit]).tolist():
            of_length = np.flatnonzero(fit & (length == m))
            sym, entry = self.agendas(codes[begins[of_length][None, :] + np.arange(m)[:, None]])
            column = np.full(len(words), -1, np.int64)
            column[of_length] = np.arange(len(of_length))
            mine = np.flatnonzero(column[which] >= 0)
            for a in range(0, len(mine), AT_ONCE):
                some = mine[a : a + AT_ONCE]
                col = column[which[some]]
                left = self.together(sym[:, col], entry[:, col], key[some]).T
                there = left >= 0
                size[some] = there.sum(axis=1)
                chunks.append((some, left[there].astype(np.uint16)))
        odd = np.flatnonzero(~fit[which]) if len(which) else which
        if len(odd):
            got = [self.alone(words[w], int(x)) if words[w] else self.mark for w, x in zip(which[odd].tolist(), key[odd].tolist(), strict=True)]
            size[odd] = [len(g) for g in got]
            chunks.append((odd, np.concatenate([np.array(g, np.uint16) for g in got])))
        offset = np.concatenate([[0], np.cumsum(size)])
        out = np.empty(offset[-1], np.uint16)
        for some, flat in chunks:
            n = size[some]
            out[np.repeat(offset[some] - (np.cumsum(n) - n), n) + np.arange(len(flat))] = flat
        return out, offset[starts]

    def encode(self, text: str, doc: int | None = None) -> np.ndarray:
        return self.encode_batch([text], [doc])[0]


@lru_cache(maxsize=4)
def pieces_of(path: str | None) -> Pieces:
    return Pieces(path)


def cut_batch(b: pa.RecordBatch):
    """Slices of about BATCH_BYTES."""
    each = max(1, int(b.num_rows * BATCH_BYTES / max(1, b.nbytes)))
    for a in range(0, b.num_rows, each):
        yield b.slice(a, each)


def decode(pieces: Pieces, got: list[int]) -> str:
    raw = b"".join(map(pieces.raw.__getitem__, got))
    return raw[1:].decode("utf-8", "replace") if raw[:1] == b" " else raw.decode("utf-8", "replace")


def encode_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", dropout: float = 0.1, seed: int = 1, model_path: str | None = None) -> DataFrame:
    """(id, text, pieces): ids of each text under merge-dropout; dropout 0 gives the library's own segmentation.

    Draws are keyed by seed, id and the word's place, so the same row gives the same pieces in any run, and two rows
    of equal id and text give equal pieces.  Null text is empty and has no pieces; null ids draw as one document.  An
    empty table gives an empty table.  Other columns of docs are not read.
    """
    src = docs.select(id_col, text_col)

    def run(batches):
        enc = DropoutEncoder(pieces_of(model_path), dropout, seed)
        for b in (x for whole in batches for x in cut_batch(whole)):
            flat, ends = enc.encode_batch([t.decode() for t in texts(b, text_col)], ids(b, id_col))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat.astype(np.int32)))], names=[id_col, text_col, "pieces"])

    ready(docs.sparkSession, MANY_ARRAYS)
    return src.mapInArrow(run, StructType([*src.schema.fields, StructField("pieces", ArrayType(IntegerType()))]))


def decode_pieces(encoded: DataFrame, pieces_col: str = "pieces", model_path: str | None = None) -> DataFrame:
    """encoded with `decoded`, the text of the pieces; null pieces decode to an empty text."""

    def run(batches):
        p = pieces_of(model_path)
        for b in (x for whole in batches for x in cut_batch(whole)):
            col = b.column(b.schema.get_field_index(pieces_col)).fill_null([])
            flat, ends = col.flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(col.value_lengths().to_numpy(zero_copy_only=False))])
            out = [decode(p, flat[a:z].tolist()) for a, z in zip(ends[:-1], ends[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(out, pa.string())], names=[*b.schema.names, "decoded"])

    ready(encoded.sparkSession, MANY_ARRAYS)
    kept = encoded.drop("decoded")
    return kept.mapInArrow(run, StructType([*kept.schema.fields, StructField("decoded", StringType())]))


def op1_sentencepiece_dropout(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    both = decode_pieces(encode_pieces(docs))
    return both.select(
        "doc_id",
        F.size("pieces").cast("long").alias("n_pieces"),
        F.xxhash64("pieces").alias("pieces_hash"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
        (F.col("decoded") == F.coalesce("text", F.lit(""))).alias("lossless"),
    )
