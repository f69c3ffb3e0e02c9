"""Token counts, packing, and merge-dropout against the libraries."""

import zlib

import numpy as np
from graphsieve import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from graphsieve.llm import bpe, packing, sentencepiece_dropout as sd, token_counts
from samples import clashing, rows, table


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def ids_of(library, text):
    return library.encode(text or "", add_special_tokens=False).ids


def test_fast_ids_equal_the_library_on_every_kind_of_character(library):
    b = bpe.ByteBpe()
    for c in [*range(0x3000), *range(0x3000, 0x110000, 97)]:
        if not 0xD800 <= c < 0xE000:
            t = f"a{chr(c)}b 1{chr(c)}2 .{chr(c)}. {chr(c)}  {chr(c)}{chr(c)} x"
            assert b.ids(t).tolist() == ids_of(library, t), hex(c)
            assert sum(map(b.pieces, b.pretokens(t)[0])) == len(ids_of(library, t)), hex(c)


def test_long_and_special_texts_go_by_the_library(library):
    b = bpe.ByteBpe()
    for t in ["x" * 5000, " " * 5000, "\n" * 5000, "<|endoftext|>a<|endoftext|><|endoftext|>", "a <|endoftext|> b"]:
        assert b.ids(t).tolist() == ids_of(library, t)
        words, specials = b.pretokens(t)
        assert sum(map(b.pieces, words)) + specials == len(ids_of(library, t))


@pytest.mark.parametrize("clash", [False, True])
def test_counts(spark, library, clash):
    data = rows()
    df = clashing(table(spark, data)) if clash else table(spark, data)
    got = sorted((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.token_counts(df).collect())
    want = sorted((i, len((t or "").encode()), n := len(ids_of(library, t)), n > 512) for i, t, *_ in data)
    assert got == want


def test_counts_of_null_ids_and_nothing(spark):
    assert token_counts.token_counts(table(spark, [])).count() == 0
    got = token_counts.token_counts(table(spark, [[None, "a b", None, None, None], [None, None, None, None, None]])).collect()
    assert sorted((r.doc_id is None, r.n_tokens) for r in got) == [(True, 0), (True, 2)]


def check_packing(got, data, library, limit):
    by_doc = {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
    texts = {}
    for i, t, *_ in data:
        texts.setdefault(i, []).append(t)
    assert set(by_doc) == set(texts)
    for i, pieces in by_doc.items():
        want = []
        for t in texts[i]:
            ids = np.array([*ids_of(library, t), 2], "<u4")
            first = len(ids) % limit or limit
            cuts = [(0, first), *((s, s + limit) for s in range(first, len(ids), limit))]
            want += [(k, a, z - a, zlib.crc32(ids[a:z].tobytes())) for k, (a, z) in enumerate(cuts)]
        assert sorted((r.piece, r.start, r.length, r.ids_crc32) for r in pieces) == sorted(want)
    seqs = {}
    for r in got:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in seqs.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= limit
    return seqs


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_packing(spark, library, rule):
    data = rows()
    got = packing.pack_documents(clashing(table(spark, data)), rule=rule).collect()
    seqs = check_packing(got, data, library, 1024)
    assert len(seqs) <= -(-sum(r.length for r in got) // 1024) + 2
    assert packing.pack_documents(table(spark, [])).count() == 0


def test_packing_under_every_capacity(spark, library):
    data = rows()
    got = packing.pack_documents(table(spark, data), max_tokens=256, max_docs=3, max_attention=40_000).collect() if all(len(ids_of(library, t)) < 150 for _, t, *_ in data) else None
    if got is None:  # full pieces need the whole attention of a sequence
        got = packing.pack_documents(table(spark, data), max_tokens=256, max_docs=3, max_attention=256 * 256).collect()
    seqs = check_packing(got, data, library, 256)
    for parts in seqs.values():
        assert len(parts) <= 3 and sum(n * n for _, n in parts) <= 256 * 256


def test_plan_by_histogram_is_a_packing():
    plan = packing.VectorBestFit(10, max_docs=3, max_attention=60).plan({7: 2, 5: 3, 3: 5, 1: 9})
    used = {}
    for r in plan:
        assert sum(r.lengths) <= 10 and len(r.lengths) <= 3 and sum(x * x for x in r.lengths) <= 60
        for x in r.lengths:
            used[x] = used.get(x, 0) + r.copies
    assert used == {7: 2, 5: 3, 3: 5, 1: 9}
    with pytest.raises(ValueError):
        packing.VectorBestFit(10, max_attention=50).plan({8: 1})


def test_no_dropout_is_the_library():
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    enc = sd.DropoutEncoder(sd.Pieces(), 0.0, 1)
    for _, t, *_ in rows():
        if t is not None and "▁" not in t and "\x00" not in t:
            assert enc.encode(t).tolist() == sp.encode(t)


def brute_force(enc, word, key):
    """Symbols of a word by looking at every adjacent pair in each round: the best that was not skipped yet is merged or skipped."""
    bounds, gone = list(range(len(word) + 1)), set()
    while True:
        ways = []
        for i, j, k in zip(bounds, bounds[1:], bounds[2:], strict=False):
            s = enc.p.score.get(word[i:k])
            if s is not None and (i, j, k) not in gone:
                ways.append((-s, i, j, k))
        if not ways:
            return [word[i:k] for i, k in zip(bounds, bounds[1:], strict=False)], gone
        _, i, j, k = min(ways)
        if enc.skipped(key, i, j, k):
            gone.add((i, j, k))
        else:
            bounds.remove(j)


@pytest.mark.parametrize("rate", [0.05, 0.3, 0.8])
def test_dropped_merges_are_those_of_a_brute_force_agenda(rate):
    p = sd.Pieces()
    enc = sd.DropoutEncoder(p, rate, 5)
    text = "internationalisation of the internationalisation Größer internationalisation  zwischen 12345 antidisestablishmentarianism_and_more_of_it the the the"
    words, key, want, skips = sd.WORDS((" " + text).replace(" ", sd.MARK)), enc.doc_key(9), [], 0
    for n, w in enumerate(words):
        parts, gone = brute_force(enc, w, enc.word_key(key, n))
        skips += len(gone)
        for x in parts:
            want += [p.id[x]] if x in p.id else [p.byte[c] for c in x.encode()]
    assert enc.encode(text, 9).tolist() == want and skips


def test_dropout_varies_is_keyed_and_loses_nothing():
    p = sd.Pieces()
    texts = [t or "" for _, t, *_ in rows()]
    a, b, again = (sd.DropoutEncoder(p, 0.2, s) for s in (1, 2, 1))
    x, y, z = ([e.encode(t, i).tolist() for i, t in enumerate(texts)] for e in (a, b, again))
    assert x == z and x != y
    assert [sd.decode(p, g) for g in x] == texts and [sd.decode(p, g) for g in y] == texts
    flat, ends = a.encode_batch(texts, list(range(len(texts))))
    assert [flat[i:j].tolist() for i, j in zip(ends[:-1], ends[1:], strict=True)] == x  # a batch is its rows
    none = sd.DropoutEncoder(p, 1.0, 1)
    assert sd.decode(p, none.encode("nothing is merged").tolist()) == "nothing is merged"
    with pytest.raises(ValueError):
        sd.DropoutEncoder(p, 1.5, 1)


def test_every_occurrence_draws_for_itself():
    p = sd.Pieces()
    enc = sd.DropoutEncoder(p, 0.1, 1)
    same = [enc.encode("international", d).tolist() for d in range(300)]
    assert len(set(map(tuple, same))) > 10  # by document
    got = enc.encode(" ".join(["international"] * 2000), 1).tolist()
    ways = set("|".join(p.raw[i].decode() for i in got).split("| "))
    assert len(ways) > 30  # by place
    plain = enc.p.score.keys() & {"▁international"}
    share = sum(len(s) == 1 for s in same) / len(same)
    assert plain and 0.3 < share < 0.9


def test_a_very_long_text_loses_nothing():
    p = sd.Pieces()
    enc = sd.DropoutEncoder(p, 0.1, 1)
    for t in ["x" * 200_000, "word " * 400_000, "日本" * 50_000, " " * 100_000, "\n" * 100_000]:
        assert sd.decode(p, enc.encode(t, 1).tolist()) == t


def test_encode_decode_tables(spark):
    data = rows()
    both = sd.decode_pieces(sd.encode_pieces(clashing(table(spark, data)))).collect()
    assert len(both) == len(data) and all(r.decoded == (r.text or "") for r in both)
    assert sd.encode_pieces(table(spark, [])).count() == 0
