"""Line dedup, quality rules, language identification, scoring, media: brute force, round trips, held-out accuracy."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphsieve.llm import language_id as li
from graphsieve.llm import line_dedup as ld
from graphsieve.llm import lm_score as lm
from graphsieve.llm import media, quality
from samples import clashing, rows, table

SPACE = " \t\n\x0b\x0c\r"
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute_dedup(data):
    key = lambda x: x.strip(SPACE).translate(LOWER)
    docs, largest = Counter(), {}
    for i, t, *_ in data:
        for k in {key(x) for x in (t or "").split("\n")}:
            docs[k] += 1
            largest[k] = max(largest.get(k, -(2**63)), -(2**63) if i is None else i)
    out = []
    for i, t, *_ in data:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(key(x)) >= 20 and docs[key(x)] >= 3 and largest[key(x)] != (-(2**63) if i is None else i))]
        out.append((i, len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out, key=str)


@pytest.mark.parametrize("bound", [128 << 20, 200])
def test_line_dedup(spark, bound):
    data = [*rows(), [None, "this line is found in many of the documents here", None, None, None]]
    got = ld.dedup_lines(table(spark, data), keys_per_shard=2, max_broadcast_bytes=bound)
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.text) for r in got.collect()), key=str) == brute_dedup(data)
    assert "source" in got.columns


def test_line_dedup_clashes_and_empty(spark):
    data = rows()
    got = ld.dedup_lines(clashing(table(spark, data))).select("doc_id", "n_lines", "n_dropped", "text").collect()
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.text) for r in got), key=str) == brute_dedup(data)
    assert ld.dedup_lines(table(spark, [])).count() == 0


def test_perfect_hash_is_minimal_and_perfect():
    keys = np.unique(np.random.default_rng(1).integers(0, 2**64, 5000, dtype=np.uint64))
    mph = ld.PerfectHash.build(keys)
    assert sorted(mph.find(keys).tolist()) == list(range(len(keys)))
    s = ld.Shard.build(keys, keys ^ np.uint64(7), np.arange(len(keys)), np.arange(len(keys)) * 3)
    t = ld.Shard.load(s.blob())
    at = t.probe(keys, keys ^ np.uint64(7))
    assert (at >= 0).all() and (t.largest[at] == np.arange(len(keys)) * 3).all()
    assert (t.probe(keys, keys ^ np.uint64(8)) < 0).all()
    assert len(ld.PerfectHash.build(keys[:0]).find(keys[:3])) == 3


def brute_quality(t):
    w = re.findall("[^\x20\x09-\x0d]+", t or "")
    c, cov = Counter(zip(w, w[1:], w[2:])), set()
    for i in range(len(w) - 2):
        if c[(w[i], w[i + 1], w[i + 2])] > 1:
            cov |= {i, i + 1, i + 2}
    seen, dup = set(), 0
    for x in (t or "").split("\n"):
        if re.search("[^\x20\x09-\x0d]", x):
            dup += x in seen
            seen.add(x)
    return len(w), sum(map(len, w)), len(re.findall("[#*$%&|<>]", t or "")), dup, len(cov), len(w) < 50 or 100 * len(cov) > 50 * len(w)


@pytest.mark.parametrize("clash", [False, True])
def test_quality_base(spark, clash):
    data = rows()
    df = clashing(table(spark, data)) if clash else table(spark, data)
    got = quality.quality_verdicts(df).collect()
    want = sorted((i, *brute_quality(t)) for i, t, *_ in data)
    assert sorted((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == want
    assert all(not (r.kept and r.base_failed) and r.kept is not None for r in got)


def test_quality_outliers_go_and_clean_stays(spark):
    import random

    rng = random.Random(5)
    from samples import prose

    data = [[i, prose(rng, "en", rng.randint(80, 300)), "en", "s", None] for i in range(300)]
    data += [[1000 + i, " ".join(w + "%%%" for w in prose(rng, "en", 150).split()), "en", "s", None] for i in range(20)]
    got = {r.doc_id: r.kept for r in quality.quality_verdicts(table(spark, data)).collect()}
    assert not any(got[1000 + i] for i in range(20)) and sum(got[i] for i in range(300)) >= 299
    assert quality.quality_verdicts(table(spark, [])).count() == 0


def test_quality_groups_are_judged_by_their_own_rows(spark):
    import random

    rng = random.Random(7)
    from samples import prose

    marked = lambda: " ".join(w + "%%%" for w in prose(rng, "en", 150).split())
    data = [[i, prose(rng, "en", 150), "en", "plain", None] for i in range(150)] + [[500 + i, marked(), "en", "marked", None] for i in range(150)]
    data += [[1000, marked(), "en", "plain", None], [1001, prose(rng, "en", 150), "en", "marked", None]]
    got = {r.doc_id: r.kept for r in quality.quality_verdicts(table(spark, data)).collect()}
    assert not got[1000] and not got[1001] and sum(got.values()) >= 297


def brute_vector(t):
    """The vector of a text, by the definitions of the statistics."""
    n, chars, _, dup, rep, _ = brute_quality(t)
    words = re.findall("[^\x20\x09-\x0d]+", t or "")
    marks, upper = len(re.findall(r"[!-/:-@\[-`{-~]", t or "")), len(re.findall("[A-Z]", t or ""))
    return [math.log((chars + 500) / (n + 100)), math.log((marks + 15) / (chars + 500) + 0.03), math.log((n - len(set(words)) + rep + dup + 20) / (n + 100)), math.log((upper + 8.5) / (chars + 500) + 0.017)]


def brute_mcd(x, rng, tries=200):
    """Least determinant of the covariance of a half, by concentration from many random subsets."""
    n, d = x.shape
    h, best = (n + d + 1) // 2, (math.inf, None)
    for _ in range(tries):
        idx, last = rng.choice(n, d + 2, replace=False), math.inf
        for _ in range(50):
            m, c = x[idx].mean(0), np.cov(x[idx].T, bias=True) + quality.FLOOR * np.eye(d)
            if (now := np.linalg.det(c)) >= last and len(idx) == h:
                break
            last = now
            idx = np.argsort((((x - m) @ np.linalg.inv(c)) * (x - m)).sum(1), kind="stable")[:h]
        best = min(best, (last, idx.tolist()))
    return best[0], np.array(best[1])


def test_quality_estimates_are_minimum_covariance_determinants(spark):
    """Groups of over a hundred rows, a third of each far off: estimates against a search from many random starts."""
    import random

    from samples import prose

    rng, r = random.Random(11), np.random.default_rng(3)
    data = []
    for g, lang in enumerate(("en", "de")):
        for i in range(240):
            t = prose(rng, lang, rng.randint(80, 400)).capitalize()
            if i % 3 == 0:
                t = " ".join(w + "!?"[: i % 2 + 1] for w in t.split())
            data.append([1000 * g + i, t, lang, "s", None])
    df = table(spark, data)
    stats = quality.base_statistics(df, keep=("lang",)).withColumns(quality.vector())
    vectors = stats.select(F.xxhash64("lang").alias("g"), *quality.STATS).distinct()
    got = {r_.g: r_ for r_ in quality.robust_estimates(vectors, 2).collect()}
    for lang in ("en", "de"):
        x = np.array(sorted({tuple(np.round(np.array(brute_vector(t)) * quality.SCALE)) for _, t, la, *_ in data if la == lang})) / quality.SCALE
        det, idx = brute_mcd(x, r)
        m, c = x[idx].mean(0), np.cov(x[idx].T, bias=True) + quality.FLOOR * np.eye(4)
        near = x[(((x - m) @ np.linalg.inv(c)) * (x - m)).sum(1) <= quality.HALF_SHORT * quality.NEAR]
        e = got[df.sparkSession.range(1).select(F.xxhash64(F.lit(lang))).first()[0]]
        mean, cov = np.array([e[f"u{i}"] for i in range(4)]), np.array([[e[f"v{max(i, j)}{min(i, j)}"] for j in range(4)] for i in range(4)])
        assert abs(e["n"] - len(near)) <= 3
        assert mean == pytest.approx(near.mean(0), abs=0.01)
        assert cov == pytest.approx(np.cov(near.T, bias=True) * quality.NEAR_SHORT, abs=0.15 * np.cov(near.T).diagonal().max())


@pytest.mark.parametrize("change", [lambda w: w * 3, lambda w: w + "@,", lambda w: w.upper(), None])
def test_quality_an_outlier_in_one_statistic_goes(spark, change):
    import random

    from samples import prose

    rng = random.Random(13)
    data = [[i, prose(rng, "en", rng.randint(80, 400)).capitalize() + ".", "en", f"s{i % 2}", None] for i in range(400)]
    odd = prose(rng, "en", 150)
    odd = " ".join(map(change, odd.split())) if change else " ".join(rng.choice(["the", "of", "and", "that", "with", "this"]) for _ in range(150))
    got = {r.doc_id: r.kept for r in quality.quality_verdicts(table(spark, [*data, [9999, odd, "en", "s1", None]])).collect()}
    assert not got[9999] and sum(got[i] for i in range(400)) >= 398


def test_quality_main_path_is_native(spark):
    plan = quality.quality_verdicts(table(spark))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_language_of_held_out_texts(spark):
    import random

    from samples import prose

    rng = random.Random(2)
    data = [[i, prose(rng, lang, rng.randint(15, 80)), lang, None, None] for i in range(400) for lang in [rng.choice(["en", "de"])]]
    df = table(spark, data)
    content = li.fit_dictionaries(df.filter(li.fold("doc_id", 4) != 2))
    assert sorted(content) == ["de", "en"]
    got = {r.doc_id: r for r in li.predict_language(df, content).filter(li.fold("doc_id", 4) == 2).collect()}
    assert len(got) > 50 and sum(r.lang_pred == data[i][2] for i, r in got.items()) >= 0.97 * len(got)
    assert all(0 <= r.score <= 1 for r in got.values())


def test_language_by_brute_force(spark):
    """Dictionaries and choices made again in plain Python, a fresh compressor for each frame."""
    import random

    import xxhash
    import zstandard as z
    from samples import prose

    rng = random.Random(8)
    data = [[i, prose(rng, lang, rng.randint(1, 400)), lang, None, None] for i in range(160) for lang in [rng.choice(["en", "de"])]]
    plain = lambda t: " ".join(re.sub("[^a-z\x80-\U0010ffff]", " ", t.lower()).split()).encode()
    content = {}
    for lang in ("de", "en"):
        pieces = {w[a : a + 600] for i, t, la, *_ in data if la == lang and zlib.crc32(str(i).encode()) % 4 != 2 for w in [plain(t)] for a in range(0, len(w), 600)}
        best = sorted(pieces, key=lambda p: (len(p) < 600, xxhash.xxh3_64_intdigest(p)))[: -(-(32 << 10) // 600)]
        content[lang] = b" ".join(best)[: 32 << 10]
    df = table(spark, data)
    assert li.learned(df) == content

    def size(text, lang, level, frame):
        total = 0
        for a in range(0, len(text), frame):
            params = z.ZstdCompressionParameters.from_level(level, source_size=frame, dict_size=len(content[lang]), write_content_size=False, write_checksum=False, write_dict_id=False, format=z.FORMAT_ZSTD1_MAGICLESS)
            d = z.ZstdCompressionDict(content[lang], dict_type=z.DICT_TYPE_RAWCONTENT)
            out = z.ZstdCompressor(dict_data=d, compression_params=params).compress(text[a : a + frame])
            back = z.ZstdDecompressor(dict_data=d, format=z.FORMAT_ZSTD1_MAGICLESS).decompress(out, max_output_size=frame)
            assert back == text[a : a + frame]
            total += len(out)
        return total

    for r in li.predict_language(df, content).collect():
        t = plain(r.text)
        s = {lang: size(t, lang, 12, 600) for lang in content}
        low, next_ = sorted(s.values())
        if next_ - low < 0.02 * next_:
            s = {lang: s[lang] + size(t, lang, 19, 120) for lang in content}
            low, next_ = sorted(s.values())
        assert r.lang_pred == min(s, key=lambda k: (s[k], k))
        assert r.margin == pytest.approx((next_ - low) / next_ if next_ else 1.0) and r.rejected == (r.margin < 0.002)


def test_language_edges(spark):
    odd = table(spark, rows())
    got = li.predict_language(clashing(odd), li.learned(odd)).collect()
    for r in got:
        letters = any(map(str.isalpha, r.text or ""))
        assert (r.lang_pred == "und") == (not letters) and (letters or r.rejected and r.score == 0)
    assert li.predict_language(table(spark, []), {}).count() == 0
    assert li.fit_dictionaries(table(spark, [])) == {}
    assert {r.lang_pred for r in li.predict_language(odd, {}).collect()} == {"und"}


def test_lm_base_score_is_exact_and_filter_only_overcounts(spark):
    data = rows()
    got = lm.lm_scores(clashing(table(spark, data))).collect()
    tok = lambda t: [*(t or "").encode().translate(lm.LOWER).split(), b"\n"]
    train = [t for i, t, *_ in data if zlib.crc32(str(i).encode()) % 7 != 2]
    c = Counter(w for t in train for w in tok(t))
    n, v = sum(c.values()), len(c)
    want = {}
    for i, t, *_ in data:
        w = tok(t)
        want.setdefault(i, []).append((zlib.crc32(str(i).encode()) % 7 == 2, len(w), sum(c[x] > 0 for x in w), n, round(sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w), 6)))
    have = {}
    for r in got:
        have.setdefault(r.doc_id, []).append((r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)))
        assert r.score < 0
    assert {k: sorted(x) for k, x in have.items()} == {k: sorted(x) for k, x in want.items()}
    many = lm.lm_scores(table(spark, data), max_broadcast_bytes=300).collect()  # by exchange, the same scores
    assert sorted((r.doc_id, round(r.score, 9)) for r in many) == sorted((r.doc_id, round(r.score, 9)) for r in got)
    assert lm.lm_scores(table(spark, [])).count() == 0


def test_lm_scores_are_those_of_the_model_on_quantised_counts(spark):
    """The model written out word by word on exact counts, each taken at the middle of its level; the filter may only add a little."""
    data = rows()
    tok = lambda t: [*(t or "").encode().translate(lm.LOWER).split(), b"\n"]
    train = [tok(t) for i, t, *_ in data if zlib.crc32(str(i).encode()) % 7 != 2]
    words, pairs = Counter(w for t in train for w in t), Counter(p for t in train for p in zip([b"\n", *t], t, strict=False))
    n, v = sum(words.values()), len(words)
    middle = lambda c, base: float(lm.value(lm.level(np.array([c]), base), base)[0]) if c else 0.0
    want = {}
    for i, t, *_ in data:
        total, before = 0.0, b"\n"
        for w in tok(t):
            seen = middle(words[before], lm.WORD_BASE)
            joint = min(middle(pairs[before, w], lm.PAIR_BASE), seen)
            trust = min(seen / (seen + lm.CONTEXT), lm.TRUST)
            total += math.log10(trust * joint / max(seen, 1) + (1 - trust) * (middle(words[w], lm.WORD_BASE) + 1) / (n + v + 1))
            before = w
        want.setdefault(i, []).append(total)
    close = 0
    for r in lm.lm_scores(table(spark, data)).collect():
        close += min(abs(r.score - x) for x in want[r.doc_id]) <= 0.01 * abs(r.score)
    assert close >= 0.95 * len(data)


def test_pairs_seen_once_are_in_the_filter(spark):
    import xxhash

    texts = {i: f"alpha{i} beta{i} gamma{i}" for i in range(40) if zlib.crc32(str(i).encode()) % 7 != 2}
    blocks = lm.word_blocks(table(spark, [[i, t, None, None, None] for i, t in texts.items()]).select("doc_id", "text"), 4)
    segments = [(r.part, bytes(r.answer)) for r in lm.pair_segments(blocks, 4).collect()]
    f = lm.Filter([("p", p, len(a)) for p, a in segments], b"".join(a for _, a in segments), "p", 4)
    words = [t.encode().split() for t in texts.values()]
    first, second = (np.array([xxhash.xxh3_64_intdigest(w[k]) for w in words], np.uint64) for k in (0, 1))
    assert (f.levels(*lm.pair_key(lm.pair_hash(first, second), 4)) >= 1).all()


def test_filter_levels():
    rng = np.random.default_rng(3)
    keys = np.unique(rng.integers(0, 2**63, 4000).astype(np.uint64))
    counts = rng.integers(1, 2000, len(keys))
    q = lm.level(counts, 1.5)
    data = lm.fill(keys, q).tobytes()
    f = lm.Filter([("w", 0, len(data))], data, "w", 1)
    found = f.levels(np.zeros(len(keys), np.int64), keys)
    assert (found >= q).all() and (found == q).mean() > 0.95  # no level is lost; few are gained
    other = rng.integers(0, 2**63, 4000).astype(np.uint64)
    assert (f.levels(np.zeros(len(other), np.int64), other) > 0).mean() < 0.05
    value = lm.value(q.astype(float), 1.5)
    assert (np.abs(value - counts) <= 0.34 * counts + 1).all()


def test_media_round_trip(spark):
    data = rows()
    got = media.read_features(media.store_texts(clashing(table(spark, data)))).collect()
    want = Counter()
    for i, t, *_ in data:
        raw = (t or "").encode()
        p = media.padded(raw)
        assert len(p) % 576 == 0 and p
        want[(i, len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))] += 1
    assert Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in got) == want
    assert media.read_features(media.store_texts(table(spark, []))).count() == 0


def gif():
    return b"GIF89a" + bytes([1, 0, 1, 0, 0x80, 0, 0]) + bytes(6) + b"\x2c" + bytes([0, 0, 0, 0, 1, 0, 1, 0, 0]) + b"\x02" + b"\x02\x44\x01\x00" + b"\x3b"


def test_sniffing_corrects_types_and_carves(spark):
    import gzip

    p = bytes(range(256)) * 9
    png, wav, bmp, gz = media.as_png(p), media.as_wav(p), media.as_bmp(p), gzip.compress(b"hello" * 50)
    junk = b"BM RIFF \xff\xd8\xff GIF89a \x1f\x8b\x08 not media"
    blobs = {1: png, 2: wav, 3: bmp, 4: gif(), 5: gz, 6: junk, 7: junk + png + junk + wav, 8: media.as_wav((png + p)[:2304]), 9: None, 10: b"", 11: png[:-1], 12: png[:40] + b"\x00" + png[41:]}
    df = spark.createDataFrame([(i, bytearray(b) if b is not None else None, "image/png") for i, b in blobs.items()], "doc_id long, media binary, declared string")
    got = {r.doc_id: r for r in media.sniff_media(df).collect()}
    kinds = {1: "image/png", 2: "audio/wav", 3: "image/bmp", 4: "image/gif", 5: "application/gzip", 8: "audio/wav"}
    assert {i: r.media_type for i, r in got.items()} == {i: kinds.get(i) for i in blobs}
    assert got[2].corrected and not got[1].corrected and not got[9].corrected
    cut = [(r.doc_id, r.kind, r.start, bytes(r.bytes)) for r in media.carve_media(df).collect()]
    assert (7, "image/png", len(junk), png) in cut and (7, "audio/wav", 2 * len(junk) + len(png), wav) in cut
    assert (8, "image/png", 44, png) in cut if len(png) <= 2304 else True
    for kind, blob in (("image/png", png), ("audio/wav", wav), ("image/bmp", bmp)):
        assert media.samples(kind, blob) == p


def test_very_long_texts(spark):
    """Texts of megabytes: one of words, one line without a space, one of very many short lines."""
    import random

    from samples import prose

    from graphsieve.llm import jaccard_join, packing, token_counts
    from graphsieve.llm.bpe import byte_bpe

    rng = random.Random(9)
    long = [prose(rng, "en", 300_000), "x" * 1_500_000, "a line that comes again and again\n" * 40_000]
    data = [[i, t, "en", "s", None] for i, t in enumerate([*long, long[0] + " more", "short"])]
    df = table(spark, data)
    assert sorted((r.doc_id, r.n_tokens) for r in token_counts.token_counts(df).collect()) == [(i, len(byte_bpe(None, None).ids(t))) for i, t, *_ in data]
    pieces = packing.pack_documents(df).collect()
    assert max(r.length for r in pieces) <= 1024 and {r.doc_id for r in pieces} == set(range(5))
    assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.text) for r in ld.dedup_lines(df).collect()), key=str) == brute_dedup(data)
    assert {r.doc_id: r.component_id for r in jaccard_join.jaccard_components(df).collect()} == {0: 0, 1: 1, 2: 2, 3: 0, 4: 4}
    stats = {r.doc_id: tuple(r)[1:7] for r in quality.quality_verdicts(df).collect()}
    assert all(stats[i] == brute_quality(t) for i, t, *_ in data)
    assert lm.lm_scores(df).filter("score < 0").count() == 5
    assert {r.lang_pred for r in li.predict_language(df, li.learned(df)).collect()} == {"en"}
