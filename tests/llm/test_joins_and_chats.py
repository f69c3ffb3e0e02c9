"""Jaccard components and transcript parsing against brute force; the pipeline stage by stage."""

import random
import re
from itertools import product

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphsieve.llm import chat_format as cf
from graphsieve.llm import jaccard_join as jj
from samples import clashing, rows, table

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def sets_of(data, k):
    out = []
    for i, t, *_ in data:
        w = re.findall("[^\x20\x09-\x0d]+", (t or "").translate(LOWER))
        out.append((i, {tuple(w[a : a + k]) for a in range(len(w) - k + 1)} if len(w) >= k else {tuple(w)} if w else set()))
    return out


def brute_components(data, k=4, percent=85):
    s = sets_of(data, k)
    up = list(range(len(s)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(s)):
        for b in range(a):
            o = len(s[a][1] & s[b][1])
            if o and 100 * o >= percent * (len(s[a][1]) + len(s[b][1]) - o) or s[a][0] == s[b][0] and a != b and s[a][1] == s[b][1] and s[a][1]:
                up[find(a)] = find(b)
    least = {}
    for n, (i, _) in enumerate(s):
        r = find(n)
        least[r] = min(x for x in (least.get(r), i) if x is not None) if i is not None or r in least else None
    return sorted((i, len(x), least[find(n)]) for n, (i, x) in enumerate(s))


def drifting(seed=4):
    """Chains of copies that drift apart, groups around one text, and passages that unlike texts share."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 6)))
    passage = [word() for _ in range(60)]
    out = []
    for c in range(8):
        w = [word() for _ in range(120)]
        for _ in range(14):
            out.append([len(out), " ".join(w), None, None, None])
            for _ in range(rng.randint(1, 5)):
                w[rng.randrange(len(w))] = word()
    for _ in range(40):
        out.append([len(out), " ".join([word() for _ in range(40)] + passage + [word() for _ in range(rng.randint(5, 60))]), None, None, None])
    return out


@pytest.mark.parametrize("tile", [2048, 5])
@pytest.mark.parametrize("k,percent", [(4, 85), (5, 80), (3, 50)])
def test_components(spark, tile, k, percent):
    data = drifting()
    got = jj.jaccard_components(table(spark, data), words=k, percent=percent, tile=tile).collect()
    want = brute_components(data, k, percent)
    assert sorted(tuple(r) for r in got) == want
    assert len({c for *_, c in want}) < len(want)


def test_components_of_odd_tables(spark):
    data = rows()
    got = jj.jaccard_components(clashing(table(spark, data)), max_broadcast_ids=0).collect()
    assert sorted(tuple(r) for r in got) == brute_components(data)
    assert jj.jaccard_components(table(spark, [])).count() == 0
    none = jj.jaccard_components(table(spark, [[None, "a b c d e f", None, None, None], [7, "a b c d e f", None, None, None], [None, "x y z v", None, None, None]])).collect()
    assert sorted(map(str, (r.component_id for r in none))) == ["7", "7", "None"]


def near_texts():
    """A text that is linked with two that are not linked with each other, and one like the first."""
    w = [f"w{i}" for i in range(120)]
    a = " ".join(w)
    return a, " ".join([*w[:-6], *(f"x{i}" for i in range(6))]), " ".join([*(f"y{i}" for i in range(6)), *w[6:]]), " ".join([*w[:-1], "z"])


def test_a_set_whose_rows_have_no_id_still_links(spark):
    a, x, y, _ = near_texts()
    got = jj.jaccard_join(table(spark, [[3, x, None, None, None], [None, a, None, None, None], [5, y, None, None, None]])).collect()
    assert sorted((str(r.doc_id), r.component_id, r.n_links) for r in got) == [("3", 3, 1), ("5", 3, 1), ("None", 3, 2)]


def test_a_repeated_id_has_all_its_texts(spark):
    a, x, _, like = near_texts()
    other = " ".join(f"v{i}" for i in range(100))
    rows_ = [[1, other, None, None, None], [1, a, None, None, None], [2, like, None, None, None]]
    for data in (rows_, [rows_[1], rows_[0], rows_[2]]):
        got = sorted((r.doc_id, r.n_shingles, r.component_id) for r in jj.jaccard_components(table(spark, data)).collect())
        assert got == [(1, 97, 1), (1, 117, 1), (2, 117, 1)]


def test_lists_skip_only_what_cannot_be_linked():
    limit, rng = jj.Threshold(85), np.random.default_rng(1)
    n = np.sort(rng.integers(5, 60, 700))
    pos = (rng.random(700) * 0.2 * n).astype(np.int64)
    room = lambda i, j: 100 * n[i] >= 85 * n[j] and min(n[i] - pos[i], n[j] - pos[j]) >= limit.overlap(int(n[i]), int(n[j]))
    whole, part = jj.Forest(700), jj.Forest(700)
    for i in range(700):
        for j in range(i + 1, 700):
            if room(i, j):
                whole.join(i, j)
    for i, j in jj.list_edges(n, pos, limit):
        assert room(i, j)
        part.join(i, j)
    assert [whole.find(i) for i in range(700)] == [part.find(i) for i in range(700)]


def test_sketches_rule_out_no_link():
    rng = np.random.default_rng(3)
    limit, ruled_out = jj.Threshold(85), 0
    for size in (1, 2, 7, 40, 127, 128, 300, 1100, 9000):
        base = rng.integers(0, 1 << 63, size, np.uint64)
        sets = [np.unique(np.concatenate([base[: size - lost], rng.integers(0, 1 << 63, new, np.uint64)])) for lost in (0, size // 20, size // 8, size - 1) for new in (0, size // 20, size // 8, size)]
        sets = sorted((s for s in sets if len(s)), key=len)
        n, drawn = np.array([len(s) for s in sets]), [jj.sketch(s) for s in sets]
        w = jj.sketch_words(n)
        assert [len(d) for d in drawn] == w.tolist()
        i, j = np.triu_indices(len(sets), 1)
        near = jj.Sketches(np.concatenate(drawn), np.cumsum(w) - w, n, limit).near(i, j)
        linked = np.array([limit.linked(n[a], n[b], len(np.intersect1d(sets[a], sets[b]))) for a, b in zip(i, j, strict=True)])
        assert not (linked & ~near).any()
        ruled_out += (~near).sum()
    assert ruled_out > 300


def test_a_cluster_of_unlike_texts_is_parted(spark):
    """Texts that share a rare passage with the next one run together by lists alone; no tile of them meets another, and links stay."""
    rng = random.Random(8)
    words = lambda n: [f"w{rng.randrange(10**6)}" for _ in range(n)]
    shared = [words(12) for _ in range(61)]
    data = [(i, " ".join([*shared[i], *words(60), *shared[i + 1]])) for i in range(60)]
    data += [(100 + i, data[i][1] + " more") for i in range(0, 60, 6)]
    docs = spark.createDataFrame(data, "doc_id long, text string")
    limit = jj.Threshold(85)
    _, _, sets = jj.prepared(docs, "doc_id", "text", 4, limit, 1000, 1000, 2)
    assert {r["count"] for r in sets.groupBy("comp").count().collect()} == {2}
    got = sorted(tuple(r) for r in jj.jaccard_components(docs, tile=2).collect())
    assert got == brute_components(data)


def test_overlaps_are_derived_from_similar_sets():
    rng = random.Random(2)
    base = [rng.getrandbits(62) for _ in range(200)]
    arrays = []
    for k in range(12):
        x = list(base)
        for _ in range(k % 4 * 9):
            x[rng.randrange(200)] = rng.getrandbits(62)
        arrays.append(np.unique(np.array(x, np.uint64)))
    g = jj.Group(list(range(12)), arrays, jj.Threshold(85))
    links, forest = g.links(), jj.Forest(12)
    for a, b in links:
        x, y = set(arrays[a].tolist()), set(arrays[b].tolist())
        assert 100 * len(x & y) >= 85 * len(x | y)
        forest.join(a, b)
    for a, b in product(range(12), repeat=2):
        x, y = set(arrays[a].tolist()), set(arrays[b].tolist())
        assert 100 * len(x & y) < 85 * len(x | y) or forest.find(a) == forest.find(b)


def brute_links(data, k, percent):
    classes = {}
    for i, x in sets_of(data, k):
        if x and i is not None:
            classes[frozenset(x)] = min(i, classes.get(frozenset(x), i))
    named = sorted((i, x) for x, i in classes.items())
    return [(a, b, o) for n, (a, x) in enumerate(named) for b, y in named[n + 1 :] if 100 * (o := len(x & y)) >= percent * (len(x) + len(y) - o)]


@pytest.mark.parametrize("tile", [2048, 5])
def test_every_link_is_found_once(spark, tile):
    data = drifting()
    want = brute_links(data, 3, 70)
    assert sorted(tuple(r) for r in jj.jaccard_links(table(spark, data), words=3, percent=70, tile=tile).collect()) == want
    got = jj.jaccard_join(table(spark, data), words=3, percent=70, tile=tile).collect()
    assert sorted(tuple(r)[:3] for r in got) == brute_components(data, 3, 70)
    assert sum(r.n_links for r in got) == 2 * len(want) > 2 * len(data)


def test_links_are_derived_from_a_similar_sets_links():
    rng = random.Random(6)
    base = [rng.getrandbits(62) for _ in range(200)]
    arrays = [np.unique(np.array([*base[:k], *base[k + 1 :], rng.getrandbits(62)], np.uint64)) for k in range(15)]
    g = jj.Group(list(range(15)), arrays, jj.Threshold(85))
    assert len(g.links()) == 15 * 14 // 2
    assert g.derived_links > g.counted


def test_components_of_edges(spark):
    rng = random.Random(8)
    edges = [(i, i + 1) for i in range(60)] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(45)] + [(500, 501), (-5, 500)]
    got = {r.node: r.comp for r in jj.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    up = {}

    def find(x):
        up.setdefault(x, x)
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    assert got == {x: find(x) for x in up if any(a != b and x in (a, b) for a, b in edges)}


# transcripts

TURNS = "conv_id long, turn long, role string, text string"


def model():
    rng = np.random.default_rng(9)
    counts = lambda *shape: rng.integers(0, 40, shape).astype(float)
    return cf.Model(counts(6), counts(6, 6), counts(6, 5), counts(6, 6), counts(6, 2))


def test_viterbi_is_the_best_path_and_chunks_do_not_change_it():
    m, rng = model(), np.random.default_rng(5)
    e = m.emit(rng.integers(0, 5, 6), rng.integers(0, 6, 6), rng.integers(0, 2, 6))
    score = lambda p: m.start[p[0]] + e[0][p[0]] + sum(m.step[a, b] + e[i + 1][b] for i, (a, b) in enumerate(zip(p, p[1:])))
    best = max(product(range(6), repeat=6), key=score)
    assert abs(score(best) - score(m.decode(e, None, None).tolist())) < 1e-9
    e = m.emit(rng.integers(0, 5, 100), rng.integers(0, 6, 100), rng.integers(0, 2, 100))
    whole, cuts = m.decode(e, None, None), [0, 30, 31, 77, 100]
    first = m.start + e[0]
    for x in e[1:30]:
        first = (first[:, None] + m.step).max(axis=0) + x
    last = cf.edge_roles(m, first, [m.matrix(e[a:z]) for a, z in zip(cuts[1:-1], cuts[2:], strict=True)])
    parts = [m.decode(e[a:z], None if n == 0 else last[n - 1], last[n]) for n, (a, z) in enumerate(zip(cuts[:-1], cuts[1:], strict=True))]
    assert abs(score(np.concatenate(parts).tolist()) - score(whole.tolist())) < 1e-9


def test_marks():
    for line, mark in {"User: hi": 2, "### Assistant: x": 3, "[system]: be kind": 1, "Q: why?": 2, "Bob: hello": 4, "no mark": 0, "": 0, "at 10:30": 0, "> human: x": 2}.items():
        assert cf.mark_of(line) == mark, line


def test_features_in_sql_and_python_agree(spark):
    lines = ["User: hi?", "### Assistant: x", "[system]: be", "Bob: hello there, how are you?", "plain text", "", "  ", "a" * 300, "Q:", "ai: x?"]
    df = spark.createDataFrame([(x,) for x in lines], "line string")
    got = [tuple(r) for r in df.select(*cf.feature_columns(df["line"])).collect()]
    assert got == [cf.features(x) for x in lines]


def test_marked_transcripts_are_recovered_whatever_the_chunks(spark):
    rng = random.Random(1)
    turns = [(c, t, "system" if t == 0 and c % 3 == 0 else "user" if t % 2 else "assistant", "\n".join("word " * rng.randint(1, 12) for _ in range(rng.randint(1, 3)))) for c in range(12) for t in range(30 if c == 5 else 6)]
    lines = cf.transcript_lines(spark.createDataFrame(turns, TURNS))
    m = cf.fit(lines)
    whole = cf.parse_transcripts(lines, m).collect()
    small = cf.parse_transcripts(lines, m, size=16).collect()
    assert sum(r.n_lines for r in whole) == sum(t[3].count("\n") + 1 for t in turns) == sum(r.n_lines for r in small)
    assert sum(r.n_right for r in whole) > 0.9 * sum(r.n_lines for r in whole)

    def text(got):
        out = {}
        for r in sorted(got, key=lambda r: (r.conv_id, r.chunk, r.turn_no)):
            out[r.conv_id] = out.get(r.conv_id, "") + r.rendered
        return out

    assert text(whole) == text(small)
    assert len({r.chunk for r in small if r.conv_id == 5}) > 1
    assert text(whole)[5].count("<|end|>") == len(re.findall(r"<\|(?:user|assistant|system)\|>", text(whole)[5]))


def test_no_text_is_lost_and_roles_of_held_out_conversations_are_found(spark):
    rng = random.Random(2)
    odd = ["http://example.com is here", "Note: keep this", "  indented: yes", "a > b and b > c", "", "x" * 3000]
    text = lambda: "\n".join([f"begin {rng.randint(0, 9)}" + " word" * rng.randint(1, 12), *rng.sample(odd, rng.randint(0, 3))])
    turns = [(c, t, ["user", "assistant"][t % 2], text()) for c in range(60) for t in range(8)]
    lines = cf.transcript_lines(spark.createDataFrame(turns, TURNS))
    got = cf.parse_transcripts(lines, cf.fit(lines.filter(~cf.held_out(lines.conv_id))), size=16).withColumn("held", cf.held_out(F.col("conv_id"))).collect()
    found = {}
    for r in sorted(got, key=lambda r: (r.conv_id, r.chunk, r.turn_no)):
        found[r.conv_id] = found.get(r.conv_id, "") + r.rendered
    body = lambda s: re.sub(r"<\|(?:user|assistant|system)\|>\n|\n<\|end\|>", "", s).rstrip("\n")
    for c in range(60):
        assert body(found[c]) == "\n".join(t[3] for t in turns if t[0] == c).rstrip("\n")
    held = [r for r in got if r.held]
    assert held and sum(r.n_right for r in held) > 0.9 * sum(r.n_lines for r in held)


def test_very_many_equal_rows_are_cut_into_chunks(spark):
    turns = [(1, 0, "user", "same text\nin two lines")] * 300 + [(1, 1, "assistant", "answer")]
    lines = cf.transcript_lines(spark.createDataFrame(turns, TURNS).repartition(3))
    cut = cf.chunked(lines, 32).groupBy("chunk").count().collect()
    assert len(cut) >= 12 and max(r["count"] for r in cut) <= 96
    got = cf.parse_transcripts(lines, cf.fit(lines), size=32).collect()
    assert sum(r.n_lines for r in got) == 601 and sum(r.rendered.count("in two lines") for r in got) == 300


def test_odd_transcripts(spark):
    turns = [(None, None, None, None), (None, 0, "user", None), (1, None, "user", "a"), (1, 0, "USER", ""), (1, 0, "USER", ""), (1, 1, "narrator", "x\n\ny"), (2, 0, "assistant", "z" * 5000)]
    from pyspark.sql import functions as F

    df = spark.createDataFrame(turns, TURNS).withColumns({n: F.lit(1) for n in ("chunk", "mark", "line", "tie")})
    lines = cf.transcript_lines(df)
    got = cf.parse_transcripts(lines, cf.fit(lines), size=2).collect()
    assert sum(r.n_lines for r in got) == 9 and {r.conv_id for r in got} == {None, 1, 2}
    empty = cf.transcript_lines(spark.createDataFrame([], TURNS))
    assert cf.parse_transcripts(empty, cf.fit(empty)).count() == 0


# the pipeline


def test_every_stage_against_brute_force(spark):
    import corpus_pipeline as cp
    from graphsieve.llm import language_id as li
    from test_text_operators import brute_dedup, brute_quality

    data = [r for r in rows(200) if r[0] is not None]
    data = list({r[0]: r for r in data}.values())
    docs = clashing(table(spark, data))
    before = {r[0]: r for r in data}
    kept = {}
    for name, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, "").cache()
        assert docs.columns == cp.COLUMNS
        kept[name] = {r.doc_id: r for r in docs.collect()}
        if name == "language_id":
            c = li.Classifier(li.learned(table(spark, data)))
            for i, r in before.items():
                lang, _, margin = c.predict(r[1] or "", 0.02)
                assert (i in kept[name]) == (lang is not None and margin >= 0.002)
        if name == "quality_rules":
            last = kept["language_id"]
            assert all(not brute_quality(r.text)[-1] for r in kept[name].values())
            assert len(kept[name]) >= 0.9 * sum(not brute_quality(r.text)[-1] for r in last.values())
        if name == "line_dedup":
            last = [[i, r.text] for i, r in kept["quality_rules"].items()]
            assert {i: t for i, _, _, t in brute_dedup(last)} == {i: r.text for i, r in kept[name].items()}
            assert all(r.n_chars == len(r.text) for r in kept[name].values())
        if name == "near_dup":
            want = {i for i, _, c in brute_components([[i, r.text] for i, r in kept["line_dedup"].items()], 5, 80) if i == c}
            assert set(kept[name]) == want
    out = cp.STAGES[-1][1](spark, docs, "").collect()
    assert {r.doc_id for r in out} == set(kept["near_dup"]) and max(r.length for r in out) <= 1024


def test_pipeline_takes_an_empty_table(spark):
    import corpus_pipeline as cp

    docs = table(spark, [])
    for _, stage in cp.STAGES:
        docs = stage(spark, docs, "")
    assert docs.count() == 0


def test_a_repeated_id_leaves_one_row(spark):
    import corpus_pipeline as cp

    text = " ".join(f"word{i}" for i in range(60))
    data = [[1, text, "en", "s", 1], [1, text, "en", "s", 1], [2, text, "en", "s", 1], [None, "other " * 9, "en", "s", 1]]
    got = cp.near_dup(spark, table(spark, data), "").collect()
    assert sorted(str(r.doc_id) for r in got) == ["1", "None"]
