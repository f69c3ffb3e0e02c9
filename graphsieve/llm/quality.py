"""Quality rules: base rules on words, then robust multivariate outliers by language and source.

All of it is DataFrame and SQL expressions.  Each document's statistics become a vector of whole numbers (a
transformed statistic times SCALE), so that every sum below is exact and the same in any order of rows.  For each
group a minimum-covariance-determinant estimate is reached by concentration steps from several starts: again and again
take the half of the vectors that is nearest by Mahalanobis distance and estimate mean and covariance from it, until
the determinant stands still; the start that ends with the least determinant wins, and its estimate is made once more
from all vectors that it finds near.  Which distance bounds the half comes from a histogram of log distances, whose
size does not depend on the rows.  A step moves a few numbers for each group and histogram bin; rows never move to
groups, so a group that holds a third of all rows costs no more than others.

Groups are nested: all rows, a language, a language and source.  A group's estimate is its own, drawn towards that of
the group around it by a weight that falls with its number of vectors, the covariance more than the mean; no size switches
anything.  Equal vectors of a group count once, so that copies do not make a group's half.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.llm.common import stored

SPACES = "[\\x20\\x09-\\x0D]+"
SYMBOLS = "#*$%&|<>"
#: ASCII punctuation.
MARKS = "[!-/:-@\\[-`{-~]"
SCALE = 2048
STATS = ("s_word", "s_mark", "s_repeat", "s_case")
D = len(STATS)
TRI = [(i, j) for i in range(D) for j in range(i + 1)]
#: A text's counts are those of its words and of this many words more of common prose, whose values for a word follow:
#: characters, marks, repetitions, capitals.  A short text's shares say less, and so they differ less.  The usual share
#: of marks and of capitals is added to theirs, so that in a script without them a text's length hardly counts.
ADDED, USUAL = 100.0, (5.0, 0.15, 0.2, 0.085)
#: Added to each variance: a hundredth up or down is no difference.  It keeps the matrix regular where vectors are equal or lie on a line.
FLOOR = 0.01**2
MOST_STEPS = 20
#: Less than this is no fall of a log determinant.
STILL = 1e-9
#: The group around a group weighs as much in the covariance as this many vectors; in the mean, which few vectors tell,
#: as much as a group of so many, and with the square of the number less.
PRIOR, PRIOR_MEAN = 100.0, 5.0
BINS_PER_E = 64
BROADCAST_GROUPS = 100_000
#: Width of the bins that medians and quartiles are taken from.
COARSE = 16
STARTS = 3


def chi2_below(x: float, extra: int = 0) -> float:
    """Chance that a chi-squared number with D + 2 * extra degrees of freedom (an even number) is at most x."""
    return 1 - math.exp(-x / 2) * sum((x / 2) ** k / math.factorial(k) for k in range(D // 2 + extra))


def chi2_quantile(p: float) -> float:
    lo, hi = 0.0, 1000.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if chi2_below(mid) < p else (lo, mid)
    return lo


#: Of good rows of normal statistics one in a million goes.
LIMIT = chi2_quantile(1 - 1e-6)
#: What the covariance of the nearest half is short of for normal data, the bound of the last estimate, and what that is short of.
HALF_SHORT = 0.5 / chi2_below(chi2_quantile(0.5), 1)
NEAR = chi2_quantile(0.975)
NEAR_SHORT = 0.975 / chi2_below(NEAR, 1)


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, SPACES), lambda w: w != "")


def let(value: Column, body) -> Column:
    """body(value) with value computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeat_words(words: Column) -> Column:
    """Words that lie in a three-word window that the text holds twice or more."""

    def covered(ranked: Column) -> Column:
        # equal windows are neighbours in the sorted array
        same = lambda i, j: F.get(ranked, i)["h"] == F.get(ranked, j)["h"]
        twice = F.filter(ranked, lambda x, i: F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False)))
        places = F.array_sort(F.transform(twice, lambda x: x["i"]))
        start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-1).cast("int").alias("end"))
        return F.aggregate(places, start, lambda a, p: F.struct((a["n"] + p + 3 - F.greatest(p, a["end"])).alias("n"), (p + 3).cast("int").alias("end")), lambda a: a["n"])

    def windows(w: Column) -> Column:
        n = F.size(w)
        each = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.struct(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).alias("h"), i.cast("int").alias("i")))
        return F.when(n >= 4, let(F.sort_array(each), covered)).otherwise(F.lit(0).cast("long"))

    return let(words, windows)


def removed(text: Column, chars: str) -> Column:
    for c in chars:
        text = F.replace(text, F.lit(c))
    return text


def base_statistics(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, n_distinct, n_marks, n_upper, and the columns in keep."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    lines = F.filter(F.split(F.col("_t"), "\n"), lambda x: removed(x, " \t\x0b\x0c\r") != "")
    return (
        docs.select(F.col(id_col).alias("doc_id"), *keep, text.alias("_t"))
        .withColumn("_w", words_of(F.col("_t")))
        .select(
            "doc_id",
            *keep,
            F.size("_w").cast("long").alias("n_words"),
            F.char_length(removed(F.col("_t"), " \t\n\x0b\x0c\r")).cast("long").alias("word_chars"),
            (F.octet_length("_t") - F.octet_length(removed(F.col("_t"), SYMBOLS))).cast("long").alias("n_symbols"),
            let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
            repeat_words(F.col("_w")).cast("long").alias("n_repeat_words"),
            F.size(F.array_distinct("_w")).cast("long").alias("n_distinct"),
            F.regexp_count("_t", F.lit(MARKS)).cast("long").alias("n_marks"),
            F.regexp_count("_t", F.lit("[A-Z]")).cast("long").alias("n_upper"),
        )
        .withColumn("base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    )


def vector() -> dict[str, Column]:
    """The transformed statistics: logs of the length of words, and of the shares of punctuation, repetition and capitals, in whole units of 1/SCALE."""
    n = F.col("n_words").cast("double")
    chars, marks, again, upper = (F.lit(u * ADDED) for u in USUAL)
    size, letters = n + ADDED, F.col("word_chars") + chars
    raw = (
        F.log(letters / size),
        F.log((F.col("n_marks") + marks) / letters + USUAL[1] / USUAL[0]),
        F.log((n - F.col("n_distinct") + F.col("n_repeat_words") + F.col("n_dup_lines") + again) / size),
        F.log((F.col("n_upper") + upper) / letters + USUAL[3] / USUAL[0]),
    )
    return {name: F.round(x * SCALE).cast("long") for name, x in zip(STATS, raw, strict=True)}


def sums() -> list[Column]:
    first = [F.sum(s).alias(f"m{i}") for i, s in enumerate(STATS)]
    return [F.count(F.lit(1)).alias("n"), *first, *(F.sum(F.col(STATS[i]) * F.col(STATS[j])).alias(f"c{i}{j}") for i, j in TRI)]


def moments() -> list[Column]:
    """Mean u0.. and covariance v00.. (lower triangle) in units of the statistics, from sums."""
    n = F.col("n").cast("double")
    mean = [F.col(f"m{i}") / n / SCALE for i in range(D)]
    cov = {(i, j): F.col(f"c{i}{j}") / n / SCALE**2 - mean[i] * mean[j] for i, j in TRI}
    return [*(mean[i].alias(f"u{i}") for i in range(D)), *((F.greatest(cov[i, j], F.lit(0.0)) + FLOOR if i == j else cov[i, j]).alias(f"v{i}{j}") for i, j in TRI)]


MOMENTS = [*(f"u{i}" for i in range(D)), *(f"v{i}{j}" for i, j in TRI)]
PARAMS = [*MOMENTS, *(f"l{i}{j}" for i, j in TRI), "det"]


def factor(df: DataFrame) -> DataFrame:
    """With the Cholesky factor l00.. of the covariance v00.., column by column, and the covariance's log determinant; each column is a step so that no expression is written out twice."""
    for j in range(D):
        df = df.withColumn(f"l{j}{j}", F.sqrt(F.greatest(F.col(f"v{j}{j}") - sum((F.col(f"l{j}{k}") ** 2 for k in range(j)), F.lit(0.0)), F.lit(FLOOR))))
        below = {f"l{i}{j}": (F.col(f"v{i}{j}") - sum((F.col(f"l{i}{k}") * F.col(f"l{j}{k}") for k in range(j)), F.lit(0.0))) / F.col(f"l{j}{j}") for i in range(j + 1, D)}
        df = df.withColumns(below) if below else df
    return df.withColumn("det", sum((2 * F.log(f"l{j}{j}") for j in range(1, D)), 2 * F.log("l00")))


def distance(df: DataFrame) -> DataFrame:
    """With d2, the squared Mahalanobis distance by the columns u0.. and l00.. (forward substitution)."""
    for i in range(D):
        df = df.withColumn(f"_z{i}", (F.col(STATS[i]) / F.lit(float(SCALE)) - F.col(f"u{i}") - sum((F.col(f"l{i}{k}") * F.col(f"_z{k}") for k in range(i)), F.lit(0.0))) / F.col(f"l{i}{i}"))
    return df.withColumn("d2", sum((F.col(f"_z{i}") ** 2 for i in range(D)), F.lit(0.0))).drop(*(f"_z{i}" for i in range(D)))


def log_bin(x: Column) -> Column:
    return F.floor(F.log1p(x * 16) * BINS_PER_E).cast("int")


def by_group(df: DataFrame, side: DataFrame, on: str, groups: int, how: str = "inner") -> DataFrame:
    """Rows with what `side` has for their group, a row for each start: broadcast while the groups are few, so that rows of a large group stay where they are; beyond that a join that Spark may split."""
    return df.join(F.broadcast(side) if groups <= BROADCAST_GROUPS else side, on, how)


def middles(vectors: DataFrame) -> DataFrame:
    """(g, b0.., w0..): median of each statistic of each group, and its spread from the quartiles, by coarse histograms."""
    long = vectors.select("g", F.posexplode(F.array(*(F.floor(F.col(s) / COARSE) * COARSE for s in STATS))).alias("s", "x"))
    counted = long.groupBy("g", "s", "x").agg(F.count(F.lit(1)).alias("n"))
    order = Window.partitionBy("g", "s").orderBy("x")
    ranked = counted.withColumns({"to": F.sum("n").over(order), "all": F.sum("n").over(Window.partitionBy("g", "s"))})
    at = lambda q: F.min(F.when(F.col("to") >= F.col("all") * q, F.col("x")))
    middle = ranked.groupBy("g", "s").agg(at(0.25).alias("a"), at(0.5).alias("b"), at(0.75).alias("c"))
    pick = lambda name, i: F.max(F.when(F.col("s") == i, F.col(name)))
    centre = [pick("b", i).alias(f"b{i}") for i in range(D)]
    # quartiles of one bin: a bin's own spread
    spread = [((F.greatest(pick("c", i) - pick("a", i), F.lit(COARSE))) / F.lit(1.349 * SCALE)).alias(f"w{i}") for i in range(D)]
    return middle.groupBy("g").agg(*centre, *spread)


def starts(vectors: DataFrame, groups: int) -> DataFrame:
    """(g, k, PARAMS): medians and spreads; the same with the correlation of signs; mean and covariance of all."""
    middle = stored(middles(vectors))
    sign = lambda i: F.signum((F.col(STATS[i]) - F.col(f"b{i}")).cast("double")).cast("long")
    held = by_group(vectors, middle, "g", groups)
    whole = held.groupBy("g").agg(*sums(), *(F.sum(sign(i) * sign(j)).alias(f"q{i}{j}") for i, j in TRI if i != j), *(F.first(c).alias(c) for c in middle.columns if c != "g"))
    centre = [(F.col(f"b{i}") / F.lit(float(SCALE))).alias(f"u{i}") for i in range(D)]
    plain = [(F.pow(f"w{i}", F.lit(2.0)) if i == j else F.lit(0.0)).alias(f"v{i}{j}") for i, j in TRI]
    signs = [(F.pow(f"w{i}", F.lit(2.0)) if i == j else F.col(f"w{i}") * F.col(f"w{j}") * F.sin(F.lit(math.pi / 2) * F.col(f"q{i}{j}") / F.col("n"))).alias(f"v{i}{j}") for i, j in TRI]
    ways = [whole.select("g", F.lit(k).alias("k"), *cols) for k, cols in enumerate(([*centre, *plain], [*centre, *signs], moments()))]
    # a start has no half yet, so any half's determinant is below its own
    return factor(ways[0].unionByName(ways[1]).unionByName(ways[2])).withColumn("det", F.lit(1e9)).select("g", "k", *PARAMS)


def concentrate(vectors: DataFrame, params: DataFrame, groups: int) -> DataFrame:
    """One step: parameters from the vectors of each group that are nearest by the parameters given; those given where the determinant falls no more, and `moved` elsewhere."""
    binned = distance(by_group(vectors, params.select("g", "k", *PARAMS), "g", groups)).withColumn("_b", log_bin(F.col("d2")))
    per_bin = binned.groupBy("g", "k", "_b").agg(*sums())
    order = Window.partitionBy("g", "k").orderBy("_b")
    half = per_bin.withColumns({"_to": F.sum("n").over(order), "_all": F.sum("n").over(Window.partitionBy("g", "k"))})
    # a bin counts if the rows before it are fewer than the half (n + d + 1) / 2
    near = half.filter(2 * (F.col("_to") - F.col("n")) < F.col("_all") + D + 1)
    total = [F.sum("n").alias("n"), *(F.sum(f"m{i}").alias(f"m{i}") for i in range(D)), *(F.sum(f"c{i}{j}").alias(f"c{i}{j}") for i, j in TRI)]
    new = factor(near.groupBy("g", "k").agg(*total).select("g", "k", *moments()))
    both = params.select("g", "k", F.struct(*PARAMS).alias("old")).join(new.select("g", "k", F.struct(*PARAMS).alias("new")), ["g", "k"])
    falls = F.col("new.det") < F.col("old.det") - STILL
    return both.select("g", "k", falls.alias("moved"), F.when(falls, F.col("new")).otherwise(F.col("old")).alias("p")).select("g", "k", "moved", "p.*")


def robust_estimates(vectors: DataFrame, groups: int) -> DataFrame:
    """(g, n, u0.., v00..): consistent mean and covariance of each group, and its number of vectors."""
    params = stored(starts(vectors, groups))
    for _ in range(MOST_STEPS):
        params = stored(concentrate(vectors, params, groups))
        if params.filter("moved").isEmpty():
            break
    best = params.groupBy("g").agg(F.min_by(F.struct(*PARAMS), F.struct("det", "k")).alias("p")).select("g", "p.*")
    close = distance(by_group(vectors, stored(best), "g", groups)).filter(F.col("d2") <= HALF_SHORT * NEAR)
    last = close.groupBy("g").agg(*sums()).select("g", "n", *moments())
    return last.select("g", "n", *(F.col(f"u{i}") for i in range(D)), *((F.col(f"v{i}{j}") * NEAR_SHORT).alias(f"v{i}{j}") for i, j in TRI))


def drawn_together(estimates: DataFrame, nested: DataFrame, levels: int) -> DataFrame:
    """(g, u0.., l00..) of the innermost groups: every estimate mixed with that of the group around it, from the outermost inwards.  nested: (g0, g1, ...), a row for each innermost group."""
    side = lambda i: estimates.select(F.col("g").alias(f"g{i}"), F.col("n").alias(f"n{i}"), F.struct(*MOMENTS).alias(f"e{i}"))
    df = nested
    for i in range(levels):
        df = df.join(side(i), f"g{i}")
    df = df.withColumn("e", F.col("e0"))
    for i in range(1, levels):
        n = F.col(f"n{i}")
        own = {"u": n * n / (n * n + PRIOR_MEAN**2), "v": n / (n + PRIOR)}
        df = df.withColumn("e", F.struct(*((own[c[0]] * F.col(f"e{i}.{c}") + (1 - own[c[0]]) * F.col(f"e.{c}")).alias(c) for c in MOMENTS)))
    return factor(df.select(F.col(f"g{levels - 1}").alias("g"), "e.*")).select("g", *(f"u{i}" for i in range(D)), *(f"l{i}{j}" for i, j in TRI))


def quality_verdicts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", group_cols: tuple[str, ...] = ("lang", "source"), limit: float = LIMIT, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, the base statistics, base_failed, distance2 and kept for each row of docs, and its columns in `keep`.

    kept is false where base_failed; else the method's verdict: the squared robust distance is at most limit.
    Estimates come from rows that pass the base rules, each different vector of a group once.  A group of one row, or
    of equal rows, is judged by the groups around it.  Null text has no words and fails; null languages and sources
    form groups of their own; equal rows are judged alike.  An empty table gives an empty table.  Other columns of
    docs are not read, nor do their names matter; those in `keep` must not be named like the results.
    """
    levels = len(group_cols) + 1
    groups_ = {f"_g{i}": F.xxhash64(F.lit(i), *(F.coalesce(F.col(c).cast("string"), F.lit("\x00")) for c in group_cols[:i])) for i in range(levels)}
    stats = stored(base_statistics(docs.withColumns(groups_), id_col, text_col, keep=(*groups_, *keep)).withColumns(vector()))
    good = stats.filter(~F.col("base_failed"))
    nested = stored(good.select(*(F.col(f"_g{i}").alias(f"g{i}") for i in range(levels))).distinct())
    groups = nested.count()
    vectors = stored(good.select(F.explode(F.array(*groups_)).alias("g"), *STATS).distinct())
    params = stored(drawn_together(stored(robust_estimates(vectors, groups)), nested, levels))
    judged = distance(by_group(stats.withColumn("g", F.col(f"_g{levels - 1}")), params, "g", groups, "left"))
    verdict = ~F.col("base_failed") & (F.coalesce("d2", F.lit(0.0)) <= limit)
    return judged.select("doc_id", *keep, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", F.col("d2").alias("distance2"), verdict.alias("kept"))


def op3_quality_rules(spark, sf_dir: str) -> DataFrame:
    found = quality_verdicts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.round("distance2", 2).alias("distance2"))


def oracle() -> str:
    """The same estimates as DuckDB SQL: groups are named by their columns instead of a hash."""
    chars, marks, again, upper = (u * ADDED for u in USUAL)
    raw = (
        f"ln((wc + {chars}) / (n + {ADDED}))",
        f"ln((n_marks + {marks}) / (wc + {chars}) + {USUAL[1] / USUAL[0]})",
        f"ln((n - n_distinct + n_repeat_words + n_dup_lines + {again}) / (n + {ADDED}))",
        f"ln((n_upper + {upper}) / (wc + {chars}) + {USUAL[3] / USUAL[0]})",
    )
    stats = ", ".join(f"CAST(round(({r}) * {SCALE}) AS BIGINT) AS {s}" for r, s in zip(raw, STATS, strict=True))
    ctes = [
        r"""w AS (SELECT doc_id, 'all' AS g0, coalesce(lang, chr(1)) AS g1, coalesce(lang, chr(1)) || '/' || coalesce(source, chr(1)) AS g2, coalesce(text, '') AS t,
          list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents)""",
        "win AS (SELECT doc_id, i, ws[i] || chr(32) || ws[i + 1] || chr(32) || ws[i + 2] AS x FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 1))) AS i FROM w))",
        "dup AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, x) AS n FROM win) WHERE n > 1)",
        "rep AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM dup, (SELECT unnest([0, 1, 2]) AS k) GROUP BY doc_id)",
        r"""b AS (SELECT w.doc_id, g0, g1, g2, len(ws) AS n_words, CAST(list_sum(list_transform(ws, lambda x: length(x))) AS BIGINT) AS wc,
          len(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS n_symbols, len(list_distinct(ws)) AS n_distinct, len(regexp_extract_all(t, '[!-/:-@\[-`{-~]')) AS n_marks, len(regexp_extract_all(t, '[A-Z]')) AS n_upper,
          list_filter(string_split(t, chr(10)), lambda x: len(regexp_replace(x, '[\x20\x09-\x0D]', '', 'g')) > 0) AS ls, coalesce(rep.n, 0) AS n_repeat_words
          FROM w LEFT JOIN rep ON w.doc_id = rep.doc_id)""",
        "stat AS (SELECT doc_id, g0, g1, g2, CAST(n_words AS BIGINT) AS n_words, CAST(n_words AS DOUBLE) AS n, coalesce(wc, 0) AS wc, CAST(n_symbols AS BIGINT) AS n_symbols, CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, CAST(n_repeat_words AS BIGINT) AS n_repeat_words, n_distinct, n_marks, n_upper, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM b)",
        f"vec AS MATERIALIZED (SELECT *, {stats} FROM stat)",
        f"v AS MATERIALIZED (SELECT DISTINCT unnest([g0, g1, g2]) AS g, {', '.join(STATS)} FROM vec WHERE NOT base_failed)",
    ]

    def sums_sql() -> str:
        return ", ".join(["CAST(count(*) AS DOUBLE) AS n", *(f"sum({s}) AS m{i}" for i, s in enumerate(STATS)), *(f"sum({STATS[i]} * {STATS[j]}) AS c{i}{j}" for i, j in TRI)])

    def moments_sql(src: str) -> str:
        mean = ", ".join(f"CAST(m{i} AS DOUBLE) / n / {SCALE} AS u{i}" for i in range(D))
        cov = [f"CAST(c{i}{j} AS DOUBLE) / n / {SCALE**2} - u{i} * u{j}" for i, j in TRI]
        return "SELECT *, " + ", ".join((f"greatest({c}, 0.0) + {FLOOR}" if i == j else c) + f" AS v{i}{j}" for c, (i, j) in zip(cov, TRI, strict=True)) + f" FROM (SELECT *, {mean} FROM ({src}))"

    def factor_sql(q: str) -> str:
        for j in range(D):
            own = "".join(f" - l{j}{k} * l{j}{k}" for k in range(j))
            q = f"SELECT *, sqrt(greatest(v{j}{j}{own}, {FLOOR})) AS l{j}{j} FROM ({q})"
            if j < D - 1:
                q = "SELECT *, " + ", ".join(f"(v{i}{j}" + "".join(f" - l{i}{k} * l{j}{k}" for k in range(j)) + f") / l{j}{j} AS l{i}{j}" for i in range(j + 1, D)) + f" FROM ({q})"
        return f"SELECT *, {' + '.join(f'2 * ln(l{j}{j})' for j in range(D))} AS det FROM ({q})"

    def far(src: str, params: str, join: str) -> str:
        """Forward substitution, one nested query for each component."""
        q = f"SELECT x.*, p.* EXCLUDE (g) FROM {src} x {join} {params} p ON x.g = p.g"
        for i, s in enumerate(STATS):
            minus = "".join(f" - l{i}{k} * z{k}" for k in range(i))
            q = f"SELECT *, ({s} / {float(SCALE)} - u{i}{minus}) / l{i}{i} AS z{i} FROM ({q})"
        return f"SELECT *, {' + '.join(f'z{i} * z{i}' for i in range(D))} AS d2 FROM ({q})"

    params = ", ".join(PARAMS)
    quart = [f"quantile_disc(CAST(floor({s} / {float(COARSE)}) * {COARSE} AS BIGINT), {x}) AS {n}{i}" for i, s in enumerate(STATS) for n, x in (("a", 0.25), ("b", 0.5), ("h", 0.75))]
    ctes.append(f"mid AS (SELECT g, {', '.join(f'b{i}' for i in range(D))}, {', '.join(f'greatest(h{i} - a{i}, {COARSE}) / {1.349 * SCALE} AS w{i}' for i in range(D))} FROM (SELECT g, {', '.join(quart)} FROM v GROUP BY g))")
    ctes.append(f"whole AS MATERIALIZED (SELECT g, {sums_sql()}, {', '.join(f'sum(sign({STATS[i]} - b{i}) * sign({STATS[j]} - b{j})) AS q{i}{j}' for i, j in TRI if i != j)}, {', '.join(f'any_value({x}{i}) AS {x}{i}' for x in 'bw' for i in range(D))} FROM v JOIN mid USING (g) GROUP BY g)")
    centre = ", ".join(f"b{i} / {float(SCALE)} AS u{i}" for i in range(D))
    plain = ", ".join((f"pow(w{i}, 2)" if i == j else "0.0") + f" AS v{i}{j}" for i, j in TRI)
    signs = ", ".join((f"pow(w{i}, 2)" if i == j else f"w{i} * w{j} * sin({math.pi / 2} * q{i}{j} / n)") + f" AS v{i}{j}" for i, j in TRI)
    ways = [f"SELECT g, 0 AS k, {centre}, {plain} FROM whole", f"SELECT g, 1 AS k, {centre}, {signs} FROM whole", f"SELECT g, 2 AS k, {', '.join(MOMENTS)} FROM ({moments_sql('SELECT * FROM whole')})"]
    ctes.append(f"p0 AS MATERIALIZED (SELECT g, k, {params} FROM (SELECT * REPLACE (1e9 AS det) FROM ({factor_sql(' UNION ALL '.join(ways))})))")
    total = ", ".join(["sum(n) AS n", *(f"sum(m{i}) AS m{i}" for i in range(D)), *(f"sum(c{i}{j}) AS c{i}{j}" for i, j in TRI)])
    for step in range(MOST_STEPS):
        ctes.append(f"b{step} AS (SELECT g, k, CAST(floor(ln(1 + d2 * 16) * {BINS_PER_E}) AS BIGINT) AS bin, {sums_sql()} FROM ({far('v', f'p{step}', 'JOIN')}) GROUP BY g, k, bin)")
        ctes.append(f"h{step} AS (SELECT g, k, {total} FROM (SELECT *, sum(n) OVER (PARTITION BY g, k ORDER BY bin) AS upto, sum(n) OVER (PARTITION BY g, k) AS whole FROM b{step}) WHERE 2 * (upto - n) < whole + {D + 1} GROUP BY g, k)")
        ctes.append(f"n{step} AS MATERIALIZED ({factor_sql(moments_sql(f'SELECT * FROM h{step}'))})")
        ctes.append(f"p{step + 1} AS MATERIALIZED (SELECT o.g, o.k, {', '.join(f'CASE WHEN n.det < o.det - {STILL} THEN n.{c} ELSE o.{c} END AS {c}' for c in PARAMS)} FROM p{step} o JOIN n{step} n ON n.g = o.g AND n.k = o.k)")
    ctes.append(f"best AS MATERIALIZED (SELECT g, {params} FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY det, k) AS place FROM p{MOST_STEPS}) WHERE place = 1)")
    ctes.append(f"last AS MATERIALIZED (SELECT g, n, {', '.join(f'u{i}' for i in range(D))}, {', '.join(f'v{i}{j} * {NEAR_SHORT} AS v{i}{j}' for i, j in TRI)} FROM ({moments_sql(f'SELECT g, {sums_sql()} FROM ({far("v", "best", "JOIN")}) WHERE d2 <= {HALF_SHORT * NEAR} GROUP BY g')}))")
    share = {"u": f"@.n * @.n / (@.n * @.n + {PRIOR_MEAN**2})", "v": f"@.n / (@.n + {PRIOR})"}
    mix = lambda a, b, c: f"{share[c[0]].replace('@', a)} * {a}.{c} + (1 - {share[c[0]].replace('@', a)}) * {b}.{c} AS {c}"
    one = ", ".join(mix("y", "x", c) for c in MOMENTS)
    two = ", ".join(mix("z", "o", c) for c in MOMENTS)
    ctes.append("nested AS (SELECT DISTINCT g0, g1, g2 FROM vec WHERE NOT base_failed)")
    ctes.append(f"outer_ AS MATERIALIZED (SELECT g2, {one} FROM nested JOIN last x ON x.g = g0 JOIN last y ON y.g = g1)")
    ctes.append(f"inner_ AS MATERIALIZED ({factor_sql(f'SELECT z.g AS g, {two} FROM outer_ o JOIN last z ON z.g = o.g2')})")
    ctes.append("named AS (SELECT *, g2 AS g FROM vec)")
    return f"""WITH {", ".join(ctes)}
    SELECT doc_id, n_words, wc AS word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND coalesce(d2, 0) <= {LIMIT} AS kept, round(d2, 2) AS distance2
    FROM ({far("named", "inner_", "LEFT JOIN")})"""


SQL = oracle()
