"""Small tables with the awkward cases that every operator must take."""

import random

from pyspark.sql import types as T

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
WORDS = {"en": "the of and that with this from have were their which there would about other into could time these some than then them only over also after first".split(), "de": "der die und das nicht mit sich auch auf für eine sind wird über nach wenn durch können noch zwischen größer müssen".split()}


def prose(rng, lang, n):
    return " ".join(rng.choice(WORDS[lang]) + rng.choice(["", "", "s", "en", "ing"]) for _ in range(n))


def rows(n=120, seed=3):
    rng = random.Random(seed)
    shared = "this line is found in many of the documents here"
    out = []
    for i in range(n):
        lang = rng.choice(["en", "en", "de"])
        lines = [prose(rng, lang, rng.randint(20, 60)) for _ in range(rng.randint(1, 4))]
        if i % 3 == 0:
            lines.insert(1, f"  {shared.upper() if i % 2 else shared}\t")
        out.append([i, "\n".join(lines), lang, f"src{i % 2 if i % 5 else 0}", None])
    base = prose(rng, "en", 200)
    for k in range(6):  # near copies, and copies
        w = base.split()
        w[10 * k + 5] = f"changed{k}"
        out.append([n + k, " ".join(w), "en", "src0", 1])
        out.append([n + 50 + k, base, "en", "src0", 1])
    odd = ["", None, " ", "\n\n", "a", "a b", "a b c", "A B C", "x" * 5000, "word " * 3000, "日本語のテキスト 😀 ok", "tab\tand\x0bform\x0c", "▁literal mark▁", "###%%% $$$ &&& ||| <<< >>>", "12 34 56", "<|endoftext|> special <|endoftext|>", "é combining", "\x00nul"]
    for k, t in enumerate(odd):
        out.append([1000 + k, t, None if k % 3 == 0 else "en", None if k % 4 == 0 else "src1", None])
    out.append([1000, "", "en", "src1", 0])  # a repeated id with a repeated text
    out.append([3, out[3][1], out[3][2], out[3][3], out[3][4]])  # a repeated row
    return out


def table(spark, data=None):
    return spark.createDataFrame(data if data is not None else rows(), SCHEMA)


def clashing(df):
    """With columns named like those that operators make or use inside."""
    from pyspark.sql import functions as F

    names = ["n_words", "kept", "n_lines", "N_DROPPED", "lang_pred", "score", "rejected", "_g", "_t", "_w", "shard", "part", "block", "keys", "sig", "comp", "length", "piece", "pieces", "decoded", "n_tokens", "component_id", "margin", "g", "d2"]
    return df.withColumns({n: F.lit("other") for n in names})
