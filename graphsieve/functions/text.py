"""Column functions over text and ids."""

from __future__ import annotations

import re

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def tokens(text: Column) -> Column:
    """Lower-cased runs of letters."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+"), F.lit(0))


class TermCounts:
    """A table function's body: (term, tf) of a text, for SQL of users; jobs of this library explode tokens() instead."""

    def eval(self, text: str):
        counts: dict[str, int] = {}
        for w in re.findall(r"[^\W\d_]+", (text or "").lower()):
            counts[w] = counts.get(w, 0) + 1
        yield from counts.items()


def register_term_counts(spark: SparkSession, name: str = "term_counts") -> None:
    """LATERAL term_counts(text) in SQL."""
    spark.udtf.register(name, F.udtf(TermCounts, returnType="term string, tf int"))


def host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/?#:]+)", 1)


def links(html: Column) -> Column:
    """Targets of href attributes in double quotes."""
    return F.regexp_extract_all(html, F.lit(r'href="([^"#]+)'), F.lit(1))


def unit_hash(*parts: Column | str | int) -> Column:
    """A number in [0, 1) from the first 32 bits of the md5 of the parts joined by '|'; the same in every engine."""
    joined = F.concat_ws("|", *(F.lit(p).cast("string") if isinstance(p, (str, int)) else p.cast("string") for p in parts))
    return F.conv(F.substring(F.md5(joined), 1, 8), 16, 10).cast("double") / F.lit(float(2**32))
