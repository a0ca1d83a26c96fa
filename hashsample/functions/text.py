"""Text to sparse inputs: tokens, shingles, hashed indices, text of markup."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .draws import u60

LETTERS = r"\p{L}+"


def tokens(text: Column) -> Column:
    """Lower-cased runs of letters."""
    return F.regexp_extract_all(F.lower(text), F.lit(LETTERS), F.lit(0))


def shingles(words: Column, n: int) -> Column:
    """Runs of n words, joined by a blank; none if there are fewer."""
    last = F.greatest(F.size(words) - n + 1, F.lit(0))
    return F.when(last > 0, F.transform(F.sequence(F.lit(1), F.greatest(last, F.lit(1))), lambda i: F.array_join(F.slice(words, i, n), " "))).otherwise(F.array().cast("array<string>"))


def html_text(markup: Column) -> Column:
    """Text without scripts, styles, comments and tags, in single blanks."""
    plain = F.regexp_replace(markup, r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(plain, "<[^>]*>", " "), r"[ \t\r\n]+", " "))


def hashed_counts(df: DataFrame, id_col: str, words: Column, dims: int, seed: int) -> DataFrame:
    """(id, idx, val): counts of words by hashed index."""
    return df.select(F.col(id_col).alias("id"), F.explode(words).alias("w")).groupBy("id", (u60(seed, F.col("w")) % dims).alias("idx")).agg(F.count("*").cast("double").alias("val"))
