"""Character and word k-grams of texts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def char_grams(df: DataFrame, text: str, k: int, keep: list[str] = ("doc_id",)) -> DataFrame:
    """keep and gram: all substrings of k code points. Texts are first cut into overlapping pieces of bounded
    length, as taking substrings of one long string costs its length each time."""
    step = 256
    n = F.length(text)
    piece = df.filter(n >= k).select(*keep, F.explode(F.transform(F.sequence(F.lit(0), F.call_function("div", n - k, F.lit(step)).cast("int")), lambda i: F.substring(text, i * step + 1, F.lit(step + k - 1)))).alias("piece"))
    return piece.select(*keep, F.explode(F.transform(F.sequence(F.lit(1), F.length("piece") - k + 1), lambda i: F.substring("piece", i, F.lit(k)))).alias("gram"))


def word_grams(df: DataFrame, text: str, k: int, keep: list[str] = ("doc_id",)) -> DataFrame:
    """keep and gram: all runs of k words [a-z]+ of the lowered text, joined by blanks."""
    w = df.select(*keep, F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0)).alias("w")).filter(F.size("w") >= k)
    return w.select(*keep, F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - k + 1), lambda i: F.array_join(F.slice("w", i, k), " "))).alias("gram"))


def words(df: DataFrame, text: str = "text", keep: list[str] = ("doc_id",)) -> DataFrame:
    return df.select(*keep, F.explode(F.regexp_extract_all(F.lower(text), F.lit("[a-z]+"), F.lit(0))).alias("word"))
