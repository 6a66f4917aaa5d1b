"""Grams that travel as stretches of text, against plain counting."""

from collections import Counter

import pytest

from tally.operators.supergrams import gram_filter
from tally.plans.spec import FilterSpec

HOT = "one line that very many documents share, word by word"
TEXTS = [None, "", "short", "a" * 200, "ab" * 90, "é" * 60, "naïve 𝄞 clef " * 9, "x" * 27, "y" * 28, "\n \x00\t" * 20, *[HOT] * 50, *[f"{HOT} {i}\n{HOT}" for i in range(30)], "".join(chr(97 + i * i % 26) for i in range(5000))]


@pytest.mark.parametrize("k", [1, 5, 28])
def test_counts_equal_plain_counting(spark, k):
    df = spark.createDataFrame([(i, x) for i, x in enumerate(TEXTS)], "doc_id bigint, text string").repartition(3)
    plain = Counter(x[i : i + k] for x in TEXTS if x for i in range(len(x) - k + 1))
    got = gram_filter(df, "text", k, FilterSpec(63, 22, 16)).logical.collect()
    assert len({r.fp for r in got}) == len(got) and all(0 <= r.fp < 1 << 63 for r in got)
    assert Counter(r.cnt for r in got) == Counter(plain.values())


def test_queries_send_no_gram_a_row(spark, data):
    from tally.queries import QUERIES

    for name in ("w8_kgram_counts", "w8_kgram_singletons"):
        assert "Generate explode" not in QUERIES[name](spark, data)._jdf.queryExecution().toString(), name


def test_no_texts_no_grams(spark):
    assert gram_filter(spark.createDataFrame([(None,), ("x",)], "text string"), "text", 28, FilterSpec(63, 22, 16)).logical.count() == 0
