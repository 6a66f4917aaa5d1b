"""Equal words give equal fingerprints, whatever stands between them and however large the benchmark is."""

import random

import pytest

from tally.llm import decontaminate
from tally.llm.decontaminate import contamination

DOCS, ITEMS = "doc_id bigint, text string", "item_id bigint, text string"


@pytest.mark.parametrize("broadcast", [200_000, 0])
def test_capital_sigma_before_a_break(spark, monkeypatch, broadcast):
    monkeypatch.setattr(decontaminate, "BROADCAST_ROWS", broadcast)
    w = [f"{c}Σ" for c in "abcdefghij"]
    docs = spark.createDataFrame([(1, ".".join(w)), (2, " ".join(w)), (3, " ".join(w[:9])), (4, "'".join(w)), (None, " ".join(w))], DOCS)
    items = spark.createDataFrame([(7, " ".join(w))], ITEMS)
    got = {r.doc_id: (r.n_words, r.n_hit, r.item_ids) for r in contamination(docs, items).collect()}
    assert got == {1: (10, 10, ["7"]), 2: (10, 10, ["7"]), 3: (9, 0, []), 4: (10, 10, ["7"]), None: (10, 10, ["7"])}


def test_letters_that_only_other_folds_equate(spark):
    # the Kelvin sign and a dotted capital I are no A-Z letters
    items = spark.createDataFrame([(1, "K a b"), (2, "İ x")], ITEMS)
    docs = spark.createDataFrame([(1, "k a b"), (2, "K A b"), (3, "i̇ x"), (4, "İ X")], DOCS)
    assert {r.doc_id: list(r.item_ids) for r in contamination(docs, items).collect()} == {1: [], 2: ["1"], 3: [], 4: ["2"]}


def test_repeated_rows_and_long_texts(spark):
    rng = random.Random(2)
    item = " ".join(f"q{i}" for i in range(12))
    long = " ".join(rng.choices([f"v{i}" for i in range(5000)], k=30_000))
    rows = [(1, item), (1, item), (1, "x " + item), (2, item), (5, long + " " + item + " " + long), (6, long)]
    got = sorted((r.doc_id, r.n_words, r.n_hit) for r in contamination(spark.createDataFrame(rows, DOCS), spark.createDataFrame([(3, item), (4, None)], ITEMS)).collect())
    assert got == [(1, 12, 12), (1, 12, 12), (1, 13, 12), (2, 12, 12), (5, 60_012, 12), (6, 30_000, 0)]
