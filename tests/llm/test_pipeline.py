"""The pipeline on a small folder of tables, stage by stage against brute force."""

import collections
import itertools
import random
import re

import corpus_pipeline as cp
from tally.llm.mixing import mix

FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def tables(spark, folder):
    rng = random.Random(3)
    vocab = ["".join(rng.choices("abcdefgh", k=5)) for _ in range(300)]
    text = lambda n: " ".join(rng.choices(vocab, k=n))
    bench = [text(30) for _ in range(3)]
    rows = [text(rng.randint(40, 90)) for _ in range(80)]
    rows += [r + " tail" for r in rows[:8]] + rows[8:12]
    rows += [text(20) + "\nthis line repeats in many texts\n" + text(20) for _ in range(6)]
    rows += [text(25) + " " + bench[i % 3] for i in range(5)] + [None, "", "short"]
    toxic = []
    for _ in range(40):
        w = text(60).split()
        for _ in range(5):
            w[rng.randrange(60)] = rng.choice(["vile", "scum", "trash"])
        toxic.append(" ".join(w))
    every = rows + toxic
    docs = [(i, t, "en", f"src{min(i % 7, 3)}", len(t or "")) for i, t in enumerate(every)]
    spark.createDataFrame(docs, SCHEMA).write.parquet(f"{folder}/documents.parquet")
    labels = [(i, 1, int(i >= len(rows))) for i in range(len(every)) if i % 8]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    spark.createDataFrame(list(enumerate(bench)), "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    return len(rows), bench


def read(df):
    return {r.doc_id: r.text for r in df.collect()}


def test_stages(spark, tmp_path):
    d = str(tmp_path)
    n_clean, bench = tables(spark, d)
    docs = spark.read.parquet(f"{d}/documents.parquet")

    one = cp.toxicity(spark, docs, d)
    kept = read(one)
    assert one.columns == docs.columns and len([i for i in kept if i < n_clean]) >= n_clean - 2 and len([i for i in kept if i >= n_clean]) <= 8

    two = cp.line_dedup(spark, one, d)
    holders = collections.defaultdict(set)
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate(FOLD)
    for i, t in kept.items():
        for x in (t or "").split("\n"):
            holders[key(x)].add(i)
    want = {i: None if t is None else "\n".join(x for x in t.split("\n") if len(key(x)) < 10 or len(holders[key(x)]) < 2 or min(holders[key(x)]) == i) for i, t in kept.items()}
    assert read(two) == want and two.columns == docs.columns

    three = cp.near_duplicates(spark, two, d)
    sets = {}
    for i, t in want.items():
        w = (t or "").translate(FOLD).split()
        sets[i] = {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, j in itertools.combinations(sets, 2):
        if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
            a, b = top(i), top(j)
            root[max(a, b)] = min(a, b)
    want = {i: t for i, t in want.items() if top(i) == i}
    assert read(three) == want

    four = cp.decontamination(spark, three, d)
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    spans = {tuple(w[i : i + 10]) for w in map(str.split, bench) for i in range(len(w) - 9)}
    hit = lambda t: any(tuple(w[i : i + 10]) in spans for w in [word.findall((t or "").translate(FOLD))] for i in range(len(w) - 9))
    want = {i: t for i, t in want.items() if not hit(t)}
    assert read(four) == want

    uses = collections.Counter(r.doc_id for r in cp.mixing(spark, four, d).collect())
    assert set(uses) <= set(want) and max(uses.values()) <= 2
    # all of it once more in one go
    assert collections.Counter(r.doc_id for r in cp.run(spark, d).collect()) == uses
    again = collections.Counter(r.doc_id for r in mix(four.select("doc_id", "source", "text"), max_repeats=2.0).collect())
    assert again == uses
