"""Added spans of personal data against planted ones, and texts with very many matches."""

import random
import time

from tally.llm import pii

DOCS = "doc_id bigint, text string"


def test_recall_and_precision_of_added_spans_by_kind(spark):
    rng = random.Random(23)
    word = lambda: "".join(rng.choices("abcdefghijklmnop", k=rng.randint(2, 9)))
    d = lambda n: "".join(rng.choices("123456789", k=n))
    make = {
        "ssn": lambda: f"{rng.randint(100, 665)}-{d(2)}-{d(4)}",
        "phone": lambda: f"({d(3)}) {d(3)}-{d(4)}",
        "email": lambda: f"{word()} at {word()} dot com",
        "secret": lambda: f"password={word()}{d(4)}{word()}",
        "ip": lambda: ":".join("%04x" % rng.randrange(1 << 16) for _ in range(8)),
    }
    # look like them, but are no such thing
    near = [lambda: f"{d(4)}-{d(2)}-{d(2)}", lambda: f"000-{d(2)}-{d(4)}", lambda: f"{d(2)}:{d(2)}:{d(2)}", lambda: f"meet at {word()}", lambda: f"v{d(1)}.{d(1)}.{d(1)}"]
    rows, planted = [], []
    for i in range(600):
        parts, at = [], {}
        for _ in range(rng.randint(1, 4)):
            parts.append(" ".join(word() for _ in range(rng.randint(3, 12))))
            kind = rng.choice([*make, None])
            text = make[kind]() if kind else rng.choice(near)()
            s = sum(len(p) + 3 for p in parts)
            if kind:
                at[(s, s + len(text))] = kind
            parts.append(text)
        rows.append((i, " , ".join(parts)))
        planted.append(at)
    got = {r.doc_id: {(x.s, x.e): x.kind for x in r.added} for r in pii.personal_data(spark.createDataFrame(rows, DOCS)).collect()}
    for kind in make:
        want = {(i, k) for i, at in enumerate(planted) for k, v in at.items() if v == kind}
        have = {(i, k) for i, at in got.items() for k, v in at.items() if v == kind}
        met = {(i, (s, e)) for i, (s, e) in want if any(a < e and s < b for j, (a, b) in have if j == i)}
        right = {(j, (a, b)) for j, (a, b) in have if any(a < e and s < b for i, (s, e) in want if i == j)}
        assert len(met) >= 0.9 * len(want) and len(right) >= 0.9 * len(have), (kind, len(want), len(have), len(met))


def test_very_many_matches_in_one_text(spark):
    n = 20_000
    text = "".join(f"user{i}@host{i}.org password=abcdef{i} " for i in range(n))
    docs = spark.createDataFrame([(1, text), (1, text), (2, None)], DOCS)
    t = time.time()
    got = pii.personal_data(docs).selectExpr("doc_id", "size(base_email) AS n", "size(added) AS m", "get(base_email, 19999).s AS last", "get(added, 19999).s AS more").collect()
    assert time.time() - t < 100
    assert [(r.n, r.m) for r in got if r.doc_id == 1] == [(n, n)] * 2
    assert {r["last"] for r in got if r.doc_id == 1} == {text.index("user19999@")} and {r.more for r in got if r.doc_id == 1} == {text.index("password=abcdef19999")}


def test_added_spans_do_not_overlap(spark):
    rows = [(i, f"token=123-45-67{i:02d} 10.0.0.{i} call 486-555-35{i:02d} password: {i}23-45-6789") for i in range(60)]
    for r in pii.personal_data(spark.createDataFrame(rows, DOCS)).collect():
        spans = sorted([(x.s, x.e) for k in pii.BASE for x in r[f"base_{k}"]] + [(x.s, x.e) for x in r.added])
        added = sorted((x.s, x.e) for x in r.added)
        assert all(a[1] <= b[0] for a, b in zip(added, added[1:])) and len(spans) >= len(added) + 1
        assert not any(a < e and s < b for s, e in added for k in pii.BASE for a, b in ((x.s, x.e) for x in r[f"base_{k}"]))
