"""Personal data: exact base formats, and boosted trees over overlapping candidate spans. DataFrame functions only.

Base kinds are taken leftmost and without overlap by their formats, then validated. Beside them, generators
of high recall propose spans (bare phone-like numbers, identity numbers, written-out addresses, keys and
passwords, long addresses of hosts). Gradient-boosted trees of depth two score each proposal by its kind,
its format and its context. They learn from every proposal of the table: passing or failing a kind's validator is
the weak label, the validators' own outcome is no input. Proposals are counted by their features, each cut at its
quantiles over all of them (``CUTS`` at most), so that the driver boosts over counts of cut features, whose number
follows their variety and not the rows. Trees become nested CASE expressions, and each kind's threshold is the
lowest with the wanted precision among all its proposals; a kind without such a threshold adds nothing. Chosen
proposals are added where they overlap no base span; of proposals that overlap in a row the likelier stays.

Positions are code points, ends exclusive. The patterns match the plain ones of the contract; look-behinds
and fixed-width loops only keep their time linear. Steps over the matches of a text work on chunks of them, and
overlaps are found by halving, so a text with very many matches costs in proportion to them, or nearly.

Where nothing can be fitted (fewer than ``LEAST`` proposals, or all of one label), the weak label itself is the
score: proposals that pass their kind's validator are added with probability 1.

Edge cases: a null or empty text has no spans; equal scores prefer the earlier span; rows may repeat, and each
has its spans and is fitted on, whatever its id; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import functools
import operator

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tally.llm.common import entries_upto, let, stored

#: kind -> (pattern, a cheap test that any match passes), in the order of output.
BASE = {
    "email": (r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "@"),
    "ip": (r"(?:\G|(?<![0-9]))[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", r"[0-9]\.[0-9]"),
    "card": (r"[0-9](?:[0-9 -](?<![ -]{2})){11,}[0-9]", r"[0-9][0-9 -]{11}"),
    "phone": (r"\+[0-9][ ().0-9-]+[0-9]", r"\+[0-9]"),
}
#: Fewest proposals that trees are fitted to.
LEAST = 40
#: Places, at most, where trees may cut a feature; one of fewer values may be cut between any two of them.
CUTS = 64
#: Further generators: kind -> (pattern, cheap test).
MORE = {
    "phone": (r"(?<![0-9A-Za-z+])\(?[0-9]{2,4}\)?[ .-][0-9]{3}[ .-]?[0-9]{3,4}(?![0-9])", r"[0-9][ .-][0-9]{3}"),
    "ssn": (r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])", r"[0-9]-[0-9]{2}-[0-9]"),
    "email": (r"[A-Za-z0-9._%+-]{2,64}(?: at |\(at\)|\[at\]| \(at\) | \[at\] )[A-Za-z0-9-]{2,64}(?: dot |\(dot\)|\[dot\]| \(dot\) | \[dot\] )[A-Za-z]{2,10}", r" dot |\(dot\)|\[dot\]"),
    "secret": (r"(?:password|passwd|token|secret|api_key|apikey)[ \t]*[=:][ \t]*\"?[^\s\"]{6,}|(?<![A-Za-z0-9])[A-Z0-9]{16,}(?![A-Za-z0-9])", r"password|passwd|token|secret|api_?key|[A-Z0-9]{16}"),
    "ip": (r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){3,7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])", r"[0-9A-Fa-f]:[0-9A-Fa-f]{1,4}:"),
}
KINDS = ["email", "ip", "card", "phone", "ssn", "secret"]
FEATURES = [*(f"is_{k}" for k in KINDS), "size", "digits", "upper", "lower", "breaks", "dots", "plus", "at", "equals", "keyword", "edge", "groups", "lead", "head"]
#: v: the match; b, a: up to 24 code points before it and one behind it, as far as they are in no other match.
SPAN = "array<struct<kind:string,s:int,e:int,v:string,b:string,a:string>>"


#: Matches that one inner step takes: a step's result grows by copying, so chunks keep the copies few.
CHUNK = 128


def chunks(a: Column) -> Column:
    def cut(x):
        n = F.ceil(F.size(x) / F.lit(CHUNK)).cast("int")
        return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.slice(x, i * CHUNK + 1, F.lit(CHUNK))))

    return let(a, cut)


def found(text: Column, kind: str, pattern: str, guard: str) -> Column:
    """Spans of all matches, with what stands just before and behind them: gaps and matches alternate, so lengths give the places."""
    gaps = F.split(text, pattern, -1)
    zipped = let(gaps, lambda g: F.arrays_zip(g.alias("g"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"), F.slice(g, F.lit(2), F.size(g)).alias("n")))
    zipped = F.when(text.rlike(guard), zipped)

    def step(acc, z):
        begin = acc["at"] + F.length(z["g"])
        end = begin + F.coalesce(F.length(z["m"]), F.lit(0))
        span = F.struct(F.lit(kind).alias("kind"), begin.alias("s"), end.alias("e"), z["m"].alias("v"), F.substring(z["g"], -24, 24).alias("b"), F.substring(z["n"], 1, 1).alias("a"))
        return F.struct(end.alias("at"), F.when(z["m"].isNull(), acc["out"]).otherwise(F.concat(acc["out"], F.array(span))).alias("out"))

    none = F.array().cast(SPAN)
    first = F.array(F.struct(F.lit(0).alias("at"), none.alias("out")))
    on = lambda acc, c: F.concat(acc, F.array(F.aggregate(c, F.struct(F.element_at(acc, -1)["at"].alias("at"), none.alias("out")), step)))
    return F.coalesce(F.aggregate(chunks(zipped), first, on, lambda acc: F.flatten(F.transform(acc, lambda x: x["out"]))), none)


def digits(c: Column) -> Column:
    return F.regexp_replace(c, "[^0-9]", "")


def luhn(d: Column) -> Column:
    """Whether a string of digits has a valid check digit."""
    n = F.length(d)

    def add(total, i):
        v = F.substr(d, n - i, F.lit(1)).cast("int") * (F.lit(1) + i % 2)
        return total + v - F.when(v > 9, 9).otherwise(0)

    return F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0), add) % 10 == 0


def valid(kind: str, v: Column) -> Column:
    if kind == "ip":
        return v.rlike(r"^(?:0*(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])(?:\.|$)){4}$")
    if kind == "card":
        n = F.length(digits(v))
        return n.between(13, 19) & luhn(digits(v))
    if kind == "phone":
        return F.length(digits(v)).between(9, 15)
    return F.lit(True)


def passing(kind: str):
    return lambda c: valid(kind, c["v"])


def weak(kind: str, v: Column, base: bool) -> Column:
    """The weak label of a proposal: its kind's validator, or a strict form of its format."""
    if base:
        return valid(kind, v)
    d = digits(v)
    if kind == "phone":
        return F.length(d) == 10
    if kind == "ssn":
        return ~v.rlike("^(?:000|666|9)")
    if kind == "secret":
        return v.rlike("[=:]") | v.rlike("^AKIA[A-Z0-9]{16}$")
    return F.lit(True)


def described(c: Column) -> list[Column]:
    """Format and context features of a proposal (a validator's outcome is none of them)."""
    v = c["v"]
    less = lambda cls: F.length(v) - F.length(F.regexp_replace(v, cls, ""))
    before, after = F.coalesce(c["b"], F.lit("")), F.coalesce(c["a"], F.lit(""))
    values = [F.length(v), less("[0-9]"), less("[A-Z]"), less("[a-z]"), less("[ ()-]"), less("[.]"), less("[+]"), less("@"), less("[=:]"), before.rlike("(?i)call|phone|tel|mail|card|ssn|ip|key|password|token|secret").cast("int"), (after.rlike("^[A-Za-z0-9]") | before.rlike("[A-Za-z0-9]$")).cast("int"), F.size(F.split(v, "[ .()-]+")), F.length(F.regexp_extract(v, "^[+(]*([0-9]*)", 1)), F.coalesce(F.regexp_extract(v, "([0-9]{1,3})", 1).try_cast("int"), F.lit(-1))]
    values = [*((c["kind"] == k).cast("int") for k in KINDS), *values]
    return [x.cast("double").alias(n) for n, x in zip(FEATURES, values, strict=True)]


def proposals(text: Column, base: dict[str, Column]) -> Column:
    """All base matches, passing or not, and those of the further generators, with weak labels."""
    def labelled(kind, sure):
        return lambda c: F.struct(c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e"), c["v"].alias("v"), c["b"].alias("b"), c["a"].alias("a"), weak(kind, c["v"], sure).alias("y"), F.lit(sure).alias("base"))

    out = [F.transform(col, labelled(kind, True)) for kind, col in base.items()]
    out += [F.transform(found(text, kind, *how), labelled(kind, False)) for kind, how in MORE.items()]
    return F.concat(*out)


def boost(x: np.ndarray, y: np.ndarray, n: np.ndarray, rounds: int = 25, rate: float = 0.3, depth: int = 2) -> tuple[float, list]:
    """Logistic gradient boosting over rows of small integers, each counting n times; a tree is (feature, cut, left, right) or a leaf's value."""
    features, width = x.shape[1], int(x.max(initial=0)) + 1
    at = x.astype(np.int64) + width * np.arange(features)

    def grow(rows, g, h, level):
        whole, curve, count = g[rows].sum(), h[rows].sum(), n[rows].sum()
        leaf = rate * float(whole / (curve + 1.0))
        if level == 0 or count < 20:
            return leaf
        upto = lambda v: np.bincount(at[rows].ravel(), np.repeat(v[rows], features), features * width).reshape(features, width).cumsum(1)
        a, b, c = upto(g), upto(h), upto(n)
        gain = a**2 / (b + 1.0) + (whole - a) ** 2 / (curve - b + 1.0) - whole**2 / (curve + 1.0)
        gain[(c < 5) | (c > count - 5)] = 0
        f, cut = map(int, np.unravel_index(gain.argmax(), gain.shape))
        if gain[f, cut] <= 1e-6:
            return leaf
        left = x[rows, f] <= cut
        return (f, cut, grow(rows[left], g, h, level - 1), grow(rows[~left], g, h, level - 1))

    p = np.clip((y * n).sum() / n.sum(), 1e-3, 1 - 1e-3)
    bias = float(np.log(p / (1 - p)))
    score, trees = np.full(len(x), bias), []
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-score))
        trees.append(grow(np.arange(len(x)), n * (y - p), n * p * (1 - p), depth))
        score = score + value(trees[-1], x)
    return bias, trees


def value(tree, x: np.ndarray) -> np.ndarray:
    return np.where(x[:, tree[0]] <= tree[1], value(tree[2], x), value(tree[3], x)) if isinstance(tree, tuple) else np.full(len(x), tree)


def compiled(model: tuple[float, list], c: Column) -> Column:
    """The trees as nested CASE expressions over a struct with FEATURES."""

    def one(t):
        return F.when(c[FEATURES[t[0]]] <= t[1], one(t[2])).otherwise(one(t[3])) if isinstance(t, tuple) else F.lit(float(t))

    total = functools.reduce(operator.add, map(one, model[1]), F.lit(model[0]))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def described_docs(docs: DataFrame) -> DataFrame:
    """docs(doc_id, text) with base (validated spans by kind) and cands (proposals with weak labels)."""
    text = F.col("text")
    d = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    d = d.select("doc_id", "text", *(found(text, k, *p).alias(f"raw_{k}") for k, p in BASE.items()))
    raw = {k: F.col(f"raw_{k}") for k in BASE}
    return d.select("doc_id", *(F.filter(c, passing(k)).alias(f"base_{k}") for k, c in raw.items()), proposals(text, raw).alias("cands"))


def full(c: Column) -> Column:
    return F.struct(c["kind"].alias("kind"), c["s"].alias("s"), c["e"].alias("e"), c["y"].alias("y"), *described(c))


def threshold(p: np.ndarray, y: np.ndarray, n: np.ndarray, precision: float) -> float | None:
    """The lowest score, 0.5 at least, from which on the wanted share of rows that count n times is right; None if
    there is none. It lies half-way to the next lower score, where the last digits of a sum decide nothing."""
    v, at = np.unique(-p, return_inverse=True)
    good = np.flatnonzero(np.bincount(at, y * n).cumsum() >= precision * np.bincount(at, n).cumsum())
    if not len(good) or -v[0] < 0.5:
        return None
    return float(max(-(v[good[-1]] + v[good[-1] + 1]) / 2 if good[-1] + 1 < len(v) else 0.0, 0.5))


def counted(docs: DataFrame) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Where each feature may be cut; and of all proposals of docs the different (cut features, kind, label) with
    their counts: a row holds, for each feature, how many of its cuts are below the value."""
    # an inner explode would have every text described twice, to find those without a proposal first
    one = described_docs(docs).select(F.explode_outer("cands").alias("c")).filter("c IS NOT NULL")
    one = one.select(F.col("c.kind").alias("kind"), F.coalesce("c.y", F.lit(False)).alias("y"), *described(F.col("c")))
    rows = stored(one.groupBy("kind", "y", *FEATURES).agg(F.count("*").alias("n")), "pii-proposals")
    each = F.explode(F.array(*(F.struct(F.lit(i).alias("f"), F.col(c).alias("v")) for i, c in enumerate(FEATURES))))
    values: list[list] = [[] for _ in FEATURES]
    for f, v, n in sorted(rows.select(each.alias("x"), "n").groupBy("x.f", "x.v").agg(F.sum("n")).collect()):
        values[f].append((v, n))
    cuts = []
    for found_ in values:
        v, n = (np.array(a, float) for a in zip(*found_, strict=True)) if found_ else (np.zeros(0), np.zeros(0))
        if len(v) > CUTS + 1:
            v = np.append(np.unique(v[np.searchsorted(n.cumsum(), n.sum() * np.arange(1, CUTS + 1) / (CUTS + 1))]), np.inf)
        cuts.append(v[:-1])

    below = lambda f, c: F.size(F.filter(F.array(*(F.lit(float(v)) for v in c)), lambda v: v < F.col(f))) if len(c) else F.lit(0)
    t = rows.select("kind", "y", *(below(f, c).alias(f) for f, c in zip(FEATURES, cuts, strict=True)), "n").groupBy("kind", "y", *FEATURES).agg(F.sum("n").alias("n")).toPandas()
    t = t.sort_values(["kind", "y", *FEATURES])
    return cuts, t[FEATURES].to_numpy(np.uint8), t.kind.to_numpy(), t.y.to_numpy(float), t.n.to_numpy(float)


def fit(docs: DataFrame, precision: float = 0.9) -> tuple[tuple[float, list] | None, dict[str, float | None]]:
    """Trees, and thresholds by kind, from all proposals of docs; no trees where nothing can be fitted."""
    cuts, x, kind, y, n = counted(docs)
    if n.sum() < LEAST or y.min() == y.max():
        return None, {k: 1.0 for k in KINDS}
    bias, trees = boost(x, y, n)
    p = 1 / (1 + np.exp(-(bias + sum(value(t, x) for t in trees))))
    placed = lambda t: (t[0], float(cuts[t[0]][t[1]]), placed(t[2]), placed(t[3])) if isinstance(t, tuple) else t
    return (bias, [placed(t) for t in trees]), {k: threshold(p[kind == k], y[kind == k], n[kind == k], precision) if (kind == k).any() else None for k in KINDS}


ADDED = "array<struct<p:double,s:int,e:int,kind:string>>"


def apart(spans: Column) -> Column:
    """Of spans in order of their start, those that no likelier neighbour overlaps: the one at hand gives way only
    to a likelier one, and is kept when the next begins behind it."""
    none, nil = F.array().cast(ADDED), F.lit(None).cast(ADDED[6:-1])

    def step(acc, x):
        at = acc["at"]
        clear = at.isNull() | (x["s"] >= at["e"])
        kept = F.when(clear & at.isNotNull(), F.concat(acc["kept"], F.array(at))).otherwise(acc["kept"])
        return F.struct(kept.alias("kept"), F.when(clear | (x["p"] > at["p"]), x).otherwise(at).alias("at"))

    first = F.array(F.struct(none.alias("kept"), nil.alias("at")))
    on = lambda acc, c: F.concat(acc, F.array(F.aggregate(c, F.struct(none.alias("kept"), F.element_at(acc, -1)["at"].alias("at")), step)))
    end = lambda acc: F.concat(F.flatten(F.transform(acc, lambda x: x["kept"])), F.array_compact(F.array(F.element_at(acc, -1)["at"])))
    return F.coalesce(F.aggregate(chunks(spans), first, on, end), none)


def personal_data(docs: DataFrame, precision: float = 0.9) -> DataFrame:
    """(doc_id, base_<kind> spans, added spans with probability p) of every row."""
    docs = docs.select("doc_id", "text")
    model, least = fit(docs, precision)
    d = described_docs(docs)
    # what passed its validator is a base span already
    rest = d.withColumn("cands", F.filter("cands", lambda c: ~(c["base"] & F.coalesce(c["y"], F.lit(False)))))
    ends = rest.withColumns({f"ends_{k}": F.transform(f"base_{k}", lambda b: b["e"]) for k in BASE})

    def free(c):
        hit = F.lit(False)
        for k in BASE:  # spans of one kind do not overlap: only the first that ends behind c's start can meet it
            after = F.get(F.col(f"base_{k}"), entries_upto(F.col(f"ends_{k}"), c["s"]))
            hit = hit | F.coalesce(after["s"] < c["e"], F.lit(False))
        return ~hit

    ends = ends.withColumn("cands", F.transform(F.filter("cands", free), full))
    score = (lambda c: compiled(model, c)) if model else (lambda c: F.coalesce(c["y"], F.lit(False)).cast("double"))
    enough = F.lit(False)
    scored = F.transform("cands", lambda c: F.struct(score(c).alias("p"), c["s"].alias("s"), c["e"].alias("e"), c["kind"].alias("kind")))
    for_kind = lambda c: functools.reduce(lambda a, k: a | ((c["kind"] == k) & (c["p"] >= least[k])), [k for k in KINDS if least[k] is not None], enough)
    d = ends.withColumn("chosen", F.filter(scored, for_kind))
    place = lambda c: F.struct(c["s"].alias("s"), (-c["p"]).alias("q"), c["e"].alias("e"), c["kind"].alias("kind"))
    back = lambda c: F.struct((-c["q"]).alias("p"), c["s"].alias("s"), c["e"].alias("e"), c["kind"].alias("kind"))
    d = d.withColumn("chosen", F.transform(F.array_sort(F.transform("chosen", place)), back))
    return d.select("doc_id", *(f"base_{k}" for k in BASE), apart(F.col("chosen")).cast(ADDED).alias("added"))


def listed(spans: Column) -> Column:
    return F.transform(spans, lambda c: F.concat_ws(":", c["kind"], c["s"].cast("string"), c["e"].cast("string")))
