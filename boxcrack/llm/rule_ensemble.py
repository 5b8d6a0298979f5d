"""Quality classifier: a sparse ensemble of conjunctive rules over text statistics.

Small boosted trees are grown on the statistics of a labelled sample; every path from a root to a node is one rule, a
conjunction of thresholds. A logistic regression with a lasso penalty weights the rules, most of them with zero, and
the rest is compiled into one Spark expression over the statistics, so scoring a corpus runs no Python.

Only labelled rows train, at most SAMPLE of them (a documented bound, by a hash of the id, alike at every size); the
driver gets their statistics, a few numbers a row.

Defined results: null and empty texts have zero statistics and a score like any other; labels without a document,
documents without a label and null labels train nothing; a sample of one class scores that class's rate; empty tables
give an empty result; extra columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.quality_rules import measure
from boxcrack.llm.toxicity import held, sample_labels

#: Labelled rows that train at most.
SAMPLE = 20_000
TREES, DEPTH, LEAF, CUTS, RATE = 24, 3, 15, 24, 0.4
LASSO = 0.001

#: Statistics that the trees see: expressions over the measurements.
STATISTICS = {
    "n_words": "cast(n_words as double)",
    "word_length": "word_chars / greatest(n_words, 1)",
    "symbol_share": "n_symbols / greatest(n_words, 1)",
    "bang_share": "n_bangs / greatest(n_words, 1)",
    "repeat_share": "n_repeat_words / greatest(n_words, 1)",
    "dup_line_share": "n_dup_lines / greatest(n_lines, 1)",
    "words_a_line": "n_words / greatest(n_lines, 1)",
    "distinct_share": "n_distinct / greatest(n_words, 1)",
    "capital_share": "n_capitals / greatest(word_chars, 1)",
    "digit_share": "n_digits / greatest(word_chars, 1)",
    "stop_share": "n_stops / greatest(n_words, 1)",
}


@dataclass(frozen=True)
class Rule:
    """A conjunction: for each statistic, values above low and at most high."""

    bounds: tuple[tuple[str, float, float], ...]

    def column(self) -> Column:
        test = F.lit(True)
        for name, low, high in self.bounds:
            if low > -np.inf:
                test = test & (F.col(name) > F.lit(float(low)))
            if high < np.inf:
                test = test & (F.col(name) <= F.lit(float(high)))
        return test

    def holds(self, x: dict[str, np.ndarray]) -> np.ndarray:
        out = None
        for name, low, high in self.bounds:
            part = (x[name] > low) & (x[name] <= high)
            out = part if out is None else out & part
        return out


@dataclass(frozen=True)
class Ensemble:
    rules: tuple[Rule, ...]
    weights: tuple[float, ...]
    bias: float

    def column(self) -> Column:
        """The probability of label 1, over a frame with the statistics."""
        z = F.lit(float(self.bias))
        for r, w in zip(self.rules, self.weights, strict=True):
            z = z + F.when(r.column(), F.lit(float(w))).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-z))

    def describe(self) -> list[tuple[float, str]]:
        """The weighted rules as text, strongest first."""
        say = lambda r: " and ".join(f"{lo:.4g} < {n} <= {hi:.4g}" for n, lo, hi in r.bounds)
        return sorted(((w, say(r)) for r, w in zip(self.rules, self.weights, strict=True)), key=lambda x: -abs(x[0]))


def statistics(docs: DataFrame) -> DataFrame:
    """The document's id and label columns that docs brings beside `text`, and the statistics of its text."""
    extra = {
        "n_distinct": F.size(F.array_distinct("w")),
        "n_capitals": F.regexp_count("t", F.lit("[A-Z]")),
        "n_digits": F.regexp_count("t", F.lit("[0-9]")),
        "n_stops": F.regexp_count("t", F.lit(r"[.,;:?]")),
    }
    m = measure(docs, extra)
    keep = [F.col(f"row.`{c}`").alias(c) for c in docs.columns if c != "text"]
    return m.select(*keep, *[F.expr(e).cast("double").alias(k) for k, e in STATISTICS.items()])


def grow(x: dict[str, np.ndarray], y: np.ndarray, seed: int = 7) -> list[Rule]:
    """Rules of all nodes of boosted trees on the logistic loss."""
    names = list(x)
    cuts = {k: np.unique(np.quantile(v, np.linspace(0, 1, CUTS + 2)[1:-1])) for k, v in x.items()}
    # Rare values hide from quantiles over all rows: add those of the rows that are not at the most common value.
    for k, v in x.items():
        rare = v[v > np.median(v)]
        if len(rare):
            cuts[k] = np.unique(np.r_[cuts[k], np.quantile(rare, np.linspace(0, 1, CUTS + 2)[:-1])])
    bins = {k: np.searchsorted(cuts[k], v, side="left") for k, v in x.items()}
    rng = np.random.default_rng(seed)
    margin = np.full(len(y), np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    rules: dict[Rule, None] = {}

    def split(rows: np.ndarray, g: np.ndarray, h: np.ndarray, pool: list[str]):
        best = (1e-9, None, None)
        sg, sh = g[rows].sum(), h[rows].sum()
        for k in pool:
            n = len(cuts[k]) + 1
            b = bins[k][rows]
            cg, ch, cn = (np.cumsum(np.bincount(b, v, n))[:-1] for v in (g[rows], h[rows], np.ones(len(rows))))
            ok = (cn >= LEAF) & (len(rows) - cn >= LEAF)
            gain = np.where(ok, cg**2 / (ch + 1) + (sg - cg) ** 2 / (sh - ch + 1) - sg**2 / (sh + 1), -1)
            if len(gain) and gain.max() > best[0]:
                best = (gain.max(), k, int(gain.argmax()))
        return best

    def node(rows, bounds, depth, g, h, pool, step):
        if bounds:
            rules[Rule(tuple(sorted((k, lo, hi) for k, (lo, hi) in bounds.items())))] = None
        _, k, c = split(rows, g, h, pool) if depth < DEPTH else (0, None, None)
        if k is None:
            step[rows] = -g[rows].sum() / (h[rows].sum() + 1)
            return
        at = float(cuts[k][c])
        low, high = bounds.get(k, (-np.inf, np.inf))
        left = bins[k][rows] <= c
        node(rows[left], bounds | {k: (low, min(high, at))}, depth + 1, g, h, pool, step)
        node(rows[~left], bounds | {k: (max(low, at), high)}, depth + 1, g, h, pool, step)

    for _ in range(TREES):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        pool = [names[i] for i in sorted(rng.choice(len(names), max(1, 2 * len(names) // 3), replace=False))]
        step = np.zeros(len(y))
        node(np.arange(len(y)), {}, 0, g, h, pool, step)
        margin = margin + RATE * step
    return list(rules)


def lasso(m: np.ndarray, y: np.ndarray, penalty: float, steps: int = 300) -> tuple[np.ndarray, float]:
    """Logistic regression with a lasso penalty on a 0-1 matrix, by accelerated proximal gradient."""
    n, d = m.shape
    w, b = np.zeros(d, np.float32), np.float32(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    u = np.ones(d, np.float32) / np.sqrt(max(d, 1))
    for _ in range(12):
        u = m.T @ (m @ u)
        u /= max(np.linalg.norm(u), 1e-12)
    step = 4.0 / (np.linalg.norm(m @ u) ** 2 / n + 1)
    v, vb, pw, pb = w.copy(), b, w.copy(), b
    for k in range(steps):
        r = (1 / (1 + np.exp(-np.clip(m @ v + vb, -30, 30))) - y).astype(np.float32)
        w = v - step * (m.T @ r) / n
        w = np.sign(w) * np.maximum(np.abs(w) - step * penalty, 0)
        b = vb - step * r.mean()
        f = k / (k + 3)
        v, vb, pw, pb = w + f * (w - pw), b + f * (b - pb), w, b
    return w, float(b)


def train(docs: DataFrame, labels: DataFrame) -> Ensemble:
    picked = sample_labels(labels, "quality", 4, 2, SAMPLE)
    known = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "y")
    got = statistics(known).toPandas()
    if not len(got):
        return Ensemble((), (), 0.0)
    got = got.sort_values(["doc_id", *STATISTICS], kind="stable")
    y = got["y"].to_numpy(float)
    rate = float(np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)))
    if y.min() == y.max():
        return Ensemble((), (), rate)
    x = {k: got[k].to_numpy(float) for k in STATISTICS}
    rules = grow(x, y)
    seen: dict[bytes, Rule] = {}
    for r in rules:  # of rules that hold for the same rows, the shortest
        key = np.packbits(r.holds(x)).tobytes()
        if key not in seen or len(r.bounds) < len(seen[key].bounds):
            seen[key] = r
    rules = list(seen.values())
    m = np.stack([r.holds(x) for r in rules], 1).astype(np.float32)
    w, b = lasso(m, y, LASSO)
    on = np.flatnonzero(np.abs(w) > 1e-4)
    return Ensemble(tuple(rules[i] for i in on), tuple(float(w[i]) for i in on), b)


def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for each document."""
    model = train(docs, labels)
    s = statistics(docs.select("doc_id", "text"))
    scored = s.select("doc_id", held("doc_id", 4, 2).alias("held_out"), model.column().alias("score"))
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
