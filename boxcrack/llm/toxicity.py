"""Toxicity: a linear classifier over character n-grams scaled by naive Bayes log-count ratios.

Features are the distinct character n-grams (3 to 5, lower-cased, hashed) of the whole text. From the labelled sample,
each feature gets its log-count ratio r between toxic and clean documents; the features with the strongest evidence are
kept, and a logistic regression is fitted on indicator values times r. Scoring adds weight times r over a document's
distinct features, so a text's length alone moves nothing.

Only labelled rows train, at most SAMPLE of them (a documented bound, taken by a hash of the id, alike at every size);
their texts are read where they lie, and the driver gets SELECT features and the sampled documents' selected ones.

Defined results: null and empty texts score as the bias alone; labels without a document, documents without a label and
null labels train nothing; an id labelled twice differently counts both ways; a sample of one class scores that class's
rate; empty tables give an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import for_python

#: Labelled rows that train at most.
SAMPLE = 12_000
SELECT = 3_000
HASH_BITS = 20
ORDERS = (3, 4, 5)
#: Characters hashed at once; longer texts go block by block.
BLOCK = 1 << 20
_PRIME = np.uint32(0x01000193)
_MIX = np.uint32(0x9E3779B1)


def features(text: str | None) -> np.ndarray:
    """Hashes of the text's character n-grams, with repeats."""
    t = f" {(text or '').lower()} "
    out = []
    widest = max(ORDERS)
    for k in range(0, len(t), BLOCK):
        c = np.frombuffer(t[k : k + BLOCK + widest - 1].encode("utf-32-le", "surrogatepass"), np.uint32)
        last = k + BLOCK >= len(t)
        h = np.zeros(len(c), np.uint32)
        for n in range(1, widest + 1):
            m = len(c) - n + 1
            if m <= 0:
                break
            h = h[:m] * _PRIME + c[n - 1 :]
            if n in ORDERS:
                x = (h ^ np.uint32(n)) * _MIX
                out.append((x if last else x[:BLOCK]) >> np.uint32(32 - HASH_BITS))
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def held(doc_id: str, modulus: int, remainder: int) -> Column:
    """Whether a row is held out by the CRC of its id."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string")), F.lit(modulus)) == remainder, F.lit(False))


def sample_labels(labels: DataFrame, label: str, modulus: int, remainder: int, most: int) -> DataFrame:
    """(doc_id, y) of at most `most` labelled rows that are not held out, chosen by a hash of the id."""
    rows = labels.where(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull() & ~held("doc_id", modulus, remainder))
    rows = rows.select("doc_id", F.col(label).cast("int").alias("y"), F.xxhash64("doc_id", F.lit(17)).alias("h"))
    return rows.orderBy("h", "doc_id", "y").limit(most).select("doc_id", "y")


def fit_logistic(rows: list[np.ndarray], scale: np.ndarray, y: np.ndarray, l2: float = 0.02, steps: int = 400) -> tuple[np.ndarray, float]:
    """Weights and bias for binary rows (arrays of feature numbers) whose features are scaled; by accelerated gradient."""
    d = len(scale)
    idx = np.concatenate(rows) if rows else np.zeros(0, np.int64)
    doc = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    n = len(rows)
    rate = min(max(y.mean(), 1e-3), 1 - 1e-3)
    w, b = np.zeros(d), float(np.log(rate / (1 - rate)))
    if y.min() == y.max():
        return w, b
    norm = np.bincount(doc, (scale**2)[idx], n).mean() + 1
    step = 4.0 / (norm * 4)
    v, vb, prev, pb = w.copy(), b, w.copy(), b
    for k in range(steps):
        z = np.bincount(doc, (scale * v)[idx], n) + vb
        g = 1 / (1 + np.exp(-np.clip(z, -30, 30))) - y
        gw = np.bincount(idx, g[doc], d) * scale / n + l2 / 100 * v
        w, b = v - step * gw, vb - step * 4 * g.mean()
        m = k / (k + 3)
        v, vb, prev, pb = w + m * (w - prev), b + m * (b - pb), w, b
    return w, b


def train(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, float]:
    """A weight for each hash bucket (mostly zero) and the bias."""
    spark = docs.sparkSession
    picked = sample_labels(labels, "toxic", 5, 0, SAMPLE)
    known = for_python(docs).select("doc_id", F.col("text").cast("string").alias("text")).join(F.broadcast(picked), "doc_id")

    def counts(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        df = np.zeros((2, 1 << HASH_BITS), np.int64)
        n = [0, 0]
        for b in batches:
            for t, y in zip(b["text"], b["y"], strict=True):
                df[y][np.unique(features(t))] += 1
                n[y] += 1
        at = np.flatnonzero(df.sum(0))
        yield pd.DataFrame({"f": np.r_[-1, at], "n0": np.r_[n[0], df[0][at]], "n1": np.r_[n[1], df[1][at]]})

    total = known.select("text", "y").mapInPandas(counts, "f int, n0 bigint, n1 bigint").groupBy("f").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    sizes = total.where("f = -1").first()
    n0, n1 = (sizes["n0"] or 0, sizes["n1"] or 0) if sizes else (0, 0)
    weights = np.zeros(1 << HASH_BITS, np.float32)
    if not n0 + n1:
        return weights, 0.0
    ratio = F.log((F.col("n1") + 1.0) / (n1 + 2.0)) - F.log((F.col("n0") + 1.0) / (n0 + 2.0))
    # How far the toxic count is from what the clean rate foretells, in standard deviations.
    spread = F.abs(F.col("n1") - F.col("n0") * (n1 / max(n0, 1))) / F.sqrt((F.col("n0") + F.col("n1")) * (n1 / (n0 + n1)) + 1.0)
    chosen = total.where("f >= 0 and n0 + n1 >= 4").select("f", ratio.alias("r"), spread.alias("s")).orderBy(F.desc("s"), "f").limit(SELECT).toPandas()
    number = np.full(1 << HASH_BITS, -1, np.int32)
    number[chosen["f"].to_numpy(np.int64)] = np.arange(len(chosen))
    shared = spark.sparkContext.broadcast(number)

    def rows(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            found = []
            for t in b["text"]:
                x = shared.value[features(t)]
                found.append(np.unique(x[x >= 0]).tolist())
            yield pd.DataFrame({"y": b["y"], "x": found})

    got = known.select("text", "y").mapInPandas(rows, "y int, x array<int>").toPandas()
    order = sorted(range(len(got)), key=lambda i: (got["y"][i], list(got["x"][i])))  # the same sum order in every run
    x = [np.asarray(got["x"][i], np.int64) for i in order]
    w, bias = fit_logistic(x, chosen["r"].to_numpy(), got["y"].to_numpy()[order].astype(float))
    weights[chosen["f"].to_numpy(np.int64)] = w * chosen["r"].to_numpy()
    shared.unpersist()
    return weights, bias


def score(docs: DataFrame, model: tuple[np.ndarray, float]) -> Column:
    """The probability of toxic for each text."""
    weights, bias = model
    at = np.flatnonzero(weights)
    sparse = for_python(docs).sparkSession.sparkContext.broadcast((at, weights[at]))

    @F.pandas_udf("double")
    def probability(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        w = np.zeros(1 << HASH_BITS, np.float32)
        w[sparse.value[0]] = sparse.value[1]
        on = w != 0
        for b in batches:
            out = np.empty(len(b))
            for i, t in enumerate(b):
                f = features(t)
                out[i] = w[np.unique(f[on[f]])].sum(dtype=np.float64)
            yield pd.Series(1 / (1 + np.exp(-np.clip(out + bias, -60, 60))))

    return probability(F.col("text").cast("string"))


def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for each document."""
    model = train(docs, labels)
    scored = docs.select("doc_id", held("doc_id", 5, 0).alias("held_out"), score(docs, model).alias("score"))
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
