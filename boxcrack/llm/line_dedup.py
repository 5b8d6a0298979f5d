"""Line dedup by content-defined chunks of lines.

A polynomial hash rolls over the hashes of the lines; a line after which its value over the last SEAM lines is zero modulo
EACH ends a chunk. So boundaries depend on the lines right before them only and move with them when text is inserted
earlier. Chunks of LEAST words or more that several documents hold stay in the document of smallest id and go everywhere
else; within a document all but the first copy go.

The first and last chunk of a shared passage depend on the lines around it, and a passage may be one long line. So two
further kinds of chunks have boundaries of their own: from each line on, and up to each line, the shortest stretch of whole
lines with RUN words or more. They depend on nothing outside them, and those inside a passage cover it: its first RUN words
by the one from its first line on, its last by the one up to its last line, any line between by the one that starts there.
So every repeated stretch of lines of RUN words or more goes whole, whatever its lines' lengths and neighbours.

Chunks are first compared by 128-bit keys of their lines' hashes; keys are small, and texts travel once, to meet the ranges
that have a key seen more than once. The byte comparison follows on those ranges: every line hash in them must belong to
one line, byte by byte, and every key to one sequence of line hashes. If ever one does not, all is done again with other
hashes, so no copy is lost and nothing else goes.

Counts are pre-aggregated before each shuffle. Keys with a large share of all occurrences are joined by broadcast (there
are at most HOT of them by definition), so no task receives a common passage's occurrences together.

Defined results: null texts stay null and have no lines; empty and wordless lines belong to the chunk around them and
chunks of few words never go; rows of equal id count as one document (each keeps the chunk), rows without an id as
well; an empty table gives an empty result; extra columns pass through.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import column, cut, doc_key, drop_stored, fresh, give_back, let, reads, small_batches, stored

#: Lines that the rolling hash covers, and lines of a chunk on average.
SEAM, EACH = 3, 4
#: Words of a chunk that can go, and of a stretch that goes wherever its boundaries are.
LEAST, RUN = 10, 50
#: Keys with at least this share of all occurrences of repeated chunks count as hot: at most HOT of them.
HOT = 2000
#: Bytes of text whose chunks are found at once.
SLICE = 4 << 20

_BASE = 0x9E3779B97F4A7C15


def _prefix(seed: int) -> str:
    """What is put before a line for its hash: nothing at first, other hashes where two lines once had the same."""
    return f"{seed}:" if seed else ""


def ranges_of(texts: list[bytes | None], seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, bytes]:
    """(text, first line, lines, again, keys of 16 bytes each) of all chunks of texts, in order.

    again: a copy of an earlier chunk of the same text that begins after that one's end.
    """
    import xxhash

    digest, pre = xxhash.xxh64_intdigest, _prefix(seed).encode()
    hashes, words, counts = [], [], []
    for t in texts:
        lines = [] if t is None else t.split(b"\n")
        counts.append(len(lines))
        hashes.extend([digest(pre + x, 42) for x in lines])
        words.extend([len(x.split()) for x in lines])
    h, w = np.array(hashes, np.uint64), np.array(words, np.int64)
    ends = np.cumsum(counts, dtype=np.int64)
    begin, end = np.repeat(ends - counts, counts), np.repeat(ends, counts)  # of the text that a line is in
    at, upto = np.arange(len(h)), np.r_[0, np.cumsum(w)]
    roll = h.copy()
    for k in range(1, SEAM):
        roll += np.where(at - k >= begin, np.roll(h, k), np.uint64(0)) * np.uint64(pow(_BASE, k, 1 << 64))
    roll = (roll ^ roll >> np.uint64(29)) * np.uint64(0xD6E8FEB86659FD93) >> np.uint64(32)
    last = np.flatnonzero((roll % np.uint64(EACH) == 0) | (at + 1 == end))
    first = np.r_[0, last[:-1] + 1] if len(last) else last
    enough = upto[last + 1] - upto[first] >= LEAST
    found = [(first[enough], last[enough] + 1)]
    spoken = np.flatnonzero(w > 0)
    e = np.searchsorted(upto, upto[spoken] + RUN)
    inside = e <= end[spoken]
    found.append((spoken[inside], e[inside]))
    a = np.searchsorted(upto, upto[spoken + 1] - RUN, side="right") - 1
    inside = a >= begin[spoken]
    found.append((a[inside], spoken[inside] + 1))
    both = np.unique(np.concatenate([a for a, _ in found]) << 32 | np.concatenate([e - a for a, e in found]))
    a, n = both >> 32, both & 0xFFFFFFFF
    owner = np.repeat(np.arange(len(counts)), counts)[a] if len(a) else a
    view, whole = memoryview(h.tobytes()), xxhash.xxh3_128_digest
    keys = [whole(view[8 * i : 8 * (i + k)]) for i, k in zip(a.tolist(), n.tolist(), strict=True)]
    again, ended, text = [], {}, -1
    for t, i, k, key in zip(owner.tolist(), a.tolist(), n.tolist(), keys, strict=True):
        if t != text:
            ended, text = {}, t
        again.append(i >= ended.setdefault(key, i + k))
    return owner, a - begin[a] if len(a) else a, n, np.array(again, bool), b"".join(keys)


def occurrences(docs: DataFrame, seed: int = 0) -> DataFrame:
    """(doc_id, th, k1, k2, first, n, again): a row for each chunk of each document."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(2).cast(pa.large_binary())
            sizes = np.cumsum(pa.compute.fill_null(pa.compute.binary_length(texts), 0).to_numpy(zero_copy_only=False))
            cuts = np.searchsorted(sizes, np.arange(SLICE, (sizes[-1] if len(sizes) else 0) + SLICE, SLICE)) + 1
            for x, y in zip([0, *cuts.tolist()], cuts.tolist(), strict=False):
                if x >= len(b):
                    break
                owner, first, n, again, keys = ranges_of(texts.slice(x, y - x).to_pylist(), seed)
                k = np.frombuffer(keys, np.int64).reshape(-1, 2)
                docs_of = pa.array(owner + x)
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).take(docs_of), b.column(1).take(docs_of), pa.array(k[:, 0]), pa.array(k[:, 1]),
                     pa.array(first, pa.int32()), pa.array(n, pa.int32()), pa.array(again)],
                    names=["doc_id", "th", "k1", "k2", "first", "n", "again"])
        give_back()

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select(*doc_key(), docs["text"].cast("string").alias("text")).mapInArrow(
        find, f"doc_id {kind}, th bigint, k1 bigint, k2 bigint, first int, n int, again boolean")


def repeated(occ: DataFrame) -> DataFrame:
    """(k1, k2, keep, occurrences) of every key that occurs more than once; keep: the document where its chunk stays."""
    return occ.groupBy("k1", "k2").agg(F.min("doc_id").alias("keep"), F.count(F.lit(1)).alias("occurrences")).where("occurrences > 1")


def found_in(occ: DataFrame) -> DataFrame:
    """(doc_id, th, found): the ranges of each document with a key seen more than once; gone: it goes here."""
    same = cut(repeated(occ))
    total = same.agg(F.sum("occurrences")).first()[0] or 0
    share = F.col("occurrences") * HOT
    hot = F.broadcast(same.where(share >= total).drop("occurrences"))
    both = occ.join(hot, ["k1", "k2"]).unionByName(occ.join(hot.drop("keep"), ["k1", "k2"], "left_anti").join(same.where(share < total).drop("occurrences"), ["k1", "k2"]))
    gone = F.col("again") | ~F.col("doc_id").eqNullSafe(F.col("keep"))
    return both.groupBy("doc_id", "th").agg(F.collect_set(F.struct("first", "n", gone.alias("gone"), "k1", "k2")).alias("found"))


def _lines(text: Column) -> Column:
    return F.split(text, "\n", -1)


def _places(ranges: Column) -> Column:
    """The numbers of the lines of all ranges, each once."""
    return F.array_distinct(F.flatten(F.transform(ranges, lambda x: F.sequence(x["first"], x["first"] + x["n"] - 1))))


def collided(marked: DataFrame, found: str, seed: int = 0) -> bool:
    """Whether two different lines of the ranges have one hash, or two sequences of line hashes one key."""
    some = marked.where(F.col(found).isNotNull()).select(F.col("text").alias("t"), F.col(found).alias("f"))
    of = lambda line: F.xxhash64(F.concat(F.lit(_prefix(seed)), line))
    lines = some.select(F.explode(let(_lines(F.col("t")), lambda x: F.transform(_places(F.col("f")), lambda i: F.get(x, i)))).alias("line"))
    if lines.select(of(F.col("line")).alias("h"), "line").distinct().groupBy("h").count().where("count > 1").head(1):
        return True
    sequences = let(F.transform(_lines(F.col("t")), of), lambda x: F.transform("f", lambda r: F.struct(r["k1"].alias("k1"), r["k2"].alias("k2"), F.slice(x, r["first"] + 1, r["n"]).alias("s"))))
    return bool(some.select(F.inline(sequences)).distinct().groupBy("k1", "k2").count().where("count > 1").head(1))


def marked(docs: DataFrame) -> tuple[DataFrame, str]:
    """docs, stored, with the ranges found in each (null: none), and the name of that column."""
    name, h = fresh(docs, "found"), fresh(docs, "th")
    keyed = docs.withColumn(h, F.xxhash64(F.coalesce(docs["text"].cast("string"), F.lit(""))))
    d2, h2, f2 = (fresh(keyed, x) for x in ("found_id", "found_th", "found_ranges"))
    for seed in itertools.count():
        with small_batches(docs.sparkSession):
            occ = stored(occurrences(docs, seed))
        r = found_in(occ).select(F.col("doc_id").alias(d2), F.col("th").alias(h2), F.col("found").alias(f2))
        out = stored(keyed.join(r, F.col("doc_id").eqNullSafe(F.col(d2)) & (F.col(h) == F.col(h2)), "left").select(
            *[column(c) for c in docs.columns], F.col(f2).alias(name)), "zstd")
        drop_stored(occ)
        if not collided(out, name, seed):
            return out, name
        drop_stored(out)


def _gone(found: str) -> Column:
    return F.sort_array(_places(F.filter(F.coalesce(F.col(found), F.array()), lambda x: x["gone"])))


def _left(text: Column, gone: Column) -> Column:
    """The text without the lines that go."""
    kept = lambda lines: F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
    return F.when(F.size(gone) == 0, text).otherwise(let(_lines(text), lambda x: F.array_join(F.transform(kept(x), lambda i: F.get(x, i)), "\n")))


def cleaned(docs: DataFrame) -> DataFrame:
    """The documents with repeated chunks taken out of their texts; all other columns as they are."""
    j, found = marked(docs)
    out = j.select(*[_left(F.col("text").cast("string"), _gone(found)).alias(c) if c == "text" else column(c) for c in docs.columns])
    return reads(out, j)


def report(docs: DataFrame) -> DataFrame:
    """doc_id, n_lines, n_removed (lines), removed_lines (first-last ranges, comma-joined), text_sha256 of what stays."""
    j, found = marked(docs.select("doc_id", docs["text"].cast("string").alias("text")))
    text = F.col("text")

    def ranges(g: Column) -> Column:
        ends = F.filter(g, lambda x, i: ~F.coalesce(F.get(g, i + 1) == x + 1, F.lit(False)))
        return let(ends, lambda e: F.transform(F.filter(g, lambda x, i: (i == 0) | (F.get(g, i - 1) != x - 1)), lambda x, i: F.concat_ws("-", x, F.get(e, i))))

    out = j.select(
        "doc_id", F.when(text.isNull(), 0).otherwise(F.size(_lines(text))).cast("long").alias("n_lines"),
        F.size(_gone(found)).cast("long").alias("n_removed"), F.array_join(let(_gone(found), ranges), ",").alias("removed_lines"),
        F.sha2(F.coalesce(_left(text, _gone(found)), F.lit("")), 256).alias("text_sha256"),
    )
    return reads(out, j)
