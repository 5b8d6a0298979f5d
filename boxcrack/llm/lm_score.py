"""Stupid-backoff language-model scores: hash-partitioned count tables, joined to documents' n-grams by block.

Documents are packed into blocks of about BLOCK_BYTES where they are read, and the blocks stored, compressed. A block counts
its own n-grams of each order first, so that a frequent n-gram is one entry a block, and sends them to the count tables'
buckets (ranges of the n-gram's hash) as sorted arrays, of which only the differences travel. A bucket adds up what all
blocks have sent; joined back, each block learns the corpus count of every n-gram that it holds and sums the scores of its
documents. Blocks are cut by size alone and buckets by hash, so no document, however often it is repeated, and no n-gram,
however frequent, weighs on one task: an n-gram is one entry a block.

The score of a word is log(c(n-gram) / c(context)) where the n-gram was counted at least `least` times (the query: once,
up to three words; 2 leaves out n-grams that say nothing beyond their own document), else the factor's logarithm plus the score with a shorter context;
at the end log(c(word) / words). Keys are 64-bit hashes; unequal n-grams of one key would be counted together.

Defined results: words are lower-cased and split at ASCII white space; null, empty and wordless documents have no words,
log_score 0 and a null mean; words that a model of another corpus lacks score as counted half a time; repeated rows get
equal results each; empty tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import drop_stored, for_python, give_back, reads, small_batches, stored, text_of

ORDER, FACTOR, LEAST = 3, 0.4, 1
#: Bytes of text of a block, and n-grams of a bucket, about.
BLOCK_BYTES, BUCKET_GRAMS = 32 << 20, 1 << 20
#: Distinct words that a worker remembers the hashes of.
REMEMBER = 1 << 18

_ENTRIES = "block bigint, ord int, bucket int, keys binary, counts binary"
_TABLE = "ord int, bucket int, keys binary, counts binary"
_BLOCKS = "block bigint, bytes bigint, words bigint, ids array<string>, texts binary"


def _planes(values: np.ndarray) -> bytes:
    """Numbers as compressed planes of their bytes: the planes that are all but zero cost nothing."""
    return zstandard.compress(np.ascontiguousarray(values.view(np.uint8).reshape(len(values), -1).T).tobytes(), 1)


def _unplaned(data: bytes, kind: type) -> np.ndarray:
    raw = np.frombuffer(zstandard.decompress(data), np.uint8)
    return np.ascontiguousarray(raw.reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel()


def pack_keys(keys: np.ndarray) -> bytes:
    """Distinct keys in order, by their differences."""
    return _planes(np.diff(keys, prepend=np.uint64(0)))


def unpack_keys(data: bytes) -> np.ndarray:
    return np.cumsum(_unplaned(data, np.uint64), dtype=np.uint64)


def pack_counts(counts: np.ndarray) -> bytes:
    return _planes(counts.astype(np.uint32))


def unpack_counts(data: bytes) -> np.ndarray:
    return _unplaned(data, np.uint32)


class _Hashes(dict):
    """Hashes of words, remembered."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= REMEMBER:
            self.clear()
        h = self[word] = xxhash.xxh64_intdigest(word)
        return h


def word_keys(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts (lower-cased already) one after the other, and the number of words of each text."""
    known = _Hashes()
    words = [np.array([known[w] for w in t.split()], np.uint64) for t in texts]
    return np.concatenate([np.zeros(0, np.uint64), *words]), np.array([len(w) for w in words], np.int64)


def _grams(words: np.ndarray, sizes: np.ndarray, order: int) -> Iterator[tuple[int, np.ndarray]]:
    """(n, keys) of the n-grams of a block's documents, in the order of their words, for n = 1, 2, ..."""
    # Words from each one on to the end of its document: an n-gram begins where there are n.
    ahead = (np.repeat(np.cumsum(sizes), sizes) - np.arange(len(words))).astype(np.int32)
    keys = words
    for n in range(1, order + 1):
        if n > 1:  # across documents as well; those are left out below
            h = (keys[:-1] * np.uint64(0x9E3779B97F4A7C15)) ^ (keys[1:] + np.uint64(n))
            h ^= h >> np.uint64(32)
            h *= np.uint64(0xD6E8FEB86659FD93)
            h ^= h >> np.uint64(29)
            keys = h
        yield n, keys[ahead[: len(keys)] >= n]


def _slices(keys: np.ndarray, bits: int) -> Iterator[tuple[int, int, int]]:
    """(bucket, from, to) of the buckets that sorted keys touch."""
    if not bits:
        if len(keys):
            yield 0, 0, len(keys)
        return
    first = (keys >> np.uint64(64 - bits)).astype(np.int64)
    cuts = np.flatnonzero(np.diff(first)) + 1
    for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(keys)], strict=True):
        if a < b:
            yield int(first[a]), a, b


def blocks(docs: DataFrame) -> DataFrame:
    """(block, bytes, words, ids, texts): documents packed as they are read, stored; ids as text, texts lower-cased."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A window as wide as a block: documents that repeat others cost little.
        packer = zstandard.ZstdCompressor(compression_params=zstandard.ZstdCompressionParameters.from_level(9, window_log=25, enable_ldm=True))
        ids: list[str | None] = []
        texts: list[bytes] = []

        def block() -> pa.RecordBatch:
            sizes = np.array([len(t) for t in texts], np.int64)
            data = packer.compress(np.int64(len(texts)).tobytes() + sizes.tobytes() + b"".join(texts))
            words = sum(len(t.split()) for t in texts)
            row = [[uuid.uuid4().int >> 65], [int(sizes.sum())], [words], [list(ids)], [data]]
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.string()), pa.binary()]
            ids.clear(), texts.clear()
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(row, kinds, strict=True)], names=["block", "bytes", "words", "ids", "texts"])

        size = 0
        for b in batches:
            for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                ids.append(i)
                texts.append(("" if t is None else t).lower().encode("utf-8", "replace"))
                size += len(texts[-1])
                if size >= BLOCK_BYTES:
                    yield block()
                    size = 0
        if ids:
            yield block()
        give_back()

    # Ids travel as text: pandas would turn integers with nulls into floats.
    rows = docs.select(F.col("doc_id").cast("string").alias("doc_id"), docs["text"].cast("string").alias("text"))
    with small_batches(docs.sparkSession):
        return stored(rows.mapInArrow(pack, _BLOCKS), "uncompressed")


def unpack(data: bytes) -> list[bytes]:
    """The texts of a block."""
    raw = zstandard.decompress(data)
    n = int(np.frombuffer(raw[:8], np.int64)[0])
    ends = np.cumsum(np.frombuffer(raw[8 : 8 + 8 * n], np.int64)) + 8 + 8 * n
    return [raw[a:b] for a, b in zip([8 + 8 * n, *ends[:-1].tolist()], ends.tolist(), strict=False)]


def bucket_bits(packed: DataFrame) -> tuple[int, int]:
    """Bits of the hash that name a bucket, and words, of packed documents."""
    r = packed.agg(F.sum("bytes").alias("bytes"), F.sum("words").alias("words")).first()
    return max(0, math.ceil(math.log2(max(1, (r["bytes"] or 0) / 6 / BUCKET_GRAMS)))), r["words"] or 0


def entries(packed: DataFrame, bits: int, order: int) -> DataFrame:
    """(block, ord, bucket, keys, counts): each block's distinct n-grams, cut by bucket."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]
        for b in batches:
            for block, data in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                for n, grams in _grams(*word_keys(unpack(data.as_py())), order):
                    keys, counts = np.unique(grams, return_counts=True)
                    del grams
                    rows = [(block, n, bucket, pack_keys(keys[x:y]), pack_counts(counts[x:y])) for bucket, x, y in _slices(keys, bits)]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["block", "ord", "bucket", "keys", "counts"])
        give_back()

    return for_python(packed).select("block", "texts").mapInArrow(count, _ENTRIES)


def _summed(keys: list[bytes], counts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Distinct keys, their total counts, the place of every entry among them, and where each block's entries end."""
    parts = [unpack_keys(x) for x in keys]
    c = np.concatenate([unpack_counts(x) for x in counts])
    distinct, place = np.unique(np.concatenate(parts), return_inverse=True)
    return distinct, np.bincount(place, c, len(distinct)).astype(np.int64), place, np.cumsum([len(x) for x in parts])


@dataclass
class Model:
    """tables: (ord, bucket, keys, counts) of all n-grams of the corpus that are frequent enough; total: its words."""

    tables: DataFrame
    total: int
    bits: int
    order: int
    factor: float
    least: int

    def drop(self) -> None:
        drop_stored(self.tables)


def build(docs: DataFrame, order: int = ORDER, factor: float = FACTOR, least: int = LEAST) -> Model:
    """Count all n-grams up to the order over all documents."""
    packed = blocks(docs)
    bits, total = bucket_bits(packed)

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        n = int(pdf["ord"].iloc[0])
        keys, counts, _, _ = _summed(pdf["keys"].tolist(), pdf["counts"].tolist())
        keep = counts >= (least if n > 1 else 1)
        give_back()
        return pd.DataFrame([(n, int(pdf["bucket"].iloc[0]), keys[keep].tobytes(), counts[keep].tobytes())], columns=["ord", "bucket", "keys", "counts"])

    tables = stored(entries(packed, bits, order).groupBy("ord", "bucket").applyInPandas(add, _TABLE))
    drop_stored(packed)
    return Model(tables, total, bits, order, factor, least)


_COUNTS = "block bigint, ord int, bucket int, counts binary"


def _totals_of_corpus(found: DataFrame) -> DataFrame:
    """Corpus counts of each block's n-grams, when the blocks are the corpus."""

    def add(pdf: pd.DataFrame) -> pd.DataFrame:
        _, counts, place, ends = _summed(pdf["keys"].tolist(), pdf["counts"].tolist())
        each = counts.astype(np.uint32)[place]
        out = pdf[["block", "ord", "bucket"]].copy()
        out["counts"] = [pack_counts(x) for x in np.split(each, ends[:-1])]
        give_back()
        return out

    return found.groupBy("ord", "bucket").applyInPandas(add, _COUNTS)


def _totals_of_model(found: DataFrame, model: Model) -> DataFrame:
    """A model's counts of each block's n-grams; zero where it has none."""

    def look(asked: pd.DataFrame, table: pd.DataFrame) -> pd.DataFrame:
        out = asked[["block", "ord", "bucket"]].copy()
        k = np.frombuffer(table["keys"].iloc[0], np.uint64) if len(table) else np.zeros(0, np.uint64)
        c = np.frombuffer(table["counts"].iloc[0], np.int64) if len(table) else np.zeros(0, np.int64)
        got = []
        for x in asked["keys"]:
            want = unpack_keys(x)
            at = np.minimum(np.searchsorted(k, want), max(len(k) - 1, 0))
            got.append(pack_counts(np.where(k[at] == want, c[at], 0) if len(k) else np.zeros(len(want))))
        out["counts"] = got
        return out

    return found.groupBy("ord", "bucket").cogroup(model.tables.groupBy("ord", "bucket")).applyInPandas(look, _COUNTS)


def _scored(docs: DataFrame, packed: DataFrame, totals: DataFrame, total: int, order: int, factor: float, least: int) -> DataFrame:
    back = math.log(factor)

    def sums(rows: pd.DataFrame, counts: pd.DataFrame) -> pd.DataFrame:
        if not len(rows):
            return pd.DataFrame({"doc_id": [], "n_words": [], "log_score": [], "mean_log_score": []})
        words, sizes = word_keys(unpack(rows["texts"].iloc[0]))
        nth = (np.arange(len(words)) - np.repeat(np.cumsum(sizes) - sizes, sizes)).astype(np.int32)  # place in the document
        last = nth == np.repeat(sizes, sizes) - 1
        scores, shorter = None, None  # of each word with the context tried so far; counts of the n-grams one word shorter
        for n, grams in _grams(words, sizes, order):
            own = counts[counts["ord"] == n].sort_values("bucket")
            each = np.concatenate([np.zeros(0, np.uint32), *[unpack_counts(x) for x in own["counts"]]])
            place = grams.argsort()
            grams = grams[place]
            rank = np.cumsum(np.r_[False, grams[1:] != grams[:-1]][: len(grams)], dtype=np.int32)
            c = np.empty(len(grams), np.uint32)
            c[place] = each[rank]
            del grams, place, rank
            if n == 1:
                scores = np.log(np.where(c > 0, c, 0.5) / max(total, 1))
            else:
                # The n-grams end at the words from the n-th of each document on; the context of each ends one word before.
                ends = nth >= n - 1
                context = np.maximum(shorter[~last[nth >= n - 2]], 1)
                scores[ends] = np.where(c >= least, np.log(np.maximum(c, 1) / context), back + scores[ends])
            shorter = c
        upto = np.cumsum(sizes)
        out = [float(scores[b - n : b].sum()) if n else 0.0 for b, n in zip(upto.tolist(), sizes.tolist(), strict=True)]
        result = pd.DataFrame({"doc_id": list(rows["ids"].iloc[0]), "n_words": sizes, "log_score": out})
        result["mean_log_score"] = [s / n if n else None for s, n in zip(out, sizes.tolist(), strict=True)]
        give_back()
        return result

    out = packed.select("block", "ids", "texts").groupBy("block").cogroup(totals.groupBy("block")).applyInPandas(
        sums, "doc_id string, n_words bigint, log_score double, mean_log_score double"
    )
    return reads(out.withColumn("doc_id", F.col("doc_id").cast(docs.schema["doc_id"].dataType)), packed)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, n_words, log_score, mean_log_score) of each document by a model of any corpus."""
    packed = blocks(docs)
    totals = _totals_of_model(entries(packed, model.bits, model.order), model)
    return _scored(docs, packed, totals, model.total, model.order, model.factor, model.least)


def report(docs: DataFrame, order: int = ORDER, factor: float = FACTOR, least: int = LEAST) -> DataFrame:
    """Every document scored by a model of all documents, whose counts the blocks send and get in one exchange each."""
    packed = blocks(docs)
    bits, total = bucket_bits(packed)
    return _scored(docs, packed, _totals_of_corpus(entries(packed, bits, order)), total, order, factor, least)
