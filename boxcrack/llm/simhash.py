"""SimHash near-duplicates through a byte-position inverted index with count filtering.

Fingerprints have 64 bits, that is eight positional bytes. Two that differ in at most BITS bits share at least 8 - BITS of
the bytes at their positions. Single bytes have lists as long as a 256th of the corpus, so a posting is a set of 8 - BITS
positions with their bytes (48 bits for 2): its lists stay short at any number of fingerprints, but for groups of near
copies. The tally of a pair is the number of lists that it is on, which tells how many positional bytes it shares; pairs
that reach the guaranteed minimum are verified bit by bit.

Copies share a fingerprint and enter the index once. Lists longer than LIST (dense groups of near copies) are not paired
off: their fingerprints meet exactly, and in proportion to their number, at the points within one bit of each (two
fingerprints are within two bits if and only if such neighbourhoods meet, and all that meet at a point are within two
bits of each other), and link to the smallest one there. Components contract these links by stars.

keep_one() has the bar of a stage on word shingles: five words and a similarity of 0.8. Fingerprints of such pairs differ in
some ten bits, beyond what any index on 64 bits reaches, so candidates also come from the same kind of index over other
positional values: the least shingle hashes of BANDS x ROWS permutations, whose values agree at a position with the
similarity as probability; a posting is ROWS positions together. Every candidate pair is verified on its texts.

Defined results: null, empty and wordless texts have fingerprint zero, which links like any other; fewer words than a
shingle make one shingle; component ids ignore null ids (a component of nothing else has a null id); repeated rows each
get a row of groups(), and keep_one() keeps one of them; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxcrack.llm.common import column, cut, doc_key, drop_read, drop_stored, for_python, fresh, give_back, reads, small, small_batches, stored, text_of
from boxcrack.llm.components import components

SHINGLE, SEED, BITS = 3, 42, 2
#: Members that an index list pairs off; longer lists go by neighbourhoods.
LIST = 16
#: Shingles whose bits are counted at once.
CHUNK = 1 << 17


def fingerprints_of(texts: list[str | None]) -> np.ndarray:
    """Fingerprints (as signed longs) of texts."""
    import xxhash

    digest = xxhash.xxh64_intdigest
    out = np.zeros(len(texts), np.uint64)
    hashes: list[int] = []
    owner: list[int] = []
    sizes: list[int] = []

    def bits() -> np.ndarray:
        h = np.array(hashes, np.uint64).byteswap()  # most significant byte first
        b = np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1)
        return np.add.reduceat(b, np.r_[0, np.cumsum(sizes)[:-1]], axis=0, dtype=np.int64)

    def close() -> None:
        if not hashes:
            return
        on = bits() * 2 > np.array(sizes)[:, None]
        out[owner] = np.packbits(on, axis=1).view(np.uint64).ravel().byteswap()
        hashes.clear(), owner.clear(), sizes.clear()

    for i, t in enumerate(texts):
        words = ("" if t is None else t).encode("utf-8", "replace").lower().split()
        if not words:
            continue
        line = b" ".join(words)
        ends = np.cumsum([len(w) + 1 for w in words]) - 1
        first = np.r_[0, ends[:-1] + 1]
        if len(words) < SHINGLE:
            first, ends = first[:1], ends[-1:]
        else:
            first, ends = first[: 1 - SHINGLE], ends[SHINGLE - 1 :]
        n = len(first)
        if n > CHUNK:  # a very long text: its counts are added up chunk by chunk
            close()
            total = np.zeros(64, np.int64)
            for k in range(0, n, CHUNK):
                hashes.extend([digest(line[a:b], SEED) for a, b in zip(first[k:k + CHUNK].tolist(), ends[k:k + CHUNK].tolist(), strict=True)])
                sizes.append(len(hashes))
                total += bits()[0]
                hashes.clear(), sizes.clear()
            out[i] = np.packbits(total * 2 > n).view(np.uint64)[0].byteswap()
            continue
        hashes.extend([digest(line[a:b], SEED) for a, b in zip(first.tolist(), ends.tolist(), strict=True)])
        owner.append(i)
        sizes.append(n)
        if len(hashes) >= CHUNK:
            close()
    close()
    return out.view(np.int64)


def fingerprints(docs: DataFrame, *, keyed: bool = False) -> DataFrame:
    """(doc_id, fp), and with keyed the hash th of the text between them."""

    @F.pandas_udf("bigint")
    def fingerprint(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for b in batches:
            yield pd.Series(fingerprints_of(b.tolist()))
        give_back()

    return for_python(docs).select(*doc_key()[: 2 if keyed else 1], fingerprint(docs["text"].cast("string")).alias("fp"))


def postings(fps: DataFrame, bits: int = BITS) -> DataFrame:
    """(list, fp): the lists of each fingerprint, one for each set of 8 - bits positions; a list's key holds their bytes."""
    sets = list(combinations(range(8), 8 - bits))
    whole = lambda places: sum(255 << 8 * j for j in places)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    keys = [F.struct(F.lit(k).alias("k"), F.col("fp").bitwiseAND(F.lit(signed(whole(x))).cast("long")).alias("v")) for k, x in enumerate(sets)]
    return fps.select("fp", F.explode(F.array(*keys)).alias("list"))


def links(fps: DataFrame, bits: int = BITS) -> DataFrame:
    """(a, b): links between distinct fingerprints that connect exactly those within `bits` (at most 2) bits of each other."""
    lists = postings(fps, bits)
    dense = small(cut(lists.groupBy("list").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > LIST).select("list")))
    short = lists.join(dense, "list", "left_anti")
    pairs = short.select("list", F.col("fp").alias("a")).join(short.select("list", F.col("fp").alias("b")), "list").where("b < a")
    tally = pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("lists"))
    # A pair that shares s positional bytes is on as many lists as there are ways to choose 8 - bits of them (fewer where
    # some were dense).
    shared = F.lit(8 - bits)
    for s in range(9 - bits, 8):
        shared = F.when(F.col("lists") > comb(s - 1, 8 - bits), s).otherwise(shared)
    differ = F.bit_count(F.col("a").bitwiseXOR(F.col("b")))
    near = tally.where((shared >= 8 - bits) & (differ <= bits)).select("a", "b")
    crowd = cut(lists.join(dense, "list", "left_semi").select("fp").distinct())
    flips = [F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(1 << j if j < 63 else -(1 << 63)).cast("long")) for j in range(64)]]
    ball = crowd.select("fp", F.explode(F.array(*flips)).alias("point"))
    meet = ball.groupBy("point").agg(F.min("fp").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1")
    around = ball.join(meet, "point").where("fp > b").where(F.bit_count(F.col("fp").bitwiseXOR(F.col("b"))) <= bits).select(F.col("fp").alias("a"), "b")
    return near.unionByName(around).distinct()


def rooted(fps: DataFrame) -> DataFrame:
    """(fp, root) of each of the distinct fingerprints: root is the smallest one that it is linked to, itself included."""
    roots = components(links(fps))
    out = cut(fps.join(roots, fps["fp"] == roots["node"], "left").select("fp", F.coalesce("root", "fp").alias("root")))
    drop_read(roots)
    return out


def labelled(fps: DataFrame) -> DataFrame:
    """(fp, component_id) of each distinct fingerprint; fps: (doc_id, fp), one row a document."""
    distinct = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("d")))
    known = distinct.join(rooted(distinct.select("fp")).withColumnRenamed("fp", "f"), F.col("fp") == F.col("f")).select("fp", "d", "root")
    ids = known.groupBy("root").agg(F.min("d").alias("component_id"))
    return known.select("fp", F.col("root").alias("r")).join(ids, F.col("r") == F.col("root")).select("fp", "component_id")


def groups(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, component_id) of each document."""
    fps = cut(fingerprints(docs))
    ids = labelled(fps).select(F.col("fp").alias("f"), "component_id")
    return fps.join(ids, F.col("fp") == F.col("f")).select(
        "doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id"
    )


WORDS, SIMILARITY = 5, 0.8
#: Positional values: a pair of similarity s meets on some list with probability 1 - (1 - s^ROWS)^BANDS, 0.998 at 0.8.
BANDS, ROWS = 16, 5
#: Texts of a list that are compared all with each other; two and a half pairs a text.
FEW = 6


def shingle_hashes(text: str | None, words: int = WORDS) -> np.ndarray:
    """Hashes of the word shingles of a text (fewer words: the whole sequence), repeats included."""
    import xxhash

    w = ("" if text is None else text).encode("utf-8", "replace").lower().split()
    if not w:
        return np.zeros(0, np.uint64)
    h = np.array([xxhash.xxh3_64_intdigest(x) for x in w], np.uint64)
    n = min(words, len(w))
    out = np.zeros(len(w) - n + 1, np.uint64)
    for k in range(n):
        out = out * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(out)]
        out ^= out >> np.uint64(31)
    return out * np.uint64(0xD6E8FEB86659FD93)


def signatures_of(texts: list[str | None], words: int = WORDS) -> tuple[np.ndarray, list[list[int] | None]]:
    """Fingerprints, and the list keys of each text: one for each band of ROWS least hashes (none for wordless texts)."""
    salts = np.random.default_rng(SEED).integers(1, 1 << 63, BANDS * ROWS, dtype=np.uint64) | np.uint64(1)
    fps, bands = np.zeros(len(texts), np.uint64), []
    for i, t in enumerate(texts):
        h = shingle_hashes(t, words)
        if not len(h):
            bands.append(None)
            continue
        ones = sum(np.unpackbits(part.byteswap().view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64) for part in np.array_split(h, -(-len(h) // CHUNK)))
        fps[i] = np.packbits(ones * 2 > len(h)).view(np.uint64)[0].byteswap()
        least = np.array([(h * s).min() for s in salts])
        key = np.arange(BANDS, dtype=np.uint64) + np.uint64(SEED)
        for r in range(ROWS):
            key = (key ^ least[r::ROWS]) * np.uint64(0x9E3779B97F4A7C15)
            key ^= key >> np.uint64(29)
        bands.append(key.view(np.int64).tolist())
    return fps.view(np.int64), bands


def similarity_of(a: str, b: str, words: int = WORDS) -> float:
    """Share of distinct word shingles of either text that both have, compared as texts; wordless texts are alike."""
    def shingles(t: str) -> set:
        w = ("" if t is None else t).encode("utf-8", "replace").lower().split()
        return {tuple(w[k : k + words]) for k in range(max(1, len(w) - words + 1))}

    x, y = shingles(a), shingles(b)
    return len(x & y) / len(x | y)


def _node(c: Column) -> Column:
    return F.md5(c.cast("binary"))


def signed(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """(doc_id, node, fp, bands) of each document, stored; node: the MD5 of its text."""

    @F.pandas_udf("fp bigint, bands array<bigint>")
    def sign(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fps, bands = signatures_of(b.tolist(), words)
            yield pd.DataFrame({"fp": fps, "bands": bands})
        give_back()

    texts = docs.select("doc_id", text_of(docs["text"]).alias("t"))
    with small_batches(docs.sparkSession):
        return stored(texts.select("doc_id", _node(F.col("t")).alias("node"), sign("t").alias("s")).select("doc_id", "node", "s.fp", "s.bands"))


def overlapping(sets: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b): pairs of different roots that hold every pair of this similarity; sets: (node, root, hashes), stored.

    In one order of all hashes (the rarest first), two sets of similarity s share a hash among the first n - ceil(s * n) + 1
    of each, n being its size, and behind the first one that they share enough must follow in both. Hashes of one set only
    come first and meet nothing.
    """
    each = sets.select("node", "root", F.size("hashes").alias("n"), F.explode("hashes").alias("h"))
    often = each.groupBy("h").agg(F.count(F.lit(1)).alias("c")).where("c > 1").withColumnRenamed("h", "h2")
    own = Window.partitionBy("node")
    shared = each.join(often, F.col("h") == F.col("h2")).withColumn("at", F.col("n") - F.count(F.lit(1)).over(own) + F.row_number().over(own.orderBy("c", "h")))
    first = stored(shared.where(F.col("at") <= F.col("n") - F.ceil(F.col("n") * similarity - 1e-9) + 1).select("h", "node", "root", "n", "at"))
    side = lambda x: first.select("h", *[F.col(c).alias(x + c) for c in ("node", "root", "n", "at")])
    follow = F.least(F.col("a_n") - F.col("a_at"), F.col("b_n") - F.col("b_at")) + 1
    met = side("a_").join(side("b_"), "h").where("a_node > b_node and a_root <> b_root")
    met = met.where(follow >= (F.col("a_n") + F.col("b_n")) * (similarity / (1 + similarity)) - 1e-9)
    return reads(met.select(F.col("a_node").alias("a"), F.col("b_node").alias("b")).distinct(), first)


def similar(docs: DataFrame, nodes: DataFrame, words: int = WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b): links between distinct texts whose similarity has been verified, which connect all such texts that share a
    list; nodes: (node, fp, bands), stored.

    Lists are bands of least hashes, or components of fingerprints within BITS bits. On lists of up to FEW texts all are
    compared with each other. On longer ones all are compared with the text that shares most lists with others (the one
    that the others are copies of, where there is one). The texts of those that this does not connect are joined exactly
    by their shingles, all but pairs that are connected already.
    """

    @F.pandas_udf("double")
    def alike(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([similarity_of(x, y, words) for x, y in zip(a, b, strict=True)], dtype="float64")

    @F.pandas_udf("array<bigint>")
    def hashes(t: pd.Series) -> pd.Series:
        return pd.Series([(np.unique(shingle_hashes(x, words)).view(np.int64) if x.strip() else np.zeros(1, np.int64)).tolist() for x in t])

    prints = rooted(nodes.select("fp").distinct()).withColumnRenamed("fp", "f")
    key = lambda *c: F.struct(*[F.xxhash64(*c, F.lit(i)).alias(f"h{i}") for i in (1, 2)]).alias("list")
    by_print = nodes.join(prints, F.col("fp") == F.col("f")).select(key("root"), "node")
    bands = nodes.where("bands is not null").select("node", F.posexplode("bands").alias("k", "v")).select(key("k", "v"), "node").unionByName(by_print)
    sized = cut(bands.join(bands.groupBy("list").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "list"))
    weights = sized.groupBy("node").agg(F.sum("n").alias("weight"))
    hubs = sized.where(F.col("n") > FEW).join(weights, "node").groupBy("list").agg(F.max(F.struct("weight", "node")).alias("h")).select("list", F.col("h.node").alias("hub"))
    rows = stored(sized.join(hubs, "list", "left").select("list", "node", "n", "hub"))
    some = small(cut(rows.select("node").distinct()))
    texts = docs.select(_node(text_of(docs["text"])).alias("node"), text_of(docs["text"]).alias("t"))
    # One text for each node, whatever number of copies there are.
    bodies = stored(texts.join(some, "node", "left_semi").groupBy("node").agg(F.first("t").alias("t")), "zstd")

    def verified(pairs: DataFrame) -> DataFrame:
        """(a, b, s) of each pair, stored; s: its similarity."""
        sides = pairs.join(bodies.select(F.col("node").alias("a"), F.col("t").alias("ta")), "a").join(bodies.select(F.col("node").alias("b"), F.col("t").alias("tb")), "b")
        with small_batches(docs.sparkSession):
            return stored(sides.select("a", "b", alike("ta", "tb").alias("s")))

    of = lambda name: rows.where(F.col("n") <= FEW).select("list", F.col("node").alias(name))
    dense = rows.where(F.col("n") > FEW)
    star = dense.select(F.greatest("node", "hub").alias("a"), F.least("node", "hub").alias("b"))
    found = verified(of("a").join(of("b"), "list").select("a", "b").unionByName(star).where("a > b").distinct())
    links = found.where(F.col("s") >= similarity).select("a", "b")

    roots = components(links)
    known = cut(dense.join(roots.withColumnRenamed("node", "m"), F.col("node") == F.col("m"), "left").select("list", "node", F.coalesce("root", "node").alias("root")))
    loose = known.groupBy("list").agg(F.min("root").alias("least"), F.max("root").alias("most")).where("least <> most").select("list")
    rest = cut(known.join(loose, "list", "left_semi").select("node", "root").distinct())
    tables = [rows, bodies, found]
    if rest.head(1):
        with small_batches(docs.sparkSession):
            tables.append(sets := stored(rest.join(bodies, "node").select("node", "root", hashes("t").alias("hashes"))))
        pairs = overlapping(sets, similarity)
        tables.append(more := verified(pairs.join(found, ["a", "b"], "left_anti")))
        drop_read(pairs)
        links = links.unionByName(more.where(F.col("s") >= similarity).select("a", "b"))
    out = cut(links)
    drop_read(roots)
    for t in tables:
        drop_stored(t)
    return out


def keep_one(docs: DataFrame, words: int = WORDS, similarity: float = SIMILARITY) -> DataFrame:
    """The documents without those that are linked, by texts of this similarity, to one of smaller id.

    Of documents of equal text the one of smallest id stays (one without an id where there is no other), and of rows that
    repeat its id and text one.
    """
    all_rows = signed(docs, words)
    nodes = stored(all_rows.groupBy("node").agg(F.min("doc_id").alias("d"), F.first("fp").alias("fp"), F.first("bands").alias("bands")))
    roots = components(similar(docs, nodes.select("node", "fp", "bands"), words, similarity))
    known = nodes.join(roots.withColumnRenamed("node", "n2"), F.col("node") == F.col("n2"), "left").select("node", "d", F.coalesce("root", "node").alias("root"))
    # The first of a group: its smallest id, and of equal ids (or none) the smallest node.
    first = F.min(F.struct(F.col("d").isNull().alias("none"), "d", "node")).alias("f")
    firsts = known.groupBy("root").agg(first).select(F.col("f.node").alias("n3"), F.col("f.d").alias("d3"))
    rows = all_rows.groupBy("doc_id", "node").agg(F.count(F.lit(1)).alias("n"))
    seen = cut(rows.join(firsts, (F.col("node") == F.col("n3")) & F.col("doc_id").eqNullSafe(F.col("d3")), "left").select("doc_id", "node", "n", F.col("n3").isNotNull().alias("stays")))
    drop_read(roots)
    for t in (all_rows, nodes):
        drop_stored(t)

    h, d2, h2 = (fresh(docs, x) for x in ("node", "seen_id", "seen_node"))
    keyed = docs.withColumn(h, _node(text_of(docs["text"])))
    def those(rows: DataFrame) -> tuple[DataFrame, Column]:
        return small(rows.select(F.col("doc_id").alias(d2), F.col("node").alias(h2))), F.col("doc_id").eqNullSafe(F.col(d2)) & (F.col(h) == F.col(h2))

    single = keyed.join(*those(seen.where("not stays or n > 1")), "left_anti")
    again = seen.where("stays and n > 1")
    if again.head(1):
        single = single.unionByName(keyed.join(*those(again), "left_semi").dropDuplicates(["doc_id", h]))
    return single.select(*[column(c) for c in docs.columns])
