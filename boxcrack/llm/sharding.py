"""Sharding by extendible hashing.

Documents are hashed to bit strings; the directory is indexed by prefixes of those bits. It starts with one bucket of no
bits, and a bucket over the byte limit splits on its next bit, others stay, until every shard fits. Bytes are first
summed a prefix of as many bits as the whole needs plus a few, so what is shuffled and searched for splits is a table of
prefixes, of which each step reads the part in oversized buckets; only documents in prefixes that are still too large go
another round with more bits. The directory has an entry for each prefix, and a document finds its shard by one lookup.

Defined results: the hash is of the id; rows without an id hash by their text; null texts have no bytes; a bucket whose
hash bits are used up (rows of one id, or one document over the limit) stays whole and is marked oversize; an empty
table gives an empty result; extra columns pass through write().
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import cut, fresh, small, text_of

HASH_BITS = 60
#: Bits beyond what evenly filled shards would need, in a round.
SPARE_BITS = 4
LIMIT = 1 << 20
#: Bits that a step of splits looks ahead.
STEP = 8
#: Prefixes with at least this share of all documents count as hot: at most HOT of them.
HOT = 2000


def hash_of(doc_id: Column, text: Column) -> Column:
    """60 bits of MD5, of the id as text, or of the text where there is no id."""
    h = F.md5(F.coalesce(doc_id.cast("string"), F.concat(F.lit("text:"), text)).cast("binary"))
    return F.conv(F.substring(h, 1, HASH_BITS // 4), 16, 10).cast("long")


def sized(docs: DataFrame) -> DataFrame:
    """(doc_id, h, n_bytes) of each document."""
    return docs.select("doc_id", hash_of(F.col("doc_id"), text_of()).alias("h"), F.octet_length(text_of()).cast("long").alias("n_bytes"))


def _prefix(bits: int) -> Column:
    return F.shiftright("h", HASH_BITS - bits)


def _shifted(way: str, value: Column, bits: Column) -> Column:
    return F.call_function(f"shift{way}", value.cast("long"), bits.cast("int"))


def _split(sums: DataFrame, bits: int, known: int, limit: int) -> tuple[DataFrame, DataFrame | None]:
    """Splits below depth `known`, whose buckets are all oversized, down to `bits`: (buckets that fit, prefixes that do not).

    sums: (p, n_bytes) by prefixes of `bits`. A step reads only what oversized buckets hold and looks STEP bits ahead: one
    aggregate gives the two halves of every bucket, and those of an oversized bucket are kept.
    """
    fits, left = [], None
    while known < bits:
        to = min(bits, known + STEP)
        if left is not None:
            sums = sums.join(small(left.select(F.col("b").alias("o"))), _shifted("right", F.col("p"), F.lit(bits - known)) == F.col("o"), "left_semi")
        ahead = sums.select("p", "n_bytes", F.explode(F.sequence(F.lit(known + 1), F.lit(to))).alias("depth"))
        ahead = ahead.withColumn("b", _shifted("right", F.col("p"), bits - F.col("depth")))
        even = F.col("b") % 2 == 0
        halves = ahead.groupBy("depth", F.shiftright("b", 1).alias("parent")).agg(
            F.sum(F.when(even, F.col("n_bytes"))).alias("first"), F.sum(F.when(~even, F.col("n_bytes"))).alias("second")
        ).where(F.coalesce("first", F.lit(0)) + F.coalesce("second", F.lit(0)) > limit)
        kids = [F.struct((F.col("parent") * 2 + i).alias("b"), F.col(c).alias("total")) for i, c in enumerate(("first", "second"))]
        found = cut(halves.select("depth", F.inline(F.array(*kids))).where("total is not null"))
        fits.append(found.where(F.col("total") <= limit))
        left, known = found.where((F.col("depth") == to) & (F.col("total") > limit)), to
        if not left.head(1):
            return reduce(DataFrame.unionByName, fits), None
    return reduce(DataFrame.unionByName, fits), left.select(F.col("b").alias("p"))


def _entries(buckets: DataFrame, bits: int) -> DataFrame:
    """(p, depth, shard_bytes): the directory entries of so many bits that point to each bucket.

    They are dealt in two steps, so that no array is longer than the root of a bucket's entries.
    """
    spare = F.lit(bits) - F.col("depth")
    near, far = F.floor(spare / 2), F.ceil(spare / 2)
    upto = lambda n: F.sequence(F.lit(0).cast("long"), _shifted("left", F.lit(1), n) - 1)
    a = buckets.select("depth", "b", "total", F.explode(upto(near)).alias("i"))
    b = a.select("depth", "total", (_shifted("left", F.col("b"), near) + F.col("i")).alias("q"), F.explode(upto(far)).alias("j"))
    return b.select((_shifted("left", F.col("q"), far) + F.col("j")).alias("p"), "depth", F.col("total").alias("shard_bytes"))


def directory(rows: DataFrame, limit: int = LIMIT) -> list[tuple[int, DataFrame]]:
    """Rounds of (bits, directory table of (p, depth, shard_bytes, hot)); rows: (h, n_bytes).

    An entry stands for a prefix of so many bits; a bucket of fewer bits has several. Only rows of buckets that are too
    large with all bits of a round go another round with more; a bucket of a single hash cannot split and stays, with all
    bits as its depth. hot: at least one of HOT documents has the prefix.
    """
    whole = rows.agg(F.sum("n_bytes"), F.count(F.lit(1))).first()
    total, many = whole[0] or 0, whole[1]
    bits = min(HASH_BITS, max(1, math.ceil(math.log2(max(total / limit, 1)))) + SPARE_BITS)
    rounds, known, open_rows = [], 0, rows
    while True:
        sums = cut(open_rows.groupBy(_prefix(bits).alias("p")).agg(
            F.sum("n_bytes").alias("n_bytes"), F.count(F.lit(1)).alias("n"), F.min("h").alias("lo"), F.max("h").alias("hi")))
        if known == 0 and total <= limit:
            one = rows.sparkSession.range(1).select(F.lit(0).alias("depth"), F.lit(0).cast("long").alias("b"), F.lit(total).cast("long").alias("total"))
            fits, left = one, None
        else:
            fits, left = _split(sums.select("p", "n_bytes"), bits, known, limit)
        table = _entries(fits, bits)
        if left is not None:
            over = sums.join(small(left), "p", "left_semi")
            single = F.col("lo") == F.col("hi")
            table = table.unionByName(over.where(single).select("p", F.lit(HASH_BITS).alias("depth"), F.col("n_bytes").alias("shard_bytes")))
            left = cut(over.where(~single).select("p"))
        crowded = small(sums.where(F.col("n") * HOT >= many).select("p", F.lit(True).alias("hot")), HOT)
        table = table.join(crowded, "p", "left").withColumn("hot", F.coalesce("hot", F.lit(False)))
        rounds.append((bits, cut(table)))
        if left is None or not left.head(1):
            return rounds
        open_rows = open_rows.withColumn("p", _prefix(bits)).join(small(left), "p", "left_semi").drop("p")
        known, bits = bits, min(HASH_BITS, bits + STEP)


def assign(docs: DataFrame, limit: int = LIMIT) -> DataFrame:
    """doc_id, n_bytes, shard (its bits), depth, shard_bytes, oversize of each document."""
    return _assigned(sized(docs), limit)


def _assigned(rows: DataFrame, limit: int) -> DataFrame:
    out = rows.withColumns({"depth": F.lit(None).cast("int"), "shard_bytes": F.lit(None).cast("long")})
    for bits, table in directory(rows.select("h", "n_bytes"), limit):
        whole = small(table)
        # Entries that very many documents share go by broadcast (there are at most HOT); the rest of a large directory is joined by key.
        parts = [table.drop("hot")] if whole is not table else [table.where("hot").drop("hot"), table.where("not hot").drop("hot")]
        for i, part in enumerate(parts):
            t = part.select(F.col("p").alias("tp"), F.col("depth").alias("td"), F.col("shard_bytes").alias("tb"))
            t = F.broadcast(t) if i == 0 else t
            # Settled rows meet nothing: their key becomes negative and spreads.
            key = F.when(F.col("depth").isNull(), _prefix(bits)).otherwise(-1 - F.col("h"))
            out = out.join(t, key == F.col("tp"), "left").withColumns(
                {"depth": F.coalesce("depth", "td"), "shard_bytes": F.coalesce("shard_bytes", "tb")}
            ).drop("tp", "td", "tb")
    bits = F.lpad(F.conv(F.col("h").cast("string"), 10, 2), HASH_BITS, "0")
    rest = [c for c in rows.columns if c != "h"]
    return out.select(
        *rest, F.substring(bits, F.lit(1), F.col("depth")).alias("shard"), "depth", "shard_bytes", (F.col("shard_bytes") > limit).alias("oversize"),
    )


def shards(docs: DataFrame, limit: int = LIMIT) -> DataFrame:
    """shard, depth, shard_bytes, n_docs, oversize: one row a shard."""
    return assign(docs, limit).groupBy("shard", "depth", "shard_bytes", "oversize").agg(F.count(F.lit(1)).alias("n_docs"))


def write(docs: DataFrame, path: str, limit: int = LIMIT) -> None:
    """One Parquet folder a shard, all columns kept; a shard fits its limit, so one task writes it."""
    row = fresh(docs, "row")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(row), hash_of(F.col("doc_id"), text_of()).alias("h"),
                         F.octet_length(text_of()).cast("long").alias("n_bytes"))
    dealt = _assigned(packed, limit).select("shard", f"{row}.*")
    dealt.repartition("shard").write.partitionBy("shard").parquet(path)


OP1_SQL = f"""
WITH d AS (
  SELECT doc_id, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n_bytes,
         CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), 'text:' || coalesce(text, ''))), 1, 15) AS BIGINT) AS h
  FROM documents
), levels AS (
  SELECT d.*, k, h >> (60 - k) AS b FROM d, (SELECT unnest(range(0, 61)) AS k)
), buckets AS (
  SELECT k, b, sum(n_bytes) AS total FROM levels GROUP BY k, b
), fits AS (
  SELECT h, min(k) AS depth FROM levels JOIN buckets USING (k, b) WHERE total <= {LIMIT} GROUP BY h
), placed AS (
  SELECT d.*, coalesce(depth, 60) AS depth FROM d LEFT JOIN fits USING (h)
)
SELECT doc_id, n_bytes, substr(lpad(bin(h), 60, '0'), 1, depth) AS shard, CAST(depth AS INTEGER) AS depth,
       CAST(total AS BIGINT) AS shard_bytes, total > {LIMIT} AS oversize
FROM placed JOIN buckets ON k = depth AND b = h >> (60 - depth)
"""
