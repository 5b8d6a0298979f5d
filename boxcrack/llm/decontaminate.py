"""Benchmark decontamination through a positional inverted index of the training documents.

The index holds postings (term, document, position) of training tokens. A phrase query starts from the postings of its
rarest term, shifts each position by the term's offset in the phrase, and intersects with the shifted list of the next
rarest term, then with those of all others; a start that is on every list is an occurrence. Postings are stored for the two
rarest terms of each phrase over all documents, and for the others over the documents that are left after these two, so
frequent words never travel from documents that cannot match. A proximity query asks for all terms of a phrase, in any
order, in a stretch of SPAN words; its documents have the two rarest within the span. Only built-in expressions run.

Text of A-Z is lower-cased; words are runs of digits, small letters and all characters beyond ASCII.

Defined results: null or wordless documents have no words, no hits and are clean; null or wordless items have no
windows; repeated items of one id count once, items of different ids and equal text each count; rows that repeat a
document get equal results each; empty tables give empty or clean results; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxcrack.llm.common import ascii_lower, cut, doc_key, fresh, small, split_words, text_of

#: Separators: ASCII other than digits and small letters.
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
WINDOW = 10
#: Words of a stretch that holds all terms of a window in any order.
SPAN = 15


def tokens(col: str = "text") -> Column:
    return split_words(ascii_lower(text_of(col)), SEPARATORS)


def item_windows(items: DataFrame, width: int = WINDOW) -> DataFrame:
    """(item_id, phrase array): all runs of `width` words, or the whole of a shorter item."""
    w = items.select("item_id", tokens().alias("w")).where(F.size("w") > 0)
    starts = F.sequence(F.lit(0), F.greatest(F.size("w") - width, F.lit(0)))
    return w.select("item_id", F.explode(F.transform(starts, lambda s: F.slice("w", s + 1, width))).alias("phrase")).distinct()


def term_counts(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, n): occurrences in all documents of each of the terms; those that never occur are absent."""
    all_words = docs.select(F.explode(tokens()).alias("term"))
    return all_words.join(small(terms), "term", "left_semi").groupBy("term").agg(F.count(F.lit(1)).alias("n"))


def positional_index(docs: DataFrame, terms: DataFrame | None = None) -> DataFrame:
    """Postings (doc_id, th, term, pos), of the given terms only if there are any; rows that repeat a document count once."""
    p = docs.select(*doc_key(), F.posexplode(tokens()).alias("pos", "term"))
    return p.select("doc_id", "th", "term", "pos") if terms is None else p.join(small(terms), "term", "left_semi").select("doc_id", "th", "term", "pos").distinct()


def _same(*names: tuple[str, str]) -> Column:
    """Equality of documents (null ids included) and of the named columns."""
    on = F.col("doc_id").eqNullSafe(F.col("d2")) & (F.col("th") == F.col("h2"))
    for a, b in names:
        on = on & (F.col(a) == F.col(b))
    return on


def _lists(index: DataFrame) -> DataFrame:
    return index.select(F.col("doc_id").alias("d2"), F.col("th").alias("h2"), F.col("term").alias("t"), F.col("pos").alias("p"))


def matches(docs: DataFrame, phrases: DataFrame, span: int | None = None) -> tuple[DataFrame, DataFrame | None]:
    """(doc_id, th, phrase, start) of every occurrence of every distinct phrase (an array of words), and, for a span,
    (doc_id, th, phrase) where all of a phrase's words are within a stretch of so many words."""
    phrases = phrases.select("phrase").distinct()
    terms = cut(phrases.select(F.posexplode("phrase").alias("off", "term"), "phrase"))
    counts = cut(term_counts(docs, terms.select("term").distinct()))
    # Phrases with a word that no document has are settled; the others' terms, the rarest first.
    ranked = cut(
        terms.join(small(counts), "term", "left")
        .withColumn("known", F.count("n").over(Window.partitionBy("phrase"))).where(F.col("known") == F.size("phrase"))
        .withColumn("r", F.row_number().over(Window.partitionBy("phrase").orderBy("n", "off"))).select("phrase", "term", "off", "r")
    )
    first = ranked.where("r = 1").select("phrase", F.col("term").alias("t1"), F.col("off").alias("o1"))
    second = ranked.where("r = 2").select("phrase", F.col("term").alias("t2"), F.col("off").alias("o2"))
    plans = cut(first.join(second, "phrase", "left"))
    index = cut(positional_index(docs, ranked.where("r <= 2").select("term").distinct()))
    lists = _lists(index)
    shifted = index.join(small(plans), F.col("term") == F.col("t1")).withColumn("start", F.col("pos") - F.col("o1"))
    there = F.col("start") + F.col("o2")
    if span is None:
        two = shifted.where("start >= 0").join(lists, _same(("t2", "t")) & (there == F.col("p")), "left_semi").select("doc_id", "th", "phrase", "start")
    else:
        near = shifted.join(lists, _same(("t2", "t")) & (F.abs(F.col("p") - F.col("pos")) < span))
        two = near.select("doc_id", "th", "phrase", F.when((there == F.col("p")) & (F.col("start") >= 0), F.col("start")).alias("start"))
    alone = shifted.where("t2 is null").select("doc_id", "th", "phrase", "start")
    left = cut(two.unionByName(alone).distinct())
    # The other terms' lists, of the documents that are left.
    some = small(cut(left.where(F.size("phrase") > 2).select(F.col("doc_id").alias("d2"), F.col("th").alias("h2")).distinct()))
    kept = docs.select("doc_id", "text").join(some, F.col("doc_id").eqNullSafe(F.col("d2")) & (F.xxhash64(text_of()) == F.col("h2")), "left_semi")
    others = ranked.where("r > 2").join(small(left.select("phrase").distinct()), "phrase", "left_semi")
    rest = cut(positional_index(kept, cut(others.select("term").distinct())))
    starts = left.where("start is not null")
    want = starts.join(small(others.select("phrase", "term", "off")), "phrase").withColumn("pos", F.col("start") + F.col("off"))
    on_all = want.join(_lists(rest), _same(("term", "t"), ("pos", "p")), "left_semi").groupBy("doc_id", "th", "phrase", "start").agg(F.count(F.lit(1)).alias("lists"))
    exact = on_all.where(F.col("lists") == F.size("phrase") - 2).drop("lists").unionByName(starts.where(F.size("phrase") <= 2))
    if span is None:
        return exact, None
    pairs = left.select("doc_id", "th", "phrase").distinct().join(small(ranked.select("phrase", "term").distinct()), "phrase")
    ahead = Window.partitionBy("doc_id", "th", "phrase").orderBy("p").rangeBetween(0, span - 1)
    within = pairs.join(lists.unionByName(_lists(rest)).distinct(), _same(("term", "t"))).withColumn("terms", F.size(F.collect_set("term").over(ahead)))
    return exact, within.where(F.col("terms") == F.size(F.array_distinct("phrase"))).select("doc_id", "th", "phrase").distinct()


def phrase_matches(docs: DataFrame, phrases: DataFrame) -> DataFrame:
    """(doc_id, th, phrase, start): every occurrence of every distinct phrase."""
    return matches(docs, phrases)[0]


def proximity_matches(index: DataFrame, terms: list[str], span: int) -> DataFrame:
    """(doc_id, th, start, end): stretches of at most `span` words that hold all of the (distinct) terms in any order.

    Reported from each position of the rarest term: the narrowest stretch around it, the first of equal ones. Every place
    where a stretch of the span can begin is tried, so repeated terms on either side lose nothing.
    """
    want = sorted(set(terms))
    counts = {r["term"]: r["n"] for r in index.where(F.col("term").isin(want)).groupBy("term").agg(F.count(F.lit(1)).alias("n")).collect()}
    rare = min(want, key=lambda t: (counts.get(t, 0), t))
    starts = F.sequence(F.greatest(F.col("pos") - span + 1, F.lit(0)), F.col("pos"))
    anchors = index.where(F.col("term") == rare).select("doc_id", "th", "pos").distinct()
    out = anchors.select("doc_id", "th", "pos", F.explode(starts).alias("s"), F.col("pos").alias("lo"), F.col("pos").alias("hi"))
    for t in sorted((t for t in want if t != rare), key=lambda t: (counts.get(t, 0), t)):
        other = index.where(F.col("term") == t).select(F.col("doc_id").alias("d2"), F.col("th").alias("h2"), F.col("pos").alias("p"))
        inside = (F.col("p") >= F.col("s")) & (F.col("p") < F.col("s") + span)
        near = out.join(other, F.col("doc_id").eqNullSafe(F.col("d2")) & (F.col("th") == F.col("h2")) & inside)
        # The first posting from the start on is the nearest one that a stretch beginning there can have.
        out = near.groupBy("doc_id", "th", "pos", "s", "lo", "hi").agg(F.min("p").alias("p")).select(
            "doc_id", "th", "pos", "s", F.least("lo", "p").alias("lo"), F.greatest("hi", "p").alias("hi")
        )
    best = out.groupBy("doc_id", "th", "pos").agg(F.min(F.struct((F.col("hi") - F.col("lo")).alias("width"), "lo", "hi")).alias("b"))
    return best.select("doc_id", "th", F.col("b.lo").alias("start"), F.col("b.hi").alias("end")).distinct()


def hits(docs: DataFrame, items: DataFrame, width: int = WINDOW, span: int | None = None) -> DataFrame:
    """(doc_id, th, n_hit, items array of ids as sorted strings, n_near) of the documents with at least one hit, or near one.

    n_near: items with a window whose words are all within a stretch of span words (null without a span).
    """
    windows = cut(item_windows(items, width))
    exact, near = matches(docs, windows, span)
    exact = cut(exact)
    words = exact.select("doc_id", "th", F.explode(F.sequence(F.col("start"), F.col("start") + F.size("phrase") - 1)).alias("pos")).distinct().groupBy("doc_id", "th").agg(F.count(F.lit(1)).alias("n_hit"))
    name = F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("item")

    def items_of(found: DataFrame) -> DataFrame:
        return found.select("doc_id", "th", "phrase").distinct().join(small(windows), "phrase").select("doc_id", "th", name).distinct()

    which = items_of(exact).groupBy("doc_id", "th").agg(F.array_sort(F.collect_list("item")).alias("items"))
    d2 = [F.col("doc_id").alias("d2"), F.col("th").alias("h2")]
    if near is None:
        return words.join(which.select(*d2, "items"), _same()).select("doc_id", "th", "n_hit", "items", F.lit(None).cast("long").alias("n_near"))
    close = items_of(near).groupBy("doc_id", "th").agg(F.count(F.lit(1)).alias("n_near"))
    both = words.join(which.select(*d2, "items"), _same()).select(*[F.col(c).alias(n) for c, n in (("doc_id", "d2"), ("th", "h2"))], "n_hit", "items")
    return close.join(both, _same(), "left").select("doc_id", "th", "n_hit", "items", "n_near")


def report(docs: DataFrame, items: DataFrame, width: int = WINDOW, span: int = SPAN) -> DataFrame:
    """The contract's row for each document, with n_near, the items that are there or near, besides."""
    h = hits(docs, items, width, span).select(F.col("doc_id").alias("d2"), F.col("th").alias("h2"), "n_hit", "items", "n_near")
    d = docs.select(*doc_key(), F.size(tokens()).cast("long").alias("n_words"))
    j = d.join(h, _same(), "left")
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return j.select(
        "doc_id", "n_words", n_hit.alias("n_hit"),
        F.when(F.col("items").isNull(), 0).otherwise(F.size("items")).cast("long").alias("n_items"),
        F.sha2(F.coalesce(F.array_join("items", ","), F.lit("")), 256).alias("items_sha256"),
        (n_hit > 0).alias("contaminated"), F.coalesce("n_near", F.lit(0)).cast("long").alias("n_near"),
    )


def drop_contaminated(docs: DataFrame, items: DataFrame, width: int = WINDOW) -> DataFrame:
    """The documents without a hit, with their own columns."""
    d2, h2 = fresh(docs, "hit_id"), fresh(docs, "hit_th")
    h = cut(hits(docs.select("doc_id", docs["text"].cast("string").alias("text")), items, width).select(F.col("doc_id").alias(d2), F.col("th").alias(h2)))
    return docs.join(small(h), F.col("doc_id").eqNullSafe(F.col(d2)) & (F.xxhash64(text_of(docs["text"])) == F.col(h2)), "left_anti")


OP2_SQL = r"""
WITH d AS (
  SELECT doc_id, row_number() OVER () AS rid,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                            '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents
), b AS (
  SELECT item_id,
         regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                            '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark
), win AS (
  SELECT DISTINCT item_id, array_to_string(w[s:s + 9], ' ') AS phrase, least(len(w), 10) AS k
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 8, 2))) AS s FROM b WHERE len(w) > 0)
), ks AS (
  SELECT DISTINCT k FROM win
), spans AS (
  SELECT rid, k, s, array_to_string(w[s:s + k - 1], ' ') AS phrase
  FROM (SELECT rid, w, k, unnest(range(1, len(w) - k + 2)) AS s FROM d, ks WHERE len(w) >= k)
), found AS (
  SELECT spans.rid, spans.s, spans.k, win.item_id FROM spans JOIN win ON spans.phrase = win.phrase AND spans.k = win.k
), words AS (
  SELECT rid, count(*) AS n FROM (SELECT DISTINCT rid, unnest(range(s, s + k)) AS p FROM found) GROUP BY rid
), ids AS (
  SELECT rid, count(*) AS n, string_agg(i, ',' ORDER BY i) AS l
  FROM (SELECT DISTINCT rid, CAST(item_id AS VARCHAR) AS i FROM found) GROUP BY rid
), seen AS (
  SELECT rid, t, p FROM (SELECT rid, unnest(w) AS t, unnest(range(1, len(w) + 1)) AS p FROM d)
), often AS (
  SELECT t, count(*) AS n FROM seen GROUP BY t
), parts AS (
  SELECT phrase, list_distinct(string_split(phrase, ' ')) AS terms FROM (SELECT DISTINCT phrase FROM win)
), rarest AS (
  SELECT phrase, terms, arg_min(t, (n, t)) AS t
  FROM (SELECT phrase, terms, unnest(terms) AS t FROM parts) JOIN often USING (t) GROUP BY phrase, terms HAVING count(*) = len(terms)
), near AS (
  SELECT DISTINCT rid, phrase
  FROM (SELECT rid, phrase, terms, p, unnest(range(greatest(p - 14, 1), p + 1)) AS s FROM rarest JOIN seen USING (t)) JOIN d USING (rid)
  WHERE list_has_all(w[s:s + 14], terms)
), close AS (
  SELECT rid, count(DISTINCT item_id) AS n FROM near JOIN win USING (phrase) GROUP BY rid
)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(words.n, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(ids.n, 0) AS BIGINT) AS n_items, sha256(coalesce(ids.l, '')) AS items_sha256,
       coalesce(words.n, 0) > 0 AS contaminated, CAST(coalesce(close.n, 0) AS BIGINT) AS n_near
FROM d LEFT JOIN words ON words.rid = d.rid LEFT JOIN ids ON ids.rid = d.rid LEFT JOIN close ON close.rid = d.rid
"""
