"""Quality rules as a bitmask ledger.

Each rule is evaluated once per document. The ledger stores the measurements and one integer whose bit r is set when
rule r failed; it can be kept as a table. A policy is a versioned bit mask, so applying, comparing and ablating policies is
bitwise arithmetic on the ledger and never reads the texts again. All expressions are built-in; nothing shuffles, whatever the sources' sizes.

Defined results: null text has no words and so fails the word rule; empty texts likewise; repeated rows each get a
ledger row; an empty table gives an empty ledger; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import NOT_WHITE, split_words, text_of

#: name of rule -> test over the measurements that is true when a document fails it; bit r is the r-th rule
RULES: dict[str, str] = {
    "few_words": "n_words < 50",
    "repeated_phrases": "100 * n_repeat_words > 50 * n_words",
    "symbols": "10 * n_symbols > n_words",
    "shouting": "10 * n_bangs > n_words",
    "word_length": "word_chars < 2 * n_words or word_chars > 20 * n_words",
    "repeated_lines": "100 * n_dup_lines > 70 * n_lines",
}
BASE = ("few_words", "repeated_phrases")
#: policy -> version -> rules in force; a version never changes once ledgers were judged by it, it gets a successor
POLICIES: dict[str, dict[int, tuple[str, ...]]] = {
    "base": {1: BASE},
    "standard": {1: (*BASE, "symbols", "shouting", "word_length")},
    "strict": {1: tuple(RULES)},
}

_POS_BITS = 24  # position bits of a packed window key; the rest holds hash bits


def mask_of(rules) -> int:
    names = list(RULES)
    return sum(1 << names.index(r) for r in rules)


def version_of(policy: str) -> str:
    """A policy's full name: "standard" is its latest version, "standard@1" that one."""
    name, _, version = policy.partition("@")
    at = int(version) if version else max(POLICIES[name])
    if at not in POLICIES[name]:
        raise KeyError(policy)
    return f"{name}@{at}"


def rules_of(policy: str) -> tuple[str, ...]:
    name, _, version = version_of(policy).partition("@")
    return POLICIES[name][int(version)]


def _covered(starts: Column, width: int) -> Column:
    """Words covered by windows of this width at the sorted, distinct starts."""
    zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("end"))
    return F.aggregate(
        starts,
        zero,
        lambda a, p: F.struct(
            (a["n"] + width - F.greatest(F.lit(0).cast("long"), a["end"] - p)).alias("n"), (p + width).alias("end")
        ),
        lambda a: a["n"],
    )


def repeat_words(words: Column, n: Column) -> Column:
    """Words inside three-word windows that occur twice or more in the document.

    Windows are sorted as packed longs (hash bits, then position), so equal windows become neighbours. If two unequal
    windows ever share the hash bits, the document is sorted by the words themselves instead.
    """

    def same(i: Column, j: Column) -> Column:
        return (
            (F.get(words, i) == F.get(words, j))
            & (F.get(words, i + 1) == F.get(words, j + 1))
            & (F.get(words, i + 2) == F.get(words, j + 2))
        )

    span = F.sequence(F.lit(0), n - 3)
    hashes = F.transform(span, lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)))
    low = (1 << _POS_BITS) - 1
    order = F.sort_array(F.transform(hashes, lambda h, i: F.shiftleft(h, _POS_BITS).bitwiseOR(i.cast("long"))))
    plain = F.sort_array(
        F.transform(
            span,
            lambda i: F.struct(
                F.get(words, i).alias("a"), F.get(words, i + 1).alias("b"), F.get(words, i + 2).alias("c"), i.cast("long").alias("p")
            ),
        )
    )

    def fast(s: Column) -> Column:
        pairs = F.filter(
            F.sequence(F.lit(1), F.size(s) - 1),
            lambda i: F.shiftright(F.get(s, i), _POS_BITS) == F.shiftright(F.get(s, i - 1), _POS_BITS),
        )
        at = lambda i: F.get(s, i).bitwiseAND(F.lit(low).cast("long"))
        return _with(
            pairs,
            lambda d: F.when(
                F.exists(d, lambda i: ~same(at(i).cast("int"), at(i - 1).cast("int"))), slow()
            ).otherwise(_covered(F.sort_array(F.array_distinct(F.flatten(F.transform(d, lambda i: F.array(at(i - 1), at(i)))))), 3)),
        )

    def slow() -> Column:
        def starts(s: Column) -> Column:
            eq = lambda i, j: (
                (F.get(s, i)["a"] == F.get(s, j)["a"]) & (F.get(s, i)["b"] == F.get(s, j)["b"]) & (F.get(s, i)["c"] == F.get(s, j)["c"])
            )
            d = F.filter(F.sequence(F.lit(1), F.size(s) - 1), lambda i: eq(i, i - 1))
            return F.sort_array(F.array_distinct(F.flatten(F.transform(d, lambda i: F.array(F.get(s, i - 1)["p"], F.get(s, i)["p"])))))

        return _with(plain, lambda s: _covered(starts(s), 3))

    none = F.lit(0).cast("long")
    return (
        F.when(n < 4, none)
        .when(F.size(F.array_distinct(hashes)) == n - 2, none)
        .when(n >= (1 << _POS_BITS), slow())
        .otherwise(_with(order, fast))
    )


def _with(value: Column, body) -> Column:
    """Evaluate value once and hand it to body, inside one expression."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def measure(docs: DataFrame, extra: dict[str, Column] | None = None) -> DataFrame:
    """Measurements of each document beside the document itself, as a struct `row` (so that no names can clash).

    extra: further expressions over t (text), w (words), n (their number), lines (those with a word).
    """
    d = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), text_of().alias("t"))
    d = d.select("*", split_words(F.col("t")).alias("w"), F.filter(F.split("t", "\n"), lambda x: x.rlike(NOT_WHITE)).alias("lines"))
    d = d.select("*", F.size("w").alias("n"))
    return d.select(
        "row",
        F.col("n").cast("long").alias("n_words"),
        F.char_length(F.array_join("w", "")).cast("long").alias("word_chars"),
        F.regexp_count("t", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        repeat_words(F.col("w"), F.col("n")).cast("long").alias("n_repeat_words"),
        F.regexp_count("t", F.lit("!")).cast("long").alias("n_bangs"),
        F.size("lines").cast("long").alias("n_lines"),
        *[c.alias(k) for k, c in (extra or {}).items()],
    )


MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_bangs", "n_lines")


def ledger(docs: DataFrame) -> DataFrame:
    """The document as `row`, the measurements, and failed_rules (bit r set: the r-th rule failed)."""
    bits = F.lit(0).cast("long")
    for r, test in enumerate(RULES.values()):
        bits = bits.bitwiseOR(F.when(F.expr(test), F.lit(1 << r)).otherwise(F.lit(0)).cast("long"))
    return measure(docs).select("row", *MEASURES, bits.alias("failed_rules"))


def violates(policy: str, failed: str = "failed_rules") -> Column:
    return F.col(failed).bitwiseAND(F.lit(mask_of(rules_of(policy))).cast("long")) != 0


def apply_policy(rows: DataFrame, policy: str) -> DataFrame:
    return rows.withColumns({"kept": ~violates(policy), "policy": F.lit(version_of(policy))})


def write_ledger(docs: DataFrame, path: str) -> DataFrame:
    """The ledger as a Parquet table (doc_id, measurements, failed_rules), read back: every later policy starts from it."""
    ledger(docs.select("doc_id", "text")).select("row.doc_id", *MEASURES, "failed_rules").write.parquet(path)
    return docs.sparkSession.read.parquet(path)


def compare(rows: DataFrame, a: str, b: str) -> DataFrame:
    """(kept_by_a, kept_by_b, n): how two policies, or versions of one, differ on a ledger."""
    patterns = rows.groupBy("failed_rules").agg(F.count(F.lit(1)).alias("n"))
    return patterns.groupBy((~violates(a)).alias("kept_by_a"), (~violates(b)).alias("kept_by_b")).agg(F.sum("n").alias("n"))


def ablations(rows: DataFrame, policy: str) -> DataFrame:
    """For each rule of the policy: documents kept with it and without it, and those that it alone rejects.

    The ledger shrinks to one row a distinct bit pattern first (at most 2^rules rows).
    """
    full = mask_of(rules_of(policy))
    patterns = rows.groupBy("failed_rules").agg(F.count(F.lit(1)).alias("n"))
    out = []
    for name in rules_of(policy):
        rest = full & ~mask_of([name])
        ok = lambda m: F.col("failed_rules").bitwiseAND(F.lit(m).cast("long")) == 0
        out += [F.struct(
            F.lit(name).alias("rule"),
            F.coalesce(F.sum(F.when(ok(full), F.col("n"))), F.lit(0)).cast("long").alias("kept_with"),
            F.coalesce(F.sum(F.when(ok(rest), F.col("n"))), F.lit(0)).cast("long").alias("kept_without"),
            F.coalesce(F.sum(F.when(ok(rest) & ~ok(full), F.col("n"))), F.lit(0)).cast("long").alias("only_this"),
        )]
    return patterns.agg(F.array(*out).alias("a")).select(F.inline("a"))


def coverage(rows: DataFrame, by: str | None = None) -> DataFrame:
    """Rules that any, and that all, documents fail: bit_or and bit_and over the ledger."""
    g = rows.groupBy(by) if by else rows.groupBy()
    return g.agg(F.bit_or("failed_rules").alias("any_failed"), F.bit_and("failed_rules").alias("all_failed"), F.count(F.lit(1)).alias("n"))


def judged(docs: DataFrame, policy: str = "standard") -> DataFrame:
    return ledger(docs.select("doc_id", "text")).select(
        "row.doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        violates("base").alias("base_failed"),
        (~(violates("base") | violates(policy))).alias("kept"),
        "failed_rules", F.lit(version_of(policy)).alias("policy"),
    )


def keep_good(docs: DataFrame, policy: str = "standard") -> DataFrame:
    """The documents that the policy keeps, with their own columns."""
    # The generator keeps the optimiser from moving the filter below the projections, where each use of a measurement
    # would be computed anew.
    settled = ledger(docs).select("row", F.explode(F.array("failed_rules")).alias("failed_rules"))
    return settled.where(~violates(policy)).select("row.*")


OP3_SQL = r"""
WITH base AS (
  SELECT doc_id, row_number() OVER () AS rid, coalesce(text, '') AS t FROM documents
), tok AS (
  SELECT rid, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS w,
         [x FOR x IN string_split(t, chr(10)) IF regexp_matches(x, '[^\x20\x09-\x0D]')] AS ls
  FROM base
), pos AS (
  SELECT rid, w, unnest(range(1, len(w) - 1)) AS i FROM tok WHERE len(w) >= 3
), tri AS (
  SELECT rid, i, count(*) OVER (PARTITION BY rid, w[i], w[i+1], w[i+2]) AS c FROM pos
), hit AS (
  SELECT rid, count(DISTINCT i + k) AS n FROM tri, (VALUES (0), (1), (2)) AS o(k) WHERE c > 1 GROUP BY rid
), m AS (
  SELECT tok.rid, doc_id, CAST(len(w) AS BIGINT) AS n_words,
         CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
         CAST(len(regexp_extract_all(t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols,
         CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(hit.n, 0) AS BIGINT) AS n_repeat_words,
         len(regexp_extract_all(t, '!')) AS n_bangs, len(ls) AS n_lines
  FROM tok LEFT JOIN hit ON tok.rid = hit.rid
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words OR 10 * n_symbols > n_words OR 10 * n_bangs > n_words
            OR word_chars < 2 * n_words OR word_chars > 20 * n_words) AS kept,
       CAST((CASE WHEN n_words < 50 THEN 1 ELSE 0 END)
         + (CASE WHEN 100 * n_repeat_words > 50 * n_words THEN 2 ELSE 0 END)
         + (CASE WHEN 10 * n_symbols > n_words THEN 4 ELSE 0 END)
         + (CASE WHEN 10 * n_bangs > n_words THEN 8 ELSE 0 END)
         + (CASE WHEN word_chars < 2 * n_words OR word_chars > 20 * n_words THEN 16 ELSE 0 END)
         + (CASE WHEN 100 * n_dup_lines > 70 * n_lines THEN 32 ELSE 0 END) AS BIGINT) AS failed_rules, 'standard@1' AS policy
FROM m
"""
