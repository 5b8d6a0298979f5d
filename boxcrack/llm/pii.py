"""Personal data by weak supervision, in built-in expressions only.

Strict patterns give the base spans, which always stay. Further candidates are what a strict pattern matches without
passing its check, written-out at signs, spaced dots, local phone numbers, and values that look like keys. Three labelers
vote on every candidate, base or not, for it, against it, or not at all: the pattern (its check passes or fails; looser
shapes get no vote), a gazetteer (address endings, issuer prefixes, calling codes, reserved networks, key prefixes) and the
words before it (some announce the kind, some another thing). The votes of all documents shrink to counts of vote patterns
(a few hundred at most); expectation-maximisation, started from the majority and told nothing else, estimates each
labeler's reliability and each pattern's probability from them. A logistic span classifier trained on those probabilities
is compiled to a Spark expression that decides on the candidates beyond the base. Texts are read once and never shuffled;
their candidates are stored.

Defined results: null is the empty text and has no spans; repeated rows get equal results; spans of one kind never
overlap; an empty table trains nothing and gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections import defaultdict

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import let, reads, stored, text_of

#: Kinds of the base, and those that only the method finds.
BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "secret")
#: Strict patterns. Runs are taken whole from their start (no retry inside a run can match if its start does not).
STRICT = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?:(?<![0-9])|\G)[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
LOOSE = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\x20?(?:\(at\)|\[at\]|<at>)\x20?[A-Za-z0-9-]++(?:\x20?(?:\.|\(dot\)|\[dot\]|<dot>)\x20?[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9A-Za-z])[0-9]{1,3}(?:\[\.\][0-9]{1,3}){3}(?![0-9A-Za-z])",
    "phone": r"(?<![0-9A-Za-z+(])\(?[2-9][0-9]{2}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9A-Za-z])",
    "secret": r"(?<![A-Za-z0-9_-])(?=[A-Za-z_-]*+[0-9])(?=[0-9_-]*+[A-Za-z])[A-Za-z0-9_-]{16,}+",
}
#: What a text must hold for a pattern to be worth its time; every match of the pattern has it.
HINTS = {
    "email": r"@", "ip": r"[0-9]\.[0-9]++\.[0-9]", "card": r"[0-9](?:[\x20-]?[0-9]){12}", "phone": r"\+[0-9]",
    "loose email": r"[(\[<]at[)\]>]", "loose ip": r"[0-9]\[\.\][0-9]", "loose phone": r"[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}", "loose secret": LOOSE["secret"],
}
#: Gazetteers, as patterns over the candidate's text (secret: what says something at all), words that
#: announce a kind, and words that announce another thing.
GAZETTEER = {
    "email": r"(?i)(?:\.|dot[\])>]\x20?)(?:com|org|net|edu|gov|mil|int|info|biz|io|dev|app|de|fr|es|uk|eu|ch|at|be|it|nl|pt|pl|se|no|dk|fi|ie|us|ca|mx|br|ar|au|nz|jp|cn|in|kr|ru|za)$",
    "ip": r"^(?!0|10\.|127|169\.254|192\.168|255|22[4-9]|23[0-9])[0-9]",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[0-9]|6011|62|65|50|67)",
    "phone": r"^(?:\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])|\(?[2-9][0-9]{2})",
    "secret": r"^(?:AKIA|ASIA|ghp_|gho_|github_pat_|sk-|sk_live|xox[abp]-|AIza|ya29|glpat-|eyJ)",
}
CONTEXT = {
    "email": r"(?i)\b(?:e-?mail|mail|contact|write|correo|courriel|an)\b",
    "ip": r"(?i)\b(?:ip|host|server|addr(?:ess)?|login|adresse)\b",
    "card": r"(?i)\b(?:card|visa|credit|payment|karte|carte|tarjeta)\b",
    "phone": r"(?i)\b(?:tel|phone|call|fax|mobile|telefon|t[eé]l[eé]phone|tel[eé]fono)\b",
    "secret": r"(?i)(?:key|token|secret|passw(?:or)?d|pwd|credential|auth)[\x20\"']*[=:][\x20\"']*$",
}
OTHER = r"(?i)\b(?:order|invoice|isbn|issn|doi|version|release|serial|tracking|article|part|build|commit|file|figure|section|page)\b[^.!?]{0,12}$"
NEAR = 32
#: Least probability for a candidate beyond the base.
ACCEPT = 0.9
_BLOCK = 256


def _running(a: Column) -> Column:
    """Sums of the elements before each element, of a short array."""
    zero = F.struct(F.lit(0).alias("s"), F.array().cast("array<int>").alias("a"))
    return F.aggregate(a, zero, lambda x, y: F.struct((x["s"] + y).alias("s"), F.array_append(x["a"], x["s"]).alias("a")), lambda x: x["a"])


def _starts(a: Column) -> Column:
    """Sums of the elements before each element; by blocks, so that the work stays nearly linear."""
    def by_blocks(x: Column) -> Column:
        blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(x) - 1) / _BLOCK).cast("int")), lambda b: F.slice(x, b * _BLOCK + 1, F.lit(_BLOCK)))
        def shifted(bs: Column) -> Column:
            before = _running(F.transform(bs, lambda b: F.aggregate(b, F.lit(0), lambda p, q: p + q)))
            return let(before, lambda s: F.flatten(F.transform(bs, lambda b, i: F.transform(_running(b), lambda v: v + F.get(s, i)))))
        return let(blocks, shifted)
    return let(a, lambda x: F.when(F.size(x) <= _BLOCK, _running(x)).otherwise(by_blocks(x)))


def spans(t: Column, pattern: str) -> Column:
    """Array of struct(start, end, s): the pattern's matches with their code point offsets.

    What lies between the matches is what splitting by the pattern leaves, so offsets are running sums of lengths.
    """
    found, between = F.regexp_extract_all(t, F.lit(pattern), F.lit(0)), F.split(t, pattern)
    none = F.array().cast("array<struct<start:int,end:int,s:string>>")

    def place(m: Column) -> Column:
        def with_gaps(g: Column) -> Column:
            size = F.transform(m, lambda x, i: F.char_length(F.get(g, i)) + F.char_length(x))
            at = lambda p: F.transform(m, lambda x, i: F.struct(
                (F.get(p, i) + F.char_length(F.get(g, i))).alias("start"),
                (F.get(p, i) + F.char_length(F.get(g, i)) + F.char_length(x)).alias("end"), x.alias("s")))
            return let(_starts(size), at)
        return F.when(F.size(m) == 0, none).otherwise(let(between, with_gaps))

    return let(found, place)


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def strict_test(kind: str, s: Column) -> Column:
    """What a match of the strict pattern must hold besides."""
    if kind == "ip":
        return s.rlike(r"^(?:0*(?:[0-9]{1,2}|1[0-9][0-9]|2[0-4][0-9]|25[0-5])(?:\.|$)){4}$")
    if kind == "card":
        return F.char_length(_digits(s)).between(13, 19) & F.call_function("luhn_check", _digits(s))
    if kind == "phone":
        return F.char_length(_digits(s)).between(9, 15)
    return F.lit(True)


_NONE = "array<struct<start:int,end:int,s:string>>"


def _matches(t: Column, kind: str, loose: bool = False) -> Column:
    hint = HINTS[f"loose {kind}" if loose else kind]
    return F.when(t.rlike(hint), spans(t, (LOOSE if loose else STRICT)[kind])).otherwise(F.array().cast(_NONE))


def base_spans(t: Column, kind: str) -> Column:
    return F.filter(_matches(t, kind), lambda x: strict_test(kind, x["s"]))


def _voted(t: Column, kind: str, found: Column, strict: bool) -> Column:
    """Candidates with the votes of the labelers: 1 for, 0 against, -1 no opinion."""
    def votes(x: Column) -> Column:
        before = F.substring(t, F.greatest(x["start"] - NEAR, F.lit(0)) + 1, F.least(x["start"], F.lit(NEAR)))
        listed = F.when(x["s"].rlike(GAZETTEER[kind]), 1).otherwise(-1 if kind == "secret" else 0)
        if kind in LOOSE and kind != "secret":
            shape = F.when(x["s"].rlike(f"^(?:{STRICT[kind]})$"), 0).otherwise(-1)
        elif kind == "secret":  # long runs of hexadecimal digits are made by machines; other mixtures may be names
            shape = F.when(x["s"].rlike(r"^(?:[0-9a-f]{32,}|[0-9A-F]{32,})$") & ~x["s"].rlike(r"(.)\1{7}"), 1).otherwise(-1)
        else:
            shape = F.lit(0)
        return F.struct(
            F.lit(KINDS.index(kind)).alias("kind"), x["start"].alias("start"), x["end"].alias("end"), F.lit(strict).alias("base"),
            (F.lit(1) if strict else shape).alias("v_pattern"), listed.alias("v_gazetteer"),
            F.when(before.rlike(CONTEXT[kind]), 1).when(before.rlike(OTHER), 0).otherwise(-1).alias("v_context"),
            F.when(x["s"].rlike(r"[\x20()\[\]-]"), 1).otherwise(0).alias("spaced"),
        )
    return F.transform(found, votes)


VOTES = ("v_pattern", "v_gazetteer", "v_context")
SHAPE = ("kind", "spaced")


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id, base (array of candidates that stay) and loose (array of those to decide on)."""
    def tested(kind: str):
        return lambda x: strict_test(kind, x["s"])

    d = docs.select("doc_id", text_of().alias("t"))
    d = d.select("*", *[_matches(F.col("t"), k).alias(f"m_{k}") for k in BASE], *[_matches(F.col("t"), k, True).alias(f"l_{k}") for k in LOOSE])
    d = d.select("*", *[F.filter(f"m_{k}", tested(k)).alias(f"b_{k}") for k in BASE])
    d = d.select("*", F.flatten(F.array(*[F.col(f"b_{k}") for k in BASE])).alias("taken"))

    def clear_of(found: Column, others: str) -> Column:
        """Spans that overlap none of the others; equal ones go first, by hashing."""
        return F.filter(F.array_except(found, F.col(others)), lambda x: ~F.exists(others, lambda y: (x["start"] < y["end"]) & (y["start"] < x["end"])))

    # What matches strictly but fails its check is a candidate where it has the right size.
    failed = {
        "ip": F.filter("m_ip", lambda x: ~strict_test("ip", x["s"])),
        "card": F.filter("m_card", lambda x: F.char_length(_digits(x["s"])).between(13, 19) & ~strict_test("card", x["s"])),
    }
    loose, earlier = [], ["taken"]
    for k in KINDS:
        own = F.concat(*([F.col(f"l_{k}")] if k in LOOSE else []), *([failed[k]] if k in failed else []))
        for other in earlier:  # an earlier kind's loose candidate goes first
            own = clear_of(own, other)
        loose.append(_voted(F.col("t"), k, own, False))
        earlier += [f"l_{k}"] if k in LOOSE else []
    return d.select(
        "doc_id",
        F.flatten(F.array(*[_voted(F.col("t"), k, F.col(f"b_{k}"), True) for k in BASE])).alias("base"),
        F.flatten(F.array(*loose)).alias("loose"),
    )


def vote_patterns(found: DataFrame) -> list[tuple[dict, int]]:
    """Distinct patterns of votes and shape with their counts over all documents; at most a few hundred rows."""
    names = (*VOTES, *SHAPE, "base")
    rows = found.select(F.explode(F.concat("base", "loose")).alias("c")).groupBy(*[F.col(f"c.{n}").alias(n) for n in names]).agg(F.count(F.lit(1)).alias("n"))
    return sorted(((r.asDict(), r["n"]) for r in rows.collect()), key=lambda x: sorted((k, str(v)) for k, v in x[0].items()))


def reliabilities(patterns, rounds: int = 100) -> tuple[list[float], dict]:
    """Probability of each pattern to be personal data, and P(vote | true?) of each labeler among its votes, by EM.

    The start is the share of votes for a pattern; from there on each kind has its own prior.
    """
    cast = [[d[v] for v in VOTES if d[v] >= 0] for d, _ in patterns]
    p = [(0.5 + sum(c)) / (1 + len(c)) for c in cast]
    said: dict = {}
    for _ in range(rounds):
        tally: dict = defaultdict(lambda: 0.5)
        for (d, n), q in zip(patterns, p, strict=True):
            for c, x in ((1, n * q), (0, n * (1 - q))):
                tally["kind", d["kind"], c] += x
                for v in VOTES:
                    tally[v, d[v], c] += x
        said = {(v, k, c): (tally[v, k, c] + (k == c)) / (tally[v, 0, c] + tally[v, 1, c] + 1) for v in VOTES for k in (0, 1) for c in (0, 1)}
        p = []
        for d, _ in patterns:
            odds = math.log(tally["kind", d["kind"], 1] / tally["kind", d["kind"], 0])
            odds += sum(math.log(said[v, d[v], 1] / said[v, d[v], 0]) for v in VOTES if d[v] >= 0)
            p.append(1 / (1 + math.exp(-max(-30.0, min(30.0, odds)))))
    return p, said


def _inputs(d: dict) -> dict[str, float]:
    """Span features: the kind, its shape, and what each labeler says."""
    out = {"bias": 1.0, f"kind{d['kind']}": 1.0, f"spaced{d['kind']}": float(d["spaced"])}
    out |= {f"{v}{d[v]}": 1.0 for v in VOTES if d[v] >= 0}
    return {k: v for k, v in out.items() if v}


def train(found: DataFrame) -> dict[str, float]:
    """Weights of the span classifier: logistic regression on the EM probabilities of the patterns."""
    patterns = vote_patterns(found)
    weights: dict[str, float] = defaultdict(float)
    if not patterns:
        return {}
    p, _ = reliabilities(patterns)
    total = sum(n for _, n in patterns)
    for _ in range(2000):
        grad: dict[str, float] = defaultdict(float)
        for (d, n), q in zip(patterns, p, strict=True):
            x = _inputs(d)
            z = sum(weights[k] * v for k, v in x.items())
            e = (1 / (1 + math.exp(-max(-30.0, min(30.0, z)))) - q) * n / total
            for k, v in x.items():
                grad[k] += e * v
        for k, g in grad.items():
            weights[k] -= 2.0 * (g + 1e-4 * weights[k])
    return dict(weights)


def probability(weights: dict[str, float], x: Column) -> Column:
    w = lambda k: F.lit(float(weights.get(k, 0.0)))
    z = w("bias")
    for v in VOTES:
        z = z + F.when(x[v] == 1, w(f"{v}1")).when(x[v] == 0, w(f"{v}0")).otherwise(F.lit(0.0))
    for k in range(len(KINDS)):
        z = z + F.when(x["kind"] == k, w(f"kind{k}") + w(f"spaced{k}") * x["spaced"]).otherwise(F.lit(0.0))
    return 1 / (1 + F.exp(-z))


def found_spans(docs: DataFrame) -> DataFrame:
    """doc_id, base and spans: arrays of struct(kind, start, end), in the order of kinds, then starts."""
    c = stored(candidates(docs))
    weights = train(c)
    short = lambda x: F.struct(x["kind"].alias("kind"), x["start"].alias("start"), x["end"].alias("end"))
    extra = F.filter("loose", lambda x: probability(weights, x) >= ACCEPT) if weights else F.filter("loose", lambda x: F.lit(False))
    out = c.select("doc_id", F.transform("base", short).alias("base"), F.array_sort(F.transform(F.concat("base", extra), short)).alias("spans"))
    return reads(out, c)


def _listed(spans: str) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"], x["end"])), ",")


def report(docs: DataFrame) -> DataFrame:
    """The contract's row for each document, with n_spans (spans of any kind) and n_secret besides."""
    s = found_spans(docs)

    def count(spans: str, kind: str) -> Column:
        return F.size(F.filter(spans, lambda x: x["kind"] == KINDS.index(kind))).cast("long").alias(f"n_{kind}")

    n = [count("base", k) for k in BASE]
    return s.select("doc_id", *n, F.sha2(_listed("base"), 256).alias("base_sha256"), _listed("spans").alias("spans"),
                    count("spans", "secret"), F.size("spans").cast("long").alias("n_spans"))


def masked(docs: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind in angle brackets."""
    s = found_spans(docs.select("doc_id", "text").withColumn("doc_id", F.struct("doc_id", text_of().alias("t")))).select(
        "doc_id.doc_id", "doc_id.t", F.sort_array(F.transform("spans", lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end"), x["kind"].alias("kind")))).alias("s"))
    names = F.array(*[F.lit(k) for k in KINDS])
    out = F.aggregate(
        "s", F.struct(F.lit("").alias("o"), F.lit(0).alias("at")),
        lambda a, x: F.when(x["start"] < a["at"], a).otherwise(F.struct(
            F.concat(a["o"], F.substring(F.col("t"), a["at"] + 1, x["start"] - a["at"]), F.lit("<"), F.get(names, x["kind"]), F.lit(">")).alias("o"), x["end"].alias("at"))),
        lambda a: F.concat(a["o"], F.substring(F.col("t"), a["at"] + 1, F.lit(2147483647))),
    )
    return s.select("doc_id", out.alias("text"))
