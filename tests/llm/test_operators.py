"""The training-data operators against SQL, brute force, exact round trips and held-out accuracy, with edge cases."""

import hashlib
import math
import random
import re
from collections import Counter, defaultdict

import pytest
from conftest import SF, rows_of

import corpus_pipeline
from boxcrack.llm import (
    components, decontaminate, line_dedup, lm_score, pii, quality_rules, queries, rule_ensemble, sentencepiece_bpe, sharding, simhash, toxicity,
)
from boxcrack.llm.common import table

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
PHRASE = "one two three four five six seven eight nine ten eleven twelve"


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, SF, "documents").cache()


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty, very long and repeated texts, ties, and extra columns with the operators' names."""
    rows = [
        (1, None, None, None, None), (None, "a b c", "en", "s", 5), (None, None, "en", "s", 0), (2, "", "en", "s", 0), (3, " \n\t\n", "en", "s", 3),
        (4, f"{PHRASE} Ärger\n{PHRASE} x@y.org", "de", "s", 9), (4, f"{PHRASE} Ärger\n{PHRASE} x@y.org", "de", "s", 9), (5, f"ZERO, {PHRASE.upper()}!", "en", "s", 9),
        (6, "lorem " * 30_000, "en", "s", 9), (7, "z" * 150_000, "en", "s", 9), (8, "🙂 ▁   中文 a\x00b", "en", "s", 9),
    ]
    extra = "th long, t string, w string, row string, kept string, fp long, gone string, score double, label int, k1 long"
    more = "r_doc long, r_th long, r_gone string, found string, found_id long, node string, `a.b` string"
    return spark.createDataFrame([(*r, 7, "t", "w", "r", "k", 1, "g", 0.5, 1, 2, 3, 4, "r", "f", 5, "n", "ab") for r in rows], f"{DOCS}, {extra}, {more}")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def items(spark):
    rows = [(1, PHRASE), (1, PHRASE), (2, PHRASE), (3, None), (4, "..."), (5, "six seven"), (None, "zero one")]
    return spark.createDataFrame(rows, "item_id long, text string")


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(5, 1, 0), (6, 0, 1), (99, 1, 1), (8, None, None), (None, 1, 1)], "doc_id long, quality int, toxic int")


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_equals_sql(spark, duck, name):
    got = queries.queries()[name](spark, SF).toPandas()
    want = duck(queries.oracle_sql()[name])
    assert rows_of(got) == rows_of(want)


@pytest.mark.parametrize("name", ["op1_sharding", "op2_decontaminate", "op3_quality_rules"])
def test_odd_rows_equal_sql(spark, duck, odd, items, name):
    run = {"op1_sharding": sharding.assign, "op2_decontaminate": lambda d: decontaminate.report(d, items), "op3_quality_rules": quality_rules.judged}[name]
    # The SQL copies a document's words for each of its windows, so the longest texts stay out here
    some = odd.where("doc_id < 6")
    got = run(some).toPandas()
    want = duck(queries.oracle_sql()[name], documents=some.toPandas(), benchmark=items.where("item_id is not null").toPandas())
    if name == "op2_decontaminate":
        got = decontaminate.report(some, items.where("item_id is not null")).toPandas()
    if name == "op1_sharding":
        got, want = got.drop_duplicates(), want.drop_duplicates()
    assert rows_of(got) == rows_of(want)


def reports(items, labels):
    return {
        "op1": sharding.assign, "op2": lambda d: decontaminate.report(d, items), "op3": quality_rules.judged, "op4": lambda d: rule_ensemble.report(d, labels),
        "op5": lambda d: toxicity.report(d, labels), "op6": pii.report, "op7": line_dedup.report, "op8": lambda d: sentencepiece_bpe.digests(d, queries.TOKENIZER),
        "op9": lm_score.report, "op10": simhash.groups,
    }


@pytest.mark.parametrize("op", [f"op{n}" for n in range(1, 11)])
def test_every_row_of_odd_and_empty_tables(odd, none, items, labels, op):
    run = reports(items, labels)[op]
    got = run(odd).toPandas()
    assert len(got) == odd.count()
    a = [tuple(map(str, r)) for r in got[got.doc_id == 4].itertuples(index=False)]
    assert a[0] == a[1]  # repeated rows get equal results
    assert run(none).count() == 0


@pytest.mark.parametrize("stage", [f for _, f in corpus_pipeline.STAGES[:-1]])
def test_stages_keep_columns(spark, odd, none, stage):
    got = stage(spark, odd, SF)
    assert got.columns == odd.columns and got.schema == odd.schema
    ids = [(r["doc_id"], r["a.b"]) for r in got.collect()]
    assert set(ids) <= {(r["doc_id"], "ab") for r in odd.collect()}
    assert stage(spark, none, SF).count() == 0


# -- 1


def test_shards_fit_their_limit(spark, docs, tmp_path):
    s = sharding.shards(docs, 100_000).collect()
    assert all(r["shard_bytes"] <= 100_000 and not r["oversize"] for r in s) and sum(r["n_docs"] for r in s) == docs.count()
    bits = sorted(r["shard"] for r in s)
    assert sum(2.0 ** -len(b) for b in bits) <= 1 and not any(b.startswith(a) for a, b in zip(bits, bits[1:]))
    sharding.write(docs, str(tmp_path / "out"), 100_000)
    assert spark.read.parquet(str(tmp_path / "out")).count() == docs.count()


def test_one_key_stays_whole_and_is_marked(spark):
    d = spark.createDataFrame([(1, "a" * 600), (1, "b" * 600), (2, "c")], "doc_id long, text string")
    got = {(r["doc_id"], r["oversize"], r["shard_bytes"]) for r in sharding.assign(d, 1000).collect()}
    assert got == {(1, True, 1200), (2, False, 1)}


# -- 2


def test_phrases_and_proximity(spark, odd, items):
    d = odd.select("doc_id", "text")
    got = {r["doc_id"]: (r["n_hit"], r["n_items"]) for r in decontaminate.report(d, items).collect() if r["contaminated"]}
    assert got == {4: (24, 3), 5: (13, 4)}
    index = decontaminate.positional_index(d.where("doc_id = 5"))
    near = decontaminate.proximity_matches(index, ["three", "five", "four"], 3).collect()
    assert [(r["start"], r["end"]) for r in near] == [(3, 5)]
    assert decontaminate.proximity_matches(index, ["one", "five"], 3).count() == 0


def test_items_near_by_brute_force(spark):
    """Windows out of order, spread, with repeated words and of one or two words; the span decides."""
    rng = random.Random(8)
    items = {i: " ".join(rng.choices("abcdefgh", k=rng.choice([1, 2, 3, 4, 5]))) for i in range(12)}
    texts = {i: " ".join(rng.choices("abcdefghxyz", k=rng.choice([0, 3, 12, 40]))) for i in range(40)}
    frame = lambda rows, name: spark.createDataFrame(list(rows.items()), f"{name} long, text string")
    for width, span in ((3, 4), (3, 7), (10, 5)):
        got = {r["doc_id"]: r for r in decontaminate.report(frame(texts, "doc_id"), frame(items, "item_id"), width, span).collect()}
        for i, t in texts.items():
            w, exact, near, hit = t.split(), set(), set(), set()
            for j, x in items.items():
                x = x.split()
                for a in range(max(1, len(x) - width + 1)):
                    win = x[a : a + width]
                    at = [k for k in range(len(w) - len(win) + 1) if w[k : k + len(win)] == win]
                    hit.update(k + m for k in at for m in range(len(win)))
                    exact |= {j} if at else set()
                    near |= {j} if any(set(win) <= set(w[k : k + span]) for k in range(len(w))) else set()
            assert (got[i]["n_hit"], got[i]["n_items"], got[i]["n_near"]) == (len(hit), len(exact), len(near))


def test_proximity_by_brute_force(spark):
    """Repeated terms on both sides of the rarest one."""
    rng = random.Random(2)
    texts = {0: "b x a x x b c" + " x" * 20 + " c c c", **{i: " ".join(rng.choices("aabbbccccdx", k=25)) for i in range(1, 30)}}
    d = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    words = {i: t.split() for i, t in texts.items()}
    terms, span = {"a", "b", "c"}, 5
    rare = min(terms, key=lambda t: (sum(w.count(t) for w in words.values()), t))
    want = set()
    for i, w in words.items():
        for p in (k for k, x in enumerate(w) if x == rare):
            fits = [(e - s, s, e) for s in range(p + 1) for e in range(p, len(w)) if e - s < span and terms <= set(w[s : e + 1])]
            if fits:
                want.add((i, *min(fits)[1:]))
    got = {(r["doc_id"], r["start"], r["end"]) for r in decontaminate.proximity_matches(decontaminate.positional_index(d), sorted(terms), span).collect()}
    assert got == want and (0, 2, 6) in got


# -- 3


def test_ledger_policies_and_ablations(docs, tmp_path):
    led = quality_rules.write_ledger(docs, str(tmp_path / "ledger"))
    assert led.select("doc_id", "failed_rules").exceptAll(quality_rules.ledger(docs).select("row.doc_id", "failed_rules")).count() == 0
    assert quality_rules.apply_policy(led, "strict").first()["policy"] == quality_rules.version_of("strict@1") == "strict@1"
    table_ = {(r["kept_by_a"], r["kept_by_b"]): r["n"] for r in quality_rules.compare(led, "strict", "base@1").collect()}
    assert (True, False) not in table_ and sum(table_.values()) == docs.count()
    with pytest.raises(KeyError):
        quality_rules.version_of("strict@7")
    kept = {p: quality_rules.apply_policy(led, p).where("kept").count() for p in quality_rules.POLICIES}
    assert kept["base"] >= kept["standard"] >= kept["strict"] > 0
    rows = {r["rule"]: r for r in quality_rules.ablations(led, "standard").collect()}
    assert all(r["kept_with"] == kept["standard"] and r["kept_without"] - r["kept_with"] == r["only_this"] for r in rows.values())
    assert quality_rules.coverage(led).first()["n"] == docs.count()
    assert quality_rules.keep_good(docs).count() == kept["standard"]


def test_repeat_words_by_brute_force(spark):
    rng = random.Random(5)
    texts = [" ".join(rng.choice("abc") for _ in range(rng.randint(0, 30))) for _ in range(300)]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in quality_rules.judged(d).collect():
        w = texts[r["doc_id"]].split()
        seen = Counter(zip(w, w[1:], w[2:]))
        hit = {k + j for k in range(len(w) - 2) if seen[w[k], w[k + 1], w[k + 2]] > 1 for j in range(3)}
        assert r["n_repeat_words"] == len(hit)


# -- 4 and 5


def held_out(spark, report, label):
    """Scores, predictions and labels of the held-out rows of a larger table."""
    sf = SF.replace("0.001", "0.01")
    got = report(table(spark, sf, "documents"), table(spark, sf, "labels"))
    j = got.join(table(spark, sf, "labels"), "doc_id").where("held_out").toPandas()
    assert j.score.between(0, 1).all()
    return j.score.to_numpy(), j.predicted.to_numpy(), j[label].to_numpy()


def auc(score, y):
    """Share of pairs of a row of either label that the score puts in order."""
    a, b = score[y == 1], score[y == 0]
    return ((a[:, None] > b[None]).mean() + (a[:, None] == b[None]).mean() / 2)


def test_quality_classifier_on_held_out_rows(spark):
    score, predicted, y = held_out(spark, rule_ensemble.report, "quality")
    assert (predicted == y).mean() > 0.95 and auc(score, y) > 0.95
    assert (predicted[y == 0] == 0).mean() > 0.85  # the rarer label, which a constant answer never finds


def test_toxicity_on_held_out_rows(spark):
    score, predicted, y = held_out(spark, toxicity.report, "toxic")
    assert (predicted == y).mean() > 0.9 and auc(score, y) > 0.9
    assert (predicted[y == 1] == 1).mean() > 0.5 and (predicted[y == 0] == 0).mean() > 0.95


def test_training_rows_are_bounded_and_fixed(spark):
    labels = spark.range(500).selectExpr("id as doc_id", "cast(id % 2 as int) as toxic")
    pick = lambda parts: sorted(r["doc_id"] for r in toxicity.sample_labels(labels.repartition(parts), "toxic", 5, 0, 60).collect())
    assert pick(1) == pick(7) and len(pick(3)) == 60


def test_rules_compile_to_what_they_hold(spark, docs):
    labels = table(spark, SF, "labels")
    model = rule_ensemble.train(docs, labels)
    s = rule_ensemble.statistics(docs.select("doc_id", "text")).cache()
    pdf = s.toPandas()
    for rule in model.rules[:10]:
        assert s.where(rule.column()).count() == rule.holds({k: pdf[k].to_numpy() for k in rule_ensemble.STATISTICS}).sum()


def test_held_out_rows_are_the_contracts(spark):
    import zlib

    d = spark.range(200).selectExpr("id as doc_id")
    for m, r in ((4, 2), (5, 0)):
        got = {x["doc_id"]: x["h"] for x in d.select("doc_id", toxicity.held("doc_id", m, r).alias("h")).collect()}
        assert all(h == (zlib.crc32(str(i).encode()) % m == r) for i, h in got.items())


# -- 6


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = int(c) * (1 + i % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def base_spans(t):
    patterns = {
        "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
        "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    }
    for kind, p in patterns.items():
        for m in re.finditer(p, t or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m[0].split(".") if x.isdigit()), "card": 13 <= len(d) <= 19 and luhn(d or "1"), "phone": 9 <= len(d) <= 15}
            if ok[kind]:
                yield f"{kind}:{m.start()}:{m.end()}"


def test_base_spans_by_brute_force(spark, docs):
    rng = random.Random(2)
    texts = ["".join(rng.choice("ab.@-+ 0123456789()%_é🙂4") for _ in range(rng.randint(1, 200))) for _ in range(300)]
    texts += ["x@y.z_foo@b.c", "a@b@c.d", "1.2.3.4.5.6.7.8", "4" * 500, "1.2.3.4 " * 700, None, ""]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").unionByName(docs.selectExpr("doc_id + 10000 as doc_id", "text"))
    by_id = dict(d.toPandas().itertuples(index=False, name=None))
    for r in pii.report(d).collect():
        want = list(base_spans(by_id[r["doc_id"]]))
        assert r["base_sha256"] == hashlib.sha256(",".join(want).encode()).hexdigest()
        assert set(want) <= set(r["spans"].split(","))
        assert r["n_email"] == sum(x.startswith("email") for x in want)


def test_weak_labels_add_spans_and_mask(spark):
    rows = [(i, f"mail user{i}@example.com or call +1 (743) 555-{3000 + i} now") for i in range(60)] + [(100, "contact bob (at) example.com today")]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["spans"] for r in pii.report(d).collect()}
    assert got[100] == "email:8:28"
    assert {r["doc_id"]: r["text"] for r in pii.masked(d).collect()}[3] == "mail <email> or call <phone> now"


def test_labelers_add_planted_spans_and_no_decoys(spark):
    """Spans beyond the base, planted among plain words, each beside decoys of the same shape; nothing names the truth."""
    rng = random.Random(6)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(3, 8)))
    digits = lambda n: "".join(rng.choice("0123456789") for _ in range(n))
    hexes = lambda n: "".join(rng.choice("0123456789abcdef") for _ in range(n))

    def card(ok):
        while True:
            c = "4" + digits(15)
            if luhn(c) == ok:
                return c

    true = {
        "email": lambda: ("contact", f"{word()} (at) {word()}.com"), "ip": lambda: ("server", f"{rng.randint(1, 9)}[.]{rng.randint(20, 99)}[.]7[.]{rng.randint(1, 9)}"),
        "phone": lambda: ("phone", f"(4{digits(2)}) {digits(3)}-{digits(4)}"), "secret": lambda: (f"{rng.choice(['token', 'api_key', 'secret'])} =", hexes(40)),
    }
    decoy = [lambda: f"order {card(False)}", lambda: f"build {digits(3)}-section-{word()}-of-{word()}", lambda: f"version 1.2.{rng.randint(300, 900)}.4", lambda: f"invoice {card(False)}"]
    rows, want, wrong = [], set(), 0
    for i in range(600):
        text = " ".join(word() for _ in range(10))
        for _ in range(rng.randint(0, 2)):
            text += f" mail {word()}@{word()}.org or +1 212 555 {digits(4)}, {card(True)}"
        if i % 3 == 0:
            kind = rng.choice(list(true))
            lead, value = true[kind]()
            text += f" {lead} {value}"
            want.add((i, f"{kind}:{len(text) - len(value)}:{len(text)}"))
        if i % 3 == 1:
            text += " " + rng.choice(decoy)()
        rows.append((i, text + "\n" + word()))
    got = set()
    for r in pii.report(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        base = set(base_spans(rows[r["doc_id"]][1]))
        got |= {(r["doc_id"], x) for x in r["spans"].split(",") if x and x not in base}
        assert r["n_spans"] == len([x for x in r["spans"].split(",") if x])
    assert len(want & got) >= 0.9 * len(want) and len(got - want) <= 0.05 * len(want)


def test_reliabilities_are_learnt():
    """A labeler that votes at random is told from two that agree."""
    rng = random.Random(3)
    votes = Counter()
    for _ in range(4000):
        y = rng.random() < 0.4
        votes[int(y) if rng.random() < 0.9 else int(not y), int(y) if rng.random() < 0.85 else int(not y), rng.randint(0, 1)] += 1
    patterns = [({"kind": 0, "spaced": 0, "base": False, "v_pattern": a, "v_gazetteer": b, "v_context": c}, n) for (a, b, c), n in votes.items()]
    p, said = pii.reliabilities(patterns)
    assert said["v_pattern", 1, 1] > 0.8 and said["v_gazetteer", 1, 1] > 0.75 and abs(said["v_context", 1, 1] - said["v_context", 1, 0]) < 0.15


# -- 7


def chunk_ranges(lines):
    """The definition, line by line: (first line, lines) of every chunk of a text."""
    import xxhash

    mask, base = (1 << 64) - 1, 0x9E3779B97F4A7C15
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in lines]
    w = [len(re.findall(r"[^\x20\x09-\x0D]+", x)) for x in lines]
    out, start = set(), 0
    for i in range(len(lines)):
        roll = sum(h[i - k] * base**k for k in range(min(i, line_dedup.SEAM - 1) + 1)) & mask
        roll = ((roll ^ roll >> 29) * 0xD6E8FEB86659FD93 & mask) >> 32
        if roll % line_dedup.EACH == 0 or i + 1 == len(lines):
            if sum(w[start : i + 1]) >= line_dedup.LEAST:
                out.add((start, i + 1 - start))
            start = i + 1
    for a in range(len(lines)):
        to = next((b for b in range(a + 1, len(lines) + 1) if sum(w[a:b]) >= line_dedup.RUN), None)
        if w[a] and to:
            out.add((a, to - a))
        since = next((b for b in range(a, -1, -1) if sum(w[b : a + 1]) >= line_dedup.RUN), None)
        if w[a] and since is not None:
            out.add((since, a + 1 - since))
    return sorted(out)


def lines_gone(texts):
    """By brute force over whole chunk texts: the lines that go from each document (id, text)."""
    occ = defaultdict(list)
    for i, t in sorted(texts.items()):
        lines = t.split("\n")
        for first, n in chunk_ranges(lines):
            occ["\n".join(lines[first : first + n])].append((i, first, n))
    gone = defaultdict(set)
    for places in occ.values():
        keep, end = places[0][0], places[0][1] + places[0][2]
        for i, first, n in places:
            if i != keep:
                gone[i].update(range(first, first + n))
        for i in {i for i, _, _ in places}:  # within a document the first copy's end decides
            own = [(first, n) for j, first, n in places if j == i]
            end = own[0][0] + own[0][1]
            for first, n in own:
                if first >= end:
                    gone[i].update(range(first, first + n))
    return gone


def removed(r):
    return [k for x in r["removed_lines"].split(",") if x for a, b in [map(int, x.split("-"))] for k in range(a, b + 1)]


def test_line_chunks_by_brute_force(spark, docs):
    texts = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect() if len(r["text"]) < 20_000}
    d = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    want = lines_gone(texts)
    for r in line_dedup.report(d).collect():
        assert removed(r) == sorted(want[r["doc_id"]]) and r["n_removed"] == len(want[r["doc_id"]])
    assert sum(map(bool, want.values())) > 5


def test_boundaries_move_with_the_text():
    """Lines before a passage change nothing from its second boundary on."""
    rng = random.Random(4)
    lines = [" ".join(f"w{rng.getrandbits(20)}" for _ in range(6)).encode() for _ in range(200)]
    def chunks(x):
        owner, first, n, again, keys = line_dedup.ranges_of([b"\n".join(x)])
        return {(tuple(x[a : a + k]), keys[16 * i : 16 * i + 16]) for i, (a, k) in enumerate(zip(first.tolist(), n.tolist()))}
    whole, moved = chunks(lines), chunks([b"another line of a few words", *lines])
    assert len(whole - moved) <= 2 and len({len(t) for t, _ in whole}) > 5


def test_equal_hashes_lose_nothing(spark, monkeypatch):
    """Where different lines share a hash, all is done again with other hashes."""
    seeds, real = [], line_dedup.collided
    monkeypatch.setattr(line_dedup, "collided", lambda m, f, seed: seeds.append(real(m, f, seed)) or seed < 2)
    p = "\n".join(" ".join(f"w{k}x{j}" for j in range(30)) for k in range(3))
    d = spark.createDataFrame([(i, f"own {i}\n{p}") for i in range(3)], "doc_id long, text string")
    assert [r["text"] for r in line_dedup.cleaned(d).orderBy("doc_id").collect()] == [f"own 0\n{p}", "own 1", "own 2"]
    assert seeds == [False] * 3
    bad = spark.createDataFrame([("a b", [(0, 1, True, 1, 1)]), ("c d", [(0, 1, True, 1, 1)])], "text string, f array<struct<first:int,n:int,gone:boolean,k1:bigint,k2:bigint>>")
    assert real(bad, "f", 0)


def test_shared_passages_go_and_other_lines_stay(spark):
    passage = "\n".join(" ".join(f"w{k}x{j}" for j in range(30)) for k in range(3))
    rows = [(i, f"own line {i} of this text\n{passage}\nend {i}") for i in range(50)]
    got = {r["doc_id"]: r["text"] for r in line_dedup.cleaned(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[0] == rows[0][1]
    assert all(got[i] == f"own line {i} of this text\nend {i}" for i in range(1, 50))


@pytest.mark.parametrize("width", [1, 4, 12, 24, 60])
def test_repeated_stretches_go_whole_in_any_context(spark, width):
    """By brute force: every line of a stretch of 50 words or more that an earlier document has goes, no other line."""
    rng = random.Random(width)
    fresh = lambda tag, n: " ".join(f"{tag}{rng.getrandbits(40):x}" for _ in range(n))
    passages = [[fresh("p", width) for _ in range(-(-size // width))] for size in (50, 55, 60, 90)]
    lines = {}
    for i in range(40):
        lines[i] = [fresh("o", rng.randint(1, 24)) for _ in range(3)]
        for p in rng.sample(passages, 2) + [passages[0][: 40 // width]]:  # the last one is too short to go by itself
            lines[i] += [*p, *[fresh("o", rng.randint(1, 24)) for _ in range(2)]]
    count = lambda x: sum(len(y.split()) for y in x)
    stretches = defaultdict(set)
    for i, x in lines.items():
        for a in range(len(x)):
            for b in range(a + 1, len(x) + 1):
                if 50 <= count(x[a:b]) <= 180:
                    stretches[tuple(x[a:b])].add((i, a))
    gone = defaultdict(set)
    for s, places in stretches.items():
        for i, a in places:
            if i != min(places)[0]:
                gone[i].update(range(a, a + len(s)))
    d = spark.createDataFrame([(i, "\n".join(x)) for i, x in lines.items()], "doc_id long, text string")
    got = {r["doc_id"]: removed(r) for r in line_dedup.report(d).collect()}
    chunked = lines_gone({i: "\n".join(x) for i, x in lines.items()})
    for i in lines:
        assert gone[i] <= set(got[i]) == chunked[i]
        assert all(lines[i][k].startswith("p") for k in got[i])
    texts = {r["doc_id"]: r["text"].split("\n") for r in line_dedup.cleaned(d).collect()}
    assert all(texts[i] == [y for k, y in enumerate(x) if k not in got[i]] for i, x in lines.items())
    assert sum(map(len, gone.values())) > 1000 // width


def test_copies_of_a_stretch_within_a_document(spark):
    """The first copy stays whole, also where copies of a run overlap."""
    own = [f"line {k} of four" for k in range(20)]
    rows = [(1, "\n".join(["x"] * 120)), (2, "\n".join([*own, "between", *own]))]
    got = {r["doc_id"]: r["text"] for r in line_dedup.cleaned(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[2] == "\n".join([*own, "between"])
    assert set(got[1].split("\n")) == {"x"} and 50 <= len(got[1].split("\n")) < 120


# -- 8


def test_tokens_equal_the_library(spark, docs, odd):
    from boxcrack import _tokenizer_assets
    import sentencepiece

    lib = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path(queries.TOKENIZER))
    d = docs.select("doc_id", "text").unionByName(odd.select("doc_id", "text"))
    by_id = defaultdict(set)
    for r in sentencepiece_bpe.digests(d, queries.TOKENIZER).collect():
        by_id[r["doc_id"]].add((r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]))
    want = defaultdict(set)
    for i, t in ((r["doc_id"], r["text"] or "") for r in d.collect()):
        ids = lib.encode(t, add_eos=True)
        want[i].add((len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(lib.decode(ids).encode()).hexdigest()))
    assert by_id == want
    some = docs.limit(20)
    back = {r["doc_id"]: r["text"] for r in sentencepiece_bpe.decoded(sentencepiece_bpe.encoded(some, queries.TOKENIZER), queries.TOKENIZER).collect()}
    assert back == {r["doc_id"]: r["text"] for r in some.collect()}


# -- 9


@pytest.mark.parametrize("order, least", [(1, 1), (2, 2), (3, 2), (3, 1), (4, 1)])
def test_scores_by_brute_force(spark, docs, order, least, monkeypatch):
    monkeypatch.setattr(lm_score, "BLOCK_BYTES", 50_000)
    monkeypatch.setattr(lm_score, "BUCKET_GRAMS", 3000)
    some = docs.where("doc_id < 120")
    words = {r["doc_id"]: r["text"].lower().split() for r in some.collect()}
    c = [Counter(), *[Counter() for _ in range(order)]]
    for w in words.values():
        for n in range(1, order + 1):
            c[n].update(tuple(w[k : k + n]) for k in range(len(w) - n + 1))
    total = sum(c[1].values())

    def one(gram):
        if len(gram) == 1:
            return math.log(c[1][gram] / total)
        if c[len(gram)][gram] >= least:
            return math.log(c[len(gram)][gram] / c[len(gram) - 1][gram[:-1]])
        return math.log(0.4) + one(gram[1:])

    for r in lm_score.report(some, order, least=least).collect():
        w = words[r["doc_id"]]
        want = sum(one(tuple(w[max(0, k - order + 1) : k + 1])) for k in range(len(w)))
        assert math.isclose(r["log_score"], want, rel_tol=1e-9, abs_tol=1e-9)


def test_query_scores_every_trigram(spark, monkeypatch):
    """The registered query: three words, n-grams that occur once included."""
    rows = [(1, "a b c d"), (2, "a b e"), (3, "x"), (4, None), (5, "b c")]
    monkeypatch.setattr(queries, "table", lambda *_: spark.createDataFrame(rows, "doc_id long, text string"))
    got = {r["doc_id"]: r["log_score"] for r in queries.op9_lm_score(spark, SF).collect()}
    # 10 words: a 2, b 3, c 2; pairs ab 2, bc 2, cd 1, be 1; triples abc, bcd, abe once each.
    want = {1: math.log(2 / 10) + math.log(2 / 2) + math.log(1 / 2) + math.log(1 / 2), 2: math.log(2 / 10) + math.log(2 / 2) + math.log(1 / 2)}
    want |= {3: math.log(1 / 10), 4: 0.0, 5: math.log(3 / 10) + math.log(2 / 3)}
    assert got.keys() == want.keys() and all(math.isclose(got[i], want[i], abs_tol=1e-9) for i in want)


def test_a_stored_model_scores_other_documents(spark, docs, monkeypatch):
    monkeypatch.setattr(lm_score, "BLOCK_BYTES", 50_000)
    some = docs.where("doc_id < 100")
    model = lm_score.build(some)
    rows = lambda df: {r["doc_id"]: r["log_score"] for r in df.collect()}
    assert rows(lm_score.score(some, model)) == pytest.approx(rows(lm_score.report(some)))
    other = spark.createDataFrame([(1, "qzxa qzxb qzxc qzxd"), (2, None)], "doc_id long, text string")
    want = 4 * math.log(0.5 / model.total) + (1 + 2 + 2) * math.log(0.4)
    assert rows(lm_score.score(other, model)) == pytest.approx({1: want, 2: 0.0})
    model.drop()


# -- 10


def fingerprint(t):
    import xxhash

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    sh = [" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
    hashes = [xxhash.xxh64_intdigest(x.encode(), 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def component(prints, near):
    root = {i: i for i in prints}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(prints)
    for a in ids:
        for b in ids:
            if b < a and near(prints[a], prints[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in prints}


def test_groups_by_brute_force(spark, docs, odd):
    d = docs.select("doc_id", "text").unionByName(odd.where("doc_id is not null and doc_id <> 4").selectExpr("doc_id + 1000 as doc_id", "text"))
    prints = {r["doc_id"]: fingerprint(r["text"]) for r in d.collect()}
    want = component(prints, lambda a, b: (a ^ b).bit_count() <= 2)
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.groups(d).collect()}
    assert got == {i: (f"{prints[i]:016x}", want[i]) for i in prints}


def test_crowded_lists_lose_no_link(spark):
    """More near fingerprints on one list than are paired off: links must connect the same groups."""
    rng = random.Random(9)
    prints = set()
    for base in (rng.getrandbits(64), rng.getrandbits(64), 0, (1 << 64) - 1):
        for _ in range(40):
            x = base
            for b in rng.sample(range(64), rng.choice([0, 1, 1, 2, 3, 4])):
                x ^= 1 << b
            prints.add(x)
    ids = dict(enumerate(sorted(prints)))
    want = component(ids, lambda a, b: (a ^ b).bit_count() <= 2)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    df = spark.createDataFrame([(i, signed(x)) for i, x in ids.items()], "doc_id long, fp long")
    got = {r["fp"]: r["component_id"] for r in simhash.labelled(df).collect()}
    assert got == {signed(x): want[i] for i, x in ids.items()}


def test_one_list_holds_what_shares_enough_bytes(spark):
    """Postings by brute force: two fingerprints meet on a list if and only if they share six positional bytes."""
    rng = random.Random(12)
    prints = [rng.getrandbits(64) for _ in range(20)]
    prints += [x ^ sum(rng.getrandbits(8) << 8 * j for j in rng.sample(range(8), k)) for x in prints for k in (1, 2, 3)]
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    on = defaultdict(set)
    for r in simhash.postings(spark.createDataFrame([(signed(x),) for x in set(prints)], "fp long")).collect():
        on[r["list"]].add(r["fp"] % (1 << 64))
    met = {(a, b) for x in on.values() for a in x for b in x if a < b}
    shared = lambda a, b: sum((a ^ b) >> 8 * j & 255 == 0 for j in range(8))
    assert met == {(a, b) for a in set(prints) for b in set(prints) if a < b and shared(a, b) >= 6}


def shingles(t, n=5):
    w = "".join(c.lower() if "A" <= c <= "Z" else c for c in t).split()
    return {tuple(w[k : k + n]) for k in range(max(1, len(w) - n + 1))}


def near_copies():
    """Texts in groups of different sizes, changed a word here and there."""
    rng = random.Random(13)
    word = lambda: f"w{rng.getrandbits(14)}"
    texts, n = [], 0
    for size in [1] * 30 + [2] * 10 + [5] * 4 + [60]:
        own = [word() for _ in range(rng.choice([12, 80, 250]))]
        for _ in range(size):
            t = list(own)
            for _ in range(int(rng.choice([0, 0.004, 0.02, 0.03, 0.1]) * len(t))):
                t[rng.randrange(len(t))] = word()
            texts.append(" ".join(t))
    rng.shuffle(texts)
    return dict(enumerate(texts))


def test_one_of_each_group_stays_at_the_bar(spark):
    """Five words, 0.8: by brute force nearly every pair at the bar is found, and nothing below it goes."""
    texts = near_copies()
    sets = {i: shingles(t) for i, t in texts.items()}
    pairs = {(a, b) for a in texts for b in texts if a < b and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    d = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    stays = {r["doc_id"] for r in simhash.keep_one(d).collect()}
    roots = component(dict.fromkeys(texts), lambda x, y: False)
    for a, b in sorted(pairs):
        x, y = roots[a], roots[b]
        roots = {k: min(x, y) if v in (x, y) else v for k, v in roots.items()}
    want = set(roots.values())
    assert want <= stays  # a document without a like one stays
    assert len(stays - want) <= 0.02 * len(pairs)
    assert len(pairs) > 500 and all(math.isclose(simhash.similarity_of(texts[a], texts[b]), len(sets[a] & sets[b]) / len(sets[a] | sets[b])) for a, b in list(pairs)[:50])


def test_pairs_apart_from_the_text_that_a_long_list_is_compared_with(spark):
    """Two texts that share one long list and nothing else, and are not similar to the text that the list's are compared with."""
    own = [f"w{k}" for k in range(40)]
    texts = {i: " ".join([*own, f"end{i}"]) for i in range(20)} | {20: " ".join(f"v{k}" for k in range(40)), 21: " ".join(f"v{k}" for k in range(42)), 22: "alone"}
    node = {i: hashlib.md5(t.encode()).hexdigest() for i, t in texts.items()}
    rows = [(node[i], i << 40 | (i * 2654435761) ** 3 % (1 << 39), [7, *range(1000 + 100 * i, 1000 + 100 * i + simhash.BANDS - 1)]) for i in texts]
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {frozenset((r["a"], r["b"])) for r in simhash.similar(docs, spark.createDataFrame(rows, "node string, fp long, bands array<long>")).collect()}
    assert frozenset((node[20], node[21])) in got
    alike = {frozenset((node[a], node[b])) for a in texts for b in texts if a != b and simhash.similarity_of(texts[a], texts[b]) >= 0.8}
    assert got <= alike and len(got) >= 20  # 19 links or more connect the first 20 texts


def test_sets_are_joined_exactly(spark):
    """Every pair of the similarity is among the candidates, but for pairs of one root; by brute force."""
    rng = random.Random(5)
    sets = {}
    for i in range(120):
        base = set(range(40)) if i % 2 else set(rng.sample(range(60), 40))
        sets[i] = (base - set(rng.sample(sorted(base), rng.choice([0, 1, 3, 6])))) | {1000 + rng.randrange(30) for _ in range(rng.choice([0, 1, 2, 4]))}
    rows = [(f"n{i:03}", f"r{i if i % 5 else 0}", sorted(s)) for i, s in sets.items()]
    for similarity in (0.8, 0.5, 1.0):
        got = {(r["a"], r["b"]) for r in simhash.overlapping(spark.createDataFrame(rows, "node string, root string, hashes array<bigint>"), similarity).collect()}
        want = {(f"n{a:03}", f"n{b:03}") for a in sets for b in sets if a > b and (a % 5 or b % 5) and len(sets[a] & sets[b]) >= similarity * len(sets[a] | sets[b])}
        assert want and want <= got and not any(a[1:] == b[1:] or (int(a[1:]) % 5 == 0 and int(b[1:]) % 5 == 0) for a, b in got)


def test_repeated_rows_and_missing_ids_stay_once(spark):
    t = "one two three four five six seven eight"
    rows = [(3, t, "a"), (3, t, "b"), (None, t, "a"), (None, "alone here with words", "a"), (None, "alone here with words", "a"), (5, None, "a"), (6, "", "a"), (7, " ", "a"), (2, "x", "a")]
    got = simhash.keep_one(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    assert sorted((str(r["doc_id"]), r["text"]) for r in got) == [("2", "x"), ("3", t), ("5", None), ("None", "alone here with words")]


def test_components_of_long_paths(spark):
    edges = spark.range(200).selectExpr("id as a", "id + 1 as b").unionByName(spark.createDataFrame([(500, 501), (501, 501)], "a long, b long"))
    got = {r["node"]: r["root"] for r in components.components(edges).collect()}
    assert got == {**{i: 0 for i in range(201)}, 500: 500, 501: 500}


# -- the pipeline


def test_pipeline_by_stages(spark):
    docs = table(spark, SF, "documents")
    kept = docs
    sizes = []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        kept = spark.createDataFrame(stage(spark, kept, SF).toPandas(), DOCS)
        sizes.append(kept.count())
    assert docs.count() >= sizes[0] == sizes[1] >= sizes[2] >= sizes[3] > 0
    want = rows_of(corpus_pipeline.STAGES[-1][1](spark, kept, SF).toPandas())
    assert rows_of(corpus_pipeline.run(spark, SF).toPandas()) == want
    assert not any(r["contaminated"] for r in decontaminate.report(kept, table(spark, SF, "benchmark")).collect())
    sets = {r["doc_id"]: shingles(r["text"]) for r in kept.collect()}
    ids = sorted(sets)
    assert not [(a, b) for a in ids for b in ids if a < b and len(sets[a] & sets[b]) >= 0.85 * len(sets[a] | sets[b])]
