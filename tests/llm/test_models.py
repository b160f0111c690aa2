"""Language model, classifier, mixture, packing and the pipeline."""

import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from cocluster.llm import ppm
from cocluster.llm.packing import best_fit, cut, dominance_reduction, encoder, pack, plan, ranked, tokenized_pieces
from cocluster.llm.queries import vocabulary
from cocluster.llm.raking import mix, rake, sampling_rates
from cocluster.llm.rule_ensemble import STATISTICS, fit_quality, fit_rules, score_quality, statistics

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string"


def slow_score(trained, text, order):
    trie = {}
    edge = bytes([ppm.EDGE])
    for t in trained:
        h = edge * order + t + edge
        for i in range(order, len(h)):
            ppm.learn(trie, h[i - order : i], h[i])
    h = edge * order + text + edge
    return sum(ppm.symbol_log(trie, h[i - order : i], h[i]) for i in range(order, len(h)))


@pytest.mark.parametrize("order", [3, 5])
def test_scores_against_the_plain_trie(spark, order):
    r = random.Random(order)
    texts = ["".join(r.choice("abcé D\n") for _ in range(r.randint(0, 60))) for _ in range(40)] + ["", None, "new letters xyz", "ab" * 400]
    df = spark.createDataFrame(list(enumerate(texts)), DOC)
    held = {i for i in range(len(texts)) if zlib.crc32(str(i).encode()) % 5 == 1}
    raw = [(t or "").encode() for t in texts]
    trained = [t for i, t in enumerate(raw) if i not in held]
    low = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
    counts = Counter()
    for t in trained:
        counts.update(t.translate(low).split())
        counts[b""] += 1
    n, below = sum(counts.values()), math.log10(sum(counts.values()) + 0.5 * (len(counts) + 1))
    got = {x["doc_id"]: x for x in ppm.score_documents(df, ppm.train_mark(F.col("doc_id")), order).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(raw):
        tokens = [*t.translate(low).split(), b""]
        x = got[i]
        assert (x["held_out"], x["n_tokens"], x["train_tokens"]) == (i in held, len(tokens), n)
        assert x["n_known"] == sum(w in counts for w in tokens)
        assert x["base_score"] == pytest.approx(sum(math.log10(counts[w] + 0.5) - below for w in tokens))
        assert x["score"] == pytest.approx(slow_score(trained, t, order))
        assert x["code_bits"] == pytest.approx(-x["score"] * math.log2(10))


def test_model_is_a_distribution():
    """After any context, the probabilities of all 256 symbols add up to one."""
    trained = [b"abracadabra", b"abba", b"cadabra"]
    order = 3
    keys, n = np.unique(ppm.runs(trained, order)[0], return_counts=True)
    for context in (b"abr", b"zzz", b"xab", b"\xff\xff\xff", b"bra"):
        base = int.from_bytes(context, "big") << 8
        every = np.array([base | s for s in range(256)], np.uint64)
        whole = np.union1d(keys, every)
        count = np.zeros(len(whole), np.int64)
        count[np.searchsorted(whole, keys)] = n
        logs = ppm.score_runs(whole, count, order)
        assert (10 ** logs[np.searchsorted(whole, every)]).sum() == pytest.approx(1.0)


def test_adaptive_learns():
    r = random.Random(0)
    assert ppm.adaptive_code_length(b"abcabcabcabc" * 20) > ppm.adaptive_code_length(bytes(r.randrange(97, 123) for _ in range(240)))


def test_adaptive_scores(spark):
    rows = spark.createDataFrame([(1, "abab"), (2, None)], DOC)
    got = {r["doc_id"]: r["score"] for r in ppm.adaptive_scores(rows).collect()}
    assert got == {1: pytest.approx(ppm.adaptive_code_length(b"abab")), 2: pytest.approx(ppm.adaptive_code_length(b""))}


def test_scores_edges(spark):
    none = spark.createDataFrame([], DOC)
    assert ppm.score_documents(none, F.lit(True)).count() == 0
    untrained = ppm.score_documents(spark.createDataFrame([(1, "ab", 0)], "doc_id long, text string, score int"), F.lit(False)).head()
    assert untrained["score"] == pytest.approx(-3 * math.log10(256)) and untrained["n_known"] == 0
    twice = ppm.score_documents(spark.createDataFrame([(1, "ab"), (1, "ab"), (None, "x")], DOC), F.lit(True)).collect()
    assert len(twice) == 3


def test_rules_find_a_conjunction():
    random_ = np.random.default_rng(0)
    x = random_.random((2000, len(STATISTICS)))
    y = ((x[:, 2] > 0.5) & (x[:, 5] <= 0.4)).astype(float)
    model = fit_rules(x[:1500], y[:1500])
    assert ((model.score(x[1500:]) >= 0.5) == y[1500:]).mean() > 0.97
    assert 0 < len(model.rules) < 200


def test_compiled_rules_say_what_the_model_says(spark):
    from cocluster.sources.io import load

    docs, labels = load(spark, SF, "documents").select("doc_id", "text"), load(spark, SF, "labels")
    model = fit_quality(docs, labels)
    scored = {r["doc_id"]: r["score"] for r in score_quality(docs, model).collect()}
    rows = docs.collect()
    x = np.array([statistics(r["text"]) for r in rows])
    assert [scored[r["doc_id"]] for r in rows] == pytest.approx(model.score(x).tolist())


def test_quality_on_held_out_labels(spark):
    from cocluster.llm.rule_ensemble import fold
    from cocluster.sources.io import load

    sf = "/root/testdata/sf0.1"
    docs, labels = load(spark, sf, "documents").select("doc_id", "text"), load(spark, sf, "labels")
    held = labels.where(fold(F.col("doc_id")) == 0)
    model = fit_quality(docs, labels)
    rows = score_quality(docs.join(held, "doc_id"), model).select("score", "predicted", "quality").collect()
    good = [r["score"] for r in rows if r["quality"] == 1]
    bad = [r["score"] for r in rows if r["quality"] == 0]
    auc = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert auc > 0.9
    assert np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.9


def test_quality_edges(spark):
    labels = spark.createDataFrame([(1, 1), (None, 0), (2, None)], "doc_id long, quality int")
    docs = spark.createDataFrame([(1, "a b", 9), (2, None, 9), (None, "", 9), (1, "a b", 9)], "doc_id long, text string, score int")
    model = fit_quality(docs, labels)
    rows = score_quality(docs, model).collect()
    assert len(rows) == 4 and all(0 <= r["score"] <= 1 for r in rows)
    assert score_quality(docs.limit(0), fit_quality(docs.limit(0), labels.limit(0))).count() == 0


def plain_rake(cells, targets, rounds=200):
    w = {k: n / sum(cells.values()) for k, n in cells.items()}
    for _ in range(rounds):
        for d, target in enumerate(targets):
            sums = Counter()
            for k, v in w.items():
                sums[k[d]] += v
            w = {k: v * target[k[d]] / sums[k[d]] for k, v in w.items()}
    return w


def test_raking_against_plain_loops(spark):
    r = random.Random(4)
    cells = {(s, x, t): r.randint(1, 100) for s in "ab" for x in "cd" for t in "efg"}
    targets = ({"a": 0.3, "b": 0.7}, {"c": 0.5, "d": 0.5}, {"e": 0.2, "f": 0.2, "g": 0.6})
    df = spark.createDataFrame([(*k, n) for k, n in cells.items()], "source string, lang string, topic string, tokens long")
    wanted = {d: spark.createDataFrame(list(t.items()), f"{d} string, target double") for d, t in zip(("source", "lang", "topic"), targets)}
    fitted = rake(df, wanted, tolerance=1e-7)
    want = plain_rake(cells, targets)
    assert {(x["source"], x["lang"], x["topic"]): x["weight"] for x in fitted.collect()} == pytest.approx(want, abs=1e-5)
    assert fitted.agg({"gap": "max"}).head()[0] <= 1e-6
    total = sum(cells.values())
    for share in (0.1, 0.35):
        rates = {(x["source"], x["lang"], x["topic"]): x["rate"] for x in sampling_rates(rake(df, wanted, share, 1e-7), share).collect()}
        assert max(rates.values()) <= 1
        assert sum(n * rates[k] for k, n in cells.items()) == pytest.approx(share * total, rel=1e-4)
        # what stays has the targets as its marginals, though some cells are full
        for d, target in enumerate(targets):
            stays = Counter()
            for k, n in cells.items():
                stays[k[d]] += n * rates[k] / (share * total)
            assert stays == pytest.approx(target, abs=1e-4)
        if share == 0.1:
            assert rates == pytest.approx({k: share * total * want[k] / n for k, n in cells.items()}, abs=1e-5)


def test_targets_beyond_the_tokens_keep_all(spark):
    """A value with too few tokens keeps them all, the others share the rest in proportion."""
    df = spark.createDataFrame([("a", "x", 10), ("b", "x", 300), ("c", "x", 690)], "source string, lang string, tokens long")
    wanted = {"source": spark.createDataFrame([("a", 0.4), ("b", 0.3), ("c", 0.3)], "source string, target double")}
    fitted = rake(df, wanted, 0.5)
    rows = {x["source"]: x for x in sampling_rates(fitted, 0.5).collect()}
    assert {k: x["rate"] * x["tokens"] for k, x in rows.items()} == pytest.approx({"a": 10, "b": 245, "c": 245}, abs=0.01)
    assert rows["a"]["gap"] == pytest.approx(0.38, abs=1e-4)


def test_raking_says_what_targets_it_misses(spark):
    df = spark.createDataFrame([("a", "c", 5), ("b", "d", 5)], "source string, lang string, tokens long")
    wanted = {"source": spark.createDataFrame([("a", 0.3), ("b", 0.7), ("z", 1.0)], "source string, target double"), "lang": spark.createDataFrame([("c", 0.5), ("d", 0.5)], "lang string, target double")}
    rows = rake(df, wanted).collect()
    assert rows[0]["gap"] == pytest.approx(0.2, abs=1e-3) and sum(r["weight"] for r in rows) == pytest.approx(1)


def test_mixture_meets_the_targets(spark):
    from cocluster.sources.io import load

    docs = load(spark, "/root/testdata/sf0.1", "documents")
    rows = mix(docs).toPandas()
    assert len(rows) == docs.count()
    assert (rows.n_tokens * rows.probability).sum() / rows.n_tokens.sum() == pytest.approx(0.5, abs=1e-3)
    for name, power in (("source", 0.5), ("lang", 0.7), ("topic", 0.7)):
        before = rows.groupby(name).n_tokens.sum() / rows.n_tokens.sum()
        target = before**power / (before**power).sum()
        full, aim = before / 0.5, target.copy()
        for _ in range(50):  # values that have too few tokens keep all
            over = aim >= full
            aim = full.where(over, target / target[~over].sum() * (1 - full[over].sum()))
        expected = (rows.n_tokens * rows.probability).groupby(rows[name]).sum() / (rows.n_tokens * rows.probability).sum()
        assert (expected - aim).abs().max() < 2e-4
        after = rows[rows.kept].groupby(name).n_tokens.sum() / rows[rows.kept].n_tokens.sum()
        assert (after - aim).abs().sum() < 0.15  # a draw of some thousand documents
    # each row by a plain restatement of the draw
    import hashlib

    for r in rows.itertuples():
        assert r.kept == (int(hashlib.md5(str(r.doc_id).encode()).hexdigest()[:13], 16) / (1 << 52) < r.probability)
    topics = docs.withColumn("topic", docs.doc_id % 3)
    assert {r["topic"] for r in mix(topics).select("topic").distinct().collect()} == {"0", "1", "2"}


def test_mixture_edges(spark):
    schema = "doc_id long, text string, source string, lang string, weight int"
    rows = [(1, "a b", None, "x", 1), (1, "a b", None, "x", 1), (None, None, "s", None, 2), (4, "", "s", "y", 3)]
    got = mix(spark.createDataFrame(rows, schema)).collect()
    assert len(got) == 4 and {r["source"] for r in got} == {"unknown", "s"}
    assert all(r["kept"] for r in got if not r["n_tokens"])
    assert mix(spark.createDataFrame([], schema)).count() == 0


@pytest.mark.parametrize("seed", range(4))
def test_plans_hold_every_item(seed):
    r = random.Random(seed)
    counts = Counter(min(100, int(r.lognormvariate(3, 1)) + 1) for _ in range(r.choice((1, 30, 3000))))
    got = Counter()
    for p in plan(dict(counts), 100):
        assert sum(p.lengths) <= 100
        for n in p.lengths:
            got[n] += p.times
    assert got == counts


def fewest(items, capacity):
    items = sorted(items, reverse=True)
    best = len(items)

    def go(i, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if i == len(items):
            best = len(bins)
            return
        for b in range(len(bins)):
            if bins[b] + items[i] <= capacity and bins[b] not in bins[:b]:
                go(i + 1, [*bins[:b], bins[b] + items[i], *bins[b + 1 :]])
        go(i + 1, [*bins, items[i]])

    go(0, [])
    return best


@pytest.mark.parametrize("seed", range(60))
def test_reduction_never_costs_a_sequence(seed):
    r = random.Random(seed)
    items = [r.randint(1, 20) for _ in range(9)] if seed % 2 else [r.choice((1, 2, 3, 7, 9, 11, 12, 18)) for _ in range(9)]
    fixed, left = dominance_reduction(dict(Counter(items)), 20)
    rest = [n for n, c in left.items() for _ in range(c)]
    assert sum(p.times for p in fixed) + fewest(rest, 20) == fewest(items, 20)
    assert sum(p.times for p in plan(dict(Counter(items)), 20)) <= fewest(items, 20) + 1
    assert best_fit({}, 20) == []


def test_pieces_and_places(spark):
    from tokenizers import Tokenizer

    words = vocabulary()
    r = random.Random(6)
    texts = ["", None, "one", "naïve café 漢字 \n\n  x", "<|endoftext|> a", " ".join(str(r.random()) for _ in range(900)), "a " * 5000, *("w" * i for i in range(40))]
    rows = [(i, t) for i, t in enumerate(texts)] + [(0, ""), (None, "null id")]
    got = pack(tokenized_pieces(spark.createDataFrame(rows, DOC), **words)).collect()
    exact = Tokenizer.from_file(words["tokenizer_file"])
    per_doc = {}
    for x in got:
        per_doc.setdefault(x["doc_id"], []).append(x)
    assert len(per_doc[0]) == 2
    for i, t in enumerate(texts[1:], 1):
        ids = np.array([*exact.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        pieces = sorted(per_doc[i], key=lambda x: x["piece"])
        assert sum(x["length"] for x in pieces) == len(ids)
        for k, x in enumerate(pieces):
            assert x["piece"] == k and x["ids_crc32"] == zlib.crc32(ids[x["start"] : x["start"] + x["length"]].tobytes())
            assert x["length"] == 2048 or k == 0
    filled = {}
    for x in got:
        filled.setdefault(x["sequence_id"], []).append((x["offset"], x["length"]))
    for spans in filled.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 2048
    total = sum(x["length"] for x in got)
    assert len(filled) <= -(-total // 2048) + 2
    assert pack(tokenized_pieces(spark.createDataFrame([], DOC), **words)).count() == 0


def test_cut_and_ranks(spark):
    ids = np.arange(5000, dtype="<u4")
    assert [(p, s, n) for p, s, n, _ in cut(ids, 2048)] == [(0, 0, 904), (1, 904, 2048), (2, 2952, 2048)]
    assert [(p, s, n) for p, s, n, _ in cut(ids[:4096], 2048)] == [(0, 0, 2048), (1, 2048, 2048)]
    # all rows equal but for the number that deals them
    rows = spark.range(500).selectExpr("null as doc_id", "0 as piece", "0L as start", "7L as length", "1L as ids_crc32", "id as deal")
    numbered, histogram = ranked(rows, 50, 4)
    assert histogram == {7: 500} and sorted(r["rank"] for r in numbered.collect()) == list(range(500))


def test_both_libraries_give_the_same_ids():
    """Every document of two tables, and odd characters, through both."""
    import pyarrow.parquet as pq

    words = vocabulary()
    quick, exact = encoder(**words), encoder(words["tokenizer_file"])
    texts = [t for f in (SF, "/root/testdata/sf0.01") for t in pq.read_table(f"{f}/documents.parquet")["text"].to_pylist()]
    r = random.Random(2)
    odd = "aé漢\u200d🙂 \n\t\r\x00'’1²½٣\u3000\u00a0_-<|>"
    texts += ["".join(r.choice(odd) for _ in range(r.randint(0, 40))) for _ in range(3000)]
    for t in texts:
        assert quick(t or "").tolist() == exact(t or "").tolist()


def test_undecided_items_do_not_end_the_reduction():
    """Three short items fit beside 11, so 11 stays open; 20, 19 and 12 with 8 are fixed all the same."""
    fixed, left = dominance_reduction({20: 2, 19: 1, 12: 3, 11: 2, 8: 3, 1: 4, 2: 2}, 20)
    assert {p.lengths for p in fixed} >= {(20,), (19, 1), (12, 8)} and 11 in left


def test_pipeline_stage_by_stage(spark):
    import corpus_pipeline as cp
    from cocluster.sources.io import load

    docs = load(spark, SF, "documents").withColumn("extra", F.lit(1))
    columns = docs.columns
    sizes = []
    for name, stage in cp.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        assert docs.columns == columns, name
        docs = docs.cache()
        sizes.append(docs.count())
    assert sizes == sorted(sizes, reverse=True) and sizes[-1] > 0
    assert [n for n, _ in cp.STAGES] == ["quality", "lines", "near_duplicates", "mixture", "packed"]
    pieces = cp.STAGES[-1][1](spark, docs, SF)
    assert pieces.select("doc_id").distinct().count() == sizes[-1]


def test_pipeline_keeps_one_of_each_group(spark):
    import corpus_pipeline as cp

    text = " ".join(f"w{i}" for i in range(30))
    rows = [(5, text, "en", "s", 10), (3, text, "en", "s", 10), (9, "other words here for once more", "en", "s", 10), (None, text, "en", "s", 10)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    assert sorted(r["doc_id"] or -1 for r in cp.near_duplicates(spark, docs, SF).collect()) == [-1, 3, 9]
    assert cp.near_duplicates(spark, docs.limit(0), SF).count() == 0


def test_scores_of_copies_null_ids_and_a_long_text(spark):
    """Rows without an id and copies lie in several blocks; a text of 3 MB is scored whole; equal rows score alike."""
    r = random.Random(8)
    long_ = " ".join(f"{r.randrange(1000)}" for _ in range(800_000))
    rows = [(None, f"text {i % 7}", "x") for i in range(200)] + [(5, "copy of it", "y")] * 50 + [(9, long_, None), (10, None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, block string")
    got = ppm.score_documents(docs, ppm.train_mark(F.col("doc_id")), block_bytes=100_000).collect()
    assert len(got) == len(rows)
    by = {}
    for x in got:
        by.setdefault((x["doc_id"], x["n_tokens"], round(x["score"], 6)), []).append(x)
    assert len(by[next(k for k in by if k[0] == 5)]) == 50 and len([k for k in by if k[0] is None]) <= 7
    assert next(x for x in got if x["doc_id"] == 9)["n_tokens"] == 800_001
    assert ppm.score_documents(docs.limit(0), ppm.train_mark(F.col("doc_id"))).count() == 0


def plain_statistics(text):
    """The statistics restated, character by character on bytes."""
    raw = (text or "").encode()
    words = raw.split()
    if not words:
        return [0.0] * 21
    share = lambda chars: sum(c in chars for c in raw) / len(raw)
    lines = [x for x in raw.split(b"\n") if x.split()]
    n = len(words)
    return [
        n, sum(map(len, words)) / n, share(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ"), share(b"0123456789"), sum(33 <= c < 127 and not chr(c).isalnum() for c in raw) / len(raw),
        share(b"#$%&*+<=>@^_~"), share(b"|"), share(b"!"), share(b"."), share(b","), sum(c > 127 for c in raw) / len(raw), share(b" \t\n\r\x0b\x0c"),
        n / len(lines), len(lines), len(set(words)) / n, max(Counter(words).values()) / n, 1 - len(set(lines)) / len(lines),
        sum(w.isupper() for w in words) / n, sum(len(w) <= 2 for w in words) / n, sum(len(w) >= 15 for w in words) / n, max(map(len, words)),
    ]


def test_statistics_and_rule_scores_restated(spark):
    from cocluster.sources.io import load

    docs = load(spark, SF, "documents").select("doc_id", "text")
    extra = spark.createDataFrame([(-1, None), (-2, ""), (-3, " \n "), (-4, "A" * 100_000 + " é b\n\nb!"), (-5, "w " * 1_000_000)], DOC)
    docs = docs.union(extra)
    model = fit_quality(load(spark, "/root/testdata/sf0.01", "documents"), load(spark, "/root/testdata/sf0.01", "labels"))
    assert model.rules
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in score_quality(docs.withColumn("_q_lines", F.lit("mine")), model, prefix="own_").collect():
        assert r["_q_lines"] == "mine"
        x = plain_statistics(texts[r["doc_id"]])
        assert statistics(texts[r["doc_id"]]) == pytest.approx(x)
        margin = model.intercept
        for rule, weight in model.rules:
            if all(x[c.feature] > c.threshold if c.above else x[c.feature] <= c.threshold for c in rule):
                margin += weight
        assert r["own_score"] == pytest.approx(1 / (1 + math.exp(-margin)), abs=1e-9)
        assert r["own_predicted"] == (r["own_score"] >= 0.3)


def test_lasso_meets_its_optimality_conditions():
    """Zero weights have a gradient below the penalty, the others one equal to it: the definition of the minimum."""
    from cocluster.llm.rule_ensemble import lasso_logistic

    random_ = np.random.default_rng(3)
    full = np.c_[np.ones(400), random_.random((400, 12)) > 0.5].astype(np.float64)
    y = (random_.random(400) < 1 / (1 + np.exp(-2 * full[:, 1] + 2 * full[:, 2]))).astype(float)
    w = lasso_logistic(full, y, 0.02, steps=5000)
    gradient = full.T @ (1 / (1 + np.exp(-full @ w)) - y) / len(y)
    assert abs(gradient[0]) < 1e-4
    for g, x in zip(gradient[1:], w[1:]):
        assert abs(g) <= 0.0201 if not x else g == pytest.approx(-0.02 * np.sign(x), abs=1e-3)
    assert 0 < np.count_nonzero(w[1:]) < 12


def brute_pipeline(rows, model):
    """The first four stages restated over a list of (doc_id, text, lang, source): what is left, with texts."""
    import hashlib

    rows = [r for r in rows if model.score(np.array([plain_statistics(r[1])]))[0] >= 0.3]
    low = lambda t: t.encode().translate(bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))).split()
    seen, cut_ = set(), []
    for key, text, *rest in sorted(rows):
        w = low(text or "")
        windows = [tuple(w[j : j + 50]) for j in range(len(w) - 49)]
        gone = {j + x for j, window in enumerate(windows) if window in seen for x in range(50)}
        seen |= set(windows)
        left = [x for j, x in enumerate((text or "").encode().split()) if j not in gone]
        if left or not gone:
            cut_.append((key, text if not gone else b" ".join(left).decode(), bool(gone), *rest))
    sets = {}
    for key, text, *_ in cut_:
        w = low(text or "")
        sets[key] = frozenset(zip(*(w[i:] for i in range(5)))) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    of = {k: k for k in sets}
    def root(k):
        return k if of[k] == k else root(of[k])
    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both) and root(a) != root(b):
                of[max(root(a), root(b))] = min(root(a), root(b))
    alone = [r for r in cut_ if root(r[0]) == r[0]]
    return alone, lambda key, probability: int(hashlib.md5(str(key).encode()).hexdigest()[:13], 16) / (1 << 52) < probability


def test_pipeline_against_brute_force(spark):
    """The written stages one after the other, against plain loops; the pack is checked piece by piece."""
    import corpus_pipeline as cp
    from cocluster.llm.common import table
    from tokenizers import Tokenizer

    docs = table(spark, SF, "documents")
    rows = [(r["doc_id"], r["text"], r["lang"], r["source"]) for r in docs.collect()]
    model = fit_quality(docs, table(spark, SF, "labels"))
    alone, drawn = brute_pipeline(rows, model)
    got = docs
    for _, stage in cp.STAGES[:3]:
        got = cp.written(stage(spark, got, SF), "tested")
    squeezed = lambda t: (t or "").encode().split()
    assert {r["doc_id"]: squeezed(r["text"]) for r in got.collect()} == {r[0]: squeezed(r[1]) for r in alone}
    weights = {r["doc_id"]: r for r in mix(got, cp.MIXTURE_POWERS, cp.KEPT_TOKEN_SHARE).collect()}
    kept = sorted(k for k, r in weights.items() if drawn(k, r["probability"]))
    cells = Counter()
    for r in weights.values():
        cells[r["source"], r["lang"], r["topic"]] += r["n_tokens"]
    cells = {k: n for k, n in cells.items() if n}
    total, targets = sum(cells.values()), []
    for d in range(3):
        sums = Counter()
        for k, n in cells.items():
            sums[k[d]] += (n) / total
        powers = {v: x ** cp.MIXTURE_POWERS[("source", "lang", "topic")[d]] for v, x in sums.items()}
        targets.append({v: x / sum(powers.values()) for v, x in powers.items()})
        full = {v: x / cp.KEPT_TOKEN_SHARE for v, x in sums.items()}
        aim = dict(targets[d])
        for _ in range(50):
            over = {v for v in aim if aim[v] >= full[v]}
            scale = (1 - sum(full[v] for v in over)) / sum(t for v, t in targets[d].items() if v not in over)
            aim = {v: full[v] if v in over else t * scale for v, t in targets[d].items()}
        targets[d] = aim
    want = {k: n / total for k, n in cells.items()}
    for _ in range(2000):
        for d, target in enumerate(targets):
            sums = Counter()
            for k, v in want.items():
                sums[k[d]] += v
            want = {k: min(v * target[k[d]] / sums[k[d]], cells[k] / total / cp.KEPT_TOKEN_SHARE) for k, v in want.items()}
    for r in weights.values():
        if r["n_tokens"]:
            k = r["source"], r["lang"], r["topic"]
            assert r["probability"] == pytest.approx(min(1, cp.KEPT_TOKEN_SHARE * total * want[k] / cells[k]), abs=0.02)
    mixed = cp.written(cp.mixture(spark, got, SF), "tested")
    assert sorted(r["doc_id"] for r in mixed.collect()) == kept
    pieces = cp.packed(spark, mixed, SF).collect()
    exact = Tokenizer.from_file(vocabulary()["tokenizer_file"])
    ids = {r["doc_id"]: [*exact.encode(r["text"] or "", add_special_tokens=False).ids, 0] for r in mixed.collect()}
    places = {}
    for p in pieces:
        own = ids[p["doc_id"]][p["start"] : p["start"] + p["length"]]
        assert len(own) == p["length"] <= 2048 and zlib.crc32(np.array(own, "<u4").tobytes()) == p["ids_crc32"]
        places.setdefault(p["sequence_id"], []).append((p["offset"], p["length"]))
    assert sum(p["length"] for p in pieces) == sum(map(len, ids.values()))
    for parts in places.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048


def test_stages_with_nulls_repeats_empty_tables_and_clashing_names(spark):
    import corpus_pipeline as cp

    p = " ".join(f"w{i}" for i in range(60))
    fields = "doc_id long, text string, lang string, source string, n_chars long, id int, mark string, _mark int, score double, predicted string, n_lines int, component int, kept string, topic string, tokens int, b int"
    tail = (4, "m", 5, -5.0, "p", 77, 6, "k", None, 7, 8)
    rows = [(1, p, "en", "s", 9, *tail), (2, f"own {p}", None, None, None, *tail), (None, None, None, None, None, *tail), (None, p, "x", "y", 1, *tail), (3, "", "en", "s", 0, *tail), (3, "", "en", "s", 0, *tail), (4, p, "en", "s", 9, *tail)]
    docs = spark.createDataFrame(rows, fields)
    for name, stage in cp.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns, name
        assert {tuple(r)[5:] for r in out.collect()} <= {tail}
        assert stage(spark, docs.limit(0), SF).count() == 0
    left = {r["doc_id"]: r["text"] for r in cp.lines(spark, docs, SF).collect() if r["doc_id"]}
    assert left == {1: p, 2: "own", 3: ""}
    assert cp.packed(spark, docs, SF).count() == len(rows) and cp.packed(spark, docs.limit(0), SF).count() == 0
