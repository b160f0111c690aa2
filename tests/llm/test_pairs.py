"""Near duplicates, vectors, lines, urls and secrets against brute force and on edge cases."""

import hashlib
import random
from collections import Counter
import re

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cocluster.llm.bbit_minhash import band_keys, estimate, near_duplicate_groups, signatures
from cocluster.llm.common import to_members
from cocluster.llm.components import connected_components
from cocluster.llm.ego_join import near_duplicates
from cocluster.llm.line_align import Lines, aligned_blocks, common_words, dedup_lines, distinct_surroundings, patience, surroundings, without, wrapped
from cocluster.llm.shingles import document_words
from cocluster.llm.queries import URL_RULES
from cocluster.llm.secrets import BASE_RULES, DEFAULT_RULES, scan_secrets, secret_report, trigram_query
from cocluster.llm.url_trie import build_trie, filter_urls, longest
from cocluster.llm.va_file import Search, top_k

DOC = "doc_id long, text string"


def components_of(ids, links):
    up = {i: i for i in ids}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        x, y = root(a), root(b)
        up[max(x, y)] = min(x, y)
    return {i: root(i) for i in ids}


def shingles(text):
    w = (text or "").encode().translate(bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))).split()
    return frozenset(zip(*(w[i:] for i in range(5)))) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def family(seed, n=40):
    """Texts that are copies, near copies (some just at the threshold) and others."""
    r = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    texts = []
    for _ in range(n):
        base = [r.choice(words) for _ in range(r.randint(5, 120))]
        texts.append(" ".join(base))
        for _ in range(r.randint(0, 3)):
            copy = list(base)
            for _ in range(r.randint(0, 4)):
                copy[r.randrange(len(copy))] = r.choice(words)
            texts.append(" ".join(copy).upper() if r.random() < 0.2 else " ".join(copy))
    return texts


@pytest.mark.parametrize("seed", [1, 2])
def test_near_documents_against_all_pairs(spark, seed):
    texts = [*family(seed), None, "", "  \n\t", "one two", "ONE  two", "one two three", "é ü ß 漢字 ok"]
    ids = random.Random(seed).sample(range(10_000), len(texts))
    df = spark.createDataFrame(list(zip(ids, texts)), DOC)
    sets = {i: shingles(t) for i, t in zip(ids, texts)}
    links = [(a, b) for a in ids for b in ids if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]) and sets[b]]
    want = components_of(ids, links)
    got = near_duplicate_groups(df).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == want
    assert {r["doc_id"]: r["n_shingles"] for r in got} == {i: len(s) for i, s in sets.items()}
    assert all(r["kept"] == (want[r["doc_id"]] == r["doc_id"]) for r in got)


def test_one_base_that_ties_distant_copies(spark):
    """Copies that are near their base and not near each other, the base not being the smallest id."""
    r = random.Random(5)
    base = [f"b{i}" for i in range(200)]
    texts = {500: " ".join(base)}
    for k in range(60):
        copy = list(base)
        for at in r.sample(range(200), 5):
            copy[at] = f"x{k}_{at}"
        texts[k] = " ".join(copy)
    got = near_duplicate_groups(spark.createDataFrame(list(texts.items()), DOC)).collect()
    sets = {i: shingles(t) for i, t in texts.items()}
    links = [(a, b) for a in texts for b in texts if a < b and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b])]
    assert {x["doc_id"]: x["component_id"] for x in got} == components_of(list(texts), links)


def test_near_documents_edges(spark):
    assert near_duplicate_groups(spark.createDataFrame([], DOC)).count() == 0
    rows = [(1, "a b c d e f", "x"), (1, "a b c d e f", "x"), (None, "a b c d e f", "y"), (7, "a b c d e f", None)]
    got = near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string, component_id string")).collect()
    assert sorted((r["doc_id"] or -1, r["component_id"] or -1, r["kept"]) for r in got) == [(-1, -1, False), (1, 1, True), (1, 1, True), (7, 1, False)]


def test_estimate_is_corrected_for_chance(spark):
    r = random.Random(3)
    words = [f"w{i}" for i in range(5000)]
    base = [r.choice(words) for _ in range(1500)]
    rows = [(0, " ".join(base))]
    for k, changed in enumerate((0, 20, 60, 200), 1):
        copy = list(base)
        for at in r.sample(range(1500), changed):
            copy[at] = r.choice(words)
        rows.append((k, " ".join(copy)))
    rows.append((9, " ".join(r.choice(words) for _ in range(1500))))
    sig = signatures(spark.createDataFrame(rows, DOC), bits=4, permutations=512)
    first = sig.where("doc_id = 0").select(F.col("sig").alias("s0"))
    got = {x["doc_id"]: x["e"] for x in sig.crossJoin(first).select("doc_id", estimate(F.col("sig"), F.col("s0"), 512, 4).alias("e")).collect()}
    sets = {i: shingles(t) for i, t in rows}
    for i, s in sets.items():
        assert got[i] == pytest.approx(len(s & sets[0]) / len(s | sets[0]), abs=0.12)
    rows = {x["doc_id"]: x["keys"] for x in sig.collect()}
    assert all(len(set(k)) == 32 for k in rows.values())
    # bands of 16 whole minima: copies share all, strangers none
    assert rows[0] != rows[9] and not set(rows[0]) & set(rows[9])


def test_bands_share_a_key_if_their_whole_minima_agree():
    best = np.random.default_rng(0).integers(0, 1 << 62, 128).astype(np.uint64)
    other = best.copy()
    other[5] ^= np.uint64(1 << 50)  # a high bit, which no b-bit signature holds
    assert np.flatnonzero(band_keys(best, 32) != band_keys(other, 32)).tolist() == [1]


def test_hot_classes_join_without_gathering(spark):
    rows = spark.createDataFrame([(i, 0 if i < 3000 else i) for i in range(6000)], "id long, k long")
    classes = rows.groupBy("k").agg(F.count(F.lit(1)).alias("copies"), F.min("id").alias("least"))
    got = to_members(rows, classes, ["k"], hot_classes=10)
    assert {(r["id"], r["least"]) for r in got.collect()} == {(i, 0 if i < 3000 else i) for i in range(6000)} and got.count() == 6000
    assert to_members(rows.limit(0), classes.limit(0), ["k"]).count() == 0


@pytest.mark.parametrize("seed", range(3))
def test_components(spark, seed):
    r = random.Random(seed)
    links = [(r.randrange(300), r.randrange(300)) for _ in range(150)] + [(i, i + 1) for i in range(1000, 1060)] + [(None, 3), (5, 5)]
    got = {x["id"]: x["component"] for x in connected_components(spark.createDataFrame(links, "a long, b long")).collect()}
    real = [(a, b) for a, b in links if a is not None and a != b]
    assert got == components_of(sorted({i for e in real for i in e}), real)


def vectors(seed, n=400, dim=16):
    r = np.random.default_rng(seed)
    x = r.standard_normal((n, dim))
    for i in range(0, n, 5):
        x[i] = x[i + 1] + 0.15 * r.standard_normal(dim)
    x[7] = x[9]
    x[n // 2 : n // 2 + 40] = x[9]  # a group of equal vectors
    rows = [(int(i * 3), v.tolist()) for i, v in enumerate(x)]
    odd = [(10_001, None), (10_002, [0.0] * dim), (10_003, [float("nan")] + [1.0] * (dim - 1)), (10_004, [None] + [1.0] * (dim - 1)), (10_005, [float("inf")] * dim), (10_006, []), (10_007, [1.0, 2.0])]
    return rows, odd


@pytest.mark.parametrize("seed", [0, 1])
def test_vectors_against_all_pairs(spark, seed):
    rows, odd = vectors(seed)
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>")
    x = np.array([v for _, v in rows])
    u = x / np.linalg.norm(x, axis=1)[:, None]
    hit = u @ u.T >= 0.95
    links = [(rows[i][0], rows[j][0]) for i, j in zip(*np.nonzero(np.triu(hit, 1)))]
    want = components_of([i for i, _ in rows], links)
    got = {r["vec_id"]: r for r in near_duplicates(df, most_rows=64).collect()}
    assert len(got) == len(rows) + len(odd)
    assert {i: got[i]["n_links"] for i, _ in rows} == {rows[i][0]: int(hit[i].sum()) - 1 for i in range(len(rows))}
    assert {i: got[i]["component_id"] for i, _ in rows} == want
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i, _ in odd)


def test_vectors_edges(spark):
    assert near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
    rows = [(1, [1.0, 0.0], 5), (1, [1.0, 0.0], 5), (2, [2.0, 0.0], 6), (None, [1.0, 0.0], 7)]
    got = near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, n_links int")).collect()
    assert sorted((r["vec_id"] or -1, r["n_links"], r["kept"]) for r in got) == [(-1, 0, False), (1, 1, True), (2, 1, False)]


@pytest.mark.parametrize("k", [1, 10, 500])
def test_top_k_against_all(spark, k):
    rows, odd = vectors(2, 300)
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<double>")
    rows = [*rows, odd[1]]  # a vector of zeros takes part
    ints = np.floor(1024 * np.array([v for _, v in rows])).astype(np.int64)
    ids = np.array([i for i, _ in rows])
    got = {}
    for r in top_k(df, df.where("vec_id % 100 = 0"), k, tile_rows=40).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], r["score"])
    assert sorted(got) == [i for i in ids if i % 100 == 0]
    for q, found in got.items():
        scores = ints @ ints[np.flatnonzero(ids == q)[0]]
        best = [(int(ids[j]), int(scores[j])) for j in np.lexsort((ids, -scores)) if ids[j] != q][:k]
        assert [found[r] for r in sorted(found)] == best


def test_top_k_ties_and_empty(spark):
    df = spark.createDataFrame([(i, [1.0, 1.0]) for i in (5, 3, 9, 100, 7)], "vec_id long, embedding array<float>")
    assert [r["vec_id"] for r in top_k(df, df.where("vec_id = 100"), 3).orderBy("rank").collect()] == [3, 5, 7]
    none = df.limit(0)
    assert top_k(none, none).count() == 0 and top_k(df, none).count() == 0 and top_k(none, df).count() == 0
    empty = spark.createDataFrame([(0, []), (1, []), (2, None), (3, [1.0])], "vec_id long, embedding array<float>")
    assert sorted(tuple(r) for r in top_k(empty, empty.where("vec_id = 0")).collect()) == [(0, 1, 1, 0)]


@pytest.mark.parametrize("query_bytes", [100, 10**7])
def test_top_k_of_repeated_rows(spark, query_bytes):
    """Each query row leaves out one row, its own; other rows of its id, equal or not, are candidates."""
    r = random.Random(1)
    rows = [(i % 23 * 10, [float(r.randint(-3, 3)) for _ in range(3)]) for i in range(200)]
    rows += [rows[0]] * 30 + [(0, [9.0, 9.0, 9.0])] * 2
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = Counter(tuple(x) for x in top_k(df, df.where("vec_id % 100 = 0"), 10, tile_rows=16, query_bytes=query_bytes).collect())
    want = Counter()
    for at, (q, v) in enumerate(rows):
        if q % 100 == 0:
            scored = sorted((-sum(int(1024 * a) * int(1024 * b) for a, b in zip(v, w)), i) for j, (i, w) in enumerate(rows) if j != at)
            want.update((q, n, i, -s) for n, (s, i) in enumerate(scored[:10], 1))
    assert got == want


def test_exact_vectors_are_read_best_bound_first():
    """The scan of the cells leaves few vectors to read, and the bound of one tile holds in the next."""
    random_ = np.random.default_rng(0)
    rows = random_.normal(size=(8000, 16))
    ints = np.floor(1024 * rows).astype(np.int64)
    low = ints.min(axis=0).astype(np.float64)
    step = (ints.max(axis=0) - low) / 255.0
    cells = np.clip(np.floor((ints - low) / step), 0, 255).astype(np.uint8)
    search = Search(np.arange(20), ints[:20], 10)
    for a in range(0, 8000, 2000):
        search.tile(low, step, cells[a : a + 2000], np.arange(a, a + 2000), lambda at, a=a: ints[a + at])
    assert search.rows_read < 20 * 8000 * 0.05
    for q in range(20):
        scores = ints @ ints[q]
        assert [(-s, i) for s, i, _ in search.best[q]] == [(int(scores[j]), int(j)) for j in np.lexsort((np.arange(8000), -scores))[:10]]


def test_patience():
    assert patience(list("abcXdef"), list("abcYdef")) == [(0, 0), (1, 1), (2, 2), (4, 4), (5, 5), (6, 6)]
    assert patience([], [1]) == [] and patience([1, 2, 3], [1, 2, 3]) == [(0, 0), (1, 1), (2, 2)]
    assert patience([1, 9, 9, 2], [9, 1, 2, 9]) in ([(0, 1), (3, 2)],)


def passage(tag, words=60):
    return " ".join(f"{tag}{i}" for i in range(words))


def test_passages_go_from_the_later_document(spark):
    p, q = passage("p"), "\n".join(passage(f"q{k}", 20) for k in range(3))
    rows = [
        (1, f"first own line\n{p}\nmore\n{q}"),
        (2, f"second start\n{p}\nall its own"),
        (3, f"{q}\nthird\nfooter"),
        (4, "first own line\nmore\nfooter"),  # short common lines are no passage
        (5, f"first own line\n{p}\nmore\n{q}"),  # a copy
        (6, f"{q}\n{p}\nmoved"),  # passages in another order
        (7, f"{p}\n{p}\ntwice"),
        (8, None),
        (None, p),
        (9, ""),
    ]
    got = {r["doc_id"]: r for r in dedup_lines(spark.createDataFrame(rows, DOC)).collect()}
    assert got[1]["text"] == rows[0][1] and got[4]["text"] == rows[3][1] and got[None]["text"] == p
    assert got[2]["text"] == "second start\nall its own"
    assert got[3]["text"] == "third\nfooter"
    assert got[5]["text"] == "" and got[5]["n_removed"] == 6
    assert got[6]["text"] == "moved" and got[7]["text"] == "twice"
    assert got[8]["text"] is None and got[9]["text"] == ""
    assert got[2]["removed_lines"] == [1]


def test_lines_edges(spark):
    assert dedup_lines(spark.createDataFrame([], DOC)).count() == 0
    rows = [(2, passage("z"), "a"), (2, passage("z"), "b"), (1, "x", "c")]
    got = dedup_lines(spark.createDataFrame(rows, "doc_id long, text string, n_lines string")).collect()
    assert [r["text"] for r in got if r["doc_id"] == 2] == [passage("z")] * 2
    assert common_words(Lines("a\n\nb", 2), Lines("A\n\nb", 2), 2) == [(0, 2)]
    assert without("a\n\nb", [(0, 2)]) == ("", [0, 1, 2], 2)
    assert without("x a b y\n\nz", [(1, 3)]) == ("x y\n\nz", [], 2)


def test_passages_inside_lines(spark):
    p = passage("p")
    rows = [(1, f"an own start {p} an own end\nnext"), (2, f"other words before {p} and other words after\nlast"), (3, f"{passage('p', 49)} too short")]
    got = {r["doc_id"]: r for r in dedup_lines(spark.createDataFrame(rows, DOC)).collect()}
    assert got[1]["text"] == rows[0][1] and got[3]["text"] == rows[2][1]
    assert got[2]["text"] == "other words before and other words after\nlast" and got[2]["n_words_removed"] == 60


@pytest.mark.parametrize("seed", range(3))
def test_no_long_passage_stays(spark, seed):
    """After the operator no run of 50 words is in two documents, and the earliest documents are untouched."""
    r = random.Random(seed)
    word = lambda: r.choice("abcdefgh") + str(r.randrange(400))
    shared = [[word() for _ in range(r.randint(30, 90))] for _ in range(6)]
    texts = []
    for _ in range(30):
        parts = [[word() for _ in range(r.randint(5, 60))] for _ in range(3)] + r.sample(shared, r.randint(0, 3))
        r.shuffle(parts)
        texts.append("".join(w + ("\n" if r.random() < 0.05 else " ") for part in parts for w in part))
    got = {x["doc_id"]: x["text"] for x in dedup_lines(spark.createDataFrame(list(enumerate(texts)), DOC)).collect()}
    runs = lambda t: {tuple(t.split()[i : i + 50]) for i in range(len(t.split()) - 49)}
    before = [runs(t) for t in texts]
    for i, t in enumerate(texts):
        earlier = set().union(*before[:i]) if i else set()
        assert not runs(got[i]) & earlier
        if not before[i] & earlier:
            assert got[i] == t


@pytest.mark.parametrize("lead", ["middle", "start", "end", "two"])
def test_passages_behind_an_earlier_partial_copy(spark, lead):
    """An earlier document that holds less than the passage hides no later holder from another."""
    r = random.Random(lead)
    word = lambda: f"v{r.randrange(10**6)}"
    texts, own = [], []
    for _ in range(30):
        p = [word() for _ in range(60)]
        parts = {"middle": [p[7:52]], "start": [p[:49]], "end": [p[11:]], "two": [p[:55], p[5:]]}[lead]
        for part in [*parts, p, p]:
            before, after = ([word() for _ in range(40)] for _ in range(2))
            texts.append(" ".join(before + part + after))
            own.append(before + after)
    got = {x["doc_id"]: x["text"] for x in dedup_lines(spark.createDataFrame(list(enumerate(texts)), DOC)).collect()}
    seen = set()
    for i, text in enumerate(texts):
        w = text.split()
        gone = {j + x for j in range(len(w) - 49) if tuple(w[j : j + 50]) in seen for x in range(50)}
        seen |= {tuple(w[j : j + 50]) for j in range(len(w) - 49)}
        assert got[i].split() == [x for j, x in enumerate(w) if j not in gone]
    step = len(texts) // 30
    assert all(got[i].split() == own[i] for i in range(step - 1, len(texts), step))


def test_wrapped_lines_meet_on_common_passages():
    import pyarrow as pa

    r = random.Random(0)
    for _ in range(50):
        common = " ".join(str(r.random()) for _ in range(50))
        a, b = (f"{' '.join(str(r.random()) for _ in range(r.randint(0, 80)))} {common} {r.random()}" for _ in range(2))
        x, y = document_words(pa.array([a, b]))
        assert set(wrapped(x)[1].tolist()) & set(wrapped(y)[1].tolist())


@pytest.mark.parametrize("seed", range(4))
def test_blocks_cover_all_that_is_common(seed):
    """Against every pair of places: passages moved, repeated on both sides, and words that recur without end."""
    r = random.Random(seed)
    for _ in range(60):
        pool = [[f"w{r.randrange(r.choice((2, 9, 500)))}" for _ in range(r.randint(3, 30))] for _ in range(6)]
        a, b = ([w for _ in range(r.randint(0, 12)) for w in r.choice(pool)] for _ in range(2))
        early, late = Lines(" ".join(a), 10), Lines(" ".join(b), 10)
        for e, n, size in aligned_blocks(early, late, 10):
            assert size >= 10 and a[e : e + size] == b[n : n + size]
        there = {tuple(a[i : i + 10]) for i in range(len(a) - 9)}
        want = {j + x for j in range(len(b) - 9) if tuple(b[j : j + 10]) in there for x in range(10)}
        assert {j for x, y in common_words(early, late, 10) for j in range(x, y)} == want


def test_many_texts_at_once_are_as_each_alone():
    rng = np.random.default_rng(5)
    pool = [" ".join(f"w{x}" for x in rng.integers(0, 40, n)) for n in (0, 1, 15, 16, 49, 50, 51, 300, 70_000, 120_000)]
    texts = [pool[i] for i in rng.integers(0, len(pool), 40)] + [None, "", " \t", *pool]
    column = pa.array(texts)
    runs, around = distinct_surroundings(column.slice(3))
    assert len(runs) == len(around) == len(texts) - 3
    for text, run, hashes, lines in zip(texts[3:], runs, around, Lines.of_column(column.slice(3))):
        alone = Lines(text or "")
        assert (lines.places, lines.hashes) == (alone.places, alone.hashes) and (lines.tokens == alone.tokens).all()
        found = surroundings(alone.tokens)
        expected = dict(zip(found[1].tolist(), found[0].tolist()))
        own = run.values.to_numpy().view(np.uint64).tolist()
        assert hashes.values.to_numpy().view(np.uint64).tolist() == sorted(expected) and own == [expected[h] for h in sorted(expected)]


def test_lines_of_three_holders(spark):
    """Fifty words in two documents of which an earlier third one holds a single line, whichever line that is."""
    r = random.Random(5)
    word = lambda: f"u{r.randrange(10**6)}"
    p = [word() for _ in range(50)]
    for at in wrapped(Lines(" ".join(p)).tokens)[0].tolist():
        texts = [" ".join([word() for _ in range(30)] + part + [word() for _ in range(30)]) for part in (p[at : at + 16], p, p)]
        got = {x["doc_id"]: x for x in dedup_lines(spark.createDataFrame(list(enumerate(texts)), DOC)).collect()}
        assert [got[i]["n_words_removed"] for i in range(3)] == [0, 0, 50]


def test_lines_keep_columns_of_any_name(spark):
    p = passage("q")
    names = "doc_id long, text string, id int, mark string, _mark int, _runs int, body string, run int, early int, N_LINES int"
    rows = [(1, p, 1, "a", 2, 3, "b", 4, 5, 6), (2, f"own {p}", 7, None, 8, 9, "c", 10, 11, 12)]
    docs = spark.createDataFrame(rows, names)
    got = sorted(dedup_lines(docs, prefix="cut_").collect())
    assert got[0][:10] == rows[0] and got[1][:10] == (2, "own", *rows[1][2:])
    assert [x["cut_n_words_removed"] for x in got] == [0, 60]


def test_one_very_long_text(spark):
    """A text of 5 MB with a passage of an earlier document in it."""
    r = random.Random(9)
    p = passage("long")
    text = " ".join(f"x{r.randrange(10**7)}" for _ in range(600_000))
    half = text.index(" ", len(text) // 2)
    got = {x["doc_id"]: x for x in dedup_lines(spark.createDataFrame([(1, p), (2, text[:half] + " " + p + text[half:]), (3, None)], DOC)).collect()}
    assert got[2]["n_words_removed"] == 60 and got[2]["text"] == text


# Urls


def plain_url(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest).group()
    path = re.match(r"[^?#]*", rest[len(host) :]).group()
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host), path


def plain_rule(host, path, rules):
    best = None
    for verdict, h, p in rules:
        if (host == h or host.endswith("." + h)) and path.startswith(p) and (best is None or len(h + p) > len(best[0])):
            best = (h + p, verdict)
    return best


URLS = [
    "http://Example.COM/en/x?y#z", "https://www.example.com/en/", "https://www.example.com/en", "http://a.www.example.com/en/q", "http://example.com", "http://notexample.com/en/1", "http://x.net/es/a", "http://x.net/esx/a",
    "http://net/fr/", "ftp://com/", "//com/", "", None, "http://", "http:///en/", "http://com:80/x", "http://user@com/x", "a://b://c/d", "http://x.org/en/?u=http://com/", "HTTP://ÉX.com/é", "http://com?x", "http://com#/x",
]


def test_urls(spark):
    df = spark.createDataFrame([(i, u, "old") for i, u in enumerate(URLS)], "page_id long, url string, rule string")
    got = {r["page_id"]: r for r in filter_urls(df, URL_RULES).collect()}
    assert len(got) == len(URLS)
    for i, u in enumerate(URLS):
        host, path = plain_url(u)
        rule = plain_rule(host, path, URL_RULES)
        assert (got[i]["host"], got[i]["path"], got[i]["rule"], got[i]["verdict"]) == (host, path, rule and rule[0], rule[1] if rule else "allow")


def test_url_rules_ties_names_and_bound(spark):
    df = spark.createDataFrame([(1, "http://a.com/x", "mine", 3)], "page_id long, url string, _j string, r_host int")
    for rules in ([("block", "com", "/"), ("allow", "com", "/")], [("allow", "com", "/"), ("block", "com", "/")]):
        assert filter_urls(df, rules).head()[:] == (1, "http://a.com/x", "mine", 3, "a.com", "/x", "com/", "block")
    with pytest.raises(ValueError):
        filter_urls(df, URL_RULES, most_rules=4)
    assert filter_urls(df.limit(0), URL_RULES).count() == 0 and filter_urls(df, []).head()["verdict"] == "allow"
    long_ = spark.createDataFrame([(1, "http://" + "a." * 100_000 + "net/fr/" + "x/" * 100_000)], "page_id long, url string")
    assert filter_urls(long_, URL_RULES).head()["verdict"] == "block"


def test_trie_against_scan():
    r = random.Random(1)
    labels, segments = ["a", "b", "c", "aa"], ["x", "y", "xx", ""]
    host = lambda: ".".join(r.choice(labels) for _ in range(r.randint(1, 3)))
    path = lambda: "/" + "/".join(r.choice(segments) for _ in range(r.randint(0, 3)))
    rules = list({(h, p): (r.choice(("allow", "block")), h, p) for h, p in ((host(), path()) for _ in range(40))}.values())
    trie = build_trie(rules)
    for _ in range(500):
        h, p = host(), path()
        fits = [(len(x + y), x + y, v) for v, x, y in rules if (h == x or h.endswith("." + x)) and p.startswith(y)]
        found = longest(trie, h, p)
        assert (found[0] is None) == (not fits)
        if fits:
            assert len(found[0]) == max(f[0] for f in fits) and (max(f[0] for f in fits), found[0], found[1]) in fits


# Secrets


def plain_spans(text, rules):
    out = []
    for rank, rule in enumerate(rules):
        for m in re.finditer(rule.pattern, text):
            if len(m.group(rule.group)) >= rule.least:
                out.append((m.start(), rank, m.end(), rule.kind))
    return sorted(out)


def test_secrets_against_plain_regex(spark):
    r = random.Random(2)
    bits = ["password", "PassWd", "api_key", "APIKEY", "token", "secret", "AKIA", "ABCDEFGH12345678", "deadbeef", "0123456789abcdef", "= ", ":", '"', "'", " ", "\n", "é漢", "-----BEGIN RSA PRIVATE KEY-----", "eyJa.eyJb.c", "ghp_" + "a" * 36, "xox", "b-123456789012345678", "://u:p@h", "x"]
    texts = ["".join(r.choice(bits) for _ in range(r.randint(0, 40))) for _ in range(300)] + [None, "", "AKIA" * 30, "f" * 5000, "token=short token=token=abcdefgh"]
    df = spark.createDataFrame(list(enumerate(texts)), DOC)
    got = {x["doc_id"]: x for x in secret_report(scan_secrets(df)).collect()}
    for i, t in enumerate(texts):
        spans = plain_spans(t or "", DEFAULT_RULES)
        show = lambda s: ",".join(f"{k}:{a}:{b}" for a, _, b, k in s)
        assert got[i]["spans"] == show(spans)
        base = [s for s in spans if s[3] in ("assign", "access", "hex")]
        assert got[i]["base_sha256"] == hashlib.sha256(show(base).encode()).hexdigest()
        assert [got[i][f"n_{k}"] for k in ("assign", "access", "hex")] == [sum(s[3] == k for s in base) for k in ("assign", "access", "hex")]


def test_trigram_queries():
    q = {r.kind: trigram_query(r.pattern) for r in BASE_RULES}
    assert q["hex"] == frozenset([frozenset()])
    assert q["access"] == frozenset([frozenset(["aki", "kia"])])
    assert frozenset(["sec", "ecr", "cre", "ret"]) in q["assign"] and frozenset(["api", "pi_", "i_k", "_ke", "key"]) in q["assign"]


def test_secrets_edges(spark):
    assert scan_secrets(spark.createDataFrame([], DOC)).count() == 0
    rows = [(1, "token=abcdefgh", 3), (1, "nothing", 4), (None, "secret: abcdefgh", 5)]
    got = scan_secrets(spark.createDataFrame(rows, "doc_id long, text string, spans int")).collect()
    assert sorted((r["text"], len(r["spans"])) for r in got) == [("nothing", 0), ("secret: abcdefgh", 1), ("token=abcdefgh", 1)]


def test_secrets_in_a_text_of_many(spark):
    """A hundred thousand matches, each at its place."""
    text = "x password=abcdef " * 100_000
    rows = scan_secrets(spark.createDataFrame([(1, text), (None, text), (None, "token: 1234567"), (None, None)], DOC), BASE_RULES).selectExpr("doc_id", "text", "size(spans) as n", "try_element_at(spans, 100000).start as last").collect()
    assert sorted((r["n"], r["last"]) for r in rows if r["n"] > 1) == [(100_000, 99_999 * 18 + 2)] * 2
    assert sorted(r["n"] for r in rows) == [0, 1, 100_000, 100_000]
