"""The methods on the small tables and on planted corpora."""

import pytest
from pyspark.sql import functions as F

from cocluster.functions.text import stopwords, strip_html
from cocluster.operators.evaluate import confusion, extracted_classes, good_clusters, purity, total_entropy
from cocluster.operators.matrix import build_matrix, dictionary, matrix_of_counts, term_counts, zero_rows
from cocluster.operators.merge import merge_flat
from cocluster.operators.partition import partition_documents
from cocluster.operators.tree import level_cut, merge_tree
from cocluster.plans.core_queries import golden_rows
from cocluster.plans.workloads import flat, planted, planted_matrix
from cocluster.sources import model as models
from cocluster.sources.io import load

from .conftest import SF

# Docs, purity in per cent, entropy of the printed matrices.
PRINTED = {"T2": (3893, 98.4074, 0.091730), "T3": (3893, 97.9450, 0.093863), "T4": (2340, 85.3419, 0.396061), "T5": (2340, 79.4444, 0.519224), "T8": (1800, 75.7778, 0.699251), "T9": (300, 88.6667, 0.350050)}


@pytest.mark.parametrize("tab", PRINTED)
def test_printed_tables(spark, tab):
    conf = spark.createDataFrame([r[1:] for r in golden_rows() if r[0] == tab], "cluster int, class string, n long")
    docs, pure, entropy = PRINTED[tab]
    assert conf.agg(F.sum("n")).head()[0] == docs
    assert 100 * purity(conf).head()[0] == pytest.approx(pure, abs=1e-3)
    assert total_entropy(conf).head()[0] == pytest.approx(entropy, abs=1e-5)
    if tab in ("T4", "T5"):
        assert good_clusters(conf).head()[0] == {"T4": 5, "T5": 3}[tab]
        assert extracted_classes(conf).head()[0] == {"T4": 2, "T5": 0}[tab]


def test_matrix_edges(spark):
    docs = spark.createDataFrame([(1, "ab cd ab"), (2, None), (3, ""), (4, "12 -- !"), (5, "cd ef")], "doc_id long, text string")
    mat = build_matrix(docs, low=0.0, high=1.0, listed=())
    assert (mat.d, mat.n) == (5, 3)
    assert sorted(r[0] for r in zero_rows(mat).collect()) == [2, 3, 4]
    v = {(r["doc_id"], r["word"]): r["v"] for r in mat.entries.join(mat.features, "word_id").collect()}
    import math

    assert v[(1, "ab")] == pytest.approx(2 / math.sqrt(5) * math.log(5))
    assert v[(1, "cd")] == pytest.approx(1 / math.sqrt(5) * math.log(5 / 2))
    with pytest.raises(ValueError):
        build_matrix(docs.union(docs))


def test_frequency_bounds_are_kept(spark):
    tf = spark.createDataFrame([(d, w, 1) for d in range(10) for w in (["all", "half"] if d < 2 else ["all"])], "doc_id long, word string, tf long")
    ids = spark.range(10).withColumnRenamed("id", "doc_id")
    words = {r["word"] for r in matrix_of_counts(tf, ids, low=0.2, high=0.2).features.collect()}
    assert words == {"half"}


def test_heavy_dictionary(spark):
    from cocluster.operators.matrix import frequent_words

    rows = [(d, f"w{d % 7}", 1) for d in range(200)] + [(d, f"rare{d}", 1) for d in range(200)]
    tf = spark.createDataFrame(rows, "doc_id long, word string, tf long")
    found = {r["word"] for r in frequent_words(tf, 20, memory=50).collect()}
    assert {f"w{i}" for i in range(7)} <= found
    exact = {(r["word"], r["df"]) for r in dictionary(tf).where("df >= 20").collect()}
    assert {(r["word"], r["df"]) for r in dictionary(tf, "heavy", 0.1, 200).where("df >= 20").collect()} == exact


def test_engines_agree(spark):
    mat, _ = planted_matrix(planted(spark, 80, 3, words=15, shared=40, length=30, noise=0.3))
    packed = partition_documents(mat, engine="packed")
    steps = partition_documents(mat, engine="superstep")
    a, b = ({r["doc_id"]: (r["leaf"], r["assigned_by"]) for r in x.docs.collect()} for x in (packed, steps))
    assert a == b and len(a) == 80
    columns = ["leaf", "leader", "cycles", "idle_cycles", "stop_reason", "n_docs", "n_words"]
    assert sorted(map(tuple, packed.report.select(columns).collect())) == sorted(map(tuple, steps.report.select(columns).collect()))


@pytest.mark.parametrize("engine", ["sampled", "sharded"])
def test_other_engines_cover_all(spark, engine):
    mat, classes = planted_matrix(planted(spark, 240, 3, words=20, shared=40, length=40, noise=0.2))
    leaves = partition_documents(mat, engine=engine, sample=0.5, shards=3)
    rows = leaves.docs.groupBy("doc_id").count().collect()
    assert len(rows) == 240 and all(r["count"] == 1 for r in rows)
    assert purity(confusion(merge_flat(mat, leaves, 3), classes)).head()[0] >= 0.9


def test_planted_topics_are_found(spark):
    mat, classes = planted_matrix(planted(spark, 200, 4, noise=0.1))
    leaves, clusters = flat(mat, 4)
    assert purity(confusion(clusters, classes)).head()[0] >= 0.95
    finer = purity(confusion(merge_flat(mat, leaves, 8), classes)).head()[0]
    assert finer >= purity(confusion(clusters, classes)).head()[0] - 1e-12


def test_tree_levels_hold_every_document(spark):
    mat, _ = planted_matrix(planted(spark, 150, 3, 2, noise=0.2))
    leaves = partition_documents(mat)
    nodes, log = merge_tree(mat, leaves)
    m = leaves.report.count()
    assert log.count() == m - 1
    for level in (0, 1, 2, 9):
        cut = level_cut(nodes, level)
        assert cut.count() == m and cut.select("leaf").distinct().count() == m
    inner = nodes.where("height > 0").collect()
    assert all(sum(1 for r in nodes.collect() if r["parent"] == n["node"]) >= 2 for n in inner)


def test_model_round_trip(spark, tmp_path):
    docs = load(spark, SF, "documents").limit(80)
    fitted = models.fit(docs)
    models.save(fitted, str(tmp_path / "m"))
    again = models.load(spark, str(tmp_path / "m"))
    one, other = ({r["doc_id"]: r["leaf"] for r in models.score(docs, m).collect()} for m in (fitted, again))
    assert one == other and len(one) == 80


def test_text_helpers(spark):
    page = "<html><script>var a='</p>';</script><style>x{}</style><nav>menu</nav><!-- no --><p>one &amp; two</p></html>"
    assert spark.createDataFrame([(page,)], "h string").select(strip_html(F.col("h"))).head()[0] == "one & two"
    assert "the" in stopwords() and "der" in stopwords() and "les" in stopwords()


def test_term_counts_of_nothing(spark):
    assert term_counts(spark.createDataFrame([], "doc_id long, word string")).count() == 0


def test_auto_takes_no_sample_beyond_the_bound(monkeypatch):
    """``test_engines_agree`` holds the results of both engines against each other."""
    from types import SimpleNamespace

    from cocluster.operators import partition, superstep

    monkeypatch.setattr(superstep, "superstep_leaves", lambda *_: "superstep on all")
    mat = SimpleNamespace(entries=SimpleNamespace(count=lambda: partition.PACKED_ENTRIES + 1))
    assert partition_documents(mat, populate_rest=False) == "superstep on all"


def test_lengths_of_copies_tie_in_any_order(spark):
    from cocluster.operators.matrix import doc_length

    # the sum lies on the edge of the ninth digit, and sums of doubles fall to either side by their order
    values = [38.026, 22.223, 18.349, 11.461, 909.9410000005]
    found = set()
    for order in (values, [values[k] for k in [2, 3, 4, 0, 1]]):
        features = spark.createDataFrame(list(zip("abcde", order)), "word string, idf double")
        tf = spark.createDataFrame([(1, w, 1) for w in "abcde"], "doc_id long, word string, tf long").coalesce(1)
        found.add(doc_length(tf, features, 5).head()["length"])
    assert len(found) == 1


@pytest.mark.parametrize("bound", [8_000_000, 1])
def test_kmeans_is_one_pass_over_rows(spark, monkeypatch, bound):
    """All runs against the definition in numpy; with the small bound, every run has passes of its own."""
    import numpy as np

    from cocluster.baselines import spherical_kmeans as km

    monkeypatch.setattr(km, "MOST_CENTROID_ENTRIES", bound)
    texts = load(spark, SF, "documents").select("doc_id", "text").where("doc_id < 120").union(spark.createDataFrame([(9999, "")], "doc_id long, text string"))
    mat = build_matrix(texts, "tfidf")
    starts = spark.createDataFrame([(run, c, 7 * run + 20 * c) for run in (2, 5) for c in range(3)], "run int, cluster int, doc_id long")
    found = km.spherical_kmeans(mat, 3, starts=starts)
    ids = sorted(r[0] for r in mat.docs.select("doc_id").collect())
    x = np.zeros((len(ids), mat.n))
    for r in mat.entries.collect():
        x[ids.index(r["doc_id"]), r["word_id"]] = r["v"]
    norm = np.sqrt((x * x).sum(1, keepdims=True))
    x = x / np.where(norm > 0, norm, 1)
    got = {(r["run"], r["doc_id"]): (r["cluster"], r["cosine"]) for r in found.assign.collect()}
    assert len(got) == 2 * len(ids)
    for run in (2, 5):
        c, was, steps = np.array([x[ids.index(7 * run + 20 * j)] for j in range(3)]), None, []
        while was is None or steps[-1][0]:
            s = x @ c.T
            of = s.argmax(1)
            steps.append((len(ids) if was is None else int((of != was).sum()), s.max(1).sum()))
            if not steps[-1][0]:
                break
            was = of
            sums = np.array([x[(of == j) & (s.max(1) > 0)].sum(0) for j in range(3)])
            c = np.array([v / np.sqrt(v @ v) if v.any() else o for v, o in zip(sums, c)])
        mine = [(m, o) for r, _, m, o in found.history if r == run]
        assert [m for m, _ in mine] == [m for m, _ in steps] and found.iterations(run) == len(steps)
        assert [o for _, o in mine] == pytest.approx([o for _, o in steps])
        assert [got[run, i][0] for i in ids] == of.tolist()
        assert [got[run, i][1] for i in ids] == pytest.approx(s.max(1).tolist())
    assert found.centroids.groupBy("run", "cluster").agg(F.sum(F.col("v") * F.col("v")).alias("s")).where("abs(s - 1) < 1e-9").count() == 6


def test_engines_agree_where_columns_decay(spark, monkeypatch):
    """The rules of ``binary_growth``: beyond the bound they run distributed, with the same leaves."""
    from cocluster.operators import partition
    from cocluster.operators.growth import Settings

    mat = planted_matrix(planted(spark, 60, 3, words=15, shared=40, length=30, noise=0.3))[0].binarize()
    settings = Settings(decay_cols=True, max_cycles=24, alpha=3.0)
    packed = partition_documents(mat, settings, coverage=0.3)
    monkeypatch.setattr(partition, "PACKED_ENTRIES", 1)
    monkeypatch.setattr(partition, "_whole_kernel", lambda *_: 1 / 0)
    steps = partition_documents(mat, settings, coverage=0.3)
    a, b = ({r["doc_id"]: (r["leaf"], r["assigned_by"]) for r in x.docs.collect()} for x in (packed, steps))
    assert a == b and len(a) == 60
    columns = ["leaf", "leader", "cycles", "idle_cycles", "stop_reason", "n_docs", "n_words"]
    one, other = (sorted(map(tuple, x.report.select(columns).collect())) for x in (packed, steps))
    assert one == other and any(r[3] for r in one)
