import numpy as np
import pytest

from cocluster.baselines.hac import agglomerate, average_steps, clusters_of, cosines
from cocluster.operators.merge import clusters_at, merge_arrays
from cocluster.operators.tree import node_rows, tree_of_log

COLS = ("step", "kept", "absorbed", "sim", "height_kept", "height_absorbed", "new_node", "n_docs", "n_words")


def as_rows(log):
    return [dict(zip(COLS, r)) for r in log]


def test_toy_similarity():
    g = {0: {0: 6.0, 1: 7.0, 2: 5.0}, 1: {2: 3.0, 3: 3.0}}
    log = merge_arrays(g, {0: {0, 1}, 1: {2, 3}}, {0: 3, 1: 1})
    assert log[0][3] == pytest.approx(0.625)


def brute(m, rows, cols, linkage="pooled"):
    """Merging with every similarity taken anew from the matrix."""
    rows, cols = {i: set(r) for i, r in rows.items()}, {i: set(c) for i, c in cols.items()}
    out = []
    while len(rows) > 1:
        best = None
        for i in sorted(rows):
            for j in sorted(rows):
                if i < j:
                    a, b = m[np.ix_(sorted(rows[i]), sorted(cols[j]))], m[np.ix_(sorted(rows[j]), sorted(cols[i]))]
                    s = (a.sum() + b.sum()) / (a.size + b.size) if linkage == "pooled" else (a.mean() + b.mean()) / 2 if linkage == "mean" else max(a.mean(), b.mean())
                    if best is None or s > best[0] + 1e-12:
                        best = (s, i, j)
        s, i, j = best
        out.append((i, j, s))
        rows[i] |= rows.pop(j)
        cols[i] |= cols.pop(j)
    return out


@pytest.mark.parametrize("linkage", ["pooled", "mean", "max"])
@pytest.mark.parametrize("seed", range(4))
def test_log_against_recomputation(seed, linkage):
    random = np.random.default_rng(seed)
    m = random.random((24, 15)) * (random.random((24, 15)) < 0.4)
    rows = {k: set(range(4 * k, 4 * k + 4)) for k in range(6)}
    cols = {k: set(random.choice(15, 5, replace=False).tolist()) for k in range(6)}
    g = {k: {w: float(m[sorted(r), w].sum()) for w in range(15)} for k, r in rows.items()}
    log = merge_arrays(g, cols, {k: 4 for k in rows}, linkage)
    want = brute(m, rows, cols, linkage)
    assert [(x[1], x[2]) for x in log] == [(i, j) for i, j, _ in want]
    assert [x[3] for x in log] == pytest.approx([s for _, _, s in want])


def test_heights():
    # A+B -> N1; C joins N1; D+E -> N2; N1+N2 -> N3; F joins N3
    a, b, c, d, e, f = range(6)
    rows = [(0, a, b, 1.0, 0, 0, 6, 0, 0), (1, a, c, 0.9, 1, 0, None, 0, 0), (2, d, e, 0.8, 0, 0, 7, 0, 0), (3, a, d, 0.7, 1, 1, 8, 0, 0), (4, a, f, 0.6, 2, 0, None, 0, 0)]
    roots = tree_of_log(as_rows(rows), list(range(6)))
    nodes = {n: (parent, height, depth, leaves) for n, parent, height, depth, leaves in node_rows(roots)}
    assert nodes[8] == (None, 2, 0, [0, 1, 2, 3, 4, 5])
    assert nodes[6][:3] == (8, 1, 1) and nodes[6][3] == [a, b, c]
    assert nodes[7][3] == [d, e] and nodes[f][:3] == (8, 0, 1)
    assert [len([1 for x in nodes.values() if x[0] == n]) for n in (6, 7, 8)] == [3, 2, 3]


def test_flat_is_prefix():
    rows = as_rows([(0, 0, 1, 1.0, 0, 0, 3, 0, 0), (1, 0, 2, 0.5, 1, 0, None, 0, 0)])
    assert clusters_at(rows, [0, 1, 2], 2) == {0: 0, 1: 0, 2: 2}
    assert clusters_at(rows, [0, 1, 2], 5) == {0: 0, 1: 1, 2: 2}
    assert clusters_at(rows, [0, 1, 2], 1) == {0: 0, 1: 0, 2: 0}


def _greedy(sim, k, linkage):
    """Plain agglomeration as it is defined: the nearest two groups, over all pairs of members, until k are left."""
    between = {"single": np.max, "complete": np.min, "average": np.mean}[linkage]
    groups = [[i] for i in range(len(sim))]
    while len(groups) > k:
        _, a, b = max((between(sim[np.ix_(groups[a], groups[b])]), -a, -b) for a in range(len(groups)) for b in range(a + 1, len(groups)))
        groups[-a] += groups.pop(-b)
    out = np.zeros(len(sim), int)
    for n, group in enumerate(sorted(groups, key=min)):
        out[group] = n
    return out


@pytest.mark.parametrize("linkage", ("single", "complete", "average"))
def test_agglomeration_against_its_definition(linkage):
    for seed in range(8):
        rng = np.random.default_rng(seed)
        x = rng.random((20, 6)) * (rng.random((20, 6)) < 0.8)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
        doc, word = np.nonzero(x)
        sim = cosines(20, doc, word, x[doc, word])
        assert np.allclose(sim, x @ x.T, atol=1e-8)
        for k in (1, 2, 5, 20, 30):
            assert (agglomerate(sim, k, linkage) == _greedy(sim, min(k, 20), linkage)).all()
    assert agglomerate(np.ones((5, 5)), 1, linkage).tolist() == [0] * 5
    assert agglomerate(np.zeros((0, 0)), 2, linkage).tolist() == []


def test_no_feature_no_cluster(spark):
    from cocluster.operators.matrix import matrix_of_counts
    from cocluster.operators.merge import merge_flat, merge_log
    from cocluster.operators.partition import partition_documents

    tf = spark.createDataFrame([(d, f"w{d}", 1) for d in range(20)], "doc_id long, word string, tf long")
    mat = matrix_of_counts(tf, spark.range(20).withColumnRenamed("id", "doc_id"), low=0.1)
    leaves = partition_documents(mat)
    assert mat.n == 0 and leaves.docs.count() == 20
    assert merge_log(mat, leaves).count() == 0 and merge_flat(mat, leaves, 5).count() == 0


@pytest.mark.parametrize("cache", [0, 10**6])
def test_average_linkage_from_sums(cache):
    """Against all pairs, with copies and rows of zeros; the small cache computes most rows again."""
    rng = np.random.default_rng(3)
    for n in (1, 2, 60):
        x = rng.random((n, 30)) * (rng.random((n, 30)) < 0.2)
        x[n // 2 : n // 2 + 5] = x[:1]
        x[-1] = 0
        norm = np.sqrt((x * x).sum(1, keepdims=True))
        x /= np.where(norm > 0, norm, 1)
        doc, word = np.nonzero(x)
        steps = average_steps(n, doc, word, x[doc, word], cache)
        for k in (1, 2, 4, 9, 30):
            assert clusters_of(n, steps, k).tolist() == agglomerate(x @ x.T, k, "average").tolist()


@pytest.mark.parametrize("cache", [0, 10**7])
def test_average_linkage_reads_less_as_clusters_merge(cache):
    """Rows of merged clusters are added up: fewer entries are read than documents share words, pair by pair, and the merges are those of all pairs."""
    from cocluster.baselines.hac import Sums

    rng = np.random.default_rng(5)
    n, subjects = 600, 12
    own = rng.integers(0, subjects, n)
    x = rng.random((n, 240)) * (rng.random((n, 240)) < np.where(np.arange(240) // 20 == own[:, None], 0.6, 0.05))
    x[::50] = x[7]
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    doc, word = np.nonzero(x)
    sums = Sums(n, doc, word, x[doc, word])
    steps = average_steps(n, doc, word, x[doc, word], cache, sums)
    for k in (1, 4, 12, 40, 300):
        assert clusters_of(n, steps, k).tolist() == agglomerate(x @ x.T, k, "average").tolist()
    if cache:
        assert sums.read < 0.9 * (np.bincount(word).astype(float) ** 2).sum()


def test_sums_after_packing():
    """Products before and after a pack, with merges in between, are those of summed rows; more than 65,536 words take two passes of the sort."""
    from cocluster.baselines.hac import Sums

    rng = np.random.default_rng(6)
    x = rng.random((40, 30)) * (rng.random((40, 30)) < 0.3)
    doc, word = np.nonzero(x)
    shuffled = rng.permutation(len(doc))
    sums = Sums(40, doc[shuffled], word[shuffled] * 70_000, x[doc, word][shuffled])
    y = x.copy()
    for i, j in ((3, 9), (3, 20), (0, 3), (5, 39), (6, 7)):
        sums.merge(i, j)
        y[i] += y[j]
        y[j] = 0
    for c in (0, 5, 6, 11):
        assert np.allclose(sums.product(c)[0], y @ y[c])
    live, place = sums.pack()
    assert live.sum() == sums.n == 35
    for c in (0, 5, 6, 11):
        assert np.allclose(sums.product(int(place[c]))[0], (y @ y[c])[live])


def test_average_linkage_refuses_no_table(spark):
    from cocluster.baselines.hac import hac
    from cocluster.operators.matrix import matrix_of_counts

    tf = spark.createDataFrame([(d, f"w{d % 3}", 1) for d in range(30)], "doc_id long, word string, tf long")
    mat = matrix_of_counts(tf, spark.range(30).withColumnRenamed("id", "doc_id"), "tfidf", 0.0, 1.0)
    assert {(r["doc_id"] % 3, r["cluster"]) for r in hac(mat, 3, most_docs=10).collect()} == {(0, 0), (1, 1), (2, 2)}
