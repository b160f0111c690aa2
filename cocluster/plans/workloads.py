"""The experiments, re-expressed on the given tables, and a generator of planted corpora."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..baselines.spectral import bipartite_spectral, spectral_labels
from ..baselines.spherical_kmeans import repeat_kmeans
from ..functions.text import join_turns, strip_html
from ..operators.evaluate import confusion, cycle_stats, extracted_classes, good_clusters, label_alignment, level_node_counts, level_purity, purity, run_summary, size_balance, total_entropy, work_counters
from ..operators.growth import Settings
from ..operators.labels import describe_clusters, top_words
from ..operators.matrix import Matrix, build_matrix, matrix_of_counts
from ..operators.merge import merge_flat
from ..operators.partition import Leaves, densest_leaf, partition_documents
from ..operators.tree import label_tree, level_cut, merge_tree
from ..sources.io import cut, load
from . import oracle, sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def put(f: Query) -> Query:
        QUERIES[name] = f
        if oracle is not None:
            SQL[name] = oracle
        return f

    return put


def quota(docs: DataFrame, by: str, sizes: dict[str, int], order: str = "doc_id") -> DataFrame:
    """The first rows of each class, as many as its quota; classes without a quota are left out."""
    limit = F.lit(0)
    for value, n in sizes.items():
        limit = F.when(F.col(by) == value, n).otherwise(limit)
    at = F.row_number().over(Window.partitionBy(by).orderBy(order))
    return docs.where(F.col(by).isin(*sizes)).withColumn("_at", at).where(F.col("_at") <= limit).drop("_at")


#: The class sizes of the published sets.
QUOTA_W1 = {"en": 1400, "fr": 1033, "de": 1460}
QUOTA_W2 = {"doc-en": 1389, "doc-fr": 494, "doc-de": 142, "doc-es": 141, "page-en": 114, "talk": 60}
QUOTA_W4 = {"en": 30, "fr": 30, "de": 30}


def rounded(df: DataFrame) -> DataFrame:
    """All doubles to six digits."""
    return df.select(*(F.round(f.name, 6).alias(f.name) if f.dataType.simpleString() == "double" else F.col(f.name) for f in df.schema))


def corpus_w1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three disjoint subjects in the sizes of the first data set: languages stand for subjects."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", F.col("lang").alias("class"))
    return quota(docs, "class", QUOTA_W1)


def corpus_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six skewed classes in the sizes of the second; pages and conversations share their words with documents and make it noisy."""
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id") * 4, "text", F.concat(F.lit("doc-"), F.col("lang")).alias("class")).toDF("doc_id", "text", "class")
    pages = load(spark, sf_dir, "pages").where(F.contains("url", F.lit("/en/"))).select(F.col("page_id") * 4 + 1, strip_html(F.col("html")), F.lit("page-en")).toDF("doc_id", "text", "class")
    talks = join_turns(load(spark, sf_dir, "conversations")).select(F.col("doc_id") * 4 + 2, "text", F.lit("talk")).toDF("doc_id", "text", "class")
    return quota(docs.union(pages).union(talks), "class", QUOTA_W2)


def corpus_w3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten groups that overlap wholly: sources, on which the texts do not depend."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", F.col("source").alias("class"))
    return quota(docs, "class", {f"src{i}": 250 for i in range(10)})


def corpus_w4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Thirty documents of each of three subjects."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text", F.col("lang").alias("class"))
    return quota(docs, "class", QUOTA_W4)


def corpus_h(spark: SparkSession, sf_dir: str, langs: tuple[str, ...], each: int) -> DataFrame:
    """A two-level class tree: language, then the source's number modulo 3."""
    group = F.concat(F.lit("g"), F.pmod(F.regexp_extract("source", "([0-9]+)", 1).cast("int"), F.lit(3)))
    docs = load(spark, sf_dir, "documents").where(F.col("lang").isin(*langs)).select("doc_id", "text", F.col("lang").alias("l1"), group.alias("l2"))
    docs = docs.withColumn("class", F.concat_ws("/", "l1", "l2"))
    return quota(docs, "class", {f"{x}/g{i}": each for x in langs for i in range(3)})


def corpus_h3(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Web pages: language in the path, then the last label of the host."""
    pages = load(spark, sf_dir, "pages")
    return pages.select(F.col("page_id").alias("doc_id"), strip_html(F.col("html")).alias("text"), F.regexp_extract("url", r"://[^/]+/([a-z]{2})/", 1).alias("l1"), F.regexp_extract("url", r"://[^/?#]*\.([a-z]+)(?:[/?#:]|$)", 1).alias("l2")).withColumn("class", F.concat_ws("/", "l1", "l2"))


WORKLOADS = {"w1": (corpus_w1, 3), "w2": (corpus_w2, 6), "w3": (corpus_w3, 10), "w4": (corpus_w4, 3)}

# The same sets in SQL.
_W1 = oracle.chosen("documents", "lang", QUOTA_W1)
_W4 = oracle.chosen("documents", "lang", QUOTA_W4)
_BY_LANG = "SELECT doc_id AS d, lang AS class FROM documents"
_GROUPS = "(SELECT doc_id, text, lang AS l1, 'g' || (regexp_extract(source, '([0-9]+)', 1)::INTEGER % 3) AS l2, lang || '/g' || (regexp_extract(source, '([0-9]+)', 1)::INTEGER % 3) AS class FROM documents)"
_PATHS = f"paths AS MATERIALIZED (SELECT doc_id AS d, l1, l2 FROM {_GROUPS})"


def _h(langs: tuple[str, ...], each: int) -> str:
    return oracle.chosen(_GROUPS, "class", {f"{x}/g{i}": each for x in langs for i in range(3)})


def _tree_sql(docs: str) -> str:
    return f"WITH RECURSIVE {oracle.partition(docs)}, {oracle.merged(1)}, {oracle.TREE}, {_PATHS}"


H1, H2 = (("en", "fr", "de"), 200), (("en", "fr"), 50)


def planted(spark: SparkSession, d: int, topics: int, subtopics: int = 1, words: int = 60, shared: int = 200, noise: float = 0.2, length: int = 80, seed: int = 0, skew: tuple[float, ...] = ()) -> DataFrame:
    """(doc_id, word, tf, topic, subtopic): each word is its subtopic's or topic's own with probability 1 - noise, else one that all share."""

    def u(*key: Column | int) -> Column:
        return F.pmod(F.xxhash64(*(k if isinstance(k, Column) else F.lit(k) for k in key), F.lit(seed)), F.lit(1_000_003)) / F.lit(1_000_003.0)

    weights = skew or tuple(1.0 for _ in range(topics))
    topic = F.lit(topics - 1)
    bound = 0.0
    steps = []
    for t, w in enumerate(weights[:-1]):
        bound += w / sum(weights)
        steps.append((t, bound))
    for t, b in reversed(steps):
        topic = F.when(u(F.col("doc_id"), 1) < b, t).otherwise(topic)
    docs = spark.range(d).withColumnRenamed("id", "doc_id").withColumn("topic", topic).withColumn("subtopic", F.floor(u(F.col("doc_id"), 2) * subtopics).cast("int"))
    slots = docs.withColumn("slot", F.explode(F.sequence(F.lit(0), F.lit(length - 1))))
    pick = F.floor(u(F.col("doc_id"), F.col("slot"), 3) * words).cast("int")
    own = F.when((F.lit(subtopics) > 1) & (u(F.col("doc_id"), F.col("slot"), 4) < 0.5), F.concat_ws("_", F.lit("s"), "topic", "subtopic", pick)).otherwise(F.concat_ws("_", F.lit("t"), "topic", pick))
    noisy = F.concat_ws("_", F.lit("n"), F.floor(u(F.col("doc_id"), F.col("slot"), 5) * shared).cast("int"))
    word = F.when(u(F.col("doc_id"), F.col("slot"), 6) < noise, noisy).otherwise(own)
    return slots.select("doc_id", word.alias("word"), "topic", "subtopic").groupBy("doc_id", "word", "topic", "subtopic").agg(F.count(F.lit(1)).alias("tf"))


def planted_matrix(rows: DataFrame, low: float = 0.0, high: float = 1.0) -> tuple[Matrix, DataFrame]:
    """Matrix and (doc_id, class) of a planted corpus."""
    rows = cut(rows, "planted")
    classes = rows.select("doc_id", F.col("topic").cast("string").alias("class"), F.col("subtopic").cast("string").alias("l2")).distinct()
    return matrix_of_counts(rows.select("doc_id", "word", "tf"), classes.select("doc_id"), low=low, high=high), classes


def flat(mat: Matrix, k: int, settings: Settings = Settings(), coverage: float = 0.8, strategy: str = "paper", linkage: str = "pooled") -> tuple[Leaves, DataFrame]:
    leaves = partition_documents(mat, settings, coverage, strategy=strategy)
    return leaves, merge_flat(mat, leaves, k, linkage)


def measures(assign: DataFrame, classes: DataFrame) -> DataFrame:
    """One row: purity, entropy, good_clusters, extracted_classes, clusters, balance."""
    conf = cut(confusion(assign, classes), "confusion")
    return purity(conf).crossJoin(total_entropy(conf)).crossJoin(good_clusters(conf)).crossJoin(extracted_classes(conf)).crossJoin(size_balance(assign).select("clusters", "balance"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(cluster, n_docs, words, purity) of the flat clustering of ``documents`` into four."""
    docs = load(spark, sf_dir, "documents")
    mat = build_matrix(docs)
    leaves, clusters = flat(mat, 4)
    conf = confusion(clusters, docs.select("doc_id", F.col("lang").alias("class")))
    each = conf.groupBy("cluster").agg(F.sum("n").alias("n_docs"), F.round(F.max("n") / F.sum("n"), 6).alias("purity"))
    return each.join(top_words(describe_clusters(mat, clusters, leaves.words)), "cluster").select("cluster", "n_docs", "words", "purity")


def comparison(spark: SparkSession, sf_dir: str, workload: str, runs: int = 10) -> DataFrame:
    """(workload, method, k, m, purity, entropy, purity_mean, purity_best, good_clusters, extracted_classes, balance): all methods on one set."""
    corpus, k = WORKLOADS[workload]
    docs = cut(corpus(spark, sf_dir), workload)
    classes = docs.select("doc_id", "class")
    mat, plain = build_matrix(docs), build_matrix(docs, "tfidf")
    leaves, clusters = flat(mat, k)
    m = leaves.report.count()
    ours = measures(clusters, classes).select(F.lit("co-clustering").alias("method"), F.lit(m).alias("m"), "purity", "entropy", F.lit(None).cast("double").alias("purity_mean"), F.lit(None).cast("double").alias("purity_best"), "good_clusters", "extracted_classes", "balance")
    spectral = bipartite_spectral(plain, k)[0].where("kind <> 'word'").select(F.col("id").alias("doc_id"), "cluster")
    cuts = measures(spectral, classes).select(F.lit("spectral"), F.lit(None).cast("int"), "purity", "entropy", F.lit(None).cast("double"), F.lit(None).cast("double"), "good_clusters", "extracted_classes", "balance")
    means = run_summary(repeat_kmeans(plain, k, classes, runs)).select(F.lit("k-means"), F.lit(None).cast("int"), F.col("purity_mean"), F.lit(None).cast("double"), "purity_mean", "purity_best", F.lit(None).cast("long"), F.lit(None).cast("long"), F.lit(None).cast("double"))
    return ours.union(cuts).union(means).withColumns({"workload": F.lit(workload), "k": F.lit(k)})


for _w in WORKLOADS:
    query(f"compare_{_w}")(lambda spark, sf_dir, w=_w: comparison(spark, sf_dir, w))


_CONFUSED = "SELECT cluster::INTEGER AS cluster, class, count(*) AS n FROM leaf_docs JOIN of_cluster USING (leaf) JOIN cls USING (d) GROUP BY ALL"


@query("confusion_w1", f"WITH RECURSIVE {oracle.partition(_W1)}, {oracle.merged(3)}, cls AS ({_BY_LANG}) {_CONFUSED}")
def confusion_w1(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = cut(corpus_w1(spark, sf_dir), "w1")
    return confusion(flat(build_matrix(docs), 3)[1], docs.select("doc_id", "class"))


@query("confusion_w2")
def confusion_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = cut(corpus_w2(spark, sf_dir), "w2")
    return confusion(flat(build_matrix(docs), 6)[1], docs.select("doc_id", "class"))


def _spectral_confusion(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    corpus, k = WORKLOADS[workload]
    docs = cut(corpus(spark, sf_dir), workload)
    found = bipartite_spectral(build_matrix(docs, "tfidf"), k)[0].where("kind <> 'word'").select(F.col("id").alias("doc_id"), "cluster")
    return confusion(found, docs.select("doc_id", "class"))


for _w in ("w1", "w2"):
    query(f"confusion_spectral_{_w}")(lambda spark, sf_dir, w=_w: _spectral_confusion(spark, sf_dir, w))


@query("top7_w1", f"WITH RECURSIVE {oracle.partition(_W1)}, {oracle.merged(3)}, {oracle.TOPS} SELECT cluster::INTEGER AS cluster, k::INTEGER AS rank, word FROM tops")
def top7_w1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Top words of each cluster."""
    mat = build_matrix(cut(corpus_w1(spark, sf_dir), "w1"))
    leaves, clusters = flat(mat, 3)
    return describe_clusters(mat, clusters, leaves.words, 7).select("cluster", "rank", "word")


def _spectral_tops(spark: SparkSession, sf_dir: str, workload: str) -> DataFrame:
    corpus, k = WORKLOADS[workload]
    plain = build_matrix(cut(corpus(spark, sf_dir), workload), "tfidf")
    return spectral_labels(plain, bipartite_spectral(plain, k)[0]).select("cluster", "rank", "word")


for _w in ("w1", "w2"):
    query(f"top7_spectral_{_w}")(lambda spark, sf_dir, w=_w: _spectral_tops(spark, sf_dir, w))


@query("top7_w2")
def top7_w2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Top words of each cluster, ours and the spectral method's."""
    docs = cut(corpus_w2(spark, sf_dir), "w2")
    mat, plain = build_matrix(docs), build_matrix(docs, "tfidf")
    leaves, clusters = flat(mat, 6)
    ours = describe_clusters(mat, clusters, leaves.words, 7).select(F.lit("co-clustering").alias("method"), "cluster", "rank", "word")
    theirs = spectral_labels(plain, bipartite_spectral(plain, 6)[0]).select(F.lit("spectral"), "cluster", "rank", "word")
    return ours.union(theirs)


@query("w4_documents", "WITH r AS (SELECT doc_id, lang, row_number() OVER (PARTITION BY lang ORDER BY doc_id) AS k FROM documents WHERE lang IN ('en', 'fr', 'de')) SELECT doc_id, lang AS class FROM r WHERE k <= 30")
def w4_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus_w4(spark, sf_dir).select("doc_id", "class")


def hierarchy(docs: DataFrame) -> tuple[Matrix, Leaves, DataFrame, DataFrame]:
    docs = cut(docs, "hierarchy")
    mat = build_matrix(docs)
    leaves = partition_documents(mat)
    return mat, leaves, merge_tree(mat, leaves)[0], docs.select("doc_id", "l1", "l2")


def hierarchy_report(docs: DataFrame) -> DataFrame:
    """(level, n_nodes, purity, ours, original, diff) for levels 1 and 2."""
    _, leaves, nodes, paths = hierarchy(docs)
    cuts = {i: level_cut(nodes, i) for i in (1, 2)}
    return rounded(level_purity(cuts, leaves.docs, paths).join(level_node_counts(cuts, paths), "level"))


def level_confusion(docs: DataFrame) -> DataFrame:
    """(level, node, class, n): documents of each class of a level in each node of that level of our tree."""
    _, leaves, nodes, paths = hierarchy(docs)
    out = None
    for level in (1, 2):
        assign = leaves.docs.join(F.broadcast(level_cut(nodes, level)), "leaf").select("doc_id", F.col("node").alias("cluster"))
        rows = confusion(assign, paths.select("doc_id", F.concat_ws("/", *(f"l{i}" for i in range(1, level + 1))).alias("class")))
        rows = rows.select(F.lit(level).alias("level"), F.col("cluster").alias("node"), "class", "n")
        out = rows if out is None else out.union(rows)
    return out


def _level_confusion_sql(docs: str) -> str:
    at = "FROM node_docs JOIN nodes USING (node) JOIN paths USING (d) WHERE depth = {0} OR (depth < {0} AND height = 0) GROUP BY ALL"
    return f"{_tree_sql(docs)} SELECT 1 AS level, node::INTEGER AS node, l1 AS class, count(*) AS n {at.format(1)} UNION ALL SELECT 2, node::INTEGER, l1 || '/' || l2, count(*) {at.format(2)}"


def node_labels(docs: DataFrame) -> DataFrame:
    """(node, depth, n_docs, label, top_words) of the tree."""
    mat, leaves, nodes, _ = hierarchy(docs)
    return label_tree(mat, nodes, leaves).select("node", "depth", "n_docs", "label", F.array_join("top_words", " ").alias("top_words"))


for _name, _set in (("h1", H1), ("h2", H2)):
    query(f"hierarchy_{_name}", f"SELECT * FROM ({_tree_sql(_h(*_set))} {oracle.level_rows()})")(lambda spark, sf_dir, s=_set: hierarchy_report(corpus_h(spark, sf_dir, *s)))
    query(f"level_confusion_{_name}", _level_confusion_sql(_h(*_set)))(lambda spark, sf_dir, s=_set: level_confusion(corpus_h(spark, sf_dir, *s)))
    query(f"node_labels_{_name}", f"{_tree_sql(_h(*_set))} SELECT node::INTEGER AS node, depth::INTEGER AS depth, n AS n_docs, top_words[1] AS label, array_to_string(top_words, ' ') AS top_words FROM nodes JOIN node_sizes USING (node) LEFT JOIN node_tops USING (node)")(lambda spark, sf_dir, s=_set: node_labels(corpus_h(spark, sf_dir, *s)))
    query(f"growth_cycles_{_name}", f"WITH RECURSIVE {oracle.partition(_h(*_set))}, {oracle.REPORT} SELECT {oracle.CYCLES} FROM report")(lambda spark, sf_dir, s=_set: rounded(cycle_stats(hierarchy(corpus_h(spark, sf_dir, *s))[1].report)))


@query("hierarchy_h3")
def hierarchy_h3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hierarchy_report(corpus_h3(spark, sf_dir))


@query("hierarchy_h4")
def hierarchy_h4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A planted two-level corpus, which has signal on both levels."""
    mat, classes = planted_matrix(planted(spark, 600, 3, 3, noise=0.2))
    leaves = partition_documents(mat)
    nodes = merge_tree(mat, leaves)[0]
    cuts = {i: level_cut(nodes, i) for i in (1, 2)}
    paths = classes.select("doc_id", F.col("class").alias("l1"), "l2")
    return level_purity(cuts, leaves.docs, paths).join(level_node_counts(cuts, paths), "level")


@query("hierarchy_labels_h2")
def hierarchy_labels_h2(spark: SparkSession, sf_dir: str) -> DataFrame:
    mat, leaves, nodes, paths = hierarchy(corpus_h(spark, sf_dir, ("en", "fr"), 50))
    return label_alignment(label_tree(mat, nodes, leaves), leaves.docs, paths)


@query("planted_recovery")
def planted_recovery(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(noise, purity): how recovery falls as shared words drown the topics' own."""
    out = None
    for noise in (0.1, 0.4, 0.7, 0.9):
        mat, classes = planted_matrix(planted(spark, 300, 5, noise=noise))
        row = purity(confusion(flat(mat, 5)[1], classes)).select(F.lit(noise).alias("noise"), "purity")
        out = row if out is None else out.union(row)
    return out


def overlapping(spark: SparkSession, d: int = 2500, topics: int = 10, words: int = 60, common: float = 0.4, noise: float = 0.3, length: int = 80) -> DataFrame:
    """Ten groups like ten newsgroups of which each two are siblings: ``common`` of a topic's words are its sibling's as well, ``noise`` are everybody's."""
    rows = planted(spark, d, topics, words=words, noise=noise, length=length, seed=3)
    at = F.regexp_extract("word", "^t_[0-9]+_([0-9]+)$", 1)
    pair = F.concat_ws("_", F.lit("p"), F.floor(F.col("topic") / 2), at)
    word = F.when((at != "") & (at.cast("int") < int(common * words)), pair).otherwise(F.col("word"))
    return rows.withColumn("word", word).groupBy("doc_id", "word", "topic", "subtopic").agg(F.sum("tf").alias("tf"))


@query("planted_overlap")
def planted_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(method, m, purity): co-clustering, spectral and k-means on ten groups of which each two share words."""
    rows = cut(overlapping(spark), "planted")
    mat, classes = planted_matrix(rows, high=0.3)
    plain = matrix_of_counts(rows.select("doc_id", "word", "tf"), classes.select("doc_id"), "tfidf", low=0.0, high=0.3)
    leaves, clusters = flat(mat, 10)
    ours = purity(confusion(clusters, classes)).select(F.lit("co-clustering").alias("method"), F.lit(leaves.report.count()).alias("m"), "purity")
    cuts = bipartite_spectral(plain, 10)[0].where("kind <> 'word'").select(F.col("id").alias("doc_id"), "cluster")
    theirs = purity(confusion(cuts, classes)).select(F.lit("spectral"), F.lit(None).cast("long"), "purity")
    means = run_summary(repeat_kmeans(plain, 10, classes, 10)).select(F.lit("k-means"), F.lit(None).cast("long"), "purity_mean")
    return rounded(ours.union(theirs).union(means))


@query("leaves_of_many_topics")
def leaves_of_many_topics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(topics, m, purity): leaves on planted sets of 1,200 documents, by the number of their topics."""
    out = None
    for topics in (3, 12, 48):
        mat, classes = planted_matrix(planted(spark, 1200, topics, words=40, shared=1000, noise=0.3, seed=5), high=0.5)
        leaves, clusters = flat(mat, topics)
        row = purity(confusion(clusters, classes)).select(F.lit(topics).alias("topics"), F.lit(leaves.report.count()).alias("m"), "purity")
        out = row if out is None else out.union(row)
    return rounded(out)


def _swept(spark: SparkSession, sf_dir: str, runs: dict[str, dict], workload: str = "w4") -> DataFrame:
    """One row per setting on a workload: m, leaf purity, final purity, balance, cycles."""
    corpus, k = WORKLOADS[workload]
    docs = cut(corpus(spark, sf_dir), workload)
    classes = docs.select("doc_id", "class")
    mats = {w: build_matrix(docs, w) for w in {r.get("weighting", "unit_tf_idf") for r in runs.values()}}
    out = None
    for name, r in runs.items():
        mat = mats[r.get("weighting", "unit_tf_idf")]
        leaves, clusters = flat(mat, k, r.get("settings", Settings()), r.get("coverage", 0.8), r.get("strategy", "paper"), r.get("linkage", "pooled"))
        by_leaf = purity(confusion(leaves.docs.select("doc_id", F.col("leaf").alias("cluster")), classes)).withColumnRenamed("purity", "leaf_purity")
        row = by_leaf.crossJoin(measures(clusters, classes)).crossJoin(cycle_stats(leaves.report)).select(F.lit(name).alias("setting"), F.col("leaves").alias("m"), "leaf_purity", "purity", "balance", "max_cycles")
        out = row if out is None else out.union(row)
    return rounded(out)


#: The experiments on one parameter at a time, as settings of the method and of its SQL.
SWEEPS = {
    "alpha": {f"alpha={a}": {"alpha": float(a)} for a in (10, 20, 30, 40, 50)},
    "weighting": {w: {"weighting": w} for w in ("unit_tf_idf", "tfidf", "unit_tfidf")},
    "leader": {x: {"strategy": x} for x in ("paper", "longest", "least", "shortest")},
    "coverage": {f"coverage={c}": {"coverage": c} for c in (0.5, 0.7, 0.8, 0.9, 1.0)},
    "decay": {f"decay={x}": {"decay": x} for x in (0.8, 0.9, 0.95)},
    "linkage": {x: {"linkage": x} for x in ("pooled", "mean", "max", "centroid")},
}


def _settings(options: dict) -> dict:
    own = {k: v for k, v in options.items() if k in ("alpha", "decay")}
    return {**{k: v for k, v in options.items() if k not in own}, "settings": Settings(**own)}


def _sweep(name: str, workload: str) -> Query:
    return lambda spark, sf_dir: _swept(spark, sf_dir, {k: _settings(v) for k, v in SWEEPS[name].items()}, workload)


for _s, _runs in SWEEPS.items():
    query(f"sweep_{_s}", oracle.swept(_runs, _W4, _BY_LANG, 3))(_sweep(_s, "w4"))
for _s in ("alpha", "weighting", "leader", "coverage", "linkage"):
    query(f"sweep_{_s}_w1", oracle.swept(SWEEPS[_s], _W1, _BY_LANG, 3))(_sweep(_s, "w1"))


@query("sweep_rules")
def sweep_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Variants of the growth rules, and leaders drawn at random, which SQL can't say."""
    runs = {"both sides": {"settings": Settings(decay_cols=True, max_cycles=64)}, "rollback": {"settings": Settings(overshoot="rollback")}, "random leaders": {"strategy": "random"}}
    return _swept(spark, sf_dir, runs)


_CURVE = (90, 200, 1000, 3893)
_SHUFFLED = "SELECT doc_id, text, row_number() OVER (ORDER BY md5(doc_id::VARCHAR), doc_id) AS k FROM documents"


def _curve_sql() -> str:
    part = lambda n: f"(SELECT doc_id, text FROM ({_SHUFFLED}) WHERE k <= {n})"
    one = lambda n, where: f"SELECT * FROM (WITH RECURSIVE {oracle.partition(part(n))} SELECT (SELECT d FROM size)::BIGINT AS d, count(*) AS m FROM grown) WHERE {where}"
    whole = f"SELECT * FROM (WITH RECURSIVE {oracle.partition('documents')} SELECT (SELECT d FROM size)::BIGINT AS d, count(*) AS m FROM grown)"
    return " UNION ALL ".join([*(one(n, f"(SELECT count(*) FROM documents) > {n}") for n in _CURVE), whole])


@query("leaf_growth_curve", _curve_sql())
def leaf_growth_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(d, m): leaves as the number of documents grows, up to all of them."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "text")
    total = docs.count()
    ranked = cut(docs.withColumn("_h", F.md5(F.col("doc_id").cast("string").cast("binary"))), "curve")
    rows = []
    for d in (*(n for n in _CURVE if n < total), total):
        part = ranked.drop("_h") if d == total else ranked.orderBy("_h", "doc_id").limit(d).drop("_h")
        rows.append((d, partition_documents(build_matrix(part), populate_rest=False).report.count()))
    return spark.createDataFrame(rows, "d long, m long")


@query("work_counters", f"WITH RECURSIVE {oracle.partition()}, {oracle.REPORT}, z AS (SELECT count(*) AS z FROM e) SELECT count(*) AS leaves, sum(additions)::BIGINT AS additions, sum(cycles)::BIGINT AS cycles, (count(*) * any_value(z))::BIGINT AS bound_partition, (count(*) * count(*) * any_value(z))::BIGINT AS bound_merge FROM report, z")
def work_counters_(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    mat = build_matrix(docs)
    return work_counters(partition_documents(mat, populate_rest=False).report, mat.entries.count())


_NEW_TEXTS = "(SELECT item_id * 2 AS doc_id, text FROM benchmark UNION ALL SELECT conv_id * 2 + 1, string_agg(coalesce(text, ''), chr(10) ORDER BY turn) FROM conversations GROUP BY conv_id)"


@query("populate_held_out", f"WITH RECURSIVE {oracle.partition()}, {oracle.held_out(_NEW_TEXTS)}, {oracle.placed('h_rows', 'h_ids')} SELECT doc_id, leaf::INTEGER AS leaf, round(density, 6) AS density, assigned_by FROM placed")
def populate_held_out(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Leaves of ``documents`` take in ``benchmark`` and ``conversations``: dictionary, idf and word sets stay as fitted."""
    from ..sources.model import fit, score

    model = fit(load(spark, sf_dir, "documents"))
    bench = load(spark, sf_dir, "benchmark").select((F.col("item_id") * 2).alias("doc_id"), "text")
    talks = join_turns(load(spark, sf_dir, "conversations")).select((F.col("doc_id") * 2 + 1).alias("doc_id"), "text")
    return rounded(score(bench.union(talks), model))


_STAR_TF = "ids AS (SELECT c_custkey AS doc_id FROM customer), tf AS (SELECT o_custkey AS doc_id, 'p' || l_partkey AS word, count(*) AS tf FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2), size AS (SELECT count(*) AS d FROM customer)"


@query("star_clusters", f"WITH RECURSIVE {oracle.partition(tf=_STAR_TF)}, {oracle.merged(5)}, cls AS (SELECT c_custkey AS d, c_mktsegment AS class FROM customer) {_CONFUSED}")
def star_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers by the parts they buy, against market segments; the data hold no signal there."""
    orders, lines = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    customers = load(spark, sf_dir, "customer")
    tf = lines.join(orders, lines["l_orderkey"] == orders["o_orderkey"]).groupBy(F.col("o_custkey").alias("doc_id"), F.concat(F.lit("p"), "l_partkey").alias("word")).agg(F.count(F.lit(1)).alias("tf"))
    mat = matrix_of_counts(tf, customers.select(F.col("c_custkey").alias("doc_id")))
    clusters = flat(mat, 5)[1]
    return confusion(clusters, customers.select(F.col("c_custkey").alias("doc_id"), F.col("c_mktsegment").alias("class")))


