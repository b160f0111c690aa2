"""DuckDB SQL of the whole method: leaders, growth, populate, merging and the tree, as recursive queries.

Each recursion carries one row whose lists are the state; a step is one growth
cycle, one choice of a leader, or one merge.
"""

from __future__ import annotations

from . import sql

LENGTHS = "lens AS (SELECT i.doc_id, coalesce(round(sum(tf * idf), 9), 0) AS length FROM ids i LEFT JOIN tf ON tf.doc_id = i.doc_id LEFT JOIN feat ON feat.word = tf.word GROUP BY i.doc_id)"

#: Of the uncovered documents the next leader, for each strategy that draws no numbers.
_POOLS = {
    "paper": "k <= ceil((SELECT count(*) FROM left_) / 3.0 - 1e-9)",
    "least": "true",
    "longest": "able_k = 1",
    "shortest": "back_k <= ceil((SELECT count(*) FROM left_) / 3.0 - 1e-9)",
}


def partition(docs: str = "documents", weighting: str = "unit_tf_idf", alpha: float = 20.0, decay: float = 0.9, coverage: float = 0.8, strategy: str = "paper", low: float = 0.002, high: float = 0.2, tf: str | None = None, keep: str = "true") -> str:
    """CTEs up to grown (leaf, leader, r, c, density, cycles, idle, reason), leaf_docs (leaf, d, is_leader, assigned_by) and leaf_words (leaf, w, dens).

    ``docs`` is a table or subquery with doc_id and text, ``tf`` CTEs that stand
    for its words; leaves grow on the documents of which ``keep`` holds. The list
    of CTEs belongs behind WITH RECURSIVE.
    """
    base = sql.matrix(docs, weighting, low, high) if tf is None else f"{tf}, {sql.features(low, high)}, {sql.entries(weighting)}"
    return f"""{base}, {LENGTHS},
fw AS MATERIALIZED (SELECT word, row_number() OVER (ORDER BY word)::INTEGER AS w FROM feat),
every AS MATERIALIZED (SELECT doc_id AS d, w, v FROM ent JOIN fw USING (word)),
e AS MATERIALIZED (SELECT * FROM every WHERE d IN (SELECT doc_id FROM lens WHERE {keep})),
ord AS MATERIALIZED (SELECT doc_id AS d, length, row_number() OVER (ORDER BY length DESC, doc_id) AS k FROM lens WHERE {keep}),
par AS MATERIALIZED (SELECT total / (d * n) AS dm, {alpha}::DOUBLE * (total / (d * n)) AS target, (SELECT count(*) FROM ord) AS n_docs FROM (SELECT sum(v) AS total FROM every), size, width),
run AS (
 SELECT 0 AS leaf, d AS leader, 0 AS cycles, 0 AS idle, [d] AS r, []::INTEGER[] AS c, target AS t, []::BIGINT[] AS cov, []::STRUCT(d BIGINT, m DOUBLE)[] AS cum, '' AS reason, 0::DOUBLE AS density, false AS seeded 
 FROM ord, par WHERE k = 1 AND length > 0
 UNION ALL
 SELECT * FROM (
  WITH s AS (SELECT * FROM run WHERE reason = ''),
  rr AS (SELECT unnest(r) AS d FROM s),
  cc AS (SELECT unnest(c) AS w FROM s),
  over_r AS (SELECT e.w, sum(v) AS x FROM e SEMI JOIN rr USING (d) GROUP BY e.w),
  reached AS (SELECT o.w FROM over_r o ANTI JOIN cc USING (w), s, par WHERE x > 0 AND x / len(r) >= target),
  seed AS (SELECT arg_max(w, (x, -w)) AS w FROM over_r, s WHERE cycles = 0 AND NOT EXISTS (FROM reached)),
  fresh AS (SELECT w FROM reached UNION ALL SELECT w FROM seed WHERE w IS NOT NULL),
  c2 AS (SELECT w FROM cc UNION ALL SELECT w FROM fresh),
  nc AS (SELECT count(*) AS n FROM c2),
  oc AS (SELECT e.d, sum(v) AS x FROM e SEMI JOIN c2 USING (w) GROUP BY e.d),
  free AS (SELECT d, x FROM oc ANTI JOIN rr USING (d) WHERE d NOT IN (SELECT unnest(cov) FROM s)),
  came AS (SELECT d FROM free, nc, s WHERE x > 0 AND x / n >= t),
  r2 AS (SELECT d FROM rr UNION ALL SELECT d FROM came),
  now AS (SELECT (SELECT sum(x) FROM oc SEMI JOIN r2 USING (d)) / ((SELECT count(*) FROM r2) * (SELECT n FROM nc)) AS density,
   (SELECT count(*) FROM fresh) + (SELECT count(*) FROM came) > 0 AS moved, (SELECT max(x) FROM free) AS best,
   (SELECT list(d) FROM r2) AS r, (SELECT list(w) FROM c2) AS c, EXISTS (SELECT w FROM seed WHERE w IS NOT NULL) AS sown)
  SELECT leaf, leader, cycles + 1, CASE WHEN now.density < target OR moved THEN idle ELSE idle + 1 END, now.r, now.c,
   CASE WHEN now.density < target OR moved OR coalesce(best, 0) <= 0 THEN t ELSE t * {decay}::DOUBLE END, cov, cum,
   CASE WHEN now.density < target THEN CASE WHEN sown THEN 'seeded' ELSE 'density' END WHEN moved THEN '' WHEN coalesce(best, 0) <= 0 THEN 'exhausted' ELSE '' END,
   now.density, sown
  FROM s, now, par
  UNION ALL
  SELECT * FROM (
   WITH s AS (SELECT * FROM run WHERE reason <> ''),
   covered AS (SELECT unnest(list_concat(cov, r)) AS d FROM s),
   member AS (SELECT e.d, sum(v) / (SELECT len(c) FROM s) AS m FROM e SEMI JOIN (SELECT unnest(c) AS w FROM s) x USING (w) GROUP BY e.d),
   cums AS (SELECT d, sum(m) AS m FROM (SELECT d, m FROM member UNION ALL SELECT u.d, u.m FROM (SELECT unnest(cum) AS u FROM s)) GROUP BY d),
   left_ AS (SELECT d, length, row_number() OVER (ORDER BY k) AS k FROM ord ANTI JOIN covered USING (d)),
   able AS (SELECT l.d, l.k, row_number() OVER (ORDER BY l.k) AS able_k, row_number() OVER (ORDER BY l.k DESC) AS back_k, round(coalesce(m, 0), 12) AS m FROM left_ l LEFT JOIN cums USING (d) WHERE length > 0),
   pick AS (SELECT d FROM able WHERE {_POOLS[strategy]} ORDER BY m, {"back_k" if strategy == "shortest" else "k"} LIMIT 1)
   SELECT leaf + 1, pick.d, 0, 0, [pick.d], []::INTEGER[], target, list_concat(cov, r), (SELECT list({{'d': d, 'm': m}}) FROM cums), '', 0::DOUBLE, false
   FROM s, pick, par WHERE len(cov) + len(r) < {coverage}::DOUBLE * n_docs)
 )
),
grown AS MATERIALIZED (SELECT leaf, leader, r, c, density, cycles, idle, reason, len(cov) + len(r) AS covered FROM run WHERE reason <> ''),
leaf_words AS MATERIALIZED (SELECT x.leaf, x.w, coalesce(sum(v), 0) / any_value(n) AS dens FROM (SELECT leaf, unnest(c) AS w, len(r) AS n FROM grown) x LEFT JOIN (SELECT leaf, unnest(r) AS d FROM grown) y ON y.leaf = x.leaf LEFT JOIN e ON e.d = y.d AND e.w = x.w GROUP BY x.leaf, x.w),
in_leaf AS MATERIALIZED (SELECT leaf, unnest(r) AS d, leader FROM grown),
shares AS (SELECT e.d, l.leaf, sum(v) / any_value(len(g.c)) AS m FROM every e JOIN leaf_words l USING (w) JOIN grown g ON g.leaf = l.leaf WHERE e.d NOT IN (SELECT d FROM in_leaf) GROUP BY e.d, l.leaf),
best_leaf AS (SELECT d, leaf, m, row_number() OVER (PARTITION BY d ORDER BY m DESC, leaf) AS k FROM shares),
leaf_docs AS MATERIALIZED (SELECT leaf, d, d = leader AS is_leader, 'grown' AS assigned_by FROM in_leaf
 UNION ALL SELECT coalesce(b.leaf, (SELECT min(leaf) FROM grown)), doc_id, false, CASE WHEN b.d IS NULL THEN 'fallback' ELSE 'populated' END FROM lens LEFT JOIN best_leaf b ON b.d = doc_id AND b.k = 1 WHERE doc_id NOT IN (SELECT d FROM in_leaf))"""


#: CTE to follow ``partition``: one row per leaf as the engines report it.
REPORT = """rows_of AS (SELECT leaf, sum(n) AS n FROM in_leaf JOIN (SELECT d, count(*) AS n FROM e GROUP BY d) USING (d) GROUP BY leaf),
columns_of AS (SELECT leaf, sum(n) AS n FROM leaf_words JOIN (SELECT w, count(*) AS n FROM e GROUP BY w) USING (w) GROUP BY leaf),
report AS (SELECT g.leaf::INTEGER AS leaf, leader, round(density, 6) AS density, cycles::INTEGER AS cycles, idle::INTEGER AS idle_cycles, reason AS stop_reason, (rows_of.n + columns_of.n)::BIGINT AS additions,
 len(r)::BIGINT AS n_docs, len(c)::BIGINT AS n_words, round(density / dm, 6) AS density_ratio, round(covered::DOUBLE / par.n_docs, 6) AS cum_coverage FROM grown g JOIN rows_of USING (leaf) JOIN columns_of USING (leaf), par)"""


def merged(down_to: int = 1, linkage: str = "pooled") -> str:
    """CTEs to follow ``partition``: merges (step, kept, absorbed, sim, heights and nodes before it, new_node, n_docs, n_words) and of_cluster (leaf, cluster) with ``down_to`` clusters, numbered from 0."""
    similarity = {
        "pooled": "(p.x + q.x) / (a.n * b.c + b.n * a.c)",
        "mean": "(p.x / (a.n * b.c) + q.x / (b.n * a.c)) / 2",
        "max": "greatest(p.x / (a.n * b.c), q.x / (b.n * a.c))",
        "centroid": "p.y / sqrt(a.yy * b.yy)",
    }[linkage]
    return f"""leaf_sums AS MATERIALIZED (SELECT leaf, w, sum(v) AS s FROM every JOIN leaf_docs USING (d) GROUP BY leaf, w),
leaf_sizes AS MATERIALIZED (SELECT leaf, count(*) AS n FROM leaf_docs GROUP BY leaf),
merging AS (
 SELECT -1 AS step, NULL::INTEGER AS kept, NULL::INTEGER AS absorbed, NULL::DOUBLE AS sim, (SELECT list({{'leaf': leaf, 'g': leaf, 'h': 0, 'node': leaf}} ORDER BY leaf) FROM leaf_sizes) AS state,
  NULL::INTEGER AS hk, NULL::INTEGER AS ha, NULL::INTEGER AS nk, NULL::INTEGER AS na, NULL::INTEGER AS new_node, (SELECT max(leaf) + 1 FROM leaf_sizes) AS next_node, NULL::BIGINT AS n_docs, NULL::BIGINT AS n_words
 UNION ALL
 SELECT * FROM (
  WITH s AS (SELECT * FROM merging),
  of_ AS (SELECT u.leaf, u.g, u.h, u.node FROM (SELECT unnest(state) AS u FROM s)),
  words AS (SELECT DISTINCT g, w FROM of_ JOIN leaf_words USING (leaf)),
  sums AS (SELECT g, w, sum(s) AS s FROM of_ JOIN leaf_sums USING (leaf) GROUP BY g, w),
  norms AS (SELECT g, sum(s * s) AS yy FROM sums GROUP BY g),
  sizes AS (SELECT g, sum(n) AS n, (SELECT count(*) FROM words w WHERE w.g = of_.g) AS c, (SELECT yy FROM norms w WHERE w.g = of_.g) AS yy FROM of_ JOIN leaf_sizes USING (leaf) GROUP BY g),
  blocks AS (SELECT a.g AS i, b.g AS j, coalesce((SELECT sum(s) FROM sums JOIN words USING (w) WHERE sums.g = a.g AND words.g = b.g), 0) AS x, {"(SELECT sum(x.s * y.s) FROM sums x JOIN sums y USING (w) WHERE x.g = a.g AND y.g = b.g)" if linkage == "centroid" else "0"} AS y FROM sizes a, sizes b WHERE a.g <> b.g),
  sims AS (SELECT a.g AS i, b.g AS j, coalesce({similarity}, 0) AS sim FROM sizes a JOIN sizes b ON a.g < b.g JOIN blocks p ON p.i = a.g AND p.j = b.g JOIN blocks q ON q.i = b.g AND q.j = a.g),
  pick AS (SELECT i, j, sim FROM sims ORDER BY sim DESC, i, j LIMIT 1),
  both_ AS (SELECT i, j, sim, any_value(h) FILTER (g = i) AS hk, any_value(h) FILTER (g = j) AS ha, any_value(node) FILTER (g = i) AS nk, any_value(node) FILTER (g = j) AS na FROM pick, of_ GROUP BY i, j, sim),
  after_ AS (SELECT *, CASE WHEN hk = ha THEN hk + 1 ELSE greatest(hk, ha) END AS h2, CASE WHEN hk = ha THEN next_node WHEN hk > ha THEN nk ELSE na END AS n2 FROM both_, (SELECT next_node, step FROM s))
  SELECT after_.step + 1, i, j, after_.sim, (SELECT list({{'leaf': leaf, 'g': CASE WHEN g = j THEN i ELSE g END, 'h': CASE WHEN g IN (i, j) THEN h2 ELSE h END, 'node': CASE WHEN g IN (i, j) THEN n2 ELSE node END}} ORDER BY leaf) FROM of_, after_ y),
   hk, ha, nk, na, CASE WHEN hk = ha THEN next_node END, CASE WHEN hk = ha THEN next_node + 1 ELSE next_node END, (SELECT sum(n) FROM sizes WHERE g IN (i, j)), (SELECT count(DISTINCT w) FROM words WHERE g IN (i, j))
  FROM after_ WHERE (SELECT count(*) FROM sizes) > {down_to})
),
merges AS MATERIALIZED (SELECT * EXCLUDE (state, next_node) FROM merging WHERE step >= 0),
of_cluster AS MATERIALIZED (SELECT u.leaf, dense_rank() OVER (ORDER BY u.g) - 1 AS cluster FROM (SELECT unnest(state) AS u FROM merging WHERE step = (SELECT max(step) FROM merging)))"""


#: CTEs to follow ``merged(1)``: nodes (node, parent, height, depth) and under (node, leaf).
TREE = """edges AS MATERIALIZED (SELECT nk AS node, new_node AS parent, hk AS height FROM merges WHERE hk = ha UNION ALL SELECT na, new_node, ha FROM merges WHERE hk = ha
 UNION ALL SELECT na, nk, ha FROM merges WHERE hk > ha UNION ALL SELECT nk, na, hk FROM merges WHERE hk < ha),
top AS (SELECT u.node, u.h AS height FROM (SELECT unnest(state) AS u FROM merging WHERE step = (SELECT max(step) FROM merging)) LIMIT 1),
nodes AS MATERIALIZED (SELECT node, NULL::INTEGER AS parent, height, 0 AS depth FROM top UNION ALL SELECT edges.node, edges.parent, edges.height, nodes.depth + 1 FROM edges JOIN nodes ON nodes.node = edges.parent),
under AS MATERIALIZED (SELECT node, node AS leaf FROM nodes WHERE height = 0 UNION ALL SELECT edges.parent, under.leaf FROM under JOIN edges ON edges.node = under.node),
node_docs AS (SELECT node, d FROM under JOIN leaf_docs USING (leaf)),
node_words AS (SELECT DISTINCT node, w FROM under JOIN leaf_words USING (leaf)),
node_sizes AS (SELECT node, count(*) AS n FROM node_docs GROUP BY node),
node_ranks AS (SELECT node, word, row_number() OVER (PARTITION BY node ORDER BY round(sum(s) / any_value(n), 9) DESC, word) AS k FROM node_words JOIN under USING (node) JOIN leaf_sums l ON l.leaf = under.leaf AND l.w = node_words.w JOIN node_sizes USING (node) JOIN fw ON fw.w = node_words.w GROUP BY node, word),
node_tops AS (SELECT node, list(word ORDER BY k) AS top_words FROM node_ranks WHERE k <= 7 GROUP BY node)"""


def classes(levels: str) -> str:
    """CTEs: paths (d, and the columns that ``levels`` selects from a table with doc_id)."""
    return f"paths AS MATERIALIZED ({levels})"


def purity(of: str, group: str = "cluster", cls: str = "class") -> str:
    """Share of rows in their group's largest class, rounded."""
    return f"(SELECT round(sum(t)::DOUBLE / sum(n), 6) FROM (SELECT max(n) AS t, sum(n) AS n FROM (SELECT {group}, {cls}, count(*) AS n FROM {of} GROUP BY ALL) GROUP BY {group}))"


def level_rows(levels: int = 2, purity_only: bool = False) -> str:
    """CTEs and a selection to follow ``TREE`` and paths (d, l1, l2): (level, n_nodes, purity, ours, original, diff)."""
    parts = []
    for level in range(1, levels + 1):
        cls = " || '/' || ".join(f"l{i}" for i in range(1, level + 1))
        rows = f"(SELECT node, {cls} AS class FROM node_docs JOIN nodes USING (node) JOIN paths USING (d) WHERE depth = {level} OR (depth < {level} AND height = 0))"
        counted = "" if purity_only else f", (SELECT count(DISTINCT node) FROM {rows}) AS ours, (SELECT count(DISTINCT {cls}) FROM paths SEMI JOIN leaf_docs USING (d)) AS original, (SELECT count(DISTINCT node) FROM {rows}) - (SELECT count(DISTINCT {cls}) FROM paths SEMI JOIN leaf_docs USING (d)) AS diff"
        parts.append(f"SELECT {level} AS level, (SELECT count(DISTINCT node) FROM {rows}) AS n_nodes, {purity(rows, 'node')} AS purity{counted}")
    return " UNION ALL ".join(parts)


#: Statistics of the growth cycles of ``report``.
CYCLES = "count(*) AS leaves, max(cycles) AS max_cycles, round(avg(cycles), 6) AS mean_cycles, round(quantile_cont(cycles, 0.5), 6)::DOUBLE AS median_cycles, round(sum(idle_cycles)::DOUBLE / sum(cycles), 6) AS idle_share"

#: CTE to follow ``merged``: the seven words that describe each cluster, tops (cluster, k, word).
TOPS = """cluster_docs AS (SELECT cluster, count(*) AS n FROM leaf_docs JOIN of_cluster USING (leaf) GROUP BY cluster),
cluster_words AS (SELECT DISTINCT cluster, w FROM of_cluster JOIN leaf_words USING (leaf)),
tops AS (SELECT cluster, word, row_number() OVER (PARTITION BY cluster ORDER BY round(sum(s) / any_value(n), 9) DESC, word) AS k FROM cluster_words JOIN of_cluster USING (cluster) JOIN leaf_sums l ON l.leaf = of_cluster.leaf AND l.w = cluster_words.w JOIN cluster_docs USING (cluster) JOIN fw ON fw.w = cluster_words.w GROUP BY cluster, word QUALIFY k <= 7)"""


def swept(runs: dict[str, dict], docs: str, classes: str, k: int) -> str:
    """One row per setting: m, leaf_purity, purity, balance, max_cycles. ``classes`` selects (d, class)."""
    rows = []
    for name, options in runs.items():
        linkage = options.get("linkage", "pooled")
        own = {x: y for x, y in options.items() if x != "linkage"}
        by_leaf, by_cluster = "(SELECT leaf AS cluster, class FROM leaf_docs JOIN cls USING (d))", "(SELECT cluster, class FROM leaf_docs JOIN of_cluster USING (leaf) JOIN cls USING (d))"
        sizes = "(SELECT count(*) AS n, sum(count(*)) OVER () AS total FROM leaf_docs JOIN of_cluster USING (leaf) GROUP BY cluster)"
        balance = f"(SELECT round(CASE WHEN count(*) > 1 THEN sum(-(n / total) * ln(n / total)) / ln(count(*)) ELSE 1 END, 6) FROM {sizes})"
        rows.append(f"SELECT * FROM (WITH RECURSIVE {partition(docs, **own)}, {merged(k, linkage)}, cls AS ({classes}) SELECT '{name}' AS setting, (SELECT count(*) FROM grown) AS m, {purity(by_leaf)} AS leaf_purity, {purity(by_cluster)} AS purity, {balance} AS balance, (SELECT max(cycles)::INTEGER FROM grown) AS max_cycles)")
    return "\nUNION ALL ".join(rows)


def chosen(table: str, by: str, sizes: dict[str, int], columns: str = "doc_id, text") -> str:
    """A subquery: the first rows of each class by doc_id, as many as its quota."""
    limits = " OR ".join(f"({by} = '{v}' AND k <= {n})" for v, n in sizes.items())
    return f"(SELECT {columns} FROM (SELECT *, row_number() OVER (PARTITION BY {by} ORDER BY doc_id) AS k FROM {table}) WHERE {limits})"


def placed(rows: str = "every", ids: str = "lens") -> str:
    """CTEs to follow ``partition``: placed (doc_id, leaf, density, assigned_by), every document of ``ids`` in its densest leaf. ``rows`` has (d, w, v)."""
    return f"""all_shares AS (SELECT x.d, l.leaf, sum(v) / any_value(len(g.c)) AS m FROM {rows} x JOIN leaf_words l USING (w) JOIN grown g ON g.leaf = l.leaf GROUP BY x.d, l.leaf),
all_best AS (SELECT d, leaf, m, row_number() OVER (PARTITION BY d ORDER BY m DESC, leaf) AS k FROM all_shares),
placed AS (SELECT doc_id, coalesce(b.leaf, (SELECT min(leaf) FROM grown)) AS leaf, coalesce(m, 0) AS density, CASE WHEN b.d IS NULL THEN 'fallback' ELSE 'populated' END AS assigned_by FROM {ids} LEFT JOIN all_best b ON b.d = doc_id AND b.k = 1)"""


def held_out(docs: str) -> str:
    """CTEs to follow ``partition``: h_ids and h_rows (d, w, v) of texts that had no part in the fit, by its features."""
    return f"""h_ids AS (SELECT doc_id, text FROM {docs}),
h_tok AS (SELECT doc_id, unnest(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{{L}}]+')) AS word FROM h_ids),
h_tf AS (SELECT doc_id, w, idf, count(*) AS tf FROM h_tok JOIN feat USING (word) JOIN fw USING (word) GROUP BY doc_id, w, idf),
h_rows AS (SELECT doc_id AS d, w, tf / sqrt(sum(tf::DOUBLE * tf) OVER (PARTITION BY doc_id)) * idf AS v FROM h_tf)"""
