"""DuckDB SQL for the rows of the queries, where SQL can say them."""

from __future__ import annotations

from .common import LOWER
from .secrets import DEFAULT_RULES, SecretRule


def _text(value: str) -> str:
    return "'" + value.replace("'", "''") + "'"


def _spans(rank: int, rule: SecretRule) -> str:
    """A list of {start, rank, stop, kind} of one rule."""
    pattern = _text(rule.pattern)
    matches, between = f"regexp_extract_all(t, {pattern})", f"string_split_regex(t, {pattern})"
    start = "list_sum(list_transform(b[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(m[1:i-1], lambda x: length(x))), 0)"
    size = f"length(regexp_extract(m[i], {pattern}, {rule.group}))" if rule.group else "length(m[i])"
    each = f"{{'start': ({start})::BIGINT, 'rank': {rank}, 'stop': (({start}) + length(m[i]))::BIGINT, 'kind': {_text(rule.kind)}, 'size': {size}}}"
    return f"(SELECT list_filter(list_transform(range(1, len(m) + 1), lambda i: {each}), lambda s: s.size >= {rule.least}) FROM (SELECT {matches} AS m, {between} AS b))"


def secrets() -> str:
    lists = ", ".join(_spans(rank, rule) for rank, rule in enumerate(DEFAULT_RULES))
    joined = lambda where: f"array_to_string(list_transform({where}, lambda x: concat_ws(':', x.kind, x.start, x.stop)), ',')"
    base = [r.kind for r in DEFAULT_RULES if r.base]
    counts = ", ".join(f"len(list_filter(s, lambda x: x.kind = {_text(k)}))::BIGINT AS n_{k}" for k in base)
    own = f"list_filter(s, lambda x: x.kind IN ({', '.join(map(_text, base))}))"
    return f"""WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
f AS (SELECT doc_id, list_sort(flatten([{lists}])) AS s FROM d)
SELECT doc_id, {counts}, sha256({joined(own)}) AS base_sha256, {joined('s')} AS spans FROM f"""


_REACH = """reach AS (SELECT a, b FROM both_ UNION SELECT reach.a, both_.b FROM reach JOIN both_ ON reach.b = both_.a)"""

NEAR_DOCUMENTS = f"""WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{LOWER.upper()}', '{LOWER}'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' ')) END) AS s FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
c AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY 1, 2),
links AS (SELECT a, b FROM c JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100 * c >= 75 * (na.n + nb.n - c)),
both_ AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
{_REACH}
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(r.low, w.doc_id)) AS component_id, w.doc_id <= coalesce(r.low, w.doc_id) AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN (SELECT a, min(b) AS low FROM reach GROUP BY a) r ON r.a = w.doc_id"""

NEAR_VECTORS = f"""WITH RECURSIVE e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings),
links AS (SELECT x.vec_id AS a, y.vec_id AS b FROM e x JOIN e y ON x.vec_id < y.vec_id WHERE list_cosine_similarity(x.e, y.e) >= 0.95),
both_ AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
{_REACH}
SELECT e.vec_id, coalesce(k.n, 0)::BIGINT AS n_links, least(e.vec_id, coalesce(r.low, e.vec_id)) AS component_id, e.vec_id <= coalesce(r.low, e.vec_id) AS kept
FROM e LEFT JOIN (SELECT a, count(*) AS n FROM both_ GROUP BY a) k ON k.a = e.vec_id LEFT JOIN (SELECT a, min(b) AS low FROM reach GROUP BY a) r ON r.a = e.vec_id"""

TOP_K = """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS e FROM embeddings),
s AS (SELECT q.vec_id AS query_id, v.vec_id, list_dot_product(q.e, v.e)::BIGINT AS score FROM e q JOIN e v ON q.vec_id % 100 = 0 AND q.vec_id <> v.vec_id),
r AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 10"""


def urls(rules: tuple[tuple[str, str, str], ...], default: str = "allow") -> str:
    fits = lambda h, p: f"((host = {_text(h)} OR ends_with(host, {_text('.' + h)})) AND starts_with(path, {_text(p)}))"
    ordered = sorted(rules, key=lambda r: -len(r[1] + r[2]))
    rule = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN {_text(h + p)}" for _, h, p in ordered) + " END"
    verdict = "CASE " + " ".join(f"WHEN {fits(h, p)} THEN {_text(v)}" for v, h, p in ordered) + f" ELSE {_text(default)} END"
    return f"""WITH r AS (SELECT page_id, CASE WHEN instr(coalesce(url, ''), '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
p AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{LOWER.upper()}', '{LOWER}') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM r)
SELECT page_id, host, path, {rule} AS rule, {verdict} AS verdict FROM p"""
