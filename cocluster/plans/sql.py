"""Pieces of the DuckDB SQL that the registered queries are compared with."""

from __future__ import annotations

from ..functions.text import stopwords


def quoted(words: tuple[str, ...]) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


def counts(docs: str = "documents", with_stopwords: bool = False) -> str:
    """CTEs tok, tf (doc_id, word, tf), size (d) of the texts of a table or subquery with doc_id and text."""
    keep = "" if with_stopwords else f" AND word NOT IN ({quoted(stopwords())})"
    return f"""ids AS (SELECT doc_id, text FROM {docs}),
tok AS (SELECT doc_id, unnest(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{{L}}]+')) AS word FROM ids),
tf AS (SELECT doc_id, word, count(*) AS tf FROM tok WHERE word <> ''{keep} GROUP BY doc_id, word),
size AS (SELECT count(*) AS d FROM ids)"""


def features(low: float = 0.002, high: float = 0.2) -> str:
    """CTEs dict, feat (word, df, idf), width (n) on top of tf and size."""
    return f"""dict AS (SELECT word, count(*) AS df FROM tf GROUP BY word),
feat AS (SELECT word, df, ln(d::DOUBLE / df) AS idf FROM dict, size WHERE df >= {low}::DOUBLE * d AND df <= {high}::DOUBLE * d),
width AS (SELECT count(*) AS n FROM feat)"""


ENTRY = {
    "unit_tf_idf": "tf / sqrt(sum(tf::DOUBLE * tf) OVER (PARTITION BY doc_id)) * idf",
    "tfidf": "tf * idf",
    "unit_tfidf": "tf * idf / sqrt(sum(tf * idf * tf * idf) OVER (PARTITION BY doc_id))",
    "tf": "tf::DOUBLE",
    "binary": "1::DOUBLE",
}


def entries(weighting: str = "unit_tf_idf") -> str:
    """CTE ent (doc_id, word, v)."""
    return f"ent AS (SELECT doc_id, word, {ENTRY[weighting]} AS v FROM tf JOIN feat USING (word))"


def matrix(docs: str = "documents", weighting: str = "unit_tf_idf", low: float = 0.002, high: float = 0.2) -> str:
    return f"{counts(docs)},\n{features(low, high)},\n{entries(weighting)}"


#: A leaf for each language: its documents, and the words that reach 20 times the density of the matrix over them.
LANG_LEAVES = """dens AS (SELECT sum(v) / (max(d) * max(n)) AS dm FROM ent, size, width),
leafdoc AS (SELECT doc_id, lang, dense_rank() OVER (ORDER BY lang) - 1 AS leaf FROM documents),
leafsize AS (SELECT leaf, count(*) AS r FROM leafdoc GROUP BY leaf),
g AS (SELECT leaf, word, sum(v) AS s FROM ent JOIN leafdoc USING (doc_id) GROUP BY leaf, word),
leafword AS (SELECT leaf, word, s / r AS dens FROM g JOIN leafsize USING (leaf), dens WHERE s / r >= 20 * dm)"""
