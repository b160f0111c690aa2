"""Secret scan: a trigram inverted index picks the documents that each rule's regex has to look at.

Everything that touches rows is DataFrame functions. From each regex a Boolean
query over trigrams is derived on the driver (an OR of ANDs); postings of just
those trigrams are gathered, intersected per clause, and only candidates meet
the regex. Rules whose regex forces no trigram scan every text.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_MAX_EXACT = 64


@dataclass(frozen=True)
class SecretRule:
    kind: str
    pattern: str  # read alike by java.util.regex and Python's re
    group: int = 0  # the part whose length counts
    least: int = 1  # its least length; shorter matches are consumed and dropped
    base: bool = False


# The base rules, in the order that breaks ties of equal starts.
BASE_RULES = (
    SecretRule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6, True),
    SecretRule("access", r"AKIA[A-Z0-9]+", 0, 20, True),
    SecretRule("hex", r"[0-9a-f]+", 0, 24, True),
)

# Public token formats that the base rules miss.
MORE_RULES = (
    SecretRule("private_key", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
    SecretRule("jwt", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+"),
    SecretRule("forge_token", r"(?:ghp|gho|ghs|ghr)_[A-Za-z0-9]+", 0, 40),
    SecretRule("chat_token", r"xox[abprs]-[A-Za-z0-9-]+", 0, 20),
    SecretRule("url_login", r"://[A-Za-z0-9._-]+:[^\s:@/]+@"),
)

DEFAULT_RULES = BASE_RULES + MORE_RULES

Query = frozenset  # of clauses, each a frozenset of trigrams; an empty clause means: no restriction


def _and(a: Query, b: Query) -> Query:
    return _absorb(x | y for x, y in product(a, b))


def _absorb(clauses) -> Query:
    kept: list[frozenset] = []
    for c in sorted(set(clauses), key=lambda c: (len(c), sorted(c))):
        if not any(k <= c for k in kept):
            kept.append(c)
    return frozenset(kept)


ALL: Query = frozenset([frozenset()])


def _of_strings(strings: set[str]) -> Query:
    """What a text holds if it holds one of the strings."""
    return _absorb(frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings)


def trigram_query(pattern: str) -> Query:
    """Clauses of lower-case trigrams; any text with a match holds all trigrams of some clause.

    ``frozenset([frozenset()])`` says that the regex forces no trigram.
    """
    parser = re._parser

    def walk(items) -> tuple[set[str] | None, Query]:
        """The finite set of lower-cased strings that the part matches, if there is one, and its query."""
        exact: set[str] | None = {""}  # of the run of items that ends here
        whole, query = True, ALL
        for op, arg in items:
            strings, q = one(str(op), arg)
            if strings is not None and exact is not None and len(exact) * len(strings) <= _MAX_EXACT:
                exact = {a + b for a in exact for b in strings}
                continue
            query, whole = _and(query, _of_strings(exact or {""})), False
            exact = strings if strings is not None and len(strings) <= _MAX_EXACT else {""}
            query = _and(query, q)
        query = _and(query, _of_strings(exact))
        return (exact if whole else None), query

    def one(op: str, arg) -> tuple[set[str] | None, Query]:
        if op == "LITERAL":
            return {chr(arg).lower()}, ALL
        if op == "IN":
            chars: set[str] = set()
            for kind, x in arg:
                if str(kind) == "LITERAL":
                    chars.add(chr(x).lower())
                elif str(kind) == "RANGE" and x[1] - x[0] < 8:
                    chars |= {chr(c).lower() for c in range(x[0], x[1] + 1)}
                else:
                    return None, ALL
            return (chars, ALL) if len(chars) <= 8 else (None, ALL)
        if op == "SUBPATTERN":
            return walk(arg[3])
        if op == "BRANCH":
            parts = [walk(x) for x in arg[1]]
            strings = None if any(s is None for s, _ in parts) else set().union(*(s for s, _ in parts))
            return strings, _absorb(c for _, q in parts for c in q)
        if op in ("MAX_REPEAT", "MIN_REPEAT", "POSSESSIVE_REPEAT"):
            low, high, inner = arg
            strings, q = walk(inner)
            if (low, int(high)) == (0, 1) and strings is not None:
                return strings | {""}, ALL
            if low == int(high) and strings is not None and len(strings) ** low <= _MAX_EXACT:
                return {"".join(x) for x in product(strings, repeat=low)}, ALL
            return None, q if low else ALL
        return None, ALL

    return walk(parser.parse(pattern))[1]


def postings(docs: DataFrame, trigrams: list[str], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The inverted index, for the trigrams asked for: (trigram, doc_id, mark), ``mark`` being a hash of the text. Letters are folded to lower case."""
    folded = F.lower(F.coalesce(F.col(text), F.lit("")))
    found = F.array_compact(F.array(*(F.when(F.contains("_folded", F.lit(t)), F.lit(t)) for t in trigrams))) if trigrams else F.array().cast("array<string>")
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("mark"), folded.alias("_folded"))
    return rows.select("doc_id", "mark", F.explode(found).alias("trigram"))


def candidates(index: DataFrame, queries: dict[str, Query]) -> DataFrame:
    """Documents whose postings satisfy a clause: (doc_id, mark, kinds)."""
    clauses = [(kind, n, len(c), t) for kind, q in queries.items() for n, c in enumerate(sorted(q, key=sorted)) for t in sorted(c)]
    wanted = index.sparkSession.createDataFrame(clauses, "kind string, clause int, size int, trigram string")
    # The clauses come from the rules alone: a few hundred rows.
    hits = index.distinct().join(F.broadcast(wanted), "trigram").groupBy("doc_id", "mark", "kind", "clause", "size").count().where("count = size")
    return hits.groupBy("doc_id", "mark").agg(F.collect_set("kind").alias("_kinds"))


def _spans(text: Column, rule: SecretRule, rank: int) -> Column:
    """Spans of one rule: lengths of the matches and of what lies between them, added up.

    Places are added up in stretches of the square root of the number of
    matches, since an array that grows is copied at each step.
    """
    pattern = F.lit(rule.pattern)
    matches = F.regexp_extract_all(text, pattern, F.lit(0))
    between = F.split(text, rule.pattern, -1)
    kind = "array<struct<start:int,rank:int,stop:int,kind:string>>"
    size = (lambda m: F.length(F.regexp_extract(m, rule.pattern, rule.group))) if rule.group else F.length

    def sizes(b: Column, m: Column) -> Column:
        return F.struct(F.length(b).alias("gap"), F.length(m).alias("size"), (size(m) >= rule.least).alias("fine"))

    def step(acc: Column, x: Column) -> Column:
        at = acc["at"] + x["gap"]
        span = F.array(F.struct(at.alias("start"), F.lit(rank).alias("rank"), (at + x["size"]).alias("stop"), F.lit(rule.kind).alias("kind")))
        return F.struct((at + x["size"]).alias("at"), F.when(x["fine"], F.concat(acc["out"], span)).otherwise(acc["out"]).alias("out"))

    def places(part: Column, first: Column) -> Column:
        return F.aggregate(part, F.struct(first.alias("at"), F.array().cast(kind).alias("out")), step, lambda acc: acc["out"])

    def with_total(acc: Column, part: Column) -> Column:
        total = F.aggregate(part, F.lit(0), lambda n, x: n + x["gap"] + x["size"])
        return F.struct((acc["at"] + total).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out"))

    def stretches(found: Column) -> Column:
        width = F.ceil(F.sqrt(F.size(found))).cast("int")
        return F.transform(F.sequence(F.lit(1), F.size(found), width), lambda at: F.slice(found, at, width))

    def added(parts: Column) -> Column:
        firsts = F.aggregate(parts, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out")), with_total, lambda acc: acc["out"])
        return F.flatten(F.zip_with(parts, firsts, places))

    def once(value: Column, use) -> Column:
        """``use`` of a value that is worked out once: inside a lambda function a name is, an expression is not."""
        return F.transform(F.array(value), use)[0]

    def of_matches(m: Column) -> Column:
        found = F.zip_with(F.slice(between, 1, F.size(m)), m, sizes)
        return F.when(F.size(m) > 0, once(found, lambda z: once(stretches(z), added))).otherwise(F.array().cast(kind))

    return once(matches, of_matches)


def _least_run(rule: SecretRule) -> SecretRule:
    """``[class]+`` with a least length, as one pattern: the matches of full length are the same, the rest are never built."""
    if rule.group == 0 and rule.least > 1 and re.fullmatch(r"\[[^\]]+\]\+", rule.pattern):
        return SecretRule(rule.kind, rule.pattern[:-1] + "{%d,}" % rule.least, 0, 1, rule.base)
    return rule


def scan_secrets(docs: DataFrame, rules: tuple[SecretRule, ...] = DEFAULT_RULES, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, text and ``spans`` array<struct<start,rank,stop,kind>>.

    Per rule the leftmost non-overlapping matches count; those whose part is
    too short are dropped. Positions are code points, the end exclusive,
    sorted by start and then by the order of the rules. Null text is empty and
    has no spans; texts may be of any length and hold any number of matches.
    Rows that repeat an id are looked up by id and a hash of the text, so those
    without an id are dealt by their texts. An empty table gives no rows; other
    columns are not read.
    """
    queries = {r.kind: trigram_query(r.pattern) for r in rules}
    indexed = {k: q for k, q in queries.items() if frozenset() not in q}
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    index = postings(rows, sorted({t for q in indexed.values() for c in q for t in c}))
    chosen = candidates(index, indexed).withColumnsRenamed({"doc_id": "_id", "mark": "_mark"})
    rows = rows.join(chosen, F.col("doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("text") == F.col("_mark")), "left").drop("_id", "_mark")
    kind = "array<struct<start:int,rank:int,stop:int,kind:string>>"
    found = []
    for rank, rule in enumerate(rules):
        spans = _spans(F.col("text"), _least_run(rule), rank)
        found.append(F.when(F.array_contains("_kinds", rule.kind), spans).otherwise(F.array().cast(kind)) if rule.kind in indexed else spans)
    return rows.select("doc_id", "text", F.array_sort(F.concat(*found)).alias("spans"))


def joined(spans: Column) -> Column:
    """``kind:start:end``, comma-joined."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")


def _is_kind(kind: str):
    return lambda s: s["kind"] == kind


def secret_report(scanned: DataFrame, rules: tuple[SecretRule, ...] = DEFAULT_RULES) -> DataFrame:
    """Counts and digests of ``scan_secrets``: doc_id, n_<base kind>, base_sha256, spans."""
    base = [r.kind for r in rules if r.base]
    own = F.filter("spans", lambda s: s["kind"].isin(base))
    counts = [F.size(F.filter("spans", _is_kind(k))).cast("long").alias(f"n_{k}") for k in base]
    return scanned.select("doc_id", *counts, F.sha2(joined(own), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
