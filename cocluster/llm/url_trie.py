"""URL filter: a trie over reversed host labels, each node with a trie over path segments.

The longest rule that fits decides between allow and block. The trie is
broadcast: its rules come from a parameter, and a list beyond ``MOST_RULES`` is
refused, not treated in another way.
"""

from __future__ import annotations

import uuid
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower

Rule = tuple[str, str, str]  # verdict, host, path

MOST_RULES = 1_000_000  # some 300 bytes of trie each


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty if the url is null or has no ``://``."""
    at = F.instr(url, "://")
    rest = F.coalesce(F.when(at > 0, F.substring(url, at + 3, F.length(url))), F.lit(""))
    return ascii_lower(F.regexp_extract(rest, r"^([^/?#]*)", 1)), F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def build_trie(rules: Sequence[Rule]) -> dict:
    """Nested dicts: host labels from the last one on, then ``None`` leads to the path segments.

    A path node keeps under ``""`` the rules that end in the segment begun
    there: pairs of the segment's required beginning and the rule. Of two
    verdicts on one host and path, block holds.
    """
    blocked = {(host, path) for verdict, host, path in rules if verdict == "block"}
    root: dict = {}
    for host, path, verdict in sorted({(h, p, "block" if (h, p) in blocked else v) for v, h, p in rules}):
        node = root
        for label in reversed(host.split(".")) if host else ():
            node = node.setdefault(label, {})
        node = node.setdefault(None, {})
        *whole, rest = path.split("/")
        for segment in whole:
            node = node.setdefault(("seg", segment), {})
        node.setdefault("", []).append((rest, len(host) + len(path), host + path, verdict))
    return root


def longest(trie: dict, host: str, path: str) -> tuple[str | None, str | None]:
    """Rule and verdict of the longest rule that fits; of equally long ones, the more specific host."""
    best, found = -1, (None, None)
    segments = path.split("/")
    labels = host.split(".") if host else []
    node: dict | None = trie
    for i in range(len(labels) + 1):
        if i:
            node = node.get(labels[-i])
            if node is None:
                break
        at = node.get(None)
        for segment in segments:
            if at is None:
                break
            for rest, size, rule, verdict in at.get("", ()):
                if size >= best and segment.startswith(rest):
                    best, found = size, (rule, verdict)
            at = at.get(("seg", segment))
    return found


def filter_urls(pages: DataFrame, rules: Sequence[Rule], url: str = "url", default: str = "allow", most_rules: int = MOST_RULES) -> DataFrame:
    """``pages`` with host, path, rule and verdict added.

    A rule (verdict, host, path) fits a url whose host is the rule's or a
    subdomain of it and whose path starts with the rule's; the longest one
    decides, of equally long ones the one with the longer host, and of two
    verdicts on one host and path block. Null urls and urls without ``://`` have
    an empty host and path; only a rule with both empty fits them. Without a
    rule that fits, ``rule`` is null and the verdict is ``default``. Urls may be
    of any length, repeated rows stay, an empty table stays empty; columns of
    the added names are replaced, all others come back as they are. More than
    ``most_rules`` rules raise ValueError.
    """
    if len(rules) > most_rules:
        raise ValueError(f"{len(rules)} rules: the trie is broadcast and takes {most_rules} at most")
    host, path = url_parts(F.col(url))
    own = "_" + uuid.uuid4().hex[:12]
    parts = pages.withColumns({f"{own}_host": host, f"{own}_path": path}).drop("host", "path", "rule", "verdict")
    trie = pages.sparkSession.sparkContext.broadcast(build_trie(rules))

    @F.pandas_udf("rule string, verdict string")
    def judge(hosts: pd.Series, paths: pd.Series) -> pd.DataFrame:
        found = [longest(trie.value, h, p) for h, p in zip(hosts, paths)]
        return pd.DataFrame(found, columns=["rule", "verdict"], dtype=object)

    judged = parts.withColumn(own, judge(f"{own}_host", f"{own}_path"))
    names = {"host": F.col(f"{own}_host"), "path": F.col(f"{own}_path"), "rule": F.col(f"{own}.rule"), "verdict": F.coalesce(f"{own}.verdict", F.lit(default))}
    return judged.withColumns(names).drop(own, f"{own}_host", f"{own}_path")
