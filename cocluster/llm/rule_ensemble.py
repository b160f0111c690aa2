"""Quality classifier: a sparse ensemble of rules.

Small boosted trees on document statistics give conjunctions of thresholds;
a lasso logistic regression keeps few of them, and what it keeps becomes one
Spark column expression. Trees and weights are fitted on a bounded sample of
labelled rows; statistics and scores cover every whole text.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches

SAMPLE_ROWS = 10_000

# The statistics, in the order in which ``statistics`` returns them.
STATISTICS = (
    "n_words", "chars_per_word", "upper_share", "digit_share", "punctuation_share", "symbol_share", "bar_share", "shout_share",
    "stop_share", "comma_share", "non_ascii_share", "space_share", "words_per_line", "lines", "distinct_share", "top_word_share",
    "repeated_line_share", "capital_word_share", "short_word_share", "long_word_share", "longest_word",
)

_ASCII = np.zeros((256, 10))
for _i, _chars in enumerate((b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~", b"#$%&*+<=>@^_~", b"|", b"!", b".", b",", bytes(range(128, 256)), b" \t\n\r\v\f")):
    _ASCII[list(_chars), _i] = 1


def statistics(text: str | None) -> list[float]:
    """The statistics of one text; of null or empty text they are all 0."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    if not words:
        return [0.0] * len(STATISTICS)
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256) @ _ASCII
    n, size = len(words), len(raw)
    upper, digit, punctuation, symbol, bar, shout, stop, comma, wide, space = counts / size
    lines = [line for line in raw.split(b"\n") if line.strip()]
    sizes = np.fromiter(map(len, words), np.int64, n)
    once: dict[bytes, int] = {}
    for w in words:
        once[w] = once.get(w, 0) + 1
    capitals = sum(map(bytes.isupper, words))
    return [
        float(n), float(sizes.mean()), upper, digit, punctuation, symbol, bar, shout, stop, comma, wide, space, n / len(lines), float(len(lines)), len(once) / n,
        max(once.values()) / n, 1 - len(set(lines)) / len(lines), capitals / n, float((sizes <= 2).mean()), float((sizes >= 15).mean()), float(sizes.max()),
    ]


def measured(text: str = "text") -> Column:
    """The statistics of a text column as one struct. Only the text goes through Arrow."""

    @F.pandas_udf(", ".join(f"{name} double" for name in STATISTICS))
    def measure(texts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for part in texts:
            yield pd.DataFrame([statistics(x) for x in part], columns=list(STATISTICS), dtype=np.float64)

    return measure(F.col(text))


def with_statistics(docs: DataFrame, text: str = "text", prefix: str = "_q_") -> DataFrame:
    """``docs`` with a column for each statistic added; columns of those names are replaced."""
    names = [prefix + s for s in STATISTICS]
    whole = "_" + uuid.uuid4().hex[:12]
    found = docs.drop(*names).withColumn(whole, measured(text))
    return found.select("*", *(F.col(f"{whole}.{s}").alias(prefix + s) for s in STATISTICS)).drop(whole)


@dataclass(frozen=True)
class Condition:
    feature: int
    above: bool
    threshold: float


Rule = tuple[Condition, ...]


def _cuts(x: np.ndarray, most: int) -> list[np.ndarray]:
    return [np.unique(np.quantile(column, np.linspace(0, 1, most + 2)[1:-1])) for column in x.T]


def grow_tree(x: np.ndarray, residual: np.ndarray, cuts: list[np.ndarray], depth: int, least: int, features: np.ndarray) -> tuple[list[Rule], np.ndarray]:
    """Paths of a regression tree to all of its nodes but the root, and its prediction."""
    rules: list[Rule] = []
    fit = np.full(len(x), residual.mean())
    stack: list[tuple[Rule, np.ndarray]] = [((), np.arange(len(x)))]
    while stack:
        path, rows = stack.pop()
        if path:
            rules.append(path)
            fit[rows] = residual[rows].mean()
        if len(path) == depth or len(rows) < 2 * least:
            continue
        y = residual[rows]
        best, chosen = 1e-9, None
        for f in features:
            if not len(cuts[f]):
                continue
            bins = np.searchsorted(cuts[f], x[rows, f], side="left")
            n = np.bincount(bins, minlength=len(cuts[f]) + 1)
            s = np.bincount(bins, y, minlength=len(cuts[f]) + 1)
            below, sums = np.cumsum(n)[:-1], np.cumsum(s)[:-1]
            fine = (below >= least) & (len(rows) - below >= least)
            gain = np.where(fine, sums**2 / np.maximum(below, 1) + (y.sum() - sums) ** 2 / np.maximum(len(rows) - below, 1) - y.sum() ** 2 / len(rows), 0.0)
            at = int(gain.argmax()) if len(gain) else 0
            if len(gain) and gain[at] > best:
                best, chosen = float(gain[at]), (int(f), float(cuts[f][at]))
        if chosen:
            f, t = chosen
            over = x[rows, f] > t
            stack += [((*path, Condition(f, False, t)), rows[~over]), ((*path, Condition(f, True, t)), rows[over])]
    return rules, fit


def boosted_rules(x: np.ndarray, y: np.ndarray, trees: int = 40, depth: int = 3, rate: float = 0.3, share: float = 0.6, seed: int = 7) -> list[Rule]:
    """Distinct rules of trees boosted on the logistic loss, each on a share of the rows and features."""
    random = np.random.default_rng(seed)
    cuts = _cuts(x, 32)
    margin = np.zeros(len(y))
    found: dict[Rule, None] = {}
    least = max(5, len(y) // 400)
    for _ in range(trees):
        rows = random.permutation(len(y))[: max(1, int(share * len(y)))]
        features = random.permutation(x.shape[1])[: max(1, int(share * x.shape[1]))]
        residual = y - 1 / (1 + np.exp(-margin))
        rules, _ = grow_tree(x[rows], residual[rows], cuts, depth, least, features)
        found.update(dict.fromkeys(tuple(sorted(r, key=lambda c: (c.feature, c.above, c.threshold))) for r in rules))
        # each leaf's mean residual on all rows moves the margin
        leaves = [r for r in rules if not any(len(o) == len(r) + 1 and o[: len(r)] == r for o in rules)]
        for leaf in leaves:
            at = applies(leaf, x)
            if at.any():
                p = 1 / (1 + np.exp(-margin[at]))
                margin[at] += rate * residual[at].sum() / max(1e-6, float((p * (1 - p)).sum()))
    return list(found)


def applies(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for c in rule:
        out &= (x[:, c.feature] > c.threshold) if c.above else (x[:, c.feature] <= c.threshold)
    return out


def lasso_logistic(full: np.ndarray, y: np.ndarray, penalty: float, steps: int = 600) -> np.ndarray:
    """Weights that minimise mean logistic loss + penalty * |weights|, by accelerated proximal gradient; the first column, the intercept's, is free."""
    n, k = full.shape
    prior = min(max(float(y.mean()), 1e-3), 1 - 1e-3)
    theta = np.zeros(k)
    theta[0] = np.log(prior / (1 - prior))
    # an upper bound of the curvature from a few power iterations, with room
    v = np.ones(k) / np.sqrt(k)
    for _ in range(20):
        u = full.T @ (full @ v.astype(full.dtype)) / n
        size = float(np.linalg.norm(u))
        v = u / max(size, 1e-12)
    step = 1 / max(0.25 * size * 1.1, 1e-6)
    ahead, t = theta.copy(), 1.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(full @ ahead.astype(full.dtype), -40, 40)))
        moved = ahead - step * (full.T @ (p - y).astype(full.dtype)) / n
        moved[1:] = np.sign(moved[1:]) * np.maximum(np.abs(moved[1:]) - step * penalty, 0)
        t_next = (1 + np.sqrt(1 + 4 * t * t)) / 2
        ahead = moved + (t - 1) / t_next * (moved - theta)
        if np.abs(moved - theta).max() < 1e-6:
            return moved
        theta, t = moved, t_next
    return theta


@dataclass(frozen=True)
class RuleModel:
    intercept: float
    rules: tuple[tuple[Rule, float], ...]

    def column(self, prefix: str = "_q_") -> Column:
        """The score as one column expression over the statistics."""
        margin = F.lit(self.intercept)
        for rule, weight in self.rules:
            holds = F.lit(True)
            for c in rule:
                value = F.col(prefix + STATISTICS[c.feature])
                holds = holds & (value > c.threshold if c.above else value <= c.threshold)
            margin = margin + F.when(holds, F.lit(weight)).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-margin))

    def score(self, x: np.ndarray) -> np.ndarray:
        margin = np.full(len(x), self.intercept)
        for rule, weight in self.rules:
            margin += weight * applies(rule, x)
        return 1 / (1 + np.exp(-margin))


def fit_rules(x: np.ndarray, y: np.ndarray, penalty: float = 0.001) -> RuleModel:
    """Rules and weights; without both classes the model is the smoothed share of label 1."""
    if not len(y) or y.min() == y.max():
        prior = (float(y.sum()) + 1) / (len(y) + 2)
        return RuleModel(float(np.log(prior / (1 - prior))), ())
    rules = boosted_rules(x, y)
    full = np.ones((len(y), 1 + len(rules)), np.float32)
    for k, rule in enumerate(rules, 1):
        full[:, k] = applies(rule, x)
    intercept, *weights = lasso_logistic(full, y, penalty)
    return RuleModel(float(intercept), tuple((r, float(w)) for r, w in zip(rules, weights) if w))


def fold(doc_id: Column) -> Column:
    """crc32 of the id as text, modulo 5."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(5))


def fit_quality(docs: DataFrame, labels: DataFrame, held_out: int = 0, sample_rows: int = SAMPLE_ROWS, label: str = "quality", doc_id: str = "doc_id", text: str = "text") -> RuleModel:
    """A model of ``label`` from at most ``sample_rows`` labelled documents of the other folds, drawn by a hash of the id.

    Null labels and ids are left out; an id with several labels is given their maximum.
    """
    usable = labels.where(F.col(doc_id).isNotNull() & F.col(label).isNotNull() & (fold(F.col(doc_id)) != held_out))
    drawn = usable.groupBy(F.col(doc_id).alias("_id")).agg(F.max(label).alias("_y")).orderBy(F.xxhash64("_id"), "_id").limit(sample_rows)
    chosen = docs.select(F.col(doc_id).alias("_id"), F.col(text).alias("text")).join(F.broadcast(drawn), "_id")  # at most sample_rows rows
    bounded_batches(docs.sparkSession)
    rows = with_statistics(chosen).drop("text").toArrow().sort_by("_id")
    x = np.column_stack([rows["_q_" + s].to_numpy() for s in STATISTICS]) if rows.num_rows else np.zeros((0, len(STATISTICS)))
    return fit_rules(x, np.asarray(rows["_y"].to_numpy(), np.float64))


def score_quality(docs: DataFrame, model: RuleModel, threshold: float = 0.3, text: str = "text", prefix: str = "") -> DataFrame:
    """``docs`` with ``score`` (0 to 1) and ``predicted`` (1 from the threshold on) added, each with ``prefix`` before its name.

    Null and empty texts have statistics of 0 and are scored like others; very
    long ones are measured whole. Rows are judged one by one, repeated or not,
    whatever their ids; an empty table stays empty. Columns that have one of the
    added names are replaced, all others come back as they are.
    """
    bounded_batches(docs.sparkSession)
    score, predicted, own = prefix + "score", prefix + "predicted", "_" + uuid.uuid4().hex[:12]
    scored = with_statistics(docs.drop(score, predicted), text, own).withColumn(score, model.column(own))
    return scored.withColumn(predicted, (F.col(score) >= threshold).cast("int")).drop(*(own + s for s in STATISTICS))
