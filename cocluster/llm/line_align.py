"""Line deduplication: documents that share rare lines are aligned, and the later one loses the aligned common blocks.

A line of prose may be a whole paragraph, and a passage may begin and end
inside one, so texts are wrapped anew: a line is the ``LINE`` words from a
place on that their content picks. Of any ``min_words`` words in a row the line
with the least hash is picked, so two texts that have these words in common
have a line in common, wherever their line breaks are. Notices and other common
lines of fewer words bring nobody together.

1. A rare line, which two documents hold, brings these two together. A line that
   more of them hold brings each holder to the earliest one, if the words around
   it are the same in all; where they differ, each holder meets the earliest
   holder of each window of ``min_words`` words around the line. So no line is
   too common to count, and no group is joined with itself.
2. The pairs are aligned by patience diff over their lines. Aligned lines are
   extended word by word, and blocks of ``min_words`` words or more are common.
   Alignment is repeated on the lines outside of blocks while that finds more
   (passages in another order); places that lines cannot tell apart because
   they repeat are aligned with the first place of the same ``min_words`` words.
3. The later document of each pair loses the words of the blocks.
"""

from __future__ import annotations

import uuid
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_batches, written
from .shingles import document_segments, document_words, placed_words, rolling, spans

MIN_WORDS = 50
LINE = 16


def _least_lines(tokens: np.ndarray, bounds: np.ndarray | None, min_words: int, line: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The hash of the line from each word on, the least of them in each window of ``min_words`` words, and the text that each window lies in (-1: in none wholly)."""
    line = min(line, min_words)
    least = hashes = rolling(tokens, line)
    window, width = min_words - line + 1, 1
    if len(least) < window:
        return hashes, least[:0], np.zeros(0, np.int64)
    while width < window:
        step = min(width, window - width)
        least = np.minimum(least[:-step], least[step:])
        width += step
    if bounds is None:
        return hashes, least, np.zeros(len(least), np.int64)
    text = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    return hashes, least, np.where(text[: len(least)] == text[min_words - 1 :], text[: len(least)], -1)


def wrapped(tokens: np.ndarray, min_words: int = MIN_WORDS, line: int = LINE, bounds: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """First word and hash of each line: the picked places of a text, in their order; with ``bounds``, of each of the texts that lie between them."""
    hashes, least, text = _least_lines(tokens, bounds, min_words, line)
    if not len(least):
        return np.zeros(0, np.int64), least
    window = len(hashes) - len(least) + 1
    # a place is picked if its hash is the least of some window that it lies in
    most = np.zeros(len(least) + 2 * (window - 1), np.uint64)
    most[window - 1 : window - 1 + len(least)] = np.where(text >= 0, least, np.uint64(0))
    width = 1
    while width < window:
        step = min(width, window - width)
        most = np.maximum(most[:-step], most[step:])
        width += step
    picked = most == hashes
    return np.flatnonzero(picked), hashes[picked]


def surroundings(tokens: np.ndarray, min_words: int = MIN_WORDS, line: int = LINE, bounds: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Stretches of windows in a row that pick the same line: the line, a hash of all words of the stretch, its first window and the one after its last.

    Every window is in one stretch; equal hashes mean equal windows. With
    ``bounds``, the words are those of many texts that lie between them, and no
    window reaches over a bound.
    """
    _, least, text = _least_lines(tokens, bounds, min_words, line)
    if not len(least):
        return least, least, np.zeros(0, np.int64), np.zeros(0, np.int64)
    turns = np.concatenate(([True], (least[1:] != least[:-1]) | (text[1:] != text[:-1]), [True]))
    edges = np.flatnonzero(turns)
    first, end = edges[:-1], edges[1:]
    inside = text[first] >= 0
    first, end = first[inside], end[inside]
    return least[first], spans(tokens, first, end - 1 + min_words), first, end


def distinct_surroundings(column: pa.Array, min_words: int = MIN_WORDS) -> tuple[pa.Array, pa.Array]:
    """For each text of a string column its distinct surroundings, ascending, and the line of each."""
    counts, runs, around = [np.zeros(1, np.int64)], [np.zeros(0, np.uint64)], [np.zeros(0, np.uint64)]
    for tokens, bounds in document_segments(column):
        run, hashes, first, _ = surroundings(tokens, min_words, bounds=bounds)
        text = np.searchsorted(bounds, first, side="right") - 1
        order = np.lexsort((hashes, text))
        run, hashes, text = run[order], hashes[order], text[order]
        new = np.ones(len(text), bool)
        new[1:] = (hashes[1:] != hashes[:-1]) | (text[1:] != text[:-1])
        runs.append(run[new])
        around.append(hashes[new])
        counts.append(np.bincount(text[new], minlength=len(bounds) - 1))
    offsets = pa.array(np.cumsum(np.concatenate(counts)).astype(np.int32))
    return tuple(pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(x).view(np.int64))) for x in (runs, around))


def patience(a: list[int], b: list[int]) -> list[tuple[int, int]]:
    """Aligned places of equal items, ascending in both: items unique on both sides first, then what lies between them."""
    found: list[tuple[int, int]] = []
    stack = [(0, len(a), 0, len(b))]
    while stack:
        a0, a1, b0, b1 = stack.pop()
        while a0 < a1 and b0 < b1 and a[a0] == b[b0]:
            found.append((a0, b0))
            a0, b0 = a0 + 1, b0 + 1
        while a0 < a1 and b0 < b1 and a[a1 - 1] == b[b1 - 1]:
            a1, b1 = a1 - 1, b1 - 1
            found.append((a1, b1))
        if a0 == a1 or b0 == b1:
            continue
        once_a = {x for x, n in Counter(a[a0:a1]).items() if n == 1}
        once_b = {x for x, n in Counter(b[b0:b1]).items() if n == 1}
        where_a = {a[i]: i for i in range(a0, a1) if a[i] in once_a}
        pairs = [(where_a[b[j]], j) for j in range(b0, b1) if b[j] in once_b and b[j] in where_a]
        anchors = _rising(pairs)
        if anchors:
            bounds = [(a0 - 1, b0 - 1), *anchors, (a1, b1)]
            found += anchors
            stack += [(x0 + 1, x1, y0 + 1, y1) for (x0, y0), (x1, y1) in zip(bounds, bounds[1:])]
    return sorted(found)


def _rising(pairs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The longest subsequence of pairs, given by rising second part, whose first part rises as well."""
    piles: list[int] = []
    tops: list[int] = []
    back: list[int] = []
    for n, (x, _) in enumerate(pairs):
        at = bisect_left(piles, x)
        back.append(tops[at - 1] if at else -1)
        if at == len(piles):
            piles.append(x)
            tops.append(n)
        else:
            piles[at], tops[at] = x, n
    out, n = [], tops[-1] if tops else -1
    while n >= 0:
        out.append(pairs[n])
        n = back[n]
    return out[::-1]


class Lines:
    """A text as wrapped lines: hashes of its words, first word and hash of each line, and hashes of its windows of ``min_words`` words."""

    def __init__(self, text: str | None, min_words: int = MIN_WORDS):
        if text is not None:
            tokens = placed_words(np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8))[0]
            self._set(tokens, *wrapped(tokens, min_words), min_words)

    def _set(self, tokens: np.ndarray, places: np.ndarray, hashes: np.ndarray, min_words: int) -> Lines:
        self.tokens, self.places, self.hashes, self.min_words = tokens, places.tolist(), hashes.tolist(), min_words
        return self

    @classmethod
    def of_column(cls, column: pa.Array, min_words: int = MIN_WORDS) -> Iterator[Lines]:
        """The lines of each text of a string column."""
        for tokens, bounds in document_segments(column):
            places, hashes = wrapped(tokens, min_words, bounds=bounds)
            cuts = np.searchsorted(places, bounds)
            for low, high, a, b in zip(bounds, bounds[1:], cuts, cuts[1:]):
                yield cls(None)._set(tokens[low:high], places[a:b] - low, hashes[a:b], min_words)

    @cached_property
    def windows(self) -> np.ndarray:
        return rolling(self.tokens, self.min_words)

    @cached_property
    def by_window(self) -> np.ndarray:
        return np.argsort(self.windows, kind="stable")


def _alike(a: np.ndarray, b: np.ndarray) -> int:
    """How many first items of two arrays are equal."""
    n, step, at = min(len(a), len(b)), 64, 0
    while at < n:
        off = np.flatnonzero(a[at : min(n, at + step)] != b[at : min(n, at + step)])
        if len(off):
            return at + int(off[0])
        at, step = at + step, 2 * step
    return n


def aligned_blocks(early: Lines, late: Lines, min_words: int = MIN_WORDS) -> list[tuple[int, int, int]]:
    """Common blocks (first word in the early text, in the late text, number of words), which cover all that the late text has in common with the early one in ``min_words`` words in a row or more."""
    blocks: list[tuple[int, int, int]] = []
    covered = np.zeros(len(late.tokens), bool)
    if early is late:
        return [(0, 0, len(covered))] if len(covered) >= min_words else []
    common = set(early.hashes) & set(late.hashes)
    of_early = [i for i, h in enumerate(early.hashes) if h in common]
    open_lines = [i for i, h in enumerate(late.hashes) if h in common]
    width = min(LINE, min_words)
    while open_lines:
        before = len(blocks)
        for x, y in patience([early.hashes[i] for i in of_early], [late.hashes[i] for i in open_lines]):
            e, n = early.places[of_early[x]], late.places[open_lines[y]]
            if covered[n : n + width].all():
                continue
            back = _alike(early.tokens[:e][::-1], late.tokens[:n][::-1])
            size = back + _alike(early.tokens[e:], late.tokens[n:])
            if size >= min_words:
                blocks.append((e - back, n - back, size))
                covered[n - back : n - back + size] = True
        if len(blocks) == before:
            break
        open_lines = [i for i in open_lines if not covered[late.places[i] : late.places[i] + width].all()]
    if not covered.all() and len(late.windows) and len(early.windows):
        inside = np.concatenate(([0], np.cumsum(covered)))
        rest = np.flatnonzero(inside[min_words:] - inside[:-min_words] < min_words)
        ordered = early.windows[early.by_window]
        first = np.minimum(np.searchsorted(ordered, late.windows[rest]), len(ordered) - 1)
        known = ordered[first] == late.windows[rest]
        rest, first = rest[known], early.by_window[first[known]]
        for part in np.split(np.arange(len(rest)), np.flatnonzero((np.diff(rest) != 1) | (np.diff(first) != 1)) + 1) if len(rest) else ():
            blocks.append((int(first[part[0]]), int(rest[part[0]]), len(part) - 1 + min_words))
    return blocks


def common_words(early: Lines, late: Lines, min_words: int = MIN_WORDS) -> list[tuple[int, int]]:
    """Runs (first, last + 1) of the late text's words that lie in aligned blocks."""
    edges = np.zeros(len(late.tokens) + 1, np.int64)
    for _, first, size in aligned_blocks(early, late, min_words):
        edges[first] += 1
        edges[first + size] -= 1
    inside = np.concatenate(([False], np.cumsum(edges[:-1]) > 0, [False]))
    turns = np.flatnonzero(inside[1:] != inside[:-1])
    return list(zip(turns[::2].tolist(), turns[1::2].tolist()))


def without(text: str, runs: list[tuple[int, int]]) -> tuple[str, list[int], int]:
    """The text without these runs of words, the numbers of the lines that are gone as a whole, and how many words went.

    A line that loses some of its words keeps the rest, with one blank where a
    run was. Blank lines go if the lines before and after them are gone.
    """
    raw = text.encode("utf-8", "surrogatepass")
    _, first, last = placed_words(np.frombuffer(raw, np.uint8))
    gone = np.zeros(len(first), bool)
    for a, b in runs:
        gone[a:b] = True
    lines = raw.split(b"\n")
    starts = np.cumsum([0, *(len(line) + 1 for line in lines)])
    bounds = np.searchsorted(first, starts)
    kept: list[bytes | None] = []
    for line, low, a, b in zip(lines, starts, bounds, bounds[1:]):
        own = gone[a:b]
        if not own.any():
            kept.append(line)
        elif own.all():
            kept.append(None)
        else:
            edges = np.flatnonzero(np.diff(np.concatenate(([True], own, [True])).astype(np.int8)))
            parts = [raw[first[a + x] : last[a + y - 1] + 1] for x, y in zip(edges[::2], edges[1::2])]
            kept.append(b" ".join(parts))
    solid = [i for i in range(len(lines)) if bounds[i] < bounds[i + 1]]
    removed = [i for i in solid if kept[i] is None]
    for i, j in zip(solid, solid[1:]):
        if kept[i] is None and kept[j] is None:
            removed += range(i + 1, j)
    out = set(removed)
    text = b"\n".join(line for i, line in enumerate(kept) if i not in out)
    return text.decode("utf-8", "surrogatepass"), sorted(out), int(gone.sum())


_TYPES = {"int": T.IntegerType(), "array<int>": T.ArrayType(T.IntegerType())}
ADDED = "n_lines int, n_removed int, n_words_removed int, removed_lines array<int>"


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS, doc_id: str = "doc_id", text: str = "text", prefix: str = "") -> DataFrame:
    """``docs`` with the text cut, and n_lines, n_removed, n_words_removed and removed_lines (numbers from 0) added, each with ``prefix`` before its name.

    The lines that are counted and numbered are what lies between ``\\n``; words
    are runs of other than ASCII white space, A-Z lower-cased. A document is
    later than another if its id is greater; a word goes if it is in
    ``min_words`` words in a row that any earlier document has. Null text stays
    null, null ids are neither compared nor changed, rows that repeat an id are
    not compared with each other. A copy of an earlier document of at least
    ``min_words`` words ends with an empty text. An empty table stays empty.
    Columns that have one of the added names are replaced; all others come back
    as they are, whatever their names. Texts may be of any length.
    """
    bounded_batches(docs.sparkSession)
    added = [prefix + c.split()[0] for c in ADDED.split(", ")]
    own = "_" + uuid.uuid4().hex[:12]  # names that no column of the table has
    rows = docs.drop(*added).withColumn(f"{own}_mark", F.xxhash64(text))
    known = rows.where(F.col(doc_id).isNotNull() & F.col(text).isNotNull()).select(F.col(doc_id).cast("long").alias("id"), F.col(f"{own}_mark").alias("mark"), F.col(text).alias("body")).where("id is not null")

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), *distinct_surroundings(batch.column(1), min_words)], ["id", "picked", "around"])

    listed = known.select("id", "body").mapInArrow(pick, "id long, picked array<long>, around array<long>")
    entries = written(listed.select("id", F.explode(F.arrays_zip("picked", "around")).alias("_e")).select("id", F.col("_e.picked").alias("run"), F.col("_e.around").alias("around")), "picked-lines")
    # A line that two rows hold is rare: they meet. Of a more common one the words around it count.
    common = (F.count(F.lit(1)) > 2) & (F.min("around") < F.max("around"))
    first = entries.groupBy("run").agg(F.min("id").alias("early"), F.max("id").alias("last"), common.alias("mixed")).where("early < last").select("run", "early", "mixed")
    shared = written(entries.join(first, "run").where("mixed or id > early").select("id", "run", "around", "early", "mixed"), "shared-lines")
    # Where surroundings differ, the earliest of each stands for its holders and its windows are compared one by one.
    mixed = shared.where("mixed")
    leads = mixed.groupBy("run", "around").agg(F.min("id").alias("lead"))
    mixed = written(mixed.select("id", "run", "around").join(leads, ["run", "around"]).select("id", "around", "lead"), "mixed-lines")
    wanted = mixed.where("id = lead").groupBy("id").agg(F.collect_list("around").alias("wanted"))

    def window(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for tokens, own in zip(document_words(batch.column(1)), batch.column(2)):
                _, hashes, start, end = surroundings(tokens, min_words)
                at = np.flatnonzero(np.isin(hashes, own.values.to_numpy().view(np.uint64)))
                windows = rolling(tokens, min_words)
                found.append(np.unique(np.concatenate([windows[:0], *(windows[start[i] : end[i]] for i in at)])).view(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, pa.list_(pa.int64()))], ["id", "windows"])

    bodies = known.select("id", "body").join(wanted.hint("merge"), "id").select("id", "body", "wanted")
    windows = written(bodies.mapInArrow(window, "id long, windows array<long>").select("id", F.explode("windows").alias("window")), "windows")
    holders = windows.groupBy("window").agg(F.min("id").alias("early"), F.max("id").alias("last")).where("early < last").select("window", "early")
    met = shared.where("not mixed").select("early", "id").union(mixed.where("id > lead").select(F.col("lead").alias("early"), "id"))
    met = met.union(windows.join(holders, "window").where("id > early").select("early", "id"))
    pairs = written(met.distinct(), "pairs")
    ids = pairs.select("id").union(pairs.select("early")).distinct()
    # Merge joins at every size: ids and cuts grow with the input.
    bodies = written(known.join(ids.hint("merge"), "id", "left_semi"), "bodies")
    both = pairs.join(bodies, "id").join(bodies.select(F.col("id").alias("early"), F.col("body").alias("e_body")), "early")

    def align(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            # Each text of the batch is taken apart once, in however many pairs it is.
            texts = pa.concat_arrays([batch.column(2), batch.column(3)]).dictionary_encode()
            lines = list(Lines.of_column(texts.dictionary, min_words))
            at = texts.indices.to_numpy()
            found = [[x for run in common_words(lines[early], lines[late], min_words) for x in run] for late, early in zip(at, at[batch.num_rows :])]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.list_(pa.int32()))], ["id", "mark", "runs"])

    cuts = both.select("id", "mark", "body", "e_body").mapInArrow(align, "id long, mark long, runs array<int>").where(F.size("runs") > 0)
    cuts = written(cuts.groupBy("id", "mark").agg(F.flatten(F.collect_list("runs")).alias("_runs")), "cuts")
    cuts = cuts.select(F.col("id").alias(f"{own}_id"), F.col("mark").alias(f"{own}_cut"), F.col("_runs").alias(f"{own}_runs"))
    same = (F.col(doc_id).cast("long") == F.col(f"{own}_id")) & (F.col(f"{own}_mark") == F.col(f"{own}_cut"))
    joined = rows.join(cuts.hint("merge"), same, "left").drop(f"{own}_id", f"{own}_cut", f"{own}_mark")
    schema = rows.drop(f"{own}_mark").schema
    for name, field in zip(added, ADDED.split(", ")):
        schema = schema.add(name, _TYPES[field.split()[1]])
    at = docs.drop(*added).columns.index(text)

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            runs = batch.column(batch.num_columns - 1)
            column = batch.column(at)
            n_lines = pc.fill_null(pc.add(pc.count_substring(column, "\n"), 1), 0).cast(pa.int32())
            n_removed, n_words, removed = [0] * batch.num_rows, [0] * batch.num_rows, [[] for _ in range(batch.num_rows)]
            if runs.null_count < batch.num_rows:
                texts = column.to_pylist()
                for i, own in enumerate(runs.to_pylist()):
                    if own is not None:
                        texts[i], removed[i], n_words[i] = without(texts[i], list(zip(own[::2], own[1::2])))
                        n_removed[i] = len(removed[i])
                column = pa.array(texts, column.type)
            columns = [*batch.columns[:at], column, *batch.columns[at + 1 : -1]]
            columns += [n_lines, pa.array(n_removed, pa.int32()), pa.array(n_words, pa.int32()), pa.array(removed, pa.list_(pa.int32()))]
            yield pa.RecordBatch.from_arrays(columns, [*batch.schema.names[:-1], *added])

    return joined.mapInArrow(apply, schema)
