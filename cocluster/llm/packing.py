"""Packing token pieces into sequences: dominance reduction on the histogram of lengths, then best fit.

Lengths lie in 1..capacity, so the whole packing problem is a histogram of at
most ``capacity`` counts, whatever the corpus holds. Martello and Toth's
reduction fixes, for each item from the longest down, a partner set that
dominates every other one, where there is one; the rest goes best-fit decreasing. Both work on counts and give
patterns with a multiplicity. Pieces of one length are interchangeable: each
gets a rank among its equals (by salted buckets, so that a hot length is no
single task) and the rank names its place.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, bisect_right, insort
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, written

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def encoder(tokenizer_file: str, rank_file: str | None = None, pattern: str | None = None):
    """A function from texts to arrays of ids.

    The vocabulary file of ``tokenizers`` says which ids are right. Where the
    same vocabulary lies beside it as ranks, ordinary texts go through the
    faster library; a text that names a special token, or that the other
    library refuses, goes through ``tokenizers``.
    """
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    exact = Tokenizer.from_file(tokenizer_file)
    special = [t.content for t in exact.get_added_tokens_decoder().values()]

    def slow(text: str) -> np.ndarray:
        return np.array(exact.encode(text, add_special_tokens=False).ids, "<u4")

    if not rank_file:
        return slow
    import base64

    import tiktoken

    with open(rank_file, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in lines)}
    quick = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def encode(text: str) -> np.ndarray:
        if any(s in text for s in special):
            return slow(text)
        try:
            return np.array(quick.encode_ordinary(text), "<u4")
        except Exception:  # its regex engine gives up on very long runs of white space
            return slow(text)

    return encode


def cut(ids: np.ndarray, capacity: int) -> Iterator[tuple[int, int, int, int]]:
    """Pieces (number, start, length, crc32); of a document over the capacity only the first is shorter."""
    n = len(ids)
    first = n if n <= capacity else n % capacity or capacity
    bounds = [0, *range(first, n, capacity), n]
    for i, (a, b) in enumerate(zip(bounds, bounds[1:])):
        yield i, a, b - a, zlib.crc32(ids[a:b].tobytes())


def tokenized_pieces(docs: DataFrame, tokenizer_file: str, rank_file: str | None = None, pattern: str | None = None, capacity: int = 2048, end_id: int = 0, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per piece of each document: its ids, then ``end_id``, cut if over the capacity.

    Null text is empty: one piece of the end id alone. Repeated rows are
    packed as often as they come; a null id stays null. Very long texts are
    tokenized whole; an empty table gives no pieces.
    """

    bounded_batches(docs.sparkSession)

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer_file, rank_file, pattern)
        end = np.array([end_id], "<u4")
        for batch in batches:
            out: list[tuple] = []
            for key, body in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = np.concatenate((encode(body.as_py() or ""), end))
                out += [(key, *x) for x in cut(ids, capacity)]
            columns = list(zip(*out)) or [()] * 5
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(doc_id).cast("long"), F.col(text)).mapInArrow(pieces, PIECES)


@dataclass(frozen=True)
class Pattern:
    """``times`` sequences that each hold these lengths in this order."""

    lengths: tuple[int, ...]
    times: int


def dominance_reduction(counts: dict[int, int], capacity: int) -> tuple[list[Pattern], dict[int, int]]:
    """Patterns that some optimal packing has, and what is left of the histogram.

    For each item: alone if nothing fits beside it; with the largest single
    partner if that fills the sequence, or if no three others fit together and
    no two that fit weigh more than it. An item for which none of these holds is
    left, and the next shorter one is looked at; this is repeated as long as an
    item is fixed, since what is left may then be decided.
    """
    left = {n: c for n, c in counts.items() if c > 0}
    sizes = sorted(left)
    fixed: list[Pattern] = []

    def take(lengths: tuple[int, ...], times: int) -> None:
        fixed.append(Pattern(lengths, times))
        for n in lengths:
            left[n] -= times
        for n in set(lengths):
            if not left[n]:
                del left[n]
                sizes.remove(n)

    def pair_within(room: int, item: int) -> int:
        """Greatest sum of two further items that fits, 0 if none; one item of this length is spoken for."""
        there = [n for n in sizes[: bisect_right(sizes, room)] if left[n] > (n == item)]
        best, i, j = 0, 0, len(there) - 1
        while i <= j:
            total = there[i] + there[j]
            if total > room:
                j -= 1
            else:
                if i != j or left[there[i]] - (there[i] == item) >= 2:
                    best = max(best, total)
                i += 1
        return best

    def three_fit(room: int, item: int) -> bool:
        """Whether the three smallest further items fit together."""
        small: list[int] = []
        for n in sizes:
            small += [n] * min(3 - len(small), left[n] - (n == item))
            if len(small) == 3:
                return sum(small) <= room
        return False

    def decided(item: int) -> bool:
        """Fixes what can be fixed for items of one length."""
        any_ = False
        while left.get(item):
            room = capacity - item
            at = bisect_right(sizes, room) - 1
            if at >= 0 and sizes[at] == item and left[item] == 1:
                at -= 1
            if at < 0:
                take((item,), left[item])
                return True
            partner = sizes[at]
            if partner != room and (three_fit(room, item) or pair_within(room, item) > partner):
                return any_
            take((item, partner), left[item] // 2 if partner == item else min(left[item], left[partner]))
            any_ = True
        return any_

    again = True
    while again:
        again = False
        for item in sorted(sizes, reverse=True):
            again = decided(item) or again
    return fixed, left


def best_fit(counts: dict[int, int], capacity: int) -> list[Pattern]:
    """Best fit decreasing on a histogram: sequences that look alike are kept as one entry with a multiplicity."""
    rooms: list[int] = []  # rooms that occur, ascending
    bins: dict[int, list[tuple[tuple[int, ...], int]]] = {}

    def put(room: int, lengths: tuple[int, ...], times: int) -> None:
        if times:
            if room not in bins:
                insort(rooms, room)
                bins[room] = []
            bins[room].append((lengths, times))

    for size in sorted(counts, reverse=True):
        todo = counts[size]
        while todo:
            at = bisect_left(rooms, size)
            if at == len(rooms):
                each = capacity // size
                full, rest = divmod(todo, each)
                put(capacity - each * size, (size,) * each, full)
                if rest:
                    put(capacity - rest * size, (size,) * rest, 1)
                break
            room = rooms[at]
            lengths, times = bins[room].pop()
            if not bins[room]:
                del bins[room]
                rooms.pop(at)
            each = room // size
            full = min(times, todo // each)
            put(room - each * size, lengths + (size,) * each, full)
            todo -= full * each
            times -= full
            if times and todo:
                put(room - todo * size, lengths + (size,) * todo, 1)
                times, todo = times - 1, 0
            put(room, lengths, times)
    return [Pattern(p, n) for same in bins.values() for p, n in same]


def plan(counts: dict[int, int], capacity: int) -> list[Pattern]:
    fixed, left = dominance_reduction(counts, capacity)
    return fixed + best_fit(left, capacity)


def _slots(patterns: list[Pattern]) -> dict[str, np.ndarray]:
    """Runs of places: the ranks from ``low`` on of a length go to sequences ``first``, ``first`` + 1, ... at ``offset``."""
    rows: list[tuple[int, int, int, int]] = []
    used: dict[int, int] = {}
    first = 0
    for p in patterns:
        offset = 0
        for n in p.lengths:
            rows.append((n, used.get(n, 0), first, offset))
            used[n] = used.get(n, 0) + p.times
            offset += n
        first += p.times
    rows.sort()
    table = np.array(rows, np.int64).reshape(-1, 4)
    return {"length": table[:, 0], "low": table[:, 1], "first": table[:, 2], "offset": table[:, 3]}


def ranked(pieces: DataFrame, rows_per_bucket: int = 20_000, least_buckets: int = 256) -> tuple[DataFrame, dict[int, int]]:
    """``pieces`` with ``rank``, 0.. within each length, and the histogram.

    A length is dealt over as many buckets as its rows ask for; buckets are
    counted, the counts added up, and rows numbered within their bucket. Rows
    bring a ``deal``, a number that differs between equal rows, so that copies
    are dealt as well.
    """
    n = pieces.count()
    buckets = max(least_buckets, -(-n // rows_per_bucket))
    salted = pieces.withColumn("_salt", F.pmod(F.xxhash64("deal"), F.lit(buckets)).cast("int"))
    sizes = salted.groupBy("length", "_salt").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy("length").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    starts = sizes.withColumn("_low", F.coalesce(F.sum("_n").over(before), F.lit(0))).drop("_n")
    within = Window.partitionBy("length", "_salt").orderBy("doc_id", "piece", "ids_crc32", "deal")
    numbered = salted.withColumn("_in", F.row_number().over(within) - 1).join(starts, ["length", "_salt"])
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `capacity` rows
    return numbered.withColumn("rank", F.col("_low") + F.col("_in")).drop("_salt", "_low", "_in"), histogram


def pack(pieces: DataFrame, capacity: int = 2048) -> DataFrame:
    """``pieces`` (with ``length`` in 1..capacity) with sequence_id and offset added.

    An empty table gives an empty result. Offsets in a sequence have no gaps.
    Rows that are equal, null ids included, are packed as often as they come.
    """
    # The numbers are written with the rows, so that every later pass deals alike.
    kept = written(pieces.withColumn("deal", F.monotonically_increasing_id()), "pieces")
    placed, histogram = ranked(kept)
    slots = _slots(plan(histogram, capacity))  # lengths and patterns only: bounded by the capacity, not by the rows
    names = pieces.columns
    schema = f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in pieces.schema)}, sequence_id long, offset long"

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        span = int(slots["low"].max(initial=0)) + 1
        keys = slots["length"] * span + slots["low"]
        for rows in batches:
            rank = rows["rank"].to_numpy()
            at = np.searchsorted(keys, rows["length"].to_numpy() * span + np.minimum(rank, span - 1), side="right") - 1
            yield rows[names].assign(sequence_id=slots["first"][at] + rank - slots["low"][at], offset=slots["offset"][at])

    return placed.mapInPandas(place, schema)
