"""Language-model scores by prediction by partial matching over bytes.

The model is a trie of byte contexts up to an order, as counts of byte runs.
A symbol is coded in the longest context that knows it; each longer context
that was met before pays an escape, whose count is that context's number of
distinct symbols (method C), and symbols of the longer context are excluded
from the shorter one's counts. The code of a symbol depends on the run of
``order`` + 1 bytes that ends in it alone, so runs, not positions, are scored.

Texts are dealt into blocks by a hash of id and text, so neither copies nor
rows without an id gather in one. A block's distinct runs go
out to be counted over all training texts and scored, and come back to the
block with their log-probabilities; the trie as a whole is never in one place.
Byte 255, which UTF-8 has nowhere, is the start and the end of a text.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.ipc  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, text_bytes, written
from .shingles import document_words

ORDER = 5
BLOCK_BYTES = 32_000_000
LEAST_BLOCKS = 6
MOST_PARTITIONS = 20_000  # a partition takes several blocks one after the other
EDGE = 255
_SLICE = 1_000_000


def runs(texts: list[bytes], order: int) -> tuple[np.ndarray, np.ndarray]:
    """The run that ends in each coded symbol, as an integer, and where each text's symbols begin."""
    edge = bytes([EDGE])
    raw = np.frombuffer(b"".join(edge * order + t + edge for t in texts), np.uint8)
    sizes = np.array([len(t) + 1 for t in texts], np.int64)
    coded = np.cumsum(sizes) - sizes
    key = raw[order:].astype(np.uint64)
    for back in range(1, order + 1):
        key |= raw[order - back : len(raw) - back].astype(np.uint64) << np.uint64(8 * back)
    # the first `order` bytes of each text after the first are its edge, not coded
    keep = np.ones(len(key), bool)
    for i in range(order):
        keep[(coded + order * np.arange(len(texts)))[1:] - order + i] = False
    return key[keep], coded


def _sliced(texts: list[bytes]) -> Iterator[tuple[int, int]]:
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) <= _SLICE):
            size += len(texts[end])
            end += 1
        yield at, end
        at = end


def _summed(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys and the sums of n."""
    if not len(keys):
        return keys, n
    order = np.argsort(keys, kind="stable")
    keys, n = keys[order], n[order]
    first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return keys[first], np.add.reduceat(n, first)


def _find(sorted_keys: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Places of the wanted keys, -1 where there is none."""
    if not len(sorted_keys):
        return np.full(len(wanted), -1)
    at = np.minimum(np.searchsorted(sorted_keys, wanted), len(sorted_keys) - 1)
    return np.where(sorted_keys[at] == wanted, at, -1)


def _at(values: np.ndarray, places: np.ndarray) -> np.ndarray:
    return np.where(places >= 0, values[places] if len(values) else 0, 0)


def score_runs(keys: np.ndarray, n: np.ndarray, order: int, below: dict[int, tuple[np.ndarray, np.ndarray]] | None = None) -> np.ndarray:
    """log10 probability of the last symbol of each distinct run after the rest of it.

    ``n`` is how often training has the run, 0 included. ``below`` gives, for
    low orders, (sorted runs, counts) over the whole corpus; for the orders it
    lacks, ``keys`` must hold every trained run with the same context.
    """
    below = below or {}
    levels: list[tuple[np.ndarray, np.ndarray]] = []
    for k in range(order + 1):
        mask = np.uint64((1 << (8 * (k + 1))) - 1)
        levels.append(below[k] if k in below else _summed(keys[n > 0] & mask, n[n > 0]))
    contexts = []
    for g, c in levels:
        first = np.flatnonzero(np.r_[True, g[1:] >> np.uint64(8) != g[:-1] >> np.uint64(8)]) if len(g) else np.zeros(0, np.int64)
        contexts.append((g[first] >> np.uint64(8) if len(g) else g, np.add.reduceat(c, first) if len(g) else c, np.diff(np.r_[first, len(g)])))
    out = np.zeros(len(keys))
    todo = np.ones(len(keys), bool)
    longer = np.full(len(keys), -1)  # place of the context one longer, where there is one
    excluded_n = np.zeros(len(keys), np.int64)
    excluded_q = np.zeros(len(keys), np.int64)
    for k in range(order, -1, -1):
        g, c = levels[k]
        names, total, distinct = contexts[k]
        mask = np.uint64((1 << (8 * (k + 1))) - 1)
        here = _find(names, (keys & mask) >> np.uint64(8))
        excluded_n[:], excluded_q[:] = 0, 0
        if k < order:
            up_g, _ = levels[k + 1]
            up_names, _, up_distinct = contexts[k + 1]
            if len(up_names):
                mass = _at(c, _find(g, up_g & mask))
                starts = np.cumsum(up_distinct) - up_distinct
                lost = np.add.reduceat(mass, starts)
                excluded_n, excluded_q = _at(lost, longer), _at(up_distinct, longer)
        t, q = _at(total, here) - excluded_n, _at(distinct, here) - excluded_q
        own = _at(c, _find(g, keys & mask))
        active = todo & (here >= 0) & (q > 0)
        hit = active & (own > 0)
        with np.errstate(divide="ignore", invalid="ignore"):
            out[hit] += np.log10(own[hit] / (t + q)[hit])
            miss = active & ~hit
            out[miss] += np.log10(q[miss] / (t + q)[miss])
        todo &= ~hit
        longer = here
    seen = int(contexts[0][2].sum())
    out[todo] -= math.log10(256 - seen) if seen < 256 else 0.0
    return out


def train_mark(doc_id: Column, held_out: int = 1) -> Column:
    """Whether crc32 of the id as text leaves another remainder modulo 5 than ``held_out``."""
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(5)) != held_out


def score_documents(docs: DataFrame, train: Column, order: int = ORDER, block_bytes: int = BLOCK_BYTES, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, code_bits.

    ``train`` marks the rows to learn from; all rows are scored. ``score`` is
    the log10 probability of the text and its end under the byte model,
    ``code_bits`` the same as a code length; ``base_score`` is that of a
    smoothed word model on the same training rows. Null text is empty: its
    score is that of an end right after the start. Without training rows each
    symbol costs a byte. Null and repeated ids are rows like any other, texts may
    be of any length, an empty table gives no rows, and other columns are not
    read. Words are told apart by a 64-bit hash.
    """
    if not 3 <= order <= 7:
        raise ValueError("order must be 3 to 7")
    bounded_batches(docs.sparkSession)
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(train, F.lit(False)).alias("train"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    blocks = max(LEAST_BLOCKS, -(-text_bytes(rows) // block_bytes))
    packets = rows.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(blocks)).cast("int")).mapInArrow(_to_packets, PACKETS)

    def by_block(parts: DataFrame) -> DataFrame:
        return parts.repartition(min(4 * blocks, MOST_PARTITIONS), "block").sortWithinPartitions("block", "kind")

    seen = written(by_block(packets).mapInArrow(_gather(order), "block int, word boolean, key long, n long"), "runs")
    trained = seen.where("word").groupBy("key").agg(F.sum("n").alias("n"))
    size = trained.where("n > 0").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v")).head()
    counted = written(seen.where("not word").groupBy("key").agg(F.sum("n").alias("n")), "run-counts")
    known = written(_scored(counted, order).union(trained.select(F.lit(True), "key", F.col("n").cast("double"))), "run-scores")
    back = seen.select("block", "word", "key").join(known, ["word", "key"]).select("block", "word", "key", "value").mapInArrow(_known_packets, PACKETS)
    kind = dict(rows.dtypes)["doc_id"]
    schema = f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, code_bits double"
    return by_block(back.union(packets)).mapInArrow(_score(order, int(size["n"]), int(size["v"])), schema)


# What a block is sent: scored runs, counted words, then its texts as compressed Arrow data.
PACKETS = "block int, kind int, packet binary"
_RUNS, _WORDS, _TEXTS = 0, 1, 2
#: The end of a text is a token without a name; words go by a 64-bit hash.
_END = np.uint64(0)


def _by_block(table: pa.Table) -> Iterator[tuple[int, pa.Table]]:
    """Rows of each block, without the column that names it."""
    block = table["block"].to_numpy()
    order = np.argsort(block, kind="stable")
    found, first = np.unique(block[order], return_index=True)
    table = table.drop_columns(["block"]).take(pa.array(order))
    for b, low, high in zip(found.tolist(), first, [*first[1:], len(block)]):
        yield b, table.slice(low, high - low)


def _packet_rows(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    block, kind, packet = zip(*rows) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(block, pa.int32()), pa.array(kind, pa.int32()), pa.array(packet, pa.binary())], ["block", "kind", "packet"])


def _to_packets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    options = pa.ipc.IpcWriteOptions(compression="zstd")
    for batch in batches:
        rows = []
        for block, part in _by_block(pa.Table.from_batches([batch])):
            out = pa.BufferOutputStream()
            with pa.ipc.new_stream(out, part.schema, options=options) as stream:
                stream.write_table(part.combine_chunks())
            rows.append((block, _TEXTS, out.getvalue().to_pybytes()))
        yield _packet_rows(rows)


def _whole(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    parts = [b for b in batches if b.num_rows]
    return pa.Table.from_batches(parts) if parts else None


def _known_packets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table = _whole(batches)
    if table is None:
        return
    for kind in (_RUNS, _WORDS):
        own = table.filter(table["word"] if kind == _WORDS else pc.invert(table["word"]))
        for block, part in _by_block(own) if own.num_rows else ():
            yield _packet_rows([(block, kind, part["key"].to_numpy().tobytes() + part["value"].to_numpy().tobytes())])


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, pa.Buffer]]:
    for batch in batches:
        block, kind, packet = batch.columns
        for i in range(batch.num_rows):
            yield block[i].as_py(), kind[i].as_py(), packet[i].as_buffer()


def _gather(order: int):
    """Each block's distinct runs and words, with their counts in training texts."""

    def out(block: int, word: bool, keys: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
        for at in range(0, len(keys), 200_000):
            part = keys[at : at + 200_000]
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), block), pa.int32()), pa.array(np.full(len(part), word)), pa.array(part.view(np.int64)), pa.array(n[at : at + 200_000])], ["block", "word", "key", "n"])

    class Counts:
        """Distinct keys with counts; what comes in is merged now and then."""

        def __init__(self) -> None:
            self.parts: list[tuple[np.ndarray, np.ndarray]] = []
            self.waiting = 0

        def add(self, keys: np.ndarray, counted: bool) -> None:
            found, n = np.unique(keys, return_counts=True)
            self.parts.append((found, n.astype(np.int64) if counted else np.zeros(len(found), np.int64)))
            self.waiting += len(found)
            if self.waiting > 700_000 + len(self.parts[0][0]):
                self.parts, self.waiting = [self.merged()], 0

        def merged(self) -> tuple[np.ndarray, np.ndarray]:
            if not self.parts:
                return np.zeros(0, np.uint64), np.zeros(0, np.int64)
            return _summed(np.concatenate([p[0] for p in self.parts]), np.concatenate([p[1] for p in self.parts]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, found, names = None, Counts(), Counts()
        for block, _, packet in _blocks(batches):
            if block != current:
                if current is not None:
                    yield from out(current, False, *found.merged())
                    yield from out(current, True, *names.merged())
                current, found, names = block, Counts(), Counts()
                pa.default_memory_pool().release_unused()
            table = pa.ipc.open_stream(packet).read_all()
            for wanted in (True, False):
                own = table.filter(table["train"] if wanted else pc.invert(table["train"]))["text"].combine_chunks()
                if not len(own):
                    continue
                texts = [x.encode() for x in own.to_pylist()]
                for a, b in _sliced(texts):
                    found.add(runs(texts[a:b], order)[0], wanted)
                for a, b in _sliced(texts):
                    names.add(np.concatenate([*document_words(own.slice(a, b - a)), np.full(b - a, _END)]), wanted)
        if current is not None:
            yield from out(current, False, *found.merged())
            yield from out(current, True, *names.merged())

    return run


def looked_up(wanted: np.ndarray, keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Values of the wanted keys, all of which are among the sorted ``keys``.

    Equal keys are brought together first, so that each is searched for once.
    Sorting 42 bits of a hash with the place below them is several times
    faster than sorting places by keys; should two keys share a hash, the
    slower way is taken.
    """
    n = len(wanted)
    if n < 1 << 22:
        with np.errstate(over="ignore"):
            tagged = ((wanted * np.uint64(0x9E3779B97F4A7C15)) & ~np.uint64((1 << 22) - 1)) | np.arange(n, dtype=np.uint64)
        tagged.sort()
        place = (tagged & np.uint64((1 << 22) - 1)).astype(np.int64)
        tagged >>= np.uint64(22)
        first = np.empty(n, bool)
        first[:1] = True
        np.not_equal(tagged[1:], tagged[:-1], out=first[1:])
        ordered = wanted[place]
        distinct = ordered[first]
        group = np.cumsum(first) - 1
        if np.array_equal(distinct[group], ordered):
            rising = np.argsort(distinct)
            found = np.empty(len(distinct), values.dtype)
            found[rising] = values[np.searchsorted(keys, distinct[rising])]
            out = np.empty(n, values.dtype)
            out[place] = found[group]
            return out
    distinct, group = np.unique(wanted, return_inverse=True)
    return values[np.searchsorted(keys, distinct)][group]


def _score(order: int, n_train: int, vocabulary: int):
    """Documents of each block, once its scored runs and counted words have come in."""
    below = math.log10(n_train + 0.5 * (vocabulary + 1))

    def scored(table: pa.Table, runs_of: tuple[np.ndarray, np.ndarray], words_of: tuple[np.ndarray, np.ndarray], logged: np.ndarray) -> pa.RecordBatch:
        column = table["text"].combine_chunks()
        texts = [x.encode() for x in column.to_pylist()]
        total, base = np.empty(len(texts)), np.empty(len(texts))
        n_tokens, n_known = np.empty(len(texts), np.int64), np.empty(len(texts), np.int64)
        for a, b in _sliced(texts):
            got, starts = runs(texts[a:b], order)
            total[a:b] = np.add.reduceat(looked_up(got, *runs_of), starts)
            each = [np.append(w, _END) for w in document_words(column.slice(a, b - a))]
            sizes = np.array([len(w) for w in each])
            begin = np.cumsum(sizes) - sizes
            place = looked_up(np.concatenate(each), words_of[0], np.arange(len(words_of[0])))
            n_tokens[a:b] = sizes
            n_known[a:b] = np.add.reduceat((words_of[1] > 0)[place].astype(np.int64), begin)
            base[a:b] = np.add.reduceat(logged[place], begin)
        columns = [table["doc_id"].combine_chunks(), pc.invert(table["train"]).combine_chunks(), pa.array(n_tokens), pa.array(n_known), pa.array(np.full(len(texts), n_train), pa.int64()), pa.array(base), pa.array(total), pa.array(-total * math.log2(10))]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "code_bits"])

    def sorted_(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
        keys, values = (np.concatenate([p[i] for p in parts]) for i in (0, 1))
        at = np.argsort(keys)
        return keys[at], values[at]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, parts, ready = None, ([], []), None
        for block, kind, packet in _blocks(batches):
            if block != current:
                current, parts, ready = block, ([], []), None
            if kind == _TEXTS:
                if ready is None:
                    words_of = sorted_(parts[_WORDS])
                    ready = sorted_(parts[_RUNS]), words_of, np.log10(words_of[1] + 0.5) - below
                    parts = ([], [])
                yield scored(pa.ipc.open_stream(packet).read_all(), *ready)
            else:
                half = packet.size // 16
                parts[kind].append((np.frombuffer(packet, np.uint64, half), np.frombuffer(packet, np.float64, half, 8 * half)))

    return run


def _scored(counted: DataFrame, order: int) -> DataFrame:
    """(word, key, value): the log10 probability of every distinct run; word is false.

    Contexts of three bytes and more stay together in one partition by their
    last three bytes. What the shorter ones need is joined on: the counts of
    order 2, and the exclusions there; orders 1 and 0 are at most 65,536 and
    256 counts and go to every task.
    """
    trained = counted.where("n > 0")
    two = trained.groupBy(F.col("key").bitwiseAND(0xFFFFFF).alias("key2")).agg(F.sum("n").alias("n2"))
    one = {r["k"]: r["n"] for r in two.groupBy(F.col("key2").bitwiseAND(0xFFFF).alias("k")).agg(F.sum("n2").alias("n")).collect()}
    pairs = np.array(sorted(one), np.uint64)
    pair_counts = np.array([one[int(k)] for k in pairs], np.int64)
    spark = counted.sparkSession
    listed = spark.createDataFrame([(int(k), int(c)) for k, c in zip(pairs, pair_counts)], "k1 long, n1 long")
    with_one = two.withColumn("k1", F.col("key2").bitwiseAND(0xFFFF)).join(F.broadcast(listed), "k1")
    context2 = with_one.groupBy(F.shiftright("key2", 8).alias("c2")).agg(F.sum("n2").alias("t2"), F.count(F.lit(1)).alias("q2"), F.sum("n1").alias("e1"))
    wanted = counted.groupBy(F.col("key").bitwiseAND(0xFFFFFF).alias("key2")).agg(F.sum("n").alias("n2"))
    level2 = wanted.withColumn("c2", F.shiftright("key2", 8)).join(context2, "c2", "left").drop("c2")
    full = counted.withColumn("key2", F.col("key").bitwiseAND(0xFFFFFF)).join(level2, "key2").select("key", "n", "n2", "t2", "q2", "e1")
    full = full.repartition(F.shiftright("key", 8).bitwiseAND(0xFFFFFF))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if not parts:
            return
        rows = pa.Table.from_batches(parts)
        keys, n = rows["key"].to_numpy().view(np.uint64), rows["n"].to_numpy()
        n2, t2, q2, e1 = (pc.fill_null(rows[c], 0).to_numpy() for c in ("n2", "t2", "q2", "e1"))
        yield pa.RecordBatch.from_arrays([rows["key"].combine_chunks(), pa.array(score_with_order2(keys, n, order, n2, t2, q2, e1, pairs, pair_counts))], ["key", "value"])

    return full.mapInArrow(score, "key long, value double").select(F.lit(False).alias("word"), "key", "value")


def score_with_order2(keys: np.ndarray, n: np.ndarray, order: int, n2: np.ndarray, t2: np.ndarray, q2: np.ndarray, e1: np.ndarray, pairs: np.ndarray, pair_counts: np.ndarray) -> np.ndarray:
    """``score_runs`` where ``keys`` hold all trained runs of their contexts of three bytes, and each run brings what order 2 knows of it.

    n2: count of the run's last three bytes; t2, q2: total and distinct
    symbols after the last two bytes of its context; e1: what those symbols
    count for in the context of one byte.
    """
    out = np.zeros(len(keys))
    todo = np.ones(len(keys), bool)
    gone_n, gone_q = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)

    def code(own, t, q, known) -> None:
        active = todo & known & (q > 0)
        hit = active & (own > 0)
        miss = active & ~hit
        out[hit] += np.log10(own[hit] / (t + q)[hit])
        out[miss] += np.log10(q[miss] / (t + q)[miss])
        todo[hit] = False

    have = n > 0
    trained, trained_n, trained_n2 = keys[have], n[have], n2[have]
    levels = {}
    for k in range(order, 2, -1):
        mask = np.uint64((1 << (8 * (k + 1))) - 1)
        g, c = _summed(trained & mask, trained_n)
        first = np.flatnonzero(np.r_[True, g[1:] >> np.uint64(8) != g[:-1] >> np.uint64(8)]) if len(g) else np.zeros(0, np.int64)
        levels[k] = (g, c, first)
    # of the runs of order 3, what their last three bytes count for
    g3 = levels[3][0]
    where3 = _find(g3, trained & np.uint64(0xFFFFFFFF))
    two_of3 = np.zeros(len(g3), np.int64)
    two_of3[where3] = trained_n2
    for k in range(order, 2, -1):
        g, c, first = levels[k]
        mask = np.uint64((1 << (8 * (k + 1))) - 1)
        names = g[first] >> np.uint64(8) if len(g) else g
        total = np.add.reduceat(c, first) if len(g) else c
        distinct = np.diff(np.r_[first, len(g)])
        here = _find(names, (keys & mask) >> np.uint64(8))
        code(_at(c, _find(g, keys & mask)), _at(total, here) - gone_n, _at(distinct, here) - gone_q, here >= 0)
        shorter = two_of3 if k == 3 else _at(levels[k - 1][1], _find(levels[k - 1][0], g & np.uint64((1 << (8 * k)) - 1)))
        lost = np.add.reduceat(shorter, first) if len(g) else shorter
        gone_n, gone_q = _at(lost, here), _at(distinct, here)
    code(n2, t2 - gone_n, q2 - gone_q, q2 > 0)
    gone_n, gone_q = e1, q2
    table = np.zeros(65_536, np.int64)
    table[pairs.astype(np.int64)] = pair_counts
    by_context = table.reshape(256, 256)
    t1, d1, zero = by_context.sum(1), (by_context > 0).sum(1), by_context.sum(0)
    one, context = (keys & np.uint64(0xFFFF)).astype(np.int64), ((keys >> np.uint64(8)) & np.uint64(0xFF)).astype(np.int64)
    code(table[one], t1[context] - gone_n, d1[context] - gone_q, d1[context] > 0)
    lost0 = ((by_context > 0) * zero[None, :]).sum(1)
    known0 = int((zero > 0).sum())
    own0 = zero[one & 255]
    code(own0, zero.sum() - lost0[context], known0 - d1[context], np.full(len(keys), known0 > 0))
    if todo.any():
        out[todo] -= math.log10(256 - known0)
    return out


def adaptive_code_length(text: bytes, order: int = ORDER) -> float:
    """log10 probability of one text under a model that starts empty and learns each symbol after coding it.

    The plain form of the method, one symbol at a time: it shows what the
    vectorised form computes, and scores texts against nothing but themselves.
    """
    trie: dict[bytes, Counter] = {}
    history, total = bytes([EDGE]) * order, 0.0
    for symbol in [*text, EDGE]:
        total += symbol_log(trie, history[len(history) - order :], symbol)
        learn(trie, history[len(history) - order :], symbol)
        history = (history + bytes([symbol]))[-order:] if order else b""
    return total


def adaptive_scores(docs: DataFrame, order: int = ORDER, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, score, code_bits): each text against a model that it alone trains, symbol by symbol.

    Null text is empty. One symbol at a time in Python: for text that repeats
    itself this is the measure of how much.
    """
    kind = dict(docs.dtypes)[doc_id]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            scores = np.array([adaptive_code_length((t.as_py() or "").encode(), order) for t in batch.column(1)], np.float64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores), pa.array(-scores * math.log2(10))], ["doc_id", "score", "code_bits"])

    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text)).mapInArrow(run, f"doc_id {kind}, score double, code_bits double")


def learn(trie: dict[bytes, Counter], context: bytes, symbol: int) -> None:
    for at in range(len(context) + 1):
        trie.setdefault(context[at:], Counter())[symbol] += 1


def symbol_log(trie: dict[bytes, Counter], context: bytes, symbol: int) -> float:
    excluded: set[int] = set()
    total = 0.0
    for at in range(len(context) + 1):
        counts = trie.get(context[at:])
        if not counts:
            continue
        left = {s: c for s, c in counts.items() if s not in excluded}
        if left:
            room = sum(left.values()) + len(left)
            if symbol in left:
                return total + math.log10(left[symbol] / room)
            total += math.log10(len(left) / room)
        excluded = set(counts)
    return total - math.log10(256 - len(excluded))
