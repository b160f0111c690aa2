"""Near-duplicate documents by b-bit MinHash, confirmed on the full shingle sets.

1. One pass over the texts: size and 128-bit fingerprint of the shingle set, a
   64-bit key of the whole minima of each band, and the low b bits of each
   minimum, packed into longs. Documents of equal sets form a class; the
   smallest id speaks for it.
2. Band keys give buckets: only classes that agree in whole minima meet, so
   buckets hold no strangers however many classes there are. Each class of a bucket is paired with
   the bucket's smallest class. Pairs whose estimate, corrected for chance
   equality of b bits, is far below the threshold fall away; the others are
   confirmed on their whole texts, and confirmed links give components.
3. What is still undecided are pairs of one bucket whose classes lie in
   different components and do not include the bucket's smallest. They are
   decided inside the buckets, on whole sets, and only links that tie two
   components leave a bucket. Nothing is capped: large buckets are cut into
   cells that meet pairwise.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, to_members, written
from .components import connected_components
from .shingles import document_words, mixed, shingle_hashes

PERMUTATIONS, BANDS, BITS = 128, 32, 8
MARGIN = 0.2  # five standard deviations of the estimate at a similarity of 0.75
CELL = 512


def _permutations(n: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mixed(np.arange(1, 2 * n + 1, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F))
    return seeds[:n] | np.uint64(1), seeds[n:]


def minima(hashes: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least value of each permutation over a set of hashes."""
    best = np.full(len(a), np.iinfo(np.uint64).max, np.uint64)
    with np.errstate(over="ignore"):
        for at in range(0, len(hashes), 4096):
            part = hashes[at : at + 4096]
            np.minimum(best, (part[None, :] * a[:, None] + b[:, None]).min(axis=1), out=best)
    return best


def packed(best: np.ndarray, bits: int) -> np.ndarray:
    """The low bits of the (mixed) minima, 64 // bits to a long."""
    low = mixed(best) & np.uint64((1 << bits) - 1)
    groups = low.reshape(-1, 64 // bits)
    return np.bitwise_or.reduce(groups << (np.arange(64 // bits, dtype=np.uint64) * np.uint64(bits)), axis=1).view(np.int64)


def band_keys(best: np.ndarray, bands: int) -> np.ndarray:
    """One 64-bit key for each band: a hash of the band's number and its minima."""
    key = mixed(np.arange(1, bands + 1, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F))
    with np.errstate(over="ignore"):
        for part in best.reshape(bands, -1).T:
            key = mixed((key ^ part) * np.uint64(0x9FB21C651E98DF25))
    return key.view(np.int64)


def signatures(docs: DataFrame, width: int = 5, permutations: int = PERMUTATIONS, bands: int = BANDS, bits: int = BITS, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, f1, f2 (fingerprint of the set), sig and keys, array<long>; the last two are null for an empty set."""
    bounded_batches(docs.sparkSession)
    schema = "doc_id long, n_shingles long, f1 long, f2 long, sig array<long>, keys array<long>"
    longs = pa.list_(pa.int64())

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _permutations(permutations)
        for batch in batches:
            sizes, marks, sigs, keys = [], [], [], []
            for tokens in document_words(batch.column(1)):
                found = shingle_hashes(tokens, width)
                sizes.append(len(found))
                if not len(found):
                    marks.append((0, 0))
                    sigs.append(None)
                    keys.append(None)
                    continue
                with np.errstate(over="ignore"):
                    marks.append((int(found.sum().view(np.int64)), int(mixed(found + np.uint64(0x632BE59BD9B4E019)).sum().view(np.int64))))
                best = minima(found, a, b)
                sigs.append(packed(best, bits))
                keys.append(band_keys(best, bands))
            f1, f2 = zip(*marks) if marks else ((), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(f1, pa.int64()), pa.array(f2, pa.int64()), pa.array(sigs, longs), pa.array(keys, longs)], [c.split()[0] for c in schema.split(", ")])

    return docs.select(F.col(doc_id).cast("long"), F.col(text)).mapInArrow(sign, schema)


def estimate(a: Column, b: Column, permutations: int = PERMUTATIONS, bits: int = BITS) -> Column:
    """Similarity from two packed signatures: equal groups are counted as bits, and chance equality is taken out."""
    ones = sum(1 << (bits * k) for k in range(64 // bits))
    ones = ones - (1 << 64) if ones >= 1 << 63 else ones

    def differing(x: Column, y: Column) -> Column:
        d = x.bitwiseXOR(y)
        shift = bits // 2
        while shift:
            d = d.bitwiseOR(F.shiftrightunsigned(d, shift))
            shift //= 2
        return F.bit_count(d.bitwiseAND(F.lit(ones)))

    off = F.aggregate(F.zip_with(a, b, differing), F.lit(0), lambda s, x: s + x)
    chance = 2.0**-bits
    return ((1 - off / F.lit(float(permutations))) - chance) / (1 - chance)


def _confirmed(pairs: DataFrame, docs: DataFrame, percent: int, width: int) -> DataFrame:
    """Those of the pairs (a, b) whose shingle sets have 100 * intersection >= percent * union, on whole texts."""
    ids = pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct()
    texts = written(docs.join(ids.hint("merge"), "doc_id", "left_semi"), "candidate-texts")
    full = pairs.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("_tb")), "b").join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("_ta")), "a")

    def shingles(text: str) -> frozenset:
        found = text.encode().translate(lower).split()
        if len(found) < width:
            return frozenset([tuple(found)]) if found else frozenset()
        return frozenset(zip(*(found[i:] for i in range(width))))

    lower = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last_id, last = None, frozenset()
        for batch in batches:
            keep = []
            for i, a in enumerate(batch.column(0).to_pylist()):
                text = batch.column(2)[i].as_py() or ""
                if last_id != (a, text):
                    last_id, last = (a, text), shingles(text)
                other = shingles(batch.column(3)[i].as_py() or "")
                common = len(last & other)
                keep.append(bool(common) and 100 * common >= percent * (len(last) + len(other) - common))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return full.select("a", "b", "_ta", "_tb").mapInArrow(check, "a long, b long").distinct()


def _equal_groups(sig: pa.ChunkedArray, bits: int) -> np.ndarray:
    """The packed groups of each signature, one column each, in the order of the permutations."""
    flat = np.ascontiguousarray(sig.combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(sig), -1)).view(np.uint64)
    shifts = np.arange(0, 64, bits, dtype=np.uint64)
    return ((flat[:, :, None] >> shifts) & np.uint64((1 << bits) - 1)).reshape(len(sig), -1).astype(np.uint16)


def open_pairs(cell: pa.Table, least: float, percent: int, bits: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (x, y, estimate) of a cell that this bucket has to decide.

    Their components differ, their sizes allow the threshold, their estimate is
    ``least`` or more, and no earlier band has put them into one bucket.
    """
    ids, component, n, own = (cell[c].to_numpy() for c in ("id", "component", "n", "_own"))
    i, j, band = (cell[c][0].as_py() for c in ("i", "j", "band"))
    groups = _equal_groups(cell["sig"], bits)
    keys = cell["keys"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(cell), -1)[:, :band]
    chance = 2.0**-bits
    left, right = np.flatnonzero(own == i), np.flatnonzero(own == j)
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for x in left:
        y = right[component[right] != component[x]]
        if i == j:
            y = y[ids[y] > ids[x]]
        y = y[100 * np.minimum(n[x], n[y]) >= percent * np.maximum(n[x], n[y])]
        if not len(y):
            continue
        estimates = ((groups[y] == groups[x]).mean(axis=1) - chance) / (1 - chance)
        earlier = (keys[y] == keys[x]).any(axis=1)
        fine = (estimates >= least) & ~earlier
        if fine.any():
            found.append((np.full(int(fine.sum()), x), y[fine], estimates[fine]))
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    return tuple(np.concatenate(part) for part in zip(*found))


def _decided(members: DataFrame, rows: DataFrame, least: float, percent: int, width: int, bits: int) -> DataFrame:
    """Links (a, b) between different components inside buckets; of several that tie the same components, enough to tie them.

    ``members``: key, band, id, component, n, sig, keys, size (of the bucket). A
    large bucket is cut into cells, and each two cells meet in a task of their
    own. A first pass over signatures finds which members have a pair to
    decide; only their texts are fetched, once for each cell and not once for
    each pair, and pairs are compared on whole sets, likeliest first, until
    what they would tie is tied.
    """
    cells = F.ceil(F.col("size") / F.lit(CELL)).cast("int")
    dealt = members.withColumn("_own", F.pmod(F.xxhash64("id"), cells).cast("int")).withColumn("_other", F.explode(F.sequence(F.lit(0), cells - 1)))
    dealt = dealt.withColumns({"i": F.least("_own", "_other"), "j": F.greatest("_own", "_other")}).select("key", "band", "i", "j", "_own", "id", "component", "n", "sig", "keys")

    def asked(cell: pa.Table) -> pa.Table:
        x, y, _ = open_pairs(cell, least, percent, bits)
        return cell.take(np.unique(np.concatenate((x, y))))

    needed = written(dealt.groupBy("key", "i", "j").applyInArrow(asked, dealt.schema), "undecided")
    ids = needed.select(F.col("id").alias("doc_id")).distinct()
    texts = written(rows.join(ids.hint("merge"), "doc_id", "left_semi"), "candidate-texts").withColumnRenamed("doc_id", "id")

    def decide(cell: pa.Table) -> pa.Table:
        x, y, estimates = open_pairs(cell, least, percent, bits)
        sets: dict[int, np.ndarray] = {}
        column, ids, labels = cell["text"].combine_chunks(), cell["id"].to_pylist(), cell["component"].to_pylist()
        up = {c: c for c in labels}

        def root(c: int) -> int:
            while up[c] != c:
                up[c] = up[up[c]]
                c = up[c]
            return c

        def of(at: int) -> np.ndarray:
            if at not in sets:
                sets[at] = shingle_hashes(next(document_words(column.slice(at, 1))), width)
            return sets[at]

        tied = []
        for at in np.argsort(-estimates, kind="stable").tolist():
            p, q = int(x[at]), int(y[at])
            c, d = root(labels[p]), root(labels[q])
            if c == d:
                continue
            one, other = of(p), of(q)
            both = len(one) + len(other) - len(np.union1d(one, other))
            if 100 * both >= percent * (len(one) + len(other) - both):
                up[max(c, d)] = min(c, d)
                tied.append((min(ids[p], ids[q]), max(ids[p], ids[q])))
        first, second = zip(*tied) if tied else ((), ())
        return pa.table([pa.array(first, pa.int64()), pa.array(second, pa.int64())], ["a", "b"])

    return needed.join(texts, "id").groupBy("key", "i", "j").applyInArrow(decide, "a long, b long").distinct()


def near_duplicate_groups(docs: DataFrame, percent: int = 75, width: int = 5, permutations: int = PERMUTATIONS, bands: int = BANDS, bits: int = BITS, margin: float = MARGIN, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    Documents are linked if 100 * |A and B| >= percent * |A or B| for their
    sets of ``width``-word shingles (words are runs of other than ASCII white
    space, A-Z lower-cased; a text of fewer words is one shingle). Texts that
    are null, empty or white space have an empty set and link with nothing.
    ``component_id`` is the smallest id reachable, ``kept`` marks that id. Ids
    should be unique; rows that repeat an id come back each with its own size,
    and the id is linked if one of its texts is. Null ids link with nothing and
    have no component. Texts may be of any length; an empty table gives no rows;
    other columns are not read. Word shingles are told apart by a hash of 64 bits
    in the sizes, in the estimate and inside buckets; links with a bucket's
    smallest are confirmed on the words themselves.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    signed = written(signatures(rows, width, permutations, bands, bits), "signatures")
    classes = signed.where("sig is not null and doc_id is not null").groupBy("f1", "f2", "n_shingles").agg(F.min("doc_id").alias("id"), F.count(F.lit(1)).alias("copies"), F.first("sig").alias("sig"), F.first("keys").alias("keys"))
    classes = written(classes.select("id", F.col("n_shingles").alias("n"), "sig", "keys", "f1", "f2", "copies"), "classes")
    keyed = classes.select("id", F.posexplode("keys").alias("band", "key"))
    entries = written(keyed, "bands")
    buckets = written(entries.groupBy("key").agg(F.min("id").alias("a"), F.count(F.lit(1)).alias("size")).where("size > 1"), "buckets")
    least = percent / 100 - margin
    star = entries.join(buckets, "key").where("id <> a").select("a", F.col("id").alias("b")).distinct()
    sized = star.join(classes.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sb")), "b").join(classes.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sa")), "a")
    alike = (100 * F.least("na", "nb") >= percent * F.greatest("na", "nb")) & (estimate(F.col("sa"), F.col("sb"), permutations, bits) >= least)
    links = written(_confirmed(written(sized.where(alike).select("a", "b"), "pairs"), rows, percent, width), "near-links")
    groups = connected_components(links)
    others = entries.join(buckets.where("size > 2"), "key").where("id <> a").join(groups, "id", "left").withColumn("component", F.coalesce("component", "id"))
    others = written(others.select("key", "band", "id", "component", "size"), "others")
    several = others.groupBy("key").agg(F.min("component").alias("c1"), F.max("component").alias("c2")).where("c1 <> c2").select("key")
    members = others.join(several, "key").join(classes.select("id", "n", "sig", "keys"), "id")
    more = written(_decided(members, rows, least, percent, width, bits), "near-links")
    if more.head(1):
        groups = connected_components(links.union(more))
    membership = classes.join(groups, "id", "left").select("f1", "f2", F.col("n").alias("n_shingles"), F.coalesce("component", "id").alias("component_id"), "copies")
    texts = signed.where("sig is not null and doc_id is not null").select("doc_id", "f1", "f2", "n_shingles")
    grouped = to_members(texts, membership, ["f1", "f2", "n_shingles"])
    alone = signed.where("sig is null or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    every = grouped.select("doc_id", "n_shingles", "component_id").union(alone)
    return every.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)))
