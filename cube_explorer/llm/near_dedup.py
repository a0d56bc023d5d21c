"""Near duplicates: banded MinHash candidates, screened by odd sketches, confirmed on the full shingle sets."""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import as_binary, discard, materialise, slices
from .components import components
from .kernels import MinHasher, mix, odd_estimate, odd_sketch, shingle_set, shingles, word_hashes

#: Bands and rows a band: a pair at similarity 0.8 shares no band once in 2e7.
BANDS, ROWS = 32, 4
#: Bits of a parity bitmap; at 0.8 about 51 of 128 samples' flips fall into it.
BITS = 512
#: Below the threshold by so much a sketch's estimate rules a pair out: over five standard deviations at 0.8.
MARGIN = 0.22
#: Shingles in at least one of a hundred documents are common: their overlap is bounded by exact counts.
COMMON_SHARE = 0.01
#: Shingles that a task counts at once while it looks for common ones.
COUNTERS = 1 << 17
#: One byte each of so many minima over the other shingles bounds the overlap of these, by so many standard errors.
RARE, ERRORS = 256, 4.0
#: Members of a bucket that one task compares at once.
TILE = 512


def _feature_schema() -> str:
    return "doc_id long, n_shingles long, digest binary, bands array<long>, sketch array<long>, n_common long, rare binary"


def _count(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys with the sums of their counts."""
    key, at = np.unique(np.concatenate(keys), return_inverse=True)
    return key, np.bincount(at, np.concatenate(counts), len(key)).astype(np.int64)


def common_shingles(docs: DataFrame, k: int, share: float = COMMON_SHARE, counters: int = COUNTERS) -> np.ndarray:
    """Sorted hashes of the shingles that at least ``share`` of all documents hold, and 20 documents at least.

    Each task counts its documents' shingles in bounded space: beyond ``counters`` of them the largest count that doesn't fit is taken off
    all. What all tasks took off is the most that a shingle's count can miss, so that a common one remains. Those that may be
    common are then counted exactly. Where texts are so long that the loss passes half the share, twice the loss is the least count.
    """

    def sets(batch: pa.RecordBatch) -> list[np.ndarray]:
        return [shingle_set(t, k) for t in as_binary(batch.column("text"))]

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, n, lost, rows = np.zeros(0, np.uint64), np.zeros(0, np.int64), 0, 0
        for batch in slices(batches, "text"):
            new = np.concatenate(sets(batch))
            rows += batch.num_rows
            key, n = _count([key, new], [n, np.ones(len(new), np.int64)])
            if len(n) > counters:
                off = int(np.partition(n, len(n) - counters - 1)[len(n) - counters - 1])
                key, n, lost = key[n > off], n[n > off] - off, lost + off
        off = int(share * rows / 4)
        key, n = key[n > off], n[n > off]
        yield pa.RecordBatch.from_arrays([pa.array([None, *key.view(np.int64).tolist()], pa.int64()), pa.array(np.r_[rows, n]), pa.array(np.r_[lost + off, np.zeros(len(n), np.int64)])], ["g", "n", "lost"])

    found = materialise(docs.select("text").mapInArrow(first, "g long, n long, lost long").groupBy("g").agg(F.sum("n").alias("n"), F.sum("lost").alias("lost")), "counted")
    whole = found.where("g is null").first()
    if whole is None:
        return np.zeros(0, np.uint64)
    least = max(20.0, share * whole.n, 2.0 * whole.lost)
    ordered = lambda rows: np.sort(np.array([r.g for r in rows], np.int64).view(np.uint64))
    may = ordered(found.where((F.col("g").isNotNull()) & (F.col("n") + whole.lost >= least)).select("g").collect())
    discard(found)
    if not len(may):
        return may

    def second(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros(len(may), np.int64)
        for batch in slices(batches, "text"):
            own = np.concatenate(sets(batch))
            at = np.minimum(np.searchsorted(may, own), len(may) - 1)
            n += np.bincount(at[may[at] == own], minlength=len(may))
        some = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(may[some].view(np.int64)), pa.array(n[some])], ["g", "n"])

    return ordered(docs.select("text").mapInArrow(second, "g long, n long").groupBy("g").agg(F.sum("n").alias("n")).where(F.col("n") >= least).select("g").collect())


def features(docs: DataFrame, k: int, common: np.ndarray, id_col: str = "doc_id", text_col: str = "text", bands: int = BANDS, rows: int = ROWS, bits: int = BITS) -> DataFrame:
    """Set size, digest, band keys and parity bitmap of each row's shingle set; how many are common, and minima of the others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, rare_hasher, salt = MinHasher(bands * rows), MinHasher(RARE, seed=2), np.arange(bands, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        for batch in slices(batches, "t"):
            words, at = word_hashes(as_binary(batch.column("t")))
            size, digest, keys, sketch, known, rare = [], [], [], [], [], []
            for s, e in zip(at[:-1], at[1:], strict=True):
                own = np.unique(shingles(words[s:e], k))
                size.append(len(own))
                if not len(own):
                    digest.append(None), keys.append(None), sketch.append(None), known.append(0), rare.append(None)
                    continue
                with np.errstate(over="ignore"):
                    digest.append(np.array([mix(own).sum(), mix(own ^ np.uint64(0x5851F42D4C957F2D)).sum(), len(own)], np.uint64).tobytes())
                    low = hasher(own)
                    key = salt.copy()
                    for j in range(rows):
                        key = mix(key + low[j::rows][:bands].astype(np.uint64))
                keys.append(key.view(np.int64))
                sketch.append(odd_sketch(low, bits).view(np.int64))
                other = own[common[np.minimum(np.searchsorted(common, own), len(common) - 1)] != own] if len(common) else own
                known.append(len(own) - len(other))
                rare.append((rare_hasher(other) & np.uint32(255)).astype(np.uint8).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(size, pa.int64()), pa.array(digest, pa.binary()), pa.array(keys, pa.list_(pa.int64())), pa.array(sketch, pa.list_(pa.int64())), pa.array(known, pa.int64()), pa.array(rare, pa.binary())], ["doc_id", "n_shingles", "digest", "bands", "sketch", "n_common", "rare"])

    return docs.selectExpr(f"cast(`{id_col}` as long) doc_id", f"`{text_col}` t").mapInArrow(run, _feature_schema())


def _estimate(a: str, b: str, samples: int, bits: int) -> Column:
    """Similarity from the exclusive-or of two bitmaps, as one expression."""
    differing = sum(F.bit_count(F.col(a)[i].bitwiseXOR(F.col(b)[i])) for i in range(bits // 64))
    return 1.0 + bits / (4.0 * samples) * F.log(F.greatest(F.lit(1e-9), 1.0 - 2.0 * differing / bits))


def confirm(pairs: DataFrame, texts: DataFrame, k: int, percent: int) -> DataFrame:
    """Those of ``pairs(a, b)`` whose full sets have ``100 * shared >= percent * united``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = lru_cache(maxsize=64)(lambda text: shingle_set(text, k))
        for batch in batches:
            keep = []
            for x, y in zip(as_binary(batch.column("ta")), as_binary(batch.column("tb")), strict=True):
                p, q = own(x), own(y)
                shared = len(np.intersect1d(p, q, assume_unique=True))
                keep.append(100 * shared >= percent * (len(p) + len(q) - shared) and len(p) > 0)
            kept = batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))
            if kept.num_rows:
                yield kept

    left, right = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("ta")), texts.select(F.col("doc_id").alias("b"), F.col("text").alias("tb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "ta", "tb").mapInArrow(run, "a long, b long")


def upper_bound(size: tuple[np.ndarray, np.ndarray], known: tuple[np.ndarray, np.ndarray], equal: np.ndarray) -> np.ndarray:
    """What the similarity of pairs can be at most, but for ``ERRORS`` standard errors.

    Common shingles overlap in no more than the smaller count. Of the others, the share of equal minima bounds the similarity
    (the upper end of its score interval, which is narrow at small shares too), and with the sizes the overlap.
    """
    z = ERRORS**2
    share = equal / RARE
    high = np.minimum(1.0, (share + z / (2 * RARE) + ERRORS * np.sqrt(share * (1 - share) / RARE + z / (4 * RARE**2))) / (1 + z / RARE))
    others = size[0] - known[0] + size[1] - known[1]
    overlap = np.minimum(known[0], known[1]) + others * high / (1 + high)
    return overlap / np.maximum(size[0] + size[1] - overlap, 1e-9)


def _across(tiles: DataFrame, samples: int, bits: int, least: float, percent: int) -> DataFrame:
    """Pairs of different components inside each tile that sizes, sketches and the bound allow; queries against targets, in numpy."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = [], []
            for key, own in zip(batch.column("key").to_pylist(), batch.column("own").to_pylist(), strict=True):
                bands = np.array([x["bands"] for x in own], np.int64)
                sketch = np.array([x["sketch"] for x in own], np.int64).view(np.uint64)
                rep, comp, size, known, asks = (np.array([x[c] for x in own]) for c in ("rep", "comp", "size", "n_common", "asks"))
                rare = np.array([np.frombuffer(x["rare"], np.uint8) for x in own])
                q = np.flatnonzero(asks)
                for at in range(0, len(q), 64):
                    part = q[at : at + 64]
                    fits = (100 * np.minimum(size[part][:, None], size) >= percent * np.maximum(size[part][:, None], size)) & (comp[part][:, None] != comp[None, :])
                    i, j = np.nonzero(fits)
                    i = part[i]
                    differing = np.bitwise_count(sketch[i] ^ sketch[j]).sum(axis=1, dtype=np.int64)
                    near = odd_estimate(differing, samples, bits) >= least
                    i, j = i[near], j[near]
                    # a pair that shares several buckets belongs to the first of its bands
                    here = bands[i, (bands[i] == bands[j]).argmax(axis=1)] == key
                    i, j = i[here], j[here]
                    may = upper_bound((size[i], size[j]), (known[i], known[j]), (rare[i] == rare[j]).sum(axis=1)) >= percent / 100
                    a.append(rep[i[may]])
                    b.append(rep[j[may]])
            if a:
                a, b = np.concatenate(a), np.concatenate(b)
                found = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], 1), axis=0)
                yield pa.RecordBatch.from_arrays([pa.array(found[:, 0], pa.int64()), pa.array(found[:, 1], pa.int64())], ["a", "b"])

    return tiles.select("key", "own").mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", bands: int = BANDS, rows: int = ROWS, bits: int = BITS, margin: float = MARGIN, tile: int = TILE) -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every row of ``docs``.

    1. Rows with equal sets collapse to the smallest id, so that exact copies cost one row each.
    2. Representatives that share a band are tied to the smallest one of their bucket, one tie each, if the sketches
       allow it; ties are confirmed on the full sets. Large groups of near copies become one component here at a linear cost.
    3. Buckets that still hold several components compare all pairs across them in tiles of bounded size, by sizes, sketches and
       a bound that counts very common shingles (a shared passage, a licence) exactly;
       the pairs that pass are confirmed on the full sets. So no candidate pair that could join two components is left out.

    Null, empty and blank texts have no set: size 0, linked with nothing. Rows under one id are one document. Rows
    with a null id are never a representative or part of a group: null component, kept. An empty table gives no rows;
    other columns are ignored.
    """
    samples, least = bands * rows, percent / 100 - margin
    texts = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    common = common_shingles(texts, k)
    made = materialise(features(texts, k, common, "doc_id", "text", bands, rows, bits), "features")
    named = made.where("doc_id is not null and digest is not null")
    # aggregates are written before they're joined, so that Spark can split a digest or a bucket of very many documents
    classes = materialise(named.groupBy("digest").agg(F.min("doc_id").alias("rep")), "classes")
    copies = materialise(named.select("doc_id", "digest").join(classes, "digest").select("doc_id", "rep", "digest"), "copies")
    member = materialise(copies.distinct(), "members")
    discard(copies, classes)
    # a document that has rows of several sets ties their classes together
    several = member.groupBy("doc_id").agg(F.min("rep").alias("u"), F.max("rep").alias("x")).where("u <> x").select("doc_id", "u")
    ties = member.join(several, "doc_id").select(F.col("rep").alias("v"), "u").where("u <> v")
    reps = named.join(member.where("doc_id = rep").select("doc_id", "digest"), ["doc_id", "digest"]).select(F.col("doc_id").alias("rep"), "n_shingles", "bands", "sketch", "n_common", "rare").dropDuplicates(["rep", "sketch"])
    reps = materialise(reps, "representatives")
    banded = reps.select("rep", F.explode("bands").alias("key"))
    buckets = materialise(banded.groupBy("key").agg(F.min("rep").alias("leader"), F.max("rep").alias("last")).where("leader <> last").select("key", "leader"), "buckets")
    placed = materialise(banded.join(buckets, "key"), "placed")
    wanted = placed.select(F.col("rep").alias("doc_id")).distinct()
    texts = materialise(texts.join(wanted, "doc_id", "left_semi"), "candidates")
    sketches = reps.select("rep", "sketch", F.col("n_shingles").alias("size"))
    star = placed.where("rep <> leader").select("rep", "leader").distinct().join(sketches.withColumnsRenamed({"sketch": "x", "size": "nx"}), "rep").join(sketches.select(F.col("rep").alias("leader"), F.col("sketch").alias("y"), F.col("size").alias("ny")), "leader")
    star = star.where((100 * F.least("nx", "ny") >= percent * F.greatest("nx", "ny")) & (_estimate("x", "y", samples, bits) >= least)).groupBy(F.col("rep").alias("b")).agg(F.min("leader").alias("a"))
    first = materialise(confirm(star.select("a", "b"), texts, k, percent).select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(ties.select("u", "v")), "links")
    labels = components(first)
    # buckets that hold more than one component
    seen = placed.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("key", "rep", F.coalesce("component", "rep").alias("comp"))
    counted = seen.groupBy("key", "comp").agg(F.count("*").alias("n")).groupBy("key").agg(F.max_by("comp", F.struct("n", "comp")).alias("main"), F.sum("n").alias("n"), (F.sum("n") - F.max("n")).alias("asking"))
    mixed = materialise(counted.where("asking > 0"), "mixed")
    rows_ = seen.join(mixed, "key").join(reps.select("rep", "bands", "sketch", F.col("n_shingles").alias("size"), "n_common", "rare"), "rep")
    rows_ = rows_.withColumns({"asks": F.col("comp") != F.col("main"), "t": F.ceil(F.col("asking") / tile).cast("int"), "s": F.ceil(F.col("n") / (2 * tile)).cast("int")})
    spot = lambda n: F.pmod(F.xxhash64("rep"), F.col(n)).cast("int")
    row = F.struct("rep", "comp", "bands", "sketch", "size", "n_common", "rare", "asks").alias("row")
    asking = rows_.where("asks").select("key", spot("t").alias("i"), F.explode(F.sequence(F.lit(0), F.col("s") - 1)).alias("j"), row)
    asked = rows_.withColumn("asks", F.lit(False)).select("key", F.explode(F.sequence(F.lit(0), F.col("t") - 1)).alias("i"), spot("s").alias("j"), row)
    tiles = asking.unionByName(asked).groupBy("key", "i", "j").agg(F.collect_list("row").alias("own"))
    across = _across(tiles, samples, bits, least, percent).distinct()
    second = materialise(confirm(across, texts, k, percent).select(F.col("a").alias("u"), F.col("b").alias("v")), "links")
    labels = components(first.unionByName(second))
    out = made.select("doc_id", "n_shingles", "digest").join(member.select("doc_id", "digest", "rep"), ["doc_id", "digest"], "left").join(labels.withColumnRenamed("node", "rep"), "rep", "left")
    discard(texts, placed, reps, buckets, mixed)
    component = F.coalesce("component", "rep", "doc_id").alias("component_id")
    return out.select("doc_id", "n_shingles", component).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_one(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the documents that :func:`near_duplicates` puts behind a smaller id; rows with a null id stay."""
    drop = near_duplicates(docs, k, percent, id_col, text_col).where("not kept").select(F.col("doc_id").alias("_dropped")).distinct()
    return docs.join(drop, docs[id_col] == F.col("_dropped"), "left_anti")
