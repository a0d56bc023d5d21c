"""Approximate nearest neighbours: inverted lists of coarse centroids, product-quantised residuals, exact reranking."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import finite_vector, materialise

#: Parts of a query's results that are merged before the last merge.
MERGES = 256
#: Rows that the centroids and codebooks are fitted on, by hash order; every row is indexed.
SAMPLE = 12_000
#: Lists at least; there are as many as the root of the number of rows, as far as the sample holds 4 k rows for each.
LISTS, PARTS, CODES = 32, 16, 64
#: Rows of a list that one task searches at once; longer lists are split.
BLOCK = 1024
#: What rounding may move a score by, as a share of the product of the norms.
SLACK = 1e-9


@dataclass(frozen=True)
class Index:
    centroids: np.ndarray  # lists x dim
    codebooks: np.ndarray  # parts x codes x width

    def assign(self, x: np.ndarray) -> np.ndarray:
        return np.argmin((self.centroids**2).sum(1)[None, :] - 2 * x @ self.centroids.T, axis=1)

    def encode(self, residual: np.ndarray) -> np.ndarray:
        parts, _, width = self.codebooks.shape
        split = _padded(residual, parts * width).reshape(len(residual), parts, width)
        out = np.empty((len(residual), parts), np.uint8)
        for m, book in enumerate(self.codebooks):
            out[:, m] = np.argmin((book**2).sum(1)[None, :] - 2 * split[:, m] @ book.T, axis=1)
        return out

    def tables(self, queries: np.ndarray) -> np.ndarray:
        """Inner products of each part of each query with each code: queries x parts x codes."""
        parts, _, width = self.codebooks.shape
        split = _padded(queries, parts * width).reshape(len(queries), parts, width)
        return np.einsum("qmw,mcw->qmc", split, self.codebooks)

    def decode(self, codes: np.ndarray, dim: int) -> np.ndarray:
        return np.concatenate([book[codes[:, m]] for m, book in enumerate(self.codebooks)], axis=1)[:, :dim]

    def bounds(self, queries: np.ndarray, radii: np.ndarray) -> np.ndarray:
        """What a row of each list can score at most: the centroid's score, and a residual of the list's radius along the query."""
        return queries @ self.centroids.T + np.linalg.norm(queries, axis=1)[:, None] * radii


def _padded(x: np.ndarray, width: int) -> np.ndarray:
    return x if x.shape[1] == width else np.pad(x, ((0, 0), (0, width - x.shape[1])))


def kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 3) -> np.ndarray:
    """Lloyd's rounds from distinct rows; a centre that loses all its rows moves to the row farthest from its own."""
    r = np.random.default_rng(seed)
    x = np.asarray(x, np.float64)
    start = np.unique(x, axis=0)
    centres = start[r.permutation(len(start))[:k]]
    for _ in range(rounds):
        d = (centres**2).sum(1)[None, :] - 2 * x @ centres.T
        own = d.argmin(1)
        n = np.bincount(own, minlength=len(centres))
        sums = np.zeros_like(centres)
        np.add.at(sums, own, x)
        lost = np.flatnonzero(n == 0)
        centres = np.where(n[:, None] > 0, sums / np.maximum(n, 1)[:, None], centres)
        if len(lost):
            centres[lost] = x[np.argsort(-(d.min(1) + (x**2).sum(1)), kind="stable")[: len(lost)]]
    return centres


def fit(sample: np.ndarray, lists: int = LISTS, parts: int = PARTS, codes: int = CODES, k: int = 20) -> Index:
    """Centroids, and codebooks of the residuals. Both steer work only: what a query skips follows from bounds that hold for every row."""
    centroids = kmeans(sample, min(lists, max(1, len(sample) // (4 * k))))
    width = -(-sample.shape[1] // parts)
    own = Index(centroids, np.zeros((parts, 1, width))).assign(sample)
    residual = _padded(sample - centroids[own], parts * width).reshape(len(sample), parts, width)
    books = [kmeans(residual[:, m], min(codes, len(sample)), 8, seed=m) for m in range(parts)]
    most = max(map(len, books))
    return Index(centroids, np.stack([np.concatenate([b, np.repeat(b[-1:], most - len(b), 0)]) for b in books]))


def _vectors(column: pd.Series) -> np.ndarray:
    return np.stack(column.to_numpy()).astype(np.float64) if len(column) else np.zeros((0, 1))


def search(vectors: DataFrame, queries: DataFrame, k: int = 20, sample: int = SAMPLE, lists: int = LISTS, parts: int = PARTS, codes: int = CODES, block: int = BLOCK) -> DataFrame:
    """``query_id, rank, vec_id, score`` of the ``k`` rows nearest to each query by inner product, from ``(vec_id, embedding)`` tables.

    Every valid row is indexed under its nearest centroid; lists longer than ``block`` are split by a hash of the id, so a hot
    list is many tasks. The k-th best of the sample is a floor that the k best of the table can't be under. A query probes every list
    in which a row may reach it, by the list's largest residual; each (list part, query that probes it) is scored by tables on the codes of the residuals, and every row that may
    be among the k best, by what its own code leaves out, is scored exactly. So no neighbour is lost, whatever the rows look like; how much
    is skipped depends on how far they cluster. Ties go to the smaller id. A row is never its own neighbour. Vectors that are null, zero, of another length than most, or hold null or
    non-finite components take no part, nor do rows without an id. Rows that share an id count once, with the smallest of their vectors in order of
    components. Other columns are ignored. No valid rows: an empty result.
    """
    spark = vectors.sparkSession
    out_schema = "query_id long, vec_id long, score double"
    valid = lambda df: df.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding")).where(F.col("vec_id").isNotNull() & finite_vector(F.col("embedding"))).groupBy("vec_id").agg(F.min("embedding").alias("embedding"))
    rows, asks = materialise(valid(vectors), "vectors"), valid(queries)
    usual = rows.groupBy(F.size("embedding").alias("d")).count().orderBy(F.desc("count"), "d").first()
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    if usual is None:
        return empty
    rows, asks = (x.where(F.size("embedding") == usual.d) for x in (rows, asks))
    picked = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(sample).select("embedding").collect()
    seen = np.array([r.embedding for r in picked], np.float64)
    index = fit(seen, max(lists, math.isqrt(rows.count())), parts, codes, k)
    shared = spark.sparkContext.broadcast((index, seen))  # the sample's bound is this one's

    @F.pandas_udf("list int, radius double")
    def assign(x: pd.Series) -> pd.DataFrame:
        index, x = shared.value[0], _vectors(x)
        own = index.assign(x)
        return pd.DataFrame({"list": own.astype(np.int32), "radius": np.linalg.norm(x - index.centroids[own], axis=1)})

    indexed = materialise(rows.withColumn("at", assign("embedding")).select("vec_id", "embedding", "at.*"), "lists")
    sizes = indexed.groupBy("list").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"), F.max("radius").alias("radius"))
    radii = np.full(len(index.centroids), -np.inf)
    for r in sizes.select("list", "radius").collect():
        radii[r.list] = r.radius
    longest = float((np.linalg.norm(index.centroids, axis=1) + radii).max())
    sizes = sizes.select("list", "blocks")

    @F.pandas_udf("lists array<int>, floor double")
    def probe(x: pd.Series) -> pd.DataFrame:
        """The lists to probe, and a score that 2k rows of the sample beat: no row under it can be among the k best."""
        index, seen = shared.value
        lists, floors = [], []
        for at in range(0, len(x), 256):
            q = _vectors(x[at : at + 256])
            floor = np.full(len(q), -np.inf)
            if len(seen) > 2 * k:
                floor = -np.partition(-(q @ seen.T), 2 * k, axis=1)[:, 2 * k] - SLACK * longest * np.linalg.norm(q, axis=1)
            may = ~(index.bounds(q, radii) < floor[:, None])
            lists += [np.flatnonzero(m).astype(np.int32) for m in may]
            floors.append(floor)
        return pd.DataFrame({"lists": lists, "floor": np.concatenate(floors) if floors else np.zeros(0)})

    # one row a list, and lists are a parameter: this is small whatever the table
    blocked = indexed.join(F.broadcast(sizes), "list").withColumn("block", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int"))
    probing = asks.withColumn("probe", probe("embedding")).select("vec_id", "embedding", F.col("probe.floor").alias("floor"), F.explode("probe.lists").alias("list"))
    probing = probing.join(F.broadcast(sizes), "list").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))

    def scan(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"query_id": np.zeros(0, np.int64), "vec_id": np.zeros(0, np.int64), "score": np.zeros(0)})
        index = shared.value[0]
        left = left.sort_values("vec_id", kind="stable")
        x, ids = _vectors(left["embedding"]), left["vec_id"].to_numpy()
        centre = index.centroids[int(left["list"].iloc[0])]
        code = index.encode(x - centre)
        error = np.linalg.norm(x - centre - index.decode(code, x.shape[1]), axis=1)
        found = []
        for at in range(0, len(right), 256):
            part = right.iloc[at : at + 256]
            q, qid = _vectors(part["embedding"]), part["vec_id"].to_numpy()
            norm = np.linalg.norm(q, axis=1)
            table = index.tables(q)
            near = np.repeat((q @ centre)[:, None], len(x), axis=1)
            for m in range(code.shape[1]):
                near += table[:, m, :][:, code[:, m]]
            same = qid[:, None] == ids[None, :]
            off = norm[:, None] * (error + SLACK * longest)
            cut = part["floor"].to_numpy()
            if len(x) > k:
                least = np.where(same, -np.inf, near - off)
                cut = np.maximum(cut, -np.partition(-least, k - 1, axis=1)[:, k - 1])
            may = ~same & ~(near + off < cut[:, None])
            # rounding depends on a row's place in a matrix product, so that it only picks; what goes on is summed row by row
            rough = np.where(may, q @ x.T, -np.inf)
            if len(x) > k:
                kth = -np.partition(-rough, k - 1, axis=1)[:, k - 1]
                may &= ~(rough < (kth - SLACK * longest * norm)[:, None])
            i, j = np.nonzero(may)
            exact = np.concatenate([np.zeros(0), *(np.einsum("nd,nd->n", q[i[n : n + 65536]], x[j[n : n + 65536]]) for n in range(0, len(i), 65536))])
            order = np.lexsort((ids[j], -exact, i))
            i, j, exact = i[order], j[order], exact[order]
            place = np.arange(len(i)) - np.searchsorted(i, i)
            ok = (place < k) & ~(exact < part["floor"].to_numpy()[i])
            found.append(pd.DataFrame({"query_id": qid[i[ok]], "vec_id": ids[j[ok]], "score": exact[ok]}))
        return pd.concat(found)

    near = blocked.select("list", "block", "vec_id", "embedding").groupBy("list", "block").cogroup(probing.select("list", "block", "vec_id", "embedding", "floor").groupBy("list", "block")).applyInPandas(scan, out_schema)
    # a query has at most k rows from each part it probed; these meet in two steps, so that no array grows with the table
    one = F.struct((-F.col("score")).alias("s"), F.col("vec_id").alias("v"))
    some = near.groupBy("query_id", F.pmod(F.xxhash64("vec_id"), F.lit(MERGES)).alias("_m")).agg(F.slice(F.sort_array(F.collect_list(one)), 1, k).alias("best"))
    best = some.groupBy("query_id").agg(F.slice(F.sort_array(F.flatten(F.collect_list("best"))), 1, k).alias("best"))
    flat = best.select("query_id", F.posexplode("best").alias("rank", "b"))
    return flat.select("query_id", (F.col("rank") + 1).cast("int").alias("rank"), F.col("b.v").alias("vec_id"), (-F.col("b.s")).alias("score"))


def brute_force(vectors: np.ndarray, ids: np.ndarray, asks: np.ndarray, k: int = 20) -> list[np.ndarray]:
    """The ids of each query row's true neighbours, for measuring recall."""
    out = []
    for a in asks:
        s = vectors @ vectors[a]
        order = np.lexsort((ids, -s))
        out.append(ids[order[ids[order] != ids[a]][:k]])
    return out
