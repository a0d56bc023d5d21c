"""Embedding near-duplicates: exact threshold pairs by dual traversal of cover trees."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import finite_vector, materialise
from .components import components

#: Distinct vectors that one tree holds; labels with more are split into blocks, and every pair of blocks is a task.
BLOCK = 2048
#: Below so many rows a node is compared row by row.
LEAF = 48
#: Added to every bound, so that rounding can't prune a pair that the exact cosine keeps.
SLACK = 1e-6


@dataclass
class Node:
    rows: np.ndarray
    centre: int
    radius: float  # the farthest of its rows from the centre
    children: list[Node] = field(default_factory=list)


class CoverTree:
    """Nested levels over unit vectors: the centres of a node's children lie more than half its level's radius apart
    and each of its rows within that half radius of one of them."""

    def __init__(self, x: np.ndarray, leaf: int = LEAF) -> None:
        self.x, self.leaf = x, leaf
        self.root = self._grow(np.arange(len(x)), 2.0) if len(x) else None

    def _node(self, rows: np.ndarray, distance: np.ndarray) -> Node:
        return Node(rows, int(rows[0]), float(distance.max(initial=0.0)))

    def _grow(self, rows: np.ndarray, level: float) -> Node:
        root = self._node(rows, _distance(self.x[rows], self.x[rows[0]]))
        stack = [(root, level)]
        while stack:
            node, level = stack.pop()
            if len(node.rows) <= self.leaf or node.radius == 0.0:
                continue
            while level / 2 >= node.radius:
                level /= 2
            node.children = self._net(node.rows, level / 2)
            stack += [(child, level / 2) for child in node.children]
        return root

    def _net(self, rows: np.ndarray, radius: float) -> list[Node]:
        """Greedy net: the first row that's left becomes a centre and takes the rows within ``radius``.

        Candidates come in runs: one product gives their distances to all rows that are left, so that a crowd of
        lone rows costs products, not a pass each.
        """
        out: list[Node] = []
        while len(rows):
            run = rows[:128]
            d = _distances(self.x[run], self.x[rows])
            free = np.ones(len(rows), bool)
            for i in range(len(run)):
                if free[i]:
                    own = free & (d[i] <= radius)
                    own[i] = True
                    free &= ~own
                    at = np.flatnonzero(own)
                    at = np.concatenate(([i], at[at != i]))
                    out.append(self._node(rows[at], d[i][at]))
            rows = rows[free]
        return out


def _distance(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (x @ y)))


def _distances(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (x @ y.T)))


def close_blocks(a: CoverTree, b: CoverTree, cosine: float) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray | None]]:
    """Row sets of both trees with the mask of pairs that may reach ``cosine``, or None where all do for certain.

    A pair of nodes is dropped where the centres' distance less both covering radii exceeds the threshold's distance, and
    taken whole where the distance with both radii stays below it. Of one tree with itself each pair comes once, in one order
    or the other, but a leaf with itself in both.
    """
    if a.root is None or b.root is None:
        return
    reach = math.sqrt(max(0.0, 2.0 - 2.0 * cosine)) + SLACK
    inner = reach - 12 * SLACK
    same = a is b
    stack = [(a.root, b.root)]
    while stack:
        p, q = stack.pop()
        apart = 0.0 if p is q else float(_distance(b.x[[q.centre]], a.x[p.centre])[0])
        if apart + p.radius + q.radius <= inner:
            yield p.rows, q.rows, None
            continue
        if p is q and same and p.children:
            stack += [(c, c) for c in p.children]
            centre = a.x[[c.centre for c in p.children]]
            radius = np.array([c.radius for c in p.children])
            for at in range(0, len(centre), 512):
                d = _distances(centre[at : at + 512], centre)
                i, j = np.nonzero(d <= radius[at : at + 512, None] + radius[None, :] + reach)
                stack += [(p.children[at + x], p.children[y]) for x, y in zip(i, j, strict=True) if at + x < y]
            continue
        split_p = bool(p.children) and (not q.children or p.radius >= q.radius)
        if not p.children and not q.children:
            c = a.x[p.rows] @ b.x[q.rows].T
            hit = c >= cosine - SLACK
            if hit.any():
                yield p.rows, q.rows, hit
            continue
        one, other, tree, across = (p, q, a, b) if split_p else (q, p, b, a)
        d = _distance(tree.x[[c.centre for c in one.children]], across.x[other.centre])
        near = np.flatnonzero(d <= np.array([c.radius for c in one.children]) + other.radius + reach)
        stack += [(one.children[i], other) if split_p else (other, one.children[i]) for i in near]


def exact_cosine(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Row by row in double precision, from the vectors as given."""
    return np.einsum("nd,nd->n", x, y) / (np.sqrt(np.einsum("nd,nd->n", x, x)) * np.sqrt(np.einsum("nd,nd->n", y, y)))


def link_block(x: np.ndarray, weight: np.ndarray, own: np.ndarray, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """Weights linked to each row, and each row's root: the smallest row that links inside the block reach.

    ``own`` has the block's two sides as 0 and 1; with both, only pairs across count.
    """
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    sides = [np.flatnonzero(own == s) for s in (0, 1) if (own == s).any()]
    trees = [CoverTree(unit[s]) for s in sides]
    links, root = np.zeros(len(x), np.int64), np.arange(len(x))

    def top(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for p, q, hit in close_blocks(trees[0], trees[-1], cosine):
        if hit is None:
            u, v = sides[0][p], sides[-1][q]
            links[u] += weight[v].sum()
            if p is q:
                links[u] -= weight[u]
            else:
                links[v] += weight[u].sum()
            for m in map(top, [*u.tolist(), *v.tolist()]):
                n = top(int(u[0]))
                root[max(m, n)] = min(m, n)
            continue
        i, j = np.nonzero(hit)
        u, v = sides[0][p[i]], sides[-1][q[j]]
        if len(trees) == 1:
            keep = u < v if p is q else u != v
            u, v = u[keep], v[keep]
        for at in range(0, len(u), 20_000):
            s, t = u[at : at + 20_000], v[at : at + 20_000]
            ok = exact_cosine(x[s], x[t]) >= cosine
            s, t = s[ok], t[ok]
            np.add.at(links, s, weight[t])
            np.add.at(links, t, weight[s])
            for m, n in zip(s.tolist(), t.tolist(), strict=True):
                m, n = top(m), top(n)
                if m != n:
                    root[max(m, n)] = min(m, n)
    return links, np.array([top(i) for i in range(len(x))], np.int64)


def near_duplicates(vectors: DataFrame, cosine: float = 0.93, block: int = BLOCK) -> DataFrame:
    """``vec_id, n_links, component_id, kept`` for every row of ``vectors(vec_id, embedding, label)``.

    Equal vectors of a label collapse to one with a weight. A label's distinct vectors are dealt into blocks of about ``block`` by a
    hash; each block, and each pair of blocks, is one task that walks their cover trees against each other
    and returns counts and a spanning forest, never the pairs. Components come from the forests.

    Vectors without a label, null, zero, or with null or non-finite components link with nothing, and so do rows
    without an id (null component, kept). Vectors of different lengths don't link. Repeated rows are copies, and count as links.
    """
    all_rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("embedding"), "label")
    valid = all_rows.where(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & finite_vector(F.col("embedding")))
    keyed = valid.withColumn("class_key", F.sha2(F.transform("embedding", lambda v: v + F.lit(0.0)).cast("string"), 256))
    classes = materialise(keyed.groupBy("label", "class_key").agg(F.min("vec_id").alias("rep"), F.count("*").alias("weight"), F.first("embedding").alias("embedding")), "classes")
    sized = classes.withColumn("dim", F.size("embedding"))
    count = sized.groupBy("label", "dim").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    spot = sized.join(count, ["label", "dim"]).withColumn("at", F.pmod(F.xxhash64("rep", F.lit(9)), F.col("blocks")).cast("int"))
    spot = spot.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tiles = spot.select("label", "dim", F.least("at", "other").alias("i"), F.greatest("at", "other").alias("j"), (F.col("at") > F.col("other")).cast("int").alias("side"), "rep", "weight", "class_key", "embedding")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["rep", "class_key"], kind="stable")
        x = np.stack(pdf["embedding"].to_numpy()).astype(np.float64)
        rep = pdf["rep"].to_numpy()
        links, root = link_block(x, pdf["weight"].to_numpy(np.int64), pdf["side"].to_numpy(), cosine)
        return pd.DataFrame({"label": pdf["label"].to_numpy(), "class_key": pdf["class_key"].to_numpy(), "rep": rep, "links": links, "root": rep[root]})

    label_type = vectors.schema["label"].dataType.simpleString()
    found = tiles.groupBy("label", "dim", "i", "j").applyInPandas(run, f"label {label_type}, class_key string, rep long, links long, root long")
    found = materialise(found, "tiles")
    labels = components(found.where("rep <> root").select(F.col("rep").alias("u"), F.col("root").alias("v")))
    links = found.groupBy("label", "class_key").agg(F.sum("links").alias("links"))
    by_class = classes.select("label", "class_key", "rep", "weight").join(links, ["label", "class_key"]).join(labels.withColumnRenamed("node", "rep"), "rep", "left")
    by_class = by_class.select("label", "class_key", (F.col("links") + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component"))
    linked = keyed.select("vec_id", "label", "class_key").join(by_class, ["label", "class_key"]).select("vec_id", "n_links", F.col("component").alias("component_id"))
    alone = all_rows.where(~(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & finite_vector(F.col("embedding")))).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
