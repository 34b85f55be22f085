"""Exact top-k by inner product with M-trees and best-first search.

Inner products become distances in one more dimension: with R the largest norm of all vectors, x gets the component
sqrt(R^2 - |x|^2) and q gets 0, so that |q - x|^2 = |q|^2 + R^2 - 2 <q, x>. Products are sums of integers and exact, and
every distance from a query is taken from one, so that a routing vector's product serves for its own row as well.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sitejoin.llm.common import Scratch, by_value, table

by_value(__name__)

PAGE, TREE_ROWS, QUERY_ROWS, SCALE, EVERY, BEST = 64, 4096, 512, 256, 50, 5
#: Cells that rows are dealt to by their nearest pivot; at most so many rows are drawn as pivots, whatever the input.
PIVOTS = 256
#: Below this product of components and width, double sums of integers are exact.
EXACT = 2.0**52
NOBODY = np.iinfo(np.int64).max


@dataclass
class Node:
    """A page: entries' rows (a leaf's vectors or the routing vectors of children), radii and parent distances."""

    rows: np.ndarray
    to_parent: np.ndarray
    radius: np.ndarray | None = None
    children: list["Node"] | None = None


class MTree:
    """A tree over the rows of an integer matrix, built by nearest pivots; a routing vector is a row of its child."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, limit: float | None = None, page: int = PAGE):
        self.ids, self.x = ids, x.astype(np.float64)
        square = (self.x * self.x).sum(1)
        #: The square of R; trees that share queries share it.
        self.limit = float(square.max(initial=0.0)) if limit is None else limit
        self.points = np.concatenate([self.x, np.sqrt(np.maximum(self.limit - square, 0.0))[:, None]], 1)
        self.page = page
        self.root = self._build(np.arange(len(ids)), None) if len(ids) else None
        #: Inner products of a query and a row that searches have computed.
        self.computed = 0

    def _far(self, rows: np.ndarray, pivot: int | None) -> np.ndarray:
        if pivot is None:
            return np.zeros(len(rows))
        d = self.points[rows] - self.points[pivot]
        return np.sqrt((d * d).sum(1))

    def _build(self, rows: np.ndarray, pivot: int | None) -> Node:
        if len(rows) <= self.page:
            return Node(rows, self._far(rows, pivot))
        n = max(2, min(self.page, -(-len(rows) // self.page)))
        picks = rows[np.linspace(0, len(rows) - 1, n).astype(int)]
        if pivot is not None and pivot not in picks:
            picks[0] = pivot
        p = self.points
        near = (p[rows] @ p[picks].T * -2 + (p[picks] ** 2).sum(1)).argmin(1)
        near[np.searchsorted(rows, picks)] = np.arange(len(picks))
        kids = [(int(v), rows[near == k]) for k, v in enumerate(picks)]
        if max(len(part) for _, part in kids) > len(rows) * 0.9:  # mostly alike: cut evenly
            kids = [(pivot if pivot is not None and pivot in part else int(part[0]), part) for part in np.array_split(rows, n)]
        routing = np.array([v for v, _ in kids])
        radius = np.array([self._far(part, v).max() for v, part in kids])
        return Node(routing, self._far(routing, pivot), radius, [self._build(part, v) for v, part in kids])

    def search(self, queries: np.ndarray, k: int, own: np.ndarray, least: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Scores and ids of each query's ``k`` best rows, ties to the smaller id, without rows of its id ``own``.

        ``least`` are scores that better rows elsewhere have reached already: rows below them may be missing. Missing
        places hold minus infinity. A block of queries goes down the tree together: the page with the smallest lower
        bound of any query is next, and only queries whose own bounds allow it take part.
        """
        m = len(queries)
        score, found = np.full((m, k), -np.inf), np.full((m, k), NOBODY)
        if self.root is None or not m:
            return score, found
        q = queries.astype(np.float64)
        base = (q * q).sum(1) + self.limit
        slack = 1e-6 * (1.0 + base)
        bar = np.full(m, -np.inf) if least is None else least.astype(np.float64).copy()
        reach = lambda w: np.sqrt(np.maximum(base[w] - 2.0 * bar[w], 0.0) + slack[w])
        far = lambda w, s: np.sqrt(np.maximum(base[w][:, None] - 2.0 * s, 0.0))
        everyone = np.arange(m)
        queue = [(0.0, 0, self.root, None, everyone, np.zeros(m), None)]
        n = 0
        while queue:
            _, _, node, pivot, who, low, known = heapq.heappop(queue)
            on = low <= reach(who)
            if not on.any():
                continue
            who = who[on]
            limit = reach(who)[:, None]
            slim = 0.0 if node.radius is None else node.radius
            need = np.ones((len(who), len(node.rows)), bool)
            if pivot is not None:  # what the stored distances rule out is not computed
                known = known[on]
                apart = far(who, known[:, None])
                need = np.abs(apart - node.to_parent) - slim - 1e-6 * (1.0 + apart) <= limit
            some = np.flatnonzero(need.any(1))
            cols = np.flatnonzero(need.any(0))
            if not len(cols):
                continue
            who, need, limit = who[some], need[np.ix_(some, cols)], limit[some]
            rows = node.rows[cols]
            s = np.empty((len(who), len(cols)))
            fresh = np.ones(len(cols), bool) if pivot is None else rows != pivot
            s[:, fresh] = q[who] @ self.x[rows[fresh]].T
            if not fresh.all():
                s[:, ~fresh] = known[some][:, None]
            self.computed += len(who) * int(fresh.sum())
            if node.children is None:
                self._enter(score, found, bar, who, np.where(need & (self.ids[rows] != own[who][:, None]), s, -np.inf), self.ids[rows])
                continue
            d = far(who, s)
            bound = np.maximum(d - node.radius[cols] - 1e-6 * (1.0 + d), 0.0)
            into = need & (bound <= limit)
            for j in np.flatnonzero(into.any(0)).tolist():
                w = np.flatnonzero(into[:, j])
                n += 1
                heapq.heappush(queue, (float(bound[w, j].min()), n, node.children[cols[j]], int(rows[j]), who[w], bound[w, j], s[w, j]))
        return score, found

    @staticmethod
    def _enter(score: np.ndarray, found: np.ndarray, bar: np.ndarray, who: np.ndarray, s: np.ndarray, ids: np.ndarray) -> None:
        """Take a leaf's scores into the best of the queries ``who``; ties to the bar may still win by a smaller id."""
        w = np.flatnonzero((s >= bar[who][:, None]).any(1) & (s > -np.inf).any(1))
        if not len(w):
            return
        own = who[w]
        all_s = np.concatenate([score[own], s[w]], 1)
        all_i = np.concatenate([found[own], np.broadcast_to(ids, (len(w), len(ids)))], 1)
        order = np.lexsort((all_i, -all_s), axis=1)[:, : score.shape[1]]
        score[own], found[own] = np.take_along_axis(all_s, order, 1), np.take_along_axis(all_i, order, 1)
        bar[own] = np.maximum(bar[own], score[own][:, -1])


def _matrix(rows: pd.Series, wide: int) -> np.ndarray:
    """Quantised vectors as one matrix; shorter ones are filled up with zeros."""
    out = np.zeros((len(rows), wide))
    for i, r in enumerate(rows):
        out[i, : len(r)] = r
    return out


def quantised(vectors: DataFrame) -> DataFrame:
    """(vec_id, x): floor(256 * component), rows without null or non-finite values."""
    bad = F.exists("embedding", lambda v: v.isNull() | F.isnan(v) | (F.abs(v) == float("inf")))
    rows = vectors.where("vec_id is not null and embedding is not null").where(~bad)
    scaled = F.transform("embedding", lambda v: F.floor(v.cast("double") * SCALE).cast("double"))
    return rows.select(F.col("vec_id").cast("bigint"), scaled.alias("x"))


class _Cells:
    """Pivots, at most ``PIVOTS`` of them, and the covering radius of each one's cell."""

    def __init__(self, pivots: np.ndarray, limit: float):
        self.pivots, self.limit = pivots, limit
        self.lift = np.sqrt(np.maximum(limit - (pivots * pivots).sum(1), 0.0))
        self.radius = np.zeros(len(pivots))

    def home(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The cell of each row and its distance from the cell's pivot."""
        lift = np.sqrt(np.maximum(self.limit - (x * x).sum(1), 0.0))
        alike = x @ self.pivots.T + lift[:, None] * self.lift
        cell = alike.argmax(1)
        best = alike[np.arange(len(x)), cell]
        return cell, np.sqrt(np.maximum(2.0 * self.limit - 2.0 * best, 0.0)) + 1e-6 * (1.0 + np.sqrt(self.limit))

    def open(self, q: np.ndarray, least: np.ndarray) -> np.ndarray:
        """Whether a cell can hold a row that scores ``least`` or more, for each query and cell."""
        base = (q * q).sum(1) + self.limit
        apart = np.sqrt(np.maximum(base[:, None] - 2.0 * (q @ self.pivots.T), 0.0))
        reach = np.sqrt(np.maximum(base - 2.0 * least, 0.0) + 1e-6 * (1.0 + base))
        return apart - self.radius - 1e-6 * (1.0 + apart) <= reach[:, None]


def top_k(vectors: DataFrame, k: int = BEST, every: int = EVERY, tree_rows: int = TREE_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): for rows whose id is divisible by ``every``, the k best of all other rows.

    Rows are dealt to the cells of their nearest pivots and cut into trees there. Blocks of queries search the trees of
    their own cell first; with the scores reached they go on only to the cells that can still hold better rows. Where
    vectors have no clusters, no bound rules a cell out and every block meets every tree, each row's product being
    computed once. Null ids and vectors with null or non-finite components take no part; rows with the query's own id
    are never its answers; repeated ids answer once for each row and ask once, with their smallest vector. Vectors of
    unequal width, empty ones too, are filled up with zeros. Empty tables give no rows.
    """
    return _top_k(vectors, k, every, tree_rows)[0]


def _top_k(vectors: DataFrame, k: int, every: int, tree_rows: int) -> tuple[DataFrame, DataFrame]:
    """The answers, and the products that each meeting of a block and a tree computed."""
    spark, scratch = vectors.sparkSession, Scratch(vectors.sparkSession)
    x = scratch.table(quantised(vectors), "vectors")
    square = F.aggregate("x", F.lit(0.0), lambda a, v: a + v * v)
    largest = F.coalesce(F.array_max(F.transform("x", lambda v: F.abs(v))), F.lit(0.0))
    n, limit, wide, top = x.agg(F.count("*"), F.max(square), F.max(F.size("x")), F.max(largest)).first()
    if n and top * top * max(1, wide) >= EXACT:
        raise ValueError("components are too large for exact sums")
    wide, limit = max(1, wide or 0), limit or 0.0
    drawn = x.orderBy(F.xxhash64("vec_id", "x"), "vec_id").limit(min(PIVOTS, max(1, -(-n // tree_rows)))).toPandas()
    cells = _Cells(_matrix(drawn["x"], wide), limit)
    if not n:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long"), spark.createDataFrame([], "computed long, pairs long")

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            cell, gap = cells.home(_matrix(b["x"], wide))
            yield b.assign(cell=cell.astype(np.int32), gap=gap)

    rows = scratch.table(x.mapInPandas(deal, "vec_id long, x array<double>, cell int, gap double"), "dealt")
    sizes = rows.groupBy("cell").agg(F.count("*").alias("n"), F.max("gap").alias("radius"), F.count(F.when(F.col("vec_id") % every == 0, 1)).alias("asks"))
    sizes = scratch.table(sizes, "cells")
    for c, r in sizes.select("cell", "radius").collect():  # as many rows as pivots
        cells.radius[c] = r
    trees = sizes.select("cell", F.ceil(F.col("n") / tree_rows).cast("int").alias("trees"), F.ceil(F.col("asks") / QUERY_ROWS).cast("int").alias("blocks"))
    spread = F.xxhash64("vec_id", "x")

    def bundle(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        m = _matrix(part["x"], wide)
        return pd.DataFrame({"cell": [key[0]], "part": [key[1]], "ids": [part["vec_id"].to_numpy(np.int64).tobytes()], "m": [m.tobytes()]})

    shape = "cell int, part int, ids binary, m binary"
    dealt = rows.join(F.broadcast(trees), "cell")
    pages = dealt.select("cell", F.pmod(spread, F.col("trees")).cast("int").alias("part"), "vec_id", "x").groupBy("cell", "part").applyInPandas(bundle, shape)
    pages = scratch.table(pages, "pages")
    asks = dealt.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min(F.struct("x", "cell", "blocks")).alias("a"))
    asks = asks.select("a.cell", F.pmod(F.xxhash64("vec_id"), F.col("a.blocks")).cast("int").alias("part"), "vec_id", F.col("a.x").alias("x"))
    blocks = scratch.table(asks.groupBy("cell", "part").applyInPandas(bundle, shape), "asks").withColumnRenamed("part", "block")

    def meet(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        last, tree = None, None
        for b in batches:
            for cell, part, ids, m, q_ids, q, least in zip(b["cell"], b["part"], b["ids"], b["m"], b["q_ids"], b["q"], b["least"]):
                if (cell, part) != last:
                    tree, last = MTree(np.frombuffer(ids, np.int64), np.frombuffer(m).reshape(-1, wide), limit), (cell, part)
                own, bar, before = np.frombuffer(q_ids, np.int64), np.frombuffer(least), tree.computed
                score, found = tree.search(np.frombuffer(q).reshape(-1, wide), k, own, bar)
                who, place = np.nonzero(score > -np.inf)
                out = {"query_id": own[who], "score": score[who, place].astype(np.int64), "vec_id": found[who, place]}
                yield pd.DataFrame(out).assign(computed=0, pairs=0)
                yield pd.DataFrame({"query_id": [0], "score": [0], "vec_id": [0], "computed": [tree.computed - before], "pairs": [len(own) * len(tree.ids)]})

    total = int(trees.agg(F.sum("trees")).first()[0])
    answer = "query_id long, score long, vec_id long, computed long, pairs long"

    def searched(blocks: DataFrame, name: str) -> DataFrame:
        """Answers of blocks (cell, q_ids, q, least) in all trees of their cell, and rows of counts (pairs > 0)."""
        copied = blocks.join(F.broadcast(trees), "cell").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("trees") - 1)))
        copied = copied.select("cell", "part", "q_ids", "q", "least")
        # As many tasks as trees, however few bytes they hold; a merge keeps the blocks of one tree together.
        met = pages.repartition(total, "cell", "part").hint("merge").join(copied.repartition(total, "cell", "part"), ["cell", "part"])
        return scratch.table(met.mapInPandas(meet, answer), name)

    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = lambda found: found.where("pairs = 0").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    lowest = F.udf(lambda n: np.full(n, -np.inf).tobytes(), "binary")
    none = blocks.select("cell", F.col("ids").alias("q_ids"), F.col("m").alias("q"), lowest((F.length("ids") / 8).cast("int")).alias("least"))
    first = searched(none, "first")
    bars = best(first).groupBy("query_id").agg(F.when(F.count("*") == k, F.min("score")).alias("bar"))

    def onward(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        q, ids = _matrix(part["x"], wide), part["vec_id"].to_numpy(np.int64)
        least = part["bar"].to_numpy(np.float64, na_value=-np.inf)
        least[np.isnan(least)] = -np.inf
        go = cells.open(q, least)
        go[:, key[0]] = False
        kept = [(c, w) for c in range(go.shape[1]) if len(w := np.flatnonzero(go[:, c]))]
        out = [(c, ids[w].tobytes(), q[w].tobytes(), least[w].tobytes()) for c, w in kept]
        return pd.DataFrame(out, columns=["cell", "q_ids", "q", "least"])

    again = asks.join(bars.withColumnRenamed("query_id", "vec_id"), "vec_id", "left")
    second = searched(again.groupBy("cell", "part").applyInPandas(onward, "cell int, q_ids binary, q binary, least binary"), "second")
    both = first.unionByName(second)
    answers = table(best(both).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score"), "answers")
    counts = table(both.where("pairs > 0").agg(F.sum("computed").alias("computed"), F.sum("pairs").alias("pairs")), "counts")
    scratch.drop()
    return answers, counts
