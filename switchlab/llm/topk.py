"""Exact top-k search by no-random-access aggregation (operator 6).

The lists are a block's vectors sorted by each component. A query reads each list
from the end that its sign favours, all lists in step, deeper and deeper. What
has been read of a vector counts exactly; an unread component lies between the
list's far end and the last value read, which gives a vector that has been seen a
lower and an upper score bound, and all unseen ones one upper bound together, the
threshold. A query stops reading as soon as neither the threshold nor the upper
bound of an outsider reaches the k-th lower bound; the scores of the few that may
still be among the best are then resolved. A query that reads to the end has
exact scores from its reading alone.

Reading is done for all queries of a tile together: a step's entries of all lists
are a sparse copy of the tile, and one product with the queries adds them up.
Upper bounds are made for queries whose threshold allows a stop, no others.
How deep a query reads depends on the data: lists with a few large values stop
early (``Found.depth`` tells where); vectors whose components are all alike are
read to the end, since no bound of this kind can tell them apart earlier.

Plan: a stated query set against all rows, in tiles: vectors are dealt to
``vector_tile`` slots and queries to ``query_tile`` slots; each tile meets in one
cogrouped task of bounded size, sorts its lists once, gives its k best a query,
and a ranked window merges tiles. Queries are never broadcast or collected.

Defined cases: vectors that are null or hold null or non-finite components, and
null ids, take no part; each row with a divisible id is a query of its own, and
only that row is left out of its candidates, so rows that share its id are found;
ties go to the smaller id; empty vectors score 0; vectors of another length than
the query are no candidates; an empty table gives no row. Integer scores stay
exact: blocks whose products could pass 2**53 are scored in Python integers, and
a score beyond 64 bits is an error.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Shares of the lists at which reading pauses and bounds are looked at.
DEPTHS = (1 / 64, 1 / 8, 1 / 2)


class Lists:
    """The sorted lists of a tile: ``rank`` is each vector's place in each list, from the small end."""

    def __init__(self, v: np.ndarray):
        self.v, self.n = v, len(v)
        order = np.argsort(v, axis=0, kind="stable")
        self.sorted = np.take_along_axis(v, order, axis=0)
        self.rank = np.empty_like(order)
        np.put_along_axis(self.rank, order, np.arange(self.n)[:, None], axis=0)

    def steps(self, depths: tuple[float, ...], k: int) -> Iterator[tuple[int, int]]:
        """Ranges of places read in one go, the last ending with the lists."""
        done = 0
        for depth in [*depths, 1.0]:
            to = min(self.n, max(k + 1, math.ceil(self.n * depth)))
            if to > done:
                yield done, to
                done = to

    def read(self, begin: int, end: int) -> tuple[np.ndarray, np.ndarray]:
        """The entries at places ``begin`` to ``end`` from the large and from the small end; 0 elsewhere."""
        top = (self.rank < self.n - begin) & (self.rank >= self.n - end)
        low = (self.rank >= begin) & (self.rank < end)
        return self.v * top, self.v * low


@dataclass
class Found:
    """The rows that may be among a query's best, their scores where reading has told them all, and the places read a list."""

    at: np.ndarray
    scores: np.ndarray | None
    depth: int


def nra(queries: np.ndarray, own: np.ndarray, lists: Lists, k: int, depths: tuple[float, ...] = DEPTHS) -> list[Found]:
    """What each query's reading leaves; ``own``: the query's row in the tile, or -1."""
    out: list[Found | None] = [None] * len(queries)
    live = np.arange(len(queries))
    up, down = np.maximum(queries, 0), np.minimum(queries, 0)
    total = np.zeros((len(queries), lists.n))
    for begin, end in lists.steps(depths, k):
        top, low = lists.read(begin, end)
        total += up[live] @ top.T + down[live] @ low.T
        if end == lists.n:  # all is read: sums are scores
            for i, q in enumerate(live):
                at = np.delete(np.arange(lists.n), own[q]) if own[q] >= 0 else np.arange(lists.n)
                out[q] = Found(at, total[i][at], end)
            break
        last = lists.sorted[lists.n - end], lists.sorted[end - 1]  # last values read from either end
        far = lists.sorted[0], lists.sorted[-1]
        threshold = up[live] @ last[0] + down[live] @ last[1]
        unread = lists.rank < lists.n - end, lists.rank >= end
        lower = total + up[live] @ (unread[0] * far[0]).T + down[live] @ (unread[1] * far[1]).T
        mine = own[live] >= 0
        lower[np.nonzero(mine)[0], own[live][mine]] = -np.inf
        kth = np.partition(lower, lists.n - k, axis=1)[:, lists.n - k]
        maybe = np.nonzero(threshold < kth)[0]  # no unseen vector qualifies
        if not len(maybe):
            continue
        upper = total[maybe] + up[live[maybe]] @ (unread[0] * last[0]).T + down[live[maybe]] @ (unread[1] * last[1]).T
        open_ = upper >= kth[maybe, None]
        for row, m in enumerate(maybe):
            if own[live[m]] >= 0:
                open_[row, own[live[m]]] = False
        stop = open_.sum(axis=1) <= 4 * k  # the few that are left are resolved
        for row in np.nonzero(stop)[0]:
            out[live[maybe[row]]] = Found(np.nonzero(open_[row])[0], None, end)
        stay = np.ones(len(live), bool)
        stay[maybe[stop]] = False
        live, total = live[stay], total[stay]
        if not len(live):
            break
    return out  # type: ignore[return-value]


def best(queries: np.ndarray, q_rows: np.ndarray, vectors: np.ndarray, v_rows: np.ndarray, v_ids: np.ndarray, k: int, block: int = 256) -> list[tuple[int, int, int]]:
    """(query, vector, score) of the k best vectors of each query but its own row; arrays of whole numbers."""
    n = len(vectors)
    if not n or not len(queries):
        return []
    biggest = float(np.abs(queries).max(initial=0)) * float(np.abs(vectors).max(initial=0)) * max(1, vectors.shape[1])
    place = {int(r): i for i, r in enumerate(v_rows)}
    own = np.array([place.get(int(r), -1) for r in q_rows])
    whole = biggest < 2.0**53
    lists = Lists(vectors) if whole and n > k + 1 else None
    out = []
    for s in range(0, len(queries), block):
        q, mine = queries[s : s + block], own[s : s + block]
        found = nra(q, mine, lists, k) if lists else [Found(np.array([j for j in range(n) if j != o], np.int64), None, n) for o in mine]
        for i, f in enumerate(found):
            at, scores = f.at, f.scores
            if scores is None:
                scores = vectors[at] @ q[i] if whole else np.array([sum(int(a) * int(b) for a, b in zip(q[i], vectors[j], strict=True)) for j in at], object)
            order = np.lexsort((v_ids[at], -scores))[:k] if whole else sorted(range(len(at)), key=lambda j: (-scores[j], v_ids[at[j]]))[:k]
            for j in order:
                score = int(scores[j])
                if abs(score) >= 1 << 63:
                    raise OverflowError("a score does not fit 64 bits")
                out.append((s + i, int(at[j]), score))
    return out


def whole_numbers(embedding: F.Column, scale: int = 256) -> F.Column:
    return F.transform(embedding, lambda x: F.floor(x.cast("double") * scale).cast("double"))


def _blocks(pdf: pd.DataFrame) -> dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Vectors by length: rows, ids and matrix."""
    if not len(pdf):
        return {}
    sizes = pdf["v"].map(len).to_numpy()
    row, ids = pdf["row"].to_numpy(), pdf["id"].to_numpy()
    return {int(s): (row[sizes == s], ids[sizes == s], np.stack(pdf["v"].to_numpy()[sizes == s]) if s else np.zeros(((sizes == s).sum(), 0))) for s in np.unique(sizes)}


def _tile(k: int) -> object:
    def run(key: tuple, vectors: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        rows: list[tuple[int, int, int, int]] = []
        have = _blocks(vectors)
        for size, (q_rows, q_ids, q) in _blocks(queries).items():
            if size in have:
                v_rows, v_ids, v = have[size]
                rows += [(int(q_rows[i]), int(q_ids[i]), int(v_ids[j]), score) for i, j, score in best(q, q_rows, v, v_rows, v_ids, k)]
        return pd.DataFrame(rows, columns=["query", "query_id", "vec_id", "score"]).astype("int64")

    return run


def search(vectors: DataFrame, every: int = 50, k: int = 5, vector_tile: int = 4096, query_tile: int = 1024) -> DataFrame:
    """query_id, rank, vec_id, score: the k best of all other rows for each row whose vec_id is divisible by ``every``."""
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < math.inf))
    src = vectors.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & finite)
    src = src.select(F.monotonically_increasing_id().alias("row"), F.col("vec_id").cast("long").alias("id"), whole_numbers(F.col("embedding")).alias("v"))
    counts = src.agg(F.count("*").alias("n"), F.sum((F.col("id") % every == 0).cast("long")).alias("q")).first()
    nv, nq = max(1, -(-counts["n"] // vector_tile)), max(1, -(-(counts["q"] or 0) // query_tile))
    slot = lambda m, salt: F.pmod(F.xxhash64("row", F.lit(salt)), F.lit(m)).cast("int")
    # slots go by row, so copies of an id or a vector stay even
    left = src.withColumn("i", slot(nv, 1)).withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(nq - 1))))
    right = src.filter(F.col("id") % every == 0).withColumn("j", slot(nq, 2)).withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(nv - 1))))
    tiles = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(_tile(k), "query long, query_id long, vec_id long, score long")
    order = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
    return tiles.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
