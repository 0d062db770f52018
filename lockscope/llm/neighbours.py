"""Approximate nearest neighbours by inner product: robust-pruned directed graphs for each shard.

Rows are dealt into shards by a hash of their id. A shard keeps its vectors in memory, equal ones as one node with its
least ids, in bands of similar length. A band builds a graph over the directions of its vectors: nodes join in batches, a
greedy search for each proposes neighbours, and relaxed-distance pruning keeps diverse ones, backward edges included;
nodes that no walk would reach get an edge from the nearest that one does. Queries then stream through every shard and
walk the graphs by inner product with a beam, longest band first; a band whose longest vector can't reach a query's k-th
best any more is passed over. The best of all shards meet by query. Scores are computed on the original vectors in double
precision.

Inside a band lengths differ little, so that the graph of directions serves inner products as well, and one long vector
among many takes no part in their graph.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lockscope.llm import exchange as X

#: Bytes of vectors that a shard holds at most on average; small tables get FEWEST_SHARDS.
SHARD_BYTES = 4 << 20
FEWEST_SHARDS = 6
BAND = 1.15  # lengths in a band differ by less than this factor
DEGREE = 32
SPARE = 8  # out-edges of a node beyond its degree, for nodes that no walk would reach
BEAM = 96
ALPHA = 1.2
BATCH = 256
ENTRIES = 32  # nodes that a query's walk starts from


class PrunedGraph:
    """Directed graph over the directions of the rows of an array, with batched greedy search."""

    def __init__(self, vectors: np.ndarray, degree: int = DEGREE, beam: int = BEAM, alpha: float = ALPHA, seed: int = 1):
        norm = np.sqrt((vectors * vectors).sum(axis=1))
        self.points = (vectors / norm[:, None]).astype(np.float32)
        self.norm = (norm / norm.max(initial=1e-300)).astype(np.float32)
        n = len(vectors)
        self.degree, self.beam, self.alpha = degree, beam, alpha
        self.edges = np.full((n, degree + SPARE), -1, dtype=np.int32)
        self.count = np.zeros(n, dtype=np.int32)
        if not n:
            return
        center = self.points.mean(axis=0)
        self.entry = int((self.points @ center).argmax())
        order = np.random.default_rng(seed).permutation(n)
        order = np.r_[self.entry, order[order != self.entry]]
        self.starts = order[:ENTRIES].astype(np.int32)
        done, size = 1, 16
        while done < n:
            self._join(order[done : done + size])
            done += size
            size = min(BATCH, 2 * size)
        self._join_up()

    def _distance(self, query: np.ndarray, nodes: np.ndarray, weigh: bool) -> np.ndarray:
        """Distances of each query row to its own row of nodes, -1 infinitely far: squared ones of directions, or, to weigh
        lengths in, what ranks as the inner product does."""
        out = -2 * np.matmul(self.points[nodes], query[:, :, None])[:, :, 0]
        out = out * self.norm[nodes] if weigh else out + 2
        out[nodes < 0] = np.inf
        return out

    def search(self, query: np.ndarray, beam: int, weigh: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """(nodes, distances) of the beam after a greedy walk, nearest first, -1 where it isn't full. A query weighs lengths; so does not the build."""
        q = len(query)
        nodes = np.full((q, beam), -1, dtype=np.int32)
        dist = np.full((q, beam), np.inf, dtype=np.float32)
        seen = np.zeros((q, beam), dtype=bool)
        met = np.zeros((q, len(self.points) + 1), dtype=bool)  # the last place stands for no node
        first = self.starts[:beam] if weigh else np.array([self.entry])
        nodes[:, : len(first)] = first
        met[:, first] = True
        met[:, -1] = True
        dist[:, : len(first)] = self._distance(query, nodes[:, : len(first)], weigh)
        live = np.arange(q)
        while len(live):
            open_ = np.where(seen[live] | (nodes[live] < 0), np.inf, dist[live])
            pick = open_.argmin(axis=1)
            left = np.isfinite(open_[np.arange(len(live)), pick])
            live, pick = live[left], pick[left]
            if not len(live):
                break
            seen[live, pick] = True
            near = self.edges[nodes[live, pick]]
            near[met[live[:, None], near]] = -1
            met[live[:, None], near] = True
            some = (near >= 0).any(axis=1)
            live, near = live[some], near[some]
            if not len(live):
                live = np.arange(q)
                continue
            d = self._distance(query[live], near, weigh)
            all_d = np.concatenate([dist[live], d], axis=1)
            keep = np.argpartition(all_d, beam - 1, axis=1)[:, :beam]
            nodes[live] = np.take_along_axis(np.concatenate([nodes[live], near], axis=1), keep, axis=1)
            dist[live] = np.take_along_axis(all_d, keep, axis=1)
            seen[live] = np.take_along_axis(np.concatenate([seen[live], np.zeros_like(near, dtype=bool)], axis=1), keep, axis=1)
            nodes[live] = np.where(np.isfinite(dist[live]), nodes[live], -1)
            live = np.arange(q)
        order = np.argsort(dist, axis=1, kind="stable")
        return np.take_along_axis(nodes, order, axis=1), np.take_along_axis(dist, order, axis=1)

    def _prune(self, of: np.ndarray, pool: np.ndarray, dist: np.ndarray) -> None:
        """Out-edges of each node from its pool: the nearest, then the nearest that no chosen one is alpha times nearer to."""
        order = np.argsort(dist, axis=1, kind="stable")
        pool, dist = np.take_along_axis(pool, order, axis=1), np.take_along_axis(dist, order, axis=1)
        usable = np.isfinite(dist) & (pool >= 0) & (pool != of[:, None])
        rows = np.arange(len(of))
        chosen = np.full((len(of), self.edges.shape[1]), -1, dtype=np.int32)
        points = self.points[pool]
        for k in range(self.degree):
            at = usable.argmax(axis=1)
            some = usable[rows, at]
            if not some.any():
                break
            chosen[some, k] = pool[rows[some], at[some]]
            p = points[rows, at]
            between = 2 - 2 * np.matmul(points, p[:, :, None])[:, :, 0]
            usable &= ~(some[:, None] & (self.alpha**2 * np.maximum(between, 0) <= dist))
            usable[rows, at] = False
        self.edges[of] = chosen
        self.count[of] = (chosen >= 0).sum(axis=1)

    def _join_up(self) -> None:
        """Every node can be walked to from the entry: one that can't gets an edge from the nearest node found that can, in the spare places."""
        while True:
            seen = np.zeros(len(self.points), dtype=bool)
            front = np.array([self.entry])
            while len(front):
                seen[front] = True
                front = np.unique(self.edges[front])
                front = front[(front >= 0) & ~seen[front]]
            lost = np.flatnonzero(~seen)[: 4 * BATCH]
            if not len(lost):
                return
            pool, _ = self.search(self.points[lost], self.beam)
            for u, near in zip(lost.tolist(), pool.tolist(), strict=True):
                for v in near:
                    if v >= 0 and v != u and self.count[v] < self.edges.shape[1] and seen[v]:
                        self.edges[v, self.count[v]] = u
                        self.count[v] += 1
                        break
                else:
                    self.edges[u, -1] = self.entry  # no room nearby: any node with room serves
                    v = int(np.flatnonzero(seen & (self.count < self.edges.shape[1]))[0])
                    self.edges[v, self.count[v]] = u
                    self.count[v] += 1

    def _join(self, new: np.ndarray) -> None:
        query = self.points[new]
        pool, dist = self.search(query, self.beam)
        # nodes of one batch can't find each other by search
        if len(new) > 1:
            own = 2 - 2 * query @ query.T
            np.fill_diagonal(own, np.inf)
            few = min(8, len(new) - 1)
            at = np.argpartition(own, few - 1, axis=1)[:, :few]
            pool = np.concatenate([pool, new[at].astype(np.int32)], axis=1)
            dist = np.concatenate([dist, np.take_along_axis(own, at, axis=1)], axis=1)
        self._prune(new, pool, dist)
        # backward edges: room first, pruning where there is none
        source = np.repeat(new, self.edges.shape[1]).astype(np.int32)
        target = self.edges[new].ravel()
        source, target = source[target >= 0], target[target >= 0]
        order = np.argsort(target, kind="stable")
        source, target = source[order], target[order]
        first = np.flatnonzero(np.r_[True, target[1:] != target[:-1]]) if len(target) else np.zeros(0, dtype=np.int64)
        ends = np.r_[first[1:], len(target)]
        full = []
        for a, b in zip(first.tolist(), ends.tolist(), strict=True):
            t = int(target[a])
            have = self.edges[t, : self.count[t]]
            add = source[a:b][~np.isin(source[a:b], have)]
            if self.count[t] + len(add) <= self.degree:
                self.edges[t, self.count[t] : self.count[t] + len(add)] = add
                self.count[t] += len(add)
            else:
                full.append((t, np.concatenate([have, add])))
        if full:
            width = max(len(x) for _, x in full)
            pool = np.full((len(full), width), -1, dtype=np.int32)
            for i, (_, x) in enumerate(full):
                pool[i, : len(x)] = x
            of = np.array([t for t, _ in full], dtype=np.int32)
            self._prune(of, pool, self._distance(self.points[of], pool, False))


class Shard:
    """Vectors of one length of array, equal ones as one node with its least ids, in bands of similar norm, longest first."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int):
        order = np.lexsort((ids, *vectors.T[::-1]))
        ids, vectors = ids[order], vectors[order]
        new = np.r_[True, (vectors[1:] != vectors[:-1]).any(axis=1)]
        first = np.flatnonzero(new)
        self.vectors = vectors[first]
        rank = np.arange(len(ids)) - first[np.cumsum(new) - 1]
        keep = rank <= k  # one more than asked, for the query itself may be among them
        self.first = np.r_[0, np.cumsum(np.bincount((np.cumsum(new) - 1)[keep], minlength=len(first)))]
        self.ids = ids[keep]
        with np.errstate(over="ignore"):
            norm = np.sqrt((self.vectors * self.vectors).sum(axis=1))
        norm = np.where(np.isfinite(norm), norm, np.abs(self.vectors).max(axis=1) * np.sqrt(self.vectors.shape[1]))
        band = np.floor(np.log(np.maximum(norm, 1e-300)) / np.log(BAND))
        self.bands = []
        for b in np.unique(band)[::-1]:
            own = np.flatnonzero(band == b)
            # a band of few is compared as a whole
            scale = max(float(norm[own].max()), 1e-300)
            self.bands.append((float(norm[own].max()), own, PrunedGraph(self.vectors[own] / scale) if len(own) > 4 * BEAM else None))

    def query(self, ids: np.ndarray, vectors: np.ndarray, k: int, beam: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(query, id, score) of the k best found for each query."""
        length = np.sqrt((vectors * vectors).sum(axis=1))
        scale = np.abs(vectors).max(axis=1)
        asked = (vectors / scale[:, None]).astype(np.float32)
        worst = np.full(len(ids), -np.inf)
        best: tuple = (np.zeros(0, dtype=np.int64), np.zeros(0, dtype=ids.dtype), np.zeros(0))
        for top, own, graph in self.bands:
            live = np.flatnonzero(length * top * (1 + 1e-9) >= worst)
            if not len(live):
                continue
            if graph is None:
                which, node = np.repeat(live, len(own)), np.tile(own, len(live))
            else:
                nodes, _ = graph.search(asked[live], min(beam, len(own)), weigh=True)
                which, node = np.repeat(live, nodes.shape[1]), nodes.ravel()
                which, node = which[node >= 0], own[node[node >= 0]]
            score = np.einsum("nd,nd->n", vectors[which], self.vectors[node])
            size = (self.first[1:] - self.first[:-1])[node]
            at = np.repeat(self.first[node] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(int(size.sum()))
            which, score, found = np.repeat(which, size), np.repeat(score, size), self.ids[at]
            other = found != ids[which]
            which, found, score = (np.concatenate([a, b[other]]) for a, b in zip(best, (which, found, score), strict=True))
            order = np.lexsort((found, -score, which))
            which, found, score = which[order], found[order], score[order]
            place = np.arange(len(which)) - np.searchsorted(which, which)
            best = tuple(c[place < k] for c in (which, found, score))
            last = place == k - 1
            worst[which[last]] = score[last]
        which, found, score = best
        return ids[which], found, score


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, beam: int = BEAM * 2, shard_bytes: int = SHARD_BYTES, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): for each query row, the k rows of other id with the largest inner product found.

    Ties go to the smaller id. Vectors that are null, zero, or hold a null or non-finite component, and rows without id,
    take no part on either side; vectors only meet those of their length. Rows that repeat an id and vector count once.
    A query finds fewer than k where there are fewer. Other columns are left out.
    """
    usable = lambda df: df.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v")).where(
        "id is not null and v is not null and size(v) > 0 and forall(v, x -> x is not null and not isnan(x) and abs(x) < double('Infinity')) and exists(v, x -> x <> 0)"
    )
    rows = usable(vectors)
    held = rows.agg(F.coalesce(F.sum(8 * F.size("v")), F.lit(0)).alias("n")).first()["n"]
    shards = max(FEWEST_SHARDS, -(-held // shard_bytes))
    placed = rows.select(F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int").alias("part"), F.lit(0).alias("asks"), "id", "v")
    asked = usable(queries).select(F.explode(F.sequence(F.lit(0), F.lit(shards - 1))).alias("part"), F.lit(1).alias("asks"), "id", "v")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        built: dict[int, Shard] | None = None
        for b in batches:
            asks = b.column("asks").to_numpy()
            split = int(np.searchsorted(asks, 1))
            for piece, is_query in ((b.slice(0, split), False), (b.slice(split), True)):
                if not piece.num_rows:
                    continue
                ids, v = piece.column("id").to_numpy(), piece.column("v")
                lengths = np.diff(v.offsets.to_numpy())
                flat = v.flatten().to_numpy()
                begin = np.r_[0, np.cumsum(lengths)]
                if is_query and built is None:
                    built = {}
                    for d, parts in held.items():
                        built[d] = Shard(*(np.concatenate(c) for c in zip(*parts, strict=True)), k)
                    held.clear()
                for d in np.unique(lengths).tolist():
                    own = np.flatnonzero(lengths == d)
                    matrix = flat[begin[own][:, None] + np.arange(d)]
                    if not is_query:
                        held.setdefault(d, []).append((ids[own], matrix))
                    elif d in built:
                        for at in range(0, len(own), 256):
                            q, found, score = built[d].query(ids[own][at : at + 256], matrix[at : at + 256], k, beam)
                            yield pa.record_batch([pa.array(q), pa.array(found), pa.array(score)], names=["query_id", "vec_id", "score"])

    found = X.mapped(placed.unionByName(asked).repartitionById(shards, "part").sortWithinPartitions("asks").select("asks", "id", "v"), run, "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.dropDuplicates(["query_id", "vec_id"]).withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
