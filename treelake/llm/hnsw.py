"""Approximate nearest neighbours by one small-world graph per shard.

Equal vectors are one node, which stands for its smallest ids. A coarse k-means on a
bounded sample cuts the space into cells of about SHARD_ROWS vectors; a large cell is
dealt to several shards by a hash. Each shard's hierarchical navigable small-world graph
is stored as flat neighbour arrays: nodes are numbered by falling level, so a layer's
nodes are a prefix and its links one int32 matrix. A batch of new nodes is linked to a
diverse choice of the nearest nodes before them and among them, and the links back are
pruned alike. The walk of a search is numpy over many queries at once.

A query visits the shards of its nearest cells alone. How many cells is measured: some
vectors are searched by brute force over all rows, and the number is the least whose cells
hold COVERED of what was found. On vectors without clusters that is most cells, on
clustered ones a few. Queries go to shards, in blocks; the shards' results are scored anew
in double precision on the original vectors and merged.

The measure is the largest inner product. For it, vectors get one more component that
makes their norms equal, so that nearness is Euclidean.

Results: vectors that are null, empty, zero, or hold null or non-finite components take
no part; neither does a row without an id. Vectors meet only vectors of their own
length. Ties go to the smaller id, equal vectors included. A query's own id is no
candidate. Rows of one id are separate candidates; queries of one id are answered each
for itself, but once if their vectors are equal too. An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stage, usable_vector

#: Vectors in a shard, about; queries in a block, about.
SHARD_ROWS = 8192
BLOCK_ROWS = 8192
#: Most cells of the coarse cut, and rows of the sample it is fitted on (64 a cell, at most).
MAX_CELLS = 4096
SAMPLE_ROWS = 1 << 17
#: Lengths of vectors that get cells of their own; rarer ones have one cell.
MAX_DIMS = 8
#: Vectors whose neighbours are found by brute force, and the share of them that the visited cells must hold.
PROBES = 128
COVERED = 0.98
#: Rows of the tables of cells and shards (a few integers each) that are broadcast.
MAX_BROADCAST = 100_000


@dataclass(frozen=True)
class Settings:
    links: int = 16
    build_width: int = 48
    search_width: int = 96
    batch: int = 512
    #: Smallest ids that are kept of equal vectors: more than any k.
    ties: int = 101


def _width(s: Settings, layer: int) -> int:
    """Room in a node's list: one measure of links more than it is pruned to."""
    return 3 * s.links if layer == 0 else 2 * s.links


class Graph:
    """A small-world graph over the rows of x; near means small Euclidean distance."""

    def __init__(self, x: np.ndarray, order_seed: np.ndarray, s: Settings) -> None:
        n = len(x)
        unit = (order_seed.astype(np.float64) + 0.5) / 2.0**32
        level = np.minimum((-np.log(unit) / np.log(s.links)).astype(np.int64), 12)
        self.order = np.lexsort((order_seed, -level))
        self.x = np.ascontiguousarray(x[self.order], np.float32)
        self.half = 0.5 * np.einsum("ij,ij->i", self.x, self.x)
        level = level[self.order]
        self.top = int(level[0]) if n else 0
        self.size = [int((level >= i).sum()) for i in range(self.top + 1)]
        self.links = [np.full((k, _width(s, i)), -1, np.int32) for i, k in enumerate(self.size)]
        self.s = s
        done = 1
        while done < n:
            stop = min(n, done + max(1, min(s.batch, done)), *(k for k in self.size if k > done))
            self._insert(done, stop, int(level[done]))
            done = stop

    def _far(self, q: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """A score that falls with nearness: half the squared distance, less a constant of each query."""
        return self.half[ids] - np.einsum("qd,qkd->qk", q, self.x[ids])

    def _layer(self, q: np.ndarray, entry: np.ndarray, layer: int, width: int, limit: int) -> tuple[np.ndarray, np.ndarray]:
        """The width nearest that a best-first walk finds among the first limit nodes of a layer, nearest first."""
        links, m = self.links[layer], len(q)
        seen = np.zeros((m, limit), bool)
        mark = np.zeros((m, limit), np.int16)
        rows = np.arange(m)[:, None]
        ids = np.full((m, width), -1, np.int64)
        far = np.full((m, width), np.inf, np.float32)
        first = entry[:, :width]
        ids[:, : first.shape[1]] = first
        far[:, : first.shape[1]] = np.where(first >= 0, self._far(q, np.maximum(first, 0)), np.inf)
        seen[np.broadcast_to(rows, first.shape)[first >= 0], first[first >= 0]] = True
        closed = np.zeros((m, width), bool)
        step = 1 if width == 1 else 8
        live = np.arange(m)
        while len(live):
            key = np.where(closed[live], np.inf, far[live])
            pick = np.argpartition(key, min(step, width) - 1, axis=1)[:, :step] if width > step else np.argsort(key, axis=1)[:, :step]
            some = np.take_along_axis(key, pick, 1)
            ok = np.isfinite(some)
            going = ok.any(axis=1)
            live, pick, ok = live[going], pick[going], ok[going]
            if not len(live):
                break
            closed[live[:, None], pick] = True
            node = np.where(ok, ids[live[:, None], pick], 0)
            near = links[node].astype(np.int64)
            near = np.where(ok[:, :, None], near, -1).reshape(len(live), -1)
            good = (near >= 0) & (near < limit)
            near = np.where(good, near, 0)
            good &= ~seen[live[:, None], near]
            # of repeats within a row, the last writer stays
            place = np.broadcast_to(np.arange(near.shape[1], dtype=np.int16), near.shape)
            r, c = np.nonzero(good)
            mark[live[r], near[r, c]] = c
            good[r, c] = mark[live[r], near[r, c]] == place[r, c]
            r, c = np.nonzero(good)
            seen[live[r], near[r, c]] = True
            score = np.full(near.shape, np.inf, np.float32)
            score[r, c] = self.half[near[r, c]] - np.einsum("kd,kd->k", q[live[r]], self.x[near[r, c]])
            all_far = np.concatenate([far[live], score], axis=1)
            keep = np.argpartition(all_far, width - 1, axis=1)[:, :width]
            far[live] = np.take_along_axis(all_far, keep, 1)
            ids[live] = np.take_along_axis(np.concatenate([ids[live], np.where(good, near, -1)], axis=1), keep, 1)
            closed[live] = np.take_along_axis(np.concatenate([closed[live], np.zeros(near.shape, bool)], axis=1), keep, 1)
        order = np.argsort(far, axis=1, kind="stable")
        return np.take_along_axis(np.where(np.isfinite(far), ids, -1), order, 1), np.take_along_axis(far, order, 1)

    def _choose(self, centre: np.ndarray, ids: np.ndarray, most: int) -> np.ndarray:
        """Of each row's candidates (nearest first, -1: none) those nearer to the centre than to any chosen before; filled up by the nearest others."""
        m, k = ids.shape
        safe = np.maximum(ids, 0)
        x = self.x[safe]
        own = np.where(ids >= 0, ((x - centre[:, None, :]) ** 2).sum(2), np.inf)
        square = 2 * self.half[safe]
        between = square[:, :, None] + square[:, None, :] - 2 * np.matmul(x, x.transpose(0, 2, 1))
        chosen = np.zeros((m, k), bool)
        nearest = np.full((m, k), np.inf, np.float32)
        for j in range(k):
            take = (ids[:, j] >= 0) & (own[:, j] < nearest[:, j]) & (chosen.sum(1) < most)
            chosen[:, j] = take
            nearest = np.where(take[:, None], np.minimum(nearest, between[:, :, j]), nearest)
        rank = np.where(ids < 0, 2, np.where(chosen, 0, 1)) * k + np.arange(k)
        pick = np.argsort(rank, axis=1)[:, :most]
        return np.take_along_axis(ids, pick, 1)

    def _insert(self, lo: int, hi: int, level: int) -> None:
        """Link the nodes lo to hi to a diverse choice of the nearest nodes before them and among them.

        A shard is small, so one matrix product finds the nearest exactly, and faster than
        walks through the graph would.
        """
        q = self.x[lo:hi]
        for layer in range(min(self.top, level), -1, -1):
            limit = min(hi, self.size[layer])
            far = self.half[None, :limit] - q @ self.x[:limit].T
            far[np.arange(hi - lo), np.arange(lo, hi)] = np.inf
            width = min(self.s.build_width, limit - 1)
            if width <= 0:
                continue
            near = np.argpartition(far, width - 1, axis=1)[:, :width]
            score = np.take_along_axis(far, near, 1)
            near = np.take_along_axis(near, np.argsort(score, axis=1, kind="stable"), 1)
            chosen = self._choose(q, near, self.s.links)
            self.links[layer][lo:hi, : chosen.shape[1]] = chosen
            self._link_back(layer, np.arange(lo, hi), chosen)

    def _link_back(self, layer: int, new: np.ndarray, chosen: np.ndarray) -> None:
        """Add new nodes to the lists of their neighbours; a list that overflows is pruned by a third or half, so seldom."""
        most = self.links[layer].shape[1]
        least = most - self.s.links
        src, dst = np.repeat(new, chosen.shape[1]), chosen.reshape(-1).astype(np.int64)
        src, dst = src[dst >= 0], dst[dst >= 0]
        far = ((self.x[src] - self.x[dst]) ** 2).sum(1)
        order = np.lexsort((far, dst))
        src, dst, far = src[order], dst[order], far[order]
        heads = np.flatnonzero(np.diff(dst, prepend=-1))
        place = np.arange(len(dst)) - np.repeat(heads, np.diff(np.append(heads, len(dst))))
        ok = place < most
        targets = dst[heads]
        row = np.searchsorted(targets, dst)
        extra = np.full((len(targets), most), -1, np.int64)
        extra[row[ok], place[ok]] = src[ok]
        old = self.links[layer][targets].astype(np.int64)
        extra = np.where((extra[:, :, None] == old[:, None, :]).any(2), -1, extra)
        used, add = (old >= 0).sum(1), (extra >= 0).sum(1)
        room = used + add <= most
        both = np.concatenate([old, extra], axis=1)
        tight = np.argsort(both < 0, axis=1, kind="stable")
        self.links[layer][targets[room]] = np.take_along_axis(both, tight, 1)[room, :most]
        full = np.flatnonzero(~room)
        for i in range(0, len(full), 1024):
            t = full[i : i + 1024]
            cand = both[t]
            d = np.where(cand >= 0, ((self.x[np.maximum(cand, 0)] - self.x[targets[t]][:, None, :]) ** 2).sum(2), np.inf)
            cand = np.take_along_axis(cand, np.argsort(d, axis=1, kind="stable"), 1)
            self.links[layer][targets[t], least:] = -1
            self.links[layer][targets[t], :least] = self._choose(self.x[targets[t]], cand, least)

    def search(self, q: np.ndarray, width: int) -> np.ndarray:
        """Positions (in the rows given at building) of the nearest found, nearest first; -1: none."""
        q = np.ascontiguousarray(q, np.float32)
        entry = np.zeros((len(q), 1), np.int64)
        for layer in range(self.top, 0, -1):
            entry = self._layer(q, entry, layer, 1, self.size[layer])[0]
        ids = self._layer(q, entry, 0, width, self.size[0])[0]
        return np.where(ids >= 0, self.order[np.maximum(ids, 0)], -1)

    # flat form

    def pack(self) -> dict[str, bytes]:
        return {"order": self.order.astype(np.int32).tobytes(), "links": b"".join(x.tobytes() for x in self.links), "sizes": np.array(self.size, np.int64).tobytes()}

    @staticmethod
    def unpack(row, x: np.ndarray, s: Settings) -> Graph:
        """The graph of a packed row over the rows x it was built of."""
        g = Graph.__new__(Graph)
        g.s, g.order = s, np.frombuffer(row["order"], np.int32).astype(np.int64)
        g.x = np.ascontiguousarray(x[g.order], np.float32)
        g.half = 0.5 * np.einsum("ij,ij->i", g.x, g.x)
        g.size = np.frombuffer(row["sizes"], np.int64).tolist()
        g.top, g.links, flat, at = len(g.size) - 1, [], np.frombuffer(row["links"], np.int32), 0
        for i, k in enumerate(g.size):
            width = _width(s, i)
            g.links.append(flat[at : at + k * width].reshape(k, width))
            at += k * width
        return g


def _even(x: np.ndarray, norm: float) -> np.ndarray:
    """Rows with one more component, which makes their norms equal."""
    return np.column_stack([x, np.sqrt(np.maximum(norm * norm - np.einsum("ij,ij->i", x, x), 0))])


def usable(vectors: DataFrame, key: str, vector: str) -> DataFrame:
    """Rows (id, v array<double>, dim) whose vectors can take part."""
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v")).where("id is not null and v is not null")
    return rows.where(usable_vector("v")).withColumn("dim", F.size("v"))


# --- cells -------------------------------------------------------------------


@dataclass
class Cells:
    """Centres of the coarse cut for vectors of one length, and the greatest norm."""

    norm: float
    centres: np.ndarray

    @staticmethod
    def fit(sample: np.ndarray, norm: float, count: int, rounds: int = 8) -> Cells:
        """Lloyd's rounds from evenly drawn rows; a centre without rows stays where it is."""
        x = _even(sample, norm).astype(np.float32)
        c = x[np.linspace(0, len(x) - 1, min(count, len(x))).astype(np.int64)].copy()
        for _ in range(rounds if len(c) > 1 else 0):
            own = Cells._nearest(x, c, 1)[:, 0]
            total = np.zeros_like(c)
            np.add.at(total, own, x)
            n = np.bincount(own, minlength=len(c))
            c[n > 0] = total[n > 0] / n[n > 0][:, None]
        return Cells(norm, c)

    @staticmethod
    def _nearest(x: np.ndarray, c: np.ndarray, k: int) -> np.ndarray:
        out, half = np.empty((len(x), k), np.int64), 0.5 * np.einsum("ij,ij->i", c, c)
        for lo in range(0, len(x), 4096):
            far = half - x[lo : lo + 4096] @ c.T
            out[lo : lo + 4096] = np.argsort(far, axis=1, kind="stable")[:, :k] if k > 1 else far.argmin(axis=1)[:, None]
        return out

    def of(self, x: np.ndarray) -> np.ndarray:
        """The cell of each row."""
        return self._nearest(_even(x, self.norm).astype(np.float32), self.centres, 1)[:, 0]

    def near(self, q: np.ndarray, k: int) -> np.ndarray:
        """The k cells nearest to each query, scaled to the rows' norm: its length does not change what is nearest."""
        q = q * (self.norm / np.sqrt(np.einsum("ij,ij->i", q, q)))[:, None]
        return self._nearest(np.column_stack([q, np.zeros(len(q))]).astype(np.float32), self.centres, min(k, len(self.centres)))


def fit_cells(classes: DataFrame, shard_rows: int) -> dict[int, Cells]:
    """Cells of the commonest lengths of vectors (dim, v)."""
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x))
    dims = classes.groupBy("dim").agg(F.count("*").alias("n"), F.max(norm).alias("norm")).orderBy(F.desc("n"), "dim").limit(MAX_DIMS).collect()
    out = {}
    for r in dims:
        count = min(MAX_CELLS, -(-r["n"] // shard_rows))
        if count > 1:
            rows = min(SAMPLE_ROWS, 64 * count)
            drawn = F.pmod(F.xxhash64("v", F.lit(7)), F.lit(1 << 30)) < int(min(1.0, 2.0 * rows / r["n"]) * (1 << 30))
            sample = classes.where((F.col("dim") == r["dim"]) & drawn).select("v").limit(rows).collect()
            if sample:
                out[r["dim"]] = Cells.fit(np.array(sorted(x["v"] for x in sample)), r["norm"], count)
    return out


def _placed(rows: DataFrame, cells: dict[int, Cells], probes: dict[int, int] | None = None) -> DataFrame:
    """rows (dim and v among their columns, v last) with the list of their cells: their own, or the nearest for queries."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            dims = batch.column(batch.schema.get_field_index("dim")).to_numpy()
            found: list[list[int]] = [[0]] * batch.num_rows
            for dim in np.unique(dims).tolist():
                if dim in cells:
                    mine = np.flatnonzero(dims == dim)
                    x = np.array(batch.column(batch.num_columns - 1).take(pa.array(mine)).to_pylist(), np.float64)
                    at = cells[dim].of(x)[:, None] if probes is None else cells[dim].near(x, probes[dim])
                    for i, c in zip(mine.tolist(), at.tolist(), strict=True):
                        found[i] = c
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found, pa.list_(pa.int32()))], names=[*batch.schema.names, "cells"])

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields] + ["cells array<int>"])
    return rows.mapInArrow(run, schema)


def probe_counts(classes: DataFrame, cells: dict[int, Cells], k: int, covered: float = COVERED) -> dict[int, int]:
    """Cells a query must visit, by length: brute force of PROBES vectors over all classes (rep, dim, v, cell)."""
    out = {}
    for dim, c in cells.items():
        rows = classes.where(F.col("dim") == dim)
        drawn = rows.select("rep", "v").orderBy(F.xxhash64("rep", F.lit(11)), "rep").limit(PROBES).collect()
        asked, own = np.array([r["v"] for r in drawn]), np.array([r["rep"] for r in drawn])

        def best(batches, asked=asked, own=own):
            import pyarrow as pa

            score, cell = np.full((len(asked), 0), -np.inf), np.zeros((len(asked), 0), np.int64)
            for batch in batches:
                if not batch.num_rows:
                    continue
                x = np.array(batch.column(2).to_pylist(), np.float64)
                mine = np.where(own[:, None] == batch.column(1).to_numpy()[None, :], -np.inf, asked @ x.T)
                score = np.concatenate([score, mine], axis=1)
                cell = np.concatenate([cell, np.broadcast_to(batch.column(0).to_numpy(), mine.shape)], axis=1)
                top = np.argsort(-score, axis=1)[:, :k]
                score, cell = np.take_along_axis(score, top, 1), np.take_along_axis(cell, top, 1)
            q = np.repeat(np.arange(len(asked)), score.shape[1])
            yield pa.RecordBatch.from_arrays([pa.array(q), pa.array(cell.ravel()), pa.array(score.ravel())], names=["q", "cell", "score"])

        found = rows.select(F.col("cell").cast("long").alias("cell"), "rep", "v").mapInArrow(best, "q long, cell long, score double")
        place = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "cell"))
        top = found.where("score > double('-infinity')").withColumn("place", place).where(F.col("place") <= k).select("q", "cell").collect()
        rank = np.argsort(c.near(asked, len(c.centres)), axis=1)
        need = np.sort([rank[r["q"], r["cell"]] + 1 for r in top])
        out[dim] = int(need[min(len(need) - 1, int(np.ceil(covered * len(need))) - 1)]) if len(need) else 1
    return out


def _few(table: DataFrame) -> DataFrame:
    """A small table, to be broadcast if it has at most MAX_BROADCAST rows: so the rows beside it are not dealt by cell."""
    return F.broadcast(table) if table.limit(MAX_BROADCAST + 1).count() <= MAX_BROADCAST else table


# --- index -------------------------------------------------------------------


@dataclass
class Index:
    """The shards' graphs (a staged table), the classes of equal vectors, the cells, and how many shards each cell has."""

    table: DataFrame
    classes: DataFrame
    cells: dict[int, Cells]
    settings: Settings
    probes: dict[int, int] | None = None


def build_index(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", settings: Settings = Settings(), shard_rows: int = SHARD_ROWS) -> Index:
    """One row a shard: dim, cell, sub, ids and originals (binary), and the graph's flat arrays."""
    import pandas as pd

    place = F.row_number().over(Window.partitionBy("v").orderBy("id"))
    few = usable(vectors, key, vector).withColumn("place", place).where(F.col("place") <= settings.ties)
    classes = few.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")).select(F.col("ids")[0].alias("rep"), "ids", F.size("v").alias("dim"), "v")
    classes = stage(classes, "hnsw-classes")
    cells = fit_cells(classes, shard_rows)
    rows = _placed(classes, cells).withColumn("cell", F.col("cells")[0]).drop("cells")
    rows = stage(rows, "hnsw-cells") if cells else rows
    sizes = _few(rows.groupBy("dim", "cell").agg(F.ceil(F.count("*") / shard_rows).cast("int").alias("subs")))

    def build(pdf):
        lists = pdf["ids"].tolist()
        x = np.stack(pdf["v"].to_numpy()).astype(np.float64)
        rep = pdf["rep"].to_numpy(np.int64)
        seed = (np.argsort(np.argsort(rep, kind="stable")).astype(np.uint64) * np.uint64(2654435761) + np.uint64(12345)) & np.uint64(0xFFFFFFFF)
        graph = Graph(_even(x, np.sqrt(np.einsum("ij,ij->i", x, x).max())), seed.astype(np.int64), settings)
        ends = np.cumsum([len(i) for i in lists])
        head = {c: int(pdf[c].iloc[0]) for c in ("dim", "cell", "sub")}
        return pd.DataFrame([head | {"ids": np.concatenate(lists).astype(np.int64).tobytes(), "ends": ends.astype(np.int64).tobytes(), "originals": x.tobytes()} | graph.pack()])

    schema = "dim int, cell int, sub int, ids binary, ends binary, originals binary, order binary, links binary, sizes binary"
    dealt = rows.join(sizes, ["dim", "cell"]).withColumn("sub", F.pmod(F.xxhash64("rep"), F.col("subs")).cast("int"))
    table = stage(dealt.select("dim", "cell", "sub", "rep", "ids", "v").groupBy("dim", "cell", "sub").applyInPandas(build, schema), "hnsw")
    return Index(table, rows, cells, settings)


def search_index(index: Index, queries: DataFrame, k: int, key: str = "vec_id", vector: str = "embedding", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """query_id, rank (from 1), vec_id and score (inner product in double) of the k nearest found."""
    import pandas as pd

    settings = index.settings
    if k >= settings.ties:
        raise ValueError(f"k must be below {settings.ties}")
    if index.probes is None:
        index.probes = probe_counts(index.classes, index.cells, k)
    asked = usable(queries, key, vector).dropDuplicates(["id", "v"]).select("id", "dim", "v")
    routed = _placed(asked, index.cells, index.probes).withColumn("cell", F.explode("cells")).drop("cells")
    routed = stage(routed, "hnsw-queries")
    load = _few(routed.groupBy("dim", "cell").agg(F.ceil(F.count("*") / block_rows).cast("int").alias("blocks")))
    shards = _few(index.table.select(*[F.col(c).alias(c) for c in ("dim", "cell", "sub")]).join(load, ["dim", "cell"]))
    sent = routed.join(shards, ["dim", "cell"]).withColumn("block", F.pmod(F.xxhash64("id", "v"), F.col("blocks")).cast("int"))
    # a shard's graph goes with each block of the queries that visit it
    graphs = index.table.select(*[F.col(c).alias(c) for c in index.table.columns]).join(load, ["dim", "cell"]).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).drop("blocks")
    by = ["dim", "cell", "sub", "block"]

    def find(left, right):
        none = pd.DataFrame({"query_id": [], "query": [], "vec_id": [], "score": []})
        if not len(left) or not len(right):
            return none
        row = right.iloc[0]
        ids, ends = np.frombuffer(row["ids"], np.int64), np.frombuffer(row["ends"], np.int64)
        begins = ends - np.diff(ends, prepend=0)
        x = np.frombuffer(row["originals"], np.float64).reshape(len(ends), -1)
        graph = Graph.unpack(row, _even(x, np.sqrt(np.einsum("ij,ij->i", x, x).max())), settings)
        own, number = left["id"].to_numpy(np.int64), left["query"].to_numpy(np.int64)
        q = np.stack(left["v"].to_numpy()).astype(np.float64)
        out = []
        width = min(max(settings.search_width, 2 * k), len(ends))
        for i in range(0, len(q), 256):
            part = q[i : i + 256]
            found = graph.search(np.column_stack([part, np.zeros(len(part))]), width)
            safe = np.maximum(found, 0)
            score = np.where(found >= 0, np.einsum("qd,qkd->qk", part, x[safe]), -np.inf)
            # k + 1 classes hold k others than the query's own id; each stands for its ids
            order = np.lexsort((ids[begins[safe]], -score), axis=1)[:, : k + 1]
            top, node = np.take_along_axis(score, order, 1).ravel(), np.take_along_axis(safe, order, 1).ravel()
            who = np.repeat(np.arange(i, i + len(part)), order.shape[1])
            node, who, top = node[top > -np.inf], who[top > -np.inf], top[top > -np.inf]
            size = ends[node] - begins[node]
            at = np.repeat(begins[node], size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            hit, who, top = ids[at], np.repeat(who, size), np.repeat(top, size)
            other = hit != own[who]
            hit, who, top = hit[other], who[other], top[other]
            order = np.lexsort((hit, -top, who))
            hit, who, top = hit[order], who[order], top[order]
            heads = np.flatnonzero(np.diff(who, prepend=-1))
            nth = np.arange(len(who)) - np.repeat(heads, np.diff(np.append(heads, len(who))))
            out.append((own[who[nth < k]], number[who[nth < k]], hit[nth < k], top[nth < k]))
        return pd.DataFrame({n: np.concatenate([o[j] for o in out]) for j, n in enumerate(("query_id", "query", "vec_id", "score"))})

    sent = sent.withColumn("query", F.xxhash64("v")).select(*by, "id", "query", "v")
    hits = sent.groupBy(*by).cogroup(graphs.groupBy(*by)).applyInPandas(find, "query_id long, query long, vec_id long, score double")
    place = F.row_number().over(Window.partitionBy("query_id", "query").orderBy(F.desc("score"), "vec_id"))
    return hits.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def nearest(vectors: DataFrame, k: int = 20, every: int = 20, key: str = "vec_id", vector: str = "embedding", settings: Settings = Settings(), shard_rows: int = SHARD_ROWS, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """Search the rows whose id is divisible by every among all rows."""
    index = build_index(vectors, key, vector, settings, shard_rows)
    return search_index(index, vectors.where(F.col(key) % every == 0), k, key, vector, block_rows)
