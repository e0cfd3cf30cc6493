"""Exact near-duplicate pairs of vectors of one label, by dual traversal of cover trees.

Vectors are scaled to norm one, where cosine >= t is distance <= sqrt(2 - 2t). Equal
vectors of a label are one class with a count. A label of more than BLOCK_ROWS classes is
cut into cells (from CELL_BLOCKS blocks on) around centres drawn from it: a class lies in the cell of its nearest
centre and visits every later cell that it may have a link into, which is every one whose
boundary it is not further from than the threshold. So blocks far apart never meet, and no
link is lost. A cell's own classes and its visitors are dealt to blocks of about
BLOCK_ROWS, and for each pair of blocks one task builds a cover tree of either (nested
levels of centres with halving radii; every node keeps the greatest distance to what hangs
below it) and walks both together. A pair of nodes whose centres lie further apart than
both covering radii and the threshold is dropped with all below it; a pair that lies
within the threshold as a whole is counted as a product. What reaches the leaves is
confirmed by cosine in double precision.

A task gives each class's number of linked vectors and a spanning forest of its links,
never the pairs, so that a dense group of copies costs rows in proportion to its size.
Counts are added up and the forests joined into components.

Results: one row for each row with an id. Vectors that are null, empty, zero, or hold
null or non-finite components, and rows with a null label, link with nothing. Vectors
of different lengths do not link. Rows of one id and equal vectors count as separate
vectors. An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, drop_staged, stage, usable_vector

BLOCK_ROWS = 2048
#: Blocks from which on a label is cut into cells: with fewer, all of them may as well meet.
CELL_BLOCKS = 4
#: Centres in all, about, that are drawn and sent to the tasks; beyond it cells grow and are cut into blocks.
MAX_CENTRES = 1 << 16
#: Radius of the widest level; the diameter of the unit sphere is 2.
WIDEST = 1.0
LEVELS = 4
#: What single precision may get wrong in a distance of unit vectors.
SLACK = 1e-3
#: Pairs of points whose distance is worked out at once.
PAIRS = 1 << 18
#: Inner products of two levels' centres that are kept as a table.
TABLE = 1 << 23


class CoverTree:
    """Nested levels of centres over unit vectors x; level i has radius WIDEST / 2**i, the last level is the points."""

    def __init__(self, x: np.ndarray) -> None:
        self.x = x.astype(np.float32)
        n = len(x)
        owner_of, centres_of = [], []
        parent = np.zeros(n, np.int64)
        for level in range(LEVELS):
            radius = WIDEST / 2**level
            owner = np.full(n, -1, np.int64)
            centres: list[int] = []
            for group in _groups(parent):
                left = group
                while len(left):
                    c = left[0]
                    near = _distance(self.x[left], self.x[c]) <= radius
                    near[0] = True
                    owner[left[near]] = len(centres)
                    centres.append(int(c))
                    left = left[~near]
            owner_of.append(owner)
            centres_of.append(np.array(centres, np.int64))
            parent = owner
        owner_of.append(np.arange(n))
        centres_of.append(np.arange(n))
        self.centres = centres_of
        self.owner = owner_of
        self.cover = []
        self.children = []
        for level, (owner, centres) in enumerate(zip(owner_of, centres_of, strict=True)):
            reach = np.zeros(len(centres), np.float32)
            np.maximum.at(reach, owner, np.sqrt(np.maximum(((self.x - self.x[centres[owner]]) ** 2).sum(1), 0)))
            self.cover.append(reach)
            if level:
                above = owner_of[level - 1][centres]
                order = np.argsort(above, kind="stable")
                self.children.append((order, np.searchsorted(above[order], np.arange(len(centres_of[level - 1]) + 1))))


def _groups(parent: np.ndarray):
    order = np.argsort(parent, kind="stable")
    cuts = np.flatnonzero(np.diff(parent[order])) + 1
    return np.split(order, cuts) if len(order) else []


def _distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(2 - 2 * (a @ b), 0))


def close_pairs(a: CoverTree, b: CoverTree, limit: float):
    """Dual traversal, in pieces: (level, i, j), node pairs that lie within limit as a whole, or points (level LEVELS) within it or a little beyond."""
    same = a is b
    tables: dict[int, np.ndarray] = {}

    def below(level: int, i: np.ndarray, j: np.ndarray):
        """Split node pairs of a level into those of the next, in pieces of bounded size."""
        (ao, ac), (bo, bc) = a.children[level], b.children[level]
        na, nb = ac[i + 1] - ac[i], bc[j + 1] - bc[j]
        size = na * nb
        first = 0
        while first < len(i):
            last = max(first + 1, int(np.searchsorted(np.cumsum(size[first:]), PAIRS, side="right")) + first)
            s = size[first:last]
            owner = np.repeat(np.arange(first, last), s)
            nth = np.arange(s.sum()) - np.repeat(np.cumsum(s) - s, s)
            yield ao[ac[i[owner]] + nth // nb[owner]], bo[bc[j[owner]] + nth % nb[owner]], i[owner] == j[owner]
            first = last

    def keep(level: int, i: np.ndarray, j: np.ndarray, twin: np.ndarray | bool):
        """The pairs to follow, and those that lie within the limit as a whole."""
        if same:
            # only children of one node come in both orders; (i, j) of two nodes comes once, whichever number is the greater
            ok = (i <= j) | ~np.asarray(twin)
            i, j = i[ok], j[ok]
        ca, cb = a.centres[level][i], b.centres[level][j]
        na, nb = len(a.centres[level]), len(b.centres[level])
        if level in tables or len(ca) > 4 * (na + nb) and na * nb <= TABLE:
            if level not in tables:
                tables[level] = a.x[a.centres[level]] @ b.x[b.centres[level]].T
            dot = tables[level][i, j]
        else:
            dot = np.einsum("kd,kd->k", a.x[ca], b.x[cb])
        apart, reach = np.sqrt(np.maximum(2 - 2 * dot, 0)), a.cover[level][i] + b.cover[level][j]
        whole = apart + reach <= limit - SLACK if level < LEVELS else np.zeros(len(i), bool)
        ok = (apart <= reach + limit + SLACK) & ~whole
        return (i[ok], j[ok]), (i[whole], j[whole])

    def walk(level: int, i: np.ndarray, j: np.ndarray):
        if not len(i):
            return
        if level == LEVELS:
            yield level, i, j
            return
        for x, y, twin in below(level, i, j):
            more, whole = keep(level + 1, x, y, twin)
            if len(whole[0]):
                yield level + 1, *whole
            yield from walk(level + 1, *more)

    tops, others = len(a.centres[0]), len(b.centres[0])
    step = max(1, PAIRS // max(1, others))
    for lo in range(0, tops, step):
        i = np.repeat(np.arange(lo, min(tops, lo + step)), others)
        j = np.tile(np.arange(others), min(tops, lo + step) - lo)
        more, whole = keep(0, i, j, True)
        if len(whole[0]):
            yield 0, *whole
        yield from walk(0, *more)


class Forest:
    """Components of numbered points, and the links that joined them."""

    def __init__(self, n: int) -> None:
        self.label = np.arange(n)
        self.links: list[tuple[int, int]] = []

    def join(self, p: np.ndarray, q: np.ndarray) -> None:
        """Unite the ends of links; only those that join different components are looked at one by one."""
        lp, lq = self.label[p], self.label[q]
        new = np.flatnonzero(lp != lq)
        if not len(new):
            return
        pair = np.unique(np.stack([np.minimum(lp, lq)[new], np.maximum(lp, lq)[new]], 1), axis=0, return_index=True)
        parent: dict[int, int] = {}

        def find(k: int) -> int:
            while parent.setdefault(k, k) != k:
                parent[k] = parent[parent[k]]
                k = parent[k]
            return k

        for (x, y), at in zip(pair[0].tolist(), new[pair[1]].tolist(), strict=True):
            rx, ry = find(x), find(y)
            if rx != ry:
                parent[max(rx, ry)] = min(rx, ry)
                self.links.append((int(p[at]), int(q[at])))
        to = np.arange(len(self.label))
        for k in list(parent):
            to[k] = find(k)
        self.label = to[self.label]


def link_blocks(ids: np.ndarray, counts: np.ndarray, x: np.ndarray, side: np.ndarray, threshold: float) -> tuple[np.ndarray, list[tuple[int, int]]]:
    """Linked vectors of each class between the two sides (or within one), and a spanning forest of the links."""
    norm = np.sqrt(np.einsum("ij,ij->i", x, x))
    unit = x / norm[:, None]
    where = [np.flatnonzero(side == s) for s in (0, 1)]
    a = CoverTree(unit[where[0]])
    b = a if not len(where[1]) else CoverTree(unit[where[1]])
    at_a, at_b = where[0], where[0] if b is a else where[1]
    links = np.zeros(len(ids), np.int64)
    forest = Forest(len(ids))
    # links counted by node, and nodes whose points are all joined already
    weight = [[np.bincount(own, counts[at], len(c)).astype(np.int64) for own, c in zip(t.owner, t.centres, strict=True)] for t, at in ((a, at_a), (b, at_b))]
    more = [[np.zeros(len(c), np.int64) for c in t.centres] for t in (a, b)]
    joined = [[np.zeros(len(c), bool) for c in t.centres] for t in (a, b)]
    within = [np.zeros(len(c), bool) for c in a.centres]
    for level, i, j in close_pairs(a, b, float(np.sqrt(max(2 - 2 * threshold, 0)))):
        if level < LEVELS:
            twin = (i == j) & (a is b)
            within[level][i[twin]] = True
            np.add.at(more[0][level], i, weight[1][level][j])
            np.add.at(more[1 if b is not a else 0][level], j[~twin], weight[0][level][i[~twin]])
            for t, at, k, nodes in ((a, at_a, 0, i), (b, at_b, 1 if b is not a else 0, j)):
                fresh = np.unique(nodes[~joined[k][level][nodes]])
                if len(fresh):
                    joined[k][level][fresh] = True
                    mine = np.flatnonzero(np.isin(t.owner[level], fresh))
                    partner = t.owner[level][mine]
                    if b is a:
                        forest.join(at[mine], at[t.centres[level][partner]])
                    else:  # points of one node need not link with each other: each is joined to the other side's centre
                        first = np.zeros(len(t.centres[level]), np.int64)
                        far, other = (j, b.centres[level]) if k == 0 else (i, a.centres[level])
                        first[nodes[::-1]] = other[far[::-1]]
                        forest.join(at[mine], (at_b if k == 0 else at_a)[first[partner]])
            keep = ~twin
            forest.join(at_a[a.centres[level][i[keep]]], at_b[b.centres[level][j[keep]]])
            continue
        i, j = at_a[i], at_b[j]
        ok = i != j
        i, j = i[ok], j[ok]
        for lo in range(0, len(i), PAIRS):
            p, q = i[lo : lo + PAIRS], j[lo : lo + PAIRS]
            ok = np.einsum("kd,kd->k", x[p], x[q]) / (norm[p] * norm[q]) >= threshold
            p, q = p[ok], q[ok]
            np.add.at(links, p, counts[q])
            np.add.at(links, q, counts[p])
            forest.join(p, q)
    for k, (t, at) in enumerate(((a, at_a), (b, at_b))[: 1 if b is a else 2]):
        for level, own in enumerate(t.owner[:LEVELS]):
            links[at] += more[k][level][own]
            if b is a:  # a node that lies within the limit of itself counted each class as its own partner
                links[at] -= np.where(within[level][own], counts[at], 0)
    return links, [(int(ids[u]), int(ids[v])) for u, v in forest.links]


def _unit(x: np.ndarray) -> np.ndarray:
    return (x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]).astype(np.float32)


def cells_and_visits(x: np.ndarray, centres: np.ndarray, limit: float) -> tuple[np.ndarray, list[list[int]]]:
    """The cell of each unit vector, and the later cells whose boundary lies within limit of it: only there can it have a link outside its own.

    The signed distance to the plane between two centres changes no faster than the point
    moves, and is not positive for what lies nearer to the other centre.
    """
    square = 2 - 2 * np.minimum(x @ centres.T, 1)
    own = square.argmin(axis=1)
    apart = np.sqrt(np.maximum(2 - 2 * (centres[own] @ centres.T), 0))
    reach = square - square[np.arange(len(x)), own][:, None] <= 2 * apart * (limit + SLACK) + SLACK
    reach &= np.arange(len(centres))[None, :] > own[:, None]
    cuts = np.cumsum(reach.sum(axis=1))[:-1]
    return own, [v.tolist() for v in np.split(np.nonzero(reach)[1], cuts)]


def _celled(classes: DataFrame, sizes: DataFrame, limit: float, block_rows: int) -> DataFrame | None:
    """classes (label, dim, rep, n, v) with the cell they lie in, and the list of cells they visit; None if no label is cut into cells."""
    import pyarrow as pa

    large = sizes.where(F.col("size") > CELL_BLOCKS * block_rows)
    total = large.agg(F.sum("size")).first()[0]
    if not total:
        return None
    share = min(1.0 / block_rows, MAX_CENTRES / total)
    drawn = F.pmod(F.xxhash64("rep", F.lit(3)), F.lit(1 << 40)) < int(share * (1 << 40))
    rows = classes.where(drawn).join(large.select("label", "dim"), ["label", "dim"], "left_semi").select("label", "dim", "rep", "v").limit(2 * MAX_CENTRES).collect()
    known: dict[tuple[str, int], list] = {}
    for r in sorted(rows, key=lambda r: r["rep"]):
        known.setdefault((r["label"], r["dim"]), []).append(r["v"])
    centres = {k: _unit(np.array(v, np.float64)) for k, v in known.items() if len(v) > 1}
    place = classes.columns.index("v")

    def run(batches):
        for whole in batches:
            for lo in range(0, whole.num_rows, 2048):
                batch = whole.slice(lo, 2048)
                cell, visits = np.zeros(batch.num_rows, np.int32), [[]] * batch.num_rows
                groups: dict[tuple[str, int], list[int]] = {}
                for i, k in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                    if k in centres:
                        groups.setdefault(k, []).append(i)
                for k, at in groups.items():
                    flat = batch.column(place).take(pa.array(at)).flatten().to_numpy(zero_copy_only=False).reshape(len(at), -1)
                    own, beyond = cells_and_visits(_unit(flat), centres[k], limit)
                    cell[at] = own
                    for i, b in zip(at, beyond, strict=True):
                        visits[i] = b
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cell), pa.array(visits, pa.list_(pa.int32()))], names=[*batch.schema.names, "cell", "visits"])

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in classes.schema.fields] + ["cell int", "visits array<int>"])
    return classes.mapInArrow(run, schema) if centres else None


def near_vectors(vectors: DataFrame, threshold: float = 0.98, key: str = "vec_id", vector: str = "embedding", label: str = "label", block_rows: int | None = None) -> DataFrame:
    """id, n_links (other vectors linked directly), component_id (least id reachable) and kept."""
    import pandas as pd

    block_rows = block_rows or BLOCK_ROWS
    named = vectors.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), F.col(label).cast("string").alias("label")).where("id is not null")
    fit = F.col("label").isNotNull() & F.coalesce(usable_vector("v"), F.lit(False))
    rows = named.where(fit).withColumn("dim", F.size("v"))
    same = rows.groupBy("label", "dim", "v").agg(F.min("id").alias("rep"), F.count("*").alias("n"))
    classes = stage(same.select("label", "dim", "rep", "n", "v"), "ct-class")
    sizes = classes.groupBy("label", "dim").agg(F.count("*").alias("size"))
    celled = _celled(classes, sizes, float(np.sqrt(max(2 - 2 * threshold, 0))), block_rows)
    if celled is None:
        met = classes.select("label", "dim", F.lit(0).alias("cell"), F.lit(0).alias("visitor"), "rep", "n", "v")
    else:
        at = F.posexplode(F.concat(F.array("cell"), "visits")).alias("visitor", "cell")
        met = celled.select("label", "dim", "rep", "n", "v", at).withColumn("visitor", F.least("visitor", F.lit(1)))
        met = stage(met, "ct-cells")
    count = lambda side: F.ceil(F.count(F.when(F.col("visitor") == side, 1)) / block_rows).cast("int")
    blocks = met.groupBy("label", "dim", "cell").agg(count(0).alias("own_blocks"), count(1).alias("visitor_blocks")).where("own_blocks > 0")
    if blocks.limit(MAX_CENTRES + 1).count() <= MAX_CENTRES:
        blocks = F.broadcast(blocks)
    own_block = F.pmod(F.xxhash64("rep"), F.greatest("own_blocks", F.lit(1))).cast("int")
    visitor_block = F.pmod(F.xxhash64("rep", F.lit(1)), F.greatest("visitor_blocks", F.lit(1))).cast("int")
    placed = met.join(blocks, ["label", "dim", "cell"]).withColumn("own", F.when(F.col("visitor") == 0, own_block).otherwise(visitor_block))
    # an own block meets itself, every other own block once, and every block of visitors
    span = lambda n: F.slice(F.sequence(F.lit(0), F.greatest(n, F.lit(1))), F.lit(1), n)
    at_home = F.transform(span(F.col("own_blocks")), lambda o: F.struct(F.least("own", o).alias("a"), F.greatest("own", o).alias("b")))
    guests = F.transform(span(F.col("visitor_blocks")), lambda w: F.struct(F.col("own").alias("a"), (F.col("own_blocks") + w).alias("b")))
    abroad = F.transform(span(F.col("own_blocks")), lambda o: F.struct(o.alias("a"), (F.col("own_blocks") + F.col("own")).alias("b")))
    meets = F.when(F.col("visitor") == 0, F.concat(at_home, guests)).otherwise(abroad)
    side = F.when(F.col("visitor") == 1, 1).otherwise((F.col("own") != F.col("pair.a")).cast("int"))
    tasks = placed.select("label", "dim", "cell", "visitor", "rep", "n", "v", "own", F.explode(meets).alias("pair")).select(
        "label", "dim", "cell", F.col("pair.a").alias("a"), F.col("pair.b").alias("b"), "rep", "n", "v", side.alias("side")
    )

    def run(pdf):
        empty = pd.DataFrame({"rep": [], "other": [], "links": []}).astype("int64")
        if pdf["a"].iloc[0] != pdf["b"].iloc[0] and pdf["side"].nunique() < 2:
            return empty
        ids = pdf["rep"].to_numpy(np.int64)
        links, forest = link_blocks(ids, pdf["n"].to_numpy(np.int64), np.stack(pdf["v"].to_numpy()).astype(np.float64), pdf["side"].to_numpy(), threshold)
        some = np.flatnonzero(links)
        counted = pd.DataFrame({"rep": ids[some], "other": -1, "links": links[some]})
        edges = pd.DataFrame({"rep": [u for u, _ in forest], "other": [v for _, v in forest], "links": 0})
        return pd.concat([counted, edges]).astype("int64") if len(some) else empty

    found = stage(tasks.groupBy("label", "dim", "cell", "a", "b").applyInPandas(run, "rep long, other long, links long"), "ct-links")
    totals = found.where("links > 0").groupBy("rep").agg(F.sum("links").alias("links"))
    labels = components(found.where("links = 0").select(F.col("rep").alias("a"), F.col("other").alias("b")))
    joined = classes.join(totals, "rep", "left").join(labels.withColumnRenamed("node", "rep"), "rep", "left")
    known = joined.select("label", "dim", "v", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component"))
    members = rows.join(known, ["label", "dim", "v"]).select("id", "n_links", "component")
    alone = named.where(~fit).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component"))
    out = members.unionByName(alone)
    return out.select(F.col("id").alias(key), "n_links", F.col("component").alias("component_id"), (F.col("id") == F.col("component")).alias("kept"))


ORACLE = r"""
with recursive v as (
  select vec_id, label, embedding::double[] as e from embeddings where label is not null),
links as (
  select a.vec_id as a, b.vec_id as b from v a join v b on a.label = b.label and a.vec_id <> b.vec_id
  where list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))) >= 0.98),
walk as (select vec_id as node, vec_id as seen from embeddings union select w.node, l.b from walk w join links l on l.a = w.seen),
least as (select node, min(seen) as component_id from walk group by node),
counts as (select a, count(*) as n from links group by a)
select vec_id, coalesce(n, 0)::bigint as n_links, component_id, vec_id = component_id as kept
from embeddings join least on node = vec_id left join counts on a = vec_id
"""
