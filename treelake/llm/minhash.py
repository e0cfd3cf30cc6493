"""Near-duplicate groups by SuperMinHash signatures, banding, verification and union-find.

A document's set holds the distinct SHINGLE-word shingles of its text (A-Z lowered,
words are runs without ASCII white space), as 64-bit hashes; with fewer words the whole
sequence is the one shingle; without words the set is empty. SuperMinHash walks one
random permutation of the slots per element and stops a document once no later step
can lower a slot.

Equal sets are one class, whose least id stands for it. Classes that share a band fall
in a bucket. In each bucket the least class is compared with the others on full sets and
linked classes are united. Buckets whose other members then lie in different components
are gathered into families by their least class and cut into blocks; a task compares two
blocks on full sets by counting shared shingles, and gives a spanning forest of the links
it finds. So no pair of a bucket is lost, pairs are never written out, and a group that
one document holds together costs one comparison a member. At similarity 0.85 a pair
shares no band with probability under 1e-6.

Results: one row for each input row. A row without an id has no component and links with
nothing; rows of one id are one document. An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import components, free_name, mix64, pick_rows, spread_join, stage, tidy, utf8_buffers, worker_cache

GOLD = np.uint64(0x9E3779B97F4A7C15)
K1, K2, K3 = np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F), np.uint64(0xE7037ED1A0B428DB)
EMPTY = np.uint64(0xFFFFFFFFFFFFFFFF)


@dataclass(frozen=True)
class Settings:
    """shingle words, similarity in hundredths, and the banding (bands * rows slots)."""

    shingle: int = 3
    percent: int = 85
    bands: int = 24
    rows: int = 5

    @property
    def slots(self) -> int:
        return self.bands * self.rows


# --- shingles ----------------------------------------------------------------


class _Powers:
    """Powers of an odd base and of its inverse modulo 2**64, as far as asked for."""

    base = 0x100000001B3

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            n = max(n, 1 << 20)
            for name, b in (("up", self.base), ("down", pow(self.base, -1, 1 << 64))):
                steps = np.full(n, b, np.uint64)
                steps[0] = 1
                setattr(self, name, np.cumprod(steps, dtype=np.uint64))
        return self.up, self.down


def word_hashes(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of texts laid end to end, and where each text's words begin."""
    n = len(raw)
    if not n:
        return np.empty(0, np.uint64), np.zeros(len(at), np.int64)
    blank = (raw == 32) | ((raw >= 9) & (raw <= 13))
    lower = np.where((raw >= 65) & (raw <= 90), raw + 32, raw)
    head = np.ones(n, bool)
    head[1:] = blank[:-1]
    head[at[:-1][np.diff(at) > 0]] = True
    head &= ~blank
    starts = np.flatnonzero(head)
    if not len(starts):
        return np.empty(0, np.uint64), np.zeros(len(at), np.int64)
    up, down = worker_cache("powers", _Powers).to(n)
    table = mix64(np.arange(1, 257, dtype=np.uint64) * GOLD)
    value = table[lower] * up[:n]
    value[blank] = 0
    words = mix64(np.add.reduceat(value, starts) * down[starts])
    return words, np.searchsorted(starts, at)


def shingle_sets(raw: np.ndarray, at: np.ndarray, size: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    words, cut = word_hashes(raw, at)
    mixers = [K1, K2, K3]
    while len(mixers) < size:
        mixers.append(np.uint64(int(mixers[-1]) * int(K2) + 2 & 0xFFFFFFFFFFFFFFFF))
    if len(words) >= size:
        rolled = sum((words[i : len(words) - size + 1 + i] * mixers[i] for i in range(1, size)), words[: len(words) - size + 1] * mixers[0])
        rolled = mix64(rolled)
    out = []
    for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
        if b - a >= size:
            s = np.sort(rolled[a : b - size + 1])
            out.append(s[np.concatenate([[True], s[1:] != s[:-1]])])
        elif b > a:
            whole = sum((words[a + i : a + i + 1] * mixers[i] for i in range(b - a)), np.array([b - a], np.uint64))
            out.append(mix64(whole + GOLD))
        else:
            out.append(np.empty(0, np.uint64))
    return out


# --- signatures --------------------------------------------------------------

#: Elements whose permutations are held at once.
BLOCK = 1 << 15


def signatures(sets: list[np.ndarray], slots: int) -> np.ndarray:
    """SuperMinHash of each set: (step << 32 | fraction) per slot; EMPTY in all slots of an empty set."""
    out = np.full((len(sets), slots), EMPTY, np.uint64)
    flat_out = out.reshape(-1)
    group: list[tuple[int, np.ndarray]] = []
    room = BLOCK

    def flush() -> None:
        if group:
            owner = np.repeat([d for d, _ in group], [len(x) for _, x in group])
            _walk(np.concatenate([x for _, x in group]), owner, flat_out, out, slots)
            group.clear()

    for d, s in enumerate(sets):
        for lo in range(0, len(s), BLOCK):
            part = s[lo : lo + BLOCK]
            if len(part) > room:
                flush()
                room = BLOCK
            group.append((d, part))
            room -= len(part)
    flush()
    return out


def _walk(elements: np.ndarray, owner: np.ndarray, flat_out: np.ndarray, out: np.ndarray, slots: int) -> None:
    """Lower the slots of out by one block of elements, step by step of their permutations."""
    order = np.tile(np.arange(slots, dtype=np.uint8 if slots <= 256 else np.uint16), (len(elements), 1)).reshape(-1)
    row = np.arange(len(elements)) * slots
    docs = np.unique(owner)
    for j in range(slots):
        x = mix64(elements + np.uint64((j + 1) * int(GOLD) & 0xFFFFFFFFFFFFFFFF))
        pick = j + (((x & np.uint64(0xFFFFFFFF)) * np.uint64(slots - j)) >> np.uint64(32)).astype(np.int64)
        slot = order[row + pick]
        order[row + pick] = order[row + j]
        np.minimum.at(flat_out, owner * slots + slot, (np.uint64(j) << np.uint64(32)) | (x >> np.uint64(32)))
        open_docs = docs[out[docs].max(axis=1) >= (np.uint64(j + 1) << np.uint64(32))]
        if len(open_docs) < len(docs):
            if not len(open_docs):
                return
            still = np.zeros(len(out), bool)
            still[open_docs] = True
            keep = still[owner]
            elements, owner, row, docs = elements[keep], owner[keep], row[keep], open_docs


def band_keys(sig: np.ndarray, bands: int) -> np.ndarray:
    """One 64-bit key for each band of each signature."""
    sig = sig.reshape(len(sig), bands, -1)
    key = np.tile(np.arange(1, bands + 1, dtype=np.uint64) * K3, (len(sig), 1))
    for i in range(sig.shape[2]):
        key = mix64(key ^ sig[:, :, i]) + K1
    return key.view(np.int64)


#: Bytes of text that are hashed at once.
CHUNK_BYTES = 1 << 20


def _row_ranges(at: np.ndarray):
    d = 0
    while d < len(at) - 1:
        e = max(d + 1, int(np.searchsorted(at, at[d] + CHUNK_BYTES, side="right")) - 1)
        yield d, e
        d = e


def _set_chunks(texts: pa.Array, size: int):
    raw, at = utf8_buffers(texts)
    for d, e in _row_ranges(at):
        yield d, shingle_sets(raw[at[d] : at[e]], at[d : e + 1] - at[d], size)


def sketch(docs: DataFrame, key: str, text: str, s: Settings) -> DataFrame:
    """id, n (set size), f1, f2 (fingerprint of the whole set), bands (keys); one pass, no shuffle."""

    def run(batches):
        for batch in batches:
            ids = batch.column(0)
            for first, sets in _set_chunks(batch.column(1), s.shingle):
                size = np.array([len(x) for x in sets], np.int64)
                prints = []
                for k in (K1, K2):
                    prints.append(np.array([mix64(x ^ k).sum(dtype=np.uint64) for x in sets], np.uint64).view(np.int64))
                keys = band_keys(signatures(sets, s.slots), s.bands)
                bands = pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1, dtype=np.int32) * s.bands), pa.array(keys.reshape(-1)))
                yield pa.RecordBatch.from_arrays([ids.slice(first, len(sets)), pa.array(size), *map(pa.array, prints), bands], names=["id", "n", "f1", "f2", "bands"])
        tidy()

    return docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text")).mapInArrow(run, "id long, n long, f1 long, f2 long, bands array<long>")


def full_sets(docs: DataFrame, s: Settings) -> DataFrame:
    """id and its whole set (array of hashes) for a table of (id, text)."""

    def run(batches):
        for batch in batches:
            ids = batch.column(0)
            for first, sets in _set_chunks(batch.column(1), s.shingle):
                cuts = np.cumsum([0, *map(len, sets)]).astype(np.int32)
                flat = np.concatenate(sets).view(np.int64) if sets else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([ids.slice(first, len(sets)), pa.ListArray.from_arrays(pa.array(cuts), pa.array(flat))], names=["id", "items"])
        tidy()

    return docs.select("id", "text").mapInArrow(run, "id long, items array<long>")


# --- grouping ----------------------------------------------------------------


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b, na, nb) with whether their full sets are similar enough; many pairs may share a."""
    left = sets.select(F.col("id").alias("a"), F.col("items").alias("ia"))
    right = sets.select(F.col("id").alias("b"), F.col("items").alias("ib"))
    shared = F.size(F.array_intersect("ia", "ib"))
    return spread_join(pairs.join(right, "b"), left, "a", "b", counted=pairs).select("a", "b", (100 * shared >= percent * (F.col("na") + F.col("nb") - shared)).alias("linked"))


#: Classes in a block of a family, and shingles counted at once.
BLOCK_CLASSES = 512
COLUMNS = 4096


def shared_counts(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Sizes of the intersections of each set of a with each of b, a few thousand shingles at a time."""
    fa, fb = np.concatenate(a), np.concatenate(b)
    both = np.intersect1d(np.unique(fa), np.unique(fb), assume_unique=True)
    out = np.zeros((len(a), len(b)), np.float32)
    if not len(both):
        return out
    sides = []
    for flat, sets in ((fa, a), (fb, b)):
        owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        place = np.minimum(np.searchsorted(both, flat), len(both) - 1)
        hit = both[place] == flat
        order = np.argsort(place[hit], kind="stable")
        sides.append((owner[hit][order], place[hit][order]))
    for lo in range(0, len(both), COLUMNS):
        parts = []
        for (owner, place), sets in zip(sides, (a, b), strict=True):
            x, y = np.searchsorted(place, [lo, lo + COLUMNS])
            m = np.zeros((len(sets), COLUMNS), np.float32)
            m[owner[x:y], place[x:y] - lo] = 1
            parts.append(m)
        out += parts[0] @ parts[1].T
    return out


def link_blocks(ids: np.ndarray, component: np.ndarray, sets: list[np.ndarray], side: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """A spanning forest of the links between the two sides (or within one) that join different components."""
    where = [np.flatnonzero(side == x) for x in (0, 1)]
    left, right = where[0], where[1] if len(where[1]) else where[0]
    if not len(left):
        return []
    size = np.array([len(x) for x in sets], np.int64)
    shared = shared_counts([sets[i] for i in left], [sets[i] for i in right]).astype(np.int64)
    total = size[left][:, None] + size[right][None, :]
    i, j = np.nonzero((100 * shared >= percent * (total - shared)) & (component[left][:, None] != component[right][None, :]))
    parent: dict[int, int] = {}

    def find(k: int) -> int:
        while parent.setdefault(k, k) != k:
            parent[k] = parent[parent[k]]
            k = parent[k]
        return k

    forest = []
    for u, v in zip(left[i].tolist(), right[j].tolist(), strict=True):
        ru, rv = find(int(component[u])), find(int(component[v]))
        if ru != rv:
            parent[max(ru, rv)] = min(ru, rv)
            forest.append((int(ids[u]), int(ids[v])))
    return forest


def _family_links(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) within families (family, rep, component), block by block."""
    sizes = members.groupBy("family").agg(F.ceil(F.count("*") / BLOCK_CLASSES).cast("int").alias("blocks"))
    placed = spread_join(members, sizes, "family", "rep").withColumn("own", F.pmod(F.xxhash64("rep"), F.col("blocks")).cast("int"))
    full = placed.join(sets.withColumnRenamed("id", "rep"), "rep")
    meets = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least("own", o).alias("a"), F.greatest("own", o).alias("b")))
    tasks = full.select("family", "rep", "component", "items", "own", F.explode(meets).alias("pair")).select(
        "family", F.col("pair.a").alias("x"), F.col("pair.b").alias("y"), "rep", "component", "items", (F.col("own") != F.col("pair.a")).cast("int").alias("side")
    )

    def run(table):
        side = table.column("side").to_numpy()
        forest = []
        if table.column("x")[0].equals(table.column("y")[0]) or len(np.unique(side)) == 2:
            items = table.column("items").combine_chunks()
            flat, at = items.flatten().to_numpy(zero_copy_only=False), items.offsets.to_numpy()
            at = at - at[0]
            sets = [flat[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]
            forest = link_blocks(table.column("rep").to_numpy(), table.column("component").to_numpy(), sets, side, percent)
        return pa.table({"a": pa.array([u for u, _ in forest], pa.int64()), "b": pa.array([v for _, v in forest], pa.int64())})

    return tasks.groupBy("family", "x", "y").applyInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", settings: Settings = Settings()) -> DataFrame:
    """id, n_shingles, component_id (least id reachable by links) and kept, one row for each input row."""
    s = settings
    sketches = stage(sketch(docs, key, text, s), "mh-sketch")
    named = sketches.where("id is not null and n > 0")
    classes = stage(named.groupBy("n", "f1", "f2").agg(F.min("id").alias("rep")), "mh-class")
    reps = named.join(classes.withColumnRenamed("rep", "id"), ["id", "n", "f1", "f2"], "left_semi")
    banded = reps.select(F.col("id").alias("rep"), "n", F.explode(F.array_distinct("bands")).alias("bucket"))
    # every bucket's least class, which the others are compared with
    least = banded.groupBy("bucket").agg(F.count("*").alias("size"), F.min("rep").alias("p"), F.min_by("n", "rep").alias("pn")).where("size > 1")
    least = stage(least, "mh-bucket")
    starred = stage(spread_join(banded, least, "bucket", "rep", counted=least).where("rep <> p").drop("size"), "mh-star")
    wanted = stage(starred.select(F.col("rep").alias("id")).union(least.select("p")).distinct(), "mh-wanted")
    texts = pick_rows(docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text")), wanted, "id", "left_semi")
    sets = stage(full_sets(texts, s), "mh-sets")
    fits = f"100 * least(n, pn) >= {s.percent} * greatest(n, pn)"
    pairs = starred.where(fits).select(F.col("p").alias("a"), F.col("rep").alias("b"), F.col("pn").alias("na"), F.col("n").alias("nb")).distinct()
    found = stage(_verified(pairs, sets, s.percent).where("linked").select("a", "b"), "mh-links")
    labels = components(found)
    # the other members of a bucket that still lie apart
    component = F.coalesce("component", "rep").alias("component")
    rest = stage(starred.select("bucket", F.col("p").alias("family"), "rep").join(labels.withColumnRenamed("node", "rep"), "rep", "left").select("bucket", "family", "rep", component), "mh-rest")
    apart = rest.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("bucket")
    families = stage(spread_join(rest, apart, "bucket", "rep").select("family", "rep", "component").distinct(), "mh-family")
    if not families.isEmpty():
        more = stage(_family_links(families, sets, s.percent), "mh-more")
        labels = components(found.unionByName(more))
    placed = classes.join(labels.select(F.col("node").alias("rep"), "component"), "rep", "left")
    placed = placed.select("n", "f1", "f2", F.coalesce("component", "rep").alias("component"))
    own = F.when(F.col("id").isNotNull(), F.coalesce("component", "id"))
    return sketches.join(placed, ["n", "f1", "f2"], "left").select(F.col("id").alias(key), F.col("n").alias("n_shingles"), own.alias("component_id"), (F.col("id") == own).alias("kept"))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", settings: Settings = Settings()) -> DataFrame:
    """The rows of docs that stand for their group: all columns, one row of each group.

    Of several rows of the id that stays, the one with the least text stays. Rows without
    an id stay.
    """
    found = stage(near_duplicates(docs, key, text, settings).select(key, "kept"), "mh-kept")
    left = pick_rows(docs, stage(found.where("not kept").select(key).distinct(), "mh-gone"), key, "left_anti")
    repeated = stage(found.where("kept").groupBy(key).count().where("count > 1").select(key), "mh-repeated")
    if repeated.isEmpty():
        return left.select(*docs.columns)
    nth = free_name(docs, "nth__")
    first = F.row_number().over(Window.partitionBy(key).orderBy(F.col(text).asc_nulls_first(), *[F.xxhash64(c) for c in docs.columns if c not in (key, text)]))
    once = left.join(repeated, key, "left_semi").withColumn(nth, first).where(F.col(nth) == 1).select(*docs.columns)
    return left.join(repeated, key, "left_anti").select(*docs.columns).unionByName(once)


ORACLE = r"""
with recursive words as (
  select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from documents),
shingles as (
  select distinct doc_id, case when len(w) >= 3 then array_to_string(w[i:i + 2], ' ') else array_to_string(w, ' ') end as s
  from (select doc_id, w, unnest(generate_series(1, case when len(w) = 0 then 0 else greatest(len(w) - 2, 1) end)) as i from words)),
sizes as (select doc_id, count(*) as n from shingles group by doc_id),
shared as (select a.doc_id as a, b.doc_id as b, count(*) as c from shingles a join shingles b on a.s = b.s and a.doc_id < b.doc_id group by all),
links as (select a, b from shared join sizes x on x.doc_id = a join sizes y on y.doc_id = b where 100 * c >= 85 * (x.n + y.n - c)),
edges as (select a, b from links union all select b, a from links),
walk as (select doc_id as node, doc_id as seen from documents union select w.node, e.b from walk w join edges e on e.a = w.seen)
select d.doc_id, coalesce(z.n, 0)::bigint as n_shingles, m.least as component_id, d.doc_id = m.least as kept
from documents d left join sizes z using (doc_id) join (select node, min(seen) as least from walk group by node) m on m.node = d.doc_id
"""
