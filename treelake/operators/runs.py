"""The two-phase run sorter: runs by replacement selection on every node, then merging.

Phase 1 reads nodes in document order and keeps one heap of children for every open or
unfinished node. When memory is full it writes the finished subtree with the least key
above the last one written at its level, descending through unfinished nodes and
climbing from nodes that have only children for the next run. A child that arrives below
its parent's last written child waits for the next run. A run is a tree of its own that
begins with the root.

Phase 2 merges runs: inner nodes that several runs repeat become one. ``exchange`` does it
in one range exchange; ``levelled`` merges fan_in runs at a time, staging each level.

A partition is a segment with runs of its own; it is given the open ancestors of its
first node, so its runs are trees too. Results do not depend on segments, only the
number of runs does.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.cost import Phases
from ..plans.staging import drop_staged, number_rows, stage


@dataclass(slots=True)
class _Node:
    key: bytes
    order: int
    payload: tuple | int | None
    parent: _Node | None
    depth: int
    heap: list = field(default_factory=list)
    later: list = field(default_factory=list)
    #: Children in memory that are finished.
    done: int = 0
    complete: bool = False
    entered: bool = False
    #: Not all of the subtree comes in one piece. What lies above a split node is split, too.
    split: bool = False
    written: int = -1
    last: tuple | None = None

    def sort_key(self) -> tuple:
        return (self.key, self.order)


class Tally:
    """Comparisons within sibling lists, and those between nodes of different parents (none)."""

    def __init__(self) -> None:
        self.sibling = self.cross = 0

    def item(self, node: _Node) -> tuple:
        return _Counted((node.key, node.order, node, self))


class _Counted(tuple):
    __slots__ = ()

    def __lt__(self, other) -> bool:
        tally = self[3]
        if self[2].parent is other[2].parent:
            tally.sibling += 1
        else:
            tally.cross += 1
        return self[:2] < other[:2]


def _item(node: _Node) -> tuple:
    return (node.key, node.order, node)


class RunFormer:
    """Forms the runs of one segment. emit(run, node, whole) is called in the order of the run.

    A node that has no payload is a seed: an ancestor from before the segment. tally
    counts comparisons. Every open node lies on one path, so only that path is walked
    to find out whether something below it can be written.
    """

    def __init__(self, mem_nodes: int, emit, whole_subtree: bool = True, policy: str = "replace", tally: Tally | None = None) -> None:
        self.room, self.emit, self.mark, self.policy = mem_nodes, emit, whole_subtree, policy
        self.item = _item if tally is None else tally.item
        self.count = self.run = self.arrived = self.fresh = 0
        self.root: _Node | None = None
        self.open: list[_Node] = []
        self.open_keys: list[bytes] = []
        self.path: list[_Node] = []

    def start(self, key: bytes, payload) -> None:
        """A start tag: the node is a child of the innermost open node."""
        if self.policy == "fill":
            if self.count >= self.room:
                self._flush_all()
        else:
            while self.count >= self.room:
                self._evict()
        parent = self.open[-1] if self.open else None
        node = _Node(key, self.arrived, payload, parent, len(self.open), split=payload is None)
        self.arrived += 1
        self.fresh += 1
        self.count += 1
        if parent is None:
            self.root = node
        else:
            now = parent.written == self.run
            late = now and parent.last is not None and self._before(node, parent.last)
            # below a node that has been left in this run everything waits
            if late or now and not parent.entered:
                parent.later.append(self.item(node))
            else:
                heapq.heappush(parent.heap, self.item(node))
        self.open.append(node)
        self.open_keys.append(key)

    def _before(self, node: _Node, last: tuple) -> bool:
        return self.item(node) < last

    def end(self) -> None:
        node = self.open.pop()
        self.open_keys.pop()
        node.complete = True
        if node.parent is not None and not node.entered:
            node.parent.done += 1

    def _first(self, node: _Node) -> _Node | None:
        """The child to write next: least key of this run that holds something finished."""
        while node.heap:
            item = heapq.heappop(node.heap)
            child = item[2]
            if child.complete:
                node.done -= 1
                return child
            if self._has_victim(child):
                return child
            node.later.append(item)
        return None

    def _has_victim(self, node: _Node) -> bool:
        """Whether an open node holds something finished: some node of the open path from it on has a finished child."""
        return any(n.done for n in self.open[node.depth :])

    def _enter(self, node: _Node) -> None:
        """Write an unfinished node on the way down; what waited below it is of this run now."""
        node.heap = node.heap + node.later
        node.later = []
        heapq.heapify(node.heap)
        node.written, node.last, node.split, node.entered = self.run, None, True, True
        self.emit(self.run, node, False)
        self.path.append(node)

    def _evict(self) -> None:
        """Write one finished subtree; frees its nodes."""
        if self.root is None or self.root.complete and not (self.root.heap or self.root.later) and len(self.path) < 2:
            return
        fresh = 0
        while True:
            if not self.path:
                self._enter(self.root)
            node = self.path[-1]
            child = self._first(node)
            if child is None:
                self.path.pop()
                node.entered = False
                if node is self.root:
                    fresh += 1
                    if fresh > 1 or not node.later:
                        if node.later or not node.complete:
                            raise ValueError("memory holds an open path alone: mem_nodes must exceed the depth by two at least")
                        return
                    self.run += 1
                    continue
                if node.complete and not node.later:
                    self.count -= 1
                    if self.count < self.room:
                        return
                else:
                    node.parent.later.append(self.item(node))
                    node.parent.done += node.complete
                continue
            node.last = self.item(child)
            if child.complete:
                self._write(child)
                return
            self._enter(child)

    def _write(self, node: _Node) -> None:
        """Write a finished subtree, root first, children by key."""
        todo = [node]
        while todo:
            n = todo.pop()
            self.emit(self.run, n, self.mark and not n.split)
            self.count -= 1
            if n.heap or n.later:
                todo += [x[2] for x in reversed(sorted(n.heap + n.later))]
                n.heap = n.later = ()  # no cycle is left: the subtree's memory is free at once

    def _flush_all(self) -> None:
        """Instead of replacement selection: write all that is in memory as one run; the open path stays."""
        todo = [self.root]
        while todo:
            n = todo.pop()
            self.emit(self.run, n, False)
            todo += [x[2] for x in reversed(sorted(n.heap + n.later))]
        for i, n in enumerate(self.open):
            n.heap = [self.item(below) for below in self.open[i + 1 : i + 2]]
        self.run += 1
        self.fresh, self.count = 0, len(self.open)
        if self.count >= self.room:
            raise ValueError("memory holds an open path alone: mem_nodes must exceed the depth by two at least")

    def drain(self) -> None:
        """After the last node: finish this run and, for what is marked, one more.

        What is still open may go on in the next segment, so it is no whole subtree.
        """
        while self.open:
            self.open[-1].split = True
            self.end()
        if self.root is None:
            return
        if self.policy == "fill":
            if self.fresh or not self.run:
                self.room += 1 << 62
                self._flush_all()
            return
        if not (self.root.heap or self.root.later) and self.root.written < 0:
            self.emit(self.run, self.root, False)
            return
        while self.root.heap or self.root.later or len(self.path) > 1:
            self._evict()


def form_local(rows: list[tuple[int, bytes]], mem_nodes: int, **options) -> list[tuple[int, int, bool]]:
    """Runs of one segment of (depth, local key) rows in document order: (run, row number, whole) in run order."""
    out: list[tuple[int, int, bool]] = []
    former = RunFormer(mem_nodes, lambda run, n, whole: out.append((run, n.payload, whole)), **options)
    for i, (depth, key) in enumerate(rows):
        while len(former.open) > depth:
            former.end()
        former.start(key, i)
    former.drain()
    return out


RUN_SCHEMA = "segment_id int, run_id int, seq long, depth int, node_id string, parent_id string, type string, label string, value string, keys array<binary>, abs_key binary, whole_subtree boolean, seed boolean"
COUNTER_SCHEMA = "segment_id int, arrived long, seeds long, written long, runs long, most_resident long, sibling_cmp long, cross_cmp long"
#: Rows of runs that a task holds before it hands them on.
HELD = 8192


def _feed(former: RunFormer, path: list[bytes], payload: tuple) -> int:
    """Hand the former a node by the local keys from the root on: closes what does not lie above it; gives the number of seeds started."""
    last = len(path) - 1
    while len(former.open) > last or former.open_keys != path[: len(former.open)]:
        former.end()
    seeds = 0
    while len(former.open) < last:
        former.start(path[len(former.open)], None)
        seeds += 1
    former.start(path[last], payload)
    return seeds


def _segments(nodes: DataFrame, segments: int | None, columns: list[str]) -> DataFrame:
    dealt = nodes.repartitionByRange(segments, "doc_key") if segments else nodes.repartitionByRange("doc_key")
    return dealt.sortWithinPartitions("doc_key").select(*columns, F.spark_partition_id().alias("segment_id"))


def form_runs(nodes: DataFrame, mem_nodes: int, whole_subtree: bool = True, policy: str = "replace", segments: int | None = None) -> DataFrame:
    """Run table of nodes in document order (doc_key): one row for each node and run it stands in.

    policy "fill" sorts each memory load whole instead (runs of length m, not about 2m).
    A task holds mem_nodes nodes with their payload, one batch of input and a few rows of output.
    """
    payload = ["node_id", "parent_id", "type", "label", "value"]
    ordered = _segments(nodes, segments, ["keys", *payload])

    def run(batches):
        import pyarrow as pa

        fields = [("segment_id", pa.int32()), ("run_id", pa.int32()), ("seq", pa.int64()), ("depth", pa.int32()), *[(c, pa.string()) for c in payload], ("keys", pa.list_(pa.binary())), ("abs_key", pa.binary()), ("whole_subtree", pa.bool_()), ("seed", pa.bool_())]
        schema = pa.schema(fields)
        rows: list[tuple] = []
        nothing = (None,) * len(payload)
        segment, seq, current = 0, -1, -1

        def emit(run_id, node, whole):
            nonlocal seq, current
            seq, current = (seq + 1, current) if run_id == current else (0, run_id)
            path, at = [], node
            while at is not None:
                path.append(at.key)
                at = at.parent
            path.reverse()
            rows.append((segment, run_id, seq, node.depth, *(node.payload or nothing), path, b"".join(path), whole, node.payload is None))

        def handed_on():
            columns = list(zip(*rows, strict=True))
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)

        former = RunFormer(mem_nodes, emit, whole_subtree, policy)
        for batch in batches:
            columns = [c.to_pylist() for c in batch.columns]
            segment = columns[-1][0] if len(columns[-1]) else segment
            for path, *rest in zip(*columns[:-1], strict=True):
                _feed(former, path, tuple(rest))
                if len(rows) >= HELD:
                    yield handed_on()
        former.drain()
        if rows:
            yield handed_on()

    return ordered.mapInArrow(run, RUN_SCHEMA)


SHAPE_SCHEMA = "segment_id int, run_id int, node long, parent long, whole_subtree boolean, seed boolean"


def run_shape(nodes: DataFrame, mem_nodes: int, whole_subtree: bool = True, policy: str = "replace", segments: int | None = None) -> DataFrame:
    """The rows of form_runs without keys and payload: nodes and parents by their place in the segment's input (-1: no parent).

    The same runs, formed in the same way, for what only counts them. Keys are cut from
    the batch's bytes, and a node's whole path is read only where ancestors are missing.
    """
    ordered = _segments(nodes, segments, ["keys"])

    def run(batches):
        import gc

        import numpy as np
        import pyarrow as pa

        schema = pa.schema([("segment_id", pa.int32()), ("run_id", pa.int32()), ("node", pa.int64()), ("parent", pa.int64()), ("whole_subtree", pa.bool_()), ("seed", pa.bool_())])
        rows: list[tuple] = []
        segment = -1

        def emit(run_id, node, whole):
            rows.append((run_id, node.order, node.parent.order if node.parent is not None else -1, whole, node.payload is None))

        def handed_on():
            columns = list(zip(*rows, strict=True))
            rows.clear()
            return pa.RecordBatch.from_arrays([pa.array([segment] * len(columns[0]), pa.int32()), *[pa.array(c, f.type) for c, f in zip(columns, list(schema)[1:], strict=True)]], schema=schema)

        collected = gc.isenabled()
        gc.disable()  # nodes form no cycles once they are written; looking for some would cost more than forming runs
        try:
            former = RunFormer(mem_nodes, emit, whole_subtree, policy)
            above: list[bytes] = []  # absolute keys of the open nodes
            for batch in batches:
                if not batch.num_rows:
                    continue
                segment = batch.column(1)[0].as_py()
                lists = batch.column(0)
                values = lists.values
                ends = np.frombuffer(values.buffers()[1], np.int32)[values.offset : values.offset + len(values) + 1].tolist()
                data = values.buffers()[2].to_pybytes()
                places = lists.offsets.to_pylist()
                for a, b in zip(places[:-1], places[1:], strict=True):
                    depth = b - a - 1
                    first, cut, last = ends[a], ends[b - 1], ends[b]
                    while len(former.open) > depth:
                        former.end()
                    if depth == len(former.open) and (not depth or above[depth - 1] == data[first:cut]):
                        former.start(data[cut:last], ())
                    else:
                        _feed(former, [data[ends[i] : ends[i + 1]] for i in range(a, b)], ())
                        above = [data[first : ends[i + 1]] for i in range(a, b - 1)]
                    above[depth:] = [data[first:last]]
                    if len(rows) >= 8 * HELD:
                        yield handed_on()
            former.drain()
            if rows:
                yield handed_on()
        finally:
            if collected:
                gc.enable()

    return ordered.mapInArrow(run, SHAPE_SCHEMA)


def run_counters(nodes: DataFrame, mem_nodes: int, whole_subtree: bool = True, policy: str = "replace", segments: int | None = None) -> DataFrame:
    """What forming runs costs, a row for each segment: nodes read, seeds, rows written, runs, most nodes in memory, comparisons of siblings and of others."""
    ordered = _segments(nodes, segments, ["keys"])

    def run(batches):
        import pyarrow as pa

        tally = Tally()
        written = seeds = arrived = most = 0
        segment = -1

        def emit(run_id, node, whole):
            nonlocal written
            written += 1

        former = RunFormer(mem_nodes, emit, whole_subtree, policy, tally)
        for batch in batches:
            if batch.num_rows:
                segment = batch.column(1)[0].as_py()
            for path in batch.column(0).to_pylist():
                seeds += _feed(former, path, ())
                arrived += 1
                most = max(most, former.count)
        former.drain()
        if arrived:
            runs = former.run + (policy != "fill")
            yield pa.RecordBatch.from_pydict(dict(zip([c.split()[0] for c in COUNTER_SCHEMA.split(", ")], ([x] for x in (segment, arrived, seeds, written, runs, most, tally.sibling, tally.cross)), strict=True)), schema=pa.schema([("segment_id", pa.int32()), *[(c.split()[0], pa.int64()) for c in COUNTER_SCHEMA.split(", ")[1:]]]))

    return ordered.mapInArrow(run, COUNTER_SCHEMA)


def run_stats(runs: DataFrame) -> DataFrame:
    """Length of every run, and how much of it came as whole subtrees."""
    return runs.groupBy("segment_id", "run_id").agg(F.count("*").alias("nodes"), F.sum(F.col("whole_subtree").cast("int")).alias("whole"))


def sibling_run_span(runs: DataFrame) -> DataFrame:
    """Runs that each parent's children stand in: first, last and how many; they form an interval."""
    kids = runs.where("parent >= 0").withColumnRenamed("parent", "parent_key") if "parent" in runs.columns else runs.where("depth > 0").withColumn("parent_key", F.slice("keys", F.lit(1), F.size("keys") - 1))
    return kids.groupBy("segment_id", "parent_key").agg(F.min("run_id").alias("first_run"), F.max("run_id").alias("last_run"), F.countDistinct("run_id").alias("runs"))


def duplication(runs: DataFrame) -> DataFrame:
    """Rows, distinct nodes, and the most copies of one node within a run (1)."""
    copies = runs.groupBy("segment_id", "run_id", "abs_key").count()
    return copies.agg(F.sum("count").alias("rows"), F.countDistinct("abs_key").alias("nodes"), F.max("count").alias("most_in_a_run"))


def whole_subtree_share(runs: DataFrame) -> DataFrame:
    return runs.agg(F.avg(F.col("whole_subtree").cast("double")).alias("share"))


def page_reads(runs: DataFrame, page_nodes: int, busy_nodes: int = 0) -> DataFrame:
    """How a merge of all runs at once reads pages of page_nodes rows: one row.

    pages, first (needed at the start, one a run), later (each asked for when the page
    before it is used up), waits (later ones whose turn comes within busy_nodes rows of
    output after the one before, so that one page read ahead for the run whose last key is
    least does not arrive in time) and most_ahead (the greatest number of pages wanted
    within busy_nodes rows: buffers that hide all reads).
    """
    rows = number_rows(runs.select("segment_id", "run_id", "seq", "abs_key"), [F.col("abs_key"), F.col("segment_id"), F.col("run_id")], name="place", keep=["segment_id", "run_id", "seq"])
    pages = rows.withColumn("page", F.floor(F.col("seq") / page_nodes)).groupBy("segment_id", "run_id", "page").agg(F.max("place").alias("used_up"))
    pages = stage(pages, "pages")
    asked = pages.select("segment_id", "run_id", (F.col("page") + 1).alias("page"), F.col("used_up").alias("asked_at"))
    wanted = number_rows(pages.join(asked, ["segment_id", "run_id", "page"]).select("asked_at"), [F.col("asked_at")], name="nth")
    before = wanted.select((F.col("nth") + 1).alias("nth"), F.col("asked_at").alias("before"))
    gaps = wanted.join(before, "nth", "left")
    crowd = wanted.groupBy(F.floor(F.col("asked_at") / max(1, busy_nodes)).alias("span")).count()
    counts = pages.agg(F.count("*").alias("pages"), F.count(F.when(F.col("page") == 0, 1)).alias("first"))
    waits = gaps.agg(F.count("*").alias("later"), F.count(F.when(F.col("asked_at") - F.col("before") < busy_nodes, 1)).alias("waits"))
    return counts.join(F.broadcast(waits)).join(F.broadcast(crowd.agg(F.coalesce(F.max("count"), F.lit(0)).alias("most_ahead"))))


def sibling_prefetch(runs: DataFrame) -> DataFrame:
    """Pages to fetch when a merge reaches a parent whose children stand in consecutive runs: one a run."""
    return sibling_run_span(runs).where("last_run > first_run").withColumn("pages", F.col("last_run") - F.col("first_run") + 1)


# --- codec -------------------------------------------------------------------


def encode_run(rows: DataFrame, by: list[str], seq: str = "seq") -> DataFrame:
    """rows in preorder with marker: / first child, | sibling, ^ for each level up; empty for a root.

    Without by the rows are one run numbered from 0 on; the row before comes by a join on
    its place then, not by a window in one task.
    """
    if by:
        marked = rows.withColumn("up__", F.lag("depth").over(Window.partitionBy(*by).orderBy(seq)))
    else:
        marked = rows.join(rows.select((F.col(seq) + 1).alias(seq), F.col("depth").alias("up__")), seq, "left")
    step = F.col("depth") - F.col("up__")
    marker = F.when(F.col("up__").isNull(), "").when(step > 0, "/").when(step == 0, "|").otherwise(F.repeat(F.lit("^"), -step))
    return marked.withColumn("marker", marker).drop("up__")


def decode_run(rows: DataFrame, by: list[str], seq: str = "seq", chunk: int = 1 << 20) -> DataFrame:
    """Depths from markers alone: a running sum of the steps; a single run (no by) is summed in chunks of consecutive rows."""
    step = F.when(F.col("marker") == "/", 1).when(F.col("marker").startswith("^"), -F.length("marker")).otherwise(0)
    if by:
        return rows.withColumn("depth_read", F.sum(step).over(Window.partitionBy(*by).orderBy(seq).rowsBetween(Window.unboundedPreceding, 0)).cast("int"))
    cut = rows.withColumns({"chunk__": F.floor(F.col(seq) / chunk), "step__": step})
    w = Window.partitionBy("chunk__").orderBy(seq).rowsBetween(Window.unboundedPreceding, 0)
    before, start = [], 0
    for c, total in sorted(tuple(r) for r in cut.groupBy("chunk__").agg(F.sum("step__")).collect()):
        before.append((c, start))
        start += total
    starts = rows.sparkSession.createDataFrame(before, "chunk__ long, start__ long")
    return cut.join(F.broadcast(starts), "chunk__").withColumn("depth_read", (F.sum("step__").over(w) + F.col("start__")).cast("int")).drop("chunk__", "step__", "start__")


def key_bytes(nodes: DataFrame) -> DataFrame:
    """Bytes of all keys in full and with each stored once, as a run does."""
    return nodes.agg(F.sum(F.length("abs_key")).alias("full_bytes"), F.sum(F.length(F.element_at("keys", -1))).alias("local_bytes"))


# --- merging -----------------------------------------------------------------


def _collapse(rows: DataFrame, by: list[str]) -> DataFrame:
    """One row a node: inner nodes written on the way down are repeated by runs, subtrees never."""
    payload = ["depth", "node_id", "parent_id", "type", "label", "value", "keys"]
    once = rows.where("whole_subtree").select(*by, "abs_key", *payload)
    # a real row before a seed of the same node
    best = F.max_by(F.struct(*payload), F.when(F.col("seed"), 0).otherwise(1))
    inner = rows.where("not whole_subtree").groupBy(*by, "abs_key").agg(best.alias("p")).select(*by, "abs_key", "p.*")
    return once.unionByName(inner)


def collapse_runs(runs: DataFrame) -> DataFrame:
    """The nodes of a run table, each once, in no order: what a last merge hands on."""
    return _collapse(runs, [])


def merge_groups(n_runs: int, spans: list[tuple[int, int]], fan_in: int) -> list[int]:
    """Group of each run in a first merge level that brings sibling groups together.

    spans are (first, last) run of sibling groups, most important first. A span of at most
    fan_in free runs is one group; the runs between are grouped in order, fan_in at a time.
    """
    owner = [-1] * n_runs
    groups = 0
    for first, last in spans:
        mine = range(first, last + 1)
        if 1 < len(mine) <= fan_in and last < n_runs and all(owner[r] < 0 for r in mine):
            for r in mine:
                owner[r] = groups
            groups += 1
    out, shown, room, current = [], {}, 0, -1
    for r in range(n_runs):
        if owner[r] >= 0:
            room = 0
            if owner[r] not in shown:
                shown[owner[r]] = len(set(out))
            out.append(shown[owner[r]])
        else:
            if room == 0:
                current, room = len(set(out)), fan_in
            room -= 1
            out.append(current)
    return out


def merge_runs(runs: DataFrame, mode: str = "exchange", fan_in: int = 16, group_merge: bool = False, marked: bool = True) -> tuple[DataFrame, int]:
    """Sorted nodes with seq, and the number of merge levels taken.

    marked: most rows are marked as whole subtrees, so that little has to be united before
    the exchange, and its input need not be staged once more.

    group_merge (levelled, more than one level, one segment): the first level's groups
    follow the runs that the widest sibling groups span, so that these are whole early.
    """
    if mode == "exchange":
        return number_rows(_collapse(runs, []), [F.col("abs_key")], settled=marked), 1
    if mode != "levelled" or fan_in < 2:
        raise ValueError("mode is exchange or levelled, fan_in at least 2")
    ids = [tuple(r) for r in runs.select("segment_id", "run_id").distinct().orderBy("segment_id", "run_id").collect()]
    table = runs.sparkSession.createDataFrame([(*x, i) for i, x in enumerate(ids)], "segment_id int, run_id int, run_ord int")
    rows = runs.join(F.broadcast(table), ["segment_id", "run_id"]).drop("segment_id", "run_id")
    left, levels = len(ids), 0
    while left > 1:
        levels += 1
        if group_merge and levels == 1 and left > fan_in and len({x[0] for x in ids}) == 1:
            widest = sibling_run_span(runs).where("last_run > first_run").orderBy(F.desc(F.col("last_run") - F.col("first_run")), "first_run")
            place = {x[1]: i for i, x in enumerate(ids)}
            groups = merge_groups(left, [(place[r["first_run"]], place[r["last_run"]]) for r in widest.limit(1000).collect()], fan_in)
            to = runs.sparkSession.createDataFrame(list(enumerate(groups)), "run_ord int, run_group int")
            grouped = rows.join(F.broadcast(to), "run_ord").drop("run_ord").withColumnRenamed("run_group", "run_ord")
            left = len(set(groups)) * fan_in
        else:
            grouped = rows.withColumn("run_ord", F.floor(F.col("run_ord") / fan_in).cast("int"))
        merged = _collapse(grouped, ["run_ord"]).withColumns({"whole_subtree": F.lit(False), "seed": F.col("node_id").isNull()})
        before, rows = rows, stage(merged.repartitionByRange("run_ord", "abs_key").sortWithinPartitions("run_ord", "abs_key"), "merge-level")
        drop_staged(before)  # a level that no other reads; the run table given is the caller's
        left = -(-left // fan_in)
    return number_rows(_collapse(rows.withColumn("whole_subtree", F.lit(False)) if levels else rows, []), [F.col("abs_key")]), levels


def run_sort(nodes: DataFrame, mem_nodes: int = 65_536, fan_in: int | None = None, whole_subtree: bool = True, segments: int | None = None, policy: str = "replace", phases: Phases | None = None) -> tuple[DataFrame, DataFrame]:
    """Both phases: sorted nodes with seq, and the run table (staged). phases takes the seconds of either."""
    phases = phases or Phases()
    with phases("form"):
        runs = stage(form_runs(nodes, mem_nodes, whole_subtree, policy, segments), "runs")
    with phases("merge"):
        out, _ = merge_runs(runs, "exchange" if fan_in is None else "levelled", fan_in or 16, marked=whole_subtree and policy == "replace")
    return out, runs
