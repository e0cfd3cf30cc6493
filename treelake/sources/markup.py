"""Markup to nodes and back.

The parser repairs dirty HTML by fixed rules: void elements have no content, an open p or
li ends where a block or another li begins, a stray end tag is ignored, script and style
hold raw text, and what is open at the end is closed. The xml dialect has no such rules
and refuses markup that is not well formed.
"""

from __future__ import annotations

import html as html_module
import re
from collections.abc import Iterator

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.encode import enc_int, local_key, unkeyed_key
from ..plans.staging import stage

VOID = {"area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr"}
RAW = {"script", "style"}
ENDS_P = {"p", "div", "ul", "ol", "table", "h1", "h2", "h3", "h4", "h5", "h6", "article", "section", "nav", "footer", "header", "aside", "form", "blockquote", "pre"}
_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:[^"'>]|"[^"]*"|'[^']*')*)>""", re.S)
_ATTR = re.compile(r"""([^\s=/"'>]+)(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""")
SCHEMA = "tree_id string, node_id long, parent_id long, depth int, pos long, type string, label string, value string, attrs map<string,string>, path array<long>"


def parse(text: str, dialect: str = "html") -> Iterator[tuple]:
    """(node_id, parent_id, depth, pos, type, label, value, attrs, path of positions) in document order; text nodes have type #text."""
    counter, stack = 0, []  # stack: [node_id, tag, children so far, path]
    out = []

    def add(kind: str, label: str | None, value: str | None, attrs: dict) -> list:
        nonlocal counter
        top = stack[-1] if stack else None
        pos = top[2] if top else 0
        if top:
            top[2] += 1
        path = (top[3] if top else []) + [pos]
        out.append((counter, top[0] if top else None, len(stack), pos, kind, label, value, attrs, path))
        counter += 1
        return [counter - 1, kind, 0, path]

    stack.append(add("#document", None, None, {}))
    at, end = 0, len(text)

    pending: list[str] = []

    def words() -> None:
        """One text node for the text since the last tag; comments do not part it."""
        value = html_module.unescape("".join(pending))
        pending.clear()
        if value.strip():
            add("#text", None, value, {})

    for m in _TAG.finditer(text):
        if m.start() < at:
            continue
        if m.start() > at:
            pending.append(text[at : m.start()])
        at = m.end()
        if m[2] is None:
            continue
        words()
        tag = m[2].lower() if dialect == "html" else m[2]
        if m[1]:
            place = next((i for i in range(len(stack) - 1, 0, -1) if stack[i][1] == tag), None)
            if place is None or dialect == "xml" and place != len(stack) - 1:
                if dialect == "xml":
                    raise ValueError(f"end tag {tag} does not match")
                continue
            del stack[place:]
            continue
        if dialect == "html" and stack[-1][1] == "p" and tag in ENDS_P or dialect == "html" and tag == "li" and stack[-1][1] == "li":
            stack.pop()
        attrs = {a[1]: html_module.unescape(a[2] or a[3] or a[4] or "") for a in _ATTR.finditer(m[3].rstrip("/"))}
        node = add(tag, attrs.get("id") or attrs.get("href"), None, attrs)
        if dialect == "html" and tag in RAW:
            close = re.compile(rf"</{tag}\b[^>]*>", re.I).search(text, at)
            stack.append(node)
            if text[at : close.start() if close else end].strip():
                add("#text", None, text[at : close.start() if close else end], {})
            stack.pop()
            at = close.end() if close else end
        elif not (m[3].endswith("/") or dialect == "html" and tag in VOID):
            stack.append(node)
    pending.append(text[at:])
    words()
    if dialect == "xml" and len(stack) > 1:
        raise ValueError(f"{stack[-1][1]} is not closed")
    return iter(out)


def from_markup(docs: DataFrame, id: str, text: str, dialect: str = "html") -> DataFrame:
    """Nodes of every document, one tree each; a null text is an empty document."""

    def run(frames):
        import pandas as pd

        names = [c.split()[0] for c in SCHEMA.split(", ")]
        for pdf in frames:
            rows = [(str(i), *n) for i, t in zip(pdf["i"], pdf["t"], strict=True) for n in parse(t if isinstance(t, str) else "", dialect)]
            yield pd.DataFrame(rows, columns=names).astype({"parent_id": "Int64"})

    return docs.select(F.col(id).alias("i"), F.col(text).alias("t")).mapInPandas(run, SCHEMA)


def keyed_by_attribute(nodes: DataFrame, type: str, attribute: str) -> DataFrame:
    """nodes with keys and abs_key: nodes of one type keyed by an attribute, all others unkeyed; for shallow trees of many documents."""
    mine = (F.col("type") == type) & F.col("attrs")[attribute].isNotNull()
    local = F.when(mine, local_key([(F.col("attrs")[attribute], "string")], tie=F.col("pos"))).otherwise(unkeyed_key(F.col("pos")))
    return nodes.withColumn("local_key", local)


def to_tags(sorted_nodes: DataFrame, tree: list[str]) -> DataFrame:
    """Open and close tags of sorted nodes (depth, seq): kind 0 opens, 1 closes; seq orders them.

    A node's close stands behind its last descendant: after the row from which the depth
    first falls back to its own. It is placed by the depth of the row that follows.
    """
    if tree:
        after = F.coalesce(F.lead("depth").over(Window.partitionBy(*tree).orderBy("seq")), F.lit(-1))
        rows = sorted_nodes.withColumn("after__", after)
    else:  # one tree: the next row by a join on its place, not by a window in one task
        after = sorted_nodes.select((F.col("seq") - 1).alias("seq"), F.col("depth").alias("after__"))
        rows = sorted_nodes.join(after, "seq", "left").withColumn("after__", F.coalesce("after__", F.lit(-1)))
    closes = F.when(F.col("after__") <= F.col("depth"), F.sequence(F.col("depth"), F.greatest(F.col("after__"), F.lit(0)))).otherwise(F.array().cast("array<int>"))
    opened = rows.select(*tree, "seq", F.lit(0).alias("kind"), F.lit(0).alias("nth"), "depth", "type", "label", "value")
    closed = rows.select(*tree, "seq", F.posexplode(closes).alias("nth", "depth")).select(*tree, "seq", F.lit(1).alias("kind"), (F.col("nth") + 1).alias("nth"), "depth", F.lit(None).cast("string").alias("type"), F.lit(None).cast("string").alias("label"), F.lit(None).cast("string").alias("value"))
    return opened.unionByName(closed)


def to_markup(nodes: DataFrame) -> DataFrame:
    """Text of every parsed document: its nodes in document order, end tags placed by depth; one row a document."""
    rows = nodes.select("tree_id", "path", "depth", "type", "value", F.map_entries("attrs").alias("attrs"))
    item = F.struct("path", "depth", "type", "value", "attrs")
    whole = rows.groupBy("tree_id").agg(F.array_sort(F.collect_list(item)).alias("rows"))

    return whole.select("tree_id", F.pandas_udf(_typed(_write), "string")("rows").alias("text"))


def _typed(fn):
    """Give a scalar pandas function its type hints at run time."""
    import pandas as pd

    fn.__annotations__ = {"series": pd.Series, "return": pd.Series}
    return fn


def _write(series):
    import pandas as pd

    out = []
    for items in series:
        piece, stack = [], []
        for r in items:
            while stack and stack[-1][0] >= r["depth"]:
                piece.append(f"</{stack.pop()[1]}>")
            if r["type"] == "#text":
                raw = bool(stack) and stack[-1][1] in RAW
                piece.append(r["value"] if raw else html_module.escape(r["value"], quote=False))
            elif r["type"] != "#document":
                attrs = "".join(f' {a["key"]}="{html_module.escape(a["value"])}"' for a in r["attrs"])
                piece.append(f"<{r['type']}{attrs}>")
                if r["type"] not in VOID:
                    stack.append((r["depth"], r["type"]))
        while stack:
            piece.append(f"</{stack.pop()[1]}>")
        out.append("".join(piece))
    return pd.Series(out)


def from_json_tree(rows: DataFrame, id: str, column: str) -> DataFrame:
    """Members of JSON objects and arrays as nodes (tree_id, path, type, value), read as variant, level by level."""
    step = rows.select(F.col(id).cast("string").alias("tree_id"), F.lit("$").alias("path"), F.lit(0).alias("depth"), F.try_parse_json(F.col(column)).alias("v"))
    out, deep = None, 0
    while True:
        level = step.select("tree_id", "path", "depth", F.schema_of_variant("v").alias("type"), F.when(~F.schema_of_variant("v").rlike("^(OBJECT|ARRAY)"), F.try_variant_get("v", "$", "string")).alias("value"))
        out = level if out is None else out.unionByName(level)
        nested = step.where(F.schema_of_variant("v").rlike("^(OBJECT|ARRAY)"))
        if nested.isEmpty():
            return out
        nested.createOrReplaceTempView("treelake_variants")
        step = rows.sparkSession.sql("select tree_id, concat(path, '/', coalesce(key, cast(pos as string))) as path, depth + 1 as depth, value as v from treelake_variants, lateral variant_explode(v)")
        deep += 1
        if deep % 8 == 0:  # plans of deep values do not grow without end
            step = stage(step, "json-level")


#: Tags in a chunk of a giant document, about.
CHUNK_TAGS = 250_000
STREAM_SCHEMA = "seq long, parent_seq long, depth int, type string, label string, value string"


def from_tag_stream(tags: DataFrame, chunk_tags: int = CHUNK_TAGS) -> DataFrame:
    """Nodes (seq, parent_seq, depth, type, label, value) of one giant document given as tags (seq, kind, type, label, value).

    kind 0 opens a node, whose seq is its id, and 1 closes the innermost one. The tags are
    cut into chunks of consecutive ones; each chunk tells how many levels from before it it
    closes and what it leaves open; the driver puts these small rows (one a chunk, of a
    depth's length) together, and each chunk is read with the path that is open at its
    start. Close tags without a node raise an error.
    """
    spark = tags.sparkSession
    columns = ["seq", "kind", "type", "label", "value"]
    parts = max(1, -(-tags.count() // chunk_tags))
    dealt = stage(tags.select(*columns).repartitionByRange(parts, "seq").withColumn("chunk", F.spark_partition_id()), "tag-chunks")

    def summary(table):
        import pyarrow as pa

        table = table.sort_by("seq")
        closes, opens = 0, []
        for seq, kind in zip(table.column("seq").to_pylist(), table.column("kind").to_pylist(), strict=True):
            if kind == 0:
                opens.append(seq)
            elif opens:
                opens.pop()
            else:
                closes += 1
        return pa.table({"chunk": pa.array([table.column("chunk")[0].as_py()], pa.int32()), "closes": pa.array([closes], pa.int64()), "opens": pa.array([opens], pa.list_(pa.int64()))})

    rows = dealt.select("chunk", "seq", "kind").groupBy("chunk").applyInArrow(summary, "chunk int, closes long, opens array<long>").collect()
    if not rows:
        return spark.createDataFrame([], STREAM_SCHEMA)
    starts = spark.createDataFrame(list(chunk_starts([(r["chunk"], r["closes"], r["opens"]) for r in rows]).items()), "chunk int, path array<long>")

    def walk(table):
        import pyarrow as pa

        table = table.sort_by("seq")
        path = list(table.column("path")[0].as_py())
        place, parent, depth = [], [], []
        for i, (seq, kind) in enumerate(zip(table.column("seq").to_pylist(), table.column("kind").to_pylist(), strict=True)):
            if kind == 0:
                place.append(i)
                parent.append(path[-1] if path else None)
                depth.append(len(path))
                path.append(seq)
            elif path:
                path.pop()
            else:
                raise ValueError(f"tag {seq} closes nothing")
        mine = table.take(pa.array(place, pa.int64()))
        return pa.table([mine.column("seq"), pa.array(parent, pa.int64()), pa.array(depth, pa.int32()), *[mine.column(c) for c in ("type", "label", "value")]], names=["seq", "parent_seq", "depth", "type", "label", "value"])

    return dealt.join(F.broadcast(starts), "chunk").groupBy("chunk").applyInArrow(walk, STREAM_SCHEMA)


def chunk_summaries(tags: DataFrame) -> DataFrame:
    """For one giant document cut into chunks (chunk, seq, kind, type): how many levels each closes and which it leaves open."""
    w = Window.partitionBy("chunk").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    level = F.sum(F.when(F.col("kind") == 0, 1).otherwise(-1)).over(w)
    rows = tags.withColumn("level", level)
    low = rows.groupBy("chunk").agg(F.least(F.min("level"), F.lit(0)).alias("lowest"), F.max_by("level", "seq").alias("final"))
    ahead = Window.partitionBy("chunk").orderBy(F.desc("seq")).rowsBetween(Window.unboundedPreceding, -1)
    stays = rows.withColumn("later", F.min("level").over(ahead)).where((F.col("kind") == 0) & (F.coalesce("later", F.lit(1 << 30)) >= F.col("level")))
    opened = stays.groupBy("chunk").agg(F.transform(F.array_sort(F.collect_list(F.struct("seq", "type"))), lambda x: x["type"]).alias("opens"))
    return low.join(opened, "chunk", "left").select("chunk", (-F.col("lowest")).alias("closes"), F.coalesce("opens", F.array().cast("array<string>")).alias("opens"))


def chunk_starts(summaries: list[tuple[int, int, list[str]]]) -> dict[int, list[str]]:
    """Open path at the start of every chunk, from the summaries in order (one small row a chunk)."""
    out, path = {}, []
    for chunk, closes, opens in sorted(summaries):
        out[chunk] = list(path)
        path = path[: len(path) - closes] + list(opens)
    return out


def doc_keys(nodes: DataFrame) -> DataFrame:
    return nodes.withColumn("doc_key", F.aggregate("path", F.unhex(F.lit("")), lambda a, p: F.concat(a, enc_int(p))))
