"""Key specifications: which sibling order a node's label path asks for.

A rule names an absolute label path and the parts of its key; paths are unique in a
specification. Nodes without a rule are unkeyed and follow their keyed siblings in input
order. Keys that sit in descendants are written to the nodes beforehand (annotate_keys).
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.encode import enc_int, local_key, part, unkeyed_key


@dataclass(frozen=True)
class Part:
    """A component of a key: the node's label or value, one of its attributes, the value of a descendant, or the text of its subtree."""

    kind: str
    name: str = ""
    type: str = "string"


@dataclass(frozen=True)
class KeyRule:
    path: tuple[str, ...]
    parts: tuple[Part, ...]
    type_rank: int = 0
    ties: str = "error"


@dataclass(frozen=True)
class KeySpec:
    rules: tuple[KeyRule, ...] = field(default_factory=tuple)

    def __post_init__(self) -> None:
        paths = [r.path for r in self.rules]
        if len(set(paths)) != len(paths):
            raise ValueError("two rules have one path")

    def validate(self, mode: str = "sort") -> KeySpec:
        """archive mode wants unique keys and every keyed path below keyed paths only."""
        if mode == "archive":
            paths = {r.path for r in self.rules}
            for r in self.rules:
                if r.ties != "error":
                    raise ValueError(f"{r.path}: an archive needs unique keys")
                if len(r.path) > 1 and r.path[:-1] not in paths:
                    raise ValueError(f"{r.path}: nothing below an unkeyed node may be keyed")
        elif mode != "sort":
            raise ValueError(mode)
        return self

    def rule_of(self, path: Column) -> Column:
        """Number of the rule for a path of types (array of strings); null: unkeyed."""
        out = F.lit(None).cast("int")
        for i, r in enumerate(self.rules):
            out = F.when(path == F.array(*[F.lit(x) for x in r.path]), i).otherwise(out)
        return out

    def frontier(self) -> set[tuple[str, ...]]:
        """Paths of the deepest keyed nodes: rules without a keyed rule below."""
        paths = [r.path for r in self.rules]
        return {p for p in paths if not any(q != p and q[: len(p)] == p for q in paths)}


def match(nodes: DataFrame, spec: KeySpec) -> DataFrame:
    """nodes (with types, the path of types from the root) with rule_id and keyed."""
    return nodes.withColumn("rule_id", spec.rule_of(F.col("types"))).withColumn("keyed", F.col("rule_id").isNotNull())


def annotate_keys(nodes: DataFrame, spec: KeySpec) -> DataFrame:
    """nodes with key_parts (readable), local_key and keyed.

    nodes: tree_id, node_id, parent_id, depth, pos, type, label, value, attrs, types and,
    for keys in descendants, ancestors (ids from the root, itself last). Descendant keys
    take the least value of the first matching type; subtree keys concatenate the values
    of the sorted descendants. Each needs one grouped pass over the descendants.
    """
    rows = match(nodes, spec)
    far = [(i, p) for i, r in enumerate(spec.rules) for p in r.parts if p.kind in ("descendant", "subtree")]
    for n, (i, p) in enumerate(far):
        inner = rows.where(F.size("types") > len(spec.rules[i].path))
        inner = inner.where(F.slice("types", 1, len(spec.rules[i].path)) == F.array(*[F.lit(x) for x in spec.rules[i].path]))
        owner = F.element_at("ancestors", len(spec.rules[i].path))
        if p.kind == "descendant":
            found = inner.where(F.col("type") == p.name).groupBy("tree_id", owner.alias("node_id")).agg(F.min("value").alias(f"far{n}"))
        else:
            text = F.concat_ws("\x01", "type", "label", "value")
            found = inner.groupBy("tree_id", owner.alias("node_id")).agg(F.array_join(F.array_sort(F.collect_list(text)), "\x02").alias(f"far{n}"))
        rows = rows.join(found, ["tree_id", "node_id"], "left")

    def source(i: int, p: Part) -> Column:
        if p.kind == "attr":
            return F.col("attrs")[p.name].cast(p.type)
        if p.kind in ("descendant", "subtree"):
            return F.col(f"far{far.index((i, p))}").cast(p.type)
        return F.col(p.kind).cast(p.type)

    key = unkeyed_key(F.col("pos"))
    shown = F.array().cast("array<struct<name:string,val:string>>")
    for i, r in enumerate(spec.rules):
        parts = [(source(i, p), p.type) for p in r.parts]
        mine = local_key(parts, r.type_rank, F.col("pos") if r.ties == "position" else None)
        names = F.array(*[F.struct(F.lit(p.name or p.kind).alias("name"), source(i, p).cast("string").alias("val")) for p in r.parts])
        key = F.when(F.col("rule_id") == i, mine).otherwise(key)
        shown = F.when(F.col("rule_id") == i, names).otherwise(shown)
    return rows.withColumn("key_parts", shown).withColumn("local_key", key).drop(*[f"far{n}" for n in range(len(far))])


def compose_abs_key(nodes: DataFrame, method: str = "levels", max_depth: int = 10_000) -> DataFrame:
    """nodes (tree_id, node_id, parent_id, local_key) with abs_key: the local keys from the root on, end to end.

    levels joins each level with the one above, D joins of N rows in all; doubling joins
    every node with the node 2**k above it, log2(D) joins of N rows, for deep chains.
    """
    from .staging import stage

    if method == "levels":
        done = None
        level = nodes.where("parent_id is null").withColumn("abs_key", F.col("local_key"))
        keys = level.select("tree_id", "node_id", "abs_key")
        for _ in range(max_depth):
            done = level if done is None else done.unionByName(level)
            above = keys.select("tree_id", F.col("node_id").alias("parent_id"), F.col("abs_key").alias("up"))
            level = stage(nodes.join(above, ["tree_id", "parent_id"]).withColumn("abs_key", F.concat("up", "local_key")).drop("up"), "abs-level")
            if level.isEmpty():
                return done
            keys = level.select("tree_id", "node_id", "abs_key")
        raise ValueError("the tree is too deep, or its links form a cycle")
    if method == "doubling":
        jump = stage(nodes.select("tree_id", "node_id", F.col("parent_id").alias("up"), F.col("local_key").alias("abs_key")), "abs-jump")
        while not jump.where("up is not null").isEmpty():
            far = jump.select("tree_id", F.col("node_id").alias("up"), F.col("up").alias("top"), F.col("abs_key").alias("more"))
            jump = stage(
                jump.join(far, ["tree_id", "up"], "left").select("tree_id", "node_id", F.col("top").alias("up"), F.when(F.col("more").isNull(), F.col("abs_key")).otherwise(F.concat("more", "abs_key")).alias("abs_key")), "abs-jump"
            )
        return nodes.join(jump.select("tree_id", "node_id", "abs_key"), ["tree_id", "node_id"])
    raise ValueError(method)


__all__ = ["KeyRule", "KeySpec", "Part", "annotate_keys", "compose_abs_key", "enc_int", "match", "part"]
