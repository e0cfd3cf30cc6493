"""Hierarchies from relational tables, from path strings and from edges.

A node row has node_id, parent_id, depth, type, label, value, pos (place among siblings in
input order), keys (local keys from the root on), abs_key (the same end to end) and
doc_key (positions and keys from the root on, so that its order is document order).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.encode import enc_int, local_key, unkeyed_key

SCRAMBLE, MODULUS = 48271, 2147483647
NODE_COLUMNS = ["node_id", "parent_id", "depth", "type", "label", "value", "pos", "keys", "abs_key", "doc_key"]


def scrambled(ident: Column) -> Column:
    """The declared input order: a deterministic scramble of an id."""
    return (ident.cast("long") * SCRAMBLE) % MODULUS


@dataclass
class Level:
    """One level of a hierarchy. df holds this level's rows with the columns of all levels above it."""

    type: str
    df: DataFrame
    parts: list[tuple[str, str]]
    ident: list[str]
    pos: Column
    label: Column | None = None
    value: Column | None = None
    rank: int = 0
    tie: str | None = None
    keyed: bool = True
    #: The chain this kind of child hangs below, where that is not the level before.
    beside: list[Level] | None = None

    def key(self) -> Column:
        if not self.keyed:
            return unkeyed_key(self.pos)
        return local_key([(F.col(c), kind) for c, kind in self.parts], self.rank, F.col(self.tie) if self.tie else None)

    def id(self, depth: int) -> Column:
        return F.concat_ws(":", F.lit(f"{depth}{self.type[0]}"), *[F.col(c).cast("string") for c in self.ident])


def from_tables(levels: list[Level], root: str = "root", carry: tuple[str, ...] = ()) -> DataFrame:
    """Union of the levels' projections; keys of ancestors are carried along, so nothing is joined or iterated.

    carry names columns of the levels' rows that come out, too; null where a level has none.
    """
    first = levels[0].df
    spark = first.sparkSession
    root_key = local_key([])
    top = spark.range(1).select(
        F.lit("root").alias("node_id"), F.lit(None).cast("string").alias("parent_id"), F.lit(0).alias("depth"), F.lit(root).alias("type"), F.lit("root").alias("label"), F.lit(None).cast("string").alias("value"),
        F.lit(0).cast("long").alias("pos"), F.array(root_key).alias("keys"), root_key.alias("abs_key"), enc_int(F.lit(0)).alias("doc_key"),
        *[F.lit(None).alias(c) for c in carry],
    )
    out = top
    chain: list[Level] = []
    for level in levels:
        above = chain if level.beside is None else level.beside
        path = [*above, level]
        # every local key is worked out once, in a projection of its own
        named = level.df.withColumns({f"k{i}__": x.key() for i, x in enumerate(path)} | {f"p{i}__": enc_int(x.pos) for i, x in enumerate(path)})
        keys = [root_key] + [F.col(f"k{i}__") for i in range(len(path))]
        places = [enc_int(F.lit(0))] + [F.col(f"{c}{i}__") for i in range(len(path)) for c in "pk"]  # equal positions: by key
        depth = len(path)
        label = level.label if level.label is not None else F.concat_ws(":", *[F.col(c).cast("string") for c, _ in level.parts])
        rows = named.select(
            level.id(depth).alias("node_id"), (above[-1].id(depth - 1) if above else F.lit("root")).alias("parent_id"), F.lit(depth).alias("depth"), F.lit(level.type).alias("type"),
            label.alias("label"), (level.value if level.value is not None else F.lit(None)).cast("string").alias("value"), level.pos.cast("long").alias("pos"),
            F.array(*keys).alias("keys"), F.concat(*keys).alias("abs_key"), F.concat(*places).alias("doc_key"),
            *[F.col(c) if c in level.df.columns else F.lit(None).alias(c) for c in carry],
        )
        out = out.unionByName(rows)
        if level.beside is None:
            chain = path
    return out


def from_paths(paths: DataFrame, column: str, root: str = "root") -> DataFrame:
    """Nodes of all prefixes of an array column of labels; equal prefixes are one node."""
    prefixes = paths.select(F.explode(F.transform(F.sequence(F.lit(0), F.size(column)), lambda n: F.slice(F.col(column), F.lit(1), n))).alias("path")).distinct()
    keys = F.concat(F.array(local_key([])), F.transform("path", lambda x: local_key([(x, "string")])))
    depth = F.size("path")
    parent = F.when(depth == 1, F.lit("root")).when(depth > 1, F.array_join(F.slice("path", F.lit(1), depth - 1), "\x00"))
    return prefixes.select(
        F.when(depth == 0, F.lit("root")).otherwise(F.array_join("path", "\x00")).alias("node_id"), parent.alias("parent_id"), depth.alias("depth"), F.when(depth == 0, root).otherwise("step").alias("type"),
        F.when(depth == 0, F.lit("root")).otherwise(F.try_element_at("path", F.lit(-1))).alias("label"), F.lit(None).cast("string").alias("value"), F.lit(0).cast("long").alias("pos"),
        keys.alias("keys"), F.aggregate(keys, F.unhex(F.lit("")), lambda a, k: F.concat(a, k)).alias("abs_key"),
    ).withColumn("doc_key", F.col("abs_key"))


def from_edges(edges: DataFrame, key_column: str, kind: str = "string", method: str = "levels") -> DataFrame:
    """Nodes of a parent/child table (tree_id, node_id, parent_id, a key column): absolute keys by joins."""
    from ..plans.keys import compose_abs_key

    return compose_abs_key(edges.withColumn("local_key", local_key([(F.col(key_column), kind)])), method)
