"""Sharding by a hierarchical weighted hash tree.

A document descends region, rack and shard. At each node every child draws a number
from the hash of (document id, child) and its weight, an exponential race: the
smallest -ln(u) / weight wins, so children win in proportion to their weights. A
draw depends on nothing else, hence a changed weight moves documents only into or
out of the subtrees whose weights change, and a shard that comes as a region of its
own takes documents only into itself.

DataFrame functions only; no Python runs on the executors.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize, text_or_empty


@dataclass(frozen=True)
class Node:
    """A region or rack with children, or a shard. `name` is what is hashed and must
    be unique in the tree and stay when others come or go."""

    name: int
    weight: float = 1.0
    shard: int | None = None
    children: tuple["Node", ...] = field(default=())

    def total(self) -> float:
        return self.weight if self.shard is not None else sum(c.total() for c in self.children)

    def shards(self) -> list[int]:
        return [self.shard] if self.shard is not None else [s for c in self.children for s in c.shards()]


def balanced(shards: int = 16, per_rack: int = 2, racks: int = 2) -> Node:
    """Shards 0 .. shards-1 of weight 1 in racks, racks in regions. Names follow the
    level and the place: 1000s for regions, 2000s for racks, 3000s for shards."""
    step = 1_000_000
    leaves = [Node(3 * step + i, 1.0, i) for i in range(shards)]
    rack = [Node(2 * step + k, children=tuple(leaves[i : i + per_rack])) for k, i in enumerate(range(0, shards, per_rack))]
    region = [Node(step + k, children=tuple(rack[i : i + racks])) for k, i in enumerate(range(0, len(rack), racks))]
    return Node(0, children=tuple(region))


def grown(tree: Node, weight: float = 1.0) -> Node:
    """One more shard, as a rack and region of its own: no old subtree's weight
    changes, so documents move only into the new shard."""
    new, step = max(tree.shards()) + 1, 1_000_000
    at = 500_000 + new
    leaf = Node(3 * step + at, weight, new)
    return Node(tree.name, children=(*tree.children, Node(step + at, children=(Node(2 * step + at, children=(leaf,)),))))


def _levels(tree: Node) -> list[list[tuple[int, Node]]]:
    """For each level the (parent's name, child) pairs that can be reached."""
    out, level = [], [tree]
    while level := [(n.name, c) for n in level for c in n.children if c.total() > 0]:
        out.append(level)
        level = [c for _, c in level]
    return out


def _winner(key: Column, reached: Column, level: list[tuple[int, Node]]) -> Column:
    """The child of the reached node with the least -ln(u) / weight, u in (0, 1) from
    53 bits of the hash; the smaller name breaks ties."""
    children = F.array(*[F.struct(F.lit(p).alias("parent"), F.lit(c.name).alias("name"), F.lit(float(c.total())).alias("weight")) for p, c in level])

    def draw(c: Column) -> Column:
        u = (F.shiftrightunsigned(F.xxhash64(key, c["name"]), 11).cast("double") + F.lit(0.5)) / F.lit(float(2**53))
        return F.struct((-F.ln(u) / c["weight"]).alias("draw"), c["name"].alias("name"))

    # as an element, the reached node is evaluated once and not for each child
    return F.transform(F.array(reached), lambda r: F.array_min(F.transform(F.filter(children, lambda c: c["parent"] == r), draw))["name"])[0]


def assign(docs: DataFrame, tree: Node, key: str, out: str) -> DataFrame:
    """Add the shard that a document reaches: a narrow projection that draws only for
    the children of the nodes on its way. All shards are on the last level."""
    levels = _levels(tree)
    reached = F.lit(tree.name)
    for level in levels:
        reached = _winner(F.col(key), reached, level)
    shard_of = F.create_map(*[x for _, c in levels[-1] for x in (F.lit(c.name), F.lit(c.shard))])
    return docs.withColumn(out, shard_of[reached].cast("int"))


def with_slots(rows: DataFrame, shard: str = "shard", order: tuple[str, ...] = ("doc_id",), per_bucket: int = 100_000) -> DataFrame:
    """Number the rows of each shard from 0 without gaps and without bringing a shard
    into one task: rows are dealt into buckets by the hash of `order`, numbered within
    (shard, bucket), and shifted by the sizes of the shard's earlier buckets."""
    from pyspark.sql import Window

    n = rows.count()
    buckets = max(1, -(-n // per_bucket)) * 4
    dealt = rows.withColumn("__b", F.pmod(F.xxhash64(*order), F.lit(buckets)).cast("int"))
    sizes = dealt.groupBy(shard, "__b").agg(F.count("*").alias("__n"))
    before = sizes.select(
        F.col(shard), "__b", (F.sum("__n").over(Window.partitionBy(shard).orderBy("__b")) - F.col("__n")).alias("__before")
    )
    place = F.row_number().over(Window.partitionBy(shard, "__b").orderBy(*order))
    # one row for each shard and bucket: shards x 4 x rows / per_bucket
    return (
        dealt.withColumn("__p", place)
        .join(before, [shard, "__b"])
        .withColumn("slot", F.col("__before") + F.col("__p") - 1)
        .drop("__b", "__p", "__before")
    )


def shard_documents(docs: DataFrame, tree: Node | None = None, more: Node | None = None) -> DataFrame:
    """doc_id, size (UTF-8 bytes of the text plus 1), text_crc32, law, shard, slot and
    grown_shard, the shard under a tree with one more shard.

    The law is `key`: only the id and the tree decide, so rows of equal ids, null
    among them, share a shard. Null texts have size 1 and the crc of an empty text;
    repeated rows are numbered apart; other columns are left out; an empty table
    gives no rows.
    """
    tree = tree or balanced()
    text = F.encode(text_or_empty(), "UTF-8")
    rows = docs.select(
        F.col("doc_id").cast("bigint").alias("doc_id"),
        (F.octet_length(text_or_empty()).cast("bigint") + 1).alias("size"),
        F.crc32(text).alias("text_crc32"),
        F.lit("key").alias("law"),
    )
    rows = assign(assign(rows, tree, "doc_id", "shard"), more or grown(tree), "doc_id", "grown_shard")
    rows = materialize(rows, "shards")  # small: texts are read and hashed once
    return with_slots(rows, order=("doc_id", "size", "text_crc32")).select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
