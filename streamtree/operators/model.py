"""Paths, routes and persisted versions of trees.

nodes:   (node_id, level, p1_id, p2_id, p1, p2, cut, n1, n2, n, correctness, confidence, is_leaf, near1, near2, changed_at)
members: (node_id, stream_id, side, d1, d2): pivot distances as of when the object was routed, one row for each node of its route
objects: (stream_id, leaf_id, w_indexed, w_current)
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import Scratch

NODES = "node_id long, level int, p1_id long, p2_id long, p1 array<long>, p2 array<long>, cut long, n1 long, n2 long, n long, correctness double, confidence double, is_leaf boolean, near1 array<long>, near2 array<long>, changed_at int"
MEMBERS = "node_id long, stream_id long, side int, d1 long, d2 long"


@dataclass
class Tree:
    """Three tables of one version; ``update_no`` is the update they stand at."""

    nodes: DataFrame
    members: DataFrame
    objects: DataFrame
    update_no: int = 0
    _size: tuple[int, int] | None = None

    def _sizes(self) -> tuple[int, int]:
        if self._size is None:
            level, length = self.nodes.agg(F.max("level"), F.max(F.size("p1"))).first()
            self._size = (level or 0, WIDTH + 16 * max(0, length or 0))
        return self._size

    def height(self) -> int:
        """The largest level: one number, looked up once for each version."""
        return self._sizes()[0]

    def width(self) -> int:
        """Bytes of a node's row with its pivots."""
        return self._sizes()[1]

    def cut(self, scratch: Scratch) -> Tree:
        """All three written and read back, so that the next round starts from a flat plan."""
        return Tree(scratch.cut(self.nodes), scratch.cut(self.members), scratch.cut(self.objects), self.update_no)


def depth(node_id: str | Column) -> Column:
    """Levels below the root."""
    n = F.col(node_id) if isinstance(node_id, str) else node_id
    return F.length(F.regexp_replace(F.bin(n), "^0+", "")) - 1


def ancestors(node_id: str | Column) -> Column:
    """Array of the node and all above it."""
    n = F.col(node_id) if isinstance(node_id, str) else node_id
    return F.transform(F.sequence(F.lit(0), depth(n)), lambda i: F.call_function("shiftright", n, i))


def is_ancestor(a: str | Column, b: str | Column) -> Column:
    """Whether node ``a`` is strictly above node ``b``: its path begins that of ``b``."""
    a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
    return (a < b) & (F.call_function("shiftright", b, F.greatest(F.lit(0), depth(b) - depth(a))) == a)


def under(node_id: str | Column, top: int) -> Column:
    """Whether a node is ``top`` or below it."""
    n = F.col(node_id) if isinstance(node_id, str) else node_id
    return (n >= top) & (F.call_function("shiftright", n, F.greatest(F.lit(0), depth(n) - (top.bit_length() - 1))) == top)


#: Nodes above this level number fewer than 2**TOP, and at most BROADCAST bytes of them are broadcast, whatever the number of objects.
TOP = 12
BROADCAST = 64 << 20
#: Bytes that a node's row is taken to have where nothing longer is known.
WIDTH = 512


def broadcast_levels(width: int) -> int:
    """Topmost levels whose nodes, at ``width`` bytes each, stay within the bounds; the root's level at least."""
    return max(1, min(TOP, (BROADCAST // max(1, width)).bit_length() - 1))


def look_up(rows: DataFrame, nodes: DataFrame, height: int, width: int = WIDTH) -> DataFrame:
    """``rows`` joined to ``nodes`` on node_id; ``width``: bytes that a node's rows have at most, pivots included.

    The topmost nodes are met by all objects, so they would be hot keys of a shuffle; being few they are broadcast. Deeper ones
    are shuffled, and have a small share of the rows each, as cuts are medians.
    """
    top = broadcast_levels(width)
    if height < top:
        return rows.join(F.broadcast(nodes), "node_id")
    few = 1 << top
    upper = rows.where(F.col("node_id") < few).join(F.broadcast(nodes.where(F.col("node_id") < few)), "node_id")
    return upper.unionByName(rows.where(F.col("node_id") >= few).join(nodes.where(F.col("node_id") >= few), "node_id"))


def terminal(tree: Tree) -> DataFrame:
    """(stream_id, node_id): the leaf of each object."""
    return tree.objects.select("stream_id", F.col("leaf_id").alias("node_id"))


def route(tree: Tree, top: int = 1) -> DataFrame:
    """(stream_id, node_id): nodes from ``top`` down to the leaf of each object below it."""
    return tree.objects.select("stream_id", F.explode(ancestors("leaf_id")).alias("node_id")).where(under("node_id", top))


PARTS = ("nodes", "members", "objects")


def save(tree: Tree, path: str, version: int) -> None:
    """A version in a folder of its own, published by a row of ``manifest`` that is written last.

    A failure before that leaves the versions there were; a retry writes another folder. Readers of earlier versions aren't disturbed.
    """
    folder, spark = f"v{version}-{uuid.uuid4().hex}", tree.nodes.sparkSession
    for name in PARTS:
        getattr(tree, name).write.parquet(f"{path}/{folder}/{name}")
    spark.createDataFrame([(version, folder)], "version int, folder string").coalesce(1).write.mode("append").parquet(f"{path}/manifest")


def versions(spark: SparkSession, path: str) -> dict[int, str]:
    """Folder of each published version: one row a version comes to the driver. Of a version published twice one folder counts, the same for all readers."""
    rows = spark.read.schema("version int, folder string").parquet(f"{path}/manifest").groupBy("version").agg(F.min("folder").alias("folder")).orderBy("version").collect()
    return {r["version"]: r["folder"] for r in rows}


def load(spark: SparkSession, path: str, version: int | None = None) -> Tree:
    """A version, or the latest: its folder alone is read."""
    known = versions(spark, path)
    version = max(known) if version is None else version
    return Tree(*(spark.read.parquet(f"{path}/{known[version]}/{x}") for x in PARTS), update_no=version)


def history(spark: SparkSession, path: str, name: str = "nodes") -> DataFrame:
    """One table of all published versions, with ``version``."""
    out = None
    for version, folder in versions(spark, path).items():
        one = spark.read.parquet(f"{path}/{folder}/{name}").withColumn("version", F.lit(version))
        out = one if out is None else out.unionByName(one)
    return out


def register_views(tree: Tree) -> None:
    """Temporary views tree_nodes, tree_members and tree_objects."""
    for name in ("nodes", "members", "objects"):
        getattr(tree, name).createOrReplaceTempView(f"tree_{name}")


def shape(nodes: DataFrame) -> DataFrame:
    """Nodes, leaves, height, and how full and even leaves are."""
    leaf = F.col("is_leaf")
    return nodes.agg(
        F.count("*").alias("nodes"),
        F.count_if(leaf).alias("leaves"),
        (F.max("level") - F.min("level") + 1).cast("long").alias("height"),
        F.min(F.when(leaf, F.col("n"))).alias("least_leaf"),
        F.max(F.when(leaf, F.col("n"))).alias("largest_leaf"),
        F.avg(F.when(leaf, F.col("n"))).alias("mean_leaf"),
        F.avg(F.when(~leaf, F.least("n1", "n2") / F.col("n"))).alias("balance"),
    )
