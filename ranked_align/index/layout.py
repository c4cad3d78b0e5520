"""Tables of the disk layout: inner nodes level by level, leaves by position, symbols in blocks.

tree_nodes: shard, node_no (level order, siblings side by side), parent, depth, position (of the
node's arc in the symbols), first_child (is_leaf, ref), last_sibling, lo, hi.
tree_leaves: shard, position, right_sibling (position of the next leaf of the same parent, -1 if none).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ranked_align.alphabet import Alphabet
from ranked_align.index.tree import ShardIndex, stored

_RAW = "shard bigint, node_no int, parent int, depth int, position bigint, is_leaf boolean, lo bigint, hi bigint, min_len int, max_len int, at_end boolean"
#: Nodes and symbol blocks of one batch.
NODES, BLOCKS = 1 << 16, 1 << 9


def raw_nodes(index: DataFrame) -> DataFrame:
    """All nodes of each shard, leaves too, in level order; min_len and max_len: lengths of the sequences below."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                n, tree = len(ix), ix.node_arrays()
                lo, hi, parent, leaf = tree["lo"], tree["hi"], tree["parent"], tree["is_leaf"]
                above = np.where(parent >= 0, tree["depth"][parent], 0)  # a leaf hangs on its parent's depth
                position, end, low, high = (np.zeros(len(lo), t) for t in (np.int64, bool, np.int32, np.int32))
                if n:
                    at = np.asarray(ix.at, np.int64)
                    position, end = at[lo], ix.codes[at[lo] + above] == 0
                    below = np.append(np.bincount(ix.seq, minlength=len(ix.seq_ids))[ix.seq], 0)
                    edge = np.stack([lo, hi], axis=1).reshape(-1)
                    low, high = np.minimum.reduceat(below, edge)[::2], np.maximum.reduceat(below, edge)[::2]
                cols = (np.full(len(lo), row["shard"]), np.arange(len(lo)), parent, np.where(leaf, above, tree["depth"]), position, leaf, lo, hi, low, high, end)
                types = {"bigint": pa.int64(), "int": pa.int32(), "boolean": pa.bool_()}
                made = pa.RecordBatch.from_pydict({c.split()[0]: pa.array(v).cast(types[c.split()[1]]) for c, v in zip(_RAW.split(", "), cols)})
                for k in range(0, len(lo), NODES):
                    yield made.slice(k, NODES)

    return index.mapInArrow(run, _RAW)


def ranks(index: DataFrame) -> DataFrame:
    """shard, rank, seq_id, pos of every suffix."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                at = np.arange(len(ix))
                yield pa.RecordBatch.from_pydict({"shard": pa.array(np.full(len(ix), row["shard"], np.int64)), "rank": pa.array(at), "seq_id": pa.array(ix.seq_ids[ix.seq_of(at)]), "pos": pa.array(ix.pos_of(at).astype(np.int32))})

    return index.mapInArrow(run, "shard bigint, rank bigint, seq_id bigint, pos int")


def root_arcs(index: DataFrame, alphabet: Alphabet) -> DataFrame:
    """symbol, first, last: the least and the greatest suffix, to the depth of the order, below each arc of each shard's root."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                ix = ShardIndex.unpack(row)
                if not len(ix):
                    continue
                _, lo, hi, symbol = ix.children(np.zeros(1, np.int64), np.full(1, len(ix)), np.zeros(1, np.int64))
                text = lambda rank: alphabet.text(ix.codes[ix.at[rank]:ix.at[rank] + ix.depth].tobytes().split(b"\0")[0])
                yield pa.RecordBatch.from_pydict({"symbol": pa.array(symbol.astype(np.int32)), "first": pa.array([text(x) for x in lo]), "last": pa.array([text(x - 1) for x in hi])})

    return index.mapInArrow(run, "symbol int, first string, last string")


def level_order(nodes: DataFrame) -> DataFrame:
    """tree_nodes: inner nodes renumbered level by level; children of a node are consecutive."""
    inner = nodes.where("not is_leaf").withColumn("new_no", (F.row_number().over(Window.partitionBy("shard").orderBy("node_no")) - 1).cast("int"))
    first = Window.partitionBy("shard", "parent").orderBy("node_no")
    child = nodes.where("parent >= 0").withColumn("_k", F.row_number().over(first)).where("_k = 1").select("shard", F.col("parent").alias("node_no"), F.col("is_leaf").alias("_leaf"), F.col("node_no").alias("_child"), F.col("position").alias("_pos"))
    number = inner.select("shard", F.col("node_no").alias("_child"), F.col("new_no").alias("_child_no"))
    parents = inner.select("shard", F.col("node_no").alias("parent"), F.col("new_no").alias("parent_no"))
    last = F.lead("node_no").over(first).isNull()
    out = inner.withColumn("last_sibling", last).join(child, ["shard", "node_no"], "left").join(number, ["shard", "_child"], "left").join(parents, ["shard", "parent"], "left")
    return out.select(
        "shard", F.col("new_no").alias("node_no"), F.coalesce("parent_no", F.lit(-1)).alias("parent"), "depth", "position",
        F.struct(F.col("_leaf").alias("is_leaf"), F.when(F.col("_leaf"), F.col("_pos")).otherwise(F.col("_child_no").cast("bigint")).alias("ref")).alias("first_child"),
        "last_sibling", "lo", "hi", "min_len", "max_len",
    )


def leaves(nodes: DataFrame) -> DataFrame:
    """tree_leaves by position with a pointer to the next sibling leaf."""
    w = Window.partitionBy("shard", "parent").orderBy("node_no")
    leaf = nodes.where("is_leaf")
    return leaf.select("shard", "position", F.coalesce(F.lead("position").over(w), F.lit(-1)).cast("bigint").alias("right_sibling"))


def clustered_leaves(nodes: DataFrame) -> DataFrame:
    """The alternative layout: leaves next to their parents; slot is a leaf's place in parent order."""
    leaf = nodes.where("is_leaf")
    return leaf.select("shard", (F.row_number().over(Window.partitionBy("shard").orderBy("parent", "node_no")) - 1).cast("bigint").alias("slot"), "position", "parent")


def symbols(index: DataFrame, block: int = 2048) -> DataFrame:
    """symbols: shard, block_no, codes of `block` bytes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in stored(batch):
                codes = memoryview(row["codes"])
                n = -(-len(codes) // block)
                for k in range(0, n, BLOCKS):
                    own = range(k, min(n, k + BLOCKS))
                    cut = [bytes(codes[i * block:(i + 1) * block]) for i in own]
                    yield pa.RecordBatch.from_pydict({"shard": pa.array([row["shard"]] * len(cut), pa.int64()), "block_no": pa.array(own, pa.int64()), "codes": pa.array(cut, pa.binary())})

    return index.select("shard", "codes").mapInArrow(run, "shard bigint, block_no bigint, codes binary")


def shape(nodes: DataFrame) -> DataFrame:
    """inner and leaf counts."""
    return nodes.agg(F.sum(F.when(~F.col("is_leaf"), 1).otherwise(0)).cast("bigint").alias("inner_nodes"), F.sum(F.when(F.col("is_leaf"), 1).otherwise(0)).cast("bigint").alias("leaves"))
