"""Connected components of an undirected graph, wholly distributed.

First every task replaces its part of the edges by stars of the components that
these make alone. Edges that fit one part (LOCAL_EDGES) are done then. Else
alternating star contraction follows: every node's larger neighbours are hung on
its smallest neighbour, then every node and its smaller neighbours are hung on
the smallest of them, until nothing moves. The number of rounds is logarithmic
in practice; each round is two aggregations and two joins, and its result is
written to the shared checkpoint folder, so lost executors cost one round.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tandem.sources.scratch import Scratch

#: Edges that one task contracts, at most (16 MB of ids).
LOCAL_EDGES = 1 << 18


def local_stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its component) of the edges' nodes but the smallest."""
    ids, code = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = code[: len(a)], code[len(a) :]
    label = np.arange(len(ids))
    while True:
        low = np.minimum(label[u], label[v])
        after = label.copy()
        np.minimum.at(after, label[u], low)
        np.minimum.at(after, label[v], low)
        while True:  # every node points at its root again
            root = after[after]
            if (root == after).all():
                break
            after = root
        if (after == label).all():
            break
        label = after
    moved = label != np.arange(len(ids))
    return ids[moved], ids[label[moved]]


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Parts of LOCAL_EDGES become stars; a task's batches are joined until then."""
    held: list[pa.RecordBatch] = []

    def close() -> pa.RecordBatch:
        whole = pa.Table.from_batches(held)
        a, b = (whole.column(k).combine_chunks().to_numpy(zero_copy_only=False) for k in (0, 1))
        node, root = local_stars(a, b)
        kind = held[0].schema.types[0]
        held.clear()
        return pa.RecordBatch.from_arrays([pa.array(node, kind), pa.array(root, kind)], names=["a", "b"])

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(h.num_rows for h in held) >= LOCAL_EDGES:
            yield close()
    if held:
        yield close()


def _fingerprint(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.sum((F.xxhash64("a", "b") % 1_000_000_007).cast("decimal(38,0)")).alias("h")).first()
    return row["n"], row["h"]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.filter("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).filter("a <> b").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).filter("a <> b").distinct()


def connected_components(edges: DataFrame, left: str = "a", right: str = "b", max_rounds: int = 60, scratch: Scratch | None = None) -> DataFrame:
    """(id, component) of every node with an edge to another node; the component
    is its smallest node. Rows with a null end and loops are ignored; repeated
    edges do not matter; no edges give no rows."""
    spark = edges.sparkSession
    scratch = scratch or Scratch(spark, "components")
    proper = edges.filter(F.col(left).isNotNull() & F.col(right).isNotNull() & (F.col(left) != F.col(right))).select(F.greatest(left, right).alias("a"), F.least(left, right).alias("b"))
    given = scratch.keep(proper)
    count = given.count()
    if count:
        whole = count < LOCAL_EDGES
        current = scratch.keep((given.coalesce(1) if whole else given).mapInArrow(_contract, given.schema))
        scratch.drop(given)
        if not whole:
            current = _alternate(current, max_rounds, scratch)
    else:
        current = given
    roots = current.select(F.col("b").alias("id")).distinct().select("id", F.col("id").alias("component"))
    return current.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(roots)


def _alternate(current: DataFrame, max_rounds: int, scratch: Scratch) -> DataFrame:
    state = _fingerprint(current)
    for _ in range(max_rounds):
        following = scratch.keep(_small_star(_large_star(current)))
        after = _fingerprint(following)
        scratch.drop(current)
        current = following
        if after == state:
            return current
        state = after
    raise RuntimeError(f"no fixed point within {max_rounds} rounds")
