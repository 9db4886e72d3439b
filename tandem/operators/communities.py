"""Communities by deleting the lightest edges until k pieces are left.

Edges have one total order, lightest first: (weight, lo, hi). Deleting in that
order and counting pieces is the same as taking the maximum spanning forest
under the reverse order and cutting its lightest k - p0 edges, p0 the number of
pieces to begin with: an edge off the forest never holds a piece together when
its turn comes. So nothing is deleted one by one, and every k of a sweep is a
filter on one ranked forest.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.operators.components import connected_components
from tandem.sources.scratch import Scratch

#: Up to this many forest edges one task may hold them; beyond, all steps are distributed.
LOCAL_EDGES = 2_000_000
_EDGE = "lo string, hi string, weight long"


class _Sets:
    """Union-find with path halving."""

    def __init__(self):
        self.up: dict = {}

    def find(self, x):
        up = self.up
        up.setdefault(x, x)
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, a, b) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


def _local_forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found = list(batches)
    if not found:
        return
    edges = pa.Table.from_batches(found).sort_by([("weight", "descending"), ("lo", "descending"), ("hi", "descending")])
    sets = _Sets()
    keep = [sets.join(a, b) for a, b in zip(edges["lo"].to_pylist(), edges["hi"].to_pylist(), strict=True)]
    yield from edges.filter(pa.array(keep, pa.bool_())).to_batches()


def forest(edges: DataFrame, scratch: Scratch | None = None) -> DataFrame:
    """Maximum spanning forest by merging local ones: the forest of a union of
    forests is the forest of all. Each pass quarters the number of parts and
    leaves at most n - 1 edges a part."""
    scratch = scratch or Scratch(edges.sparkSession, "forest")
    current = scratch.keep(edges.select("lo", "hi", "weight").mapInArrow(_local_forest, _EDGE))
    parts = max(1, current.rdd.getNumPartitions())
    while parts > 1:
        parts = -(-parts // 4)
        following = scratch.keep(current.coalesce(parts).mapInArrow(_local_forest, _EDGE))
        scratch.drop(current)
        current = following
    return current


def boruvka(nodes: DataFrame, edges: DataFrame, scratch: Scratch | None = None, max_rounds: int = 60) -> DataFrame:
    """The same forest for graphs whose forest fits no task: every component
    chooses its heaviest edge to another, chosen edges are contracted, and so on;
    components at least halve each round."""
    scratch = scratch or Scratch(edges.sparkSession, "boruvka")
    labels = scratch.keep(nodes.select("user", F.col("user").alias("comp")))
    rest = scratch.keep(edges.select("lo", "hi", "weight"))
    chosen_all = None
    for _ in range(max_rounds):
        a = labels.select(F.col("user").alias("lo"), F.col("comp").alias("ca"))
        b = labels.select(F.col("user").alias("hi"), F.col("comp").alias("cb"))
        across = scratch.keep(rest.join(a, "lo").join(b, "hi").filter("ca <> cb"))
        scratch.drop(rest)
        if across.isEmpty():
            break
        key = F.struct("weight", "lo", "hi")
        sides = across.select(F.col("ca").alias("c"), key.alias("key"), "ca", "cb").unionByName(across.select(F.col("cb").alias("c"), key.alias("key"), "ca", "cb"))
        best = scratch.keep(sides.groupBy("c").agg(F.max_by(F.struct("key", "ca", "cb"), "key").alias("e")).select("e.key", "e.ca", "e.cb").distinct())
        merged = connected_components(best, "ca", "cb", scratch=scratch)
        labels = scratch.keep(labels.join(merged.select(F.col("id").alias("comp"), "component"), "comp", "left").select("user", F.coalesce("component", "comp").alias("comp")))
        picked = best.select("key.lo", "key.hi", "key.weight")
        chosen_all = picked if chosen_all is None else chosen_all.unionByName(picked)
        rest = across.select("lo", "hi", "weight")
    if chosen_all is None:
        return edges.sparkSession.createDataFrame([], _EDGE)
    return chosen_all.select("lo", "hi", "weight")


def _local_components(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sets = _Sets()
    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            sets.join(a, b)
    users = list(sets.up)
    yield pa.RecordBatch.from_arrays([pa.array(users, pa.string()), pa.array([sets.find(u) for u in users], pa.string())], names=["id", "component"])


def components(nodes: DataFrame, edges: DataFrame, local_limit: int = LOCAL_EDGES) -> DataFrame:
    """(user, component) of every node, named by its smallest member. A
    checked small number of edges is joined in one task, others are contracted
    by stars over the cluster."""
    small = edges.limit(local_limit + 1).count() <= local_limit if local_limit else False
    if small:
        found = edges.select("lo", "hi").coalesce(1).mapInArrow(_local_components, "id string, component string")
    else:
        found = connected_components(edges, "lo", "hi")
    return nodes.join(found.withColumnRenamed("id", "user"), "user", "left").select("user", F.coalesce("component", "user").alias("component"))


def hierarchy(nodes: DataFrame, edges: DataFrame, method: str = "forest") -> DataFrame:
    """Forest edges with cut_rank, their place in the order of deletion."""
    tree = boruvka(nodes, edges) if method == "boruvka" else forest(edges)
    return tree.withColumn("cut_rank", F.row_number().over(W.orderBy("weight", "lo", "hi")).cast("long"))


def at_k(nodes: DataFrame, ranked: DataFrame, k: int) -> DataFrame:
    """Membership for one k from a hierarchy; k_effective lies between the number
    of pieces to begin with and the number of users."""
    if k < 1:
        raise ValueError("k is at least 1")
    pieces = nodes.count() - ranked.count()
    kept = ranked.filter(F.col("cut_rank") > max(0, k - pieces))
    return dictionary(components(nodes, kept))


def dictionary(found: DataFrame) -> DataFrame:
    """(user, community), communities numbered from 1 by smallest member."""
    names = found.select("component").distinct()
    numbered = names.withColumn("community", F.row_number().over(W.orderBy("component")).cast("int"))
    return found.join(numbered, "component").select("user", "community")


def last_cut(ranked: DataFrame, nodes: DataFrame, k: int):
    """The last edge deleted for k, or None."""
    pieces = nodes.count() - ranked.count()
    row = ranked.filter(F.col("cut_rank") == k - pieces).select("weight", "lo", "hi").first()
    return None if row is None else (row["weight"], row["lo"], row["hi"])


def surviving(edges: DataFrame, cut) -> DataFrame:
    """Edges left in the graph: those behind the last deleted one."""
    if cut is None:
        return edges
    return edges.filter(F.struct("weight", "lo", "hi") > F.struct(F.lit(cut[0]).cast("long"), F.lit(cut[1]), F.lit(cut[2])))


def lightest_surviving(edges: DataFrame, cut) -> int | None:
    """Weight of the edge that would go next."""
    return surviving(edges, cut).agg(F.min("weight")).first()[0]


def communities_at_weight(nodes: DataFrame, edges: DataFrame, w: int) -> DataFrame:
    """Components of the edges of weight w and more."""
    return dictionary(components(nodes, edges.filter(F.col("weight") >= w)))


DELETE_LIMIT = 200_000


def delete_literally(nodes: DataFrame, edges: DataFrame, k: int) -> DataFrame:
    """M26, the reference form: lightest edges go one by one until k pieces are
    left. On the driver, for graphs of checked small size only."""
    if edges.limit(DELETE_LIMIT + 1).count() > DELETE_LIMIT:
        raise ValueError(f"over {DELETE_LIMIT} edges; use hierarchy() and at_k()")
    users = sorted(r[0] for r in nodes.select("user").collect())
    order = sorted((r["weight"], r["lo"], r["hi"]) for r in edges.collect())
    near: dict[str, set[str]] = {u: set() for u in users}
    for _, a, b in order:
        near[a].add(b)
        near[b].add(a)

    def reach(start: str, goal: str | None = None) -> set[str]:
        seen, stack = {start}, [start]
        while stack:
            for v in near[stack.pop()]:
                if v not in seen:
                    if v == goal:
                        return set()
                    seen.add(v)
                    stack.append(v)
        return seen

    left, pieces = set(users), 0
    while left:
        left -= reach(min(left))
        pieces += 1
    for _, a, b in order:
        if pieces >= k:
            break
        near[a].discard(b)
        near[b].discard(a)
        pieces += bool(reach(a, b))
    member: dict[str, str] = {}
    for u in users:
        if u not in member:
            member.update(dict.fromkeys(reach(u), u))
    rows = [(u, c) for u, c in member.items()]
    return dictionary(edges.sparkSession.createDataFrame(rows, "user string, component string"))


def extract(nodes: DataFrame, edges: DataFrame, k: int, method: str = "forest") -> DataFrame:
    """(user, community) for k."""
    if method == "delete":
        return delete_literally(nodes, edges, k)
    return at_k(nodes, Scratch(edges.sparkSession, "hierarchy").keep(hierarchy(nodes, edges, method)), k)


# Baselines ------------------------------------------------------------------

SPECTRAL_USERS = 4000


def _adjacency(nodes: DataFrame, edges: DataFrame, limit: int) -> tuple[list[str], np.ndarray]:
    if nodes.limit(limit + 1).count() > limit:
        raise ValueError(f"over {limit} users: a dense matrix would not fit; use power iteration")
    users = sorted(r[0] for r in nodes.collect())
    place = {u: i for i, u in enumerate(users)}
    a = np.zeros((len(users), len(users)))
    for r in edges.collect():
        i, j = place[r["lo"]], place[r["hi"]]
        a[i, j] = a[j, i] = r["weight"]
    return users, a


def _kmeans(x: np.ndarray, k: int, seed: int = 5, rounds: int = 50, starts: int = 8) -> np.ndarray:
    best, cost = np.zeros(len(x), int), np.inf
    rng = np.random.default_rng(seed)
    for _ in range(starts):
        centres = x[[int(rng.integers(len(x)))]]
        for _ in range(1, k):
            gap = ((x[:, None] - centres[None]) ** 2).sum(-1).min(1)
            centres = np.vstack([centres, x[int(rng.choice(len(x), p=gap / gap.sum())) if gap.sum() > 0 else 0]])
        for _ in range(rounds):
            own = ((x[:, None] - centres[None]) ** 2).sum(-1).argmin(1)
            moved = np.stack([x[own == c].mean(0) if (own == c).any() else centres[c] for c in range(k)])
            if np.allclose(moved, centres):
                break
            centres = moved
        total = ((x - centres[own]) ** 2).sum()
        if total < cost:
            best, cost = own, total
    return best


def spectral(nodes: DataFrame, edges: DataFrame, k: int) -> DataFrame:
    """Eigenvectors of the normalised Laplacian, rows scaled, then k-means;
    for a checked number of users."""
    users, a = _adjacency(nodes, edges, SPECTRAL_USERS)
    degree = a.sum(1)
    scale = np.where(degree > 0, 1 / np.sqrt(np.maximum(degree, 1e-12)), 0)
    _, vectors = np.linalg.eigh(np.eye(len(users)) - scale[:, None] * a * scale[None, :])
    x = vectors[:, :k]
    x = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    own = _kmeans(x, min(k, len(users)))
    first = {c: min(u for u, o in zip(users, own, strict=True) if o == c) for c in set(own.tolist())}
    return dictionary(edges.sparkSession.createDataFrame([(u, first[int(o)]) for u, o in zip(users, own, strict=True)], "user string, component string"))


def power_iteration(nodes: DataFrame, edges: DataFrame, k: int, rounds: int = 20) -> DataFrame:
    """B7 beyond one machine: power-iteration clustering, a one-vector
    approximation of the spectral form. Isolated users stay by themselves."""
    from pyspark.ml.clustering import PowerIterationClustering

    linked = edges.select(F.col("lo").alias("user")).union(edges.select("hi")).distinct()
    numbered = Scratch(edges.sparkSession, "power").keep(linked.withColumn("id", F.row_number().over(W.orderBy("user")).cast("long") - 1))
    a = numbered.select(F.col("user").alias("lo"), F.col("id").alias("src"))
    b = numbered.select(F.col("user").alias("hi"), F.col("id").alias("dst"))
    graph = edges.join(a, "lo").join(b, "hi").select("src", "dst", F.col("weight").cast("double").alias("weight"))
    found = PowerIterationClustering(k=k, maxIter=rounds, srcCol="src", dstCol="dst", weightCol="weight").assignClusters(graph)
    named = found.join(numbered, "id").withColumn("component", F.min("user").over(W.partitionBy("cluster"))).select("user", "component")
    return dictionary(nodes.join(named, "user", "left").select("user", F.coalesce("component", "user").alias("component")))


def balanced_cut(nodes: DataFrame, edges: DataFrame, k: int) -> DataFrame:
    """Recursive bisection into equal halves, improved by swapping the pair of
    users that lightens the cut most, until no swap does."""
    users, a = _adjacency(nodes, edges, SPECTRAL_USERS)
    groups = [np.arange(len(users))]
    while len(groups) < min(k, len(users)):
        groups.sort(key=lambda g: (-len(g), g[0]))
        g = groups.pop(0)
        side = np.arange(len(g)) % 2 == 1
        w = a[np.ix_(g, g)]
        for _ in range(len(g) * 4):
            gain = np.where(side, w[:, ~side].sum(1) - w[:, side].sum(1), w[:, side].sum(1) - w[:, ~side].sum(1))
            x, y = np.flatnonzero(~side), np.flatnonzero(side)
            both = gain[x][:, None] + gain[y][None, :] - 2 * w[np.ix_(x, y)]
            i, j = np.unravel_index(both.argmax(), both.shape)
            if both[i, j] <= 0:
                break
            side[x[i]], side[y[j]] = True, False
        groups += [g[~side], g[side]]
    rows = [(users[i], users[int(g.min())]) for g in groups for i in g]
    return dictionary(edges.sparkSession.createDataFrame(rows, "user string, component string"))
