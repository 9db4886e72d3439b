"""Keeping communities up to date under new connections.

The two loops of the method come down to set operations. All strong links
between communities merge at once: the result is the components of a graph of
communities, whatever the order. Splitting until k communities are left cuts a
forest edge each time, the lightest of all flagged communities, so it is one
sort of their forest edges and a cut of the first few."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tandem.operators.audience import interest_graph
from tandem.operators.communities import _Sets, components, dictionary, forest
from tandem.operators.histogram import histograms, postings
from tandem.operators.namehash import chains, name_hash, table_size
from tandem.sources.scratch import Scratch


@dataclass
class State:
    membership: DataFrame  # (user, community)
    edges: DataFrame  # surviving graph
    audience: DataFrame  # (item_id, user)
    histogram: DataFrame  # sparse
    chains: DataFrame  # (bucket, chain) of the look-up table of `size` buckets
    postings: DataFrame  # (community, item_id, cnt)
    size: int
    w: int
    k: int


def new_connections(interactions: DataFrame, start: str, end: str, old: DataFrame | None = None, weight_mode: str = "recent") -> DataFrame:
    """Edges of a period, weighed by the period alone or on top of old ones."""
    period = interactions.filter((F.col("ts") >= start) & (F.col("ts") < end)).select("item_id", "user").distinct()
    _, edges = interest_graph(period)
    return edges if weight_mode == "recent" or old is None else add_edges(old, edges, only_new=True)


def add_edges(old: DataFrame, new: DataFrame, only_new: bool = False) -> DataFrame:
    """Weights summed; all edges, or those of new."""
    o = old.select("lo", "hi", F.col("weight").alias("w0"))
    rows = new.join(o, ["lo", "hi"], "left" if only_new else "full")
    return rows.select("lo", "hi", (F.coalesce("weight", F.lit(0)) + F.coalesce("w0", F.lit(0))).cast("long").alias("weight"))


def strongest_links(new: DataFrame, membership: DataFrame) -> DataFrame:
    """(id_lo, id_hi, max_weight, same) between and inside communities. Users
    that are in no community yet are left out."""
    a = membership.select(F.col("user").alias("lo"), F.col("community").alias("ca"))
    b = membership.select(F.col("user").alias("hi"), F.col("community").alias("cb"))
    rows = new.join(a, "lo").join(b, "hi")
    return rows.groupBy(F.least("ca", "cb").alias("id_lo"), F.greatest("ca", "cb").alias("id_hi")).agg(F.max("weight").alias("max_weight")).withColumn("same", F.col("id_lo") == F.col("id_hi"))


def merge(links: DataFrame, membership: DataFrame, w: int) -> dict[int, int]:
    """Old id to new; communities tied by a link stronger than w become one,
    under their smallest id. Links are at most k * k rows, and come to the driver."""
    sets = _Sets()
    for r in membership.select("community").distinct().collect():
        sets.find(r[0])
    for r in links.filter((F.col("max_weight") > w) & ~F.col("same")).collect():
        sets.join(r["id_lo"], r["id_hi"])
    return {c: sets.find(c) for c in list(sets.up)}


def split_candidates(links: DataFrame, ids: dict[int, int], w: int, rule: str = "flagged") -> dict[int, str]:
    """Communities that may be split and why. `flagged`: merged just now, or
    with a strong new link inside; `faded`: the strongest new link inside is
    weaker than w."""
    inside: dict[int, int] = {}
    for r in links.collect():
        a, b = ids[r["id_lo"]], ids[r["id_hi"]]
        if a == b:
            inside[a] = max(inside.get(a, 0), r["max_weight"])
    if rule == "faded":
        return {c: "faded" for c, m in sorted(inside.items()) if m < w}
    merged = {new for old, new in ids.items() if old != new}
    return {c: "merged" if c in merged else "strong" for c in sorted(set(ids.values())) if c in merged or inside.get(c, 0) > w}


def _relabel(membership: DataFrame, ids: dict[int, int]) -> DataFrame:
    spark = membership.sparkSession
    table = F.broadcast(spark.createDataFrame(sorted(ids.items()), "community int, merged int"))  # k rows
    return membership.join(table, "community").select("user", F.col("merged").alias("community"))


def split_until(membership: DataFrame, edges: DataFrame, candidates: list[int], k: int, scratch: Scratch) -> tuple[DataFrame, int]:
    """Cuts the lightest forest edges of the candidates until there are k
    communities, or nothing is left to cut. Returns membership with new pieces
    under new ids, and the number of cuts."""
    have = membership.select("community").distinct().count()
    if have >= k or not candidates:
        return membership, 0
    own = membership.filter(F.col("community").isin(candidates))
    a = own.select(F.col("user").alias("lo"), "community")
    b = own.select(F.col("user").alias("hi"), F.col("community").alias("other"))
    inner = edges.join(a, "lo").join(b, "hi").filter("community = other").select("lo", "hi", "weight")
    tree = forest(inner, scratch)
    ranked = tree.withColumn("r", F.row_number().over(W.orderBy("weight", "lo", "hi")))
    kept = scratch.keep(ranked.filter(F.col("r") > k - have).select("lo", "hi", "weight"))
    cuts = min(k - have, tree.count())
    pieces = components(own.select("user"), kept).join(own, "user")
    # the piece with a community's smallest member keeps its id
    first = F.min("component").over(W.partitionBy("community"))
    named = scratch.keep(pieces.withColumn("first", first))
    fresh = named.filter("component <> first").select("component").distinct()
    top = membership.agg(F.max("community")).first()[0]
    numbered = fresh.withColumn("fresh", (F.row_number().over(W.orderBy("component")) + top).cast("int"))
    moved = named.join(numbered, "component", "left").select("user", F.coalesce("fresh", "community").alias("community"))
    rest = membership.join(own.select("user"), "user", "left_anti")
    return rest.select("user", "community").unionByName(moved), cuts


@dataclass
class Applied:
    histogram: DataFrame
    chains: DataFrame
    postings: DataFrame
    users: int
    items: int


def apply_changes(state: State, membership: DataFrame, scratch: Scratch) -> Applied:
    """What depends on touched users is made anew, all else stays as it is:
    histograms and postings of the items that they are interested in, and the
    chains of their buckets."""
    after = membership.select("user", F.col("community").alias("now"))
    touched = scratch.keep(after.join(state.membership, "user", "left").filter(~F.col("now").eqNullSafe(F.col("community"))).select("user"))
    items = scratch.keep(state.audience.join(touched, "user", "left_semi").select("item_id").distinct())
    fresh = scratch.keep(histograms(state.audience.join(items, "item_id", "left_semi"), membership))
    buckets = scratch.keep(touched.select(name_hash(F.col("user"), state.size).alias("bucket")).distinct())
    moved = membership.withColumn("bucket", name_hash(F.col("user"), state.size)).join(buckets, "bucket", "left_semi").select("user", "community")
    chain_rows = state.chains.join(buckets, "bucket", "left_anti").unionByName(chains(moved, state.size))
    histogram = state.histogram.join(items, "item_id", "left_anti").unionByName(fresh)
    lists = state.postings.join(items, "item_id", "left_anti").select("community", "item_id", "cnt").unionByName(fresh.select("community", "item_id", "cnt"))
    return Applied(scratch.keep(histogram), scratch.keep(chain_rows), scratch.keep(lists), touched.count(), items.count())


def maintain(state: State, new: DataFrame, rule: str = "flagged", scratch: Scratch | None = None) -> tuple[State, dict]:
    """One maintenance step. Stats: new edges, communities after the merge and
    at the end, merged and split communities, cuts, touched users and items, and the
    sizes that the cost measure needs."""
    spark = new.sparkSession
    scratch = scratch or Scratch(spark, "maintain")
    new = scratch.keep(new)
    links = scratch.keep(strongest_links(new, state.membership))
    ids = merge(links, state.membership, state.w)
    candidates = split_candidates(links, ids, state.w, rule)
    merged = scratch.keep(_relabel(state.membership, ids))
    graph = scratch.keep(add_edges(state.edges, new))
    membership, cuts = split_until(merged, graph, list(candidates), state.k, scratch)
    membership = scratch.keep(membership)
    applied = apply_changes(state, membership, scratch)
    sizes = {r[0]: r[1] for r in merged.groupBy("community").count().collect()}
    unions = sorted({n for o, n in ids.items() if o != n})
    per = {r[0]: r[1] for r in state.audience.join(merged, "user").groupBy("community").agg(F.countDistinct("item_id")).collect()}
    stats = {
        "edges": new.count(),
        "after_merge": len(set(ids.values())),
        "communities": membership.select("community").distinct().count(),
        "unions": len(unions),
        "union_users": sum(sizes.get(c, 0) for c in unions),
        "union_items": sum(per.get(c, 0) for c in unions),
        "candidates": len(candidates),
        "cuts": cuts,
        "split_users": sum(sizes.get(c, 0) for c in candidates) if cuts else 0,
        "split_items": sum(per.get(c, 0) for c in candidates) if cuts else 0,
        "touched_users": applied.users,
        "touched_items": applied.items,
    }
    return State(membership, graph, state.audience, applied.histogram, applied.chains, applied.postings, state.size, state.w, state.k), stats


def update_cost(stats: dict, look_up: float = 1.0, index: float = 1.0, vector: float = 1.0, check: float = 1.0) -> float:
    """Cost of a step from its counts: a look-up for each new edge, an index
    update for each user of a union or split and a check for those split, and a
    vector update for each item concerned."""
    unions = stats["union_users"] * index + stats["union_items"] * vector
    splits = stats["split_users"] * (index + check) + stats["split_items"] * vector
    return stats["edges"] * look_up + unions + splits


def calibrate(rows: list[dict], seconds: list[float]) -> list[float]:
    """Unit costs (look-up, index, vector, check) by non-negative least squares."""
    import numpy as np

    x = np.array([[s["edges"], s["union_users"] + s["split_users"], s["union_items"] + s["split_items"], s["split_users"]] for s in rows], float)
    y, active = np.array(seconds, float), list(range(4))
    while active:
        c, *_ = np.linalg.lstsq(x[:, active], y, rcond=None)
        if (c >= 0).all():
            return [float(c[active.index(k)]) if k in active else 0.0 for k in range(4)]
        active.pop(int(c.argmin()))
    return [0.0] * 4


def rebuild(interactions: DataFrame, end: str, k: int) -> DataFrame:
    """Membership from all connections up to a date, from nothing."""
    from tandem.operators.communities import extract

    nodes, edges = interest_graph(interactions.filter(F.col("ts") < end).select("item_id", "user").distinct())
    scratch = Scratch(interactions.sparkSession, "rebuild")
    return extract(scratch.keep(nodes), scratch.keep(edges), k)


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rand and adjusted Rand index of two partitions of the users in both,
    from their contingency table."""
    both = a.select("user", F.col("community").alias("x")).join(b.select("user", F.col("community").alias("y")), "user")
    two = lambda c: F.sum(c * (c - 1) / 2)
    n = F.col("n")
    cells = both.groupBy("x", "y").agg(F.count(F.lit(1)).alias("n")).agg(two(n).alias("s"), F.sum("n").alias("total"))
    left = both.groupBy("x").agg(F.count(F.lit(1)).alias("n")).agg(two(n).alias("a"))
    right = both.groupBy("y").agg(F.count(F.lit(1)).alias("n")).agg(two(n).alias("b"))
    row = cells.crossJoin(left).crossJoin(right)  # one row each
    pairs = F.col("total") * (F.col("total") - 1) / 2
    expected = F.col("a") * F.col("b") / pairs
    rand = (pairs + 2 * F.col("s") - F.col("a") - F.col("b")) / pairs
    top = (F.col("a") + F.col("b")) / 2
    adjusted = F.when(top == expected, 1.0).otherwise((F.col("s") - expected) / (top - expected))
    return row.select(F.round(rand, 6).alias("rand"), F.round(adjusted, 6).alias("adjusted_rand"))


def start_state(interactions: DataFrame, start: str, end: str, k: int) -> State:
    """State of the source period: communities, surviving graph, w, histograms."""
    from tandem.operators.communities import at_k, hierarchy, last_cut, lightest_surviving, surviving

    scratch = Scratch(interactions.sparkSession, "state")
    items = scratch.keep(interactions.filter((F.col("ts") >= start) & (F.col("ts") < end)).select("item_id", "user").distinct())
    nodes, edges = (scratch.keep(x) for x in interest_graph(items))
    ranked = scratch.keep(hierarchy(nodes, edges))
    membership = scratch.keep(at_k(nodes, ranked, k))
    cut = last_cut(ranked, nodes, k)
    histogram = scratch.keep(histograms(items, membership))
    size = table_size(nodes.count())
    table = scratch.keep(chains(membership, size))
    return State(membership, scratch.keep(surviving(edges, cut)), items, histogram, table, scratch.keep(postings(histogram)), size, lightest_surviving(edges, cut) or 0, k)


__all__ = ["State", "agreement", "calibrate", "dictionary", "maintain", "rebuild", "start_state", "update_cost"]
