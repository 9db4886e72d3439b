"""Earth mover's distance of signatures and similarity of series.

With scalar values and equal masses the cheapest transport moves along the line,
so the distance is the area between the two cumulative distributions. On integer
values that is a sum over a fixed grid, exact in integers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def emd_pairs(pairs: DataFrame, signatures: DataFrame) -> DataFrame:
    """M9, long form. pairs: (left_id, left_sig, right_id, right_sig); signatures:
    (item_id, sig_no, v, mu), masses 1. Adds emd."""
    key = ["left_id", "left_sig", "right_id", "right_sig"]
    side = lambda name, sign: pairs.join(signatures.select(F.col("item_id").alias(f"{name}_id"), F.col("sig_no").alias(f"{name}_sig"), "v", (F.col("mu") * sign).alias("mu")), [f"{name}_id", f"{name}_sig"])
    both = side("left", 1.0).select(*key, "v", "mu").unionByName(side("right", -1.0).select(*key, "v", "mu"))
    points = both.groupBy(*key, "v").agg(F.sum("mu").alias("mu"))
    order = W.partitionBy(*key).orderBy("v")
    gap = F.lead("v").over(order) - F.col("v")
    area = F.abs(F.sum("mu").over(order.rowsBetween(W.unboundedPreceding, 0))) * gap
    return points.withColumn("area", area).groupBy(*key).agg(F.coalesce(F.sum("area"), F.lit(0.0)).cast("double").alias("emd"))


def emd_arrays(left: Column, right: Column) -> Column:
    """M9 on arrays of (v, mu), masses 1. Nothing lies before the first point, so the
    walk may start anywhere."""
    points = F.sort_array(F.concat(F.transform(left, lambda e: F.struct(e["v"].alias("v"), e["mu"].alias("m"))), F.transform(right, lambda e: F.struct(e["v"].alias("v"), (-e["mu"]).alias("m")))))
    start = F.struct(F.lit(0.0).alias("total"), F.lit(0.0).alias("height"), F.lit(0.0).alias("at"))
    return F.aggregate(
        points,
        start,
        lambda s, e: F.struct((s["total"] + F.abs(s["height"]) * (e["v"] - s["at"])).alias("total"), (s["height"] + e["m"]).alias("height"), e["v"].cast("double").alias("at")),
        lambda s: s["total"],
    )


def cumulative(cuboids: DataFrame, low: int, high: int) -> DataFrame:
    """(item_id, sig_no, mass, first, c0 .. cn): cumulative integer masses of a
    signature at low .. high - 1, one column each, and v times mass."""
    masses = [F.sum(F.when(F.col("v") <= low + t, F.col("mu_num")).otherwise(0)).alias(f"c{t}") for t in range(high - low)]
    return cuboids.groupBy("item_id", "sig_no").agg(F.sum("mu_num").alias("mass"), F.sum(F.col("v") * F.col("mu_num")).alias("moment"), *masses)


def emd_exact(n: int, left: str = "l_", right: str = "r_") -> Column:
    """Of two rows of cumulative columns; integers up to one division."""
    total = None
    for t in range(n):
        area = F.abs(F.col(f"{left}c{t}") * F.col(f"{right}mass") - F.col(f"{right}c{t}") * F.col(f"{left}mass"))
        total = area if total is None else total + area
    return total / (F.col(f"{left}mass") * F.col(f"{right}mass"))


def similarity(emd: Column) -> Column:
    """M11."""
    return 1.0 / (1.0 + emd)


def similarity_bound(left: str = "l_", right: str = "r_") -> Column:
    """No similarity is above this; means can't be nearer than the distance."""
    return 1.0 / (1.0 + F.abs(F.col(f"{left}moment") / F.col(f"{left}mass") - F.col(f"{right}moment") / F.col(f"{right}mass")))


def signature_pairs(queries: DataFrame, wide: DataFrame, n: int, theta: float | None = None) -> DataFrame:
    """All pairs of a query's and an item's signatures with simc: (query_id,
    item_id, left_sig, right_sig, simc). The query side is broadcast: ten items
    of a signature a year. With theta, a bound that needs no distance comes first."""
    value = [f"c{t}" for t in range(n)] + ["mass", "moment"]
    left = queries.join(wide, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("sig_no").alias("left_sig"), *[F.col(c).alias(f"l_{c}") for c in value])
    right = wide.select("item_id", F.col("sig_no").alias("right_sig"), *[F.col(c).alias(f"r_{c}") for c in value])
    pairs = right.join(F.broadcast(left), F.col("item_id") != F.col("asked"))
    if theta is not None:
        pairs = pairs.filter(similarity_bound() >= theta)
    rows = pairs.select("query_id", "asked", "item_id", "left_sig", "right_sig", similarity(emd_exact(n)).alias("simc"))
    return rows if theta is None else rows.filter(F.col("simc") >= theta)


def pair_signatures(pairs: DataFrame, queries: DataFrame, wide: DataFrame, n: int) -> DataFrame:
    """signature_pairs of given (query_id, item_id) only."""
    value = [f"c{t}" for t in range(n)] + ["mass", "moment"]
    left = queries.join(wide, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("sig_no").alias("left_sig"), *[F.col(c).alias(f"l_{c}") for c in value])
    right = pairs.select("query_id", "item_id").join(wide, "item_id").select("query_id", "item_id", F.col("sig_no").alias("right_sig"), *[F.col(c).alias(f"r_{c}") for c in value])
    return right.join(left, "query_id").select("query_id", "asked", "item_id", "left_sig", "right_sig", similarity(emd_exact(n)).alias("simc"))


def series_bound(queries: DataFrame, wide: DataFrame) -> DataFrame:
    """(query_id, item_id, upper): no one-to-one series score is above this.
    Each query signature adds at most what the nearest mean allows, and the
    denominator is at least the longer series; no distance is worked out."""
    mean = (F.col("moment") / F.col("mass")).alias("mean")
    counted = wide.select("item_id", "sig_no", mean, F.count(F.lit(1)).over(W.partitionBy("item_id")).alias("n"))
    left = queries.join(counted, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("sig_no").alias("left_sig"), F.col("mean").alias("lm"), F.col("n").alias("m"))
    met = counted.join(F.broadcast(left), F.col("item_id") != F.col("asked"))  # a signature a year of ten items
    best = met.groupBy("query_id", "item_id", "left_sig", "n", "m").agg(F.max(similarity(F.abs(F.col("mean") - F.col("lm")))).alias("s"))
    return best.groupBy("query_id", "item_id", "n", "m").agg(F.sum("s").alias("s")).select("query_id", "item_id", (F.col("s") / F.greatest("n", "m") + 1e-9).alias("upper"))


def series(pairs: DataFrame, counts: DataFrame, matching: str = "mutual") -> DataFrame:
    """(query_id, item_id, content, matches) from signature pairs of at least
    theta. counts: (item_id, n).

    `all` adds every pair, over the exact union (no two signatures equal); `best`
    the best partner of each query signature; `mutual` pairs that are each
    other's best; `greedy` takes pairs from the best down, each signature once;
    `optimal` the assignment of greatest sum. The last four divide by the number
    of signatures less the matches."""
    size = counts.select(F.col("item_id").alias("asked"), F.col("n").alias("n1")), counts.select("item_id", F.col("n").alias("n2"))
    by_left = W.partitionBy("query_id", "item_id", "left_sig").orderBy(F.desc("simc"), "right_sig")
    by_right = W.partitionBy("query_id", "item_id", "right_sig").orderBy(F.desc("simc"), "left_sig")
    if matching == "all":
        chosen = pairs.withColumn("m", (F.col("simc") >= 1.0).cast("long"))
    elif matching == "best":
        chosen = pairs.withColumn("r", F.row_number().over(by_left)).filter("r = 1").withColumn("m", F.lit(1))
    elif matching == "mutual":
        chosen = pairs.withColumns({"r": F.row_number().over(by_left), "s": F.row_number().over(by_right)}).filter("r = 1 and s = 1").withColumn("m", F.lit(1))
    else:
        chosen = _assigned(pairs, matching).withColumn("m", F.lit(1))
    sums = chosen.groupBy("query_id", "asked", "item_id").agg(F.sum("simc").alias("total"), F.sum("m").cast("long").alias("matches"))
    rows = sums.join(size[0], "asked").join(size[1], "item_id")
    return rows.select("query_id", "item_id", (F.col("total") / (F.col("n1") + F.col("n2") - F.col("matches"))).alias("content"), "matches")


def assignment(cost: np.ndarray) -> list[tuple[int, int]]:
    """Pairs of a least-cost assignment of rows to columns (rows <= columns), by
    shortest augmenting paths with potentials."""
    n, m = cost.shape
    u, v = np.zeros(n + 1), np.zeros(m + 1)
    match, way = np.zeros(m + 1, int), np.zeros(m + 1, int)
    for i in range(1, n + 1):
        match[0], j = i, 0
        least, used = np.full(m + 1, np.inf), np.zeros(m + 1, bool)
        while True:
            used[j] = True
            row = match[j]
            reduced = cost[row - 1] - u[row] - v[1:]
            better = ~used[1:] & (reduced < least[1:])
            least[1:][better] = reduced[better]
            way[1:][better] = j
            free = np.where(used[1:], np.inf, least[1:])
            following = int(free.argmin()) + 1
            delta = free[following - 1]
            u[match[used]] += delta
            v[used] -= delta
            least[1:][~used[1:]] -= delta
            j = following
            if match[j] == 0:
                break
        while j:
            match[j] = match[way[j]]
            j = way[j]
    return [(match[j] - 1, j - 1) for j in range(1, m + 1) if match[j]]


def greedy_or_optimal(simc: np.ndarray, mode: str) -> list[tuple[int, int]]:
    """Pairs of a matrix of similarities; entries of 0 are no pairs."""
    if mode == "optimal":
        turned = simc.shape[0] > simc.shape[1]
        grid = simc.T if turned else simc
        found = [(b, a) if turned else (a, b) for a, b in assignment(1.0 - grid)]
        return [(a, b) for a, b in found if simc[a, b] > 0]
    left, right, found = set(), set(), []
    for at in np.argsort(-simc, axis=None, kind="stable"):
        a, b = np.unravel_index(at, simc.shape)
        if simc[a, b] <= 0:
            break
        if a not in left and b not in right:
            found.append((int(a), int(b)))
            left.add(a)
            right.add(b)
    return found


def _assigned(pairs: DataFrame, mode: str) -> DataFrame:
    """One row per query and item with its pairs (a signature a year on each side,
    so lists are short), matched in Arrow batches."""
    listed = pairs.groupBy("query_id", "asked", "item_id").agg(F.collect_list(F.struct("left_sig", "right_sig", "simc")).alias("p"))

    @F.pandas_udf("array<double>")
    def match(column: pd.Series) -> pd.Series:
        out = []
        for entries in column:
            left = sorted({e["left_sig"] for e in entries})
            right = sorted({e["right_sig"] for e in entries})
            grid = np.zeros((len(left), len(right)))
            for e in entries:
                grid[left.index(e["left_sig"]), right.index(e["right_sig"])] = e["simc"]
            out.append([float(grid[a, b]) for a, b in greedy_or_optimal(grid, mode)])
        return pd.Series(out)

    return listed.select("query_id", "asked", "item_id", F.explode(match("p")).alias("simc"))


# M10, B5, B6 ---------------------------------------------------------------


def transport(left: list[tuple], right: list[tuple], cost: str = "abs", cap: float = 4.0) -> float:
    """Least cost of moving one weighted bag onto another under any ground
    cost, by successive shortest paths. Values are scalars or vectors; masses are
    scaled to the same total."""
    v1, m1 = np.array([np.atleast_1d(v) for v, _ in left], float), np.array([m for _, m in left], float)
    v2, m2 = np.array([np.atleast_1d(v) for v, _ in right], float), np.array([m for _, m in right], float)
    if m1.sum() <= 0 or m2.sum() <= 0:
        raise ValueError("a signature without mass")
    m1, m2 = m1 / m1.sum(), m2 / m2.sum()
    gap = np.abs(v1[:, None] - v2[None]).sum(-1)
    ground = {"abs": gap, "squared": ((v1[:, None] - v2[None]) ** 2).sum(-1), "truncated": np.minimum(gap, cap)}[cost]
    n, m = ground.shape
    flow = np.zeros((n, m))
    supply, demand = m1.copy(), m2.copy()
    while supply.max() > 1e-12 and demand.max() > 1e-12:
        dist = np.concatenate([np.where(supply > 1e-12, 0.0, np.inf), np.full(m, np.inf)])
        via = np.full(n + m, -1)
        for _ in range(n + m):  # shortest paths with backward edges
            through = dist[:n, None] + ground
            best = through.argmin(0)
            better = through[best, np.arange(m)] < dist[n:] - 1e-15
            dist[n:][better] = through[best, np.arange(m)][better]
            via[n:][better] = best[better]
            back = np.where(flow > 1e-12, dist[None, n:] - ground, np.inf)
            from_ = back.argmin(1)
            closer = back[np.arange(n), from_] < dist[:n] - 1e-15
            dist[:n][closer] = back[np.arange(n), from_][closer]
            via[:n][closer] = n + from_[closer]
            if not better.any() and not closer.any():
                break
        goal = int(np.where(demand > 1e-12, dist[n:], np.inf).argmin())
        path, at = [], n + goal
        while via[at] >= 0:
            path.append((via[at], at))
            at = via[at]
        amount = min(supply[at], demand[goal], *[flow[b, a - n] for a, b in path if a >= n], np.inf)
        for a, b in path:
            if a < n:
                flow[a, b - n] += amount
            else:
                flow[b, a - n] -= amount
        supply[at] -= amount
        demand[goal] -= amount
    return float((flow * ground).sum())


def line_emd(left: list[tuple[float, float]], right: list[tuple[float, float]]) -> float:
    """M9 for two lists, in plain Python; masses 1."""
    points = sorted([(v, m) for v, m in left] + [(v, -m) for v, m in right])
    total = height = 0.0
    for k, (v, m) in enumerate(points):
        height += m
        if k + 1 < len(points):
            total += abs(height) * (points[k + 1][0] - v)
    return total


def cost_matrix(left: list[tuple[np.ndarray, np.ndarray]], right: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """M9 of every signature of one series and every one of another, each (values,
    masses): the area between step functions on the grid of all their values."""
    grid = np.unique(np.concatenate([v for v, _ in [*left, *right]]))
    gaps = np.diff(grid)

    def steps(series) -> np.ndarray:
        row = np.repeat(np.arange(len(series)), [len(v) for v, _ in series])
        mass = np.zeros((len(series), len(grid)))
        np.add.at(mass, (row, np.searchsorted(grid, np.concatenate([v for v, _ in series]))), np.concatenate([m for _, m in series]))
        return np.cumsum(mass, 1)[:, :-1]

    a, b = steps(left), steps(right)
    return np.array([np.abs(b - row) @ gaps for row in a])


def _diagonals(n: int, m: int):
    """Places (i, j) of a table by anti-diagonals, from 1 on; each needs only the two before."""
    for d in range(2, n + m + 1):
        i = np.arange(max(1, d - m), min(n, d - 1) + 1)
        yield i, d - i


def dtw(cost: np.ndarray) -> float:
    """Least sum along an order-preserving alignment."""
    n, m = cost.shape
    table = np.full((n + 1, m + 1), np.inf)
    table[0, 0] = 0
    for i, j in _diagonals(n, m):
        table[i, j] = cost[i - 1, j - 1] + np.minimum(np.minimum(table[i - 1, j], table[i, j - 1]), table[i - 1, j - 1])
    return float(table[n, m])


def erp(cost: np.ndarray, gap_left: np.ndarray, gap_right: np.ndarray) -> float:
    """Edit distance in which a skipped signature costs its distance to a gap element."""
    n, m = cost.shape
    table = np.zeros((n + 1, m + 1))
    table[1:, 0] = np.cumsum(gap_left)
    table[0, 1:] = np.cumsum(gap_right)
    for i, j in _diagonals(n, m):
        table[i, j] = np.minimum(np.minimum(table[i - 1, j] + gap_left[i - 1], table[i, j - 1] + gap_right[j - 1]), table[i - 1, j - 1] + cost[i - 1, j - 1])
    return float(table[n, m])


def as_series(cuboids: DataFrame) -> DataFrame:
    """(item_id, series): signatures in order, each a list of (v, mu). The series of
    one item, bounded by its number of segments."""
    share = F.col("mu_num") / F.sum("mu_num").over(W.partitionBy("item_id", "sig_no"))
    signature = cuboids.withColumn("mu", share).groupBy("item_id", "sig_no").agg(F.array_sort(F.collect_list(F.struct(F.col("v").cast("double").alias("v"), "mu"))).alias("cuboids"))
    return signature.groupBy("item_id").agg(F.array_sort(F.collect_list(F.struct("sig_no", "cuboids"))).alias("series"))


def aligned(queries: DataFrame, listed: DataFrame, measure: str) -> DataFrame:
    """(query_id, item_id, content), 1 / (1 + distance / longer length),
    in Arrow batches. listed: (item_id, series)."""
    asked = queries.join(listed, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("series").alias("q"))
    pairs = listed.join(F.broadcast(asked), F.col("item_id") != F.col("asked"))

    def unpack(series) -> tuple[np.ndarray, list]:
        bags = [(np.array([c["v"] for c in s["cuboids"]]), np.array([c["mu"] for c in s["cuboids"]])) for s in series]
        return np.array([np.abs(v) @ m for v, m in bags]), bags  # the gap element is one cuboid at 0

    @F.pandas_udf("double")
    def score(q: pd.Series, s: pd.Series) -> pd.Series:
        known: dict = {}
        out = []
        for a, b in zip(q, s, strict=True):
            key = repr(a)
            if key not in known:
                known[key] = unpack(a)
            gaps_a, bags_a = known[key]
            gaps_b, bags_b = unpack(b)
            cost = cost_matrix(bags_a, bags_b)
            d = dtw(cost) if measure == "dtw" else erp(cost, gaps_a, gaps_b)
            out.append(1 / (1 + d / max(cost.shape)))
        return pd.Series(out)

    return pairs.select("query_id", "item_id", score("q", "series").alias("content"))


# Many series: signatures that can be near --------------------------------------


def line_signatures(cuboids: DataFrame) -> DataFrame:
    """(item_id, sig_no, cuboids, mean, spread): a signature as an array of (v, mu),
    which integer values bound, with its mean and its mean distance from 0."""
    rows = cuboids.groupBy("item_id", "sig_no").agg(F.array_sort(F.collect_list(F.struct("v", "mu_num"))).alias("c"), F.sum("mu_num").alias("mass"), F.sum(F.col("v") * F.col("mu_num")).alias("moment"), F.sum(F.abs("v") * F.col("mu_num")).alias("away"))
    shares = F.transform("c", lambda e: F.struct(e["v"].cast("double").alias("v"), (e["mu_num"] / F.col("mass")).alias("mu")))
    return rows.select("item_id", "sig_no", shares.alias("cuboids"), (F.col("moment") / F.col("mass")).alias("mean"), (F.col("away") / F.col("mass")).alias("spread"))


def near_lines(queries: DataFrame, lines: DataFrame, theta: float) -> DataFrame:
    """Pairs of a query's and an item's signatures of at least theta: (query_id,
    asked, item_id, left_sig, right_sig, simc), on exact distances.

    M13 makes it a band join: neither the means nor the mean distances from 0 (a
    mean of a function that no step exceeds) can differ by more than the distance,
    so signatures meet in buckets of the mean as wide as the largest distance that
    theta allows, the query side in three of them. That side is broadcast: the
    lines of ten items of at most 20,000 characters or of ten talks. The similarity
    is filtered inside an array, so that it is worked out once a pair."""
    reach = 1 / theta - 1 + 1e-9
    bucket = F.floor(F.col("mean") / reach)
    asked = queries.join(lines, "item_id").select("query_id", F.col("item_id").alias("asked"), F.col("sig_no").alias("left_sig"), F.col("cuboids").alias("l"), F.col("mean").alias("lm"), F.col("spread").alias("ls"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("bucket"))
    met = lines.withColumn("bucket", bucket).join(F.broadcast(asked), "bucket").filter((F.col("item_id") != F.col("asked")) & (F.abs(F.col("mean") - F.col("lm")) <= reach) & (F.abs(F.col("spread") - F.col("ls")) <= reach))
    simc = F.filter(F.array(similarity(emd_arrays(F.col("l"), F.col("cuboids")))), lambda s: s >= theta)
    return met.select("query_id", "asked", "item_id", "left_sig", F.col("sig_no").alias("right_sig"), F.explode(simc).alias("simc"))
