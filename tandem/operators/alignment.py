"""M9 and M12, B5, B6 of ten query items and all items, in blocks of whole matrices.

An item is a flat series: arrays `sig`, `v`, `mu` of one entry a cuboid. The items of
an Arrow batch are worked out together: one matrix of distances from all query
signatures to all signatures of a block, whole numbers up to one division, then
tables of many items at once, anti-diagonal by anti-diagonal."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FLAT = "item_id long, sig array<int>, v array<long>, mu array<long>"
#: Signatures and table entries that are held at once.
BLOCK, TABLE = 8192, 1 << 20
MEASURES = ("mutual", "dtw", "erp")


def flat_series(cuboids: DataFrame) -> DataFrame:
    """(item_id, sig, v, mu) of (item_id, sig_no, v, mu_num) rows, masses integer."""
    rows = cuboids.groupBy("item_id").agg(F.collect_list(F.struct("sig_no", "v", "mu_num")).alias("e"))
    return rows.select("item_id", F.col("e.sig_no").cast("array<int>").alias("sig"), F.col("e.v").cast("array<long>").alias("v"), F.col("e.mu_num").cast("array<long>").alias("mu"))


class Signatures:
    """Signatures of several items in order of (item, sig): values ascend in each.
    Entries of one item and sig are one signature, wherever they stand."""

    def __init__(self, item: np.ndarray, sig: np.ndarray, v: np.ndarray, mu: np.ndarray, items: int):
        order = np.lexsort((v, sig, item))
        item, sig, self.v, self.mu = item[order], sig[order], v[order], mu[order]
        new = np.ones(len(item), bool)
        new[1:] = (item[1:] != item[:-1]) | (sig[1:] != sig[:-1])
        self.start = np.flatnonzero(new)
        self.end = np.append(self.start[1:], len(item))
        self.mass = np.add.reduceat(self.mu, self.start) if len(item) else np.zeros(0, np.int64)
        self.gap = np.add.reduceat(np.abs(self.v) * self.mu, self.start) / self.mass if len(item) else np.zeros(0)
        self.count = np.bincount(item[self.start], minlength=items)
        self.first = np.cumsum(self.count) - self.count

    def cumulative(self, lo: int, hi: int, grid: np.ndarray) -> np.ndarray:
        """Shares of the mass of signatures lo to hi - 1 up to each step of a grid, times the step's width."""
        n = self.end[lo:hi] - self.start[lo:hi]
        at = slice(self.start[lo], self.end[hi - 1])
        flat = np.repeat(np.arange(hi - lo), n) * len(grid) + np.searchsorted(grid, self.v[at])
        mass = np.bincount(flat, self.mu[at], (hi - lo) * len(grid)).reshape(hi - lo, -1)
        return np.cumsum(mass, 1)[:, :-1] / self.mass[lo:hi, None] * np.diff(grid)


def distances(left: Signatures, right: Signatures) -> np.ndarray:
    """M9 of every left and every right signature: the area between cumulative shares.
    It is a whole number over the product of both masses, to which it is rounded, so
    that equal distances are equal numbers."""
    out = np.empty((len(left.mass), len(right.mass)))
    if not out.size:
        return out
    grid = np.union1d(left.v, right.v)
    a = left.cumulative(0, len(left.mass), grid)
    wide = max(1, min((1 << 14) // len(a), (1 << 22) // len(grid)))
    for lo in range(0, len(right.mass), wide):
        hi = min(len(right.mass), lo + wide)
        b = np.ascontiguousarray(right.cumulative(lo, hi, grid).T)
        part = np.zeros((len(a), hi - lo))
        term = np.empty_like(part)
        for d in range(a.shape[1]):
            np.subtract(a[:, d : d + 1], b[d], out=term)
            np.abs(term, out=term)
            part += term
        both = left.mass[:, None] * right.mass[lo:hi].astype(float)
        whole = np.abs(part * both) < 1e9  # beyond, rounding would be finer than the sum is
        out[:, lo:hi] = np.where(whole, np.rint(part * both) / both, part)
    return out


def _diagonal(table: np.ndarray, d: int, lo: int, hi: int) -> np.ndarray:
    """Entries (i, d - i) of a (rows, columns, items) table, i from lo to hi - 1, without a copy."""
    s = table.strides
    return np.lib.stride_tricks.as_strided(table[lo:, d - lo :], (hi - lo, table.shape[2]), (s[0] - s[1], s[2]))


def dtw(cost: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """B5 of many items: cost is (n, m, items), an item's columns end at its length."""
    return _edit(cost, lengths, None, None)


def erp(cost: np.ndarray, lengths: np.ndarray, gap_left: np.ndarray, gap_right: np.ndarray) -> np.ndarray:
    """B6 of many items; gap_left is (n), gap_right (m, items)."""
    return _edit(cost, lengths, gap_left, gap_right)


def _edit(cost, lengths, gap_left, gap_right):
    n, m, items = cost.shape
    out = np.empty(items)
    border_left = np.full(n, np.inf) if gap_left is None else np.cumsum(gap_left)
    border_right = np.full((m, items), np.inf) if gap_right is None else np.cumsum(gap_right, 0)
    older, old = np.full((n + 1, items), np.inf), np.full((n + 1, items), np.inf)
    old[0] = 0  # of diagonal 0; row i holds the entry (i, d - i)
    for d in range(1, n + m + 1):
        new = np.full((n + 1, items), np.inf)
        if d <= m:
            new[0] = border_right[d - 1]
        if d <= n:
            new[d] = border_left[d - 1]
        lo, hi = max(1, d - m), min(n, d - 1) + 1
        if lo < hi:
            here = _diagonal(cost, d - 2, lo - 1, hi - 1)
            if gap_left is None:
                new[lo:hi] = np.minimum(np.minimum(old[lo - 1 : hi - 1], old[lo:hi]), older[lo - 1 : hi - 1]) + here
            else:
                skipped = gap_right[d - hi : d - lo][::-1]
                new[lo:hi] = np.minimum(np.minimum(old[lo - 1 : hi - 1] + gap_left[lo - 1 : hi - 1, None], old[lo:hi] + skipped), older[lo - 1 : hi - 1] + here)
        older, old = old, new
        if d > n:
            ends = lengths == d - n
            out[ends] = old[n, ends]
    return out


def mutual(cost: np.ndarray, lengths: np.ndarray, theta: float) -> np.ndarray:
    """M12 of many items: pairs that are each other's best and of at least theta, over
    the signatures less the matches; ties go to the earlier one; NaN without a match."""
    n, m, items = cost.shape
    there = np.arange(m)[:, None] < lengths
    simc = np.where(there, 1.0 / (1.0 + cost), -1.0)
    best = simc.argmax(1)  # (n, items): the column of each row
    back = simc.argmax(0)  # (m, items)
    each = np.arange(items)
    value = simc[np.arange(n)[:, None], best, each]
    met = (back[best, each] == np.arange(n)[:, None]) & (value >= theta)
    matches = met.sum(0)
    return np.where(matches > 0, np.where(met, value, 0.0).sum(0) / (n + lengths - matches), np.nan)


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, ...]:
    columns = [batch.column(batch.schema.get_field_index(c)) for c in ("sig", "v", "mu")]
    n = np.diff(columns[0].offsets.to_numpy())
    return (np.repeat(np.arange(batch.num_rows), n), *[c.flatten().to_numpy(zero_copy_only=False) for c in columns])


def _rows(asked: list, queries: Signatures, batch: pa.RecordBatch, measures: tuple, theta: float) -> Iterator[list]:
    """(query_id, item ids, scores by measure) of every block of a batch."""
    ids = batch.column(batch.schema.get_field_index("item_id")).to_numpy()
    every = Signatures(*_flat(batch), batch.num_rows)
    order = np.argsort(every.count, kind="stable")
    order = order[every.count[order] > 0]
    item = np.repeat(np.arange(batch.num_rows), every.count)
    entry_item = np.repeat(item, every.end - every.start)
    entry_sig = np.repeat(np.arange(len(every.mass)), every.end - every.start)
    ends = np.cumsum(every.count[order])
    at = 0
    while at < len(order):
        before = ends[at - 1] if at else 0
        upto = max(at + 1, int(np.searchsorted(ends, before + BLOCK, "right")))
        chosen, at = order[at:upto], upto
        place = np.full(batch.num_rows, -1)
        place[chosen] = np.arange(len(chosen))
        inside = place[entry_item] >= 0
        block = Signatures(place[entry_item[inside]], entry_sig[inside], every.v[inside], every.mu[inside], len(chosen))
        cost = distances(queries, block)
        for q, (query_id, asked_id) in enumerate(asked):
            n = queries.count[q]
            mine, lo = cost[queries.first[q] : queries.first[q] + n], 0
            while lo < len(chosen):
                hi = min(len(chosen), lo + max(1, TABLE // int(n * block.count[lo])))
                hi = min(hi, lo + max(1, TABLE // int(n * block.count[hi - 1])))
                lengths = block.count[lo:hi]
                step = np.arange(lengths[-1])[:, None]
                columns = np.where(step < lengths, block.first[lo:hi] + step, 0)  # what lies beyond a length is not looked at
                table = np.take(mine, columns, axis=1)
                longer = np.maximum(n, lengths)
                scores = {}
                if "mutual" in measures:
                    scores["mutual"] = mutual(table, lengths, theta)
                if "dtw" in measures:
                    scores["dtw"] = 1 / (1 + dtw(table, lengths) / longer)
                if "erp" in measures:
                    scores["erp"] = 1 / (1 + erp(table, lengths, queries.gap[queries.first[q] : queries.first[q] + n], block.gap[columns]) / longer)
                found = ids[chosen[lo:hi]]
                other = found != asked_id
                yield [np.full(other.sum(), query_id), found[other], *[scores[m][other] for m in measures]]
                lo = hi


def scores(queries: DataFrame, listed: DataFrame, measures: tuple = MEASURES, theta: float = 0.0, asked: DataFrame | None = None) -> DataFrame:
    """(query_id, item_id, one column a measure) of query items and all other items:
    B5 and B6 as 1 / (1 + distance / longer length), M12 by mutual best pairs, null
    without any. The series of the ten query items, from `asked` where given, go to
    every task; each item crosses to Python once for all queries and measures."""
    rows = queries.select("query_id", "item_id").join(listed if asked is None else asked, "item_id").collect()  # ten items
    rows = sorted((r for r in rows if r["sig"]), key=lambda r: r["query_id"])
    numbers = [(r["query_id"], r["item_id"]) for r in rows]
    flat = [np.array([x for r in rows for x in r[c]], np.int64) for c in ("sig", "v", "mu")]
    series = Signatures(np.repeat(np.arange(len(rows)), [len(r["sig"]) for r in rows]).astype(int), *flat, len(rows))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows or not numbers:
                continue
            parts = list(_rows(numbers, series, batch, measures, theta))
            if parts:
                columns = [np.concatenate(c) for c in zip(*parts, strict=True)]
                kinds = [pa.int32(), pa.int64(), *[pa.float64()] * len(measures)]
                yield pa.RecordBatch.from_arrays([pa.array(c, k, from_pandas=True) for c, k in zip(columns, kinds, strict=True)], names=["query_id", "item_id", *measures])

    return listed.filter("item_id is not null").select("item_id", "sig", "v", "mu").mapInArrow(run, "query_id int, item_id long, " + ", ".join(f"{m} double" for m in measures))


# Series of texts --------------------------------------------------------------


def cuboids_of(listed: DataFrame) -> DataFrame:
    """Flat series back as (item_id, sig_no, v, mu_num) rows."""
    rows = listed.select("item_id", F.explode(F.arrays_zip("sig", "v", "mu")).alias("e")).select("item_id", F.col("e.sig").alias("sig_no"), F.col("e.v").alias("v"), F.col("e.mu").alias("mu"))
    return rows.groupBy("item_id", "sig_no", "v").agg(F.sum("mu").alias("mu_num"))


def text_series(ids: pa.Array, sigs: pa.Array | None, texts: pa.Array, spaces: tuple[int, ...], least: int = 4) -> pa.RecordBatch:
    """(item_id, sig, v) of texts: a signature holds the changes of the words' levels,
    the sums of their code points modulo 256, of a line of at least four words. Lines
    end at \\n and count from 0; with `sigs` a text is one signature of that number."""
    whole = texts.to_pylist()
    units = np.frombuffer("".join(whole).encode("utf-32-le"), np.uint32)
    length = np.array([len(t) for t in whole], np.int64)
    owner = np.repeat(np.arange(len(length)), length)
    gap = np.isin(units, np.array(spaces, np.uint32))
    first = np.zeros(len(units), bool)
    begin = (np.cumsum(length) - length)[length > 0]
    first[begin] = True
    starts = ~gap
    starts[1:] &= gap[:-1] | first[1:]
    at = np.flatnonzero(starts)
    level = np.add.reduceat(np.where(gap, 0, units).astype(np.int64), at) % 256 if len(at) else np.zeros(0, np.int64)
    of = owner[at]
    if sigs is None:
        ends = np.cumsum(units == 10)
        line = ends[at] - np.concatenate([[0], ends])[np.cumsum(length) - length][of]
    else:
        line = sigs.to_numpy(zero_copy_only=False)[of]
    new = np.ones(len(at), bool)
    new[1:] = (of[1:] != of[:-1]) | (line[1:] != line[:-1])
    number = np.cumsum(new) - 1
    enough = np.bincount(number)[number] >= least if len(at) else np.zeros(0, bool)
    keep = enough[1:] & (number[1:] == number[:-1]) if len(at) else np.zeros(0, bool)
    v = (np.diff(level) if len(at) else level)[keep]
    of, line = (of[1:][keep], line[1:][keep]) if len(at) else (of, line)
    offsets = pa.array(np.concatenate([[0], np.cumsum(np.bincount(of, minlength=len(length)))]), pa.int32())
    lists = [pa.ListArray.from_arrays(offsets, pa.array(c, k)) for c, k in ((line, pa.int32()), (v, pa.int64()))]
    return pa.RecordBatch.from_arrays([ids, *lists], names=["item_id", "sig", "v"])


def _texts(rows: DataFrame, spaces: tuple[int, ...]) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                yield text_series(part.column(0), part.column(2) if part.num_columns > 2 else None, part.column(1), spaces)

    # rows of one id are one item; each changes' mass is 1
    flat = rows.mapInArrow(run, "item_id long, sig array<int>, v array<long>").filter("size(v) > 0").groupBy("item_id")
    joined = flat.agg(F.collect_list(F.struct("sig", "v")).alias("e")).select("item_id", F.flatten("e.sig").alias("sig"), F.flatten("e.v").alias("v"))
    return joined.withColumn("mu", F.transform("v", lambda x: F.lit(1).cast("long")))


def doc_series(docs: DataFrame) -> DataFrame:
    """The lines of (doc_id, text) rows as flat series; words stand between blanks."""
    return _texts(docs.filter("doc_id is not null and text is not null").select(F.col("doc_id").cast("long").alias("item_id"), "text"), (32, 10))


def talk_series(turns: DataFrame) -> DataFrame:
    """Conversations as flat series, a turn a signature; words stand between white space."""
    return _texts(turns.filter("conv_id is not null and text is not null").select(F.col("conv_id").cast("long").alias("item_id"), "text", F.coalesce(F.col("turn").cast("int"), F.lit(-(1 << 31))).alias("sig")), (32, 9, 10, 11, 12, 13))


# Shingles ---------------------------------------------------------------------

_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD], np.uint64)


def shingles(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of the distinct shingles of five words of every text, ascending; the
    whole text where it has fewer. Words stand between white space."""
    known: dict[bytes, int] = {}
    words, rows = [], []
    for row, text in enumerate(texts):
        found = text.encode("utf-8", "replace").split()
        words += [known.setdefault(w, len(known)) for w in found]
        rows.append(len(found))
    code = np.array([int.from_bytes(hashlib.blake2b(w, digest_size=8).digest(), "little") for w in known], np.uint64)
    h, count = code[np.array(words, np.int64)], np.array(rows, np.int64)
    place = np.arange(len(h)) - np.repeat(np.cumsum(count) - count, count)
    length = np.repeat(count, count)
    total = h * _MIX[0]
    for k in range(1, 5):
        inside = place + k < length
        total[inside] += h[np.flatnonzero(inside) + k] * _MIX[k]
    starts = (place + 4 < length) | (place == 0)
    row, total = np.repeat(np.arange(len(texts)), count)[starts], total[starts]
    order = np.lexsort((total, row))
    row, total = row[order], total[order]
    new = np.ones(len(row), bool)
    new[1:] = (row[1:] != row[:-1]) | (total[1:] != total[:-1])
    return row[new], total[new]


def shared_shingles(asked: DataFrame, docs: DataFrame) -> DataFrame:
    """(query_id, item_id, n, m, i): sizes of the shingle sets of a query's document and
    of every other that shares i > 0 of them. asked: (query_id, item_id, text), ten
    documents, which go to every task; docs: (item_id, text)."""
    rows = asked.collect()
    row, hashes = shingles([r["text"] for r in rows])
    sets = [(r["query_id"], r["item_id"], hashes[row == k]) for k, r in enumerate(rows)]
    anywhere = np.unique(hashes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                ids = part.column(0).to_numpy()
                at, found = shingles(part.column(1).to_pylist())
                size = np.bincount(at, minlength=part.num_rows)
                hit = np.isin(found, anywhere)
                at, found = at[hit], found[hit]
                for query_id, item_id, own in sets:
                    shared = np.bincount(at[np.isin(found, own)], minlength=part.num_rows)
                    met = np.flatnonzero((shared > 0) & (ids != item_id))
                    columns = [np.full(len(met), query_id), ids[met], np.full(len(met), len(own)), size[met], shared[met]]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.int32(), *[pa.int64()] * 4), strict=True)], names=["query_id", "item_id", "n", "m", "i"])

    met = docs.select(F.col("item_id").cast("long").alias("item_id"), "text").mapInArrow(run, "query_id int, item_id long, n long, m long, i long")
    return met.groupBy("query_id", "item_id", "n", "m").agg(F.sum("i").alias("i"))
