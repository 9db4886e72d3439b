"""M1-M8e: from frames to signatures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _by_frame():
    return W.partitionBy("item_id").orderBy("frame_no")


def frame_changes(frames: DataFrame) -> DataFrame:
    """Mean absolute change of the blocks from the frame before; a frame with a
    null intensity takes no part."""
    good = frames.filter(F.col("intensity").isNotNull() & F.forall("intensity", lambda x: x.isNotNull()))
    rows = good.withColumn("before", F.lag("intensity").over(_by_frame()))
    gap = F.aggregate(F.zip_with("intensity", "before", lambda a, b: F.abs(a - b)), F.lit(0.0), lambda s, x: s + x) / F.size("intensity")
    return rows.select("item_id", "frame_no", F.when(F.col("before").isNotNull(), gap).alias("change"))


def detect_cuts(frames: DataFrame, method: str = "adaptive", alpha: float = 3.0, threshold: float | None = None, half_window: int = 5) -> DataFrame:
    """M1: (item_id, seg_no, first_frame, last_frame). A cut is a change above a
    fixed threshold, or above mean + alpha * deviation of a window around it."""
    rows = frame_changes(frames)
    if method == "fixed":
        cut = F.col("change") > F.lit(threshold)
    else:
        around = _by_frame().rowsBetween(-half_window, half_window)
        rows = rows.withColumns({"m": F.avg("change").over(around), "s": F.stddev_pop("change").over(around)})
        cut = F.col("change") > F.col("m") + alpha * F.col("s")
    numbered = rows.withColumn("seg_no", F.sum(F.coalesce(cut.cast("int"), F.lit(0))).over(_by_frame()).cast("int"))
    return numbered.groupBy("item_id", "seg_no").agg(F.min("frame_no").alias("first_frame"), F.max("frame_no").alias("last_frame"))


def select_keyframes(frames: DataFrame, segments: DataFrame, policy: str = "all", every: int = 2) -> DataFrame:
    """M2: all frames of a segment, its first, its middle, or every n-th."""
    rows = frames.join(segments, "item_id").filter(F.col("frame_no").between(F.col("first_frame"), F.col("last_frame")))
    place = F.row_number().over(W.partitionBy("item_id", "seg_no").orderBy("frame_no")) - 1
    size = F.count(F.lit(1)).over(W.partitionBy("item_id", "seg_no"))
    rows = rows.withColumns({"place": place, "size": size})
    keep = {"all": F.lit(True), "first": F.col("place") == 0, "middle": F.col("place") == F.floor((F.col("size") - 1) / 2), "every": F.col("place") % every == 0}[policy]
    return rows.filter(keep).select("item_id", "seg_no", *[c for c in frames.columns if c != "item_id"])


def qgrams(keyframes: DataFrame, q: int = 2) -> DataFrame:
    """M3: (item_id, seg_no, gram_no, first_frame, frames): q frames in a row; a
    shorter segment makes one gram, its last frame repeated."""
    order = W.partitionBy("item_id", "seg_no").orderBy("frame_no")
    rows = keyframes.withColumns({"gram_no": (F.row_number().over(order) - 1).cast("int"), "size": F.count(F.lit(1)).over(W.partitionBy("item_id", "seg_no"))})
    following = [F.lead("intensity", k).over(order) for k in range(1, q)]
    rows = rows.withColumns({f"f{k + 1}": c for k, c in enumerate(following)})
    whole = (F.col("gram_no") <= F.col("size") - q) | ((F.col("gram_no") == 0) & (F.col("size") < q))
    last: list = [F.col("intensity")]
    for k in range(1, q):
        last.append(F.coalesce(F.col(f"f{k}"), last[-1]))
    return rows.filter(whole).select("item_id", "seg_no", "gram_no", F.col("frame_no").alias("first_frame"), F.array(*last).alias("frames"))


def block_means(frames: DataFrame, grid: tuple[int, int] = (4, 4)) -> DataFrame:
    """M4: (item_id, frame_no, block_row, block_col, mean) over equal blocks."""
    rows, cols = grid
    cells = frames.select("item_id", "frame_no", "rows", "cols", F.posexplode("intensity").alias("at", "x"))
    row, col = F.floor(F.col("at") / F.col("cols")), F.col("at") % F.col("cols")
    block = [F.floor(row * rows / F.col("rows")).cast("int").alias("block_row"), F.floor(col * cols / F.col("cols")).cast("int").alias("block_col")]
    return cells.groupBy("item_id", "frame_no", *block).agg(F.avg("x").alias("mean"))


def coarse(frames: DataFrame, grid: tuple[int, int] = (4, 4)) -> DataFrame:
    """Frames whose intensities are the block means, row by row."""
    rows, cols = grid
    means = block_means(frames, grid).groupBy("item_id", "frame_no").agg(F.array_sort(F.collect_list(F.struct((F.col("block_row") * cols + F.col("block_col")).alias("at"), "mean"))).alias("m"))
    return means.select("item_id", "frame_no", F.lit(rows).alias("rows"), F.lit(cols).alias("cols"), F.transform("m", lambda e: e["mean"]).alias("intensity"))


def merge_labels(block: np.ndarray, tol: float, mode: str = "components") -> np.ndarray:
    """Region of each block of a 2-D grid: neighbours within tol are one region
    (`components`), or only neighbours to the left and above join (`scanline`)."""
    rows, cols = block.shape
    label = np.arange(rows * cols).reshape(rows, cols)
    if mode == "scanline":
        for i in range(rows):
            for j in range(cols):
                if j and abs(block[i, j] - block[i, j - 1]) <= tol:
                    label[i, j] = label[i, j - 1]
                elif i and abs(block[i, j] - block[i - 1, j]) <= tol:
                    label[i, j] = label[i - 1, j]
        return label
    across, down = np.abs(np.diff(block, axis=1)) <= tol, np.abs(np.diff(block, axis=0)) <= tol
    while True:
        before = label.copy()
        low = np.where(across, np.minimum(label[:, 1:], label[:, :-1]), label[:, 1:])
        label[:, 1:] = low
        label[:, :-1] = np.where(across, np.minimum(label[:, :-1], label[:, 1:]), label[:, :-1])
        label[1:] = np.where(down, np.minimum(label[1:], label[:-1]), label[1:])
        label[:-1] = np.where(down, np.minimum(label[:-1], label[1:]), label[:-1])
        if (label == before).all():
            return label


def merge_blocks(grams: DataFrame, grid: tuple[int, int] = (4, 4), tol: float = 0.0, mode: str = "components") -> DataFrame:
    """M5: (item_id, seg_no, gram_no, block, region): regions of the gram's first frame."""
    rows, cols = grid

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels = [merge_labels(np.array(f[0].as_py()).reshape(rows, cols), tol, mode).ravel() for f in batch.column(3)]
            n = rows * cols
            keys = [pa.array(np.repeat(batch.column(k).to_numpy(zero_copy_only=False), n)) for k in range(3)]
            region = np.concatenate(labels) if labels else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([keys[0].cast(pa.int64()), keys[1].cast(pa.int32()), keys[2].cast(pa.int32()), pa.array(np.tile(np.arange(n), len(labels)), pa.int32()), pa.array(region, pa.int32())], names=["item_id", "seg_no", "gram_no", "block", "region"])

    return grams.select("item_id", "seg_no", "gram_no", "frames").mapInArrow(run, "item_id long, seg_no int, gram_no int, block int, region int")


def cuboids(grams: DataFrame, merged: DataFrame | None = None) -> DataFrame:
    """M6: (item_id, sig_no, v, mu): each region followed through its gram. v is the
    mean change of intensity between neighbouring frames, mu the region's share
    of the area. Without merged, every block is a region."""
    q = F.size("frames")
    blocks = grams.select("item_id", "seg_no", "gram_no", "first_frame", F.posexplode(F.transform(F.sequence(F.lit(0), F.size(F.col("frames")[0]) - 1), lambda b: F.struct(F.transform("frames", lambda f: f[b]).alias("x")))).alias("block", "e"), q.alias("q"))
    moved = (F.element_at("e.x", F.col("q")) - F.col("e.x")[0]) / F.greatest(F.col("q") - 1, F.lit(1))
    rows = blocks.withColumn("moved", moved)
    if merged is None:
        rows = rows.withColumn("region", F.col("block"))
    else:
        rows = rows.join(merged, ["item_id", "seg_no", "gram_no", "block"])
    n = F.sum("n").over(W.partitionBy("item_id", "sig_no"))
    regions = rows.groupBy("item_id", F.col("first_frame").alias("sig_no"), "region").agg(F.avg("moved").alias("v"), F.count(F.lit(1)).alias("n"))
    return regions.select("item_id", "sig_no", "v", (F.col("n") / n).alias("mu"))


def normalize(signatures: DataFrame) -> DataFrame:
    """M7: masses of a signature add up to 1, equal v are one cuboid, and cuboids
    without mass are dropped; a signature without any mass disappears."""
    rows = signatures.filter("mu > 0 and v is not null").groupBy("item_id", "sig_no", "v").agg(F.sum("mu").alias("mu"))
    return rows.select("item_id", "sig_no", "v", (F.col("mu") / F.sum("mu").over(W.partitionBy("item_id", "sig_no"))).alias("mu"))


# M8a-M8e: the descriptors that signatures are weighed against -----------------

BINS = 8


def describe(frames: DataFrame, kind: str, low: float = -1.0, high: float = 1.0) -> DataFrame:
    """(item_id, seg_no, descriptor). `ordinal`: ranks of blocks; `colour`: change of
    the intensity histogram from the frame before; `cuts`: lengths of segments;
    `shift`: how far the brightest and darkest block move; `histogram`: intensity
    histogram. seg_no is the frame's number, but for `cuts`, which has one row."""
    if kind == "cuts":
        cuts = detect_cuts(frames)
        listed = cuts.groupBy("item_id").agg(F.array_sort(F.collect_list(F.struct("seg_no", (F.col("last_frame") - F.col("first_frame") + 1).alias("n")))).alias("s"))
        return listed.select("item_id", F.lit(0).alias("seg_no"), F.transform("s", lambda e: e["n"].cast("double")).alias("descriptor"))
    x = F.col("intensity")
    if kind == "ordinal":
        rank = F.transform(x, lambda a: F.size(F.filter(x, lambda b: b < a)).cast("double"))
        return frames.select("item_id", F.col("frame_no").alias("seg_no"), rank.alias("descriptor"))
    if kind == "shift":
        bright, dark = F.array_position(x, F.array_max(x)), F.array_position(x, F.array_min(x))
        rows = frames.select("item_id", "frame_no", "cols", bright.alias("b"), dark.alias("d"))
        moved = lambda c: [(F.floor((F.col(c) - 1) / F.col("cols")) - F.floor((F.lag(c).over(_by_frame()) - 1) / F.col("cols"))).cast("double"), ((F.col(c) - 1) % F.col("cols") - (F.lag(c).over(_by_frame()) - 1) % F.col("cols")).cast("double")]
        return rows.select("item_id", F.col("frame_no").alias("seg_no"), F.transform(F.array(*moved("b"), *moved("d")), lambda v: F.coalesce(v, F.lit(0.0))).alias("descriptor"))
    width = (high - low) / BINS
    place = lambda a: F.least(F.greatest(F.floor((a - low) / width), F.lit(0)), F.lit(BINS - 1))
    hist = F.transform(F.sequence(F.lit(0), F.lit(BINS - 1)), lambda b: F.size(F.filter(x, lambda a: place(a) == b)) / F.size(x))
    rows = frames.select("item_id", "frame_no", hist.alias("h"))
    if kind == "histogram":
        return rows.select("item_id", F.col("frame_no").alias("seg_no"), F.col("h").alias("descriptor"))
    if kind == "colour":
        before = F.lag("h").over(_by_frame())
        return rows.select("item_id", F.col("frame_no").alias("seg_no"), F.when(before.isNull(), F.transform("h", lambda _: F.lit(0.0))).otherwise(F.zip_with("h", before, lambda a, b: a - b)).alias("descriptor"))
    raise ValueError(kind)


def descriptor_distance(a, b):
    """Summed absolute difference; where lengths differ, what is missing counts as 0."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(F.coalesce(x, F.lit(0.0)) - F.coalesce(y, F.lit(0.0)))), F.lit(0.0), lambda s, x: s + x)
