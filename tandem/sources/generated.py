"""A batch data source of generated frames and of their edited copies. Nothing
is stored: a task makes the frames of its own range of items."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

NAME = "generated_frames"
SCHEMA = "item_id long, frame_no int, rows int, cols int, intensity array<double>"
EDITS = ("none", "offset", "drop", "reverse")


class Items(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


def frame(item: int, number: int, side: int) -> list[float]:
    """Intensities 0 to 255 of a frame, from plain arithmetic: a scene for every
    eight frames, moved a little with each frame."""
    scene = item * 7919 + number // 8 * 104729
    return [float((scene + cell * 1299709) % 251 + number % 8 % 5) for cell in range(side * side)]


def edited(frames: list[list[float]], edit: str) -> list[list[float]]:
    """The frames after an edit: brighter by 10, without every fourth frame, or in
    the opposite order."""
    if edit == "offset":
        return [[x + 10 for x in f] for f in frames]
    if edit == "drop":
        return [f for i, f in enumerate(frames) if i % 4 != 3]
    return frames[::-1] if edit == "reverse" else frames


class FrameReader(DataSourceReader):
    def __init__(self, options: dict):
        self.items, self.frames, self.side = (int(options.get(k, v)) for k, v in (("items", 100), ("frames", 16), ("side", 8)))
        self.tasks, self.edit = int(options.get("tasks", 8)), options.get("edit", "none")
        if self.edit not in EDITS:
            raise ValueError(f"edit is one of {', '.join(EDITS)}")
        if min(self.items, self.frames) < 0 or min(self.side, self.tasks) < 1:
            raise ValueError("items and frames are 0 or more, side and tasks 1 or more")

    def partitions(self) -> list[Items]:
        ends = [self.items * i // self.tasks for i in range(self.tasks + 1)]
        return [Items(a, b) for a, b in zip(ends, ends[1:]) if a < b] or [Items(0, 0)]

    def read(self, partition: Items) -> Iterator[tuple]:
        for item in range(partition.first, partition.last):
            made = [frame(item, n, self.side) for n in range(self.frames)]
            for number, cells in enumerate(edited(made, self.edit)):
                yield item, number, self.side, self.side, cells


class GeneratedFrames(DataSource):
    """Options: items, frames, side, tasks, edit."""

    @classmethod
    def name(cls) -> str:
        return NAME

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> FrameReader:
        return FrameReader(self.options)


def generated_frames(spark: SparkSession, **options):
    """The frames as a DataFrame; registers the source with the session."""
    spark.dataSource.register(GeneratedFrames)
    return spark.read.format(NAME).options(**options).load()
