"""Slices of an epoch as concurrent Spark jobs: a slice is sampled and merged on its own, `in_flight` at a time."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession


class SliceScheduler:
    """in_flight=1 is serial: each slice sees the merges of all before it. With more, slices that run together
    see the state their group began with, and a group is merged before the next one starts."""

    def __init__(self, spark: SparkSession, slices: int, in_flight: int = 1):
        self.spark, self.slices, self.in_flight = spark, slices, max(1, in_flight)

    def groups(self) -> list[list[int]]:
        return [list(range(lo, min(lo + self.in_flight, self.slices))) for lo in range(0, self.slices, self.in_flight)]

    def run(self, sample: Callable[[int], DataFrame], merge: Callable[[list[DataFrame]], None]) -> None:
        """sample(slice) writes and returns a slice's table; merge(tables) takes a group's results in order."""

        def one(s: int) -> DataFrame:
            self.spark.sparkContext.setLocalProperty("spark.scheduler.pool", f"slice-{s % self.in_flight}")
            return sample(s)

        for group in self.groups():
            if len(group) == 1:
                merge([sample(group[0])])
                continue
            with ThreadPoolExecutor(len(group)) as pool:
                merge(list(pool.map(one, group)))
