"""A Python data source of planted points, for batch and streaming runs with known truth."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from latentspark.functions.udtf import _u

SCHEMA = "id long, x double, y double, truth int"
CENTRES = [(0.0, 0.0), (6.0, 0.0), (0.0, 6.0)]


def point(i: int, seed: int) -> tuple[int, float, float, int]:
    import math

    t = int(_u(seed, 0, i) * len(CENTRES))
    r, a = math.sqrt(-2 * math.log(1 - _u(seed, 1, i))), 2 * math.pi * _u(seed, 2, i)
    return i, CENTRES[t][0] + r * math.cos(a), CENTRES[t][1] + r * math.sin(a), t


class Slice(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class PlantedReader(DataSourceReader):
    def __init__(self, n: int, seed: int, parts: int):
        self.n, self.seed, self.count = n, seed, parts

    def partitions(self):
        return [Slice(self.n * i // self.count, self.n * (i + 1) // self.count) for i in range(self.count)]

    def read(self, partition):
        for i in range(partition.lo, partition.hi):
            yield point(i, self.seed)


class PlantedStream(SimpleDataSourceStreamReader):
    """``step`` points a trigger until ``n`` are out; an offset is the number of points so far, so replays agree."""

    def __init__(self, n: int, seed: int, step: int):
        self.n, self.seed, self.step = n, seed, step

    def initialOffset(self) -> dict:  # noqa: N802
        return {"at": 0}

    def read(self, start: dict):
        end = min(self.n, start["at"] + self.step)
        return iter([point(i, self.seed) for i in range(start["at"], end)]), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict):  # noqa: N802
        return iter([point(i, self.seed) for i in range(start["at"], end["at"])])

    def commit(self, end: dict) -> None:
        pass


class Planted(DataSource):
    """Options: n (100), seed (1), parts (4), step (50)."""

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return SCHEMA

    def _option(self, key: str, default: int) -> int:
        return int(self.options.get(key, default))

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader(self._option("n", 100), self._option("seed", 1), self._option("parts", 4))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:  # noqa: N802
        return PlantedStream(self._option("n", 100), self._option("seed", 1), self._option("step", 50))


def register(spark) -> None:
    spark.dataSource.register(Planted)
