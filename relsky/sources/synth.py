"""The generated families as a data source: ``spark.read.format("relsky_synth")`` and a stream of the same rows."""

from __future__ import annotations

import hashlib
import math

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from relsky.sources.datagen import BELL, FAMILIES

BATCH = 10_000


def uniform(key: int, salt: str) -> float:
    return int(hashlib.md5(f"{key}:{salt}".encode()).hexdigest()[:8], 16) / 4294967296.0


def box(key: int, family: str, d: int, rmin: float, rmax: float, domain: float) -> tuple:
    """The row that ``datagen.objects`` makes of the same key."""
    centre = [uniform(key, f"c{i}") for i in range(d)]
    if family.startswith("lS"):
        centre = [c * c * c * c * c for c in centre]
    if family.endswith("rU"):
        r = rmin + (rmax - rmin) * uniform(key, "r")
    else:
        bell = sum(uniform(key, f"g{k}") for k in range(BELL)) - BELL / 2
        r = max(rmin, min(rmax, (rmin + rmax) / 2 + math.sqrt((rmax - rmin) / 5) * bell))
    part = [uniform(key, f"h{i}") + 0.05 for i in range(d)]
    length = math.sqrt(sum(h * h for h in part))
    half = [h / length * r for h in part]
    return key, *(domain * c - h for c, h in zip(centre, half, strict=True)), *(domain * c + h for c, h in zip(centre, half, strict=True))


class Slice(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class FamilySource(DataSource):
    """Options: family, d, n (keys 0 to n - 1), rmin, rmax, domain, slices; for streams also rows (a batch)."""

    @classmethod
    def name(cls) -> str:
        return "relsky_synth"

    def settings(self) -> dict:
        o = self.options
        family = o.get("family", FAMILIES[0])
        by_case = {f.lower(): f for f in FAMILIES}
        if family.lower() not in by_case:
            raise ValueError(f"family is one of {FAMILIES}")
        return {"family": by_case[family.lower()], "d": int(o.get("d", 3)), "rmin": float(o.get("rmin", 0)), "rmax": float(o.get("rmax", 3)), "domain": float(o.get("domain", 1000))}

    def schema(self) -> str:
        d = self.settings()["d"]
        return ", ".join(["object_id long", *(f"lo_{i} double" for i in range(d)), *(f"hi_{i} double" for i in range(d))])

    def reader(self, schema) -> DataSourceReader:
        return FamilyReader(self.settings(), int(self.options.get("n", 1000)), int(self.options.get("slices", 8)))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return FamilyStream(self.settings(), int(self.options.get("n", 1000)), int(self.options.get("rows", 100)))


class FamilyReader(DataSourceReader):
    def __init__(self, settings: dict, n: int, slices: int):
        self.settings, self.n, self.slices = settings, n, max(1, min(slices, n or 1))

    def partitions(self) -> list[Slice]:
        cut = [self.n * i // self.slices for i in range(self.slices + 1)]
        return [Slice(a, b) for a, b in zip(cut, cut[1:], strict=False)]

    def read(self, partition: Slice):
        d = self.settings["d"]
        names = ["object_id", *(f"lo_{i}" for i in range(d)), *(f"hi_{i}" for i in range(d))]
        for at in range(partition.first, partition.last, BATCH):
            rows = [box(k, **self.settings) for k in range(at, min(at + BATCH, partition.last))]
            columns = [pa.array(c, pa.float64() if i else pa.int64()) for i, c in enumerate(zip(*rows, strict=True))]
            yield pa.RecordBatch.from_arrays(columns, names=names)


class FamilyStream(SimpleDataSourceStreamReader):
    def __init__(self, settings: dict, n: int, rows: int):
        self.settings, self.n, self.rows = settings, n, rows

    def initialOffset(self) -> dict:
        return {"next": 0}

    def read(self, start: dict):
        end = min(self.n, start["next"] + self.rows)
        return iter([box(k, **self.settings) for k in range(start["next"], end)]), {"next": end}

    def readBetweenOffsets(self, start: dict, end: dict):
        return iter([box(k, **self.settings) for k in range(start["next"], end["next"])])


def register(spark) -> None:
    spark.dataSource.register(FamilySource)
