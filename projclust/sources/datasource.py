"""Planted points as a Python data source, for batch and streaming reads."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

ATTRS = 12


def _row(i: int, k: int, noise: float) -> tuple:
    import hashlib

    from projclust.sources.planted import CLUSTERS

    def pieces(tag: str) -> list[int]:
        h = hashlib.md5(f"{i}:{tag}".encode()).hexdigest()  # noqa: S324
        return [int(h[a : a + 8], 16) for a in (0, 8, 16, 24)]

    truth = -1 if pieces("z")[0] < int(noise * 2**32) else pieces("c")[0] % k
    out = []
    for j in range(ATTRS):
        p = pieces(str(j))
        own = CLUSTERS[truth].get(j) if truth >= 0 else None
        out.append(own[0] + own[1] * (sum(p) / 2**34) if own else p[0] / 2**32)
    return (i, *out, truth)


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        super().__init__((lo, hi))
        self.lo, self.hi = lo, hi


class PlantedReader(DataSourceReader):
    def __init__(self, rows: int, k: int, noise: float):
        self.rows, self.k, self.noise = rows, k, noise

    def partitions(self):
        step = max(1, min(-(-self.rows // 8), 100_000))
        return [_Range(a, min(a + step, self.rows)) for a in range(0, self.rows, step)]

    def read(self, partition):
        import pyarrow as pa

        from projclust.sources.planted import Spec, drawn_batch

        for at in range(partition.lo, partition.hi, 10_000):
            yield drawn_batch(pa.array(range(at, min(at + 10_000, partition.hi)), pa.int64()), Spec(k=self.k, noise=self.noise, d=ATTRS), True)


class PlantedStream(SimpleDataSourceStreamReader):
    """``batch`` new points each time it is asked, up to ``rows``."""

    def __init__(self, rows: int, k: int, noise: float, batch: int):
        self.rows, self.k, self.noise, self.batch = rows, k, noise, batch

    def initialOffset(self):
        return {"at": 0}

    def read(self, start):
        stop = min(start["at"] + self.batch, self.rows)
        return iter([_row(i, self.k, self.noise) for i in range(start["at"], stop)]), {"at": stop}

    def readBetweenOffsets(self, start, end):
        return iter([_row(i, self.k, self.noise) for i in range(start["at"], end["at"])])


class PlantedSource(DataSource):
    """Options: ``rows``, ``clusters``, ``noise``, ``batch``."""

    @classmethod
    def name(cls):
        return "planted_points"

    def schema(self):
        return "id bigint, " + ", ".join(f"a{j} double" for j in range(ATTRS)) + ", truth int"

    def _settings(self):
        return int(self.options.get("rows", 1000)), int(self.options.get("clusters", 5)), float(self.options.get("noise", 0.1))

    def reader(self, schema):
        return PlantedReader(*self._settings())

    def simpleStreamReader(self, schema):
        return PlantedStream(*self._settings(), int(self.options.get("batch", 250)))
