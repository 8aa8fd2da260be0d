"""A generated stream of edge updates, through the Python data source interface."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, SimpleDataSourceStreamReader


class _Reader(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.vertices, self.per_batch, self.most = (int(options.get(k, d)) for k, d in (("vertices", 50), ("perBatch", 20), ("maxRows", 200)))

    def initialOffset(self) -> dict:
        return {"at": 0}

    def _row(self, i: int) -> tuple:
        a, b = (i * 7919 + 13) % self.vertices, (i * 104729 + 71) % self.vertices
        return (i, "-" if i % 4 == 3 else "+", a, b if b != a else (b + 1) % self.vertices)

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(self.most, start["at"] + self.per_batch)
        return iter([self._row(i) for i in range(start["at"], end)]), {"at": end}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([self._row(i) for i in range(start["at"], end["at"])])

    def commit(self, end: dict) -> None:
        pass


class UpdateStreamSource(DataSource):
    """format('edge_updates') with options vertices, perBatch and maxRows: three insertions, then a deletion, and so on."""

    @classmethod
    def name(cls) -> str:
        return "edge_updates"

    def schema(self) -> str:
        return "op_seq long, op string, src long, dst long"

    def simpleStreamReader(self, schema) -> _Reader:
        return _Reader(self.options)


