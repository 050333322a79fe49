"""A data source of token traffic: the routes of a configuration as batch rows or as a stream by slot."""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, SimpleDataSourceStreamReader

from tokenmesh.plans.config import Cfg
from tokenmesh.plans.topology import network
from tokenmesh.plans.walk import routes


def _rows(options: dict) -> list[tuple]:
    cfg = Cfg(**json.loads(options.get("cfg", "{}")))
    edges, _ = network(cfg)
    out = [(rep, r, m.slot, m.node, m.next_node, m.kind) for rep in range(cfg.reps) for r, ms in enumerate(routes(cfg, edges, rep)) for m in ms]
    return sorted(out, key=lambda x: (x[2], x[0], x[1]))


class TokenSource(DataSource):
    """``spark.read.format("token_traffic").option("cfg", json)`` after ``spark.dataSource.register(TokenSource)``."""

    @classmethod
    def name(cls) -> str:
        return "token_traffic"

    def schema(self) -> str:
        return "rep int, token int, slot int, node int, next_node int, kind string"

    def reader(self, schema) -> DataSourceReader:
        return _Batch(dict(self.options))

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(dict(self.options))


class _Batch(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def read(self, partition) -> Iterator[tuple]:
        yield from _rows(self.options)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, options: dict):
        self.options, self.rows = options, _rows(options)
        self.each = int(options.get("slots_per_batch", 10))

    def initialOffset(self) -> dict:
        return {"slot": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        end = min(start["slot"] + self.each, self.rows[-1][2] + 1 if self.rows else 0)
        return iter([r for r in self.rows if start["slot"] <= r[2] < end]), {"slot": max(end, start["slot"])}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([r for r in self.rows if start["slot"] <= r[2] < end["slot"]])

    def commit(self, end: dict) -> None:
        pass
