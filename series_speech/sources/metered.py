"""A source that charges for each call: a time in, a reading out.

Stands for a remote service over a file of readings. The times asked for are
options of the read, so every batch of probes is a read of its own and nothing
that was pushed down for one can stay in force for another.
"""

from __future__ import annotations

import json
from collections.abc import Iterator, Sequence
from datetime import datetime, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..model import micros
from ..operators.probes import EPOCH, Ledger
from ..plans.grid import floor_to, step


class _Calls(InputPartition):
    def __init__(self, calls: list):
        self.calls = calls


class _Reader(DataSourceReader):
    """options: times (JSON), path of a Parquet table, its time and value
    columns, and the seconds that a reading stands for."""

    def __init__(self, options: dict):
        self._times = json.loads(options["times"])
        self._path, self._time, self._value = options["path"], options["time"], options["value"]
        self._length = timedelta(seconds=float(options.get("seconds", "3600")))
        self._per_task = int(options.get("pertask", "64"))

    def partitions(self) -> Sequence[InputPartition]:
        n = self._per_task
        return [_Calls(self._times[i : i + n]) for i in range(0, len(self._times), n)] or [_Calls([])]

    def read(self, partition: _Calls) -> Iterator[tuple]:
        import pyarrow.compute as pc
        import pyarrow.dataset as ds

        if not partition.calls:
            return
        table = ds.dataset(self._path.removeprefix("file://"))
        at = pc.field(self._time)
        for t in partition.calls:
            lo = datetime.fromisoformat(t)
            found = table.to_table(columns=[self._value], filter=(at >= lo) & (at < lo + self._length)).column(0)
            value = pc.mean(found).as_py() if len(found) else None
            yield lo, value, 1


class MeteredSource(DataSource):
    """Readings by tick. A call for a tick without a reading is charged too."""

    @classmethod
    def name(cls) -> str:
        return "metered"

    def schema(self) -> str:
        return "t timestamp_ntz, y double, calls int"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


class Meter:
    """Reads the source for ticks and keeps the ledger of calls, which the
    source itself reports."""

    def __init__(self, spark: SparkSession, path: str, time: str, value: str, unit: str = "hour"):
        spark.dataSource.register(MeteredSource)
        seconds = (step(EPOCH, unit) - EPOCH).total_seconds()
        self._read = lambda ticks: spark.read.format("metered").options(times=json.dumps([t.isoformat() for t in ticks]), path=path, time=time, value=value, seconds=str(seconds)).load()
        self._unit = unit
        self.ledger = Ledger()

    def readings(self, ticks: Sequence[datetime]) -> DataFrame:
        """(t, y, calls) for the ticks, by a fresh read of the source."""
        ticks = sorted({floor_to(t, self._unit) for t in ticks})
        out = self._read(ticks)
        called = out.agg(F.sum("calls").alias("n"), F.count("y").alias("rows")).first()
        self.ledger.probes += called["n"] or 0
        self.ledger.rows += called["rows"]
        self.ledger.jobs += 1
        self.ledger.calls.append(called["n"] or 0)
        return out

    def fetch(self, ticks: Sequence[datetime]) -> list:
        """Readings for the anytime loop: one read, counted by its own calls."""
        rows = self._read(sorted({floor_to(t, self._unit) for t in ticks})).collect()  # a row for each call
        self.ledger.probes += sum(r["calls"] for r in rows)
        self.ledger.jobs += 1
        self.ledger.calls.append(len(rows))
        found = [r for r in rows if r["y"] is not None]
        self.ledger.rows += len(found)
        return [{"t": float(micros(r["t"])), "y": r["y"], "weight": 1} for r in found]
