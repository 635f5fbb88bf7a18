"""Stateful admission: requests arrive and leave in event time; each cell keeps what its hosts have left."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

OUT = "cell long, event_id long, accepted boolean, free long"
STATE = "free long, due_at array<long>, due_cpu array<long>"


def source(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """Replay event files in order of arrival."""
    schema = spark.read.parquet(path).schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need an instant


def requests(events: DataFrame, cells: int = 4, delay: str = "1 hour") -> DataFrame:
    """Arrivals (signup, purchase) with demand and lifetime in days, keyed by cell."""
    return events.where("event_type IN ('signup', 'purchase')").withWatermark("ts", delay).select(
        F.pmod("user_id", F.lit(cells)).alias("cell"), "event_id", F.col("ts").cast("long").alias("at"), (1 + F.floor("value").cast("long") % 4).alias("cpu"), (86_400 * (1 + F.col("event_id") % 3)).alias("life"), "ts"
    )


def admit(reqs: DataFrame, capacity: int) -> DataFrame:
    """Admit in event order while capacity lasts; what has left by a request's time is released first.

    State per cell is the free capacity and the pending departures, bounded by the capacity."""

    def step(key, batches: Iterator, state: GroupState) -> Iterator:
        import pandas as pd

        free, at, cpu = state.get if state.exists else (capacity, [], [])
        due = sorted(zip(at, cpu))
        rows = pd.concat(list(batches)).sort_values(["at", "event_id"])
        out = []
        for r in rows.itertuples():
            while due and due[0][0] <= r.at:
                free += due.pop(0)[1]
            ok = r.cpu <= free
            if ok:
                free -= r.cpu
                due.append((r.at + r.life, r.cpu))
                due.sort()
            out.append((key[0], r.event_id, bool(ok), free))
        state.update((int(free), [int(a) for a, _ in due], [int(c) for _, c in due]))
        yield pd.DataFrame(out, columns=["cell", "event_id", "accepted", "free"])

    return reqs.drop("ts").groupBy("cell").applyInPandasWithState(step, OUT, STATE, "append", GroupStateTimeout.NoTimeout)


def write_ledger(stream: DataFrame, path: str, checkpoint: str):
    """Idempotent ledger: each batch overwrites its own folder, so a repeated batch changes nothing."""

    def save(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(save).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class Desk(StatefulProcessor):
    """One cell's admission desk: what is free, and who is in, with an event-time timer for each departure.

    Rows of a batch are taken in order of time and id. The watermark passing a departure time frees its demand; departures due before an arrival of the same batch are
    freed first, so results do not depend on how rows fall into batches."""

    def __init__(self, capacity: int):
        self.capacity = capacity

    def init(self, handle) -> None:
        self.handle = handle
        self.free = handle.getValueState("free", "free long")
        self.inside = handle.getMapState("inside", "leave long", "cpu long")

    def _free(self) -> int:
        return self.free.get()[0] if self.free.exists() else self.capacity

    def _release(self, upto: int) -> int:
        free = self._free()
        for (leave,) in [k for k in self.inside.keys() if k[0] <= upto]:
            free += self.inside.getValue((leave,))[0]
            self.inside.removeKey((leave,))
        self.free.update((free,))
        return free

    def handleInputRows(self, key, rows, timerValues):
        import pandas as pd

        out = []
        for r in pd.concat(list(rows)).sort_values(["at", "event_id"]).itertuples():
            free = self._release(int(r.at))
            ok = int(r.cpu) <= free
            if ok:
                leave = int(r.at) + int(r.life)
                held = self.inside.getValue((leave,))[0] if self.inside.containsKey((leave,)) else 0
                self.inside.updateValue((leave,), (held + int(r.cpu),))
                self.free.update((free - int(r.cpu),))
                self.handle.registerTimer(leave * 1000)
            out.append((key[0], int(r.event_id), bool(ok), self._free()))
        yield pd.DataFrame(out, columns=["cell", "event_id", "accepted", "free"])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        import pandas as pd

        self._release(expiredTimerInfo.getExpiryTimeInMs() // 1000)
        yield pd.DataFrame([], columns=["cell", "event_id", "accepted", "free"])

    def close(self) -> None:
        pass


def admit_with_timers(reqs: DataFrame, capacity: int) -> DataFrame:
    """As admit(), with departures as event-time timers of transformWithState; needs the RocksDB state store."""
    return reqs.groupBy("cell").transformWithStateInPandas(Desk(capacity), OUT, "Append", "EventTime")


def admit_batch(reqs: DataFrame, capacity: int) -> DataFrame:
    """The batch twin: the same desk over all rows of a cell at once."""

    def run(key, part):
        import pyarrow as pa

        free, due, out = capacity, [], []
        rows = sorted(zip(part["at"].to_pylist(), part["event_id"].to_pylist(), part["cpu"].to_pylist(), part["life"].to_pylist()))
        for at, event, cpu, life in rows:
            free += sum(c for t, c in due if t <= at)
            due = [(t, c) for t, c in due if t > at]
            ok = cpu <= free
            if ok:
                free -= cpu
                due.append((at + life, cpu))
            out.append((key[0].as_py(), event, ok, free))
        return pa.table({n: pa.array(c, t) for n, c, t in zip(("cell", "event_id", "accepted", "free"), zip(*out), (pa.int64(), pa.int64(), pa.bool_(), pa.int64()))})

    return reqs.drop("ts").groupBy("cell").applyInArrow(run, OUT)
