"""Streaming forms: a table of items that grows is counted, sessionised and matched as it arrives.

Event time is a zoned timestamp, since watermarks refuse zone-free ones; sessions run in UTC.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.streaming.query import StreamingQuery

from stopseq.plans.compile import Bound, classes

ITEMS = "oid long, ts timestamp, id string, event_id long"


def source(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """Items from parquet files as they appear."""
    return spark.readStream.schema(ITEMS).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def bounded(items: DataFrame, delay: str = "1 day") -> DataFrame:
    return items.withWatermark("ts", delay)


def counted(items: DataFrame, name: str = "arrivals") -> DataFrame:
    """Rows, and rows without a place, observed per trigger (`StreamingQuery.lastProgress`)."""
    return items.observe(name, F.count("*").alias("rows"), F.count_if(F.col("id").isNull()).alias("unplaced"))


def visits(items: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """(start, id, n) per tumbling or sliding window."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return items.groupBy(w, "id").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "id", "n")


def sessions(items: DataFrame, gap: str) -> DataFrame:
    """(oid, id, ts, tf, n): stays in one place, ended by a gap."""
    return items.groupBy("oid", "id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("oid", "id", F.col("w.start").alias("ts"), F.col("w.end").alias("tf"), "n")


def deduplicated(items: DataFrame) -> DataFrame:
    """At-least-once input: each event_id once within the watermark."""
    return items.dropDuplicatesWithinWatermark(["event_id"])


def with_categories(items: DataFrame, cat: DataFrame) -> DataFrame:
    return items.join(F.broadcast(cat), "id")


def meetings(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """(oid, left_id, right_id): items of two streams of one object within an interval; both need watermarks."""
    a, b = left.select("oid", F.col("ts").alias("ats"), F.col("id").alias("left_id")), right.select(F.col("oid").alias("boid"), F.col("ts").alias("bts"), F.col("id").alias("right_id"))
    return a.join(b, F.expr(f"oid = boid and bts >= ats and bts <= ats + interval {within}")).select("oid", "left_id", "right_id")


def stepper(bound: Bound):
    """(live, item) -> (live, matches that end here): the automaton in Python, an item being (time, id, mask, values)."""
    auto = bound.automaton
    uses = {a: bound.uses(a) for a in range(len(auto.atoms))}
    edges, starts, finals, n = auto.edges, sorted(auto.starts), auto.finals, len(bound.variables)

    def advance(live: list, item: tuple) -> tuple[list, list]:
        _, id_, mask, vals = item
        new, out = [], []
        for state, held, ids in live + [(s, (None,) * n, ()) for s in starts]:
            for src, atom, dst in edges:
                if src != state or not mask >> atom & 1:
                    continue
                b = list(held)
                if all((v := vals[val]) is not None and b[var] in (None, v) and not b.__setitem__(var, v) for var, val, _ in uses[atom]):
                    entry = (dst, tuple(b), (*ids, id_))
                    if entry not in new:
                        new.append(entry)
        for state, _, ids in new:
            if state in finals and ids not in out:
                out.append(ids)
        return new, out

    return advance


def _conditions(items: DataFrame, cat: DataFrame, bound: Bound, delay: str) -> DataFrame:
    """Items with their conditions; those of unknown ids stay with none."""
    rows = items.withWatermark("ts", delay).join(F.broadcast(classes(cat, bound)), "id", "left")
    return rows.select("oid", "ts", "id", F.coalesce("mask", F.lit(0).cast("long")).alias("mask"), "vals")


def matches_by_processor(items: DataFrame, cat: DataFrame, bound: Bound, delay: str = "1 day") -> DataFrame:
    """`matches` by a stateful processor with two list states, waiting items and open matches, and a timer at the time of the earliest waiting item.

    Needs the RocksDB state store provider.
    """
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
    from pyspark.sql.types import StructType

    if any(kind == "temporal" for _, kind in bound.kinds()):
        raise ValueError("streaming matches take conditions on categories only")
    advance = stepper(bound)

    class Matcher(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            import json

            self.handle, self.json = handle, json
            row = StructType().add("item", "string")
            self.waiting, self.live = handle.getListState("waiting", row), handle.getListState("live", row)

        def _load(self, state) -> list:
            return [self.json.loads(r[0]) for r in state.get()] if state.exists() else []

        def _save(self, state, rows) -> None:
            state.clear()
            if rows:
                state.put([(self.json.dumps(r),) for r in rows])

        def handleInputRows(self, key, rows, timerValues):
            waiting = self._load(self.waiting)
            for t in rows:
                waiting += [(int(ts.value // 1000), i, int(m), None if v is None else list(v)) for ts, i, m, v in zip(t["ts"], t["id"], t["mask"], t["vals"])]
            return self._ready(key, waiting, timerValues)

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
            return self._ready(key, self._load(self.waiting), timerValues)

        def _ready(self, key, waiting, timers):
            passed = timers.getCurrentWatermarkInMs() * 1000
            live, found = [(s, tuple(b), tuple(i)) for s, b, i in self._load(self.live)], []
            for item in sorted((w for w in waiting if w[0] <= passed), key=_order):
                live, out = advance(live, tuple(item))
                found += out
            waiting = [w for w in waiting if w[0] > passed]
            self._save(self.waiting, waiting)
            self._save(self.live, live)
            for t in list(self.handle.listTimers()):
                self.handle.deleteTimer(t)
            if waiting:
                self.handle.registerTimer(max(min(w[0] for w in waiting) // 1000 + 1, passed // 1000 + 1))
            if found:
                yield pd.DataFrame({"oid": [key[0]] * len(found), "ids": [">".join(f) for f in found]})

        def close(self) -> None:
            pass

    return _conditions(items, cat, bound, delay).groupBy("oid").transformWithStateInPandas(Matcher(), "oid long, ids string", "append", "eventtime")


def _order(item) -> tuple:
    return item[0], item[1] is not None, item[1] or ""


def matches(items: DataFrame, cat: DataFrame, bound: Bound, delay: str = "1 day") -> DataFrame:
    """(oid, ids) of accepted contiguous runs, by state per object.

    Items wait until the watermark has passed them, then step the automaton in time order:
    contiguity can't be judged before. The state holds waiting items and open partial matches.
    Expressions over categories only (no temporal parts). An item of an unknown id ends all open matches.
    """
    if any(kind == "temporal" for _, kind in bound.kinds()):
        raise ValueError("streaming matches take conditions on categories only")
    advance = stepper(bound)

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        import json

        waiting, live = (json.loads(x) for x in state.get) if state.exists else ([], [])
        waiting = [tuple(w) for w in waiting]
        live = [(s, tuple(b), tuple(i)) for s, b, i in live]
        for t in batches:
            waiting += [(int(ts.value // 1000), i, int(m), None if v is None else list(v)) for ts, i, m, v in zip(t["ts"], t["id"], t["mask"], t["vals"])]
        passed = state.getCurrentWatermarkMs() * 1000
        ready = sorted((w for w in waiting if w[0] <= passed), key=_order)
        waiting = [w for w in waiting if w[0] > passed]
        found = []
        for item in ready:
            live, out = advance(live, item)
            found += out
        state.update((json.dumps(waiting), json.dumps(live)))
        if waiting:
            state.setTimeoutTimestamp(max(min(w[0] for w in waiting) // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        if found:
            yield pd.DataFrame({"oid": [key[0]] * len(found), "ids": [">".join(f) for f in found]})

    rows = _conditions(items, cat, bound, delay)
    return rows.groupBy("oid").applyInPandasWithState(run, "oid long, ids string", "waiting string, live string", "append", GroupStateTimeout.EventTimeTimeout)


def running_support(found: DataFrame, store: str, checkpoint: str) -> StreamingQuery:
    """Keep distinct (oid, ids) in a table by folder per batch; replays overwrite their own folder, so each batch counts once."""
    def write(batch: DataFrame, number: int) -> None:
        batch.distinct().write.mode("overwrite").parquet(f"{store}/batch={number}")

    return found.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def read_support(spark: SparkSession, store: str, objects: int, percent: float) -> DataFrame:
    """(pattern, oids) if the share of objects with any match reaches the threshold, else none."""
    seen = spark.read.option("basePath", store).schema("oid long, ids string, batch int").parquet(store)
    total = seen.agg(F.count_distinct("oid").alias("any_oids"))
    pats = seen.select("oid", "ids").distinct().groupBy(F.col("ids").alias("pattern")).agg(F.count("*").alias("oids"))
    return pats.crossJoin(F.broadcast(total)).where(F.col("any_oids") * 1_000_000 >= F.lit(objects) * round(percent * 10_000)).drop("any_oids")
