"""Queries over streams of events and documents."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..api import as_twig, element_passes
from ..kernel.holistic import MergeRun
from ..kernel.lists import ElementList
from ..operators.ops import is_wanted
from ..query.tree import AllOf, AnyOf, Node, Step, Twig
from ..sources.markup import encode


def with_late_policy(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Events later than this behind the latest are dropped; a query's progress counts them (numRowsDroppedByWatermark)."""
    return events.withWatermark("ts", late)


def filter_stream(docs: DataFrame, pattern: Twig | str, id_col: str = "page_id", text_col: str = "html") -> DataFrame:
    """(doc_id) of whole documents of markup that match; no state, no shuffle."""
    q = as_twig(pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hits = []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                rows = encode(text or "", key)
                lists = {s.name: ElementList([(r[1], r[2], r[3]) for r in rows if element_passes(r, s)]) for s in q.steps}
                if MergeRun(q, lists).run().twigs:
                    hits.append(key)
            yield pa.RecordBatch.from_arrays([pa.array(hits, pa.int64())], names=["doc_id"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(run, "doc_id long")


def visits_tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    """A user's events of each window, whether an error or a large purchase is among them, and how many clicks."""
    return _visits(events, F.window("ts", size))


def visits_sliding(events: DataFrame, size: str = "6 hours", slide: str = "1 hour") -> DataFrame:
    return _visits(events, F.window("ts", size, slide))


def visits_session(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return _visits(events, F.session_window("ts", gap))


def _visits(events: DataFrame, window) -> DataFrame:
    found = events.groupBy("user_id", window.alias("w")).agg(F.count(F.lit(1)).alias("n_events"), F.max(is_wanted()).alias("hit"), F.sum((F.col("event_type") == "click").cast("long")).alias("n_clicks"))
    return found.select("user_id", F.col("w.start").alias("from_ts"), F.col("w.end").alias("to_ts"), "n_events", "hit", "n_clicks")


def dedupe_events(events: DataFrame) -> DataFrame:
    """Each event_id once, as long as its copies come within the watermark."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


def error_then_purchase(errors: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Purchases that follow an error of the same user within an interval; both sides need a watermark."""
    e = errors.where("event_type = 'error'").select(F.col("user_id").alias("e_user"), F.col("event_id").alias("error_id"), F.col("ts").alias("error_ts"))
    p = purchases.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts"))
    return e.join(p, (F.col("e_user") == F.col("user_id")) & (F.col("purchase_ts") >= F.col("error_ts")) & (F.col("purchase_ts") <= F.col("error_ts") + F.expr(f"INTERVAL {within}"))).select("user_id", "error_id", "purchase_id")


def event_bits(q: Twig) -> dict[str, Step]:
    """The leaf tests of a visit query, by the names of their bits."""
    return {s.name: s for s in q.steps if s.pred is not None}


#: Where an event's leaves come from.
EVENT_LEAVES = {"type": ("event_type", False), "val": ("value", True), "k": ("k", True)}


def event_holds(n: Node, row: dict) -> bool:
    """Whether one event has what a node below `event` asks for."""
    if isinstance(n, Step):
        name, number = EVENT_LEAVES[n.tag]
        v = row.get(name)
        return element_passes((None, None, None, None, None, n.tag, None, None if number or v is None else str(v), float(v) if number and v is not None else None), n)
    return (all if isinstance(n, AllOf) else any)(event_holds(c, row) for c in n.children)


def visit_conditions(q: Twig) -> list[Node]:
    """What a visit must hold: each is an event step, or logic over event steps."""
    if q.root.tag != "visit":
        raise ValueError("a query over visits begins with //visit")
    return list(q.root.children)


def match_stateful(events: DataFrame, pattern: Twig | str, late: str = "1 hour") -> DataFrame:
    """(user_id, day, matched_at): each user's day as soon as its events so far satisfy the query, once.

    AND and OR formulas only ever become true as events come, so a match goes out early and never
    has to be taken back.  State is one bit for each event step of the query; a timer at the
    watermark past the day's end drops it.
    """
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    q = as_twig(pattern)
    steps: list[Step] = []

    def collect(n: Node) -> None:
        if isinstance(n, Step):
            steps.append(n)
        else:
            for c in n.children:
                collect(c)

    for c in visit_conditions(q):
        collect(c)
    conditions, names = visit_conditions(q), [s.name for s in steps]

    def true(n: Node, bits: int) -> bool:
        if isinstance(n, Step):
            return bool(bits >> names.index(n.name) & 1)
        return (all if isinstance(n, AllOf) else any)(true(c, bits) for c in n.children)

    class Visits(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.handle = handle
            self.seen = handle.getValueState("seen", "bits long, done boolean")

        def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
            bits, done = self.seen.get() if self.seen.exists() else (0, False)
            first = not self.seen.exists()
            at = None
            for frame in rows:
                for row in frame.sort_values(["ts", "event_id"]).to_dict("records"):
                    for k, s in enumerate(steps):
                        if s.tag in ("event", "*") and not bits >> k & 1 and all(event_holds(c, row) for c in s.children):
                            bits |= 1 << k
                    if not done and at is None and all(true(c, bits) for c in conditions):
                        at = row["ts"]
            if first:
                self.handle.registerTimer(int(pd.Timestamp(key[1]).timestamp() * 1000) + 86_400_000)
            self.seen.update((int(bits), bool(done or at is not None)))
            if at is not None:
                yield pd.DataFrame({"user_id": [key[0]], "day": [key[1]], "matched_at": [at]})

        def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
            self.seen.clear()
            return iter(())

        def close(self) -> None:
            pass

    keyed = with_late_policy(events, late).withColumn("k", F.from_json("props", "k INT")["k"]).withColumn("day", F.date_trunc("day", "ts"))
    return keyed.groupBy("user_id", "day").transformWithStateInPandas(Visits(), "user_id long, day timestamp, matched_at timestamp", "append", "EventTime")


__all__ = ["AnyOf", "dedupe_events", "error_then_purchase", "event_bits", "filter_stream", "match_stateful", "visits_session", "visits_sliding", "visits_tumbling", "with_late_policy"]
