"""The page queue as a stateful stream, exact under feedback: visits that fail go to the back of the same queue.

One server a shard, in order of entry. Rows wait until the watermark has passed their time of entry, as only then is it
known who entered before; a timer at the earliest entry wakes the shard. What is put back enters when its visit ends.
State is a map from time slots to the pages that enter in them, so a timer reads and writes the slots that are due and
those that pages are put back to, and not the whole backlog.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterable, Iterator, Mapping

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ugcminer.operators.queueing import MAX_VISITS

WAITING = "pages array<struct<enqueue_s: double, page_id: bigint, attempt: int, ready_s: double, loader: boolean>>"
SLOT_S = 3_600.0
VISIT = "shard int, page_id bigint, attempt int, enqueue_s double, visit_s double, outcome string"


def failure(page: int, attempt: int, chances: Mapping[str, float]) -> str | None:
    """External cause that a visit fails by, from the digest that :func:`ugcminer.operators.queueing.visit_outcome` takes."""
    u = (int(hashlib.md5(f"failure:{page}:{attempt}".encode()).hexdigest()[:8], 16) + 0.5) / (1 << 32)
    floor = 0.0
    for name, p in chances.items():
        if floor <= u < floor + p:
            return name
        floor += p
    return None


def serve(waiting: list[tuple], free: float, until: float, service: float, max_visits: int = MAX_VISITS, failures: Mapping[str, float] = {}) -> tuple[list[tuple], list[tuple], float]:  # noqa: B006
    """Serve all that entered by ``until``: (visits, still waiting, time at which the server is free).

    A visit without comments is put back if its loader was found: too few were there, or a popup hid them.
    """
    heapq.heapify(waiting)
    visits = []
    while waiting and waiting[0][0] <= until:
        enqueue, page, attempt, ready, loader = heapq.heappop(waiting)
        start = max(free, enqueue)
        free = start + service
        outcome = failure(page, attempt, failures) or ("no_loader" if not loader else "found" if ready is not None and ready <= start else "scarce")
        visits.append((page, attempt, enqueue, start, outcome))
        if loader and outcome in ("scarce", "popup") and attempt < max_visits:
            heapq.heappush(waiting, (free, page, attempt + 1, ready, loader))
    return visits, waiting, free


class QueueProcessor(StatefulProcessor):
    def __init__(self, service_s: float, max_visits: int = MAX_VISITS, failures: Mapping[str, float] = {}, slot_s: float = SLOT_S):  # noqa: B006
        self.service_s, self.max_visits, self.failures, self.slot_s = service_s, max_visits, dict(failures), slot_s

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.waiting = handle.getMapState("waiting", "slot bigint", WAITING)
        self.free = handle.getValueState("free", "s double")

    def handleInputRows(self, key, rows: Iterable[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        new = [(float(r.enqueue_s), int(r.page_id), int(r.attempt), None if pd.isna(r.ready_s) else float(r.ready_s), bool(r.loader)) for df in rows for r in df.itertuples()]
        if new:
            self._put(new)
            self._wake(min(new)[0])
        return iter([])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        until = timerValues.getCurrentWatermarkInMs() / 1000
        due = sorted(k[0] for k in self.waiting.keys() if k[0] * self.slot_s <= until)
        held = [page for slot in due for page in self._take(slot)]
        free = self.free.get()[0] if self.free.exists() else 0.0
        visits, left, free = serve(held, free, until, self.service_s, self.max_visits, self.failures)
        self.free.update((free,))
        if left:
            self._put(left)
            self._wake(left[0][0])
        if visits:
            yield pd.DataFrame([(int(key[0]), *v) for v in visits], columns=["shard", "page_id", "attempt", "enqueue_s", "visit_s", "outcome"])

    def _put(self, pages: list[tuple]) -> None:
        slots: dict[int, list[tuple]] = {}
        for page in pages:
            slots.setdefault(int(page[0] // self.slot_s), []).append(page)
        for slot, entering in slots.items():
            there = self._pages(slot) if self.waiting.containsKey((slot,)) else []
            self.waiting.updateValue((slot,), (there + entering,))

    def _pages(self, slot: int) -> list[tuple]:
        return [tuple(page) for page in self.waiting.getValue((slot,))[0]]

    def _take(self, slot: int) -> list[tuple]:
        pages = self._pages(slot)
        self.waiting.removeKey((slot,))
        return pages

    def _wake(self, at: float) -> None:
        self.handle.registerTimer(int(at * 1000) + 1)

    def close(self) -> None:
        pass


def queue_visits(feed: DataFrame, service_s: float, shards: int = 1, late: str = "0 seconds", max_visits: int = MAX_VISITS, failures: Mapping[str, float] = {}, slot_s: float = SLOT_S) -> DataFrame:  # noqa: B006
    """Visits of a streaming feed with ts, enqueue_s, page_id, ready_s (when enough comments are there, or null), loader."""
    f = feed.select(F.pmod(F.xxhash64("page_id"), F.lit(shards)).cast("int").alias("shard"), F.col("ts").cast("timestamp").alias("ts"), "enqueue_s", "page_id", F.lit(1).alias("attempt"), "ready_s", "loader")
    keyed = f.withWatermark("ts", late).groupBy("shard")
    return keyed.transformWithStateInPandas(QueueProcessor(service_s, max_visits, failures, slot_s), VISIT, "Append", "EventTime")


def queue_visits_batch(feed: DataFrame, service_s: float, shards: int = 1, max_visits: int = MAX_VISITS, backlog_s: float = 0.0, failures: Mapping[str, float] = {}) -> DataFrame:  # noqa: B006
    """The same visits of a stored feed; ``backlog_s`` of work lies before the first arrival. A shard is one server and is served in one task; more servers, more shards."""
    f = feed.select(F.pmod(F.xxhash64("page_id"), F.lit(shards)).cast("int").alias("shard"), "enqueue_s", "page_id", "ready_s", "loader")

    def kernel(key: tuple, df: pd.DataFrame) -> pd.DataFrame:
        rows = [(float(r.enqueue_s), int(r.page_id), 1, None if pd.isna(r.ready_s) else float(r.ready_s), bool(r.loader)) for r in df.itertuples()]
        visits, _, _ = serve(rows, min(rows)[0] + backlog_s, float("inf"), service_s, max_visits, failures)
        return pd.DataFrame([(int(key[0]), *v) for v in visits], columns=["shard", "page_id", "attempt", "enqueue_s", "visit_s", "outcome"])

    return f.groupBy("shard").applyInPandas(kernel, VISIT)
