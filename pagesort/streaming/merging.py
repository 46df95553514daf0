"""The pipelined merge as a stateful stream: pages of two sorted runs arrive, records leave as soon as their place is certain."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle


from .streams import _drain

PAGE = "cmp int, side int, page int, last boolean, value double, event_id long"
OUT = "cmp int, rank long, wire int, event_id long"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def merge_split_processor(cap: int) -> StatefulProcessor:
    """Keyed by comparator: the first ``cap`` records in order go to wire 2c, the rest to 2c + 1.

    A record leaves once both runs have shown a key no less than its own, or have ended. The state holds what waits, the last key
    and page of each side, and the number emitted: never more than the lead of one run over the other. Pages out of order are an error.
    """

    class MergeSplit(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.waiting = handle.getListState("waiting", "value double, event_id long")
            self.place = handle.getValueState("place", "emitted long, page0 int, page1 int, v0 double, i0 long, v1 double, i1 long, end0 boolean, end1 boolean")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timers) -> Iterator[pd.DataFrame]:
            new = pd.concat(list(rows)).sort_values(["side", "page", "value", "event_id"])
            old = self.place.get() if self.place.exists() else (0, -1, -1, None, None, None, None, False, False)
            emitted, pages, heads, ended = old[0], [old[1], old[2]], [(old[3], old[4]), (old[5], old[6])], [old[7], old[8]]
            for side, g in new.groupby("side"):
                seen = sorted(set(g["page"]))
                if seen != list(range(pages[side] + 1, pages[side] + 1 + len(seen))):
                    raise ValueError(f"side {side} had page {pages[side]}, then came {seen}")
                pages[side], ended[side] = seen[-1], bool(g["last"].iloc[-1])
                heads[side] = (float(g["value"].iloc[-1]), int(g["event_id"].iloc[-1]))
            have = sorted([(v, int(i)) for v, i in self.waiting.get()] + [(float(v), int(i)) for v, i in zip(new["value"], new["event_id"])])
            bounds = [heads[s] for s in (0, 1) if not ended[s]]
            sure = len(have)
            if bounds:
                sure = 0 if any(v is None for v, _ in bounds) else sum(x <= min(bounds) for x in have)
            if have[sure:]:
                self.waiting.put(have[sure:])
            else:
                self.waiting.clear()
            self.place.update((emitted + sure, *pages, *heads[0], *heads[1], *ended))
            ranks = list(range(emitted + 1, emitted + 1 + sure))
            yield pd.DataFrame({"cmp": key[0], "rank": ranks, "wire": [2 * key[0] + (r > cap) for r in ranks], "event_id": [i for _, i in have[:sure]]})

        def close(self) -> None:
            pass

    return MergeSplit()


def write_pages(spark: SparkSession, runs: DataFrame, path: str, pages: int) -> None:
    """One file a page number, in order: page j of every run."""
    for j in range(pages):
        runs.where(F.col("page") == j).coalesce(1).write.mode("append").parquet(path)


def merge_stream(spark: SparkSession, source: str, out: str, cap: int) -> DataFrame:
    """Run the comparators over a folder of pages; the state store that lists need is set for this stream only."""
    name = "spark.sql.streaming.stateStore.providerClass"
    was = spark.conf.get(name)
    spark.conf.set(name, ROCKS)
    try:
        s = spark.readStream.schema(PAGE).option("maxFilesPerTrigger", 1).parquet(source).groupBy("cmp")
        s = s.transformWithStateInPandas(merge_split_processor(cap), OUT, "append", "None")
        _drain(s, lambda b, i: b.write.mode("overwrite").parquet(f"{out}/result/batch={i}"), out)
    finally:
        spark.conf.set(name, was)
    return spark.read.schema(OUT).parquet(f"{out}/result/batch=*")
