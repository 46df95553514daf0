"""Substring dedup: a count-min sketch picks the windows that may repeat; those alone are grouped exactly.

Each window of ``width`` words is keyed by the least hash of its eight-word stretches, so that equal windows have equal keys and a
text has a key for some fourteen words rather than for each. Partitions count key occurrences in count-min sketches, sent as sparse
segments and merged by saturating addition; what is broadcast is one bit a counter, of a fixed size. The sketch overestimates a key's
count, and a key's count is no less than that of any of its windows: no repeated window is lost. Windows whose key is estimated at two or
more are grouped by a 96-bit hash of their words. Windows that repeat within a task are decided there and announce themselves once,
so that no window, however frequent, brings a group more rows than there are tasks.

Defined results: a null text has no words; texts shorter than a window keep all their words; overlapping windows of one text count
as different starts; repeated rows repeat each other's windows. Sketches that fill up cost time, never windows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import fence, row_key, ship, small_batches, words
from .tokens import hash_windows, hash_words, inside, mix, portions, sliding

ship(__name__)

WIDTH, STRETCH = 35, 8
#: Counters in each of the sketch's two rows, as a power of two: 2 * 2 ** 26 bits (16 MB) are broadcast.
SKETCH_BITS = 26
SEGMENT_BITS = 16
#: Windows held in a task before they are combined and sent.
HELD = 500_000


def _keys(texts: pa.Array, width: int):
    w, at = hash_words(texts)
    ok = inside(at, max(0, len(w) - width + 1), width)
    g = hash_windows(w, STRETCH)
    least = sliding(g, width - STRETCH + 1, np.minimum)
    return w, at, ok, g, least


def _places(keys: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    s = np.uint64(64 - bits)
    return (mix(keys, 11) >> s).astype(np.int64), (mix(keys, 12) >> s).astype(np.int64) + (1 << bits)


def sketch(docs: DataFrame, text: str = "text", width: int = WIDTH, bits: int = SKETCH_BITS) -> np.ndarray:
    """One bit for each counter of the merged sketch: whether it has reached two."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        size = 0

        def sparse(held):
            keys = np.concatenate(held)
            for place in _places(keys, bits):
                at, n = np.unique(place, return_counts=True)
                seg = at >> SEGMENT_BITS
                low = (at & ((1 << SEGMENT_BITS) - 1)).astype(np.uint16)
                names, first = np.unique(seg, return_index=True)
                ends = [*first[1:], len(seg)]
                once = [low[a:b][n[a:b] == 1].tobytes() for a, b in zip(first, ends, strict=True)]
                more = [low[a:b][n[a:b] > 1].tobytes() for a, b in zip(first, ends, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(names, pa.int32()), pa.array(once, pa.binary()), pa.array(more, pa.binary())], names=["seg", "once", "more"])

        for b in (p for x in batches for p in portions(x, 0)):
            _, _, ok, g, least = _keys(b.column(0), width)
            if not ok.any():
                continue
            span = width - STRETCH + 1
            # a stretch counts where it is the least of some window
            chosen = np.where(ok, least, np.uint64(0))
            reach = sliding(np.concatenate([np.zeros(span - 1, np.uint64), chosen, np.zeros(span - 1, np.uint64)]), span, np.maximum)
            keys = g[: len(reach)][g[: len(reach)] == reach[: len(g)]]
            held.append(keys)
            size += len(keys)
            if size > HELD:
                yield from sparse(held)
                held, size = [], 0
        if held:
            yield from sparse(held)

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: dict[int, np.ndarray] = {}
        for b in batches:
            for seg, once, more in zip(*(c.to_pylist() for c in b.columns), strict=True):
                c = counts.setdefault(seg, np.zeros(1 << SEGMENT_BITS, dtype=np.uint8))
                for raw, by in ((once, 1), (more, 2)):
                    at = np.frombuffer(raw, dtype=np.uint16)
                    c[at] = np.minimum(2, c[at] + by)
        for seg, c in counts.items():
            yield pa.RecordBatch.from_arrays([pa.array([seg], pa.int32()), pa.array([np.packbits(c >= 2, bitorder="little").tobytes()], pa.binary())], names=["seg", "full"])

    rows = docs.select(F.col(f"`{text}`").alias("t")).mapInArrow(count, "seg int, once binary, more binary").repartition("seg").mapInArrow(merge, "seg int, full binary")
    out = np.zeros(2 << (bits - 3), dtype=np.uint8)
    step = 1 << (SEGMENT_BITS - 3)
    for r in rows.collect():  # the sketch itself, of a fixed size
        out[r.seg * step : (r.seg + 1) * step] = np.frombuffer(r.full, dtype=np.uint8)
    return out


def repeated(docs: DataFrame, text: str = "text", width: int = WIDTH, bits: int = SKETCH_BITS) -> DataFrame:
    """(__k1, __k2, starts) for each text, by its row key, with windows that start elsewhere too. ``docs`` has the row key."""
    shared = docs.sparkSession.sparkContext.broadcast(sketch(docs, text, width, bits))

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        full = shared.value
        held: list[tuple[np.ndarray, ...]] = []
        size = 0

        def combined(held):
            h1, h2, k1, k2, pos = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.lexsort((h2, h1))
            h1, h2, k1, k2, pos = (x[order] for x in (h1, h2, k1, k2, pos))
            new = np.ones(len(h1), dtype=bool)
            new[1:] = (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1])
            first = np.flatnonzero(new)
            n = np.diff(np.append(first, len(h1)))
            several = np.repeat(n > 1, n)
            # decided here: spread by a hash of their own place, with a count that decides them
            own = mix(k1.view(np.uint64) + pos.astype(np.uint64), 5).view(np.int64)
            say = first[n > 1]
            back = np.empty_like(order)  # sent in the order of texts, in which row keys repeat and compress
            back[order] = np.arange(len(order))
            a = np.concatenate([np.where(several, own, h1)[back], h1[say]])
            b = np.concatenate([np.where(several, k2 >> 33, h2)[back], h2[say]])
            c = np.concatenate([np.where(several, 2, 1)[back], np.full(len(say), 2)])
            p = np.concatenate([pos[back], np.full(len(say), -1)])
            k, kk = np.concatenate([k1[back], k1[say]]), np.concatenate([k2[back], k2[say]])
            for i in range(0, len(a), 200_000):
                s = slice(i, i + 200_000)
                yield pa.RecordBatch.from_arrays([pa.array(a[s], pa.int64()), pa.array(b[s], pa.int32()), pa.array(c[s], pa.int32()), pa.array(k[s], pa.int64()), pa.array(kk[s], pa.int64()), pa.array(p[s], pa.int32())], names=["h1", "h2", "n", "k1", "k2", "pos"])

        for x in (p for b in batches for p in portions(b, 0)):
            w, at, ok, _, least = _keys(x.column(0), width)
            if not ok.any():
                continue
            for place in _places(least, bits):
                ok &= (full[place >> 3] >> (place & 7).astype(np.uint8)) & 1 > 0
            i = np.flatnonzero(ok)
            if not len(i):
                continue
            doc = np.searchsorted(at, i, side="right") - 1
            k1, k2 = (np.asarray(x.column(c)).astype(np.int64)[doc] for c in (1, 2))
            h1 = hash_windows(w, width, 3)[i].view(np.int64)
            h2 = (hash_windows(w, width, 4)[i] >> np.uint64(33)).astype(np.int64)
            held.append((h1, h2, k1, k2, (i - at[doc]).astype(np.int64)))
            size += len(i)
            if size > HELD:
                yield from combined(held)
                held, size = [], 0
        if held:
            yield from combined(held)

    found = docs.select(F.col(f"`{text}`").alias("t"), "__k1", "__k2").mapInArrow(probe, "h1 long, h2 int, n int, k1 long, k2 long, pos int")
    hits = found.withColumn("all", F.sum("n").over(Window.partitionBy("h1", "h2"))).where((F.col("all") > 1) & (F.col("pos") >= 0))
    return hits.groupBy(F.col("k1").alias("__k1"), F.col("k2").alias("__k2")).agg(F.sort_array(F.collect_set("pos")).alias("__starts"))


def clean(docs: DataFrame, text: str = "text", width: int = WIDTH, bits: int = SKETCH_BITS) -> DataFrame:
    """``docs`` with ``__words`` (count), ``__kept`` (the words that stay). Input columns of these names give way to the results."""
    small_batches(docs.sparkSession)
    names = [c for c in docs.columns if c not in ("__words", "__kept")]
    d = docs.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)))
    text = f"c{names.index(text)}"
    # rows are told apart by all that can be hashed
    d = d.select("*", *row_key(*(F.col(f.name) for f in d.schema.fields if "map<" not in f.dataType.simpleString() and "variant" not in f.dataType.simpleString())))
    d = d.join(repeated(d, text, width, bits), ["__k1", "__k2"], "left").drop("__k1", "__k2")
    d = fence(d, __w=words(F.col(text)))
    s, w = F.col("__starts"), F.col("__w")
    heads = F.filter(s, lambda x, i: (i == 0) | (x > F.get(s, i - 1) + width))
    tails = F.filter(s, lambda x, i: (i == F.size(s) - 1) | (F.get(s, i + 1) > x + width))
    d = fence(d, __heads=F.concat(heads, F.array(F.size(w))), __tails=F.concat(F.array(F.lit(0)), F.transform(tails, lambda x: x + width)))
    kept = F.flatten(F.zip_with("__heads", "__tails", lambda a, b: F.slice(w, b + 1, F.greatest(F.lit(0), a - b))))
    return fence(d, __words=F.size(w).cast("long"), __kept=F.when(s.isNull(), w).otherwise(kept)).drop("__starts", "__w", "__heads", "__tails").toDF(*names, "__words", "__kept")


def query(spark, sf_dir: str) -> DataFrame:
    d = clean(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return d.select("doc_id", F.col("__words").alias("n_words"), (F.col("__words") - F.size("__kept")).alias("n_removed"), F.sha2(F.array_join("__kept", " "), 256).alias("kept_sha256"))
