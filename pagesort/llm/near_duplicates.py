"""MinHash near-duplicates with b-bit signatures.

Texts with equal shingle sets fold into one node first. Each node has ``bands * rows`` minima of its set; bands of them give candidate
buckets, and the low two bits of each minimum, packed in words, give a similarity estimate by bit counts, corrected for chance
collisions, that spares most candidates the exact look. Links are confirmed on full shingle sets.

Buckets never emit pairs of their members. Each node follows one lead, the least member of the bucket that it shares with it most often,
and a confirmed following makes it a node of a forest, whose trees are the first classes. Only buckets that still hold several classes
go on: there each member outside the bucket's main class meets all others of other classes, in tasks over blocks of bounded size.
Signatures tell first who may have a link at all; the sets of these come together, links are confirmed at once, and a task emits a
forest over classes, at most a row for each class that it holds. A lead with many followers is dealt over as many tasks as they
need. A candidate pair at the threshold escapes all bands with a probability of about 1e-7.

Defined results: null and blank texts have an empty set and link with nothing; fewer words than a shingle make one shingle of the
whole sequence; a class is named by its smallest id that isn't null (null if all are); repeated rows share their class.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpoint, guarded, row_key, ship, small_batches
from .tokens import mix, portions, shingle_sets

ship(__name__)

BANDS, ROWS = 40, 5
LONGS = -(-2 * BANDS * ROWS // 64)
#: Six deviations of the estimate below the threshold.
SLACK = 0.2
#: A task compares a lead with so many followers, and blocks of so many members or members' shingles of an open bucket.
FOLLOWERS, BLOCK_MEMBERS, BLOCK_SHINGLES = 1_024, 4_096, 1 << 20
#: A semi-join's small side, 16 bytes a row, is broadcast up to so many rows; beyond, both sides are shuffled.
BROADCAST_ROWS = 100_000


def _seeds(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(77)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def minima(s: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least 32-bit hash of a set under each function."""
    out = np.full(len(a), 0xFFFFFFFF, dtype=np.uint64)
    for at in range(0, len(s), 2048):
        h = a[:, None] * s[None, at : at + 2048]
        h += b[:, None]
        out = np.minimum(out, (h.min(axis=1)) >> np.uint64(32))
    return out


def signature(m: np.ndarray) -> tuple[np.ndarray, list[int]]:
    """(a hash of each band, the packed low two bits)."""
    bands = mix(reduce(lambda x, y: mix(x) + y, m.reshape(BANDS, ROWS).T), 3) + np.arange(BANDS, dtype=np.uint64)
    low = np.zeros(LONGS * 32, dtype=np.uint64)
    low[: len(m)] = m & np.uint64(3)
    packed = (low.reshape(LONGS, 32) << (np.uint64(2) * np.arange(32, dtype=np.uint64))).sum(axis=1, dtype=np.uint64)
    return bands.view(np.int64), packed.view(np.int64).tolist()


def estimate(a: Column, b: Column) -> Column:
    """Similarity from two packed signatures: agreeing places by bit counts, less a quarter that agrees by chance."""
    differ = F.lit(0)
    for i in range(LONGS):
        x = F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i)))
        differ = differ + F.bit_count(x.bitwiseOR(F.shiftrightunsigned(x, 1)).bitwiseAND(F.lit(0x5555555555555555)))
    return ((1 - differ / (BANDS * ROWS)) - 0.25) / 0.75


def _node(s: np.ndarray) -> bytes:
    x = mix(s, 21).sum(dtype=np.uint64), mix(s, 22).sum(dtype=np.uint64)
    return np.array([x[0] + np.uint64(len(s)), x[1]], dtype=np.uint64).tobytes()


def sketch(docs: DataFrame, text: str, keep: list[str], width: int, lower: bool = True) -> DataFrame:
    """``keep`` and node (binary; null for an empty set), n, bands and sig of each text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _seeds(BANDS * ROWS)
        for x in (p for y in batches for p in portions(y, y.num_columns - 1)):
            node, n, bands, sig = [], [], [], []
            for s in shingle_sets(x.column(x.num_columns - 1), width, lower):
                n.append(len(s))
                if len(s):
                    m, p = signature(minima(s, a, b))
                    node.append(_node(s))
                    bands.append(m)
                    sig.append(p)
                else:
                    node.append(None)
                    bands.append(None)
                    sig.append(None)
            yield pa.RecordBatch.from_arrays([*x.columns[:-1], pa.array(node, pa.binary()), pa.array(n, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(sig, pa.list_(pa.int64()))], names=[*keep, "node", "n", "bands", "sig"])

    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*keep, F.col(f"`{text}`").alias("__text")).mapInArrow(run, f"{fields}, node binary, n long, bands array<long>, sig array<long>")


def _semi(big: DataFrame, small: DataFrame, on: list[str], how: str = "left_semi") -> DataFrame:
    n = small.count()
    return big.join(F.broadcast(small) if n <= BROADCAST_ROWS else small, on, how)


def _sets(wanted: DataFrame, docs: DataFrame, text: str, width: int, lower: bool) -> DataFrame:
    """(node, set) of the wanted nodes: their full sets, each once."""

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in (p for y in batches for p in portions(y, 0)):
            s = shingle_sets(x.column(0), width, lower)
            yield pa.RecordBatch.from_arrays([pa.array([_node(v) if len(v) else None for v in s], pa.binary()), pa.array([v.tobytes() for v in s], pa.binary())], names=["node", "set"])

    full = _semi(docs.select(F.col(f"`{text}`")).mapInArrow(sets, "node binary, set binary"), wanted, ["node"])
    # equal sets come from several texts; a partial aggregate leaves one a task before the shuffle
    return full.groupBy("node").agg(F.first("set").alias("set"))


def _groups(batches: Iterator[pa.RecordBatch], keys: int) -> Iterator[pa.Table]:
    """Tables of rows that agree in the first ``keys`` columns, from batches sorted by these; one group is held at a time."""
    held: list[pa.RecordBatch] = []
    last = None
    for x in batches:
        if not x.num_rows:
            continue
        k = np.stack([x.column(i).to_numpy(zero_copy_only=False) for i in range(keys)])
        cut = [0, *(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(axis=0)) + 1).tolist(), x.num_rows]
        for i, j in zip(cut[:-1], cut[1:], strict=True):
            now = tuple(k[:, i].tolist())
            if held and now != last:
                yield pa.Table.from_batches(held)
                held = []
            last = now
            held.append(x.slice(i, j - i))
    if held:
        yield pa.Table.from_batches(held)


def _grouped(rows: DataFrame, keys: list[str], *then: str) -> DataFrame:
    """Rows dealt by ``keys``, which come first, and sorted by them and ``then`` in each partition."""
    return rows.repartition(*keys).sortWithinPartitions(*keys, *then)


def _similar(p: np.ndarray, q: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets are similar enough."""
    if 100 * min(len(p), len(q)) < percent * max(len(p), len(q)):
        return False
    if len(p) > len(q):
        p, q = q, p
    both = int((q[np.minimum(np.searchsorted(q, p), len(q) - 1)] == p).sum())
    return 100 * both >= percent * (len(p) + len(q) - both)


def _led(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (node, lead), at most one a node, whose full sets are similar enough.

    A lead's set goes to as many tasks as its followers need, ``FOLLOWERS`` in each.
    """

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head = None
        for x in batches:
            a, b = [], []
            for lead, node, first, s in zip(x.column(2).to_pylist(), x.column(3).to_pylist(), x.column(4).to_pylist(), x.column(5).to_pylist(), strict=True):
                s = np.frombuffer(s, dtype=np.uint64)
                if first:
                    head = lead, s
                elif head is not None and head[0] == lead and _similar(head[1], s, percent):
                    a.append(node)
                    b.append(lead)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["node", "lead"])

    parts = pairs.groupBy("lead").agg(F.ceil(F.count("*") / FOLLOWERS).cast("int").alias("parts"))
    part = F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")
    key = F.xxhash64("lead").alias("key")
    followers = pairs.join(parts, "lead").select(key, part.alias("part"), "lead", "node", F.lit(False).alias("first")).join(sets, "node")
    leads = parts.select(key, F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "lead", F.col("lead").alias("node"), F.lit(True).alias("first")).join(sets, "node")
    cols = ["key", "part", "lead", "node", "first", "set"]
    rows = _grouped(leads.select(cols).union(followers.select(cols)), ["key", "part"], "lead", F.desc("first"))
    return rows.mapInArrow(confirm, "node binary, lead binary")


def _roots(parent: DataFrame) -> DataFrame:
    """(node, comp): the root of each node of a forest (node, lead). Pointers jump, so that depths halve each time."""
    label = parent.select("node", F.col("lead").alias("comp"))
    while True:
        up = label.select(F.col("node").alias("comp"), F.col("comp").alias("far"))
        step = checkpoint(label.join(up, "comp", "left").select("node", F.coalesce("far", "comp").alias("comp"), F.col("far").isNotNull().alias("moved")))
        label = step.select("node", "comp")
        if not step.where("moved").limit(1).count():
            return label


def _facing(members: DataFrame, *values: str) -> DataFrame:
    """Members of open buckets, dealt so that each one apart from its bucket's main class meets each other member in one block.

    Keys bucket, lb, rb; ``asks`` marks the rows of members apart, which the group's other rows are compared with.
    """
    mine = F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")
    every = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    p = members.where("apart").select("bucket", mine.alias("lb"), every.alias("rb"), F.lit(True).alias("asks"), "node", "comp", "apart", *values)
    q = members.select("bucket", mine.alias("rb"), every.alias("lb"), F.lit(False).alias("asks"), "node", "comp", "apart", *values)
    return p.unionByName(q)


def _may(own_node, own_comp, node, comp, apart) -> np.ndarray:
    """Rows of other classes; of two members that stand apart, one asks."""
    return (comp != own_comp) & (~apart | (node > own_node))


def _likely(members: DataFrame, percent: int) -> DataFrame:
    """Those rows of ``_facing`` that some row of another class in their group may be linked with, by their signatures."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one = np.uint64(0x5555555555555555)
        for t in _groups(batches, 3):
            asks = t["asks"].to_numpy()
            node, comp = (np.array(t[c].to_pylist(), dtype=object) for c in ("node", "comp"))
            apart, n = t["apart"].to_numpy(), t["n"].to_numpy()
            sig = t["sig"].combine_chunks().flatten().to_numpy(zero_copy_only=False).view(np.uint64).reshape(len(node), -1)
            p, q = np.flatnonzero(asks), np.flatnonzero(~asks)
            use = np.zeros(len(node), dtype=bool)
            for i in p:
                x = sig[q] ^ sig[i]
                x = (x | (x >> np.uint64(1))) & one
                near = ((1 - np.bitwise_count(x).sum(axis=1, dtype=np.int64) / (BANDS * ROWS)) - 0.25) / 0.75 >= percent / 100 - SLACK
                near &= 100 * np.minimum(n[q], n[i]) >= percent * np.maximum(n[q], n[i])
                near[near] = _may(node[i], comp[i], node[q[near]], comp[q[near]], apart[q[near]])
                use[q[near]] = True
                use[i] = near.any()
            yield from t.select(["bucket", "lb", "rb", "asks", "node", "comp", "apart"]).filter(pa.array(use)).to_batches()

    rows = _grouped(_facing(members, "n", "sig"), ["bucket", "lb", "rb"])
    return rows.mapInArrow(run, "bucket long, lb int, rb int, asks boolean, node binary, comp binary, apart boolean")


def _joined(faced: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) between classes, confirmed on full sets: of each group a forest, at most a row for each of its classes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _groups(batches, 3):
            asks, apart = t["asks"].to_numpy(), t["apart"].to_numpy()
            node, comp = (np.array(t[c].to_pylist(), dtype=object) for c in ("node", "comp"))
            s = [np.frombuffer(x, dtype=np.uint64) for x in t["set"].to_pylist()]
            n = np.array([len(x) for x in s])
            p, q = np.flatnonzero(asks), np.flatnonzero(~asks)
            if not len(p) or not len(q):
                continue
            flat = np.concatenate([(s[i] >> np.uint64(48)).astype(np.uint16) for i in q])
            at = np.concatenate([[0], np.cumsum(n[q])[:-1]])
            up: dict[bytes, bytes] = {}

            def root(c, up=up):
                while c in up:
                    c = up[c]
                return c

            a, b = [], []
            seen = np.zeros(1 << 16, dtype=bool)
            for i in p:
                c = (s[i] >> np.uint64(48)).astype(np.uint16)
                seen[c] = True
                # no less than the true overlap: codes may agree where members don't
                both = np.minimum(np.add.reduceat(seen[flat], at, dtype=np.int64), n[i])
                seen[c] = False
                near = 100 * both >= percent * (n[i] + n[q] - both)
                near[near] = _may(node[i], comp[i], node[q[near]], comp[q[near]], apart[q[near]])
                for j in q[near]:
                    x, y = root(comp[i]), root(comp[j])
                    if x != y and _similar(s[i], s[j], percent):
                        up[max(x, y)] = min(x, y)
                        a.append(comp[i])
                        b.append(comp[j])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["a", "b"])

    rows = _grouped(faced.join(sets, "node").select("bucket", "lb", "rb", "asks", "node", "comp", "apart", "set"), ["bucket", "lb", "rb"])
    return rows.mapInArrow(run, "a binary, b binary")


def components(edges: DataFrame) -> DataFrame:
    """(node, comp): the least node that each node of the edges (a, b) can reach."""
    both = checkpoint(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    label = checkpoint(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("comp")))
    while True:
        seen = both.join(label.withColumnRenamed("node", "b").withColumnRenamed("comp", "c"), "b").groupBy("a").agg(F.min("c").alias("m"))
        step = label.join(seen.withColumnRenamed("a", "node"), "node").select("node", "comp", F.least("comp", "m").alias("m"))
        # and the label's own label: chains halve
        jump = step.join(label.select(F.col("node").alias("m"), F.col("comp").alias("far")), "m").select("node", F.least("m", "far").alias("new"), (F.least("m", "far") != F.col("comp")).alias("moved"))
        jump = checkpoint(jump)
        label = jump.select("node", F.col("new").alias("comp"))
        if not jump.where("moved").limit(1).count():
            return label


def classes(docs: DataFrame, *, key: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80, lower: bool = True) -> DataFrame:
    """A row for each row of ``docs``: ``key``, __k1, __k2 (its row key), n (set size), comp (its class; null for an empty set) and
    least (the smallest key of its class)."""
    small_batches(docs.sparkSession)
    d = docs.select(F.col(f"`{key}`").alias("id"), F.col(f"`{text}`").alias("text"), *row_key(F.col(f"`{key}`"), F.col(f"`{text}`")))
    table = checkpoint(sketch(d, "text", ["id", "__k1", "__k2"], width, lower))
    rows = table.select("id", "__k1", "__k2", "node", "n")
    nodes = checkpoint(table.where(F.col("node").isNotNull()).groupBy("node").agg(F.min("id").alias("least"), F.first("n").alias("n"), F.first("bands").alias("bands"), F.first("sig").alias("sig")))
    member = nodes.select("node", "n", F.explode("bands").alias("bucket"))
    lead = member.groupBy("bucket").agg(F.min("node").alias("lead"), F.count("*").alias("size")).where(F.col("size") > 1).drop("size")
    bucket = checkpoint(member.join(lead, "bucket"))
    comp = _classes(bucket, nodes.select("node", "n", "sig"), d, width, lower, percent)
    if comp is None:
        named = nodes.select("node", F.col("node").alias("comp"), "least")
    else:
        named = nodes.select("node", "least").join(comp, "node", "left").select("node", "least", F.coalesce("comp", "node").alias("comp"))
        small = named.groupBy("comp").agg(F.min("least").alias("least"))
        named = named.drop("least").join(small, "comp")
    return rows.join(named, "node", "left").select(F.col("id").alias(key), "__k1", "__k2", "n", "comp", F.when(F.col("node").isNull(), F.col("id")).otherwise(F.col("least")).alias("least"))


def _classes(bucket: DataFrame, facts: DataFrame, docs: DataFrame, width: int, lower: bool, percent: int) -> DataFrame | None:
    """(node, comp) of linked nodes, from the buckets (bucket, node, n, lead) of several members; None where no nodes are linked."""
    wanted = checkpoint(bucket.select("node").distinct())
    if not wanted.limit(1).count():
        return None
    facts = _semi(facts, wanted, ["node"])
    sets = checkpoint(_sets(wanted, docs, "text", width, lower))
    # each node follows one lead, the one that it shares most bands with
    shared = bucket.where(F.col("node") != F.col("lead")).select("node", "lead").repartition("node").groupBy("node", "lead").agg(F.count("*").alias("c"))
    pairs = shared.groupBy("node").agg(F.max_by("lead", F.struct("c", "lead")).alias("lead"))
    heads = facts.select(F.col("node").alias("lead"), F.col("n").alias("lead_n"), F.col("sig").alias("lead_sig"))
    pairs = pairs.join(facts, "node").join(heads, "lead")
    fit = 100 * F.least("n", "lead_n") >= percent * F.greatest("n", "lead_n")
    pairs = checkpoint(pairs.where(fit & (estimate(F.col("sig"), F.col("lead_sig")) >= percent / 100 - SLACK)).select("node", "lead"))
    comp = _roots(checkpoint(_led(pairs, sets, percent)))
    # buckets that still hold several classes are open: those apart from the main one meet all others there
    at = checkpoint(bucket.join(comp, "node", "left").select("bucket", "node", "n", F.coalesce("comp", "node").alias("comp")))
    per = at.groupBy("bucket", "comp").agg(F.count("*").alias("c"), F.sum("n").alias("s"))
    per = per.groupBy("bucket").agg(F.count("*").alias("k"), F.max_by("comp", F.struct("c", "comp")).alias("main"), F.sum("s").alias("s"), F.sum("c").alias("c"))
    most = F.greatest(F.ceil(F.col("s") / BLOCK_SHINGLES), F.ceil(F.col("c") / BLOCK_MEMBERS)).cast("int")
    open_ = per.where(F.col("k") > 1).select("bucket", "main", most.alias("blocks"))
    members = at.join(open_, "bucket").withColumn("apart", F.col("comp") != F.col("main"))
    faced = checkpoint(_likely(members.join(facts.select("node", "sig"), "node"), percent))
    if not faced.limit(1).count():
        return comp
    more = checkpoint(_joined(faced, sets, percent).distinct())
    if not more.limit(1).count():
        return comp
    far = components(more).select(F.col("node").alias("comp"), F.col("comp").alias("far"))
    every = wanted.join(comp, "node", "left").select("node", F.coalesce("comp", "node").alias("comp"))
    return every.join(far, "comp", "left").select("node", F.coalesce("far", "comp").alias("comp"))


def deduplicate(docs: DataFrame, *, key: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one row of each class, that of the smallest key; rows without words all stay."""
    return guarded(docs, lambda d, k, t: _deduplicated(d, k, t, width, percent), key, text)


def _deduplicated(docs: DataFrame, key: str, text: str, width: int, percent: int) -> DataFrame:
    c = checkpoint(classes(docs, key=key, text=text, width=width, percent=percent).where(F.col("n") > 0).withColumnRenamed(key, "__id"))
    # of a class the row of the least key, nulls last, then of the least row key; of rows alike in key and text, one
    first = F.struct(F.col("__id").isNull().alias("none"), F.col("__id").alias("id"), F.col("__k1").alias("k1"), F.col("__k2").alias("k2"))
    stay = c.groupBy("comp").agg(F.min(first).alias("s")).select("comp", F.col("s.k1").alias("k1"), F.col("s.k2").alias("k2"))
    every = c.groupBy("comp", "__k1", "__k2").agg(F.count("*").alias("alike")).join(stay, "comp")
    same = (F.col("__k1") == F.col("k1")) & (F.col("__k2") == F.col("k2"))
    every = checkpoint(every.where(~same | (F.col("alike") > 1)).select("__k1", "__k2", same.alias("stays")))
    d = docs.select("*", *row_key(F.col(f"`{key}`"), F.col(f"`{text}`")))
    twice = every.where("stays").drop("stays")
    d = _semi(d, every.where(~F.col("stays")).drop("stays"), ["__k1", "__k2"], "left_anti")
    if twice.limit(1).count():
        once = _semi(d, twice, ["__k1", "__k2"]).dropDuplicates(["__k1", "__k2"])
        d = _semi(d, twice, ["__k1", "__k2"], "left_anti").unionByName(once)
    return d.select(*(F.col(f"`{c}`") for c in docs.columns))


def query(spark, sf_dir: str) -> DataFrame:
    c = classes(spark.read.parquet(f"{sf_dir}/documents.parquet"), width=2)
    return c.select("doc_id", F.col("n").alias("n_shingles"), F.col("least").alias("component_id"), F.col("doc_id").eqNullSafe(F.col("least")).alias("kept"))
