"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

Each source's documents fall into blocks by a hash. A source's target becomes an exact quota of its blocks: whole passes over all
of them, then the first blocks of a permutation, the last of them cut at documents. A binary tree over the output shards splits the
vector of quotas: at each node the left half draws its part without replacement from what the node holds. Every shard then takes
disjoint stretches of each source's permuted blocks, and its documents are shuffled by a hash within the shard.

The driver sees one row for each source and the tree's upper nodes; tasks split the subtrees, and shards meet blocks by a join on places.
Sources are as many as a driver holds rows; documents, blocks and shards are never collected. Defined results: a null text has size
0; a null source is a source of its own, last in order; sources without words get target 0; repeated rows are taken each for
itself; an empty table gives an empty mix. The result depends on the rows and the seed only, not on partitions.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpoint, guarded, ship, word_count

ship(__name__)

WEIGHTS = (5.0, 2.0, 1.0)
#: A source has a block for each so many documents, up to so many blocks for each shard.
BLOCK_DOCS, SHARD_BLOCKS = 64, 256
#: The driver splits the tree down to at most so many nodes.
TOP_NODES = 1_024
SHARD_WORDS = 2_000_000
#: Up to so many rows of the table of units are broadcast; beyond, they are joined by a shuffle.
BROADCAST_UNITS = 200_000


def source_key(source: Column) -> Column:
    return F.when(source.isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), source))


def targets(sizes: dict[str | None, float], weights=WEIGHTS, share: float = 1.5, most: float = 2.0) -> dict[str | None, float]:
    """Words for each source: ``share`` of all sizes by cycled weights, none above ``most`` times its size."""
    order = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    out: dict[str | None, float] = {}
    left, live = share * sum(sizes.values()), list(order)
    while live:
        unit = left / sum(weight[s] for s in live)
        full = [s for s in live if unit * weight[s] > most * sizes[s]]
        if not full:
            out |= {s: unit * weight[s] for s in live}
            break
        for s in full:
            out[s] = most * sizes[s]
            left -= out[s]
        live = [s for s in live if s not in out]
        left = max(left, 0.0)
    return out


def _room(lo: int, hi: int, n: int, shards: int) -> int:
    """Blocks that shards lo to hi - 1 hold of ``n``: as even as whole blocks can be."""
    more = n % shards
    return (hi - lo) * (n // shards) + min(hi, more) - min(lo, more)


def _halves(lo: int, hi: int, held: np.ndarray, n: int, shards: int, seed: int) -> list[tuple[int, int, np.ndarray]]:
    """A node's children: the left one draws its part without replacement from what the node holds."""
    mid = (lo + hi) // 2
    draw = np.random.default_rng([seed, lo, hi]).multivariate_hypergeometric(held, _room(lo, mid, n, shards), method="marginals")
    return [(lo, mid, draw), (mid, hi, held - draw)]


def splitting_tree(quotas: list[int], shards: int, seed: int) -> np.ndarray:
    """Counts [shard, source] whose columns sum to the quotas and whose rows are as even as whole blocks can be."""
    held = np.asarray(quotas, dtype=np.int64)
    out = np.zeros((shards, len(held)), dtype=np.int64)
    n, work = int(held.sum()), [(0, shards, held)]
    while work:
        lo, hi, have = work.pop()
        if hi - lo == 1:
            out[lo] = have
        else:
            work += _halves(lo, hi, have, n, shards, seed)
    return out


def shard_counts(spark, names: list[str], quotas: list[int], shards: int, seed: int) -> DataFrame:
    """(__src, shard, n): the tree's leaves as rows, the upper nodes split here, each subtree in a task."""
    n, top = sum(quotas), [(0, shards, np.asarray(quotas, dtype=np.int64))]
    while len(top) < TOP_NODES and any(hi - lo > 1 for lo, hi, _ in top):
        top = [x for lo, hi, have in top for x in (_halves(lo, hi, have, n, shards, seed) if hi - lo > 1 else [(lo, hi, have)])]

    def split(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for lo, hi, have in zip(b["lo"], b["hi"], b["held"], strict=True):
                work, at, got = [(int(lo), int(hi), np.asarray(have, dtype=np.int64))], [], []
                while work:
                    x, y, z = work.pop()
                    if y - x == 1:
                        at.append(x)
                        got.append(z)
                    else:
                        work += _halves(x, y, z, n, shards, seed)
                yield pd.DataFrame({"__src": names * len(at), "shard": np.repeat(np.array(at, dtype="int32"), len(names)), "n": np.concatenate(got)})

    rows = [(lo, hi, have.tolist()) for lo, hi, have in top] if names else []
    return spark.createDataFrame(rows, "lo int, hi int, held array<long>").mapInPandas(split, "__src string, shard int, n long")


def plan(sized: DataFrame, *, shards: int = 16, seed: int = 7, weights=WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """``sized`` has ``__src``, ``__key`` (a hash of the row) and ``__size``; adds ``__source_size``, ``__target`` and
    ``__shards``: the shard of each copy that the mix takes (empty: none)."""
    spark = sized.sparkSession
    per = sized.groupBy("__src").agg(F.sum("__size").alias("w"), F.count("*").alias("n")).collect()
    name = {r["__src"]: None if r["__src"] == "1" else r["__src"][1:] for r in per}
    want = targets({name[r["__src"]]: float(r.w) for r in per}, weights, share, most)
    rows = []
    for r in per:
        t = want[name[r["__src"]]]
        whole = min(int(t // r.w), int(most)) if r.w else 0
        rows.append((r["__src"], int(r.w), float(t), whole, float(t - whole * r.w) if r.w else 0.0, int(min(SHARD_BLOCKS * shards, max(1, -(-r.n // BLOCK_DOCS))))))
    # one row for each source: as small as the list of sources
    src = F.broadcast(spark.createDataFrame(rows, "__src string, __source_size long, __target double, __whole int, __rest double, __blocks int"))
    d = sized.join(src, "__src").withColumn("__block", F.pmod(F.xxhash64("__key", F.lit(seed)), F.col("__blocks")).cast("int"))
    turn = Window.partitionBy("__src").orderBy(F.xxhash64("__block", F.lit(seed + 1)), "__block")
    blocks = d.groupBy("__src", "__block", "__whole", "__rest").agg(F.sum("__size").alias("w"))
    blocks = checkpoint(blocks.withColumn("after", F.sum("w").over(turn)).withColumn("before", F.col("after") - F.col("w")))
    # part: 1 a whole block in the last pass, 0 the block where the quota ends, -1 none
    blocks = blocks.withColumn("part", F.when(F.col("after") <= F.col("__rest"), 1).when(F.col("before") < F.col("__rest"), 0).otherwise(-1))
    units = blocks.select("__src", "__block", "part", F.explode(F.sequence(F.lit(0), F.col("__whole") + F.when(F.col("part") >= 0, 0).otherwise(-1))).alias("copy"), "__whole").where(F.col("copy") >= 0) if rows else blocks.select("__src", "__block", "part", F.lit(0).alias("copy"), "__whole")
    units = units.where((F.col("copy") < F.col("__whole")) | (F.col("part") >= 0))
    quota = {r["__src"]: r.n for r in units.groupBy("__src").agg(F.count("*").alias("n")).collect()}
    names = sorted(quota)
    leaves = shard_counts(spark, names, [quota[s] for s in names], shards, seed)
    end = F.sum("n").over(Window.partitionBy("__src").orderBy("shard"))
    places = leaves.withColumn("end", end).where(F.col("n") > 0).select("__src", "shard", F.explode(F.sequence(F.col("end") - F.col("n"), F.col("end") - 1)).alias("j"))
    draw = Window.partitionBy("__src").orderBy(F.xxhash64("__block", "copy", F.lit(seed + 2)), "__block", "copy")
    units = units.withColumn("j", (F.row_number().over(draw) - 1).cast("long")).join(places, ["__src", "j"])
    table = checkpoint(units.groupBy("__src", "__block").agg(F.sort_array(F.collect_list(F.struct("copy", "shard"))).alias("u"), F.max("part").alias("part")))
    table = blocks.select("__src", "__block", "before").join(table, ["__src", "__block"])
    if sum(r[5] for r in rows) <= BROADCAST_UNITS:
        table = F.broadcast(table)
    d = d.join(table, ["__src", "__block"], "left")
    # the block where a quota ends: a prefix of its documents in hash order, then the one that fills the gap best
    cut = d.where(F.col("part") == 0).select("__src", "__block", "__key", "__size", (F.col("__rest") - F.col("before")).alias("room"))
    inner = Window.partitionBy("__src", "__block").orderBy(F.xxhash64("__key", F.lit(seed + 3)), "__key").rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.partitionBy("__src", "__block")
    cut = cut.withColumn("in", F.lit(False)).withColumn("gap", F.col("room").cast("double"))
    for _ in range(3):  # each pass fills with what still fits, in hash order; a long document that doesn't fit is passed over
        fits = ~F.col("in") & (F.col("__size") <= F.col("gap"))
        cut = cut.withColumn("cum", F.when(fits, F.sum(F.when(fits, F.col("__size")).otherwise(0)).over(inner)))
        cut = cut.withColumn("new", F.coalesce(F.col("cum") <= F.col("gap"), F.lit(False)))
        cut = cut.withColumn("gap", F.col("gap") - F.coalesce(F.sum(F.when(F.col("new"), F.col("__size"))).over(all_), F.lit(0))).withColumn("in", F.col("in") | F.col("new"))
    better = F.when(~F.col("in") & (F.abs(F.col("__size") - F.col("gap")) < F.col("gap")), F.struct(-F.abs(F.col("__size") - F.col("gap")), F.col("__key")))
    cut = cut.withColumn("pick", F.max(better).over(all_))
    # rows with one key are alike: how many of them come in, not which
    took = cut.groupBy("__src", "__block", "__key").agg((F.sum(F.col("in").cast("int")) + F.max(F.when(~F.col("in") & (F.col("pick.__key") == F.col("__key")), 1).otherwise(0))).alias("n_in"))
    d = d.join(took, ["__src", "__block", "__key"], "left")
    nth = F.row_number().over(Window.partitionBy("__src", "__block", "__key").orderBy("__size"))
    edge = d.where(F.col("part") == 0).withColumn("nth", nth)
    rest = d.where(F.coalesce(F.col("part"), F.lit(-1)) != 0).withColumn("nth", F.lit(1))
    d = rest.unionByName(edge)
    u = F.coalesce(F.col("u"), F.array().cast("array<struct<copy:int,shard:int>>"))
    keep = F.filter(u, lambda x: (x["copy"] < F.col("__whole")) | (F.col("part") == 1) | ((F.col("part") == 0) & (F.col("nth") <= F.coalesce(F.col("n_in"), F.lit(0)))))
    return d.withColumn("__shards", F.transform(keep, lambda x: x["shard"])).select(*sized.columns, "__source_size", "__target", "__shards")


def _sized(docs: DataFrame, source: str, text: str, key: list[str], carry: list[str]) -> DataFrame:
    return docs.select(*(F.col(f"`{c}`") for c in carry), source_key(F.col(f"`{source}`")).alias("__src"), F.xxhash64(*(F.col(f"`{k}`") for k in key)).alias("__key"), word_count(F.col(f"`{text}`")).alias("__size"))


def mix(docs: DataFrame, *, source: str = "source", text: str = "text", key: tuple[str, ...] = ("doc_id", "text"), shards: int | None = None, seed: int = 7, **kw) -> DataFrame:
    """The mixed documents, repeats included, dealt into ``shards`` shuffled partitions; the columns of ``docs``.

    By default a shard for each ``SHARD_WORDS`` words of the mix, 16 at least: what one task writes does not grow with the input.
    """
    return guarded(docs, lambda d, s, t, *k: _mixed(d, s, t, k, shards, seed, **kw), source, text, *key)


def _mixed(docs: DataFrame, source: str, text: str, key: tuple[str, ...], shards: int | None, seed: int, share: float = 1.5, **kw) -> DataFrame:
    small = checkpoint(_sized(docs, source, text, list(key), []))
    if shards is None:
        shards = max(16, -(-int(share * (small.agg(F.sum("__size")).first()[0] or 0)) // SHARD_WORDS))
    chosen = plan(small, shards=shards, seed=seed, share=share, **kw).groupBy("__src", "__key").agg(F.flatten(F.collect_list("__shards")).alias("__shards"), F.count("*").alias("__alike"))
    chosen = chosen.where(F.size("__shards") > 0)
    d = docs.withColumn("__src", source_key(F.col(f"`{source}`"))).withColumn("__key", F.xxhash64(*(F.col(f"`{k}`") for k in key))).join(chosen, ["__src", "__key"])
    # rows alike in source and key share the drawn copies: the first takes the remainder
    nth = F.row_number().over(Window.partitionBy("__src", "__key").orderBy("__key")) - 1
    many = d.where(F.col("__alike") > 1).withColumn("__nth", nth)
    d = d.where(F.col("__alike") == 1).withColumn("__nth", F.lit(0)).unionByName(many)
    mine = F.filter(F.col("__shards"), lambda x, i: F.pmod(i, F.col("__alike")) == F.col("__nth"))
    d = d.withColumn("__mine", mine).select(*(F.col(f"`{c}`") for c in docs.columns), "__key", F.posexplode("__mine").alias("__copy", "__shard"))
    # the shard's number is its partition's: no two shards share one
    d = d.repartitionById(shards, "__shard").sortWithinPartitions(F.xxhash64("__key", "__copy", F.lit(seed + 4)))
    return d.select(*(F.col(f"`{c}`") for c in docs.columns))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    small = checkpoint(_sized(docs, "source", "text", ["doc_id", "text"], ["doc_id"]))
    d = plan(small)
    return d.select("doc_id", F.col("__size").alias("size"), F.col("__source_size").alias("source_size"), F.col("__target").alias("target"), (F.col("__size") * F.size("__shards")).alias("taken"), F.col("__shards").alias("shards"))
