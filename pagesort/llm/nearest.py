"""Approximate nearest neighbours by additive quantisation.

Vectors are coded by their direction from a common centre, as sums of full-dimensional codewords, one from each codebook, with their
length from the centre stored: neither an offset that all share nor a few long vectors take the words away from the rest. Codebooks come
from residual clustering of a bounded sample, the longest vectors among it, codes from a beam search over all books. A query's table of
inner products with all codewords scores a code by look-ups and sums; the best are scored again with what the code leaves of the
direction, a byte for each component, and the best of these exactly, in double precision, on the original vectors.

Equal vectors share one code; the index holds a row for each different vector with the smallest of its ids, as many as an answer can
show. The scan moves codes and ids only: blocks of codes meet blocks of queries in tasks of bounded memory, each of which sends on the
best of its block. They are merged to one shortlist a query, and only that is scored exactly, after the merge, on vectors fetched by id.
How many go on is measured, by look-ups (inside the task; it grows with the index) and to the shortlist: some queries are answered by
brute force, and both are as many as it takes to hold nearly all of their nearest vectors, whatever part of the index that is;
``shortlist`` (or a tenth of a small index) where less would do.

Defined results: vectors that are null, zero, of another length than most (the length of the sample's first by count) or that hold
nulls or non-finite numbers take no part; ties go to the smaller id; fewer candidates than k give them all; ids are unique or equal
ids count as one row each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpoint, ship, unit_hash

ship(__name__)

#: At most about so many vectors train the codebooks.
TRAINING_VECTORS = 8_192
BOOKS, WORDS, BEAM = 32, 64, 4
INDEX_BLOCK, QUERY_BLOCK = 65_536, 4_096
#: Vectors scored exactly for each query, where the measured queries need no more (of a small index a tenth, but twice the answers).
SHORTLIST = 256
#: So many queries are answered by brute force to measure the shortlist, which holds this share of their nearest vectors at least.
MEASURED, HELD = 64, 0.99
#: The queries' vectors are broadcast to the exact scoring up to so many numbers; beyond, they are joined by a shuffle.
BROADCAST_NUMBERS = 4_000_000


def usable(v: Column) -> Column:
    ok = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return F.coalesce(v.isNotNull() & ok, F.lit(False))


class Codebooks:
    """Additive quantiser of directions from ``centre``: ``books`` [m, w, d] and the inner products of all their words."""

    def __init__(self, books: np.ndarray, centre: np.ndarray | None = None):
        self.books = books.astype(np.float32)
        self.centre = np.zeros(books.shape[2]) if centre is None else centre
        m, w, d = books.shape
        flat = self.books.reshape(m * w, d)
        self.gram = flat @ flat.T

    @classmethod
    def train(cls, vectors: np.ndarray, books: int = BOOKS, words: int = WORDS, rounds: int = 8, seed: int = 5) -> Codebooks:
        """The centre is the median of each component, which a few long vectors don't move."""
        rng = np.random.default_rng(seed)
        centre = np.median(vectors, axis=0)
        x = cls._directions(vectors - centre)[0]
        rest = x.astype(np.float32).copy()
        out = []
        for _ in range(books):
            c = rest[rng.choice(len(rest), words, replace=len(rest) < words)].copy()
            for _ in range(rounds):
                near = (rest @ c.T - 0.5 * (c * c).sum(1)).argmax(1)
                size = np.bincount(near, minlength=words)
                total = np.zeros_like(c)
                np.add.at(total, near, rest)
                c = np.where(size[:, None] > 0, total / np.maximum(size, 1)[:, None], c)
            near = (rest @ c.T - 0.5 * (c * c).sum(1)).argmax(1)
            rest = rest - c[near]
            out.append(c)
        model = cls(np.stack(out), centre)
        # one joint least-squares update of all words for the beam's codes
        codes = model._beam(x, BEAM)
        n, m = codes.shape
        hot = np.zeros((n, m * words), dtype=np.float32)
        hot[np.arange(n)[:, None], codes + np.arange(m) * words] = 1
        gram = hot.T @ hot + 0.01 * np.eye(m * words, dtype=np.float32)
        flat = model.books.reshape(m * words, -1)
        fit = np.linalg.solve(gram, hot.T @ x.astype(np.float32) + 0.01 * flat)
        return cls(fit.reshape(m, words, -1), centre)

    @staticmethod
    def _directions(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Vectors of length one and the lengths; the largest component is divided out first, so that no square overflows."""
        most = np.abs(x).max(1, initial=0)
        x = x / np.where(most > 0, most, 1)[:, None]
        length = np.sqrt((x * x).sum(1))
        return x / np.where(length > 0, length, 1)[:, None], length * most

    def encode(self, vectors: np.ndarray, beam: int = BEAM) -> tuple[np.ndarray, np.ndarray]:
        """Codes [n, m] of the directions from the centre, by beam search, and the lengths."""
        x, length = self._directions(vectors - self.centre)
        return self._beam(x, beam), length

    def _beam(self, x: np.ndarray, beam: int) -> np.ndarray:
        m, w, d = self.books.shape
        out = []
        for at in range(0, len(x), 1024):
            v = x[at : at + 1024].astype(np.float32)
            n = len(v)
            dots = v @ self.books.reshape(m * w, d).T
            cost = np.zeros((n, 1), dtype=np.float32)
            codes = np.zeros((n, 1, 0), dtype=np.int64)
            for k in range(m):
                own = np.diag(self.gram)[k * w : (k + 1) * w] - 2 * dots[:, k * w : (k + 1) * w]
                c = cost[:, :, None] + own[:, None, :]
                for j in range(k):
                    c += 2 * self.gram[codes[:, :, j] + j * w, k * w : (k + 1) * w]
                flat = c.reshape(n, -1)
                b = min(beam, flat.shape[1])
                top = np.argpartition(flat, b - 1, axis=1)[:, :b]
                cost = np.take_along_axis(flat, top, 1)
                codes = np.concatenate([np.take_along_axis(codes, (top // w)[:, :, None], 1), (top % w)[:, :, None]], axis=2)
            best = cost.argmin(1)
            out.append(codes[np.arange(n), best])
        return (np.concatenate(out) if out else np.zeros((0, m), dtype=np.int64)).astype(np.uint8)

    def decode(self, codes: np.ndarray) -> np.ndarray:
        """The coded directions."""
        m = self.books.shape[0]
        out = np.zeros((len(codes), self.books.shape[2]), dtype=np.float32)
        for k in range(m):
            out += self.books[k][codes[:, k]]
        return out

    def rest(self, vectors: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """What the codes leave of the directions, a row of bytes each: the step as four, then a signed number of steps for each component."""
        left = self._directions(vectors - self.centre)[0] - self.decode(codes)
        step = (np.abs(left).max(1, initial=0) / 127).astype("<f4")
        steps = np.clip(np.rint(left / np.where(step > 0, step, 1)[:, None]), -127, 127).astype(np.int8)
        return np.hstack([step.view(np.uint8).reshape(-1, 4), steps.view(np.uint8)])

    @staticmethod
    def steps(rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The steps and their numbers [n, d]."""
        return np.ascontiguousarray(rest[:, :4]).view("<f4")[:, 0], np.ascontiguousarray(rest[:, 4:]).view(np.int8)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """Inner products of queries with all words [n, m, w]."""
        m, w, d = self.books.shape
        return (q.astype(np.float32) @ self.books.reshape(m * w, d).T).reshape(len(q), m, w)


def _near(metric: str, dots: np.ndarray, length: np.ndarray, norm: np.ndarray, base: np.ndarray | float) -> np.ndarray:
    """Approximate scores (less what is the same for all vectors) by inner products of the asked with coded directions.

    ``base``: the asked times the centre. For "l2" the asked is taken from the centre too.
    """
    if metric == "l2":
        return (2 * dots - length) * length
    return dots * length if metric == "ip" else (base + dots * length) / np.maximum(norm, 1e-300)


def _rows(column: pd.Series) -> np.ndarray:
    return np.frombuffer(b"".join(column), dtype=np.uint8).reshape(len(column), -1)


def _measure(index: DataFrame, asked: np.ndarray, model, metric: str, k: int) -> tuple[int, int]:
    """How many by look-ups, and by these and the rests, hold the share HELD of the true ``k`` + 1 nearest different vectors of the asked ones."""

    def approximate(book: Codebooks, x: pd.DataFrame, v: np.ndarray) -> np.ndarray:
        """Scores [2, asked, n], without the rests and with them."""
        coded, (step, steps) = book.decode(_rows(x["codes"])).astype(float), book.steps(_rows(x["rest"]))
        q, norm, base = asked - book.centre if metric == "l2" else asked, np.sqrt((v * v).sum(1)), (asked @ book.centre)[:, None]
        return np.stack([_near(metric, q @ d.T, x["length"].to_numpy(), norm, base) for d in (coded, coded + steps * step.astype(float)[:, None])])

    def brute(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        best, book = np.zeros((3, len(asked), 0)), Codebooks(*model.value)
        for x in batches:
            if not len(x):
                continue
            v = np.array(x["v"].tolist())
            if metric == "l2":
                exact = -np.stack([((v - q) ** 2).sum(1) for q in asked])
            else:
                exact = asked @ v.T
                exact = exact / np.sqrt((v * v).sum(1)) if metric == "cosine" else exact
            both = np.concatenate([best, np.concatenate([exact[None], approximate(book, x, v)])], axis=2)
            top = np.argsort(-both[0], axis=1, kind="stable")[:, : k + 1]
            best = np.stack([np.take_along_axis(y, top, 1) for y in both])
        s = np.repeat(np.arange(len(asked)), best.shape[2])
        yield pd.DataFrame({"s": s, "exact": best[0].ravel(), "coded": best[1].ravel(), "near": best[2].ravel()})

    w = Window.partitionBy("s").orderBy(F.desc("exact"), F.desc("near"))
    true = index.mapInPandas(brute, "s long, exact double, coded double, near double").withColumn("r", F.row_number().over(w)).where(F.col("r") <= k + 1)
    aims: list[list[list[float]]] = [[[] for _ in asked] for _ in range(2)]
    for r in true.select("s", "coded", "near").collect():
        aims[0][r.s].append(r.coded)
        aims[1][r.s].append(r.near)
    marks = [[np.sort(-np.array(a)) for a in kind] for kind in aims]  # from the best on

    def above(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        more, book = [[np.zeros(len(m), dtype=np.int64) for m in kind] for kind in marks], Codebooks(*model.value)
        for x in batches:
            if not len(x):
                continue
            for kind, own, near in zip(more, marks, -approximate(book, x, np.array(x["v"].tolist())), strict=True):
                for n, m, row in zip(kind, own, near, strict=True):
                    n += np.searchsorted(np.sort(row), m)
        yield pd.DataFrame([(c, i, j, int(n)) for c, kind in enumerate(more) for i, own in enumerate(kind) for j, n in enumerate(own)], columns=["c", "s", "j", "n"])

    counted = index.mapInPandas(above, "c long, s long, j long, n long").groupBy("c", "s", "j").agg(F.sum("n").alias("n")).collect()
    ranks = [sorted(r.n + 1 for r in counted if r.c == c) for c in range(2)]
    first, short = (x[-(-len(x) * round(1000 * HELD) // 1000) - 1] for x in ranks)
    return first, short


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda t, x: t + x)


def search(vectors: DataFrame, queries: Column, *, key: str = "vec_id", column: str = "embedding", k: int = 20, shortlist: int = SHORTLIST, metric: str = "ip", sample: int = TRAINING_VECTORS, books=None) -> DataFrame:
    """The ``k`` nearest rows of each row for which ``queries`` holds, itself left out: query_id, rank, id, score.

    ``metric``: "ip" (inner product), "cosine" or "l2" (less the squared distance). ``books``: ``Codebooks`` made before, in place of
    trained ones.
    """
    spark = vectors.sparkSession
    if metric not in ("ip", "cosine", "l2"):
        raise ValueError(metric)
    every = vectors.where(F.col(key).isNotNull() & usable(F.col(column))).select(F.col(key).cast("long").alias("id"), F.transform(F.col(column), lambda x: x.cast("double")).alias("v"), queries.alias("q"))
    n = every.select(F.size("v").alias("d")).groupBy("d").count().orderBy(F.desc("count"), "d").limit(1).collect()
    schema = f"query_id long, rank int, {key} long, score double"
    if not n:
        return spark.createDataFrame([], schema)
    width, size = n[0].d, n[0]["count"]
    every = every.where(F.size("v") == width)
    asked = every.where("q").select(F.col("id").alias("query_id"), F.col("v").alias("qv"))
    nq = asked.count()
    if nq == 0:
        return spark.createDataFrame([], schema)
    if books is None:
        chosen = every.where(unit_hash(F.col("id"), F.lit("aq")) < sample / size) if size > sample else every
        chosen = chosen.orderBy(F.xxhash64("id"), "id").select("v")
        if size > sample:  # the longest answer most queries by inner product, few as they may be
            longest = every.orderBy(F.desc(F.aggregate("v", F.lit(0.0), lambda t, x: t + x * x)), "id").limit(sample // 8).select("v")
            chosen = chosen.unionAll(longest)
        books = Codebooks.train(np.array([r.v for r in chosen.collect()] or [[0.0] * width]))
    shared = spark.sparkContext.broadcast((books.books, books.centre))  # books * words * dimensions numbers
    # of equal vectors no answer shows more than the k + 1 smallest ids; the window keeps that many before its shuffle
    same = Window.partitionBy("v").orderBy("id")
    few = every.select("id", "v").withColumn("r", F.row_number().over(same)).where(F.col("r") <= k + 1)
    index = few.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")).select(F.get("ids", F.lit(0)).alias("least"), "ids", "v")

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        book = Codebooks(*shared.value)
        for x in batches:
            if len(x):
                v = np.array(x["v"].tolist())
                codes, x["length"] = book.encode(v)
                x["codes"], x["rest"] = [c.tobytes() for c in codes], [c.tobytes() for c in book.rest(v, codes)]
                x["norm"] = np.sqrt((v * v).sum(1))
                yield x[["least", "ids", "v", "codes", "rest", "length", "norm"]]

    index = checkpoint(index.mapInPandas(encode, "least long, ids array<long>, v array<double>, codes binary, rest binary, length double, norm double"))
    different = index.count()
    some = np.array([r.qv for r in asked.orderBy(F.xxhash64("query_id"), "query_id").limit(MEASURED).collect()])
    first, short = _measure(index, some, shared, metric, k)
    take = max(2 * k + 1, min(shortlist, different // 10) + 1, short)
    first = max(first, take)
    bi = max(1, -(-different // INDEX_BLOCK))
    bq = max(-(-nq // QUERY_BLOCK), -(-min(8, -(-nq // 256)) // bi))
    left = index.select("least", "codes", "rest", "length", "norm", F.pmod(F.xxhash64("least"), F.lit(bi)).cast("int").alias("b"), F.explode(F.sequence(F.lit(0), F.lit(bq - 1))).alias("c"))
    right = asked.withColumn("c", F.pmod(F.xxhash64("query_id"), F.lit(bq)).cast("int")).select("*", F.explode(F.sequence(F.lit(0), F.lit(bi - 1))).alias("b"))

    def look_up(part: pd.DataFrame, ask: pd.DataFrame) -> pd.DataFrame:
        got: dict[str, list] = {"query_id": [], "least": [], "near": []}
        if len(part) and len(ask):
            codes = np.ascontiguousarray(_rows(part["codes"]).T)
            least, length, norm = (part[c].to_numpy() for c in ("least", "length", "norm"))
            book, own = Codebooks(*shared.value), ask["query_id"].to_numpy()
            step, steps = book.steps(_rows(part["rest"]))
            for at in range(0, len(ask), 256):
                q = np.array(ask["qv"].iloc[at : at + 256].tolist())
                base, q = q @ book.centre, q - book.centre if metric == "l2" else q
                lut, q = book.tables(q), q.astype(np.float32)
                for i in range(len(lut)):
                    dots = lut[i, 0][codes[0]]
                    for j in range(1, len(codes)):
                        dots += lut[i, j][codes[j]]
                    near = _near(metric, dots, length, norm, base[i])
                    top = np.argpartition(-near, first - 1)[:first] if first < len(near) else np.arange(len(near))
                    near = _near(metric, dots[top] + step[top] * (steps[top] @ q[i]), length[top], norm[top], base[i])
                    if take < len(top):
                        best = np.argpartition(-near, take - 1)[:take]
                        top, near = top[best], near[best]
                    got["query_id"].append(np.full(len(top), own[at + i]))
                    got["least"].append(least[top])
                    got["near"].append(near)
        return pd.DataFrame({c: np.concatenate(x) if x else np.array([], dtype="float64" if c == "near" else "int64") for c, x in got.items()})

    found = left.groupBy("b", "c").cogroup(right.groupBy("b", "c")).applyInPandas(look_up, "query_id long, least long, near double")
    if bi > 1:
        best = Window.partitionBy("query_id").orderBy(F.desc("near"), "least")
        found = found.withColumn("r", F.row_number().over(best)).where(F.col("r") <= take)
    found = found.select("query_id", "least").join(index.select("least", "ids", "v"), "least").drop("least")
    found = found.join(F.broadcast(asked) if nq * width <= BROADCAST_NUMBERS else asked, "query_id")
    exact = _dot(F.col("v"), F.col("qv"))
    if metric == "cosine":
        exact = exact / F.sqrt(_dot(F.col("v"), F.col("v")) * _dot(F.col("qv"), F.col("qv")))
    elif metric == "l2":
        exact = -F.aggregate(F.zip_with("v", "qv", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda t, x: t + x)
    found = found.select("query_id", F.explode("ids").alias("id"), exact.alias("score")).where(F.col("id") != F.col("query_id"))
    answer = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    return found.withColumn("rank", F.row_number().over(answer)).where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(key), "score")


def query(spark, sf_dir: str) -> DataFrame:
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 20 == 0)
