"""Language identification by mixtures: expectation-maximisation over a document's segments of character trigrams.

Each language has a table of hashed trigram log-probabilities, learned from a bounded, hash-chosen sample of its labelled documents, so
that no language is lost beside larger ones. A
document is cut into segments of trigrams; the proportions of a set of languages are fitted by expectation-maximisation on the
segments' likelihoods, and the set grows while the penalised likelihood rises. The language of the largest proportion is predicted.

Defined results: a null text, or one without a letter, is ``und`` with score 0; ties go to the first language in sorted order;
with nothing to learn from, all is ``und``.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship, small_batches, unit_hash

ship(__name__)

#: At most about so many labelled documents of each language are read to learn the tables.
LABELLED_SAMPLE = 5_000
BITS, SEGMENT = 16, 48
LETTER = re.compile(r"[^\W\d_]")


def trigrams(text: str) -> np.ndarray:
    """Hashes in [0, 2 ** BITS) of the lower-cased text's trigrams; the text is set between spaces."""
    c = np.frombuffer((" " + text.lower() + "  ").encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    h = c[:-2] * np.uint32(0x9E3779B1) + c[1:-1] * np.uint32(0x85EBCA77) + c[2:] * np.uint32(0xC2B2AE3D)
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x2C1B3C6D)
    return h >> np.uint32(32 - BITS)


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4 == 2


def learn(labelled: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", sample: int = LABELLED_SAMPLE) -> tuple[list[str], np.ndarray]:
    """(languages, log-probabilities [2 ** BITS, languages]) from rows with a language and a text."""
    small_batches(labelled.sparkSession)
    d = labelled.where(F.col(lang).isNotNull()).select(F.col(key).alias("k"), F.col(lang).alias("lang"), F.col(text).alias("text"))
    # a row a language
    share = [(r.lang, sample / r["count"]) for r in d.groupBy("lang").count().collect() if r["count"] > sample]
    if share:
        part = F.element_at(F.map_from_arrays(F.array(*(F.lit(g) for g, _ in share)), F.array(*(F.lit(x) for _, x in share))), F.col("lang"))
        d = d.where(unit_hash(F.col("k"), F.lit("lang")) < F.coalesce(part, F.lit(1.0)))

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for g, t in zip(b["lang"], b["text"], strict=True):
                if t:
                    sums.setdefault(g, np.zeros(1 << BITS, dtype=np.int64))
                    sums[g] += np.bincount(trigrams(t), minlength=1 << BITS)
        for g, v in sums.items():
            at = np.flatnonzero(v)
            yield pd.DataFrame({"lang": g, "h": at.astype("int32"), "n": v[at]})

    rows = d.select("lang", "text").mapInPandas(count, "lang string, h int, n long").groupBy("lang", "h").agg(F.sum("n").alias("n")).toPandas()
    names = sorted(rows["lang"].unique().tolist())
    table = np.zeros((1 << BITS, len(names)))
    for i, g in enumerate(names):
        r = rows[rows["lang"] == g]
        table[r["h"].to_numpy(), i] = r["n"].to_numpy()
    p = table + 0.5
    return names, np.log(p / p.sum(axis=0)).astype(np.float32) if names else np.zeros((1 << BITS, 0), np.float32)


def proportions(seg: np.ndarray, rounds: int = 12, weight: float = 2.0) -> tuple[list[int], np.ndarray]:
    """The language set of the best penalised likelihood and its proportions, from segment log-likelihoods [segments, languages]."""
    total = seg.sum(axis=0)
    chosen = [int(total.argmax())]
    best, pi = float(total[chosen[0]]), np.ones(1)
    penalty = weight * np.log(len(seg) + 1.0) + 2.0
    while len(chosen) < seg.shape[1]:
        top = seg[:, chosen].max(axis=1)
        gain = np.maximum(seg - top[:, None], 0).sum(axis=0)  # no mixture gains more from one more language
        new = None
        for j in np.flatnonzero(gain > penalty):
            if j in chosen:
                continue
            part = seg[:, [*chosen, int(j)]]
            peak = part.max(axis=1)
            like = np.exp(part - peak[:, None])
            q = np.full(part.shape[1], 1 / part.shape[1])
            for _ in range(rounds):
                r = like * q
                r /= r.sum(axis=1, keepdims=True)
                q = np.maximum(r.mean(axis=0), 1e-9)
            ll = float((peak + np.log(like @ q)).sum())
            if ll > best + penalty and (new is None or ll > new[0]):
                new = (ll, int(j), q / q.sum())
        if new is None:
            break
        best, pi = new[0], new[2]
        chosen.append(new[1])
    return chosen, pi


def judge(text: str | None, names: list[str], table: np.ndarray) -> tuple[str, float, str]:
    if not text or not names or not LETTER.search(text):
        return "und", 0.0, ""
    like = table[trigrams(text)]
    seg = np.add.reduceat(like, np.arange(0, len(like), SEGMENT), axis=0, dtype=np.float64)
    chosen, pi = proportions(seg)
    order = sorted(range(len(chosen)), key=lambda i: (-pi[i], chosen[i]))
    return names[chosen[order[0]]], float(min(1.0, pi[order[0]])), ",".join(f"{names[chosen[i]]}:{pi[i]:.4f}" for i in order)


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], text: str = "text") -> DataFrame:
    """``docs`` without its text, with ``lang_pred``, ``score`` and ``languages`` (all of the chosen set with their proportions).

    Input columns of these names give way to the results.
    """
    # the tables' size is 2 ** BITS numbers a language, whatever the input
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names, table = shared.value
        for b in batches:
            out = [judge(t, names, table) for t in b.pop("__text")]
            b["lang_pred"], b["score"], b["languages"] = [x[0] for x in out], [x[1] for x in out], [x[2] for x in out]
            yield b

    kept = [f for f in docs.schema.fields if f.name not in (text, "__text", "lang_pred", "score", "languages")]
    d = docs.select(*(F.col(f"`{f.name}`") for f in kept), F.col(f"`{text}`").alias("__text"))
    from pyspark.sql.types import DoubleType, StringType, StructField, StructType

    return d.mapInPandas(run, StructType([*kept, StructField("lang_pred", StringType()), StructField("score", DoubleType()), StructField("languages", StringType())]))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = learn(docs.where(~held_out(F.col("doc_id"))))
    return predict(docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text"), model)
