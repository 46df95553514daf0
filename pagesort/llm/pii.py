"""Personal data: base patterns stay; weakly supervised labelers add spans.

Labelers (pattern strictness, gazetteer, context words) vote for or against each candidate span or abstain. The votes of all
documents are folded into counts by pattern of votes, on which expectation-maximisation estimates each labeler's reliability; the
posteriors train the final classifier, a logistic model over the votes, which judges the candidates that the base patterns leave.
Only the counts of vote patterns reach the driver: a few hundred rows for any input. All of it is built-in expressions.

Defined results: a null text counts as empty; spans are half-open intervals of code points; spans of different kinds may overlap;
equal spans of one kind count once; without candidates nothing is added; ``redact`` keeps all rows and columns.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fence, guarded, let, running, total

KINDS = ("email", "ip", "card", "phone", "id")
# The base patterns. Run starts are found by look-behind and runs are possessive, which leaves the matches as they are
# and keeps the time linear in the text.
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[ -]?[0-9])++"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
# Candidates beyond them.
LOCAL_PHONE = r"(?<![0-9+.-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9.-])"
NATIONAL_ID = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
SPELT_EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++ ?[\[(]at[\])] ?[A-Za-z0-9-]++(?:(?:\.| ?[\[(]dot[\])] ?)[A-Za-z0-9-]++)++"
CUES = {
    "email": ("mail", "contact", "correo", "courriel"),
    "ip": ("ip", "host", "server", "address"),
    "card": ("card", "visa", "karte", "carte", "tarjeta", "credit"),
    "phone": ("phone", "tel", "call", "mobile", "fax", "anruf"),
    "id": ("ssn", "social", "passport", "ausweis", "tax"),
}
DOMAINS = ("com", "org", "net", "edu", "gov", "io", "de", "fr", "es", "uk", "eu", "info")


def _spans(text: Column, pattern: str, guard: Column) -> Column:
    """All matches as (m, s, e); the pattern runs only where ``guard`` holds."""
    empty = F.array().cast("array<struct<m:string,s:long,e:long>>")

    def placed(m):
        step = F.zip_with(m, F.slice(F.split(text, pattern, -1), F.lit(1), F.size(m)), lambda a, g: (F.length(a) + F.length(g)).cast("long"))
        return F.zip_with(m, running(step, lambda a: total(a)), lambda a, e: F.struct(a.alias("m"), (e - F.length(a)).alias("s"), e.alias("e")))

    return F.when(guard & text.rlike(pattern), let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)).otherwise(empty)


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _luhn(d: Column) -> Column:
    each = F.transform(F.split(F.reverse(d), ""), lambda x, i: F.when(i % 2 == 0, x.cast("long")).otherwise(2 * x.cast("long") - F.when(x.cast("long") > 4, 9).otherwise(0)))
    return total(each) % 10 == 0


def _octets(m: Column) -> Column:
    return F.forall(F.split(m, r"\."), lambda p: (F.length(F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(F.substring(F.ltrim(p, F.lit("0")), 1, 3).try_cast("int"), F.lit(0)) <= 255))


def _valid(kind: str, m: Column) -> Column:
    n = F.length(_digits(m))
    return {
        "email": F.lit(True),
        "ip": _octets(m),
        "card": F.when((n < 12) | (n > 19), F.lit(False)).otherwise(_luhn(_digits(m))),
        "phone": (n >= 9) & (n <= 15),
    }[kind]


def _votes(kind: str, m: Column, before: Column, strict: Column) -> Column:
    """Votes of the labelers on one candidate: 1 for, -1 against, 0 abstains."""
    d = _digits(m)
    gaz = {
        "email": F.when(F.lower(F.regexp_extract(m, r"([A-Za-z]+)$", 1)).isin(*DOMAINS), 1).otherwise(-1),
        "ip": F.when(m.rlike(r"^(?:0|127|255)\."), -1).otherwise(0),
        "card": F.when(d.rlike("^[3-6]"), 1).otherwise(-1),
        "phone": F.when(d.rlike("^1?[0-9]{3}(?:555|[2-9][0-9]{2})[0-9]{4}$"), 1).otherwise(0),
        "id": F.when(d.rlike("^(?:000|666|9)"), -1).otherwise(1),
    }[kind]
    cue = F.lower(before).rlike(r"\b(?:" + "|".join(CUES[kind]) + r")[a-z]*\b")
    shape = F.when(d.rlike(r"^([0-9])\1*$") & (F.length(d) > 3), -1).otherwise(0)
    return F.array(F.when(strict, 1).otherwise(-1), gaz, F.when(cue, 1).otherwise(0), shape)


LABELERS = ("pattern", "gazetteer", "context", "shape")
_ROW = "array<struct<kind:int,s:long,e:long,base:boolean,votes:array<int>>>"


def candidates(df: DataFrame, text: str) -> DataFrame:
    """Adds ``__c``: all candidate spans of the whole text with their votes; base spans have ``base``."""
    t = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    df = fence(df, __d=t.rlike("[0-9]"), __t=t)
    t, dig = F.col("__t"), F.col("__d")

    def group(kind, pattern, guard, check=None, drop=None):
        sp = _spans(t, pattern, guard)
        if drop is not None:
            sp = F.filter(sp, drop)

        def one(x):
            ok = _valid(kind, x["m"]) if check else F.lit(False)
            strict = ok if check else F.lit(True)
            before = F.substring(t, F.greatest(F.lit(1), x["s"].cast("int") - 39), F.least(F.lit(40), x["s"].cast("int")))
            return F.struct(F.lit(KINDS.index(kind)).alias("kind"), x["s"].alias("s"), x["e"].alias("e"), ok.alias("base"), _votes(kind, x["m"], before, strict).alias("votes"))

        return F.transform(sp, one).cast(_ROW)

    # a number of fewer than 12 digits is no candidate for a card: it never becomes one by any vote
    longer = lambda x: (F.length(_digits(x["m"])) >= 12) & (F.length(_digits(x["m"])) <= 19)
    parts = [
        group("email", EMAIL, t.contains("@"), True),
        group("ip", IP, dig & t.contains("."), True),
        group("card", CARD, dig, True, longer),
        group("phone", PHONE, dig & t.contains("+"), True),
        group("phone", LOCAL_PHONE, dig),
        group("id", NATIONAL_ID, dig & t.contains("-")),
        group("email", SPELT_EMAIL, t.rlike(r"[\[(]at[\])]")),
    ]
    return fence(df, __c=F.concat(*parts)).drop("__d", "__t")


@dataclass(frozen=True)
class SpanModel:
    """Logistic weights over (kind, votes), and what expectation-maximisation says of each labeler."""

    bias: tuple[float, ...]
    weights: tuple[tuple[float, float], ...]
    reliability: tuple[tuple[float, float], ...]
    threshold: float = 0.9

    def probability(self, kind: Column, votes: Column) -> Column:
        z = F.element_at(F.array(*(F.lit(float(b)) for b in self.bias)), kind + 1)
        for i, (pro, con) in enumerate(self.weights):
            v = F.get(votes, i)
            z = z + F.when(v == 1, F.lit(float(pro))).when(v == -1, F.lit(float(con))).otherwise(F.lit(0.0))
        return 1 / (1 + F.exp(-z))


def _em(rows: list[tuple[int, tuple[int, ...], int]], rounds: int = 40) -> tuple[list[float], list[tuple[float, float]]]:
    """Posterior of each vote pattern, and (sensitivity, specificity) of each labeler where it votes."""
    n = len(rows[0][1])
    sens, spec, prior = [0.8] * n, [0.7] * n, 0.5
    post: list[float] = []
    for _ in range(rounds):
        post = []
        for _, v, _ in rows:
            a, b = math.log(prior), math.log(1 - prior)
            for i, x in enumerate(v):
                if x:
                    a += math.log(sens[i] if x > 0 else 1 - sens[i])
                    b += math.log(1 - spec[i] if x > 0 else spec[i])
            post.append(1 / (1 + math.exp(min(60.0, b - a))))
        clip = lambda x: min(0.99, max(0.5, x))  # noqa: E731  a labeler is taken to be no worse than chance
        w = sum(r[2] for r in rows)
        prior = min(0.95, max(0.05, sum(p * r[2] for p, r in zip(post, rows, strict=True)) / w))
        for i in range(n):
            tp = sum(p * r[2] for p, r in zip(post, rows, strict=True) if r[1][i] > 0) + 2
            fn = sum(p * r[2] for p, r in zip(post, rows, strict=True) if r[1][i] < 0) + 1
            tn = sum((1 - p) * r[2] for p, r in zip(post, rows, strict=True) if r[1][i] < 0) + 2
            fp = sum((1 - p) * r[2] for p, r in zip(post, rows, strict=True) if r[1][i] > 0) + 1
            sens[i], spec[i] = clip(tp / (tp + fn)), clip(tn / (tn + fp))
    return post, list(zip(sens, spec, strict=True))


def fit(df: DataFrame, text: str = "text", threshold: float = 0.9) -> SpanModel:
    """Learn from the votes on every candidate of every document."""
    c = candidates(df.select(F.col(f"`{text}`")), text).select(F.explode("__c").alias("c"))
    rows = [(r.kind, tuple(r.votes), r.n) for r in c.groupBy(F.col("c.kind").alias("kind"), F.col("c.votes").alias("votes")).agg(F.count("*").alias("n")).collect()]
    rows.sort()
    n = len(LABELERS)
    if not rows:
        return SpanModel((-9.0,) * len(KINDS), ((0.0, 0.0),) * n, ((0.5, 0.5),) * n, threshold)
    post, rel = _em(rows)
    bias, w = [0.0] * len(KINDS), [[0.0, 0.0] for _ in range(n)]
    size = sum(r[2] for r in rows)
    for _ in range(600):
        gb, gw = [0.0] * len(KINDS), [[0.0, 0.0] for _ in range(n)]
        for (k, v, m), y in zip(rows, post, strict=True):
            z = bias[k] + sum(w[i][0] if x > 0 else w[i][1] if x < 0 else 0.0 for i, x in enumerate(v))
            g = (1 / (1 + math.exp(-max(-30.0, min(30.0, z)))) - y) * m / size
            gb[k] += g
            for i, x in enumerate(v):
                if x:
                    gw[i][0 if x > 0 else 1] += g
        bias = [b - 4 * (g + 1e-4 * b) for b, g in zip(bias, gb, strict=True)]
        w = [[a - 4 * (g + 1e-4 * a) for a, g in zip(x, y, strict=True)] for x, y in zip(w, gw, strict=True)]
    return SpanModel(tuple(bias), tuple((a, b) for a, b in w), tuple(rel), threshold)


def detect(df: DataFrame, model: SpanModel, text: str = "text") -> DataFrame:
    """Adds ``__found``: array of (s, kind, e, base), by start, then kind."""
    c = candidates(df, text)
    hit = F.filter("__c", lambda x: x["base"] | (model.probability(x["kind"], x["votes"]) >= model.threshold))
    plain = F.transform(hit, lambda x: F.struct(x["s"].alias("s"), x["kind"].alias("kind"), x["e"].alias("e"), (~x["base"]).alias("added")))
    d = fence(c, __f=F.sort_array(F.array_distinct(plain))).drop("__c")
    f = F.col("__f")
    # a span found by the base and again by a labeler's pattern counts once, as the base's, which sorts first
    once = F.filter(f, lambda x, i: (i == 0) | ~((F.get(f, i - 1)["s"] == x["s"]) & (F.get(f, i - 1)["kind"] == x["kind"]) & (F.get(f, i - 1)["e"] == x["e"])))
    # what a labeler's pattern finds inside a span of the base is that span again
    inside = lambda x: x["added"] & F.exists(f, lambda y: ~y["added"] & (y["s"] <= x["s"]) & (y["e"] >= x["e"]))
    return fence(d, __found=F.filter(once, lambda x: ~inside(x))).drop("__f")


def _listed(found: Column) -> Column:
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(found, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["s"].cast("string"), x["e"].cast("string"))), ",")


def redact(df: DataFrame, model: SpanModel, text: str = "text") -> DataFrame:
    """``df`` with each found span of the text replaced by its kind in brackets; where spans overlap, the union goes.

    A column n_chars follows the text's new length.
    """
    counted = ["n_chars"] if "n_chars" in df.columns and text != "n_chars" else []
    return guarded(df, lambda d, t, *n: _redacted(d, model, t, *n), text, *counted)


def _redacted(df: DataFrame, model: SpanModel, text: str, chars: str | None = None) -> DataFrame:
    cols = df.columns
    d = detect(df, model, text)
    f = F.col("__found")
    reach = running(F.transform(f, lambda x: x["e"]), lambda a: F.coalesce(F.array_max(a), F.lit(0).cast("long")))
    d = fence(d, __reach=reach)
    r = F.col("__reach")
    heads = F.filter(F.transform(f, lambda x, i: F.struct(x["s"].alias("s"), x["kind"].alias("kind"), F.when(i == 0, F.lit(0).cast("long")).otherwise(F.get(r, i - 1)).alias("prev"))), lambda x: x["s"] >= x["prev"])
    d = fence(d, __h=heads)
    h, t = F.col("__h"), F.col(f"`{text}`")
    names = F.array(*(F.lit(f"[{k.upper()}]") for k in KINDS))
    pieces = F.transform(h, lambda x, i: F.concat(t.substr((x["prev"] + 1).cast("int"), (x["s"] - x["prev"]).cast("int")), F.element_at(names, x["kind"] + 1)))
    tail = t.substr((F.element_at(r, -1) + 1).cast("int"), F.length(t))
    new = F.when(F.size("__h") > 0, F.concat(F.array_join(pieces, ""), tail)).otherwise(t)
    if chars:
        d = d.withColumn(chars, F.when(F.size("__h") > 0, F.length(new).cast(df.schema[chars].dataType)).otherwise(F.col(chars)))
    return d.withColumn(text, new).select(*(F.col(f"`{c}`") for c in cols))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    d = detect(docs, fit(docs))
    base = F.filter("__found", lambda x: ~x["added"])
    d = fence(d.select("doc_id", "__found"), __b=base)
    count = lambda k: F.size(F.filter("__b", lambda x: x["kind"] == KINDS.index(k))).cast("long")
    return d.select("doc_id", *(count(k).alias(f"n_{k}") for k in KINDS[:4]), F.sha2(_listed(F.col("__b")), 256).alias("base_sha256"), _listed(F.col("__found")).alias("spans"))
