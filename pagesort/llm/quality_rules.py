"""Quality rules: an ordered decision list learned by sequential covering, applied as one conditional expression.

Statistics are DataFrame expressions over whole texts. Learning reads those of a bounded sample of labelled documents, seven numbers
each, which the driver covers in plain Python: no job is run for a literal or a rule. The list comes back as one expression.

Defined results: a null or blank text has no words and fails the base rule; labels that are null, missing or contradictory count
as they stand (a document labelled twice counts twice); without usable labels the list is empty and keeps all that pass the base
rule; columns of the input other than the text and the key pass through ``apply`` untouched.
"""

from __future__ import annotations

import bisect
import math
from collections import Counter
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, checkpoint, fence, guarded, total, unit_hash, words

SYMBOLS = "#*$%&|<>"
#: At most about so many labelled documents are measured to learn the rules.
LABELLED_SAMPLE = 20_000
FEATURES = ("symbols_per_word", "upper_share", "marks_per_word", "mean_word", "dup_line_share", "repeat_share")


@dataclass(frozen=True)
class Literal:
    feature: str
    above: bool
    threshold: float

    def column(self, of) -> Column:
        return of(self.feature) > self.threshold if self.above else of(self.feature) <= self.threshold

    def __str__(self) -> str:
        return f"{self.feature} {'>' if self.above else '<='} {self.threshold:.6g}"


@dataclass(frozen=True)
class Rule:
    literals: tuple[Literal, ...]
    precision: float
    covered: int

    def column(self, of) -> Column:
        return reduce(lambda a, b: a & b, (x.column(of) for x in self.literals))


@dataclass(frozen=True)
class DecisionList:
    """Ordered rules, each of which rejects; what none covers is kept."""

    rules: tuple[Rule, ...] = field(default=())

    def verdict(self, of=F.col) -> Column:
        out = None
        for r in self.rules:
            out = F.when(r.column(of), F.lit(False)) if out is None else out.when(r.column(of), F.lit(False))
        return F.lit(True) if out is None else out.otherwise(F.lit(True))

    def fired(self, of=F.col) -> Column:
        """Number of the first rule that covers the row, from 1; 0 if none does."""
        out = None
        for k, r in enumerate(self.rules, 1):
            out = F.when(r.column(of), F.lit(k)) if out is None else out.when(r.column(of), F.lit(k))
        return F.lit(0) if out is None else out.otherwise(F.lit(0))


def _removed(text: Column, chars: str) -> Column:
    return F.length(text) - F.length(F.translate(text, chars, ""))


def _repeated(w: Column) -> Column:
    """Words inside three-word windows that occur twice or more: equal windows meet by sorting (hash, position)."""
    n = F.size(w)
    starts = F.when(n >= 3, F.sequence(F.lit(0), n - 3)).otherwise(F.array().cast("array<int>"))
    keyed = F.sort_array(F.transform(starts, lambda i: F.struct(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).alias("h"), i.alias("p"))))
    return keyed


def statistics(df: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Adds ``__s``, a struct of the counts of each whole text. ``keep``: the other columns to carry."""
    cols = [F.col(f"`{c}`") for c in (df.columns if keep is None else keep)]
    d = df.select(*cols, F.col(f"`{text}`").alias("__t"))
    t = F.coalesce(F.col("__t"), F.lit(""))
    d = fence(d, __w=words(F.col("__t")))
    d = fence(d, __g=_repeated(F.col("__w")))
    lines = F.filter(F.split(t, "\n"), lambda x: F.trim(x, F.lit(BLANKS)) != "")
    d = fence(
        d,
        __p=F.sort_array(
            F.transform(
                F.filter(F.col("__g"), lambda x, i: ((i > 0) & (F.get(F.col("__g"), i - 1)["h"] == x["h"])) | ((i < F.size("__g") - 1) & (F.get(F.col("__g"), i + 1)["h"] == x["h"]))),
                lambda x: x["p"],
            )
        ),
        __l=lines,
    )
    p = F.col("__p")
    repeat = total(F.transform(p, lambda x, i: F.when(i < F.size(p) - 1, F.least(F.lit(3), F.get(p, i + 1) - x)).otherwise(F.lit(3)).cast("long")))
    upper = F.length(t) - F.length(F.regexp_replace(t, "[A-Z]+", ""))
    s = F.struct(
        F.size("__w").cast("long").alias("n_words"),
        F.when(F.size("__w") == 0, F.lit(0)).otherwise(F.length(t) - _removed(t, BLANKS)).cast("long").alias("word_chars"),
        _removed(t, SYMBOLS).cast("long").alias("n_symbols"),
        (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"),
        F.size("__l").cast("long").alias("n_lines"),
        repeat.alias("n_repeat_words"),
        upper.cast("long").alias("n_upper"),
        _removed(t, "!?|").cast("long").alias("n_marks"),
    )
    return fence(d, __s=s).select(*cols, "__s")


def features(s: Column) -> dict[str, Column]:
    per = lambda a, b: s[a] / F.greatest(s[b], F.lit(1))
    return {
        "symbols_per_word": per("n_symbols", "n_words"),
        "upper_share": per("n_upper", "word_chars"),
        "marks_per_word": per("n_marks", "n_words"),
        "mean_word": per("word_chars", "n_words"),
        "dup_line_share": per("n_dup_lines", "n_lines"),
        "repeat_share": per("n_repeat_words", "n_words"),
    }


def base_failed(s: Column) -> Column:
    return (s["n_words"] < 50) | (100 * s["n_repeat_words"] > 50 * s["n_words"])


def learn(
    docs: DataFrame,
    labels: DataFrame,
    *,
    key: str = "doc_id",
    text: str = "text",
    label: str = "quality",
    sample: int = LABELLED_SAMPLE,
    bins: int = 24,
    max_rules: int = 8,
    max_literals: int = 3,
    min_covered: int = 5,
    min_precision: float = 0.9,
) -> DecisionList:
    """Learn rules for label 0 (reject) against 1 (keep).

    Grow on two thirds of the sample, literal by literal, by weighted information gain; prune on the rest by dropping final
    literals while the precision does not fall; stop when the best rule is not precise enough. Thresholds are the
    ``bins``-quantiles of the grown part.
    """
    lab = labels.where(F.col(label).isin(0, 1) & F.col(key).isNotNull()).select(F.col(key).alias("__key"), F.col(label).cast("int").alias("__y"))
    n = lab.count()
    if n == 0:
        return DecisionList()
    if n > sample:  # a hash of the key decides, so that the sample is bounded, repeatable and spread over all sources
        lab = lab.where(unit_hash(F.col("__key")) < sample / n)
    # the sample holds some 20,000 pairs of two numbers: a bounded broadcast, and texts are measured only where they are labelled
    measured = statistics(docs.select(F.col(key).alias("__key"), F.col(text).alias("__text")).join(F.broadcast(lab), "__key"), "__text", ["__key", "__y"])
    f = features(F.col("__s"))
    rows = checkpoint(measured.where(~base_failed(F.col("__s"))).select("__y", (F.xxhash64("__key", F.lit("part")) % 3 == 0).alias("__prune"), *(c.alias(k) for k, c in f.items())))
    cuts_row = rows.where(~F.col("__prune")).agg(*(F.percentile_approx(k, [i / bins for i in range(1, bins)], 2000).alias(k) for k in f)).first()
    cuts = {k: sorted(set(cuts_row[k] or [])) for k in f}
    if not any(cuts.values()):
        return DecisionList()
    return cover([(r["__y"], r["__prune"], [r[k] for k in f]) for r in rows.collect()], [cuts[k] for k in f], list(f), max_rules, max_literals, min_covered, min_precision)


def cover(rows: list[tuple[int, bool, list[float]]], cuts: list[list[float]], names: list[str], max_rules: int = 8, max_literals: int = 3, min_covered: int = 5, min_precision: float = 0.9) -> DecisionList:
    """Sequential covering over rows (label, whether it is held back for pruning, values); thresholds are among ``cuts``."""
    # bin b of a value: cuts[b - 1] < value <= cuts[b]; equal rows fold into one with a count
    folded = Counter((y, held, tuple(bisect.bisect_left(c, x) for c, x in zip(cuts, v, strict=True))) for y, held, v in rows)
    table = [(y, held, b, n) for (y, held, b), n in folded.items()]

    def inside(b: tuple[int, ...], literals: list[tuple[int, int, bool]]) -> bool:
        return all((b[j] >= at) == above for j, at, above in literals)

    def tally(part: list, literals: list) -> tuple[int, int]:
        out = [0, 0]
        for y, _, b, n in part:
            if inside(b, literals):
                out[y] += n
        return out[0], out[1]

    rules: list[Rule] = []
    while len(rules) < max_rules:
        grow = [x for x in table if not x[1]]
        literals: list[tuple[int, int, bool]] = []
        bad, good = tally(grow, literals)
        if bad < min_covered:
            break
        while len(literals) < max_literals and good:
            grow = [x for x in grow if inside(x[2], literals)]
            best, at = 1e-9, None
            for j, c in enumerate(cuts):
                size = [[0] * (len(c) + 1), [0] * (len(c) + 1)]
                for y, _, b, n in grow:
                    size[y][b[j]] += n
                for i in range(1, len(c) + 1):
                    p_up, q_up = sum(size[0][i:]), sum(size[1][i:])
                    for above, p, q in ((True, p_up, q_up), (False, bad - p_up, good - q_up)):
                        if p < min_covered:
                            continue
                        gain = p * (math.log2((p + 0.5) / (p + q + 1)) - math.log2((bad + 0.5) / (bad + good + 1)))
                        if gain > best:
                            best, at = gain, ((j, i, above), p, q)
            if at is None:
                break
            literals.append(at[0])
            bad, good = at[1:]
        if not literals:
            break
        held = [x for x in table if x[1]]
        scores = []
        for m in range(1, len(literals) + 1):
            p, q = tally(held, literals[:m])
            scores.append(((p + 1) / (p + q + 2), m))
        top = max(x[0] for x in scores)
        prec, m = min((x for x in scores if x[0] >= top - 1e-9), key=lambda x: x[1])
        literals = literals[:m]
        p, q = tally(table, literals)
        if p < min_covered or p / (p + q) < min_precision or prec < min_precision - 0.1:
            break
        rules.append(Rule(tuple(Literal(names[j], above, _middle(rows, cuts, literals, j, i, above)) for j, i, above in literals), p / (p + q), p + q))
        table = [x for x in table if not inside(x[2], literals)]
    return DecisionList(tuple(rules))


def _middle(rows, cuts, literals, j: int, i: int, above: bool) -> float:
    """A cut lies at a quantile; the rule's threshold goes to the middle of the gap around it."""
    cut = cuts[j][i - 1]
    covered = [v[j] for y, _, v in rows if y == 0 and all((v[a] > cuts[a][b - 1]) == up for a, b, up in literals)]
    beyond = [v[j] for _, _, v in rows if (v[j] > cut) != above]
    if not covered or not beyond:
        return cut
    return (min(covered) + max(beyond)) / 2 if above else (max(covered) + min(beyond)) / 2


def judge(docs: DataFrame, rules: DecisionList, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """``docs`` (or its columns ``keep``) with ``__s``, ``__base_failed``, ``__kept`` and ``__rule``. Input columns of these names give way."""
    results = ["__s", "__base_failed", "__kept", "__rule"]
    names = [c for c in (docs.columns if keep is None else keep) if c not in results]
    d = docs.select(*(F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)), F.col(f"`{text}`").alias("text"))
    d = statistics(d, "text", [f"c{i}" for i in range(len(names))])
    f = features(F.col("__s"))
    failed = base_failed(F.col("__s"))
    return d.withColumn("__base_failed", failed).withColumn("__kept", ~F.col("__base_failed") & rules.verdict(lambda k: f[k])).withColumn("__rule", rules.fired(lambda k: f[k])).toDF(*names, *results)


def apply(docs: DataFrame, rules: DecisionList, text: str = "text") -> DataFrame:
    """The documents that pass, with the columns of ``docs``."""
    return guarded(docs, lambda d, t: judge(d, rules, t).where("__kept").select(*d.columns), text)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rules = learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    s = F.col("__s")
    return judge(docs, rules, keep=["doc_id"]).select("doc_id", s["n_words"].alias("n_words"), s["word_chars"].alias("word_chars"), s["n_symbols"].alias("n_symbols"), s["n_dup_lines"].alias("n_dup_lines"), s["n_repeat_words"].alias("n_repeat_words"), F.col("__base_failed").alias("base_failed"), F.col("__kept").alias("kept"), F.col("__rule").alias("rule"))
