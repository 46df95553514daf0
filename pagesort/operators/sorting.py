"""Paged relations, runs, merge-splits and the sorts built of them.

Every step is one declarative plan over all comparators at once: a window over the comparator orders its two wires' records, and a
projection hands the first ``cap`` of them to the low wire. Wires of unequal length act as if filled up at the end, so that the
outcome is the dense split of the sorted relation whatever the number of records. The order is total: ties on the key are broken by
the columns that the caller names, so that equal keys never pin a wire or a partition.

External sorts first make runs (by merging passes, or by internal sorts) and write each level; records are placed on wires by their run
and their place in it, half of the buffers' runs on a wire, so that the first comparators merge as many runs as there are buffers.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans import networks
from ..sources.tables import Store, checkpoint


@dataclass(frozen=True)
class Key:
    """One part of a sort key. Null placement is always explicit: engines differ in their defaults."""

    expr: str
    ascending: bool = True
    nulls_first: bool = False

    def order(self) -> Column:
        c = F.expr(self.expr)
        if self.ascending:
            return c.asc_nulls_first() if self.nulls_first else c.asc_nulls_last()
        return c.desc_nulls_first() if self.nulls_first else c.desc_nulls_last()

    def encoded(self, df: DataFrame) -> list[Column]:
        """Columns that sort ascending as the key does, for min and max over structs; descending keys of every orderable type."""
        c = F.expr(self.expr)
        flag = F.when(c.isNull(), 0 if self.nulls_first else 2).otherwise(1)
        return [flag, *([c] if self.ascending else descending(c, df.select(c).schema[0].dataType))]


def descending(c: Column, kind: T.DataType) -> list[Column]:
    """Columns whose ascending order is the descending order of ``c`` (nulls inside structs and arrays last)."""
    if isinstance(kind, T.IntegralType):
        return [F.bitwise_not(c)]
    if isinstance(kind, T.FractionalType):  # not-a-number is above all numbers; adding zero makes both zeros one
        nan = F.isnan(c) if not isinstance(kind, T.DecimalType) else F.lit(False)
        return [F.when(nan, 0).otherwise(1), F.when(~nan, -c)]
    if isinstance(kind, T.BooleanType):
        return [~c]
    if isinstance(kind, T.DateType):
        return [-F.unix_date(c)]
    if isinstance(kind, T.TimestampType):
        return [F.bitwise_not(F.unix_micros(c))]
    if isinstance(kind, T.TimestampNTZType):
        return [F.negative(c - F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"))]
    if isinstance(kind, (T.DayTimeIntervalType, T.YearMonthIntervalType)):
        return [F.negative(c)]
    if isinstance(kind, (T.StringType, T.BinaryType)):  # complements of the bytes; a mark above all digits ends them
        return [F.concat(F.translate(F.hex(c.cast("binary")), "0123456789ABCDEF", "FEDCBA9876543210"), F.lit("G"))]
    if isinstance(kind, T.StructType):
        return [x for f in kind.fields for x in (c[f.name].isNull(), *descending(c[f.name], f.dataType))]
    if isinstance(kind, T.ArrayType):

        def item(end: int, x: Column) -> Column:
            return F.struct(F.lit(end).alias("end"), x.isNull().alias("none"), *(y.alias(f"x{i}") for i, y in enumerate(descending(x, kind.elementType))))

        return [F.concat(F.transform(c, lambda x: item(0, x)), F.array(item(1, F.lit(None).cast(kind.elementType))))]
    raise ValueError(f"{kind.simpleString()} can't be encoded")


def encoded(df: DataFrame, keys: Iterable[Key]) -> Column:
    """The key as one struct whose ascending order is the sort order."""
    return F.struct(*(e.alias(f"e{i}") for i, e in enumerate(x for k in keys for x in k.encoded(df))))


def spec(*parts: str | Key) -> list[Key]:
    return [p if isinstance(p, Key) else Key(p) for p in parts]


def ordering(keys: Iterable[Key]) -> list[Column]:
    return [k.order() for k in keys]


def with_ordinal(df: DataFrame, column: str = "ord") -> DataFrame:
    """A dense 0-based ordinal in scan order: the index within each partition, plus the counts of the partitions before it."""
    raw = df.withColumn("__id", F.monotonically_increasing_id())
    part, index = F.shiftright("__id", 33), F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    counts = raw.groupBy(part.alias("__part")).count()
    # one row a partition: the prefix sums need no distributed window
    before = counts.select("__part", (F.sum("count").over(Window.orderBy("__part")) - F.col("count")).alias("__before"))
    return raw.withColumn("__part", part).join(F.broadcast(before), "__part").withColumn(column, F.col("__before") + index).drop("__id", "__part", "__before")


def paginate(df: DataFrame, page_rows: int, ordinal: str | None = None) -> DataFrame:
    """Adds ``ord`` and ``page_id``: pages of ``page_rows`` records by a dense ordinal."""
    d = df.withColumn("ord", F.col(ordinal).cast("long")) if ordinal else with_ordinal(df)
    return d.withColumn("page_id", F.floor(F.col("ord") / page_rows).cast("long"))


def sort_pages(paged: DataFrame, keys: list[Key]) -> DataFrame:
    """Adds ``slot``: the record's place (from 1) in its sorted page."""
    return paged.withColumn("slot", F.row_number().over(Window.partitionBy("page_id").orderBy(*ordering(keys))))


def assign_runs(paged: DataFrame, runs: int, n: int) -> DataFrame:
    """Adds ``run_id``: contiguous stretches of the relation, as even as can be."""
    return paged.withColumn("run_id", F.floor(F.col("ord") / max(1, -(-n // runs))).cast("int"))


def iterated_merge(paged: DataFrame, keys: list[Key], pages_per_run: int, fan_in: int = 2, levels: bool = False, write: bool = False, store: Store | None = None) -> DataFrame:
    """Merge sorted pages ``fan_in`` at a time until runs have ``pages_per_run`` pages; one exchange a pass.

    With ``levels`` the rows of all passes, marked ``level``; with ``write`` each pass reads what the one before wrote, with ``store``
    too, and only the last level is kept.
    """
    d = sort_pages(paged, keys).withColumn("run_id", F.col("page_id").cast("int")).withColumnRenamed("slot", "pos")
    out = [d.withColumn("level", F.lit(0))]
    for level, length in enumerate(pass_lengths(1, pages_per_run, fan_in), 1):
        d = merge_pass(d, keys, length, write, store)
        out.append(d.withColumn("level", F.lit(level)))
    if not levels:
        return d
    both = out[0]
    for x in out[1:]:
        both = both.unionByName(x)
    return both


def pass_lengths(have: int, want: int, fan_in: int) -> list[int]:
    """The run length, in pages, that each merging pass makes."""
    if fan_in < 2:
        raise ValueError("a merge takes two runs at least")
    out = []
    while have < want:
        have = min(have * fan_in, want)
        out.append(have)
    return out


def merge_pass(runs: DataFrame, keys: list[Key], pages: int, write: bool = False, store: Store | None = None) -> DataFrame:
    """Neighbouring runs become runs of ``pages`` pages; records alike in their keys stay in the order of the runs that they come from."""
    into = F.floor(F.col("page_id") / pages).cast("int")
    d = runs.withColumn("__into", into)
    d = d.withColumn("pos", F.row_number().over(Window.partitionBy("__into").orderBy(*ordering(keys), "run_id", "pos")))
    d = d.withColumn("run_id", F.col("__into")).drop("__into")
    if store:
        return store.write(d)
    return checkpoint(d) if write else d


def merge_split(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key], group: tuple[str, ...] = ()) -> DataFrame:
    """One step: each comparator's wires are merged, the first ``cap`` records go to its low wire, the rest to its high one.

    Wires without a comparator pass through. The comparators are a map literal of the network's size. ``group``: columns that tell
    apart networks that run side by side.
    """
    lo = {w: c[2] for c in comparators for w in c[2:]}
    hi = {w: c[3] for c in comparators for w in c[2:]}
    rank = F.row_number().over(Window.partitionBy(*group, "__lo").orderBy(*ordering(keys)))
    d = wired.withColumn("__lo", _lookup("wire", lo)).withColumn("__hi", _lookup("wire", hi)).withColumn("__r", rank)
    return d.withColumn("wire", F.when(F.col("__r") <= cap, F.col("__lo")).otherwise(F.col("__hi"))).drop("__lo", "__hi", "__r")


def _lookup(column: str, to: dict[int, int]) -> Column:
    """Column through a small integer function: itself where it isn't listed."""
    if not to:
        return F.col(column)
    table = [to.get(i, i) for i in range(max(to) + 1)]
    c = F.col(column)
    return F.when(c < len(table), F.element_at(F.array(*(F.lit(x) for x in table)), c + 1)).otherwise(c).cast("int")


def bitonic_exchange(wired: DataFrame, comparators: list[networks.Comparator], cap: int, keys: list[Key], group: tuple[str, ...] = ()) -> DataFrame:
    """One step by pairwise exchange: the r-th least record of one side meets the r-th largest of the other; the lesser stays low.

    A record's rank in its wire is ``pos`` where the wires come sorted, else it is found first; ``pos`` is kept up by a sort of each
    wire after the exchange. ``group``: columns that tell apart networks that run side by side.
    """
    if not comparators:
        return wired
    lo = {w: c[2] for c in comparators for w in c[2:]}
    hi = {w: c[3] for c in comparators for w in c[2:]}
    own = F.row_number().over(Window.partitionBy(*group, "wire").orderBy(*ordering(keys)))
    d = wired if "pos" in wired.columns else wired.withColumn("__pos", own)
    r = F.col("pos" if "pos" in wired.columns else "__pos")
    d = d.withColumn("__lo", _lookup("wire", lo)).withColumn("__hi", _lookup("wire", hi))
    # the high side counts from its largest, as if filled up to cap at the end
    d = d.withColumn("__p", F.when(F.col("wire") == F.col("__lo"), r).otherwise(cap + 1 - r))
    # at most two records meet: the order of two needs no encoded keys
    first = F.row_number().over(Window.partitionBy(*group, "__lo", "__hi", "__p").orderBy(*ordering(keys))) == 1
    d = d.withColumn("wire", F.when(first, F.col("__lo")).otherwise(F.col("__hi")).cast("int")).drop("__lo", "__hi", "__p", "__pos")
    return d.withColumn("pos", own) if "pos" in wired.columns else d


KERNELS = {"merge": merge_split, "bitonic": bitonic_exchange}


def run_network(wired: DataFrame, schedule: list[networks.Comparator], cap: int, keys: list[Key], kernel: str = "merge", cut_every: int = 6, store: Store | None = None) -> DataFrame:
    """All steps of a comparator network; the lineage is cut every few steps, in storage that survives executors."""
    for i, comparators in enumerate(networks.steps(schedule), 1):
        wired = KERNELS[kernel](wired, comparators, cap, keys)
        if cut_every and i % cut_every == 0:
            wired = store.write(wired) if store else checkpoint(wired)
    return wired


def ranked(wired: DataFrame, cap: int, keys: list[Key], page_rows: int) -> DataFrame:
    """Adds ``global_rank`` (from 1), ``page_id`` and ``slot`` of the sorted relation: wires are its contiguous stretches."""
    pos = F.row_number().over(Window.partitionBy("wire").orderBy(*ordering(keys)))
    d = wired.withColumn("global_rank", (F.col("wire") * F.lit(cap) + pos).cast("long"))
    return d.withColumn("page_id", F.floor((F.col("global_rank") - 1) / page_rows).cast("long")).withColumn("slot", ((F.col("global_rank") - 1) % page_rows + 1).cast("int"))


def _wired(df: DataFrame, wires: int, page_rows: int, ordinal: str | None) -> tuple[DataFrame, int, int]:
    d = paginate(df, page_rows, ordinal)
    n = d.count()
    return d, n, max(1, -(-n // wires))


def place_runs(runs: DataFrame, run_rows: int, cap: int, wires: int) -> DataFrame:
    """Adds ``wire``: runs one after another, records by their place in the run, ``cap`` of them to a wire."""
    at = F.col("run_id").cast("long") * run_rows + F.col("pos") - 1
    return runs.withColumn("wire", F.least(F.floor(at / cap), F.lit(wires - 1)).cast("int"))


def _fan(buffers: int) -> None:
    if buffers < 2 or buffers % 2:
        raise ValueError("a comparator merges the runs of two wires: the number of buffers must be even")


def run_pages(pages: int, procs: int, buffers: int) -> int:
    """Pages in each of the ``buffers * procs`` runs that the merge steps start from."""
    return max(1, -(-pages // (buffers * procs)))


def network_sort(df: DataFrame, keys: list[Key], schedule, procs: int, *, buffers: int = 2, page_rows: int = 40, ordinal: str | None = None, kernel: str = "merge", preprocess: str = "merge", write: bool = True) -> DataFrame:
    """External sort by any comparator network on ``2 * procs`` wires, given as a function of the number of wires.

    ``preprocess``: "merge" makes runs by passes that merge ``buffers`` runs each, an exchange and a written level a pass; "none"
    leaves them to the first step, which orders whole wires anyway. Without ``write`` all is one plan.
    """
    _fan(buffers)
    wires = networks.power_of_two(2 * procs) if schedule is networks.bitonic else 2 * procs
    d, n, cap = _wired(df, wires, page_rows, ordinal)
    store = Store() if write else None
    if preprocess == "merge":
        length = run_pages(-(-n // page_rows), wires // 2, buffers)
        d = iterated_merge(d, keys, length, buffers, store=store)
        cap = max(1, length * page_rows * buffers // 2)
        d = place_runs(d, length * page_rows, cap, wires).drop("run_id", "pos")
    elif preprocess == "none":
        d = d.withColumn("wire", F.floor(F.col("ord") / cap).cast("int"))
    else:
        raise ValueError(preprocess)
    d = run_network(d.drop("page_id", "ord"), schedule(wires), cap, keys, kernel, 6 if write else 0, store)
    return ranked(d, cap, keys, page_rows)


def odd_even_sort(df, keys, procs, **kw) -> DataFrame:
    """Odd-even transposition of merge-splits."""
    return network_sort(df, keys, networks.odd_even, procs, **kw)


def block_bitonic_sort(df, keys, procs, **kw) -> DataFrame:
    """The bitonic network of merge-splits."""
    return network_sort(df, keys, networks.bitonic, procs, **kw)


def pipelined_odd_even_sort(df, keys, procs, **kw) -> DataFrame:
    """Odd-even on the 2K wires that ``procs`` processors keep busy at once; two-way merges only."""
    from ..plans.pipeline import allocate

    return odd_even_sort(df, keys, allocate("odd_even", procs), buffers=2, **kw)


def pipelined_block_bitonic_sort(df, keys, procs, **kw) -> DataFrame:
    from ..plans.pipeline import allocate

    return block_bitonic_sort(df, keys, allocate("bitonic", procs), buffers=2, **kw)


def shuffle_sort(df: DataFrame, keys: list[Key], procs: int, *, page_rows: int = 40, ordinal: str | None = None, kernel: str = "bitonic") -> DataFrame:
    """Parallel internal sort: rotations relabel processors, exchanges split neighbours, each memory ends sorted."""
    d, _, cap = _wired(df, procs, page_rows, ordinal)
    return _finished(internal_runs(d, keys, procs, cap * procs, kernel), page_rows)


def _finished(runs: DataFrame, page_rows: int) -> DataFrame:
    """A relation that is one run, with ``global_rank``, ``page_id`` and ``slot``."""
    d = runs.withColumn("global_rank", F.col("pos").cast("long")).drop("run_id", "pos", "page_id", "ord")
    return d.withColumn("page_id", F.floor((F.col("global_rank") - 1) / page_rows).cast("long")).withColumn("slot", ((F.col("global_rank") - 1) % page_rows + 1).cast("int"))


def modified_bitonic_sort(df: DataFrame, keys: list[Key], procs: int, *, buffers: int = 2, page_rows: int = 40, ordinal: str | None = None, kernel: str = "bitonic", write: bool = True) -> DataFrame:
    """Block bitonic sort whose runs come from parallel internal sorts.

    If the relation fits the memories (N <= BP pages) one internal sort is all. Else internal sorts of up to BP pages make runs, in
    one plan for all of them; more than B^2 P^2 pages need merging passes to the run length first; then come the network's steps.
    ``kernel`` is that of the internal sorts. Without ``write`` all is one plan.
    """
    from ..plans.planner import classify

    _fan(buffers)
    p2 = networks.power_of_two(procs)
    d = paginate(df, page_rows, ordinal)
    n = d.count()
    pages = -(-n // page_rows)
    case = classify(pages, p2, buffers)
    if case == "in_memory":
        return _finished(internal_runs(d, keys, p2, max(1, -(-n // p2)) * p2, kernel), page_rows)
    want = run_pages(pages, p2, buffers)
    have = want if case == "one_pass" else buffers * p2
    d = internal_runs(d, keys, p2, have * page_rows, kernel)
    d = checkpoint(d) if write else d
    for length in pass_lengths(have, want, buffers):
        d = merge_pass(d, keys, length, write)
    cap = want * page_rows * buffers // 2
    d = place_runs(d, want * page_rows, cap, 2 * p2).drop("page_id", "ord", "run_id", "pos")
    return ranked(run_network(d, networks.bitonic(2 * p2), cap, keys, cut_every=6 if write else 0), cap, keys, page_rows)


def internal_runs(paged: DataFrame, keys: list[Key], procs: int, run_rows: int, kernel: str = "bitonic") -> DataFrame:
    """Sorted runs of ``run_rows`` records, each by an internal shuffle sort over ``procs`` memories: one plan for all runs.

    Adds ``run_id`` and ``pos`` (place in the run, from 1). Each memory's sorted pages are merged before the first exchange.
    """
    cap = max(1, -(-run_rows // procs))
    d = paged.withColumn("run_id", F.floor(F.col("ord") / run_rows).cast("int"))
    d = d.withColumn("wire", F.floor((F.col("ord") % run_rows) / cap).cast("int"))
    local = F.row_number().over(Window.partitionBy("run_id", "wire").orderBy(*ordering(keys)))
    bits = networks.log2(procs)
    turns = {s[0][1]: s for s in networks.steps(networks.shuffle_exchange(procs))}
    if kernel == "bitonic":
        d = d.withColumn("pos", local)
    for turn in range(1, bits * bits + 1):
        d = d.withColumn("wire", networks.rotl_column(F.col("wire"), bits).cast("int"))
        if turn in turns:
            d = KERNELS[kernel](d, turns[turn], cap, keys, ("run_id",))
    place = F.col("pos") if kernel == "bitonic" else local
    return d.withColumn("pos", (F.col("wire") * cap + place).cast("int")).drop("wire")


def range_sort(df: DataFrame, keys: list[Key], page_rows: int = 40, partitions: int | None = None) -> DataFrame:
    """Global ranks at any size: range partitions from a sample, a sort in each, and prefix sums of their counts.

    Two passes and one exchange whatever the size; the driver sees a row a partition. This is what ``auto`` takes at scale.
    """
    n = partitions or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    d = checkpoint(df.repartitionByRange(n, *ordering(keys)).sortWithinPartitions(*ordering(keys)).withColumn("__id", F.monotonically_increasing_id()))
    part, index = F.shiftright("__id", 33), F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    before = d.groupBy(part.alias("__part")).count().select("__part", (F.sum("count").over(Window.orderBy("__part")) - F.col("count")).alias("__before"))
    d = d.withColumn("__part", part).join(F.broadcast(before), "__part").withColumn("global_rank", F.col("__before") + index + 1).drop("__id", "__part", "__before")
    return d.withColumn("page_id", F.floor((F.col("global_rank") - 1) / page_rows).cast("long")).withColumn("slot", ((F.col("global_rank") - 1) % page_rows + 1).cast("int"))


METHODS = {"odd_even": odd_even_sort, "block_bitonic": block_bitonic_sort, "pipelined_odd_even": pipelined_odd_even_sort, "pipelined_block_bitonic": pipelined_block_bitonic_sort, "modified": modified_bitonic_sort}


def parallel_sort(df: DataFrame, keys: list[Key], method: str = "auto", procs: int = 4, buffers: int = 2, page_rows: int = 40, ordinal: str | None = None) -> DataFrame:
    """Sort by a named method. ``auto`` and ``range`` partition by ranges: a network's steps each move the whole relation."""
    if method in ("auto", "range"):
        return range_sort(df, keys, page_rows)
    kw = {} if method.startswith("pipelined") else {"buffers": buffers}
    return METHODS[method](df, keys, procs, page_rows=page_rows, ordinal=ordinal, **kw)


def key_only(df: DataFrame, keys: list[Key], locator: str, method: str = "block_bitonic", **kw) -> DataFrame:
    """Sort keys and a locator only, then fetch the rest of each record once: each step moves a few bytes a record."""
    slim = df.select(*dict.fromkeys([k.expr for k in keys] + [locator]))
    ranks = parallel_sort(slim, keys, method, **kw).select(locator, "global_rank")
    return df.join(ranks, locator)


def step_trace(df: DataFrame, keys: list[Key], schedule: list[networks.Comparator], wires: int, *, page_rows: int, ordinal: str, method: str) -> DataFrame:
    """What each step of a network really does: comparators, records of compared wires, records that change wires, pages."""
    d, _, cap = _wired(df, wires, page_rows, ordinal)
    d = d.withColumn("wire", F.floor(F.col("ord") / cap).cast("int"))
    out = None
    for cs in networks.steps(schedule):
        new = merge_split(d.withColumn("__was", F.col("wire")), cs, cap, keys)
        new = checkpoint(new)
        busy = F.col("__was").isin([w for c in cs for w in c[2:]])
        row = new.agg(F.sum(busy.cast("long")).alias("rows_in"), F.sum((F.col("wire") != F.col("__was")).cast("long")).alias("rows_moved")).select(F.lit(method).alias("method"), F.lit(cs[0][0]).alias("stage"), F.lit(cs[0][1]).alias("step"), F.lit(len(cs)).alias("n_comparators"), "rows_in", "rows_moved", F.ceil(F.col("rows_in") / page_rows).cast("long").alias("pages_read"), F.ceil(F.col("rows_in") / page_rows).cast("long").alias("pages_written"))
        out = row if out is None else out.union(row)
        d = new.drop("__was")
    return out


def sort_trace(df: DataFrame, keys: list[Key], method: str, procs: int, *, buffers: int = 2, page_rows: int = 40, ordinal: str | None = None) -> list[tuple]:
    """Counters of a real sort (odd_even, block_bitonic or modified): a row for each pass over the relation.

    (method, procs, buffers, phase, step, units, rows_in, pages_read, pages_written): ``units`` are the runs that a pass makes or the
    comparators of a step; pages are those of the records that went in and came out. Each pass is run and written, then counted.
    """
    from ..plans.planner import classify

    wires = networks.power_of_two(2 * procs) if method != "odd_even" else 2 * procs
    p = wires // 2
    d, n, _ = _wired(df, wires, page_rows, ordinal)
    pages = -(-n // page_rows)
    want, out = run_pages(pages, p, buffers), []

    def note(phase: str, step: int, units: int, rows: int) -> None:
        out.append((method, procs, buffers, phase, step, units, rows, -(-rows // page_rows), -(-rows // page_rows)))

    have = 1
    if method == "modified":
        case = classify(pages, p, buffers)
        have = {"in_memory": -(-pages // p) * p, "one_pass": want}.get(case, buffers * p)
        d = checkpoint(internal_runs(d, keys, p, have * page_rows))
        note("internal", 1, d.select("run_id").distinct().count(), d.count())
        if case == "in_memory":
            return out
    else:
        d = sort_pages(d, keys).withColumnRenamed("slot", "pos").withColumn("run_id", F.col("page_id").cast("int"))
    for i, length in enumerate(pass_lengths(have, want, buffers), 1):
        d = merge_pass(d, keys, length, True)
        note("pass", i, d.select("run_id").distinct().count(), d.count())
    cap = max(1, want * page_rows * buffers // 2)
    d = place_runs(d, want * page_rows, cap, wires).drop("page_id", "ord", "run_id", "pos")
    for cs in networks.steps((networks.odd_even if method == "odd_even" else networks.bitonic)(wires)):
        busy = d.where(F.col("wire").isin([w for c in cs for w in c[2:]])).count()
        d = checkpoint(merge_split(d, cs, cap, keys))
        note("merge", cs[0][1], len(cs), busy)
    return out


def is_sorted(df: DataFrame, rank: str, keys: list[Key]) -> DataFrame:
    """Counts the records that come before their predecessor by the keys' directions and null places, along the ranks.

    Ranks are looked at in stretches whose ends overlap by one record.
    """
    size = 4096
    d = df.select(F.col(rank).alias("__r"), encoded(df, keys).alias("__k"))
    d = d.withColumn("__b", F.floor((F.col("__r") - 1) / size)).select("*", F.explode(F.when((F.col("__r") % size == 0), F.array(F.col("__b"), F.col("__b") + 1)).otherwise(F.array("__b"))).alias("__s"))
    w = Window.partitionBy("__s").orderBy("__r")
    now = F.col("__k")
    return d.withColumn("__was", F.lag(now).over(w)).agg(F.count_if(F.col("__was") > now).alias("descents"))
