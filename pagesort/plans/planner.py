"""Choices by the cost measures: the case of a relation, how to make runs, whether to pipeline, which method."""

from __future__ import annotations

from . import cost
from .pipeline import real_k


def classify(pages: int, procs: int, buffers: int) -> str:
    if pages <= buffers * procs:
        return "in_memory"
    return "one_pass" if pages <= (buffers * procs) ** 2 else "multi_pass"


def choose_preprocessing(**at) -> str:
    return "internal" if cost.value(cost.PREPROCESS_INTERNAL, **at) < cost.value(cost.PREPROCESS_MERGE, **at) else "merge"


def pipelining_gain(method: str, **at) -> float:
    """Milliseconds saved by pipelining at B = 2; negative where it costs."""
    at = at | {"b": 2}
    if method == "odd_even":
        return cost.value(cost.TOTAL["odd_even_2"], **at) - cost.value(cost.TOTAL["pipelined_odd_even"], **at)
    return cost.value(cost.TOTAL["block_bitonic_2"], **at) - cost.value(cost.PIPELINED_BITONIC, kk=real_k("bitonic", at["p"]), **at)


def cheapest(**at) -> str:
    return min(("odd_even", "block_bitonic", "modified"), key=lambda m: cost.value(cost.TOTAL[m], **at))


def explain_sort(pages: int, procs: int, buffers: int) -> str:
    """What ``auto`` does, and what the measures say of the networks."""
    at = {"n": pages, "p": procs, "b": buffers}
    best = cheapest(**at)
    return f"range partitioning: one exchange of the relation; a network takes one a step. By the measures {best} is the cheapest network ({cost.value(cost.TOTAL[best], **at) / 1000:.2f} s), case {classify(pages, procs, buffers)}."
