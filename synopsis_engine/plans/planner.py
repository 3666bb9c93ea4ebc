"""Choice of the strategies of a job: how to divide, window, merge, and what the evaluator gets; pure Python."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.windows import CountWindow, Session, Sliding, Whole
from .traits import Traits


@dataclass(frozen=True)
class PlanChoice:
    divide: str
    windowing: str
    merge: str
    evaluator: str
    late: str


def window_kind(window) -> str:
    if isinstance(window, Sliding):
        return "tumbling" if window.tumbling else "sliding"
    return {Session: "session", CountWindow: "count", Whole: "tumbling"}[type(window)]


def late_handling(traits: Traits, kind: str) -> str:
    if traits.invertible and kind in ("session", "count"):
        return "repair"
    return "accept" if traits.commutative and kind not in ("session", "count") else "watermark"


def choose(traits: Traits, output: str, kind: str) -> PlanChoice:
    late = late_handling(traits, kind)
    if not traits.parallel:
        divide = "stratification" if output == "stratified" else "centralized"
        return PlanChoice(divide, "bucketing", "none", "synopsis", late)
    windowing = "bucketing" if kind == "tumbling" else "slicing"
    nested = traits.order_based and windowing == "slicing"
    if output == "stratified":
        return PlanChoice("stratification", windowing, "slice_manager" if nested else "none", "slice_manager" if nested else "synopsis", late)
    if traits.order_based:
        return PlanChoice("order_based", windowing, "nested_manager" if nested else "general_manager", "manager", late)
    return PlanChoice("global_index" if kind == "count" else "round_robin", windowing, "merge", "synopsis", late)


def plan(traits: Traits, output: str, window) -> PlanChoice:
    return choose(traits, output, window_kind(window))


def updates_per_element(window: Sliding, windowing: str) -> int:
    return window.overlap if windowing == "bucketing" else 1


def choose_windowing(window: Sliding, elements: int, depth: int, cells_a_slice: int, slices: int) -> str:
    """By cost: slicing pays if the copies it saves exceed the cells it assembles."""
    saved = elements * depth * (window.overlap - 1)
    edges = 2 if window.length % window.slide else 1
    return "slicing" if saved > min(elements * depth, slices * cells_a_slice) * window.overlap * edges else "bucketing"


def decisions() -> list[tuple[str, str, str, str, str, str, str]]:
    """The table of all classes, outputs and window kinds."""
    classes = {"mergeable": Traits(mergeable=True), "order_based": Traits(order_based=True), "neither": Traits()}
    out = []
    for name, traits in classes.items():
        for output in ("global", "stratified"):
            for kind in ("tumbling", "sliding", "session", "count"):
                c = choose(traits, output, kind)
                out.append((name, output, kind, c.divide, c.windowing, c.merge, c.evaluator))
    return out
