"""Upkeep of one view through one transaction, with the choice between upkeep and recomputation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from bagview import baselines
from bagview.change import ChangePair, Transaction, normalize_transaction, refresh
from bagview.plans import cost
from bagview.plans.ir import Node
from bagview.plans.net import NetEngine


@dataclass
class Outcome:
    view: DataFrame  # the new view, a counted bag
    pair: ChangePair | None  # None when the view was recomputed
    mode: str


def maintain(view: Node, old: DataFrame, t: Transaction, mode: str = "auto", method: str = "net", crossover: float = 1.0, env: cost.CostEnv | None = None) -> Outcome:
    """``old``: the stored view. 'auto' compares the cost estimates; with 'maintain' or 'recompute' nothing is counted."""
    t = t if t.normal else normalize_transaction(t)
    if not t.pairs:
        return Outcome(old, None, "unchanged")
    if mode == "auto":
        mode = cost.choose(t, view, env or cost.measure(t), crossover)
    if mode == "recompute":
        return Outcome(baselines.recompute(t, view), None, mode)
    pair = NetEngine(t).pair(view) if method == "net" else baselines.symbolic_pair(t, view)
    return Outcome(refresh(old, pair), pair, mode)
