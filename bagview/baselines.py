"""What the propagation is compared with; every function gives a pair or a new view as counted bags."""

from __future__ import annotations

from pyspark.sql import DataFrame

from bagview.change import ChangePair, Transaction, preview_expr, what_if
from bagview.operators import bag
from bagview.plans import ir
from bagview.plans.ir import Node
from bagview.plans.propagate import propagate
from bagview.plans.rules import bubble


def recompute(t: Transaction, e: Node, strategy: str = "plain") -> DataFrame:
    """The new view from its pre-expression, plain or with change-driven retrieval."""
    return t.lowering(driven=strategy == "driven").bag(preview_expr(t, e))


hypothetical = what_if  # evaluation in the state that would be


def trivial_pair(t: Transaction, e: Node) -> ChangePair:
    """Everything leaves, the new value enters."""
    low = t.lowering(driven=False)
    return ChangePair(low.exact(e), low.exact(preview_expr(t, e)))


def difference_pair(t: Transaction, e: Node) -> ChangePair:
    """Old less new and new less old: strongly minimal, at the price of the new value."""
    low = t.lowering(driven=False)
    new = preview_expr(t, e)
    return ChangePair(low.bag(ir.monus(e, new)), low.bag(ir.monus(new, e)))


def symbolic_pair(t: Transaction, e: Node, method: str = "recursive", driven: bool = True, **options) -> ChangePair:
    """'recursive' propagation, or 'bubble' with its options (normalize, p8)."""
    gone, new = propagate(t, e, **options) if method == "recursive" else bubble(t, e, **options)
    low = t.lowering(driven=driven)
    return ChangePair(*map(bag.exact, low.bags(gone, new)))


def set_view(e: Node) -> Node:
    """``e`` under set semantics: every operator on distinct tuples (what a set-based method maintains)."""
    made: dict[int, Node] = {}
    for n in ir.walk(e):
        kids = tuple(made[id(k)] for k in n.kids)
        if n.op == "stored":
            made[id(n)] = ir.dedup(n)
        elif n.op in ("add", "project", "max", "explode"):
            made[id(n)] = ir.dedup(ir.make(n.op, n.arg, kids, n.schema))
        else:
            made[id(n)] = n if not kids else ir.make(n.op, n.arg, kids, n.schema)
    return made[id(e)]


def set_pair(t: Transaction, e: Node) -> ChangePair:
    """Set-semantics propagation: right for sets, wrong for views whose copies matter."""
    return symbolic_pair(t, set_view(e))


def set_difference_rule(s: DataFrame, added: DataFrame, t: DataFrame) -> DataFrame:
    """The set rule for an insertion into the left arm of a difference: added less t, distinct."""
    return bag.compare("monus", bag.dedup(bag.counted(added)), bag.dedup(bag.counted(t)))
