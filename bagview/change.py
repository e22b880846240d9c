"""States, transactions, solution pairs and their minimality."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.operators import bag
from bagview.operators.durable import durable
from bagview.operators.bag import quoted
from bagview.plans import ir
from bagview.plans.ir import MULT, BagError, Node
from bagview.plans.lower import Lowering


@dataclass
class State:
    """A partial map from names to stored bags, with a version."""

    frames: dict[str, DataFrame]
    version: int = 0

    def bag(self, name: str) -> Node:
        if name not in self.frames:
            raise BagError(f"the state has no bag named {name}")
        return ir.stored(name, self.frames[name].schema)

    def evaluate(self, e: Node, strategy: str = "plain", small: frozenset[str] = frozenset()) -> DataFrame:
        """``e`` in this state as a loose counted bag; 'driven' needs the names of small bags."""
        return Lowering(self.frames, small, driven=strategy == "driven").bag(e)

    @property
    def session(self) -> SparkSession:
        return next(iter(self.frames.values())).sparkSession


@dataclass
class Change:
    """What one stored bag loses and then gains: expressions over the old state, or DataFrames."""

    removed: Node | DataFrame | None = None
    added: Node | DataFrame | None = None


@dataclass
class Transaction:
    """Simultaneous changes of several stored bags; all read the state before."""

    state: State
    changes: dict[str, Change]
    frames: dict[str, DataFrame] = field(default_factory=dict)
    pairs: dict[str, tuple[Node, Node]] = field(default_factory=dict)
    normal: bool = False

    def __post_init__(self) -> None:
        for name, c in self.changes.items():
            base = self.state.bag(name)
            sides = []
            for kind, value in (("removed", c.removed), ("added", c.added)):
                if value is None:
                    value = ir.empty(base.schema)
                elif isinstance(value, DataFrame):
                    self.frames[f"{name}~{kind}"] = value
                    value = ir.stored(f"{name}~{kind}", value.schema)
                if [(n, t.simpleString()) for n, t in value.schema] != [(n, t.simpleString()) for n, t in base.schema]:
                    raise BagError(f"the {kind} bag of {name} has other columns")
                sides.append(value)
            self.pairs[name] = tuple(sides)

    @staticmethod
    def update(old: DataFrame, new: DataFrame) -> Change:
        """An update of tuples in place: remove the old ones, add the new ones."""
        return Change(old, new)

    @property
    def all_frames(self) -> dict[str, DataFrame]:
        return {**self.state.frames, **self.frames}

    @property
    def small(self) -> frozenset[str]:
        return frozenset(self.frames)

    def removed(self, leaf: Node) -> Node:
        return self.pairs[leaf.arg[0]][0] if leaf.arg[0] in self.pairs else ir.empty(leaf.schema)

    def added(self, leaf: Node) -> Node:
        return self.pairs[leaf.arg[0]][1] if leaf.arg[0] in self.pairs else ir.empty(leaf.schema)

    def lowering(self, driven: bool = True, **kw) -> Lowering:
        return Lowering(self.all_frames, self.small, driven, session=self.state.session, **kw)

    def apply(self) -> State:
        """The state after: every touched bag loses, then gains."""
        low = self.lowering(driven=False)
        touched = {n: low.bag(after(self.state.bag(n), *self.pairs[n])) for n in self.pairs}
        return State({**self.state.frames, **touched}, self.state.version + 1)


def after(s: Node, removed: Node, added: Node) -> Node:
    s = s if removed.op == "empty" else ir.monus(s, removed)
    return s if added.op == "empty" else ir.add(s, added)


def preview_expr(t: Transaction, e: Node) -> Node:
    """The pre-expression: what ``e`` will be after ``t``, over the state before."""
    return ir.rebuild(e, lambda leaf: after(leaf, t.removed(leaf), t.added(leaf)))


def what_if(t: Transaction, e: Node) -> DataFrame:
    """``e`` as if ``t`` had been executed."""
    return t.lowering(driven=False).bag(preview_expr(t, e))


@dataclass
class ChangePair:
    """Counted bags of the tuples that leave and that enter a view."""

    removed: DataFrame
    added: DataFrame

    def signed(self) -> DataFrame:
        """Net copies per tuple in ``__net``."""
        both = bag.paired(self.removed, self.added)
        return both.select(*map(quoted, bag.columns(self.removed)), (F.col("__1") - F.col("__0")).alias("__net")).where("__net <> 0")

    @staticmethod
    def of_net(net: DataFrame) -> ChangePair:
        cols = [c for c in net.columns if c != "__net"]
        side = lambda sign: net.where(sign * F.col("__net") > 0).select(*map(quoted, cols), (sign * F.col("__net")).alias(MULT))
        return ChangePair(side(-1), side(1))

    def persist(self) -> ChangePair:
        return ChangePair(self.removed.persist(), self.added.persist())


def refresh(old: DataFrame, pair: ChangePair) -> DataFrame:
    """The new view: the old one less the removed, plus the added tuples; one shuffle."""
    both = bag.paired(bag.counted(old), pair.removed, pair.added)
    copies = F.greatest(F.col("__0") - F.col("__1"), F.lit(0)) + F.col("__2")
    return both.select(*map(quoted, bag.columns(old)), copies.cast("long").alias(MULT)).where(F.col(MULT) > 0)


def is_solution(old: DataFrame, new: DataFrame, pair: ChangePair) -> bool:
    return bag.bag_equal(refresh(old, pair), new)


def is_weakly_minimal(old: DataFrame, pair: ChangePair) -> bool:
    """Nothing is removed that the view does not hold."""
    return bag.is_empty(bag.compare("monus", pair.removed, bag.counted(old)))


def is_strongly_minimal(old: DataFrame, pair: ChangePair) -> bool:
    """Besides, no tuple is both removed and added."""
    return is_weakly_minimal(old, pair) and bag.is_empty(bag.compare("min", pair.removed, pair.added))


def excess_tuples(old: DataFrame, pair: ChangePair) -> int:
    """Copies removed that the view lacks, plus copies both removed and added; 0 for a strongly minimal pair."""
    lacking = bag.compare("monus", pair.removed, bag.counted(old)).agg(F.coalesce(F.sum(MULT), F.lit(0)).alias("n")).first()["n"]
    twice = bag.compare("min", pair.removed, pair.added).agg(F.coalesce(F.sum(MULT), F.lit(0)).alias("n")).first()["n"]
    return int(lacking + twice)


def normalize(pair: ChangePair, old_of_keys: DataFrame) -> ChangePair:
    """Any solution as the strongly minimal one. ``old_of_keys``: the view, or what a probe of it by the removed tuples gave."""
    both = bag.paired(pair.removed, pair.added, old_of_keys)
    held = F.least(F.col("__0"), F.col("__2"))
    net = both.select(*map(quoted, bag.columns(pair.removed)), (F.col("__1") - held).alias("__net")).where("__net <> 0")
    return ChangePair.of_net(net)


def normalize_transaction(t: Transaction, keep=durable) -> Transaction:
    """``t`` with each stored bag's change strongly minimal; ``keep`` makes the small results stay (writes them by default).

    Required before propagation: with less, the clauses for monus, minimum, maximum, product and duplicate
    elimination give wrong views.
    """
    low, changes = t.lowering(), {}
    for name, (removed, added) in t.pairs.items():
        if removed.op == "empty" and added.op == "empty":
            continue
        gone, new = low.keep(bag.exact(low.bag(removed))), low.bag(added)
        held = low.probe(t.state.bag(name), gone.drop(MULT)) if removed.op != "empty" else low.bag(ir.empty(removed.schema))
        pair = normalize(ChangePair(gone, new), held)
        net = keep(pair.signed(), name)
        pair = ChangePair.of_net(net)
        changes[name] = Change(pair.removed if removed.op != "empty" else None, pair.added)
    return Transaction(t.state, changes, normal=True)


@dataclass
class IntegrityRule:
    """A view of violations that a transaction may not make grow."""

    view: Node

    def check(self, t: Transaction) -> bool:
        from bagview.plans.propagate import propagate

        _, added = propagate(t, self.view)
        return not t.lowering().bag(added).take(1)
