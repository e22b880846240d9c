"""The net-change engine: one signed DataFrame per operator.

A strongly minimal pair is determined by the difference new minus old per tuple, so both bags travel as one
signed count. Selection, projection, renaming, additive union and product are linear in it; monus, minimum,
maximum and duplicate elimination look up the old copies of the touched tuples only: the law at (old + change)
less the law at old. Each such operator costs one shuffle of at most four rows per touched tuple. Arms that write small
tables of their own do so at the same time.
"""

from __future__ import annotations

from collections import defaultdict
from threading import Lock

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bagview.change import ChangePair, Transaction
from bagview.operators import bag
from bagview.operators.bag import quoted
from bagview.operators.durable import together
from bagview.plans.ir import MULT, BagError, Node, walk
from bagview.plans.lower import Lowering

NET = "__net"
_LINEAR = ("stored", "empty", "select", "project", "rename", "extend", "explode", "add")


class NetEngine:
    def __init__(self, t: Transaction, low: Lowering | None = None) -> None:
        self.t, self.low = t, low or t.lowering()
        self.made: dict[int, DataFrame | None] = {}
        self._locks: defaultdict[int, Lock] = defaultdict(Lock)

    def pair(self, e: Node) -> ChangePair:
        """The strongly minimal pair of ``e``."""
        net = self.net(e)
        if net is None:
            empty = self.low._empty(e)
            return ChangePair(empty, empty)
        cols = [quoted(c) for c in e.names]
        total = net.groupBy(*cols).agg(F.sum(NET).alias(NET)) if cols else net.agg(F.sum(NET).alias(NET))
        return ChangePair.of_net(total.where(f"{NET} <> 0"))

    def net(self, e: Node) -> DataFrame | None:
        """Loose signed copies (columns and ``__net``); None where nothing can change."""
        with self._locks[id(e)]:  # always taken from an expression to its arguments
            if id(e) not in self.made:
                self.made[id(e)] = self._net(e)
            return self.made[id(e)]

    def _nets(self, kids: tuple[Node, ...]) -> list[DataFrame | None]:
        if sum(any(n.op not in _LINEAR and id(n) not in self.made for n in walk(k)) for k in set(kids)) > 1:
            together(self.t.state.session, [lambda k=k: self.net(k) for k in kids])
        return [self.net(k) for k in kids]

    def _leaf(self, e: Node) -> DataFrame | None:
        parts = []
        for sign, side in ((-1, self.t.removed(e)), (1, self.t.added(e))):
            if side.op != "empty":
                parts.append(self.low.bag(side).select(*map(quoted, e.names), (sign * F.col(MULT)).alias(NET)))
        return None if not parts else parts[0] if len(parts) == 1 else parts[0].unionAll(parts[1])

    def _net(self, e: Node) -> DataFrame | None:
        if e.op == "empty":
            return None
        if e.op == "stored":
            return self._leaf(e)
        kids = self._nets(e.kids)
        if all(k is None for k in kids):
            return None
        if e.op in ("select", "project", "rename", "extend", "explode"):
            as_bag = kids[0].withColumnRenamed(NET, MULT)
            return self.low._unary(e, as_bag).withColumnRenamed(MULT, NET)
        if e.op == "add":
            here = [k.select(*map(quoted, e.names), NET) for k in kids if k is not None]
            return here[0] if len(here) == 1 else here[0].unionAll(here[1])
        if e.op in ("product", "join"):
            return self._pairwise(e, *kids)
        if e.op in ("monus", "min", "max", "dedup"):
            return self._touched(e, kids)
        raise BagError(f"no such operator: {e.op}")

    def _pairwise(self, e: Node, ds: DataFrame | None, dt: DataFrame | None) -> DataFrame:
        """s.dt + ds.t + ds.dt"""
        as_bag = lambda d: self.low.bounded(d.withColumnRenamed(NET, MULT))  # noqa: E731  small, so counted for broadcast
        s, t = map(self.low.bag, e.kids)
        terms = []
        ds_, dt_ = together(self.t.state.session, [lambda d=d: None if d is None else as_bag(d) for d in (ds, dt)])
        if dt is not None:
            terms.append(self.low._combine(e, s, dt_))
        if ds is not None:
            terms.append(self.low._combine(e, ds_, t))
        if ds is not None and dt is not None:
            terms.append(self.low._combine(e, ds_, dt_))
        out = terms[0]
        for x in terms[1:]:
            out = out.unionAll(x)
        return out.withColumnRenamed(MULT, NET)

    def _touched(self, e: Node, kids: list[DataFrame | None]) -> DataFrame:
        """One small table of the touched tuples with the net change of each argument, written once; it is the
        key set of the probes and takes part in the sums."""
        cols = [quoted(c) for c in e.names]
        n, zero = len(kids), F.lit(0).cast("long")
        tagged = [k.select(*cols, *[(F.col(NET) if i == j else zero).alias(f"__d{j}") for j in range(n)]) for i, k in enumerate(kids) if k is not None]
        union = tagged[0] if len(tagged) == 1 else tagged[0].unionAll(tagged[1])
        moved = union.groupBy(*cols).agg(*[F.sum(f"__d{j}").alias(f"__d{j}") for j in range(n)]).where(" OR ".join(f"__d{j} <> 0" for j in range(n)))
        touched = self.low.keep(moved)
        keys = self.low.hinted(touched.select(*cols))
        parts = [touched.select(*cols, *[zero.alias(f"__{j}") for j in range(n)], *[f"__d{j}" for j in range(n)])]
        for i, old in enumerate(together(self.t.state.session, [lambda k=k: self.low._probe(k, keys) for k in e.kids])):
            parts.append(old.select(*cols, *[(F.col(MULT) if i == j else zero).alias(f"__{j}") for j in range(n)], *[zero.alias(f"__d{j}") for j in range(n)]))
        every = parts[0]
        for p in parts[1:]:
            every = every.unionAll(p)
        sums = every.groupBy(*cols).agg(*[F.sum(f"__{x}{j}").alias(f"__{x}{j}") for x in ("", "d") for j in range(n)])
        s, ds = F.col("__0"), F.col("__d0")
        t, dt = (F.col("__1"), F.col("__d1")) if n > 1 else (zero, zero)
        return sums.select(*cols, (bag.law(e.op, s + ds, t + dt) - bag.law(e.op, s, t)).alias(NET)).where(f"{NET} <> 0")


def propagate_net(t: Transaction, e: Node) -> ChangePair:
    return NetEngine(t).pair(e)
