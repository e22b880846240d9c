"""Lowering of expressions to DataFrames: plain, and driven by the changes.

*Plain* evaluates every argument in full. *Driven* lets a small bag (a change, or what is made of changes)
choose what is fetched from its partner: ``probe`` pushes the small bag's distinct tuples down the partner's
expression as a key set, so that stored bags are filtered by a null-safe semi-join at the scan and only
matching rows are shuffled. A key set is broadcast only after its rows have been counted against
``broadcast_rows``; a larger one is joined by shuffle.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from threading import Lock

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bagview.operators import bag
from bagview.operators.durable import durable, rows_written, together
from bagview.operators.bag import quoted
from bagview.plans.ir import MULT, BagError, Node, walk

BROADCAST_ROWS, BROADCAST_BYTES = 1_000_000, 64 << 20


@dataclass
class Lowering:
    frames: dict[str, DataFrame]
    small: frozenset[str] = frozenset()  # stored names that hold changes
    driven: bool = True
    broadcast_rows: int = BROADCAST_ROWS
    session: object = None
    trace: list[str] = field(default_factory=list)
    _made: dict[int, DataFrame] = field(default_factory=dict)
    _small: dict[int, bool] = field(default_factory=dict)
    _alive: list[DataFrame] = field(default_factory=list)
    _uses: dict[int, int] = field(default_factory=dict)
    _counted: dict[int, DataFrame] = field(default_factory=dict)
    _rows: dict[str, int] = field(default_factory=dict)
    _lock: Lock = field(default_factory=Lock)

    # --- sizes

    def is_small(self, e: Node) -> bool:
        """Whether the driven evaluation of ``e`` reads and makes change-sized bags only (change-steered)."""
        if id(e) not in self._small:
            self._small[id(e)] = self._find_small(e)
        return self._small[id(e)]

    def _find_small(self, e: Node) -> bool:
        if e.op == "empty":
            return True
        if e.op == "stored":
            return e.arg[0] in self.small
        if e.op in ("add", "max", "product"):
            return all(map(self.is_small, e.kids))
        if e.op == "min":
            return any(map(self.is_small, e.kids))
        if e.op == "join":
            return any(map(self.is_small, e.kids)) and e.arg[0] == "equi"
        return self.is_small(e.kids[0])

    # --- whole bags

    def stored(self, e: Node) -> DataFrame:
        name = e.arg[0]
        if name not in self.frames:
            raise BagError(f"the state has no bag named {name}")
        df = bag.counted(self.frames[name])
        return df.select(*map(quoted, e.names), MULT)

    def bag(self, e: Node) -> DataFrame:
        """``e`` as a loose counted bag; shared sub-expressions are lowered once."""
        if id(e) not in self._made:
            with self._lock:
                if not self._uses:
                    self._count_uses(e)
            df = self._lower(e)
            if self._uses.get(id(e), 0) > 1 and e.op in ("monus", "min", "max", "dedup", "product", "join") and self.small and (self.driven and self.is_small(e) or not self.driven and e.op in ("monus", "min", "max")):
                df = durable(df, "shared")  # used again: a plan is a tree, so sharing has to be made here
            self._made[id(e)] = df
        return self._made[id(e)]

    def _count_uses(self, *roots: Node) -> None:
        """How often each node stands as an argument in the expressions to be lowered."""
        seen: set[int] = set()
        for root in roots:
            for n in walk(root):
                if id(n) not in seen:
                    seen.add(id(n))
                    for k in n.kids:
                        self._uses[id(k)] = self._uses.get(id(k), 0) + 1

    def bags(self, *roots: Node) -> list[DataFrame]:
        """Several expressions together, what they share lowered once."""
        self._uses = {}
        self._count_uses(*roots)
        return [self.bag(e) for e in roots]

    def exact(self, e: Node) -> DataFrame:
        df = self.bag(e)
        return df if e.op in ("monus", "min", "max", "dedup") else bag.exact(df)

    def rows(self, e: Node) -> DataFrame:
        return bag.rows(self.bag(e))

    def _empty(self, e: Node) -> DataFrame:
        session = self.session or next(iter(self.frames.values())).sparkSession
        return session.range(1).where(F.lit(False)).select(*[F.lit(None).cast(t).alias(n) for n, t in e.schema], F.col("id").alias(MULT))

    def _lower(self, e: Node) -> DataFrame:
        if e.op == "empty":
            return self._empty(e)
        if e.op == "stored":
            return self.stored(e)
        if e.op in ("monus", "min", "max"):
            return self._compare(e)
        if e.op == "dedup":
            return bag.dedup(self.bag(e.kids[0]))
        if e.op == "add":
            return self.bag(e.kids[0]).unionAll(self.bag(e.kids[1]).select(*map(quoted, e.names), MULT))
        if e.op in ("product", "join"):
            return self._combine(e, *map(self._side, e.kids))
        return self._unary(e, self.bag(e.kids[0]))

    def _side(self, e: Node) -> DataFrame:
        """An argument of a product; a small one is counted, as it may then be broadcast."""
        df = self.bag(e)
        return self.bounded(df) if self.driven and self.small and self.is_small(e) else df

    def _unary(self, e: Node, df: DataFrame) -> DataFrame:
        if e.op == "select":
            return df.where(F.expr(e.arg[0]))
        if e.op == "project":
            return df.select(*map(quoted, e.names), MULT)
        if e.op == "rename":
            return df.withColumnsRenamed(dict(e.arg))
        if e.op == "extend":
            return df.select(*map(quoted, e.kids[0].names), *[F.expr(x).cast(t).alias(n) for n, x, t in e.arg], MULT)
        if e.op == "explode":
            column, out = e.arg
            return df.select(*[quoted(n) for n in e.names[:-1]], F.explode(quoted(column)).alias(out), MULT)
        raise BagError(f"no such operator: {e.op}")

    def _combine(self, e: Node, s: DataFrame, t: DataFrame) -> DataFrame:
        if e.op == "product":
            return bag.combine(s, t, None)
        kind, on, hint = e.arg
        if kind == "theta":
            return bag.combine(s, t, F.expr(on))
        s, t = s.alias("s"), t.alias("t")
        return bag.combine(s, t, reduce(lambda a, b: a & b, [F.col(f"s.`{a}`") == F.col(f"t.`{b}`") for a, b in on]), hint)

    def _compare(self, e: Node) -> DataFrame:
        s, t = e.kids
        if self.driven and self.small:
            small = [self.is_small(k) for k in e.kids]
            if small[0] and not small[1] and e.op in ("monus", "min"):
                left = self.keep(bag.exact(self.bag(s)))
                self.trace.append(f"{e.op}: left arm drives")
                return bag.compare(e.op, left, self.probe(t, left.drop(MULT)))
            if small[1] and not small[0] and e.op == "min":
                right = self.keep(bag.exact(self.bag(t)))
                self.trace.append("min: right arm drives")
                return bag.compare(e.op, self.probe(s, right.drop(MULT)), right)
        drives = self._driver(e) if self.driven else None
        if drives is not None:
            arm, other = e.kids[drives], e.kids[1 - drives]
            kept = self.keep(bag.exact(self.bag(arm)))
            self.trace.append(f"{e.op}: {('left', 'right')[drives]} arm drives")
            found = self.probe(other, kept.drop(MULT))
            return bag.compare(e.op, *((found, kept) if drives else (kept, found)))
        return bag.compare(e.op, self.bag(s), self.bag(t))

    def _driver(self, e: Node) -> int | None:
        """The arm of a comparison to start from when none is marked small: the one with fewer rows, if the other holds a product or join that would be larger."""
        if e.op not in ("monus", "min"):
            return None
        for i in (0,) if e.op == "monus" else (0, 1):
            if any(n.op in ("product", "join") for n in walk(e.kids[1 - i])) and self.rows_bound(e.kids[i]) < self.rows_bound(e.kids[1 - i]):
                return i
        return None

    def rows_bound(self, e: Node) -> float:
        """At most so many rows, from the numbers of rows of the stored bags (file footers)."""
        if e.op == "empty":
            return 0
        if e.op == "stored":
            if e.arg[0] not in self._rows:
                self._rows[e.arg[0]] = self.frames[e.arg[0]].count()
            return self._rows[e.arg[0]]
        held = [self.rows_bound(k) for k in e.kids]
        if e.op in ("product", "join"):
            return held[0] * held[1]
        if e.op in ("add", "max"):
            return sum(held)
        return min(held) if e.op == "min" else held[0]

    # --- retrieval

    def keep(self, df: DataFrame) -> DataFrame:
        return durable(df, "kept")

    def bounded(self, df: DataFrame) -> DataFrame:
        """``df``, written once, with a broadcast hint if it has at most ``broadcast_rows`` rows."""
        if id(df) in self._counted:
            return self._counted[id(df)]
        out = self.hinted(self.keep(df))
        self._counted[id(df)] = self._counted[id(out)] = out
        self._alive.append(df)
        return out

    def hinted(self, kept: DataFrame) -> DataFrame:
        """A written bag, broadcast if it has at most ``broadcast_rows`` rows (by file footers) and its files hold at most ``BROADCAST_BYTES``."""
        light = kept._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() <= BROADCAST_BYTES
        return F.broadcast(kept) if light and rows_written(kept) <= self.broadcast_rows else kept

    def probe(self, e: Node, keys: DataFrame) -> DataFrame:
        """The tuples of ``e`` whose columns named in ``keys`` (distinct rows) occur there, loose."""
        return self._probe(e, self.bounded(keys))

    def _probe(self, e: Node, keys: DataFrame) -> DataFrame:
        if e.op == "empty":
            return self._empty(e)
        if e.op == "stored" or self.is_small(e) or not keys.columns:
            return semi(self.bag(e), keys)
        if e.op == "select":
            return self._unary(e, self._probe(e.kids[0], keys))
        if e.op == "project":
            return self._unary(e, self._probe(e.kids[0], keys))
        if e.op == "rename":
            back = {b: a for a, b in e.arg}
            return self._unary(e, self._probe(e.kids[0], keys.withColumnsRenamed(back)))
        if e.op in ("extend", "explode"):
            ours = [c for c in keys.columns if c in e.kids[0].names and not (e.op == "explode" and c == e.arg[0])]
            if not ours:
                self.trace.append(f"{e.op}: no bound column, evaluated in full")
                return semi(self.bag(e), keys)
            inner = self._probe(e.kids[0], self.bounded(keys.select(*map(quoted, ours)).distinct()) if len(ours) < len(keys.columns) else keys)
            return semi(self._unary(e, inner), keys)
        if e.op == "add":
            return self._probe(e.kids[0], keys).unionAll(self._probe(e.kids[1], keys).select(*map(quoted, e.names), MULT))
        if e.op in ("monus", "min", "max"):
            return bag.compare(e.op, self._probe(e.kids[0], keys), self._probe(e.kids[1], keys))
        if e.op == "dedup":
            return bag.dedup(self._probe(e.kids[0], keys))
        return self._probe_pair(e, keys)

    def _probe_pair(self, e: Node, keys: DataFrame) -> DataFrame:
        def side(k: Node) -> DataFrame:
            ours = [c for c in keys.columns if c in k.names]
            if not ours:
                self.trace.append(f"{e.op}: a side without bound columns is evaluated in full")
                return self.bag(k)
            return self._probe(k, self.bounded(keys.select(*map(quoted, ours)).distinct()))

        sides = together(keys.sparkSession, [lambda k=k: side(k) for k in e.kids])
        if e.op == "join" and e.arg[0] == "equi":
            return semi(self._combine(e, *sides), keys)
        # each side holds only tuples of the keys, so both are bounded by the number of keys: join them through the keys
        return self._through(e, sides, keys)

    def _through(self, e: Node, sides: list[DataFrame], keys: DataFrame) -> DataFrame:
        bound = [[c for c in keys.columns if c in k.names] for k in e.kids]
        if not all(bound):
            return semi(self._combine(e, *sides), keys)
        exact = [bag.exact(s) for s in sides]
        left = _matched(keys, exact[0], bound[0], "__s")
        both = _matched(left, exact[1], bound[1], "__t")
        out = both.select(*map(quoted, e.names), bag.times(F.col("__s"), F.col("__t")).alias(MULT))
        return out.where(F.expr(e.arg[1])) if e.op == "join" else out


def _matched(keys: DataFrame, side: DataFrame, on: list[str], mult: str) -> DataFrame:
    """``keys`` joined null-safely with the rows of ``side`` that have its columns."""
    right = side.select(*[quoted(c).alias(f"__k_{c}") for c in on], *[quoted(c) for c in bag.columns(side) if c not in on], F.col(MULT).alias(mult))
    return keys.join(right, reduce(lambda a, b: a & b, [quoted(c).eqNullSafe(quoted(f"__k_{c}")) for c in on])).drop(*[f"__k_{c}" for c in on])


def semi(df: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows of ``df`` whose columns equal a row of ``keys``, nulls included."""
    if not keys.columns:
        return df
    left, right = df.alias("l"), keys.alias("k")
    return left.join(right, reduce(lambda a, b: a & b, [F.col(f"l.`{c}`").eqNullSafe(F.col(f"k.`{c}`")) for c in keys.columns]), "left_semi")
