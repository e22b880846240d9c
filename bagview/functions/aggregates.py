"""Aggregates carried along with a changing view.

An aggregate is a function of k sums over the bag, each of a value per tuple times its copies; a change adds its
sums over the added and takes off those over the removed bag, all in one pass. Values are SQL text and sums
are exact (BIGINT or DECIMAL), so maintained and recomputed results are identical. Empty bag: COUNT and TOTAL 0,
the others NULL; null inputs are skipped.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace
from decimal import Decimal, getcontext
from itertools import combinations

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F

from bagview.change import ChangePair
from bagview.operators import bag
from bagview.operators.bag import quoted
from bagview.plans.ir import MULT, BagError

getcontext().prec = 60
EXACT = "decimal(38,0)"


def _sums(df: DataFrame, values: tuple[str, ...], sign: int = 1) -> list:
    return [F.sum(F.coalesce(F.expr(v).cast(EXACT), F.lit(0)) * F.col(MULT) * sign) for v in values]


def sigma(value: str, df: DataFrame) -> int:
    """Sum of ``value`` over a bag, copies counted."""
    got = bag.counted(df).agg(_sums(bag.counted(df), (value,))[0].alias("n")).first()["n"]
    return int(got or 0)


@dataclass(frozen=True)
class SumState:
    """k maintained sums and the function that makes the aggregate of them."""

    values: tuple[str, ...]
    combine: Callable[..., object]
    sums: tuple[int, ...] = ()

    def start(self, view: DataFrame) -> SumState:
        view = bag.counted(view)
        got = view.agg(*[s.alias(f"s{i}") for i, s in enumerate(_sums(view, self.values))]).first()
        return replace(self, sums=tuple(int(x or 0) for x in got))

    def advance(self, pair: ChangePair) -> SumState:
        """The state after a weakly minimal change: work on the change only, one small shuffle."""
        cols = bag.columns(pair.removed)
        both = pair.removed.select(*map(quoted, cols), (-F.col(MULT)).alias(MULT)).unionAll(pair.added.select(*map(quoted, cols), MULT))
        got = both.agg(*[s.alias(f"s{i}") for i, s in enumerate(_sums(both, self.values))]).first()
        return replace(self, sums=tuple(a + int(x or 0) for a, x in zip(self.sums, got, strict=True)))

    @property
    def value(self):
        return self.combine(*self.sums)


def count_state() -> SumState:
    return SumState(("1",), lambda n: n)


def total_state(value: str) -> SumState:
    return SumState((value,), lambda s: s)


def _present(value: str) -> str:
    return f"CASE WHEN ({value}) IS NULL THEN 0 ELSE 1 END"


def avg_state(value: str) -> SumState:
    return SumState((_present(value), value), lambda n, s: None if n == 0 else float(Decimal(s) / Decimal(n)))


def variance_state(value: str, sample: bool = True) -> SumState:
    def phi(n: int, s: int, q: int):
        if n == 0 or sample and n == 1:
            return None
        return float((Decimal(q) - Decimal(s) * s / n) / (n - 1 if sample else n))

    return SumState((_present(value), value, f"CAST(({value}) AS DECIMAL(19,0)) * ({value})"), phi)


def stdev_state(value: str, sample: bool = True) -> SumState:
    inner = variance_state(value, sample)
    return SumState(inner.values, lambda *s: None if (v := inner.combine(*s)) is None else float(Decimal(v).sqrt()))


RECOMPUTE = "recompute"


@dataclass(frozen=True)
class ExtremeState:
    """Maintained minimum (or maximum), optionally with the number of copies at it.

    A change is decided from its own extremes: additions that reach or beat the old value give it; an untouched
    old value stays; a deleted one that nothing matches is unknown, and the caller re-evaluates, unless the
    kept copies show that some of it are left.
    """

    value_sql: str
    largest: bool = False
    track_copies: bool = False
    value: object = None
    copies: int = 0
    outcome: str = "start"

    def _extreme(self, df: DataFrame) -> tuple[object, int]:
        v = F.expr(self.value_sql)
        best = df.agg((F.max if self.largest else F.min)(v).alias("m")).first()["m"]
        if best is None or not self.track_copies:
            return best, 0
        return best, int(df.where(v == F.lit(best)).agg(F.sum(MULT).alias("n")).first()["n"])

    def start(self, view: DataFrame) -> ExtremeState:
        best, copies = self._extreme(bag.counted(view))
        return replace(self, value=best, copies=copies, outcome="start")

    def advance(self, pair: ChangePair, view: Callable[[], DataFrame] | None = None) -> ExtremeState:
        """The state after a change; ``view`` (the refreshed view) is asked only where the change cannot decide."""
        gone, gone_copies = self._extreme(pair.removed)
        new, new_copies = self._extreme(pair.added)
        old = self.value
        beats = (lambda a, b: a > b) if self.largest else (lambda a, b: a < b)
        if old is None:
            return replace(self, value=new, copies=new_copies, outcome="added")
        if gone is not None and beats(gone, old):
            raise BagError("a tuple beyond the extreme was removed: the change is not weakly minimal")
        at_old = gone_copies if gone == old else 0
        if new is not None and not beats(old, new):
            copies = new_copies + (self.copies - at_old if new == old else 0)
            return replace(self, value=new, copies=copies, outcome="added")
        if gone is None or gone != old:
            return replace(self, outcome="kept")
        if self.track_copies and at_old < self.copies:
            return replace(self, copies=self.copies - at_old, outcome="copies")
        if view is None:
            return replace(self, value=None, outcome=RECOMPUTE)
        return replace(self.start(view()), outcome=RECOMPUTE)


def min_state(value: str, track_copies: bool = False) -> ExtremeState:
    return ExtremeState(value, False, track_copies)


def max_state(value: str, track_copies: bool = False) -> ExtremeState:
    return ExtremeState(value, True, track_copies)


@dataclass(frozen=True)
class GroupedSums:
    """Maintained sums per group; a group whose rows are all gone disappears."""

    keys: tuple[str, ...]
    values: dict[str, str]

    def of(self, df: DataFrame, sign: int = 1) -> DataFrame:
        df = bag.counted(df)
        sums = _sums(df, tuple(self.values.values()), sign)
        return df.groupBy(*map(quoted, self.keys)).agg((sign * F.sum(MULT)).alias("__rows"), *[s.cast(EXACT).alias(n) for n, s in zip(self.values, sums, strict=True)])

    def advance(self, state: DataFrame, pair: ChangePair) -> DataFrame:
        """One shuffle of the state's and the change's groups; only sums travel."""
        every = state.unionByName(self.of(pair.removed, -1)).unionByName(self.of(pair.added))
        total = every.groupBy(*map(quoted, self.keys)).agg(F.sum("__rows").alias("__rows"), *[F.sum(n).cast(EXACT).alias(n) for n in self.values])
        return total.where("__rows > 0")


def rollup(*keys: str) -> tuple[tuple[str, ...], ...]:
    return tuple(keys[:n] for n in range(len(keys), -1, -1))


def cube(*keys: str) -> tuple[tuple[str, ...], ...]:
    return tuple(c for n in range(len(keys), -1, -1) for c in combinations(keys, n))


@dataclass(frozen=True)
class GroupingSets:
    """Maintained sums for each grouping set, under its number; keys outside a set are null. An empty bag has no groups."""

    sets: tuple[tuple[str, ...], ...]
    values: dict[str, str]

    @property
    def _sums(self) -> GroupedSums:
        keys = dict.fromkeys(k for s in self.sets for k in s)
        return GroupedSums(("grouping_set", *keys), {n: f"`__v_{n}`" for n in self.values})

    def _spread(self, df: DataFrame) -> DataFrame:
        df = bag.counted(df)
        kinds = dict(df.dtypes)
        keys = self._sums.keys[1:]
        cell = lambda i, s: F.struct(F.lit(i).alias("grouping_set"), *[(quoted(k) if k in s else F.lit(None).cast(kinds[k])).alias(k) for k in keys])
        values = [F.expr(v).alias(f"__v_{n}") for n, v in self.values.items()]
        return df.select(MULT, *values, F.explode(F.array(*[cell(i, s) for i, s in enumerate(self.sets)])).alias("__cell")).select("__cell.*", *[f"__v_{n}" for n in self.values], MULT)

    def of(self, df: DataFrame) -> DataFrame:
        return self._sums.of(self._spread(df))

    def advance(self, state: DataFrame, pair: ChangePair) -> DataFrame:
        return self._sums.advance(state, ChangePair(self._spread(pair.removed), self._spread(pair.added)))


@dataclass(frozen=True)
class TopK:
    """The k best tuples with their copies, kept as a buffer of more; unknown only when the buffer runs short."""

    k: int
    order: tuple[str, ...]
    buffer: int

    def start(self, view: DataFrame) -> list:
        return bag.exact(bag.counted(view)).orderBy(*map(bag.ordering, self.order)).limit(self.buffer).collect()  # bounded by `buffer`

    def advance(self, held: list, pair: ChangePair, view: Callable[[], DataFrame], whole: bool = False) -> tuple[list, str]:
        """(new buffer, 'kept' or 'recompute'). ``whole``: the buffer held all tuples of the view."""
        spark = pair.removed.sparkSession
        if not held:
            return self.start(view()), RECOMPUTE
        old = spark.createDataFrame(held, pair.removed.select(*map(quoted, bag.columns(pair.removed)), MULT).schema)
        cols = bag.columns(old)
        both = bag.paired(old, pair.removed, pair.added)
        now = both.select(*map(quoted, cols), (F.greatest(F.col("__0") - F.col("__1"), F.lit(0)) + F.col("__2")).alias(MULT), F.col("__0").alias("__0")).where(F.col(MULT) > 0)
        ranked = now.orderBy(*map(bag.ordering, self.order)).limit(self.buffer + len(held)).collect()
        plain = lambda r: Row(**{c: r[c] for c in (*cols, MULT)})
        if whole or len(held) < self.buffer:
            return [plain(r) for r in ranked][: self.buffer], "kept"
        # tuples that stand after the last one that is still held may be preceded by unseen ones
        last = max((i for i, r in enumerate(ranked) if r["__0"]), default=-1)
        sure = [plain(r) for r in ranked[: last + 1]]
        return (sure[: self.buffer], "kept") if len(sure) >= self.k else (self.start(view()), RECOMPUTE)
