"""Conflict-resolution functions and what optimizer rules need to know of each.

A null is a value nobody gave: it never competes, except with FIRST and LAST. "Order" is the struct of
source order and tuple id, so it is data and survives any shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

SOURCE, SOURCE_ORD, TUPLE = "source_id", "source_ord", "tuple_id"
SUBSUMED = "is_subsumed"


@dataclass(frozen=True)
class Props:
    order_insensitive: bool = True
    duplicate_insensitive: bool = True
    decomposable: str = "dist"  # dist, alg or hol
    monotone: str = ""  # "max": a larger value can only raise it; "min": the opposite
    value_set_only: bool = False  # depends on nothing but the set of values, so subsumed rows add nothing
    ignores_subsumed: bool = False
    reads_source: str = ""
    picks: bool = False  # gives one of the values that take part, and that value where all are the same


@dataclass(frozen=True)
class Resolver:
    """``build(column, order, keep)`` is an aggregate expression; ``keep`` says which rows take part."""

    name: str
    build: Callable[[str, Column, Column], Column]
    props: Props = field(default_factory=Props)
    needs: tuple[str, ...] = ()

    def over(self, column: str, order: Column | None = None, subsumption: bool = False) -> Column:
        order = F.struct(SOURCE_ORD, TUPLE) if order is None else order
        keep = ~F.col(SUBSUMED) if subsumption and self.props.ignores_subsumed else F.lit(True)
        return self.build(column, order, keep)


def _value(column: str, keep: Column) -> Column:
    return F.when(keep, F.col(column))


def _by(pick: Callable, column: str, rank: Column, keep: Column) -> Column:
    """The value whose rank is least or most among the given ones."""
    taken = keep & F.col(column).isNotNull()
    return pick(F.when(taken, F.col(column)), F.when(taken, rank))


def Max() -> Resolver:
    return Resolver("max", lambda c, o, k: F.max(_value(c, k)), Props(monotone="max", value_set_only=True, picks=True))


def Min() -> Resolver:
    return Resolver("min", lambda c, o, k: F.min(_value(c, k)), Props(monotone="min", value_set_only=True, picks=True))


_LOOSE = Props(duplicate_insensitive=False, decomposable="alg", ignores_subsumed=True)


def Sum() -> Resolver:
    return Resolver("sum", lambda c, o, k: F.sum(_value(c, k)), Props(duplicate_insensitive=False, ignores_subsumed=True))


def Count() -> Resolver:
    return Resolver("count", lambda c, o, k: F.count(_value(c, k)), Props(duplicate_insensitive=False, ignores_subsumed=True))


def Avg() -> Resolver:
    return Resolver("avg", lambda c, o, k: F.avg(_value(c, k)), _LOOSE)


def Stddev() -> Resolver:
    return Resolver("stddev", lambda c, o, k: F.stddev(_value(c, k)), _LOOSE)


def Median(approximate: bool = False) -> Resolver:
    pick = F.percentile_approx if approximate else F.percentile
    return Resolver("median", lambda c, o, k: pick(_value(c, k), F.lit(0.5)), Props(duplicate_insensitive=False, decomposable="hol", ignores_subsumed=True))


def Group(limit: int | None = None) -> Resolver:
    """All conflicting values, sorted."""

    def build(c, o, k):
        found = F.array_sort(F.collect_set(_value(c, k)))
        return F.slice(found, 1, limit) if limit else found

    return Resolver("group", build, Props(value_set_only=True))


def Shortest() -> Resolver:
    return Resolver("shortest", lambda c, o, k: _by(F.min_by, c, F.struct(F.length(c), F.col(c)), k), Props(value_set_only=True, picks=True))


def Longest() -> Resolver:
    return Resolver("longest", lambda c, o, k: _by(F.min_by, c, F.struct(-F.length(c), F.col(c)), k), Props(value_set_only=True, picks=True))


_ORDERED = Props(order_insensitive=False, ignores_subsumed=True, picks=True)


def First() -> Resolver:
    """The first row's value, be it null."""
    return Resolver("first", lambda c, o, k: F.min_by(F.when(k, F.col(c)), F.when(k, o)), _ORDERED)


def Last() -> Resolver:
    return Resolver("last", lambda c, o, k: F.max_by(F.when(k, F.col(c)), F.when(k, o)), _ORDERED)


def Coalesce() -> Resolver:
    return Resolver("coalesce", lambda c, o, k: _by(F.min_by, c, o, k), _ORDERED)


def Vote(tie: str = "lowest", recent: str | None = None, seed: int = 0) -> Resolver:
    """The commonest value of an object. Ties: lowest, order, recent (by that column) or random (by a seeded hash)."""
    ties = {
        "lowest": lambda c, o: F.col(c),
        "order": lambda c, o: o,
        "recent": lambda c, o: -F.unix_timestamp(F.col(recent).cast("timestamp")),
        "random": lambda c, o: F.xxhash64(F.col(c).cast("string"), F.lit(seed)),
    }

    def build(c, o, k):
        taken = k & F.col(c).isNotNull()
        rows = F.collect_list(F.when(taken, F.struct(F.col(c).alias("v"), ties[tie](c, o).alias("t"))))
        kinds = F.array_distinct(F.transform(rows, lambda r: r["v"]))
        ranked = F.transform(
            kinds,
            lambda v: F.struct(
                (-F.size(F.filter(rows, lambda r: r["v"] == v))).alias("n"),
                F.array_min(F.transform(F.filter(rows, lambda r: r["v"] == v), lambda r: r["t"])).alias("t"),
                v.alias("v"),
            ),
        )
        return F.array_min(ranked)["v"]

    return Resolver(f"vote_{tie}", build, Props(duplicate_insensitive=False, decomposable="hol", ignores_subsumed=True, picks=True), (recent,) if recent else ())


def Choose(source: str) -> Resolver:
    return Resolver(f"choose({source})", lambda c, o, k: _by(F.min_by, c, o, F.col(SOURCE) == source), Props(order_insensitive=False, reads_source=source, picks=True))


def MostRecent(by: str) -> Resolver:
    """The given value of the row with the latest ``by``; rows without one come last, ties go by order."""

    def build(c, o, k):
        return _by(F.min_by, c, F.struct(F.col(by).isNull(), -F.unix_micros(F.col(by).cast("timestamp")), o), F.lit(True))

    return Resolver("most_recent", build, Props(order_insensitive=False, picks=True), (by,))


def ByAttr(by: str, pick: str = "min") -> Resolver:
    """The given value of the row whose ``by`` is least or most."""
    sign = (lambda x: x) if pick == "min" else (lambda x: -x)
    return Resolver(f"by_{pick}", lambda c, o, k: _by(F.min_by, c, F.struct(F.col(by).isNull(), sign(F.col(by)), o), F.lit(True)), Props(order_insensitive=False, picks=True), (by,))


def Trust(sources: list[str]) -> Resolver:
    """The value of the first source in the list that gives one; others follow in table order."""

    def build(c, o, k):
        rank = F.coalesce(F.array_position(F.array(*map(F.lit, sources)), F.col(SOURCE)), F.lit(0))
        return _by(F.min_by, c, F.struct(F.when(rank > 0, rank).otherwise(len(sources) + 1), o), F.lit(True))

    return Resolver("trust", build, Props(order_insensitive=False, picks=True))


def WeightedVote(weights: dict[str, float]) -> Resolver:
    """The value with the largest sum of its sources' weights; ties go to the lowest value."""

    def build(c, o, k):
        weight = F.coalesce(F.create_map(*[F.lit(x) for kv in weights.items() for x in kv])[F.col(SOURCE)], F.lit(0.0))
        taken = k & F.col(c).isNotNull()
        rows = F.collect_list(F.when(taken, F.struct(F.col(c).alias("v"), weight.alias("w"))))
        kinds = F.array_distinct(F.transform(rows, lambda r: r["v"]))
        total = lambda v: F.aggregate(F.filter(rows, lambda r: r["v"] == v), F.lit(0.0), lambda a, r: a + r["w"])
        return F.array_min(F.transform(kinds, lambda v: F.struct((-total(v)).alias("n"), v.alias("v"))))["v"]

    return Resolver("weighted_vote", build, Props(duplicate_insensitive=False, decomposable="hol", ignores_subsumed=True, picks=True))


def MostComplete(present: str = "n_present") -> Resolver:
    """The value of the fullest row; ``present`` holds each row's number of given values."""
    return Resolver("most_complete", lambda c, o, k: _by(F.min_by, c, F.struct(-F.col(present), o), F.lit(True)), Props(order_insensitive=False, picks=True), (present,))


def GlobalVote(share: str) -> Resolver:
    """The value that is commonest in the whole attribute; ``share`` holds that count (see `with_global_counts`)."""
    return Resolver("global_vote", lambda c, o, k: _by(F.min_by, c, F.struct(-F.col(share), F.col(c)), F.lit(True)), Props(value_set_only=True, picks=True), (share,))


def NearestToMean(mean: str) -> Resolver:
    """The value next to the whole attribute's mean, which ``mean`` holds."""
    return Resolver("nearest_to_mean", lambda c, o, k: _by(F.min_by, c, F.struct(F.abs(F.col(c) - F.col(mean)), F.col(c)), F.lit(True)), Props(value_set_only=True, picks=True), (mean,))


REGISTRY: dict[str, Callable[..., Resolver]] = {
    "max": Max, "min": Min, "sum": Sum, "count": Count, "avg": Avg, "stddev": Stddev, "median": Median, "group": Group, "shortest": Shortest,
    "longest": Longest, "first": First, "last": Last, "coalesce": Coalesce, "vote": Vote, "choose": Choose, "most_recent": MostRecent,
    "min_by": ByAttr, "max_by": lambda by: ByAttr(by, "max"), "trust": lambda *s: Trust(list(s)), "weighted_vote": lambda *s: WeightedVote({k: float(w) for k, w in zip(s[::2], s[1::2])}),
    "most_complete": MostComplete, "global_vote": GlobalVote, "nearest_to_mean": NearestToMean,
}


def register_resolver(name: str, make: Callable[..., Resolver] | Callable[[Column], Column], props: Props | None = None) -> None:
    """A resolver of one's own: a maker of `Resolver`, or with ``props`` an aggregate expression (or an
    Arrow or pandas aggregate function) of the column. Rewrites use no more than the props declare."""
    if props is None:
        REGISTRY[name.lower()] = make
    else:
        REGISTRY[name.lower()] = lambda: Resolver(name, lambda c, o, k: make(_value(c, k)), props)


def resolver(name: str, *args) -> Resolver:
    try:
        return REGISTRY[name.lower()](*args)
    except KeyError:
        raise ValueError(f"no resolution function is called {name!r}; known: {', '.join(sorted(REGISTRY))}") from None
