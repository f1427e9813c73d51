"""Aggregates: what each reads of the running state, its absolute bounds, estimate and exact form.

State columns: e_* totals of what is exact, p_* of what is pending, w_* estimates in grains; n items, c cells, pos and neg sums
of positive and negative values, q squares; e_mx, e_mn, p_mx, p_mn extremes. All exact integers until the last division.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Estimates are summed in integers of this fraction, so that the order of summation doesn't matter.
GRAIN = 10_000


class UnsupportedAggregate(ValueError):
    """No state of constant size keeps it up to date; ask for the exact answer instead."""


@dataclass(frozen=True)
class Aggregate:
    """bracket() gives (lower, estimate, upper) over the state; exact() aggregates cells; empty() is the value of no cells.

    nested: brackets tighten by construction; otherwise the trace intersects them. extremes, ordered: more state is read.
    maintainable: 'self' (from old and new value alone), or 'with_children'.
    """

    name: str
    bracket: Callable[[], tuple[Column, Column, Column]]
    exact: Callable[[], Column]
    empty: Callable[[], Column] = lambda: F.lit(None).cast("double")
    nested: bool = False
    extremes: bool = False
    ordered: bool = False
    maintainable: str = "self"


def _d(x: Column) -> Column:
    return x.cast("double")


def _c(name: str) -> Column:
    return F.col(name)


def _estimate(name: str) -> Column:
    return _d(_c(f"w_{name}")) / GRAIN


def _clamped(lower: Column, x: Column, upper: Column) -> Column:
    return F.greatest(_d(lower), F.least(_d(upper), x))


def _sum_estimate() -> Column:
    return _d(_c("w_pos") + _c("w_neg")) / GRAIN


def count() -> Aggregate:
    """Data items."""

    def bracket() -> tuple[Column, Column, Column]:
        low, high = _c("e_n"), _c("e_n") + _c("p_n")
        return low, _clamped(low, _estimate("n"), high), high

    return Aggregate("count", bracket, lambda: F.sum("item_cnt").cast("decimal(38,0)"), lambda: F.lit(0).cast("decimal(38,0)"), nested=True)


def total() -> Aggregate:
    """Sum of cell values; positive and negative parts bound it."""

    def bracket() -> tuple[Column, Column, Column]:
        base = _c("e_pos") + _c("e_neg")
        low, high = base + _c("p_neg"), base + _c("p_pos")
        return low, _clamped(low, _sum_estimate(), high), high

    return Aggregate("sum", bracket, lambda: F.sum(_c("val").cast("decimal(38,0)")).cast("decimal(38,0)"), lambda: F.lit(0).cast("decimal(38,0)"), nested=True)


def mean(unit: str = "cell") -> Aggregate:
    """Average over cells, or over items, from counts and sign sums.

    The largest sum that is possible is divided by the smallest count if positive, by the largest if negative; the other side is the mirror.
    """
    k = {"cell": "c", "item": "n"}[unit]

    def bracket() -> tuple[Column, Column, Column]:
        base, few, all_ = _c("e_pos") + _c("e_neg"), F.greatest(_c(f"e_{k}"), F.lit(1).cast("decimal(38,0)")), _c(f"e_{k}") + _c(f"p_{k}")
        high, low = base + _c("p_pos"), base + _c("p_neg")
        upper = F.when(all_ > 0, F.when(high >= 0, _d(high) / _d(few)).otherwise(_d(high) / _d(all_)))
        lower = F.when(all_ > 0, F.when(low <= 0, _d(low) / _d(few)).otherwise(_d(low) / _d(all_)))
        guess = F.when(_c(f"w_{k}") != 0, _d(_c("w_pos") + _c("w_neg")) / _d(_c(f"w_{k}"))).otherwise((lower + upper) / 2)
        return lower, F.greatest(lower, F.least(upper, guess)), upper

    count_of = {"c": F.count("*"), "n": F.sum("item_cnt")}
    return Aggregate(f"avg_{unit}", bracket, lambda: _d(F.sum(_c("val").cast("decimal(38,0)"))) / _d(count_of[k]))


def mean_by_extremes(tight: bool = False) -> Aggregate:
    """Average over cells from counts, sums and extremes: the hull of the exact mean and the pending extremes, or (tight) the best mix of both."""

    def bracket() -> tuple[Column, Column, Column]:
        now = F.when(_c("e_c") > 0, _d(_c("e_pos") + _c("e_neg")) / _d(_c("e_c")))
        if tight:
            lower, upper = F.least(now, _c("low")), F.greatest(now, _c("high"))
        else:
            lower, upper = F.least(now, _d(_c("p_mn"))), F.greatest(now, _d(_c("p_mx")))
        guess = F.when(_c("w_c") != 0, _d(_c("w_pos") + _c("w_neg")) / _d(_c("w_c"))).otherwise((lower + upper) / 2)
        return lower, F.greatest(lower, F.least(upper, guess)), upper

    return Aggregate("avg_tight" if tight else "avg_extremes", bracket, lambda: _d(F.sum(_c("val").cast("decimal(38,0)"))) / _d(F.count("*")), extremes=not tight, ordered=tight, maintainable="with_children")


def maximum() -> Aggregate:
    """The lower bound is the greatest exact value, or else the least of the pending minima, valid if any cell is met."""

    def bracket() -> tuple[Column, Column, Column]:
        low, high = F.coalesce(_c("e_mx"), _c("p_mn")), F.greatest(_c("e_mx"), _c("p_mx"))
        return _d(low), (_d(low) + _d(high)) / 2, _d(high)

    return Aggregate("max", bracket, lambda: _d(F.max("val")), extremes=True, maintainable="with_children")


def minimum() -> Aggregate:
    def bracket() -> tuple[Column, Column, Column]:
        low, high = F.least(_c("e_mn"), _c("p_mn")), F.coalesce(_c("e_mn"), _c("p_mx"))
        return _d(low), (_d(low) + _d(high)) / 2, _d(high)

    return Aggregate("min", bracket, lambda: _d(F.min("val")), extremes=True, maintainable="with_children")


def exact_variance(c: Column, s: Column, q: Column) -> Column:
    """(c q - s s) / (c c) with an exact numerator; in doubles where 38 digits don't hold it."""
    wide = lambda x: x.cast("decimal(38,0)")
    numerator = F.try_subtract(F.try_multiply(wide(c), wide(q)), F.try_multiply(wide(s), wide(s)))
    rough = F.greatest(F.lit(0.0), _d(q) / _d(c) - (_d(s) / _d(c)) * (_d(s) / _d(c)))
    return F.when(c > 0, F.coalesce(_d(numerator) / (_d(c) * _d(c)), rough))


def variance(tight: bool = False, root: bool = False) -> Aggregate:
    """Population variance of cell values (root: standard deviation) from counts, sums and squares.

    tight also uses the range of possible values and the exact part's own spread.
    """

    def bracket() -> tuple[Column, Column, Column]:
        one = F.lit(1).cast("decimal(38,0)")
        all_ = _c("e_c") + _c("p_c")
        upper = F.when(all_ > 0, _d(_c("e_q") + _c("p_q")) / _d(F.greatest(_c("e_c"), one)))
        lower = F.when(all_ > 0, F.lit(0.0))
        s = _d(_c("e_pos") + _c("e_neg"))
        if tight:
            spread = _d(F.greatest(_c("e_mx"), _c("p_mx")) - F.least(_c("e_mn"), _c("p_mn")))
            upper = F.least(upper, spread * spread / 4)
            lower = F.when(all_ > 0, F.when(_c("e_c") > 0, F.greatest(F.lit(0.0), (_d(_c("e_q")) - s * s / _d(_c("e_c"))) / _d(all_))).otherwise(F.lit(0.0)))
        done = exact_variance(_c("e_c"), _c("e_pos") + _c("e_neg"), _c("e_q"))
        final = (_c("p_c") == 0) & (_c("e_c") > 0)
        lower, upper = F.when(final, done).otherwise(lower), F.when(final, done).otherwise(upper)
        m = F.when(_c("w_c") > 0, _d(_c("w_pos") + _c("w_neg")) / _d(_c("w_c")))
        guess = F.coalesce(F.when(_c("w_c") > 0, _d(_c("w_q")) / _d(_c("w_c")) - m * m), (lower + upper) / 2)
        out = (lower, F.greatest(lower, F.least(upper, guess)), upper)
        return tuple(F.sqrt(x) for x in out) if root else out  # type: ignore[return-value]

    def exact() -> Column:
        q = F.sum((_c("val").cast("decimal(19,0)") * _c("val").cast("decimal(19,0)")).cast("decimal(38,0)"))
        v = exact_variance(F.count("*"), F.sum(_c("val").cast("decimal(38,0)")), q)
        return F.sqrt(v) if root else v

    return Aggregate(("stddev" if root else "var") + ("_tight" if tight else ""), bracket, exact, extremes=tight, maintainable="with_children" if tight else "self")


def stddev(tight: bool = False) -> Aggregate:
    return variance(tight, root=True)


REGISTRY: dict[str, Callable[[], Aggregate]] = {
    "count": count,
    "sum": total,
    "avg": mean,
    "avg_item": lambda: mean("item"),
    "avg_extremes": mean_by_extremes,
    "avg_tight": lambda: mean_by_extremes(tight=True),
    "max": maximum,
    "min": minimum,
    "var": variance,
    "var_tight": lambda: variance(tight=True),
    "stddev": stddev,
}
#: Holistic functions: no state of constant size keeps them up to date.
HOLISTIC = {"median": lambda: F.percentile("val", F.lit(0.5)), "mode": lambda: F.mode("val")}


def aggregate(name: str) -> Aggregate:
    """The aggregate of a name; registered ones of your own too."""
    if name in HOLISTIC:
        raise UnsupportedAggregate(f"{name} has no bounded summary; use exact_holistic()")
    return REGISTRY[name]()


def register_summary(name: str, make: Callable[[], Aggregate]) -> None:
    """Add an aggregate over the state columns."""
    REGISTRY[name] = make


def exact_holistic(name: str) -> Column:
    """The exact aggregate of cell values for functions that no summary bounds."""
    return HOLISTIC[name]()
