"""Measures of a rule as column expressions, and what each allows a miner to prune."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from tierules.model import TieSpecError


def ratio(a: Column, b: Column) -> Column:
    return F.when(b != 0, a.cast("double") / b.cast("double"))


def conf(supp: Column, supp_lw: Column) -> Column:
    return ratio(supp, supp_lw)


def nhp(supp: Column, supp_lw: Column, heff: Column) -> Column:
    """Confidence among the edges that homophily does not explain; heff is 0 where left and right do not conflict."""
    return ratio(supp, supp_lw - heff)


def laplace(supp: Column, supp_lw: Column, k: int = 2) -> Column:
    if k <= 1:
        raise TieSpecError("k must be over 1")
    return (supp + 1).cast("double") / (supp_lw + k).cast("double")


def gain(supp: Column, supp_lw: Column, theta: float = 0.5) -> Column:
    if not 0 < theta < 1:
        raise TieSpecError("theta must lie between 0 and 1")
    return supp.cast("double") - F.lit(float(theta)) * supp_lw.cast("double")


def leverage(supp: Column, supp_lw: Column, supp_r: Column, n: int) -> Column:
    return supp.cast("double") - supp_lw.cast("double") * supp_r.cast("double") / F.lit(float(n))


def conviction(supp: Column, supp_lw: Column, supp_r: Column, n: int, inf: bool = False) -> Column:
    """Null (or infinity) where the rule has no exception."""
    whole = F.lit(float("inf") if inf else None).cast("double")
    value = F.try_divide((F.lit(float(n)) - supp_r.cast("double")) * supp_lw.cast("double"), F.lit(float(n)) * (supp_lw - supp).cast("double"))
    return F.when((supp_lw != 0) & (supp_lw == supp), whole).otherwise(value)


def lift(supp: Column, supp_lw: Column, supp_r: Column, n: int) -> Column:
    return F.try_divide(F.lit(float(n)) * supp.cast("double"), supp_lw.cast("double") * supp_r.cast("double"))


@dataclass(frozen=True)
class Metric:
    """score(row, n) from columns supp, supp_lw, heff and, if needs_r, supp_r; prunable if it can't rise on the right."""

    name: str
    score: Callable[[int], Column]
    prunable: bool
    needs_r: bool = False
    uses_homophily: bool = False


def _c(name: str) -> Column:
    return F.col(name)


NHP = Metric("nhp", lambda n: nhp(_c("supp"), _c("supp_lw"), _c("heff")), True, uses_homophily=True)
CONF = Metric("conf", lambda n: conf(_c("supp"), _c("supp_lw")), True)
LEVERAGE = Metric("leverage", lambda n: leverage(_c("supp"), _c("supp_lw"), _c("supp_r"), n), False, True)
CONVICTION = Metric("conviction", lambda n: conviction(_c("supp"), _c("supp_lw"), _c("supp_r"), n), False, True)
LIFT = Metric("lift", lambda n: lift(_c("supp"), _c("supp_lw"), _c("supp_r"), n), False, True)


def laplace_metric(k: int = 2) -> Metric:
    return Metric("laplace", lambda n: laplace(_c("supp"), _c("supp_lw"), k), True)


def gain_metric(theta: float = 0.5) -> Metric:
    return Metric("gain", lambda n: gain(_c("supp"), _c("supp_lw"), theta), True)


REGISTRY: dict[str, Metric] = {m.name: m for m in (NHP, CONF, laplace_metric(), gain_metric(), LEVERAGE, CONVICTION, LIFT)}
