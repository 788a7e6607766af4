"""Choice of a join method before Catalyst sees a plan: a theta join alone would compare all pairs."""
from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import central, grid, guided, tiered

#: Pairs up to which the plain product is cheapest.
FEW_PAIRS = 10_000
#: Objects from which summaries before shipping pay.
MANY_OBJECTS = 10_000_000


@dataclass(frozen=True)
class Plan:
    method: str
    g: int
    why: str


def choose_for(n_r: int, n_s: int, extent: float, eps_sp: float, cores: int = 8) -> Plan:
    if n_r * n_s <= FEW_PAIRS:
        return Plan("cartesian", 1, "few pairs")
    g = grid.suggest_g(max(n_r, n_s), extent, eps_sp, cores=cores)
    if g == 1 or extent / g < eps_sp:
        return Plan("replicated", max(1, g), "cells would be narrower than the radius")
    if max(n_r, n_s) >= MANY_OBJECTS:
        return Plan("guided", g, "raw rows are worth filtering before they are shipped")
    return Plan("tiered", g, "partitions with bands and boxes")


def choose(R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float) -> Plan:
    """One aggregate of each dataset decides."""
    rows = [d.agg(F.count(F.lit(1)).alias("n"), F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1")).first() for d in (R, S)]
    known = [r for r in rows if r.n]
    if len(known) < 2:
        return Plan("cartesian", 1, "an empty side")
    extent = max(max(r.x1 for r in known) - min(r.x0 for r in known), max(r.y1 for r in known) - min(r.y0 for r in known), 1e-9)
    return choose_for(rows[0].n, rows[1].n, extent, eps_sp, R.sparkSession.sparkContext.defaultParallelism)


def run(plan: Plan, R: DataFrame, S: DataFrame, eps_sp: float, eps_ts: float, self_mode: str | None = "ordered") -> DataFrame:
    if plan.method == "cartesian":
        return central.join_cartesian(R, S, eps_sp, eps_ts, self_mode)
    G = grid.UniformGrid.fit(plan.g, R, S)
    if plan.method == "guided":
        return guided.join(R, S, eps_sp, eps_ts, G, "signature", self_mode)
    if plan.method == "tiered" and G.side >= eps_sp:
        return tiered.join(R, S, eps_sp, eps_ts, G, "envelope", self_mode)
    return tiered.join_replicated(R, S, eps_sp, eps_ts, G, "envelope", self_mode)
