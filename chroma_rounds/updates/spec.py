"""Update functions as formulas, compiled to DataFrame expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chroma_rounds.functions.dialect import SPARK


@dataclass(frozen=True)
class Update:
    """What an update of a vertex reads, computes and activates.

    ``start``: state column -> formula over ``v`` and ``deg``. ``gather``: name -> aggregate
    over a vertex's neighbours; formulas see the own state as ``o_x``, the neighbour's as
    ``n_x``, the edge's weight ``w``, ``v`` and ``u``. ``apply``: state column -> formula
    over ``o_x``, the gathered names (null without neighbours), ``v`` and ``round``.
    ``changed``: whether neighbours get activated, over ``o_x`` and ``x``.
    All are functions of a dialect.
    """

    name: str
    start: Callable[[object], dict[str, str]]
    gather: Callable[[object], dict[str, str]]
    apply: Callable[[object], dict[str, str]]
    changed: Callable[[object], str] = field(default=lambda q: "x <> o_x")

    def activating_all(self) -> Update:
        """The same update, naming all neighbours each time."""
        return replace(self, name=f"{self.name}_all", changed=lambda q: "true")

    def state(self) -> list[str]:
        return list(self.start(SPARK))

    def reads_own(self) -> bool:
        """Whether what it gathers depends on the own state."""
        return any("o_" in e for e in self.gather(SPARK).values())

    def applied(self, own: DataFrame, pairs: DataFrame, round_: int) -> DataFrame:
        """v, new state and ``changed`` of the vertices in ``own(v, o_x)``, from ``pairs(v, u, w, n_x)`` with their neighbours."""
        names = self.state()
        got = pairs.groupBy("v").agg(*[F.expr(e).alias(n) for n, e in self.gather(SPARK).items()])
        rows = own.select("v", *[f"o_{n}" for n in names]).join(got, "v", "left").withColumn("round", F.lit(round_))
        rows = rows.select("v", *[f"o_{n}" for n in names], *[F.expr(e).alias(n) for n, e in self.apply(SPARK).items()])
        return rows.select("v", *names, F.expr(self.changed(SPARK)).alias("changed"))
