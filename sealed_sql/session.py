"""The client's façade: plain SQL in, plaintext DataFrame out."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.keys import KeyRing
from .operators.client import Runner
from .plans.cost import CostModel
from .plans.designer import CONFIGS, Candidate, Config, Planner, with_subqueries
from .plans.frontend import to_ir
from .plans.ir import Node
from .plans.split import Stats, stored


class SealedSession:
    """Plans and runs queries over an encrypted database; holds the keys."""

    def __init__(self, spark: SparkSession, db, keys: KeyRing, stats: Stats, exchange: str, model: CostModel | None = None, config: Config = CONFIGS["full"]):
        self.spark, self.db, self.keys, self.stats, self.exchange, self.config = spark, db, keys, stats, exchange, config
        self.planner = Planner(stats, model or CostModel(), config, db.rows_per_ct)
        self.last: Runner | None = None
        self.runners: list[Runner] = []  # of the last query: one per scalar sub-query, and its own

    def _scalars(self, nested: list[Node], designed: list[Candidate] | None = None) -> list:
        values: list = []
        for k, n in enumerate(nested):
            plan = with_subqueries(n, values)
            best = self.planner.again(plan, designed[k], self.db.items) if designed else self.planner.best(plan, stored(self.db.items))
            row = self._run(best, plan).first()
            values.append(row[0] if row else None)
        return values

    def _run(self, c: Candidate, plan: Node) -> DataFrame:
        self.last = Runner(self.spark, self.db, self.keys, self.exchange)
        self.runners.append(self.last)
        df = self.last.run(c.plan)
        return df.select(*[F.col(f"a{i}").alias(name) for i, name, _ in plan.out])

    def close(self) -> None:
        """Let go of what the last query holds."""
        for r in self.runners:
            r.close()
        self.runners = []

    def plan(self, sql: str) -> tuple[Node, list[Candidate]]:
        plan, nested = to_ir(self.spark, sql)
        plan = with_subqueries(plan, self._scalars(nested)) if nested else plan
        return plan, self.planner.candidates(plan, stored(self.db.items))

    def sql(self, sql: str, choose=None) -> DataFrame:
        """Run a query over the logical tables.  ``choose``: picks among the candidate plans (the cheapest by default)."""
        self.close()
        plan, found = self.plan(sql)
        return self._run((choose or (lambda cs: min(cs, key=lambda c: c.cost)))(found), plan)

    def designed(self, sql: str, picks: list[Candidate]) -> DataFrame:
        """Run a query by the plans designed for it: those of its scalar sub-queries, and its own."""
        self.close()
        plan, nested = to_ir(self.spark, sql)
        *inner, own = picks
        plan = with_subqueries(plan, self._scalars(nested, inner)) if nested else plan
        return self._run(self.planner.again(plan, own, self.db.items), plan)

    def explain(self, sql: str) -> str:
        """The chosen plan, its items and its cost by term."""
        _, found = self.plan(sql)
        c = min(found, key=lambda x: x.cost)
        m = self.planner.model
        items = ", ".join(sorted(f"{t}.{e}:{s}" for t, e, s in c.items))
        return f"{len(found)} candidates; off {sorted(map(str, c.off))}; sums {c.agg}; items {items}; server {m.server(c.work):.3f} s, transfer {m.transfer(c.work):.3f} s, decrypt {m.decrypt(c.work):.3f} s"
