"""What a run cost: rounds, points sent and received, memory, distance evaluations, branches taken.

Counts of sent rows are sizes of sets that were really sent (a broadcast counts once for each shard
in rows_sent_total and once in rows_recv_max_shard); pool is the number of sampled rows that reached
the replay; memory_rows is the largest shard plus what it received.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = (
    "problem string, rung int, tau double, round int, phase string, rows_in bigint, rows_sent_total bigint, rows_recv_max_shard bigint, "
    "dist_evals bigint, mpc_rounds int, light bigint, heavy bigint, mass double, pool bigint, picks int, residual bigint, edges bigint, memory_rows bigint, branch string, millis bigint"
)


@dataclass
class Ledger:
    problem: str = ""
    rows: list[dict] = field(default_factory=list)
    #: Rows of the largest shard, if known.
    shard_rows: int = 0
    _at: float = field(default_factory=time.monotonic)

    def add(self, phase: str, **what) -> None:
        now = time.monotonic()
        if self.shard_rows and "rows_recv_max_shard" in what:
            what["memory_rows"] = self.shard_rows + what["rows_recv_max_shard"]
        self.rows.append({"problem": self.problem, "phase": phase, "millis": int(1000 * (now - self._at))} | what)
        self._at = now

    def total(self, name: str) -> float:
        return sum(r.get(name) or 0 for r in self.rows)

    @property
    def branches(self) -> set[str]:
        return {r["branch"] for r in self.rows if r.get("branch")}

    def frame(self, spark: SparkSession) -> DataFrame:
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        return spark.createDataFrame([tuple(r.get(n) for n in names) for r in self.rows], SCHEMA)

    def summary(self, spark: SparkSession) -> DataFrame:
        """Totals by problem, rung and phase, with their roll-ups, and the largest communication and memory of a shard."""
        from pyspark.sql import functions as F

        return self.frame(spark).rollup("problem", "rung", "phase").agg(
            F.sum("mpc_rounds").alias("mpc_rounds"), F.sum("rows_sent_total").alias("rows_sent"), F.max("rows_recv_max_shard").alias("rows_received"), F.max("memory_rows").alias("memory_rows"),
            F.max("pool").alias("pool"), F.sum("dist_evals").alias("dist_evals"),
        )
