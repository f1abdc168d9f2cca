"""The ledger: what a run would cost on k machines, as the model counts it. Wall time is measured elsewhere.

A superstep's rounds are the most bits on any ordered link between two machines, over the bandwidth. Local work is
held for each machine: a run's is the most steps that one machine takes in all of it, not the sum of each superstep's most.
Both are computed from counts of rows, so they don't depend on the engine.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "method string, superstep int, stage string, messages bigint, max_link_bits bigint, rounds bigint, local_ops bigint, broadcasts bigint, active bigint"
BY_MACHINE = "method string, machine int, local_ops bigint, sent_bits bigint, received_bits bigint"

Steps = dict[int, float]


@dataclass
class Ledger:
    method: str
    n: int
    m: int
    k: int
    bandwidth: int
    degree: int = 0
    track: bool = True
    rows: list[tuple] = field(default_factory=list)
    work: dict[int, Steps] = field(default_factory=dict)  # of each superstep, each machine's steps
    sent_bits: Steps = field(default_factory=dict)
    received_bits: Steps = field(default_factory=dict)

    @property
    def word(self) -> int:
        return max(1, math.ceil(math.log2(max(2, self.n))))

    def add(self, superstep: int, stage: str, *, messages: int = 0, link_bits: int = 0, rounds: int | None = None, ops: Steps | float = 0, broadcasts: int = 0, active: int = 0) -> None:
        """ops: each machine's steps, or one number that all of them take."""
        if not self.track:
            return
        if rounds is None:
            rounds = math.ceil(link_bits / self.bandwidth)
        steps = ops if isinstance(ops, dict) else dict.fromkeys(range(self.k), ops)
        held = self.work.setdefault(superstep, {})
        for machine, x in steps.items():
            held[machine] = held.get(machine, 0) + x
        self.rows.append((self.method, superstep, stage, int(messages), int(link_bits), int(rounds), math.ceil(max(steps.values(), default=0)), int(broadcasts), int(active)))

    def sent(self, superstep: int, stage: str, messages: DataFrame, words: int = 1, work: DataFrame | None = None, active: int = 0, relay: bool = False, times: int = 1) -> None:
        """Charges messages (src_home, dst_home, [n]): words each, `times` over. work: (home, ops). At most k * k rows come to the driver."""
        if not self.track:
            return
        n = F.sum("n") if "n" in messages.columns else F.count(F.lit(1))
        load = [(r["src_home"], r["dst_home"], r["n"]) for r in messages.groupBy("src_home", "dst_home").agg(n.cast("bigint").alias("n")).collect()]
        across = [x for x in load if x[0] != x[1]]
        bits = max((x for *_, x in across), default=0) * words * self.word
        ops = steps(work) if work is not None else {}
        for a, b, x in load:
            ops[a] = ops.get(a, 0) + x * times
            ops[b] = ops.get(b, 0) + x * times
        for a, b, x in across:
            self.sent_bits[a] = self.sent_bits.get(a, 0) + x * words * self.word * times
            self.received_bits[b] = self.received_bits.get(b, 0) + x * words * self.word * times
        rounds = math.ceil(bits / self.bandwidth)
        if relay:
            # dealt over all other machines: what one link carries is a machine's whole load over k - 1, there and on
            out: dict[tuple, int] = {}
            for a, b, x in across:
                out["s", a] = out.get(("s", a), 0) + x
                out["r", b] = out.get(("r", b), 0) + x
            rounds = 2 * math.ceil(max(out.values(), default=0) * words * self.word / (self.bandwidth * max(1, self.k - 1)))
        self.add(superstep, stage, messages=sum(x for *_, x in across) * times, link_bits=bits, rounds=rounds * times, ops=ops, active=active)

    def broadcast(self, superstep: int, stage: str, by_home: DataFrame, words: int = 1, active: int = 0) -> None:
        """Charges broadcasts, counted in (home, n): one round each, k steps for the sender and one for every receiver."""
        if not self.track:
            return
        counts = {r["home"]: r["n"] for r in by_home.groupBy("home").agg(F.sum("n").alias("n")).collect()}
        most, all_ = max(counts.values(), default=0), sum(counts.values())
        for i in range(self.k):
            own, bits = counts.get(i, 0), words * self.word
            self.sent_bits[i] = self.sent_bits.get(i, 0) + own * (self.k - 1) * bits
            self.received_bits[i] = self.received_bits.get(i, 0) + (all_ - own) * bits
        ops = {i: counts.get(i, 0) * self.k + all_ - counts.get(i, 0) for i in range(self.k)}
        self.add(superstep, stage, messages=all_ * (self.k - 1), link_bits=most * words * self.word, ops=ops, broadcasts=all_, active=active)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, SCHEMA)

    def by_machine(self) -> Steps:
        """Each machine's steps over the whole run."""
        return {i: sum(w.get(i, 0) for w in self.work.values()) for i in range(self.k)}

    def machines(self, spark: SparkSession) -> DataFrame:
        """(method, machine, local_ops, sent_bits, received_bits)."""
        return spark.createDataFrame([(self.method, i, math.ceil(x), int(self.sent_bits.get(i, 0)), int(self.received_bits.get(i, 0))) for i, x in self.by_machine().items()], BY_MACHINE)

    def balance(self) -> float:
        """The busiest machine's steps over the mean machine's."""
        all_ = self.by_machine()
        return max(all_.values()) * self.k / max(1, sum(all_.values()))

    def total(self) -> dict[str, int]:
        """Rounds, local work, messages, broadcasts and supersteps of the run."""
        return {
            "rounds": sum(r[5] for r in self.rows),
            "local_ops": math.ceil(max(self.by_machine().values(), default=0)),
            "messages": sum(r[3] for r in self.rows),
            "broadcasts": sum(r[7] for r in self.rows),
            "supersteps": len({r[1] for r in self.rows}),
        }


def ops(df: DataFrame, count: Column | None = None, home: str = "home") -> DataFrame:
    """Rows (home, ops): how many steps each machine takes over df."""
    return df.groupBy(home).agg((count if count is not None else F.count(F.lit(1))).alias("ops")).withColumnRenamed(home, "home")


def steps(work: DataFrame) -> Steps:
    """Rows (home, ops) as numbers on the driver: k of them."""
    return {r["home"]: float(r["ops"] or 0) for r in work.groupBy("home").agg(F.sum("ops").alias("ops")).collect()}


def sorting(held: DataFrame) -> Steps:
    """Each machine's steps to sort its rows (home, ...)."""
    n = F.col("count")
    return steps(held.groupBy("home").count().select("home", F.ceil(n * F.log2(n + 1)).alias("ops")))
