"""Work stealing between logical workers, and detection that too many of them idle."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window as W, functions as F

from spanforest.functions.portable import SEED, u01_value


def steal_plan(
    loads: dict[int, int], workers: int, round_: int, seed: int = SEED, share: float = 0.5, victim: str = "random", attempts: int | None = None, min_stack: int = 2
) -> tuple[list[tuple[int, int, int, int]], int]:
    """``(thief, victim, first, count)`` for each idle worker that finds a victim, and failed attempts.

    ``loads`` has a row per worker.  A stack shorter than ``min_stack`` cannot be stolen from; a victim's stack
    is cut from its bottom, ``share`` of what is left of it for each thief in turn.
    """
    left = {w: loads.get(w, 0) for w in range(1, workers + 1)}
    taken: dict[int, int] = {}
    plan, failed = [], 0
    if max(left.values()) < min_stack:  # nobody has enough: all attempts fail
        return [], (workers > 1) * sum(n == 0 for n in left.values()) * (attempts or workers)
    for thief in [w for w in left if left[w] == 0]:
        for a in range(attempts or workers):
            others = [w for w in range(1, workers + 1) if w != thief]
            if not others:
                break
            if victim == "max":
                v = max(others, key=lambda w: (left[w], -w))
            elif victim == "cycle":
                v = others[(thief + a - 1) % len(others)]
            else:
                v = others[int(u01_value("steal", round_, thief, a, seed=seed) * len(others))]
            n = int(share * left[v]) if loads.get(v, 0) else 0
            if left[v] >= min_stack and n:
                plan.append((thief, v, taken.get(v, 0), n))
                taken[v] = taken.get(v, 0) + n
                left[v] -= n
                break
            failed += 1
    return plan, failed


def apply_steal(stack: DataFrame, plan: list[tuple[int, int, int, int]], side: str = "bottom", loads: dict[int, int] | None = None, round_: int = 0) -> DataFrame:
    """Moves the planned shares of ``stack(worker, id, seq)`` to their thieves; nothing else changes.

    ``bottom`` and ``top`` rank each stack, which one task sorts; ``any`` needs no order: a hash of the entry
    says where in the victim's stack (of ``loads`` entries) it counts, so shares have the planned size on average.
    """
    if not plan:
        return stack
    spark = stack.sparkSession
    if side == "any":
        shares = [(t, v, first / loads[v], (first + n) / loads[v]) for t, v, first, n in plan]
        p = spark.createDataFrame(shares, "thief int, victim int, lo double, hi double")
        at = F.pmod(F.xxhash64("id", F.lit(round_)), F.lit(1 << 20)) / float(1 << 20)
        hit = stack.join(F.broadcast(p), (F.col("worker") == F.col("victim")) & (at >= F.col("lo")) & (at < F.col("hi")), "left")
        return hit.select(F.coalesce("thief", "worker").alias("worker"), "id", "seq")
    p = spark.createDataFrame(plan, "thief int, worker int, first long, count long")
    order = F.col("seq") if side == "bottom" else F.col("seq").desc()
    ranked = stack.withColumn("rn", F.row_number().over(W.partitionBy("worker").orderBy(order, "id")) - 1)
    hit = ranked.join(F.broadcast(p), (ranked.worker == p.worker) & (F.col("rn") >= F.col("first")) & (F.col("rn") < F.col("first") + F.col("count")), "left")
    return hit.select(F.coalesce("thief", ranked.worker).alias("worker"), "id", "seq")


@dataclass
class IdleDetector:
    """Halts a traversal when at least ``threshold`` workers stay without work for ``patience`` rounds."""

    threshold: int
    patience: int = 2
    streak: int = 0
    seen: list[int] = field(default_factory=list)

    def observe(self, sleepers: int) -> str | None:
        self.seen.append(sleepers)
        self.streak = self.streak + 1 if sleepers >= self.threshold else 0
        return f"{sleepers} workers idle for {self.streak} rounds" if self.streak >= self.patience else None
