"""Closed-loop replay of integrated and isolated delivery on tick counts.

Integrated delivery sees the model's quota, sends what fits, and tries the rest again soon. Isolated delivery learns of
scarcity by errors: what exceeds the capacity fails and waits exponentially. The state of a pool is the number of tasks
due by attempt and tick, bounded by the back-off cap; the recurrence runs once a pool over its ticks, in one task each.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from evalpipe.config import DEFAULT, SECOND
from evalpipe.plans.registry import query
from evalpipe.sources.traces import events_trace

SIMULATED = "rater_id string, mode string, tick long, arrived long, sent long, succeeded long, errors long, refused long, failed long, waiting long"


def replay(arrived: list[int], capacity: int, mode: str, tick_s: float, attempts: int = DEFAULT.max_attempts) -> list[tuple[int, ...]]:
    """(arrived, sent, succeeded, errors, refused, failed, waiting) of each tick, until every task has succeeded or failed.
    Each tick with tasks due ends one of them at least, and waits are bounded by the back-off cap, so this comes to an end."""
    if capacity < 1:
        raise ValueError("a replay needs a capacity of one or more")
    due: dict[int, dict[int, int]] = {}
    out, waiting, rate = [], 0, float(max(capacity, 1) * 4)
    t = -1
    while (t := t + 1) < len(arrived) or waiting:
        new = arrived[t] if t < len(arrived) else 0
        ready = due.pop(t, {})
        if new:
            ready[0] = ready.get(0, 0) + new
        waiting += new
        n = sum(ready.values())
        if mode == "integrated":
            sent = ok = min(n, capacity)
            refused, errors = n - sent, 0
        else:
            sent = min(n, int(rate))
            ok = min(sent, capacity)
            refused, errors = n - sent, sent - ok
            rate = max(1.0, ok * 1.25) if errors else min(rate * 1.25, 1e9)
        left_ok, left_sent, failed = ok, sent, 0
        for a in sorted(ready, reverse=True):  # the oldest attempts go first
            k = ready[a]
            s = min(k, left_sent)
            left_sent -= s
            done = min(s, left_ok)
            left_ok -= done
            bad = s - done
            if bad and a + 1 >= attempts:
                failed += bad
            elif bad:
                wait = min(DEFAULT.backoff_base_s * DEFAULT.backoff_factor**a, DEFAULT.backoff_cap_s)
                slot = due.setdefault(t + max(1, -int(-wait // tick_s)), {})
                slot[a + 1] = slot.get(a + 1, 0) + bad
            if k > s:
                slot = due.setdefault(t + max(1, -int(-DEFAULT.quota_backoff_s // tick_s)), {})
                slot[a] = slot.get(a, 0) + k - s
        waiting -= ok + failed
        out.append((new, sent, ok, errors, refused, failed, waiting))
    return out


def simulate(ticks: DataFrame, capacity: int, modes: tuple[str, ...] = ("integrated", "isolated"), tick_s: float = 300.0) -> DataFrame:
    """ticks: rater_id, tick, n without gaps."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("tick")
        rows = []
        for m in modes:
            for i, r in enumerate(replay(pdf["n"].tolist(), capacity, m, tick_s)):
                rows.append((pdf["rater_id"].iloc[0], m, int(pdf["tick"].iloc[0]) + i, *r))
        return pd.DataFrame(rows, columns=[c.split()[0] for c in SIMULATED.split(", ")])

    return ticks.groupBy("rater_id").applyInPandas(run, SIMULATED)


def _run(spark, sf_dir, modes: tuple[str, ...]) -> DataFrame:
    from evalpipe.operators.queueing import arrivals

    n = events_trace(spark, sf_dir).count()
    return simulate(arrivals(events_trace(spark, sf_dir), 300 * SECOND), max(1, round(n / 5 / 8640 * 1.1)), modes)


def _sum(x: DataFrame) -> DataFrame:
    return x.groupBy("rater_id", "mode").agg(*[F.sum(c).alias(c) for c in ("arrived", "sent", "succeeded", "errors", "refused", "failed")], F.max("waiting").alias("most_waiting"), F.max("tick").alias("last_tick"))


@query("sim_modes")
def sim_modes(spark, sf_dir):
    return _run(spark, sf_dir, ("integrated", "isolated"))


@query("wl_modes")
def wl_modes(spark, sf_dir):
    return _sum(_run(spark, sf_dir, ("integrated", "isolated")))


@query("base_isolated")
def base_isolated(spark, sf_dir):
    """Also stands for model servers outside the engine's management, whose capacity it can't see."""
    return _sum(_run(spark, sf_dir, ("isolated",)))
