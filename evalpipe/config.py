"""Parameters of the methods, with the reported values where there are any and our own defaults elsewhere."""

from __future__ import annotations

from dataclasses import dataclass

SECOND = 1_000_000
HOUR = 3600 * SECOND
DAY = 24 * HOUR


@dataclass(frozen=True)
class Config:
    freshness_us: int = 90 * DAY
    ttl_buffer_us: int = 7 * DAY
    batch_size: int = 12
    backoff_base_s: float = 30.0
    backoff_factor: float = 2.0
    backoff_cap_s: float = 1800.0
    quota_backoff_s: float = 5.0
    max_attempts: int = 8
    deadline_s: float = 7200.0
    default_duration_s: float = 6 * 3600.0
    checker_tick_s: int = 60
    target_duty: float = 0.9
    top_n: int = 10
    broadcast_bytes: int = 64 << 20


DEFAULT = Config()
