"""Imports every module that registers queries."""

from evalpipe.operators import archive, backoff, hosting, lifecycle, modes, quality, queueing, quota, raters, telemetry  # noqa: F401
from evalpipe.plans import basics  # noqa: F401
from evalpipe.streaming import streams  # noqa: F401 isort:skip
from evalpipe.plans import extensions  # noqa: F401 isort:skip
from evalpipe.plans.registry import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES"]
