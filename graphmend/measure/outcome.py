"""Outcomes of a run: done, over time, over budget."""

from __future__ import annotations

import enum


class BudgetExceeded(RuntimeError):
    """An intermediate result has more rows than its budget."""


class Outcome(enum.Enum):
    OK = "ok"
    TIMEOUT = "timeout"
    BUDGET = "budget"
