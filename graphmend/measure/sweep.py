"""Sensitivity curves: one parameter varied, everything else fixed."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterable


def sweep(name: str, values: Iterable, fn: Callable) -> list[dict]:
    """One row per value: the value, seconds, and what fn returned (a dict)."""
    out = []
    for v in values:
        began = time.time()
        got = fn(v)
        out.append({name: v, "seconds": time.time() - began, **got})
    return out
