"""Small jobs side by side."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

#: Jobs that are planned and run at one time, at most.
LANES = 6


def at_once(tasks: list[Callable]) -> list:
    """What the tasks return, in their order. Each may run jobs of its own; those of few
    walks leave most cores idle, and planning takes as long as running."""
    if len(tasks) < 2:
        return [t() for t in tasks]
    with ThreadPoolExecutor(min(len(tasks), LANES)) as pool:
        return [f.result() for f in [pool.submit(t) for t in tasks]]
