"""Iterations driven from outside the engine: a step, and a test on a few numbers."""

from __future__ import annotations

from collections.abc import Callable
from typing import Any


class IterativeDriver:
    """Runs state = step(state) until stop(state); only what stop() reads needs to reach the driver."""

    def __init__(self, max_iter: int):
        self.max_iter, self.iterations = max_iter, 0

    def run(self, state: Any, step: Callable[[Any], Any], stop: Callable[[Any], bool]) -> Any:
        while self.iterations < self.max_iter and not stop(state):
            state = step(state)
            self.iterations += 1
        return state
