"""How many partitions a re-executed reduction gets.

Policies never change results, only plans.  ``next`` is called right before a reduction is planned;
``observed`` holds one entry for each earlier execution.
"""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class Observation:
    n: int
    seconds: float
    input_bytes: int
    written_bytes: int


class Policy:
    observes = False  # whether run times are needed, so that each round has to be executed on its own

    def next(self, iteration: int, observed: list[Observation], n_input: int, input_bytes: int, written_bytes: int) -> int | None:
        """Partition count; None leaves it to the session and adaptive execution."""
        raise NotImplementedError


@dataclass(frozen=True)
class Static(Policy):
    """One count set by the user everywhere."""

    n: int | None

    def next(self, iteration, observed, n_input, input_bytes, written_bytes):
        return self.n


@dataclass(frozen=True)
class Fixed(Policy):
    """Replay of a count found in earlier runs, whatever the input partitioning."""

    n_reduce: int

    def next(self, iteration, observed, n_input, input_bytes, written_bytes):
        return self.n_reduce


@dataclass(frozen=True)
class LearnedEqual(Policy):
    """For equal stages: try each candidate once, then keep the fastest."""

    candidates: tuple[int, ...]
    observes = True

    def next(self, iteration, observed, n_input, input_bytes, written_bytes):
        if len(observed) < len(self.candidates):
            return self.candidates[len(observed)]
        return min(observed, key=lambda o: (o.seconds, o.n)).n


@dataclass(frozen=True)
class ElasticSimilar(Policy):
    """For similar stages: first count from the selectivity, later ones in proportion to what is written."""

    cores: int
    floor_later: int = 1
    most: int = 100_000
    target_bytes: int | None = None  # upper bound of a partition's size at scale

    def next(self, iteration, observed, n_input, input_bytes, written_bytes):
        if not observed:
            n = first_partitions(n_input, input_bytes, written_bytes, self.cores)
        else:
            n = next_partitions(observed[0].n, observed[0].written_bytes, written_bytes, self.floor_later)
        if self.target_bytes:
            n = max(n, math.ceil(written_bytes / self.target_bytes))
        return min(n, self.most)


class Aqe(Static):
    """Leave it to adaptive coalescing."""

    def __init__(self) -> None:
        super().__init__(None)


def first_partitions(p_in: int, i1: float, w1: float, cores: int) -> int:
    """Input partitions over selectivity, where selectivity is input over shuffle write; at least the cores."""
    if i1 <= 0:
        return max(p_in, cores)
    return max(math.ceil(p_in * w1 / i1), cores)


def next_partitions(n1: int, w1: float, wk: float, floor: int = 1) -> int:
    """In proportion to the shuffle write of the first iteration."""
    if w1 <= 0:
        return max(floor, 1)
    return max(math.ceil(n1 * wk / w1), floor)
