"""What a run did, and the bounds to hold it against."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass
class RunStats:
    rounds: int = 0
    seconds: float = 0.0
    nodes: int = 0  # distinct nodes kept
    firings: int = 0  # rows that joins with facts, calls and returns make, before repeats go
    facts: int = 0  # distinct base tuples matched; counted where detail is asked for
    detail: bool = False  # count facts and nodes by level too: one more pass over what was visited
    peak: int = 0  # largest frontier
    iterations: int = 0
    last_answer_iteration: int = 0
    state_arity: int = 1  # unary: a node holds one term; binary: two
    partial: bool = False  # a cap ended the run
    nodes_by_level: dict[int, int] = field(default_factory=dict)
    answers_by_iteration: dict[int, int] = field(default_factory=dict)

    @property
    def duplicate_firings(self) -> int:
        return max(0, self.firings - self.nodes)

    @property
    def idle_iterations(self) -> int:
        return sum(1 for i in range(1, self.iterations + 1) if not self.answers_by_iteration.get(i))


def _n_log_n(n: float) -> float:
    return n * math.log2(max(2.0, n))


def predict_general(nodes: int, facts: int) -> float:
    return nodes * math.log2(max(2, facts + nodes))


def predict_regular(n: int) -> float:
    return _n_log_n(n)


def predict_linear(h: int, n: int) -> float:
    return _n_log_n(h * n)


def predict_same_generation(levels: dict[int, int], people: int, parents: int) -> float:
    k = sum(levels.values())
    return k * math.log2(max(2, people + parents + k))


def predict_all_pairs(domain: int, n: int, t: int | None = None) -> float:
    """Without sharing; with component sharing where t, the smaller of domain and range, is given."""
    return domain * _n_log_n(n) if t is None else float(t * n)


def predict_nary(views: int, base: int | None = None) -> float:
    """By the tuples of the views; by those of the base relations where access is ordered."""
    return _n_log_n(views if base is None else base)


def compare_sets(a: DataFrame, b: DataFrame) -> tuple[int, int]:
    """Rows only in a, rows only in b."""
    b = b.select(*a.columns)
    return a.distinct().subtract(b).count(), b.distinct().subtract(a).count()
