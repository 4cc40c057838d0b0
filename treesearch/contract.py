"""What a user writes: deltas of subproblems, a mergeable shared state and a sequential node solver."""

from __future__ import annotations

import json
import math
from collections.abc import Callable
from dataclasses import dataclass, field
from typing import Any, Protocol

Step = tuple[int, int, int]
INCLUDE, EXCLUDE, CUT_EDGE = 1, 2, 3


@dataclass(frozen=True)
class Delta:
    """The edits that make a subproblem from its parent; ``lb`` is a bound known so far, ``payload`` is the user's."""

    steps: tuple[Step, ...] = ()
    lb: float = -math.inf
    payload: bytes | None = None


@dataclass(frozen=True)
class Hints:
    """Read-only advice for a solver, which may ignore all of it."""

    seed: int = 0
    verbosity: int = 0
    branching: int = 2
    epsilon: float = 0.0
    deadline: float | None = None


class SharedState(Protocol):
    """Knowledge that every task copies and the driver merges; absorbing must be idempotent."""

    def absorb(self, other: Any) -> None: ...
    def assign(self, other: Any) -> None: ...
    def dump(self) -> bytes: ...
    @classmethod
    def load(cls, data: bytes) -> Any: ...


@dataclass
class Incumbent:
    """Best value (smaller is better) and its solution; ties keep the smallest solution, so merging is a semilattice."""

    value: float = math.inf
    solution: tuple | None = None

    def offer(self, value: float, solution: tuple | None) -> bool:
        better = value < self.value or (value == self.value and solution is not None and (self.solution is None or solution < self.solution))
        if better:
            self.value, self.solution = value, solution
        return better

    def absorb(self, other: Incumbent) -> None:
        self.offer(other.value, other.solution)

    def assign(self, other: Incumbent) -> None:
        self.value, self.solution = other.value, other.solution

    def dump(self) -> bytes:
        return json.dumps([None if math.isinf(self.value) else self.value, self.solution]).encode()

    @classmethod
    def load(cls, data: bytes) -> Incumbent:
        value, solution = json.loads(data)
        return cls(math.inf if value is None else value, _tuples(solution))


def _tuples(x):
    return tuple(map(_tuples, x)) if isinstance(x, list) else x


class NodeSolver(Protocol):
    """``expand`` gets the deltas from the root to an open node and returns its children; none: done with it."""

    deterministic: bool

    def expand(self, chain: list[Delta], state: Any, hints: Hints) -> list[Delta]: ...


@dataclass
class RunResult:
    state: Any
    status: str  # optimal, certified or stopped
    counters: dict[str, float]
    rounds: list[dict] = field(default_factory=list)
    closed: Any = None  # expanded positions, if asked for: a set, or a frame with ``path``

    @property
    def value(self) -> float:
        return self.state.value


class _Upwards:
    """What a solver that looks for the largest value sees of a state that keeps the smallest."""

    def __init__(self, state: Any):
        self.state = state

    @property
    def value(self) -> float:
        return -self.state.value

    def offer(self, value: float, solution: tuple | None) -> bool:
        return self.state.offer(-value, solution)


class Maximising:
    """A solver whose values are better the larger they are, and whose ``lb`` are upper bounds, for engines that look for the smallest."""

    def __init__(self, solver: Any):
        self.solver, self.deterministic = solver, getattr(solver, "deterministic", True)

    def expand(self, chain: list[Delta], state: Any, hints: Hints) -> list[Delta]:
        given = [Delta(d.steps, -d.lb, d.payload) for d in chain]
        return [Delta(d.steps, -math.inf if math.isinf(d.lb) else -d.lb, d.payload) for d in self.solver.expand(given, _Upwards(state), hints)]


def solve(engine: Any, solver: Any, root: Delta | None = None, state: Any = None, hints: Hints | None = None, sense: str = "min") -> RunResult:
    """Searches with any engine; with ``sense='max'`` values, bounds and the result are of the largest."""
    if sense not in ("min", "max"):
        raise ValueError("sense is min or max")
    result = engine.run(root or Delta(), state or Incumbent(), Maximising(solver) if sense == "max" else solver, hints)
    if sense == "max":
        result.state = _Upwards(result.state)
    return result


def assert_semilattice(cls: type, draw: Callable[[], Any], trials: int = 200) -> None:
    """Absorbing is idempotent, commutative and associative on drawn states."""
    for _ in range(trials):
        a, b, c = draw(), draw(), draw()

        def join(x, y):
            z = cls.load(x.dump())
            z.absorb(y)
            return z

        if join(join(a, b), b) != join(a, b) or join(a, b) != join(b, a) or join(join(a, b), c) != join(a, join(b, c)):
            raise AssertionError(f"{cls.__name__}.absorb is no semilattice join")
