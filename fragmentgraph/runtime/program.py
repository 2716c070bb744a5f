"""What a user of the engine writes: a local solver, a local repair, and how answers are read."""

from __future__ import annotations

import pickle
from abc import ABC, abstractmethod
from dataclasses import dataclass, field

import numpy as np

from ..fragments import Fragment


@dataclass
class LocalResult:
    """State of a fragment, and the border slots that changed: ``(q, node, value)`` columns."""

    state: tuple
    q: np.ndarray
    node: np.ndarray
    value: list | np.ndarray
    touched: int = 0
    #: Work is left: take another round even without mail.
    again: bool = False

    def dump(self) -> bytes:
        return pickle.dumps(self.state, protocol=5)


@dataclass
class Answer:
    """Columns of the answer rows of one fragment."""

    columns: dict[str, np.ndarray | list] = field(default_factory=dict)


class FragmentProgram(ABC):
    """Three functions around slots.

    ``solve`` works on a fragment alone; ``absorb`` repairs its state after
    slots changed elsewhere; ``gather`` reads the owned part of the answer.
    """

    #: "min", "max", "and" (bitwise) or "latest"
    merge = "min"
    value_type = "long"
    answer_ddl = ""

    @abstractmethod
    def solve(self, query, frag: Fragment) -> LocalResult: ...

    @abstractmethod
    def absorb(self, query, frag: Fragment, state: tuple, q: np.ndarray, node: np.ndarray, value) -> LocalResult: ...

    @abstractmethod
    def gather(self, query, frag: Fragment, state: tuple) -> Answer: ...

    def slots(self, query, frag: Fragment, state: tuple) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """``q, node, value`` of all border slots, changed or not; what a fragment ships without change tracking."""
        raise NotImplementedError

    def resolve(self, query, frag: Fragment, state: tuple, q, node, value) -> LocalResult:
        """Repair by solving again from scratch; the ablation of ``absorb``."""
        return self.absorb(query, frag, state, q, node, value)
