"""Limits of a process, and the numbers of lines, sentinels and groups that follow from them."""

from __future__ import annotations

import math
from dataclasses import dataclass


def cube_root(n: int) -> int:
    """The least p with p**3 >= n, in whole numbers."""
    p = max(1, round(max(0, n) ** (1 / 3)))
    while p**3 < n:
        p += 1
    while p > 1 and (p - 1) ** 3 >= n:
        p -= 1
    return p


def square_root(n: int) -> int:
    """The least t with t**2 >= n."""
    return max(1, math.isqrt(max(0, n - 1)) + 1 if n > 1 else 1)


@dataclass(frozen=True)
class Limits:
    """s: elements that a process may read (up to ``slack`` times as many in practice); b: the least it is charged for.

    sorted_input: what a process reads arrives in order, so that its work is linear in its input.
    """

    s: int
    b: int = 1
    slack: int = 2
    sorted_input: bool = False

    def __post_init__(self) -> None:
        if self.s < 2 or self.b < 1 or self.slack < 1:
            raise ValueError("s must be at least 2, b and slack at least 1")

    @classmethod
    def from_memory(cls, bytes_: int, row_bytes: int, fraction: float = 0.5, b: int = 1) -> Limits:
        return cls(max(2, int(bytes_ * fraction / row_bytes)), b)

    @classmethod
    def from_time(cls, seconds: float, bytes_per_s: float, row_bytes: int, b: int = 1) -> Limits:
        return cls(max(2, int(seconds * bytes_per_s / row_bytes)), b)


@dataclass(frozen=True)
class Shape:
    """How a four-stage sort of n elements is cut: lines of ``line`` elements, every ``stride``-th a sentinel."""

    n: int
    line: int
    stride: int

    @classmethod
    def of(cls, n: int, p: int | None = None, stride: int | None = None, line: int | None = None) -> Shape:
        p = p or cube_root(n)
        return cls(n, line or p * p, stride or p)

    @property
    def lines(self) -> int:
        return -(-self.n // self.line) if self.n else 0

    @property
    def sentinels(self) -> int:
        """Every stride-th element of each line and the last of it."""
        full, rest = divmod(self.n, self.line)
        return full * -(-self.line // self.stride) + -(-rest // self.stride)

    def largest_bucket(self, step: int = 1) -> int:
        """No more elements lie between sentinels that are ``step`` apart: step full strides and one unfinished for each line."""
        return (step + self.lines) * self.stride
