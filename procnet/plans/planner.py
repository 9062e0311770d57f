"""Chooses a method and its parameters from n, the limits and the payload."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..functions.keys import Ids, Keys
from ..operators.four_stage import sort_four_stage
from ..operators.recursive import levels, sort_recursive
from .limits import Limits, cube_root


@dataclass(frozen=True)
class Plan:
    method: str  # one_process, four_stage or recursive
    p: int
    levels: int
    grouping: str | None
    carry: str


def plan(n: int, limits: Limits, key_bytes: int = 16, payload_bytes: int = 0) -> Plan:
    """Four stages up to n = s^(3/2); small intervals are packed when a block is worth more than one; a wide payload is joined late."""
    p = cube_root(n)
    carry = "late" if payload_bytes > 2 * key_bytes else "inline"
    grouping = "blocked" if limits.b > max(1, p) or p * p > 4096 else None
    if n <= limits.s:
        return Plan("one_process", p, 0, None, carry)
    if p * p <= limits.slack * limits.s:
        return Plan("four_stage", p, 1, grouping, carry)
    return Plan("recursive", p, levels(n, limits.s), None, carry)


def sort(df: DataFrame, keys: Keys, id: Ids, limits: Limits, payload_bytes: int = 0) -> DataFrame:  # noqa: A002
    n = df.count()
    chosen = plan(n, limits, payload_bytes=payload_bytes)
    if chosen.method == "recursive":
        return sort_recursive(df, keys, id, limits)
    return sort_four_stage(df, keys, id, p=chosen.p, grouping=chosen.grouping, carry=chosen.carry, n=n, limits=limits if chosen.method == "four_stage" else None)
