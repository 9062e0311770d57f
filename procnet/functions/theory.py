"""Cost formulas of the model: upper bounds, the lower bound, recurrences and comparisons. n elements, s per process."""

from __future__ import annotations

import math
from collections.abc import Callable


def log_s(n: float, s: float) -> float:
    return math.log(n) / math.log(s)


def lglg(n: float, s: float) -> float:
    """log2 log_s n, at least 1 (a merge of one level costs a constant)."""
    return max(1.0, math.log2(max(1.0, log_s(n, s))))


def sort_lower_bound(n: float, s: float, exact: bool = True) -> float:
    """Least total communication of any sort: k/s processes of s inputs tell apart at most (s!)^(k/s) orders."""
    return s * math.lgamma(n + 1) / math.lgamma(s + 1) if exact else n * log_s(n, s)


def exponent(a: float, beta: float) -> float:
    """C(n^(1+beta)) = a n^beta C(n) solves to n log^u n with this u."""
    return math.log(a) / math.log(1 + beta)


U_SORT, U_MERGE = exponent(3, 0.5), exponent(2, 0.5)
#: method -> (total communication, elapsed communication, total work, elapsed work), up to constants.
BOUNDS: dict[str, tuple[Callable[[float, float], float], ...]] = {
    "four_stage": (lambda n, s: n, lambda n, s: s, lambda n, s: n * math.log2(s), lambda n, s: s * math.log2(s)),
    "network": (lambda n, s: n * math.log2(n) ** 2, lambda n, s: s * math.log2(n) ** 2, lambda n, s: n * math.log2(n) ** 2, lambda n, s: s * math.log2(n) ** 2),
    "recursive_sort_column": (lambda n, s: n * log_s(n, s) ** U_SORT, lambda n, s: s * log_s(n, s) ** U_SORT, lambda n, s: n * math.log2(s) * log_s(n, s) ** U_SORT, lambda n, s: s * math.log2(s) * log_s(n, s) ** U_SORT),
    "recursive_merge_column": (lambda n, s: n * log_s(n, s) ** U_MERGE, lambda n, s: s * log_s(n, s) ** U_SORT, lambda n, s: n * math.log2(s) * log_s(n, s) ** U_MERGE, lambda n, s: s * math.log2(s) * log_s(n, s) ** U_SORT),
    "merge_two": (lambda n, s: n, lambda n, s: s, lambda n, s: n, lambda n, s: s),
    "merge_two_recursive": (lambda n, s: n * lglg(n, s), lambda n, s: s * log_s(n, s) * lglg(n, s), lambda n, s: n * lglg(n, s), lambda n, s: s * log_s(n, s) * lglg(n, s)),
    "merge_many": (lambda n, s: n * math.log2(n / s) * lglg(n, s), lambda n, s: s * math.log2(n / s) * lglg(n, s), lambda n, s: n * math.log2(n / s) * lglg(n, s), lambda n, s: s * math.log2(n / s) * lglg(n, s)),
    "hybrid": (lambda n, s: n * math.log2(n / s) * lglg(n, s) ** 2, lambda n, s: s * log_s(n, s) ** 2 * lglg(n, s), lambda n, s: n * math.log2(n / s) * lglg(n, s) ** 2, lambda n, s: s * log_s(n, s) ** 2 * lglg(n, s)),
    "tree_sum": (lambda n, s: n * s / (s - 1), lambda n, s: s * math.ceil(log_s(n, s)), lambda n, s: n * s / (s - 1), lambda n, s: s * math.ceil(log_s(n, s))),
    "ideal_parallel": (lambda n, s: n * math.log2(n), lambda n, s: math.log2(n), lambda n, s: n * math.log2(n), lambda n, s: math.log2(n)),
    "single_process": (lambda n, s: n, lambda n, s: n, lambda n, s: n * math.log2(n), lambda n, s: n * math.log2(n)),
}
MEASURES = ("total_communication", "elapsed_communication", "total_work", "elapsed_work")


def bounds(method: str, n: float, s: float) -> dict[str, float]:
    return dict(zip(MEASURES, (f(n, s) for f in BOUNDS[method]), strict=True))


def unroll(n: float, s: float, branches: Callable[[float], float], shrink: Callable[[float], float], forcing: Callable[[float], float]) -> float:
    """C(n) = branches(n) * C(shrink(n)) + forcing(n), and C(n) = n for n <= s."""
    if n <= s:
        return n
    return branches(n) * unroll(shrink(n), s, branches, shrink, forcing) + forcing(n)


def merge_cost(n: float, s: float, feed: float = 1.0, per: float = 1.0) -> float:
    """Cost per element of the recursive merge: ``feed`` is 1 when cells get their members alone, 2 with whole segments."""
    return unroll(n, s, lambda m: feed * math.sqrt(m), math.sqrt, lambda m: per * m) / n


def columns_network(n: float) -> int:
    k = math.ceil(math.log2(n))
    return k * (k + 1) // 2


def rounds_fused(n: float, s: float) -> int:
    """Columns whose bits fit in a process's window share a round; stage m needs ceil(m / j) of them beyond the first j."""
    k, j = math.ceil(math.log2(n)), math.floor(math.log2(s))
    return 1 + sum(math.ceil(m / j) for m in range(j + 1, k + 1)) if k > j else 1


def compare(n: float, s: float) -> dict[str, float]:
    """Factors over n of the recursive sort, the merge tree, the hybrid and the network."""
    return {
        "recursive_merge_column": log_s(n, s) ** U_MERGE,
        "merge_many": math.log2(n / s) * math.log2(log_s(n, s)),
        "hybrid": math.log2(n / s) * math.log2(log_s(n, s)) ** 2,
        "network": math.log2(n) ** 2,
    }


def superadditive(sizes: list[int], n: int, s: int, cost: Callable[[float], float] | None = None) -> bool:
    """Unequal boxes, none above sqrt-sized capacity, cost no more than full ones that hold as many elements."""
    cost = cost or (lambda m: m * max(1.0, log_s(max(m, 2), s)) ** U_MERGE)
    top = max(sizes, default=1)
    return sum(cost(m) for m in sizes if m) <= math.ceil(sum(sizes) / top) * cost(top) * (1 + 1e-9)
