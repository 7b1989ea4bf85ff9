"""Operation counts, work and span, padding reports, live blocks: closed forms."""

from __future__ import annotations

from math import log2

from tilecurve.layout.tiling import T_MAX, T_MIN, pad_fixed, pad_pow2, pad_range
from tilecurve.multiply.recipes import RECIPES
from tilecurve.multiply.serial import live_blocks, parallel_live_blocks


def op_counts(alg: str, n: int, d: int) -> tuple[int, int]:
    """(multiplications, additions) of an n by n product with d levels over plain tiles."""
    r = RECIPES[alg]
    t = n >> d
    leaves = r.products**d
    additions = leaves * t * t * (t - 1) + sum(r.additions * (n >> (level + 1)) ** 2 * r.products**level for level in range(d))
    return leaves * t**3, additions


#: flop-times to convert one element between the canonical and the tiled order, one processor.  Model
#: parameter: set so that std8 has the published parallelism at n = 1000; the other recipes follow from it.
CONVERT = 16


def work_span(alg: str, n: int, d: int, convert: int = CONVERT) -> tuple[int, int, float]:
    """(work, span, work / span) of a whole call on n = t * 2**d, in flop-times.

    Products of a node are spawned together; the block additions of a node, the leaves and the
    conversion of the three matrices at the call boundary are serial code.
    """
    r, t = RECIPES[alg], n >> d
    boundary = 3 * n * n * convert
    work = span = 2 * t**3 - t * t
    for level in range(d - 1, -1, -1):
        adds = r.additions * (n >> (level + 1)) ** 2
        work, span = r.products * work + adds, span + adds
    return work + boundary, span + boundary, (work + boundary) / (span + boundary)


def critical_path(alg: str, n: int, d: int) -> float:
    """Span with every addition of a block spread over its elements: the depth that the recipe itself imposes."""
    stages = {"std8": 1, "fast18": 1 + 3, "fast15": 3 + 4}[alg]
    return 2.0 * (n >> d) ** 3 + sum(stages * log2(max(2, (n >> (level + 1)) ** 2)) for level in range(d))


def padded(policy: str, m: int, t_min: int = T_MIN, t_max: int = T_MAX, fixed: int = 32) -> int:
    return {"range": lambda: pad_range(m, t_min, t_max), "fixed": lambda: pad_fixed(m, fixed), "pow2": lambda: pad_pow2(m)}[policy]()


def pad_ratio(policy: str, m: int) -> float:
    """Padding as a part of the padded size."""
    p = padded(policy, m)
    return (p - m) / p


def temporaries() -> dict[str, int]:
    return {"serial": live_blocks()[2], "parallel": parallel_live_blocks()}
