"""Closed forms for collisions, success and memory, as numbers; the same arithmetic runs on Columns."""

from __future__ import annotations

import math

#: Average degree at which a 4-core appears, so cells per key without negative edges are 2 / CORE_DEGREE.
CORE_DEGREE = 5.14
#: Cells per key that always sufficed with half the keys negative, and the bits of a cell.
WORST_RATIO = 1.10
CELL_BITS = 2


def expect_simple(p, q, n):
    """Bound of collisions of p positive with q negative keys when edges only meet directly."""
    return 2 * p * q / (n * (n - 1))


def clear_simple(p, q, n):
    """Probability of none of them."""
    return math.exp(-2 * p * q / n**2)


def implied_edges(q, n, v=None):
    """Node pairs joined by chains of negative edges through v nodes, or of any length from 3 nodes on (needs n > 2q)."""
    if v is not None:
        return 2 ** (v - 2) * q ** (v - 1) / n ** (v - 2)
    if n <= 2 * q:
        raise ValueError("n must exceed twice the negative keys: a giant negative component appears")
    return 2 * q * q / (n - 2 * q)


def expect_general(p, q, n):
    """Bound of collisions, chains included."""
    if n <= 2 * q:
        raise ValueError("n must exceed twice the negative keys")
    return 2 * p * q / ((n - 1) * (n - 2 * q))


def clear_general(p, q, n):
    return math.exp(-expect_general(p, q, n))


def core_threshold(degree=CORE_DEGREE):
    return 2 / degree


def index_bits(s, rho=WORST_RATIO):
    """Bits a key of the index of s sets."""
    return CELL_BITS * rho * max(1, math.ceil(math.log2(s)))


def bloom_bits(method, m, s, cap=10):
    """Bits a key at which a Bloom baseline errs on fewer than cap of m keys: 1.44 log2 of what may wrongly answer over cap / m."""
    share = cap / m
    if method == "code":
        w = math.ceil(math.log2(s))
        return w / 2 * math.log2(math.e) * math.log2(w / 2 / share)
    return math.log2(math.e) * math.log2((s - 1) / share)


def reads_per_query(method, s, k=1):
    """Memory words that one query touches."""
    w = max(1, math.ceil(math.log2(s)))
    return {"pair": 2, "planes": 2 * w, "interleaved": 2, "ladder": 2, "bloom_set": k * s, "bloom_code": k * w, "bloom_offset": k}[method]
