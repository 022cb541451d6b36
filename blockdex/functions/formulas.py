"""Closed cost and accuracy formulas: sampling, caches, disk, updates, collisions.

All are plain functions of numbers, evaluated on the driver; tables of them are one
row a configuration."""

from __future__ import annotations

from math import ceil, erfc, exp, expm1, floor, lgamma, log, sqrt


def sample_exponent(a: float, form: str = "main", k: int = 2000, s: int = 1) -> float:
    """Decay rate of the chance that a block exceeds a times its ideal size."""
    if a <= 1:
        raise ValueError("a must exceed 1")
    if form == "main":
        return a - log(a) - 1
    return a * (k - 1) / k - 1 - log(a) - log(s) / s


def failure_bound(n: float, k: int, a: float, s: int, form: str = "main") -> float:
    """Bound on the probability that some block exceeds a * n / k with s samples a splitter."""
    if form in ("main", "finite"):
        return n * exp(-s * sample_exponent(a, form, k, s))
    # the chance that fewer than s of s * k samples fall in a stretch of a / k of all places
    m, p, tail = s * k, a / k, 0.0
    for j in range(s):
        tail += exp(lgamma(m + 1) - lgamma(j + 1) - lgamma(m - j + 1) + j * log(p) + (m - j) * log(1 - p))
    return n * tail


def plan_sample(n: float, k: int, a: float = 1.5, delta: float = 1e-10, form: str = "main") -> int:
    """Least s with failure_bound <= delta, by doubling and halving."""
    hi = 1
    while failure_bound(n, k, a, hi, form) > delta:
        hi *= 2
    lo = hi // 2
    while lo + 1 < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if failure_bound(n, k, a, mid, form) <= delta else (mid, hi)
    return hi


def blocks_for(n: int, n_docs: int, ratio: float = 5) -> int:
    """Number of blocks when an ideal block holds n_docs / ratio occurrences."""
    return max(1, round(n * ratio / max(1, n_docs)))


def cache_misses(n: float, k: float, c: float, levels: int = 1) -> float:
    """Expected misses of appending n occurrences to k lists through a tree of ``levels``."""
    return levels * n * max(0.0, 1 - c / k ** (1 / levels))


def accumulation_cost(n: float, k: float, c: float, levels: int, hit: float = 2, miss: float = 8) -> float:
    m = cache_misses(n, k, c, levels)
    return m * miss + (levels * n - m) * hit


def best_levels(k: float, c: float, hit: float = 2, miss: float = 8, most: int = 8) -> int:
    return min(range(1, most + 1), key=lambda x: accumulation_cost(1, k, c, x, hit, miss))


def levels_by_log(k: float, c: float) -> int:
    return max(1, ceil(log(k) / log(c)))


def two_level_speedup(k: float, c: float, m: float) -> float:
    """Gain of two levels when a miss costs m hits: m / 2 less what one level hits by luck."""
    return m / 2 - c / k * (m - 1) / 2


def zipf_hit_ratio(c: int, n: int, alpha: float) -> float:
    """Share of accesses to the c most frequent of n lists."""
    if alpha == 1:
        return log(c) / log(n)
    return (c ** (1 - alpha) - 1) / (n ** (1 - alpha) - 1)


def harmonic(n: int, alpha: float = 1.0) -> float:
    return sum(i**-alpha for i in range(1, n + 1))


def expected_collisions(v: float, bits: int) -> float:
    return v * (v - 1) / (2 * 2.0**bits)


def max_vocabulary(bits: int) -> float:
    """Words below which less than one collision is expected."""
    return (1 + sqrt(8 * 2.0**bits)) / 2


def capture_probability(omega: float, i: int, s: int, exact: bool = True) -> float:
    """Chance that the word of rank i is among s sampled occurrences."""
    return 1 - (1 - omega / i) ** s if exact else -expm1(-omega * s / i)


def refine_sample_size(f: int, omega: float) -> int:
    return ceil(5 * f / omega)


def zipf_entropy(k: int) -> float:
    """Bits a word of an ideal coder under Zipf's law over k ranks."""
    w = 1 / harmonic(k)
    return sum(w / i * log(i / w, 2) for i in range(1, k + 1))


def zipf_space(k: int, c: float = 1.0) -> float:
    """Bits a word of a code with c * log2(rank) bits."""
    w = 1 / harmonic(k)
    return c * sum(w / i * log(i, 2) for i in range(1, k + 1))


def mtf_space_bound(k: int, c: float = 1.0) -> float:
    """Bound for ranks by last use instead of by frequency: each rank is over-estimated by less than 1 / omega on average."""
    w = 1 / harmonic(k)
    return c * sum(w / i * log(i + 1 / w, 2) for i in range(1, k + 1))


def disk_cost(kind: str, text: float, index: float, rate: float, seek: float, memory: float, k: int = 2000, in_situ: bool = True) -> dict[str, float]:
    """Seconds of reading, writing and seeking of one build (sizes in MB, rate in MB/s, seek in s).

    merge: runs are written, read and written again, and once more unless freed in place;
    in_place: every run writes its part of every block once."""
    runs = ceil(index / memory)
    if kind == "merge":
        moved = index * (5 if in_situ else 3)
        seeks = runs * runs
    else:
        moved, seeks = index, k * runs
    return {"transfer_s": (text + moved) / rate, "seek_s": seeks * seek, "total_s": (text + moved) / rate + seeks * seek}


def flush_gain(m: float, f: float, t: float) -> float:
    """Seeks of full flushing over those of partial flushing, when all blocks are m times as many
    as the large ones, small blocks fill f of the memory a run and are flushed when they fill t."""
    waits = floor(t / f)
    return (2 - t) / 2 * (1 + waits) / (1 + waits / m)


def flush_gain_bound(m: float, f: float) -> float:
    """Lower bound of ``flush_gain`` for t well above f."""
    return (m + f * m) / (2 * (1 + f * m))


#: Random and equidistant seek times in ms by file size in MB, as read from a table with shifted cells.
SEEK_MS = {100: (1.5, 0.8), 1_000: (5.2, 4.7), 10_000: (11.1, 5.6), 100_000: (14.5, 6.2)}


def seek_ms(size_mb: float, kind: int = 0) -> float:
    """Seek time at a file size, linear in its logarithm between the table's points."""
    xs = sorted(SEEK_MS)
    if size_mb <= xs[0]:
        return SEEK_MS[xs[0]][kind]
    for a, b in zip(xs, xs[1:]):
        if size_mb <= b:
            t = (log(size_mb) - log(a)) / (log(b) - log(a))
            return SEEK_MS[a][kind] * (1 - t) + SEEK_MS[b][kind] * t
    return SEEK_MS[xs[-1]][kind]


def run_failure(r: float, m: int, mu: float, sigma: float) -> float:
    """Chance that m neighbouring blocks together exceed their reserves."""
    z = (-2 * r - m * mu) / (sigma * sqrt(2 * m))
    return 0.5 * erfc(-z)


def propagation_failure(k: int, r: float, mu: float, sigma: float, weighted: bool = True) -> float:
    """Union bound over all runs of neighbours (weighted), or the plain sum of the chances."""
    return sum((k - m + 1 if weighted else 1) * run_failure(r, m, mu, sigma) for m in range(1, k + 1))


def rebuild_count(c: float, growth: float = 1.5) -> int:
    return floor(log(c + 1) / log(growth) + 1e-12)


def remerge_count(c: float, n: float, memory: float) -> int:
    return floor(c * n / memory)


def update_cost(n: float, memory: float, c: float, k: int, rate: float, seek: float) -> dict[str, float]:
    """Seconds of adding c * n to an index of n (sizes in MB): whole merges, and appending to blocks."""
    steps = c * n / memory
    remerge = steps * (memory + 2 * n) / rate
    append = c * n / rate
    seeks = steps * k * seek
    rebuilds = sum(2 * n * 1.5**i / rate for i in range(1, rebuild_count(c) + 1))
    return {"remerge_s": remerge, "append_s": append, "seek_s": seeks, "rebuild_s": rebuilds, "block_s": append + seeks + rebuilds}
