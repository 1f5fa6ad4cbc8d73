"""Space and error: closed forms per method, and their inverses.  Driver arithmetic only.

KB is 1,024 bytes.  Where a printed formula contradicts its own use, the
derived value is the default and a flag gives the printed one.
"""

from __future__ import annotations

import functools
import math
from dataclasses import dataclass

#: Standard deviations of the lowest unset bit and of the longest run; errors of the averaged forms.
SIGMA_LOWEST, SIGMA_LONGEST = 1.12127, 1.87
AVERAGED_ERROR, REGISTER_ERROR, TRUNCATED_ERROR = 0.78, 1.30, 1.05
#: The load at which halving a level's ids no longer lowers its error: f(x) = f(x / 2).
MOST_LOAD = 2.6744
CRUDE_MULTIRES = 4.4
#: Published experiment: distinct ids, and its ladder of spaces in KB.
PAPER_N = 1_925_423
LADDER_KB = tuple(range(25, 251, 25))


def occupancy_stderr(n_max: float, rho: float) -> float:
    if not 0 < rho <= 12:
        raise ValueError("the load must be above 0 and at most 12")
    return math.sqrt((math.exp(rho) - rho - 1) / (rho * n_max))


def occupancy_bias(n_max: float, rho: float) -> float:
    return (math.exp(rho) - rho - 1) / (2 * n_max)


def _solve(f, lo: float, hi: float) -> float:
    """The root of an increasing function."""
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid) < 0 else (lo, mid)
    return (lo + hi) / 2


def occupancy_params(n_max: float, stderr: float | None = None, rho: float | None = None) -> int:
    """Buckets for an error or a load."""
    if rho is None:
        rho = _solve(lambda r: occupancy_stderr(n_max, r) - stderr, 1e-6, 12.0)
    return max(1, math.ceil(n_max / rho))


def multires_stderr(m: int, rho: float) -> float:
    return math.sqrt(math.exp(rho) + math.exp(rho / 2) + 2 * math.exp(rho / 4) - 4) / (2 * rho * math.sqrt(m)) if rho > 0 else math.inf


def multires_crude_stderr(bits: float) -> float:
    return CRUDE_MULTIRES / math.sqrt(bits)


def best_multires_load() -> float:
    """argmin of the level error."""
    lo, hi = 0.5, 5.0
    for _ in range(200):
        a, b = lo + (hi - lo) / 3, hi - (hi - lo) / 3
        lo, hi = (lo, b) if multires_stderr(1, a) < multires_stderr(1, b) else (a, hi)
    return (lo + hi) / 2


@dataclass(frozen=True)
class MultiresPlan:
    m: int
    levels: int
    m_last: int
    bits: int


def multires_sizes(m: int, levels: int, m_last: int) -> list[int]:
    return [m] * (levels - 1) + [m_last]


def multires_error(n: float, sizes: list[int]) -> float:
    """The standard error at n ids from the best base level: the bitmaps' from it up, and that of drawing one id in 2^base."""
    best, above = math.inf, 0.0
    for j in reversed(range(len(sizes))):
        ids = n / 2 ** min(j + 1, len(sizes) - 1)
        rho = ids / sizes[j]
        if rho > 12:
            break
        above += sizes[j] * max(math.exp(rho) - rho - 1, rho * rho / 2)  # the difference cancels at small loads
        best = min(best, 4.0**j * above + (2.0**j - 1) * n)
    return math.sqrt(best) / n if best < math.inf else math.inf


#: Planned counts lie between this share of n_max and n_max, so many to a doubling; sizes of the coarse levels, so many to a doubling.
LEAST_SHARE, COUNTS, SIZES = 1 / 256, 3, 4


def worst_multires_error(n_max: float, sizes: list[int], at_most: float = math.inf) -> float:
    """The largest error at any count up to n_max; looks no further once it passes ``at_most``."""
    worst, n = 0.0, n_max
    while n >= n_max * LEAST_SHARE and worst <= at_most:
        worst = max(worst, multires_error(n, sizes))
        n /= 2 ** (1 / COUNTS)
    return worst


@functools.cache
def plan_multires_for_space(n_max: float, bits: int, most_levels: int = 14) -> MultiresPlan:
    """Of the plans with so many bits the one whose largest error at counts up to n_max is least.

    Coarse levels only serve small counts, where few bits are enough, so a plan
    gives them little and the last level the rest; when the bits suffice for the
    last level to hold all ids well, one level is best and is a plain bitmap.
    """
    best, least = MultiresPlan(bits, 1, bits, bits), worst_multires_error(n_max, [bits])
    for levels in range(2, most_levels + 1):
        m = bits // levels
        while m >= max(32, bits >> 12):
            m_last = bits - (levels - 1) * m
            error = worst_multires_error(n_max, multires_sizes(m, levels, m_last), least)
            if error < least:
                best, least = MultiresPlan(m, levels, m_last, bits), error
            m = int(m / 2 ** (1 / SIZES))
    return best


def plan_multires(n_max: float, stderr: float) -> MultiresPlan:
    """The least bits whose plan keeps the error at most ``stderr`` at all counts up to n_max."""
    lo, hi = 32, 64
    error = lambda plan: worst_multires_error(n_max, multires_sizes(plan.m, plan.levels, plan.m_last))
    while error(plan_multires_for_space(n_max, hi)) > stderr:
        lo, hi = hi, 2 * hi
    while hi - lo > max(1, hi // 500):
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if error(plan_multires_for_space(n_max, mid)) <= stderr else (mid, hi)
    return plan_multires_for_space(n_max, hi)


def coarse_levels(n_max: float, m: int, rho_max: float = MOST_LOAD) -> int:
    """The published number of levels of m buckets when no level may be loaded beyond rho_max."""
    return max(1, 2 + math.ceil(math.log2(max(n_max / (rho_max * m), 1e-9))))


def theory_stderr(method: str, n: float = PAPER_N, **p: float) -> float:
    """The analysis's standard error of a method at its parameters."""
    if method == "occupancy":
        return occupancy_stderr(n, n / p["m"])
    if method in ("geometric_copies", "max_trail_copies"):
        return math.log(2) * (SIGMA_LOWEST if method == "geometric_copies" else SIGMA_LONGEST) / math.sqrt(p["copies"])
    if method == "geometric_averaged":
        return AVERAGED_ERROR / math.sqrt(p["slots"])
    if method == "registers":
        return REGISTER_ERROR / math.sqrt(p["slots"])
    if method == "registers_truncated":
        return TRUNCATED_ERROR / math.sqrt(p["slots"])
    if method == "min_image":
        return 1 / math.sqrt(p["copies"])
    if method == "k_min":
        return 1 / math.sqrt(p["k"])
    if method == "kth_min":
        return 1 / math.sqrt(p["slots"] * p["k"])
    if method == "zero_bucket":
        return 0.5 / math.sqrt(p["copies"])
    if method == "level_sample":  # 192 ids for each unit of the analysis
        return 1 / math.sqrt(3 * p["t"] if "t" in p else 3 * p["kept"] / 192)
    if method == "multires":
        return multires_error(n, multires_sizes(int(p["m"]), int(p["levels"]), int(p["m_last"])))
    raise ValueError(method)


#: Values kept in each sub-stream by the averaged k-th minimum of the comparison.
KTH = 3
#: A stored id or hash, and the two 64-bit coefficients of a hash function, in bits.
ID_BITS, HASH_BITS, NODE_BITS = 32, 128, 72


def space_bits(method: str, id_bits: int = ID_BITS, **p: float) -> float:
    """Bits a method is charged: hash coefficients and the bookkeeping of samples count."""
    if method == "occupancy":
        return p["m"] + HASH_BITS
    if method == "geometric_copies":
        return p["copies"] * (id_bits + HASH_BITS)
    if method == "geometric_averaged":
        return id_bits * p["slots"] + 2 * HASH_BITS
    if method in ("registers", "registers_truncated"):
        return 8 * p["slots"] + 2 * HASH_BITS
    if method == "min_image":
        return p["copies"] * (64 + HASH_BITS)
    if method in ("zero_bucket", "max_trail_copies"):
        return p["copies"] * (8 + HASH_BITS)
    if method == "k_min":
        return p["k"] * (2 * id_bits + NODE_BITS) + HASH_BITS
    if method == "kth_min":
        return p["slots"] * p["k"] * (2 * id_bits + NODE_BITS) + 2 * HASH_BITS
    if method == "level_sample":
        return p["kept"] * (id_bits + NODE_BITS) + HASH_BITS
    if method == "multires":
        return (p["levels"] - 1) * p["m"] + p["m_last"] + 2 * HASH_BITS
    raise ValueError(method)


def params_for_space(method: str, space: float, n_max: float = PAPER_N, id_bits: int = ID_BITS) -> dict[str, int]:
    """The largest parameters that ``space`` bytes pay for, for ids of ``id_bits``."""
    bits = 8 * space
    if method == "occupancy":
        return {"m": int(bits - HASH_BITS)}
    if method == "multires":
        plan = plan_multires_for_space(n_max, int(bits - 2 * HASH_BITS))
        return {"m": plan.m, "levels": plan.levels, "m_last": plan.m_last}
    unit = {
        "geometric_copies": ("copies", id_bits + HASH_BITS, 0), "geometric_averaged": ("slots", id_bits, 2 * HASH_BITS),
        "registers": ("slots", 8, 2 * HASH_BITS), "registers_truncated": ("slots", 8, 2 * HASH_BITS),
        "min_image": ("copies", 64 + HASH_BITS, 0), "zero_bucket": ("copies", 8 + HASH_BITS, 0),
        "k_min": ("k", 2 * id_bits + NODE_BITS, HASH_BITS), "level_sample": ("kept", id_bits + NODE_BITS, HASH_BITS),
    }
    if method == "kth_min":
        return {"slots": max(2, int((bits - 2 * HASH_BITS) / (KTH * (2 * id_bits + NODE_BITS)))), "k": KTH}
    name, each, fixed = unit[method]
    return {name: max(1, int((bits - fixed) / each))}


def scaled_params(method: str, kb: int, n: float, id_bits: int = ID_BITS) -> dict[str, int]:
    """The parameters at a published space, brought from the published number of ids to ``n``: the load stays, errors grow with the root."""
    scale = n / PAPER_N
    fixed = ("levels", "k")
    return {c: x if c in fixed else max(2 if c == "slots" else 1, round(x * scale)) for c, x in params_for_space(method, kb * 1024, PAPER_N, id_bits).items()}


def space_for_error(method: str, stderr: float, n_max: float = 1.5e6, id_bits: int = ID_BITS) -> float:
    """Bits for a target error."""
    if method == "occupancy":
        return occupancy_params(n_max, stderr) + HASH_BITS
    if method == "multires":
        return plan_multires(n_max, stderr).bits + 2 * HASH_BITS
    if method == "geometric_averaged":
        return id_bits * math.ceil((AVERAGED_ERROR / stderr) ** 2)
    if method in ("registers", "registers_truncated"):
        factor = REGISTER_ERROR if method == "registers" else TRUNCATED_ERROR
        slots = math.ceil((factor / stderr) ** 2)
        return register_bits(n_max, slots) * slots
    if method in ("k_min", "level_sample"):
        t = math.ceil(1 / (3 * stderr**2))
        return space_bits(method, id_bits, k=96 * t, kept=192 * t)
    raise ValueError(method)


def register_bits(n_max: float, slots: int) -> int:
    """Bits of a register that never overflows up to n_max."""
    return max(1, math.ceil(math.log2(math.ceil(math.log2(n_max / slots) + 3))))


def signature_space(t: float, log_n: float = 128, printed: bool = False) -> float:
    """Bytes of the signature sampler; the printed factor is twice the derived one."""
    return (288 if printed else 144) * t * math.log2(math.sqrt(3) * t * (log_n + 1))


def raw_sample_space(t: float, log_n: float = 128) -> float:
    """Bytes of the sampler with raw ids."""
    return 192 * t * log_n / 8


def signature_break_even(log_n: float = 128, printed: bool = False) -> tuple[float, float]:
    """(T, error) below which signatures are the smaller; above, raw ids are."""
    t = _solve(lambda x: signature_space(x, log_n, printed) - raw_sample_space(x, log_n), 1e-3, 1e9)
    return t, 1 / math.sqrt(3 * t)


def chebyshev_lower(f: float, c: float, one_sided: bool = False) -> float:
    """If the error reaches f with probability c, the standard error is at least this."""
    return f / math.sqrt(1 / c - 1) if one_sided else f * math.sqrt(c)


def space_lower_bound(stderr: float) -> float:
    """Order of bits below which no method reaches the error."""
    return 1 / stderr**2


def copies_for_failure(delta: float, factor: float = 48.0) -> int:
    """An odd number of copies whose median fails with probability at most delta."""
    n = math.ceil(factor * math.log(1 / delta))
    return n + 1 - n % 2


def ladder(n: float) -> list[tuple[int, float, float]]:
    """(KB of the published ladder, bytes at the same load for n ids, load)."""
    return [(kb, kb * 1024 * n / PAPER_N, PAPER_N / (kb * 1024 * 8)) for kb in LADDER_KB]


def fold_is_worthwhile(groups: float, m: float, rows_per_task: float) -> bool:
    """Whether map-side folding collapses rows: words of all groups are fewer than a task's rows."""
    return groups * m / 60 < rows_per_task
