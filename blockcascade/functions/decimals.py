"""Doubles as (signed digits, decimal exponent), exact to the bit, with patches for all others.

A value |x| is tried with the exponents 0 to 22 in turn: x over 10^-e is rounded to an integer of at most 31 bits,
and the first exponent whose decoding gives the bits of |x| back is taken. The verification does exactly what the
decoder does: it multiplies by 10^-e (`multiply`) or divides by 10^e (`divide`). Minus zero, infinities, NaN and all
values without a short decimal form are patches.
"""

from __future__ import annotations

import numpy as np

MAX_EXP, PATCH = 22, 23
MAX_DIGITS = 2147483647.0
FRACTION = np.array([float(f"1e-{e}") for e in range(MAX_EXP + 1)])
POWER = np.array([float(f"1e{e}") for e in range(MAX_EXP + 1)])


def special(x: np.ndarray) -> np.ndarray:
    """Minus zero, infinities and NaN."""
    return ~np.isfinite(x) | ((x == 0) & np.signbit(x))


def search(x: np.ndarray, reconstruct: str = "multiply") -> tuple[np.ndarray, np.ndarray]:
    """Signed digits (0 at patches) and exponents (PATCH at patches)."""
    digits, exps = np.zeros(len(x), np.int64), np.full(len(x), PATCH, np.int64)
    left = np.flatnonzero(~special(x))
    size = np.abs(x[left])
    with np.errstate(over="ignore", invalid="ignore"):
        for e in range(MAX_EXP + 1):
            if not len(left):
                break
            d = np.rint(size / FRACTION[e] if reconstruct == "multiply" else size * POWER[e])
            back = d * FRACTION[e] if reconstruct == "multiply" else d / POWER[e]
            hit = (back.view(np.int64) == size.view(np.int64)) & (d <= MAX_DIGITS)
            at = left[hit]
            digits[at] = np.where(np.signbit(x[at]), -d[hit], d[hit]).astype(np.int64)
            exps[at] = e
            left, size = left[~hit], size[~hit]
    return digits, exps


def restore(digits: np.ndarray, exps: np.ndarray, patches: np.ndarray, at: np.ndarray, n: int, reconstruct: str = "multiply", scalar: bool = False) -> np.ndarray:
    """Doubles from the parts; patches lie at the positions `at` and have no digits or exponent."""
    out = np.empty(n)
    plain = np.ones(n, bool)
    plain[at] = False
    if scalar:
        body = [d * FRACTION[e] if reconstruct == "multiply" else d / POWER[e] for d, e in zip(digits.tolist(), exps.tolist(), strict=True)]
        out[plain] = body
    else:
        f = digits.astype(np.float64)
        out[plain] = f * FRACTION[exps] if reconstruct == "multiply" else f / POWER[exps]
    out[at] = patches
    return out
