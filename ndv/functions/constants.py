"""Constants of the estimators, and the calibrated tables."""

from __future__ import annotations

import json
import math
from functools import lru_cache
from importlib import resources
from pathlib import Path

import numpy as np

#: Where the tables are written. They are read by ``stored``, as the package may be a zip file on an executor.
DATA = Path(__file__).resolve().parents[1] / "data"

# fixed values
ALPHA = {16: 0.673, 32: 0.697, 64: 0.709}
PUBLISHED_THRESHOLD = {14: 11500}
GEOMETRIC = 0.39701


def alpha(m: int) -> float:
    """Normalization of the harmonic mean."""
    return ALPHA.get(m) or 0.7213 / (1 + 1.079 / m)


def alpha_integral(m: int, steps: int = 400_000) -> float:
    """The same by numeric integration, with u = t / (1 - t) mapping [0, 1) onto all u."""
    t = (np.arange(steps) + 0.5) / steps
    u = t / (1 - t)
    f = np.log2((2 + u) / (1 + u)) ** m / (1 - t) ** 2
    return 1 / (m * float(f.sum()) / steps)


def stored(name: str) -> dict | None:
    """A table of the package's data, from a folder or from within the zip that is sent to the executors."""
    file = resources.files("ndv").joinpath("data", name)
    return json.loads(file.read_text()) if file.is_file() else None


@lru_cache
def calibrated(p: int) -> dict:
    """Calibration of a precision: ``points`` of (n, raw, bias), ``threshold`` and how they were made."""
    found = stored(f"bias_p{p:02d}.json")
    if found is None:
        raise ValueError(f"there is no calibration for p={p}; wide64 needs none")
    return found


def points(p: int) -> list[tuple[float, float, float]]:
    return [tuple(x) for x in calibrated(p)["points"]]


def threshold(p: int, published: bool = True) -> float:
    """Largest linear count that is trusted more than the debiased estimate."""
    if published and p in PUBLISHED_THRESHOLD:
        return float(PUBLISHED_THRESHOLD[p])
    return float(calibrated(p)["threshold"])


def register_bits(hash_bits: int, p: int) -> int:
    """Bits of all registers: ranks 0 .. hash_bits + 1 - p each. One more than the logarithm where that is a power of two."""
    return math.ceil(math.log2(hash_bits + 2 - p)) * (1 << p)


def code_domain(p: int, p_sparse: int, exact: bool = True) -> int:
    """How many values an encoded hash can take; ``exact=False`` counts two ranks fewer, as often published."""
    ranks = 64 - p_sparse + (1 if exact else -1)
    return (1 << p) * ranks + (1 << p) * ((1 << (p_sparse - p)) - 1)
