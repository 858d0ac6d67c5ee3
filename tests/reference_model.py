"""The sketch run one element at a time in plain Python, written apart from the expressions."""

import math

from ndv.functions import constants as C


def rank(bits: int, width: int) -> int:
    return width - bits.bit_length() + 1


def split(h: int, p: int) -> tuple[int, int]:
    return h >> (64 - p), rank(h & ((1 << (64 - p)) - 1), 64 - p)


def encode(h: int, p: int, q: int) -> int:
    index, r = split(h, q)
    return index << 7 | r << 1 | 1 if index & ((1 << (q - p)) - 1) == 0 else index << 1


def decode(code: int, p: int, q: int) -> tuple[int, int]:
    index = code >> 7 if code & 1 else code >> 1
    more = q - p
    return index >> more, (code >> 1 & 63) + more if code & 1 else rank(index & ((1 << more) - 1), more)


def varint_len(x: int) -> int:
    return max(1, -(-x.bit_length() // 7))


def list_bits(codes) -> int:
    bare = sorted(c >> 7 << 7 | 1 if c & 1 else c for c in codes)
    return 8 * sum(varint_len(b - a) for a, b in zip([0, *bare], bare, strict=False))


def bias(raw: float, p: int, k: int = 6) -> float:
    near = sorted((abs(r - raw), b) for _, r, b in C.points(p))[:k]
    return sum(b / (f + 1e-9) for f, b in near) / sum(1 / (f + 1e-9) for f, _ in near)


def dense_estimate(registers, p: int) -> float:
    m = 1 << p
    raw = C.alpha(m) * m * m / sum(2.0**-r for r in registers)
    debiased = raw - bias(raw, p) if raw <= 5 * m else raw
    zeros = registers.count(0)
    linear = m * math.log(m / zeros) if zeros else debiased
    return linear if linear <= C.threshold(p) else debiased


def run(hashes, p: int, q: int, budget: int) -> tuple[str, float]:
    """(format, estimate) after all hashes; the list is checked after every element."""
    best: dict[int, int] = {}
    registers = None
    for h in hashes:
        if registers is None:
            code = encode(h, p, q)
            index = code >> 7 if code & 1 else code >> 1
            best[index] = max(best.get(index, 0), code)
            if list_bits(best.values()) > budget:
                registers = [0] * (1 << p)
                for c in best.values():
                    i, r = decode(c, p, q)
                    registers[i] = max(registers[i], r)
        else:
            i, r = split(h, p)
            registers[i] = max(registers[i], r)
    if registers is None:
        m = 1 << q
        return "sparse", m * math.log(m / (m - len(best)))
    return "dense", dense_estimate(registers, p)
