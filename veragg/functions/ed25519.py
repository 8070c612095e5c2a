"""Ed25519 signatures over the standard library, for witnesses that a third party must be able to verify.

The curve, base point and hash are those of the published standard. Points are kept in extended coordinates; base-point
multiples are tabulated once. Only surviving witnesses are signed this way, never every record."""

from __future__ import annotations

import hashlib
from functools import lru_cache

P = 2**255 - 19
ORDER = 2**252 + 27742317777372353535851937790883648493
D = -121665 * pow(121666, P - 2, P) % P
ROOT = pow(2, (P - 1) // 4, P)

Point = tuple[int, int, int, int]
NEUTRAL: Point = (0, 1, 1, 0)


def _x_of(y: int, odd: int) -> int | None:
    square = (y * y - 1) * pow(D * y * y + 1, P - 2, P) % P
    x = pow(square, (P + 3) // 8, P)
    if (x * x - square) % P:
        x = x * ROOT % P
    if (x * x - square) % P or (x == 0 and odd):
        return None
    return x if x & 1 == odd else P - x


def add(p: Point, q: Point) -> Point:
    a, b = (p[1] - p[0]) * (q[1] - q[0]) % P, (p[1] + p[0]) * (q[1] + q[0]) % P
    c, d = 2 * p[3] * q[3] * D % P, 2 * p[2] * q[2] % P
    e, f, g, h = b - a, d - c, d + c, b + a
    return e * f % P, g * h % P, f * g % P, e * h % P


def multiply(k: int, p: Point) -> Point:
    out = NEUTRAL
    while k:
        if k & 1:
            out = add(out, p)
        p, k = add(p, p), k >> 1
    return out


_Y = 4 * pow(5, P - 2, P) % P
BASE: Point = (_x_of(_Y, 0), _Y, 1, _x_of(_Y, 0) * _Y % P)


@lru_cache(maxsize=1)
def _doubles() -> list[Point]:
    out = [BASE]
    for _ in range(255):
        out.append(add(out[-1], out[-1]))
    return out


def times_base(k: int) -> Point:
    out = NEUTRAL
    for i, d in enumerate(_doubles()):
        if k >> i & 1:
            out = add(out, d)
    return out


def packed(p: Point) -> bytes:
    inverse = pow(p[2], P - 2, P)
    x, y = p[0] * inverse % P, p[1] * inverse % P
    return (y | (x & 1) << 255).to_bytes(32, "little")


def unpacked(b: bytes) -> Point | None:
    n = int.from_bytes(b, "little")
    y, odd = n & ((1 << 255) - 1), n >> 255
    x = _x_of(y, odd) if y < P else None
    return None if x is None else (x, y, 1, x * y % P)


def _number(*parts: bytes) -> int:
    return int.from_bytes(hashlib.sha512(b"".join(parts)).digest(), "little") % ORDER


def _secret(key: bytes) -> tuple[int, bytes]:
    h = hashlib.sha512(key).digest()
    a = int.from_bytes(h[:32], "little")
    return a & ~7 & ((1 << 254) - 1) | 1 << 254, h[32:]


@lru_cache(maxsize=65_536)
def public_key(key: bytes) -> bytes:
    return packed(times_base(_secret(key)[0]))


def sign(key: bytes, text: bytes) -> bytes:
    a, prefix = _secret(key)
    r = _number(prefix, text)
    first = packed(times_base(r))
    return first + ((r + _number(first, public_key(key), text) * a) % ORDER).to_bytes(32, "little")


def verify(public: bytes, text: bytes, signature: bytes) -> bool:
    if len(signature) != 64 or len(public) != 32:
        return False
    a, r, s = unpacked(public), unpacked(signature[:32]), int.from_bytes(signature[32:], "little")
    if a is None or r is None or s >= ORDER:
        return False
    left, right = times_base(s), add(r, multiply(_number(signature[:32], public, text), a))
    return not ((left[0] * right[2] - right[0] * left[2]) % P or (left[1] * right[2] - right[1] * left[2]) % P)
