"""Keyed noise: every draw is a pure function of its key, so that a retried or re-planned task repeats it."""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

PRIME = 2_147_483_647
TEST_PREFIX = b"test draws "


def test_secret(seed: int) -> bytes:
    """A secret under which every draw is the test-only noise of ``sql_gaussian``, which an oracle can repeat. Never private."""
    return TEST_PREFIX + str(seed).encode()


class TestDraws:
    """Stands in for a generator under a test secret: the k-th array drawn at a place is the SQL noise of seed + k over
    (place's last number, row, column)."""

    __test__ = False

    def __init__(self, seed: int, number: int):
        self.seed, self.number = seed, number

    def _uniform(self, shape, salt: int) -> np.ndarray:
        shape = (shape,) if isinstance(shape, int) else tuple(shape)
        b, c = np.indices((*shape, 1, 1)[:2]) if len(shape) < 2 else np.indices(shape)
        x = (self.number * 73856 + b * 19349 + c * 83492 + (self.seed * 26544 + salt * 97531 + 12345)) % PRIME
        x = (x * (x % 65521 + 7919)) % PRIME
        for k in (2, 3):
            x = (x * 48271 + 104729 * k) % PRIME
        return ((x + 0.5) / PRIME).reshape(shape)

    def standard_normal(self, shape=()) -> np.ndarray:
        out = np.sqrt(-2.0 * np.log(self._uniform(shape, 1))) * np.cos(2 * math.pi * self._uniform(shape, 2))
        self.seed += 1
        return out

    def laplace(self, size=()) -> np.ndarray:
        u = self._uniform(size, 1) - 0.5
        self.seed += 1
        return -np.sign(u) * np.log(1.0 - 2.0 * np.abs(u))


def frame_generator(secret: bytes, release_id: str, *place) -> np.random.Generator:
    """Counter-based generator keyed by the secret, the release and a place such as a slice number."""
    if secret.startswith(TEST_PREFIX):
        numbers, letters = [x for x in place if isinstance(x, int)], [x for x in place if isinstance(x, str) and len(x) == 1]
        side = 1 + "ab".index(letters[0]) + 10 * numbers[0] if letters else 0  # epoch and side of a training draw
        return TestDraws(int(secret[len(TEST_PREFIX) :]) + side, numbers[-1] if numbers else 0)
    key = hashlib.sha256(secret + b"\x00" + release_id.encode() + b"\x00" + repr(place).encode()).digest()
    return np.random.Generator(np.random.Philox(key=np.frombuffer(key[:16], np.uint64)))


def frame_gaussian(secret: bytes, release_id: str, t: int, shape: tuple[int, int]) -> np.ndarray:
    return frame_generator(secret, release_id, int(t)).standard_normal(shape)


def frame_laplace(secret: bytes, release_id: str, t: int, shape: tuple[int, int]) -> np.ndarray:
    return frame_generator(secret, release_id, "laplace", int(t)).laplace(size=shape)


def sql_uniform(seed: int | str, salt: int, a: str, b: str, c: str) -> str:
    """Test-only uniform in (0, 1) as integer arithmetic that Spark and DuckDB share; products stay under 2**63."""
    start = seed * 26544 + salt * 97531 + 12345 if isinstance(seed, int) else f"({seed}) * 26544 + {salt * 97531 + 12345}"
    x = f"(({a}) * 73856 + ({b}) * 19349 + ({c}) * 83492 + {start}) % {PRIME}"
    for k in (1, 2, 3):
        x = f"((({x}) * (({x}) % 65521 + {7919 * k})) % {PRIME})" if k == 1 else f"((({x}) * 48271 + {104729 * k}) % {PRIME})"
    return f"((CAST(({x}) AS DOUBLE) + CAST(0.5 AS DOUBLE)) / CAST({PRIME} AS DOUBLE))"


def sql_gaussian(seed: int | str, a: str = "t", b: str = "u", c: str = "v") -> str:
    """Test-only standard normal by the polar angle method over ``sql_uniform``."""
    a, b, c = (f"CAST({x} AS BIGINT)" for x in (a, b, c))
    return f"sqrt(CAST(-2 AS DOUBLE) * ln({sql_uniform(seed, 1, a, b, c)})) * cos(CAST({2 * math.pi!r} AS DOUBLE) * {sql_uniform(seed, 2, a, b, c)})"


def keyed_gaussian(seed: int, a: str = "t", b: str = "u", c: str = "v") -> Column:
    return F.expr(sql_gaussian(seed, a, b, c))


def sql_laplace(seed: int | str, a: str = "t", b: str = "u", c: str = "v") -> str:
    """Test-only Laplace draw of scale one over ``sql_uniform``."""
    a, b, c = (f"CAST({x} AS BIGINT)" for x in (a, b, c))
    u = f"({sql_uniform(seed, 1, a, b, c)} - CAST(0.5 AS DOUBLE))"
    return f"(-sign({u}) * ln(1.0 - 2.0 * abs({u})))"
