"""Table functions for SQL users."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql.functions import udtf


def _u(*site) -> float:
    return int(hashlib.md5(":".join(map(str, site)).encode()).hexdigest()[:13], 16) / (1 << 52)


@udtf(returnType="client int, slot int, server int")
class expand_slots:  # noqa: N801
    """expand_slots(client, servers, fanout): the client's contact slots."""

    def eval(self, client: int, p: int, r: int):
        order = sorted(range(p), key=lambda s: hashlib.md5(f"{client}:{s}".encode()).hexdigest())
        for i, s in enumerate(order):
            yield client, i // r, s


@udtf(returnType="id int, x double, y double, truth int")
class planted_mixture:  # noqa: N801
    """planted_mixture(n, seed): points around three centres with their truth."""

    def eval(self, n: int, seed: int):
        centres = [(0.0, 0.0), (6.0, 0.0), (0.0, 6.0)]
        for i in range(n):
            t = int(_u(seed, 0, i) * 3)
            r, a = math.sqrt(-2 * math.log(1 - _u(seed, 1, i))), 2 * math.pi * _u(seed, 2, i)
            yield i, centres[t][0] + r * math.cos(a), centres[t][1] + r * math.sin(a), t
