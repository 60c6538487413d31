"""Noise as a function of a secret key, a release and an item.

``randn`` in a lazy plan is drawn again by each action and each retry, and averaging the
draws removes the noise. A keyed hash gives every item one draw, however the plan is
partitioned or recomputed, and stays inside code generation. ``sha256`` is the default; ``md5``
exists for tests that compare with another SQL engine.
"""

from __future__ import annotations

import hashlib
import math
import random
import secrets

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def new_key() -> str:
    return secrets.token_hex(32)


def keyed_integer(key: str, tag: str, *parts: Column, mac: str = "sha256") -> Column:
    """52 bits from a hash of key, tag and parts."""
    text = F.concat_ws("|", F.lit(key), F.lit(tag), *[p.cast("string") for p in parts])
    digest = F.md5(text) if mac == "md5" else F.sha2(text, 256)
    return F.conv(F.substring(digest, 1, 13), 16, 10).cast("bigint")


def keyed_uniform(key: str, tag: str, *parts: Column, mac: str = "sha256") -> Column:
    """Uniform in the open interval from 0 to 1."""
    return (keyed_integer(key, tag, *parts, mac=mac) + 1) / F.lit(float(2**52 + 1))


def keyed_gaussian(item: Column, key: str, release_id: str, sigma: float, mac: str = "sha256") -> Column:
    """Normal noise by Box and Muller; reaches 8.4 deviations, beyond all thresholds in use."""
    u1 = keyed_uniform(key, f"{release_id}|1", item, mac=mac)
    u2 = keyed_uniform(key, f"{release_id}|2", item, mac=mac)
    return F.lit(float(sigma)) * F.sqrt(-2 * F.log(u1)) * F.cos(2 * math.pi * u2)


def keyed_laplace(item: Column, key: str, release_id: str, scale: float, mac: str = "sha256") -> Column:
    """Laplace noise by its inverse distribution function."""
    u = keyed_uniform(key, f"{release_id}|1", item, mac=mac) - 0.5
    return F.lit(-float(scale)) * F.signum(u) * F.log(1 - 2 * F.abs(u))


def discrete_gaussian(key: str, release_id: str, sigma: float):
    """Pandas UDF: integer Gaussian noise (Canonne et al., 2020), a keyed generator for each item.

    Exact rejection sampling over integers, so released values carry no trace of how
    floating-point noise was rounded.
    """

    def bernoulli_exp(rng: random.Random, gamma: float) -> bool:
        while gamma > 1:
            if rng.random() >= math.exp(-1):
                return False
            gamma -= 1
        return rng.random() < math.exp(-gamma)

    def draw(item: str) -> int:
        rng = random.Random(hashlib.sha256(f"{key}|{release_id}|{item}".encode()).digest())
        t = math.floor(sigma) + 1
        while True:
            u = rng.randrange(t)
            if not bernoulli_exp(rng, u / t):
                continue
            v = 0
            while bernoulli_exp(rng, 1.0):
                v += 1
            y = (u + t * v) * (-1 if (sign := rng.random() < 0.5) else 1)
            if sign and y == 0:
                continue
            if bernoulli_exp(rng, (abs(y) - sigma**2 / t) ** 2 / (2 * sigma**2)):
                return y

    @F.pandas_udf("bigint")
    def noise(items: pd.Series) -> pd.Series:
        return items.map(draw)

    return noise
