"""Counter-based randomness: a draw is a hash of its key, so scans, retries and engines agree."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column
from pyspark.sql import functions as F

DRAW_BITS = {"portable": 52, "fast": 63}


def draw(seed: int, *key: Column | int | str, flavour: str = "portable") -> Column:
    """Uniform integer of ``DRAW_BITS[flavour]`` bits. ``portable`` (md5) also exists in DuckDB;
    ``fast`` (xxhash64) is for scale."""
    parts = [k if isinstance(k, Column) else F.lit(k) for k in (seed, *key)]
    if flavour == "portable":
        text = F.concat_ws(":", *[p.cast("string") for p in parts])
        return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long")
    if flavour == "fast":
        return F.shiftrightunsigned(F.xxhash64(*parts), 1)
    raise ValueError(f"unknown flavour {flavour}")


def draw_local(seed: int, *key) -> int:
    """The portable draw, computed on the driver."""
    return int(hashlib.md5(":".join(map(str, (seed, *key))).encode()).hexdigest()[:13], 16)


def geometric(u: float, eps: float) -> int:
    """Length on {1, 2, ...} with mean 1 / eps by inversion."""
    return 1 + math.floor(math.log(u) / math.log(1 - eps)) if eps < 1 else 1


def geometric_column(d: Column, eps: float, bits: int = 52) -> Column:
    return (1 + F.floor(F.log((d + F.lit(0.5)) / F.lit(float(1 << bits))) / F.lit(math.log(1 - eps)))).cast("int")


def geometric_lengths(count: int, eps: float, seed: int, kind: str = "iid") -> list[int]:
    """Shared walk lengths. ``stratified`` takes one uniform from each 1 / count slice."""
    if not 0 < eps <= 1:
        raise ValueError("teleport probability must be in (0, 1]")
    us = [(draw_local(seed, "len", i) + 0.5) / (1 << 52) for i in range(1, count + 1)]
    if kind == "stratified":
        us = [(i + u) / count for i, u in enumerate(us)]
    elif kind != "iid":
        raise ValueError(f"unknown kind {kind}")
    return [geometric(u, eps) for u in us]


def geom_tail(eps: float, t: int) -> float:
    """P(length > t)."""
    return (1 - eps) ** t


def walk_count(budget: int, eps: float) -> int:
    """Number of walks for an expected total length ``budget``."""
    return max(1, round(eps * budget))
