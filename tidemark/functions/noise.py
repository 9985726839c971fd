"""Noise draws keyed by what they are for, and bounds on them.

A draw is a function of (seed, keys): hex digits of an MD5 become a uniform number, the inverse distribution function
makes it Laplace. Draws are then the same in every task, retry and engine. A known seed voids
privacy: production configurations leave it None.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from tidemark.config import EngineConfig


def uniform(seed, *keys: Column | str | int) -> Column:
    """In (0, 1), from the first 52 bits of md5(seed|key|key...)."""
    parts = [seed if isinstance(seed, Column) else F.lit(str(seed)), *[(k if isinstance(k, Column) else F.lit(k)).cast("string") for k in keys]]
    return (F.conv(F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 52))


def laplace(scale: float | Column, seed, *keys) -> Column:
    v = uniform(seed, *keys) - 0.5
    return -(scale if isinstance(scale, Column) else F.lit(float(scale))) * F.signum(v) * F.ln(1 - 2 * F.abs(v))


def rounded(value: Column) -> Column:
    return F.floor(value + 0.5).cast("long")


def geometric(scale: float, seed, *keys) -> Column:
    """Two-sided geometric: the difference of two geometric draws with ratio exp(-1 / scale)."""
    one = lambda side: F.floor(-F.ln(uniform(seed, *keys, side)) * F.lit(float(scale)))
    return (one("g1") - one("g2")).cast("long")


def draw(cfg: EngineConfig, *keys, scale: float | None = None, seed: Column | None = None) -> Column:
    """The integer noise of one count under cfg: one draw, or one of each server. seed: another than cfg's for each row."""
    scale, seed = cfg.scale if scale is None else scale, cfg.seed if seed is None else seed
    servers = ("joint",) if cfg.noise_mode == "joint" else ("server0", "server1")
    if cfg.noise_shape == "geometric":
        return sum((geometric(scale, seed, *keys, s) for s in servers[1:]), geometric(scale, seed, *keys, servers[0]))
    return rounded(sum((laplace(scale, seed, *keys, s) for s in servers[1:]), laplace(scale, seed, *keys, servers[0])))


def one_draw_bound(p: float, scale: float) -> float:
    """The size that a Laplace draw exceeds with probability p."""
    return math.log(1 / p) * scale


def two_draw_bound(p: float, scale: float) -> float:
    """The same for the sum of two independent draws, by bisection on its tail (1 + t / 2) exp(-t)."""
    low, high = 0.0, 10 + 4 * math.log(1 / p)
    for _ in range(200):
        t = (low + high) / 2
        low, high = (t, high) if (1 + t / 2) * math.exp(-t) > p else (low, t)
    return high * scale


def boosted_share(levels: int, branching: int) -> float:
    """Variance of a root's estimate after averaging over its subtree, as a share of one node's."""
    k = branching
    return k ** (levels - 1) * (k - 1) / (k**levels - 1)


def noise_bound(cfg: EngineConfig) -> float:
    if cfg.d_rule == "per_server_exact" and cfg.noise_mode == "per_server":
        return two_draw_bound(cfg.p, cfg.scale)
    scale = cfg.scale * math.sqrt(boosted_share(cfg.levels, cfg.branching)) if cfg.d_rule == "boosted_std" else cfg.scale
    return one_draw_bound(cfg.p, scale)
