"""Column forms of the formulae: losses, gain, leaf weight, portable hashing."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from widetrees.config import FIXED_POINT


def md5_long(text: Column) -> Column:
    """The first eight hexadecimal digits of md5 as a number: the same in any SQL engine."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def seeded(seed: int, *parts: Column) -> Column:
    return F.concat_ws("|", F.lit(str(seed)), *[p.cast("string") for p in parts])


def train_split(key: Column, seed: int = 42) -> Column:
    """True for about eight tenths of the keys."""
    return F.pmod(md5_long(seeded(seed, key)), F.lit(10)) < 8


def probability(margin: Column) -> Column:
    return 1.0 / (1.0 + F.exp(-margin))


def gradient(margin: Column, label: Column, loss: str) -> Column:
    return probability(margin) - label if loss == "logistic" else margin - label


def curvature(margin: Column, loss: str) -> Column:
    return probability(margin) * (1.0 - probability(margin)) if loss == "logistic" else F.lit(1.0)


def fixed(x: Column) -> Column:
    """A double as an integer of the common scale."""
    return F.round(x * FIXED_POINT).cast("long")


def unfixed(x: Column) -> Column:
    return x.cast("double") / float(FIXED_POINT)


def _ratio(g: Column, h: Column, lam: float) -> Column:
    """g*g/(h+lam), null where the denominator is not positive."""
    return F.when(h + lam > 0, g * g / (h + lam))


def split_gain(gl: Column, hl: Column, g: Column, h: Column, lam: float, gamma: float) -> Column:
    """Gain of splitting (g, h) into a left part (gl, hl) and the rest."""
    return 0.5 * (_ratio(gl, hl, lam) + _ratio(g - gl, h - hl, lam) - _ratio(g, h, lam)) - gamma


def leaf_weight(g: Column, h: Column, lam: float) -> Column:
    return F.when(h + lam > 0, -g / (h + lam)).otherwise(F.lit(0.0))


def feature_hash(name: Column, bits: int) -> Column:
    """Portable feature id below 2**bits."""
    return F.pmod(md5_long(name), F.lit(1 << bits)).cast("int")


def sampled(feature: Column, tree: Column | int, sigma: float, seed: int) -> Column:
    """Bernoulli membership of a feature in a tree's sample: a predicate, no exchange."""
    if sigma >= 1:
        return F.lit(True)
    tree = F.lit(tree) if isinstance(tree, int) else tree
    return md5_long(seeded(seed, tree, feature)) < F.lit(int(sigma * 2**32))
