"""Bits and rates of classical, plain learned and sandwiched filters.

Scalars work on floats; functions ending in _expr are their Column twins. Bits are per key throughout.
A filter with the best number of hashes has rate A ** bits_per_key."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

LN_A = -(math.log(2) ** 2)
A = math.exp(LN_A)
GUARD = 1e-9


def ideal_bits(rate: float) -> float:
    return math.log(rate) / LN_A if 0 < rate < 1 else 0.0


@dataclass(frozen=True)
class ClassicalSize:
    n: int
    rate: float
    m: int
    h: int

    @property
    def bits_per_key(self) -> float:
        return self.m / self.n if self.n else 0.0


def classical(n: int, rate: float) -> ClassicalSize:
    """Fewest bits for n keys at `rate`, over whole numbers of hashes."""
    if n <= 0 or rate >= 1:
        return ClassicalSize(max(n, 0), rate, 0, 0)
    bits = lambda h: -h * n / math.log1p(-(rate ** (1 / h)))
    h = min(range(1, 65), key=bits)
    return ClassicalSize(n, rate, math.ceil(bits(h)), h)


def classical_expr(n: Column, rate: Column) -> Column:
    """Ideal bits of a whole filter."""
    return F.ceil(n * F.log(rate) / F.lit(LN_A))


def plain_rate(fpr: float, backup: float) -> float:
    return fpr + (1 - fpr) * backup


def plain_rate_approx(fpr: float, backup: float) -> float:
    return fpr + backup


def plain_bits(rate: float, tpr: float, fpr: float) -> float:
    """Bits of the backup filter alone; infinite if the classifier already exceeds the rate."""
    if fpr >= rate:
        return math.inf
    return (1 - tpr) * ideal_bits((rate - fpr) / (1 - fpr))


def kl(p: float, q: float) -> float:
    """Divergence in nats of a Bernoulli variable with mean p from one with mean q."""
    part = lambda a, b: 0.0 if a == 0 else math.inf if b == 0 else a * math.log(a / b)
    return part(p, q) + part(1 - p, 1 - q)


def kl_expr(p: Column, q: Column) -> Column:
    part = lambda a, b: F.when(a == 0, F.lit(0.0)).when(b == 0, F.lit(float("inf"))).otherwise(a * F.log(a / b))
    return part(p, q) + part(1 - p, 1 - q)


def sandwich_rate(bits: float, backup_bits: float, tpr: float, fpr: float) -> float:
    fnr = 1 - tpr
    backup = A ** (backup_bits / fnr) if fnr else 0.0
    return A ** (bits - backup_bits) * (fpr + (1 - fpr) * backup)


def sandwich_backup_bits(tpr: float, fpr: float) -> float:
    """The best share of the backup filter, whatever the whole filter has."""
    fnr = 1 - tpr
    return 0.0 if fnr == 0 else math.inf if fpr == 0 else fnr * math.log(fpr * fnr / ((1 - fpr) * tpr)) / LN_A


def sandwich_bits(rate: float, tpr: float, fpr: float) -> float:
    """Bits of front and backup together: what a classical filter takes, less the divergence per ln A."""
    return (math.log(rate) + kl(tpr, fpr)) / LN_A


def bits_for(layout: str, rate: float, tpr: float, fpr: float) -> float:
    if layout == "sandwich":
        return sandwich_bits(rate, tpr, fpr)
    return plain_bits(rate, tpr, fpr) if layout == "plain" else ideal_bits(rate)


def layout_of(rate: float, tpr: float, fpr: float) -> str:
    """A front filter is used where it is not empty, which needs rate < fpr / tpr."""
    if tpr <= fpr:
        return "classical"
    if fpr > 0 and rate < fpr / tpr:
        return "sandwich"
    return "plain" if fpr < rate else "classical"


@dataclass(frozen=True)
class SizePlan:
    layout: str
    rate: float
    tau: float
    tpr: float
    fpr: float
    front_bits: float
    backup_bits: float
    front_rate: float
    backup_rate: float

    @property
    def bits_per_key(self) -> float:
        return self.front_bits + self.backup_bits


def choose_layout(rate: float, tpr: float, fpr: float, n: int = 0, model_bits: float = 0, tau: float = 0.0, force: str | None = None) -> SizePlan:
    """Sandwich where its front filter is not empty, else plain, else classical; classical too if the model's own
    bits outweigh what it saves on n keys. force names a layout for ablations."""
    layout = force or layout_of(rate, tpr, fpr)
    whole = ideal_bits(rate)
    if not force and n and layout != "classical" and n * (whole - bits_for(layout, rate, tpr, fpr)) <= model_bits:
        layout = "classical"
    if layout == "sandwich" and not (0 < fpr and rate < fpr / max(tpr, 1e-12) and tpr > fpr):
        layout = "plain" if fpr < rate else "classical"
    if layout == "plain" and fpr >= rate:
        layout = "classical"
    if layout == "sandwich":
        backup = sandwich_backup_bits(tpr, fpr)
        front = sandwich_bits(rate, tpr, fpr) - backup
        return SizePlan(layout, rate, tau, tpr, fpr, front, backup, A**front, A ** (backup / (1 - tpr)) if tpr < 1 else 1.0)
    if layout == "plain":
        return SizePlan(layout, rate, tau, tpr, fpr, 0.0, plain_bits(rate, tpr, fpr), 1.0, (rate - fpr) / (1 - fpr))
    return SizePlan("classical", rate, tau, tpr, fpr, whole, 0.0, rate, 1.0)


def breakeven(n: int, divergence: float, model_bits: float) -> bool:
    """Whether a sandwich on n keys saves more than its model's bits."""
    return n * divergence / -LN_A > model_bits
