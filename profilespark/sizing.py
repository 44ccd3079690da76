"""How large a model a device and a stream allow."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


def flop_budget(capability: float | Column, rate: float | Column, batch: int | Column = 1):
    """Operations allowed per inference: capability / rate, times the batch. The budget falls as the rate rises."""
    return capability * batch / rate


def max_motifs(capability, rate, m, batch=1):
    """Motifs whose products fit the budget, at one multiplication and one addition for each value."""
    budget = flop_budget(capability, rate, batch)
    return F.floor(budget / (2.0 * batch * m)) if isinstance(budget, Column) else int(budget // (2.0 * batch * m))


def motif_flops(k: int, m: int) -> int:
    return 2 * k * m


def motif_bytes(k: int, m: int, width: int = 8) -> int:
    return k * m * width


@dataclass(frozen=True)
class NetSpec:
    """Sizes of the network: windows of M values, J of them at stride S, filters scaled by ``width``."""

    M: int = 100
    J: int = 32
    S: int = 8
    width: float = 1.0

    @property
    def n_out(self) -> int:
        return self.J * self.S

    @property
    def win_len(self) -> int:
        return self.J * self.S + self.M - 1

    @property
    def filters(self) -> tuple[int, int, int]:
        return tuple(max(2, round(f * self.width)) for f in (64, 128, 128))

    kernels = (8, 5, 3)


def net_flops(spec: NetSpec) -> int:
    """Multiplications and additions of one call: convolutions, shortcuts and head."""
    total, channels = 0, spec.J
    for f in spec.filters:
        if channels != f:
            total += channels * f
        for k in spec.kernels:
            total += k * channels * f
            channels = f
    return 2 * (total * spec.M + channels * spec.n_out)


def net_parameters(spec: NetSpec) -> int:
    total, channels = 0, spec.J
    for f in spec.filters:
        if channels != f:
            total += channels * f + 2 * f
        for k in spec.kernels:
            total += k * channels * f + 2 * f
            channels = f
    return total + channels * spec.n_out + spec.n_out


def fits(spec: NetSpec, capability: float, rate: float) -> bool:
    """One call gives n_out values, so it may take as long as n_out points take to arrive."""
    return net_flops(spec) <= flop_budget(capability, rate, spec.n_out)


def real_time_horizon(rate: float, cost_per_point: float) -> int:
    """Largest history that exact upkeep can keep at ``rate`` if each past point costs so many seconds."""
    return int(1.0 / (rate * cost_per_point))
