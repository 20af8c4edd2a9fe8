"""Plain descriptions of meshes, curves and machines."""

from __future__ import annotations

from dataclasses import dataclass


class UnsupportedSide(ValueError):
    """A block grid whose side has a prime factor other than 2, 3 and 5."""


def factorize(side: int) -> tuple[int, int, int]:
    """Exponents of 2, 3 and 5 of ``side``; raises for any other factor or a side below 1."""
    if side < 1:
        raise UnsupportedSide(f"side {side} is below 1")
    out = []
    for prime in (2, 3, 5):
        n = 0
        while side % prime == 0:
            side, n = side // prime, n + 1
        out.append(n)
    if side != 1:
        raise UnsupportedSide(f"factor {side} is neither 2, 3 nor 5")
    return tuple(out)


def fitting_side(n: int) -> int:
    """Smallest side of at least ``n`` that has only the factors 2, 3 and 5."""
    side = max(1, n)
    while True:
        try:
            factorize(side)
            return side
        except UnsupportedSide:
            side += 1


@dataclass(frozen=True)
class CurveSpec:
    """A nested curve on ``side × side`` cells; ``factors`` are the radices, outermost first."""

    side: int
    factors: tuple[int, ...]

    @staticmethod
    def of(side: int, order: str | tuple[int, ...] = "2first") -> CurveSpec:
        """``order``: '2first' (2s outermost), '5first', or the radices themselves."""
        n, m, p = factorize(side)
        if isinstance(order, tuple):
            if sorted(order) != sorted((2,) * n + (3,) * m + (5,) * p):
                raise UnsupportedSide(f"{order} doesn't multiply to {side}")
            return CurveSpec(side, order)
        radices = (2,) * n + (3,) * m + (5,) * p
        if order not in ("2first", "5first"):
            raise ValueError(f"unknown order {order!r}")
        return CurveSpec(side, radices if order == "2first" else radices[::-1])


@dataclass(frozen=True)
class GridSpec:
    """A horizontal mesh of ``nx × ny`` points in blocks of ``bsx × bsy``."""

    nx: int
    ny: int
    bsx: int
    bsy: int
    km: int = 40
    nghost: int = 2
    periodic_x: bool = False

    def __post_init__(self):
        if self.nx % self.bsx or self.ny % self.bsy:
            raise ValueError("blocks must divide the mesh evenly")

    @property
    def nbx(self) -> int:
        return self.nx // self.bsx

    @property
    def nby(self) -> int:
        return self.ny // self.bsy

    @property
    def side(self) -> int:
        """Side of the block grid if it is square; curves need that."""
        if self.nbx != self.nby:
            raise UnsupportedSide(f"block grid {self.nbx}×{self.nby} isn't square")
        return self.nbx

    def curve(self, order="2first") -> CurveSpec:
        return CurveSpec.of(self.side, order)


@dataclass(frozen=True)
class MachineSpec:
    name: str
    nodes: int
    cpus_per_node: int
    mhz: int
    peak_gflops: float
    link_mb_s: int


MACHINES = (MachineSpec("A", 20480, 2, 700, 2.8, 175), MachineSpec("B", 10000, 1, 2000, 4.0, 7600))
