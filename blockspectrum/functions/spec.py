"""What a codec is, fixed before any plan is built: every record has the same size."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class CodecSpec:
    """keep: coefficients kept per axis; shape: corner or triangle of them; splits: sub-tiles per axis; edge: rule for sides that block * splits does not divide."""

    block: int = 8
    keep: int = 4
    shape: str = "corner"
    splits: int = 1
    basis: str = "dct2"
    edge: str = "strict"
    store: str = "double"
    engine: str = "arrow"

    def __post_init__(self):
        ok = {
            "basis": ("dct2", "lift4", "identity"), "shape": ("corner", "triangle"), "edge": ("strict", "pad_zero", "pad_edge", "crop"),
            "store": ("double", "float", "half"), "engine": ("arrow", "sql", "dense"),
        }
        for name, values in ok.items():
            if getattr(self, name) not in values:
                raise ValueError(f"{name} must be one of {values}")
        if not 1 <= self.keep <= self.block:
            raise ValueError("keep must lie between 1 and block")
        if self.splits < 1:
            raise ValueError("splits must be at least 1")
        if self.basis == "lift4" and self.block != 4:
            raise ValueError("lift4 works on blocks of 4")

    @property
    def arity(self) -> int:
        """Values kept of each block."""
        return self.keep**2 if self.shape == "corner" else self.keep * (self.keep + 1) // 2

    @property
    def ratio(self) -> float:
        return self.block**2 / self.arity

    def side(self, n: int) -> int:
        """Side after the edge rule; a refusal if that is strict."""
        step = self.block * self.splits
        if n % step == 0:
            return n
        if self.edge == "strict":
            raise ValueError(f"{n} is no multiple of {step}")
        return n // step * step if self.edge == "crop" else -(-n // step) * step
