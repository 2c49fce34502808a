"""What a cube is: its dimensions with their bits, its form and its tiling."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Dim:
    """A dimension: column of cell indices, and the bits of its dyadic side."""

    name: str
    bits: int


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions in order (the growing one of the hybrid form is the last), measure, form, tile bits, band anchor."""

    dims: tuple[Dim, ...]
    measure: str = "v"
    form: str = "standard"
    b: int = 2
    anchor: str = "leaf"

    @staticmethod
    def of(*bits: int, **more) -> CubeSpec:
        """Dimensions x0, x1, ... with the given bits."""
        return CubeSpec(tuple(Dim(f"x{i}", n) for i, n in enumerate(bits)), **more)

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def names(self) -> list[str]:
        return [d.name for d in self.dims]

    @property
    def bits(self) -> list[int]:
        return [d.bits for d in self.dims]

    def coefficient_key(self) -> list[str]:
        """Address columns of a coefficient in this form."""
        if self.form == "standard":
            return [c for i in range(self.d) for c in (f"lev{i}", f"pos{i}")]
        key = ["lev", *(f"pos{i}" for i in range(self.d)), "orient"]
        return ["tree", "cube", *key] if self.form == "hybrid" else key

    def with_(self, **changes) -> CubeSpec:
        return replace(self, **changes)

    def grown(self, i: int, bits: int) -> CubeSpec:
        return self.with_(dims=tuple(Dim(d.name, bits if k == i else d.bits) for k, d in enumerate(self.dims)))
