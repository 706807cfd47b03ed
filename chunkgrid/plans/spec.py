"""Array metadata: dimensions, chunk lengths, overlap, attributes; immutable, with a small algebra."""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass, replace


@dataclass(frozen=True)
class DimSpec:
    """One regular dimension: positions start .. start + size - 1, cut every chunk_len, overlap halo cells a side."""

    name: str
    start: int
    size: int
    chunk_len: int
    overlap: int = 0

    @property
    def chunks(self) -> int:
        return -(-self.size // self.chunk_len)


@dataclass(frozen=True)
class ArraySpec:
    """Dimensions in id order (the first varies fastest) and attribute types by name."""

    dims: tuple[DimSpec, ...]
    attrs: tuple[tuple[str, str], ...]
    zero_is_null: bool = False

    def validate(self) -> ArraySpec:
        if math.prod(d.chunks for d in self.dims) >= 1 << 63 or self.cells_per_chunk >= 1 << 31:
            raise ValueError("chunk ids or offsets do not fit")
        if len({d.name for d in self.dims} | {a for a, _ in self.attrs}) != len(self.dims) + len(self.attrs):
            raise ValueError("names of dimensions and attributes clash")
        return self

    @property
    def names(self) -> list[str]:
        return [d.name for d in self.dims]

    @property
    def cells_per_chunk(self) -> int:
        return math.prod(d.chunk_len for d in self.dims)

    def dim(self, name: str) -> DimSpec:
        return next(d for d in self.dims if d.name == name)

    def join(self, other: ArraySpec) -> ArraySpec:
        """Attributes of both; the right side's clashing names get a suffix. Dimensions must conform."""
        if [(d.name, d.start, d.size) for d in self.dims] != [(d.name, d.start, d.size) for d in other.dims]:
            raise ValueError("dimensions do not conform")
        mine = {a for a, _ in self.attrs}
        return replace(self, attrs=self.attrs + tuple((f"{a}_r" if a in mine else a, t) for a, t in other.attrs))

    def rechunk(self, lengths: dict[str, int]) -> ArraySpec:
        return replace(self, dims=tuple(replace(d, chunk_len=lengths.get(d.name, d.chunk_len)) for d in self.dims)).validate()

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @staticmethod
    def from_json(text: str) -> ArraySpec:
        raw = json.loads(text)
        return ArraySpec(tuple(DimSpec(**d) for d in raw["dims"]), tuple((a, t) for a, t in raw["attrs"]), raw["zero_is_null"]).validate()


def advise_chunk_len(dims: int, density: float, words: int = 256) -> int:
    """A side length whose chunks hold about words 64-bit mask words, longer where cells are rarer."""
    cells = words * 64 * (4 if density < 0.01 else 1)
    return max(8, 1 << round(math.log2(cells) / dims))
