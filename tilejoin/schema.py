"""Array schemas: ordered integer dimensions cut into chunks of equal extent, and scalar attributes."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace
from functools import cached_property
from math import prod

from pyspark.sql import types as T


@dataclass(frozen=True)
class Dim:
    """A dimension of the values lo..hi, cut into chunks every `step` values from lo on. The last chunk may be shorter."""

    name: str
    lo: int
    hi: int
    step: int

    def __post_init__(self) -> None:
        if self.hi < self.lo or self.step < 1:
            raise ValueError(f"empty dimension or interval: {self}")

    @property
    def extent(self) -> int:
        return self.hi - self.lo + 1

    @property
    def chunks(self) -> int:
        return -(-self.extent // self.step)


@dataclass(frozen=True)
class Attr:
    name: str
    type: str = "bigint"


@dataclass(frozen=True)
class ArraySchema:
    name: str
    dims: tuple[Dim, ...]
    attrs: tuple[Attr, ...]

    def __post_init__(self) -> None:
        names = self.fields
        if len(set(names)) < len(names):
            raise ValueError(f"field names repeat: {names}")

    @property
    def dim_names(self) -> list[str]:
        return [d.name for d in self.dims]

    @property
    def attr_names(self) -> list[str]:
        return [a.name for a in self.attrs]

    @property
    def fields(self) -> list[str]:
        return self.dim_names + self.attr_names

    @cached_property
    def by_name(self) -> dict[str, Dim]:
        return {d.name: d for d in self.dims}

    @property
    def n_chunks(self) -> int:
        return prod(d.chunks for d in self.dims)

    def shape(self) -> tuple[tuple[int, int, int], ...]:
        return tuple((d.lo, d.hi, d.step) for d in self.dims)

    def same_shape(self, other: "ArraySchema") -> bool:
        return self.shape() == other.shape()

    def renamed(self, name: str) -> "ArraySchema":
        return replace(self, name=name)

    def __str__(self) -> str:
        attrs = ", ".join(f"{a.name} {a.type}" for a in self.attrs)
        dims = ", ".join(f"{d.name} {d.lo}..{d.hi} step {d.step}" for d in self.dims)
        return f"{self.name}({attrs})" + (f" over ({dims})" if dims else "")

    def struct(self) -> T.StructType:
        """The Spark schema; each dimension's metadata hold its range and interval, so a DataFrame carries its array schema."""
        dims = [T.StructField(d.name, T.LongType(), False, {"tile": {"lo": d.lo, "hi": d.hi, "step": d.step}}) for d in self.dims]
        attrs = [T.StructField(a.name, T._parse_datatype_string(a.type), True) for a in self.attrs]
        return T.StructType(dims + attrs)

    @staticmethod
    def of_struct(name: str, struct: T.StructType) -> "ArraySchema":
        tiles = {f.name: f.metadata["tile"] for f in struct if "tile" in f.metadata}
        dims = tuple(Dim(n, t["lo"], t["hi"], t["step"]) for n, t in tiles.items())
        return ArraySchema(name, dims, tuple(Attr(f.name, f.dataType.simpleString()) for f in struct if f.name not in tiles))


_SCHEMA = re.compile(r"\s*(\w+)\s*\((.*?)\)\s*(?:over\s*\((.*)\))?\s*", re.S)
_DIM = re.compile(r"\s*(\w+)\s+(-?\d+)\s*\.\.\s*(-?\d+)\s+step\s+(\d+)\s*")


def parse_schema(text: str) -> ArraySchema:
    """The schema of a text such as 'grid(v bigint, w double) over (i 0..99 step 10, j 0..9 step 5)'; without `over`, a bag."""
    whole = _SCHEMA.fullmatch(text)
    if not whole:
        raise ValueError(f"not an array schema: {text!r}")
    attrs = [Attr(*part.split(None, 1)) if " " in part.strip() else Attr(part.strip()) for part in (whole[2].split(",") if whole[2].strip() else [])]
    dims = []
    for part in whole[3].split(",") if whole[3] else []:
        found = _DIM.fullmatch(part)
        if not found:
            raise ValueError(f"not a dimension: {part!r}")
        dims.append(Dim(found[1], *map(int, found.groups()[1:])))
    return ArraySchema(whole[1], tuple(dims), tuple(Attr(a.name.strip(), a.type.strip()) for a in attrs))
