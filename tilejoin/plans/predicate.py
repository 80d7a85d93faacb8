"""Equi-predicates between two arrays, the schema of their result, and the schema in which they are joined."""

from __future__ import annotations

from dataclasses import dataclass, replace
from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import ArraySchema, Attr, Dim


class SchemaRequired(ValueError):
    """A join of an attribute with a dimension needs the schema of its result."""


@dataclass(frozen=True)
class JoinPredicate:
    """Pairs of a left and a right field that must be equal. A null equals nothing."""

    pairs: tuple[tuple[str, str], ...]

    def classes(self, a: ArraySchema, b: ArraySchema) -> list[str]:
        """'DD', 'DA', 'AD' or 'AA' for each pair: dimension or attribute, left then right."""
        if not self.pairs:
            raise ValueError("an equi-join needs a pair of fields")
        out = []
        for left, right in self.pairs:
            for name, schema in ((left, a), (right, b)):
                if name not in schema.fields:
                    raise ValueError(f"{schema.name} has no field {name}")
            out.append(("D" if left in a.dim_names else "A") + ("D" if right in b.dim_names else "A"))
        return out


def default_output(a: ArraySchema, b: ArraySchema, pred: JoinPredicate, name: str = "joined") -> ArraySchema:
    """Dimensions of both but the right ones in the predicate, attributes likewise; right names that clash get a 2."""
    if any(c in ("AD", "DA") for c in pred.classes(a, b)):
        raise SchemaRequired("name the schema of the result: the predicate joins an attribute with a dimension")
    gone = {r for _, r in pred.pairs}
    right_dims = [d for d in b.dims if d.name not in gone]
    right_attrs = [x for x in b.attrs if x.name not in gone]
    taken = set(a.fields)

    def free(field: str) -> str:
        while field in taken:
            field += "2"
        taken.add(field)
        return field

    dims = (*a.dims, *(replace(d, name=free(d.name)) for d in right_dims))
    return ArraySchema(name, dims, (*a.attrs, *(replace(x, name=free(x.name)) for x in right_attrs)))


@dataclass(frozen=True)
class JoinSchema:
    """Dimensions that the units are made of, each with the predicate pair it stands for; attributes that must travel."""

    dims: tuple[Dim, ...]
    pairs: tuple[tuple[str, str], ...]
    left_attrs: tuple[str, ...]
    right_attrs: tuple[str, ...]


def even_dim(df: DataFrame, column: str, chunks: int, name: str | None = None) -> Dim:
    """A dimension for an attribute: its range, cut so that there are about as many chunks of even width.

    Widths follow the middle half of the values (the histogram's quartiles), so a few far values do not make one chunk of all others.
    """
    row = df.agg(F.min(column), F.max(column), F.percentile_approx(column, [0.25, 0.75])).first()
    return dim_of(name or column, row[0], row[1], row[2], chunks)


def dim_of(name: str, low: float | None, high: float | None, quartiles: list | None, chunks: int) -> Dim:
    """even_dim() of statistics that are known already."""
    low, high = int(low or 0), int(high or 0)
    middle = max(1, 2 * (int(quartiles[1]) - int(quartiles[0]))) if quartiles else 1
    extent = high - low + 1
    return Dim(name, low, high, max(1, ceil(min(extent, middle) / chunks), ceil(extent / (64 * chunks))))


def infer_join_schema(a: ArraySchema, b: ArraySchema, pred: JoinPredicate, into: ArraySchema | None = None, sizes: tuple[int, int] = (1, 1), extents: dict[str, Dim] | None = None, wanted: set[str] | None = None) -> JoinSchema:
    """Dimensions from predicate pairs only: those that are dimensions of the target, else of a source, else attributes with a given
    extent. A dimension's range is the union of its sources', its interval that of the larger array that owns it."""
    classes = pred.classes(a, b)
    targets = set(into.dim_names) if into else set()
    extents = extents or {}
    found: list[tuple[int, Dim, tuple[str, str]]] = []
    for (left, right), kind in zip(pred.pairs, classes, strict=True):
        owners = [(n, s.by_name[f]) for n, s, f, d in ((sizes[0], a, left, kind[0]), (sizes[1], b, right, kind[1])) if d == "D"]
        in_target = left in targets or right in targets
        if into and in_target:
            owners.append((0, into.by_name[left if left in targets else right]))
        if not owners and left in extents:
            owners.append((0, extents[left]))
        if not owners:
            continue
        largest = max(owners, key=lambda o: o[0])[1]
        dim = Dim(left, min(d.lo for _, d in owners), max(d.hi for _, d in owners), largest.step)
        found.append((0 if in_target else 1 if "D" in kind else 2, dim, (left, right)))
    if not found:
        raise ValueError("no pair of the predicate gives a dimension: join by hash buckets, or give an extent")
    rank = min(f[0] for f in found)
    chosen = [f for f in found if f[0] == rank] if rank < 2 else found
    used = {p for _, _, p in chosen}
    fields = wanted if wanted is not None else {*a.fields, *b.fields}
    left_attrs = tuple(f for f in a.fields if (f in fields or any(f == p[0] for p in pred.pairs)) and not any(f == p[0] for p in used))
    right_attrs = tuple(f for f in b.fields if (f in fields or any(f == p[1] for p in pred.pairs)) and not any(f == p[1] for p in used))
    return JoinSchema(tuple(f[1] for f in chosen), tuple(f[2] for f in chosen), left_attrs, right_attrs)


def check_join_dims(dims: list[str], pred: JoinPredicate) -> None:
    """A unit of a dimension outside the predicate would part matching cells."""
    named = {f for p in pred.pairs for f in p}
    if not dims or not set(dims) <= named:
        raise ValueError("join dimensions must be one or more fields of the predicate")


__all__ = ["Attr", "JoinPredicate", "JoinSchema", "SchemaRequired", "check_join_dims", "default_output", "dim_of", "even_dim", "infer_join_schema"]
