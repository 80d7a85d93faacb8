"""A small SQL for joins of arrays: SELECT ... INTO ARRAY <schema> FROM a JOIN b ON a.x = b.y [AND ...] [WHERE ...].

The request is taken apart here; conditions and selected expressions are Spark SQL.
"""

from __future__ import annotations

import re
from dataclasses import replace

from .operators.execute import JoinRun, shuffle_join
from .schema import parse_schema
from .sources.io import ArrayCatalog

_REQUEST = re.compile(r"\s*select\s+(?P<what>.+?)(?:\s+into\s+array\s+(?P<into>.+?))?\s+from\s+(?P<a>\w+)\s+join\s+(?P<b>\w+)\s+on\s+(?P<on>.+?)(?:\s+where\s+(?P<where>.+))?\s*;?\s*", re.I | re.S)
_PAIR = re.compile(r"\s*(\w+)\.(\w+)\s*=\s*(\w+)\.(\w+)\s*")


def array_sql(catalog: ArrayCatalog, text: str, **options) -> JoinRun:
    """Runs a join over arrays of the catalog. Right fields that clash with left ones are written with a 2 behind."""
    found = _REQUEST.fullmatch(text)
    if not found:
        raise ValueError(f"not a join of two arrays: {text!r}")
    a, b = catalog.lookup(found["a"]), catalog.lookup(found["b"])
    pairs = []
    for part in re.split(r"\s+and\s+", found["on"], flags=re.I):
        pair = _PAIR.fullmatch(part)
        if not pair or {pair[1], pair[3]} != {found["a"], found["b"]}:
            raise ValueError(f"not an equality of two fields: {part!r}")
        pairs.append((pair[2], pair[4]) if pair[1] == found["a"] else (pair[4], pair[2]))
    into = parse_schema(found["into"]) if found["into"] else None
    run = shuffle_join(a, b, pairs, into, **options)
    cells = run.df.where(found["where"]) if found["where"] else run.df
    what = [x.strip() for x in found["what"].split(",")]
    return replace(run, df=cells if what == ["*"] else cells.selectExpr(*what))
