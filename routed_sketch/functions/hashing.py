"""Pairwise independent hash functions as columns, as SQL text and as numpy.

pairwise31: ((a * key + b) mod p) mod buckets with p = 2**31 - 1, exact in 64-bit integers in every engine.
pairwise61: the same with p = 2**61 - 1 in DECIMAL(38, 0), for keys beyond 31 bits.
xx64: Spark's xxhash64 with the row in the seed; fast, but no other engine mirrors it.
"""

from __future__ import annotations

import random
from dataclasses import dataclass
from functools import cached_property

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

P31 = 2**31 - 1
P61 = 2**61 - 1


@dataclass(frozen=True)
class HashFamily:
    kind: str = "pairwise31"
    rows: int = 4
    seed: int = 42

    def __post_init__(self):
        if self.kind not in ("pairwise31", "pairwise61", "xx64"):
            raise ValueError(f"unknown hash kind {self.kind}")

    @cached_property
    def constants(self) -> list[tuple[int, int]]:
        """(a, b) of each row, drawn from the whole range, so that small keys are mixed too."""
        r = random.Random(f"{self.kind}-{self.seed}")
        p = P61 if self.kind == "pairwise61" else P31
        return [(r.randrange(p // 4, p), r.randrange(p)) for _ in range(self.rows)]

    def bucket(self, key: Column, row: int, buckets: int | Column) -> Column:
        width = buckets if isinstance(buckets, Column) else F.lit(buckets).cast("long")
        if self.kind == "xx64":
            return F.pmod(F.xxhash64(F.lit(self.seed + row), key), width)
        a, b = self.constants[row]
        if self.kind == "pairwise31":
            return ((key.cast("long") * F.lit(a).cast("long") + F.lit(b).cast("long")) % F.lit(P31).cast("long")) % width
        wide = key.cast("decimal(19,0)") * F.lit(str(a)).cast("decimal(19,0)") + F.lit(str(b)).cast("decimal(19,0)")
        return (wide % F.lit(str(P61)).cast("decimal(19,0)")).cast("long") % width

    def values_sql(self) -> str:
        """(row, a, b) rows for a VALUES clause."""
        return ", ".join(f"({r}, {a}::HUGEINT, {b}::HUGEINT)" if self.kind == "pairwise61" else f"({r}, {a}::BIGINT, {b}::BIGINT)" for r, (a, b) in enumerate(self.constants))

    def sql(self, key: str, buckets: int | str, alias: str = "hp") -> str:
        """DuckDB text of the bucket of `key` in the row of `alias`."""
        p = P61 if self.kind == "pairwise61" else P31
        return f"CAST((({alias}.a * {key} + {alias}.b) % {p}) % ({buckets}) AS BIGINT)"

    def numpy(self, keys: np.ndarray, row: int, buckets: int) -> np.ndarray:
        if self.kind != "pairwise31":
            raise ValueError("only pairwise31 has a numpy form")
        a, b = self.constants[row]
        return ((keys.astype(np.int64) * a + b) % P31) % buckets


#: Constants of the owner hash, independent of those of the rows.
MIX_A, MIX_B = 1_389_796_153, 827_364_517


def owner(key: Column, T: int | Column, kind: str = "mod") -> Column:
    """The owner of a key: key modulo T, or a pairwise hash of it for strided keys."""
    width = T if isinstance(T, Column) else F.lit(T)
    k = key.cast("long")
    if kind == "mixed":
        k = (k * F.lit(MIX_A).cast("long") + F.lit(MIX_B).cast("long")) % F.lit(P31).cast("long")
    return F.pmod(k, width).cast("int")


def owner_sql(key: str, T: int | str, kind: str = "mod") -> str:
    k = f"(({key} * {MIX_A}::BIGINT + {MIX_B}) % {P31})" if kind == "mixed" else key
    return f"CAST({k} % ({T}) AS INT)"


def numpy_owner(keys: np.ndarray, T: int, kind: str = "mod") -> np.ndarray:
    k = keys.astype(np.int64)
    if kind == "mixed":
        k = (k * MIX_A + MIX_B) % P31
    return k % T
