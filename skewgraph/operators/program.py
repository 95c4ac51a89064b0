"""Vertex-programs factored over edges: gather, combine, apply, scatter as Column expressions.

A program's functions get accessors: me("x"), nbr("x"), edge("x") give columns
of the centre, the neighbour and the edge. They return dictionaries of columns,
so a whole superstep is one declarative plan.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .graph import Dir

Access = Callable[[str], Column]

#: For each algebra: partial aggregate of gathered values, merge of partials, and value-level addition.
ALGEBRA: dict[str, tuple[Callable, Callable, Callable]] = {
    "sum": (F.sum, F.sum, lambda a, b: a + b),
    "count": (F.sum, F.sum, lambda a, b: a + b),
    "min": (F.min, F.min, lambda a, b: F.least(a, b)),
    "max": (F.max, F.max, lambda a, b: F.greatest(a, b)),
    "and": (F.bool_and, F.bool_and, lambda a, b: a & b),
    "or": (F.bool_or, F.bool_or, lambda a, b: a | b),
    "bit_or": (F.bit_or, F.bit_or, lambda a, b: a.bitwiseOR(b)),
    "bit_xor": (F.bit_xor, F.bit_xor, lambda a, b: a.bitwiseXOR(b)),
    "union_set": (F.collect_set, lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c)))), F.array_union),
    "concat": (F.collect_list, lambda c: F.flatten(F.collect_list(c)), F.concat),
}
#: Algebras with an inverse, where a change of a gathered value can be added to what was summed.
GROUPS = {"sum": lambda new, old: new - old, "count": lambda new, old: new - old, "bit_xor": lambda new, old: new.bitwiseXOR(old)}
#: Idempotent algebras: a value that has not receded may be added as it is.
MONOTONE = {"min": lambda new, old: F.when(new <= old, new), "max": lambda new, old: F.when(new >= old, new)}
#: Accumulators that grow with the degree.
LINEAR = {"union_set", "concat"}


@dataclass
class Scatter:
    """What scatter returns: whether to activate the neighbour and the vertex itself, new edge columns, and the neighbour's change of accumulator.

    delta: columns (null clears the neighbour's accumulator); None, which always
    clears; "group", the difference of what the neighbour gathers now and before,
    where the algebra has inverses; "monotone", what it gathers now, where least
    or greatest values have not receded.
    """

    activate: Column | None = None
    edge: dict[str, Column] = field(default_factory=dict)
    delta: dict[str, Column] | str | None = None
    activate_me: Column | None = None


@dataclass
class VertexProgram:
    name: str
    init: Callable[[Access], dict[str, Column]]
    apply: Callable[[Access, Access], dict[str, Column]]
    gather_nbrs: Dir = Dir.NONE
    gather: Callable[[Access, Access, Access], dict[str, Column]] | None = None
    combine: dict[str, str] = field(default_factory=dict)
    scatter_nbrs: Dir = Dir.NONE
    scatter: Callable[[Access, Access, Access, Access], Scatter] | None = None

    def check(self) -> list[str]:
        """Warnings; raises if the parts don't fit together."""
        if (self.gather_nbrs is Dir.NONE) != (self.gather is None) or (self.gather is None) != (not self.combine):
            raise ValueError("gather, its direction and combine come together")
        if (self.scatter_nbrs is Dir.NONE) != (self.scatter is None):
            raise ValueError("scatter and its direction come together")
        if unknown := set(self.combine.values()) - set(ALGEBRA):
            raise ValueError(f"unknown algebras {sorted(unknown)}")
        return [f"{c}: its accumulator grows with the degree" for c, a in self.combine.items() if a in LINEAR]

    def fan_profile(self) -> dict[str, bool]:
        """Which sides of a vertex the program's work follows."""
        dirs = (self.gather_nbrs, self.scatter_nbrs)
        return {"fan_in": any(d in (Dir.IN, Dir.ALL) for d in dirs), "fan_out": any(d in (Dir.OUT, Dir.ALL) for d in dirs)}

    def group_delta(self) -> bool:
        return bool(self.combine) and all(a in GROUPS for a in self.combine.values())

    def derived_delta(self, kind: str) -> dict[str, Column]:
        """The neighbour's change of accumulator from its gather function, applied to this vertex's new and old values."""
        now, before = (self.gather(access("nb_"), access("ed_"), access(side)) for side in ("me_", "old_"))
        allowed = GROUPS if kind == "group" else MONOTONE
        if kind not in ("group", "monotone") or (bad := {a for a in self.combine.values() if a not in allowed}):
            raise ValueError(f"no {kind} delta for {sorted(bad) if kind in ('group', 'monotone') else kind}")
        return {c: allowed[a](now[c], before[c]) for c, a in self.combine.items()}


def access(prefix: str) -> Access:
    return lambda name: F.col(f"{prefix}{name}")


def prefixed(df: DataFrame, prefix: str, key: str) -> DataFrame:
    """Rename all columns but the id, which becomes key."""
    return df.select(*[F.col(c).alias(key if c == "id" else prefix + c) for c in df.columns])


def check_combine(program: VertexProgram, values: DataFrame, group: str) -> bool:
    """True if summing a sample in two groupings agrees: the algebra may be split anywhere."""
    flat, nested = [], []
    for c, a in program.combine.items():
        partial, merge, _ = ALGEBRA[a]
        flat.append(merge(F.col(c)).alias(c))
        nested.append((c, partial, merge))
    outs = []
    for seed in (1, 2):
        first = values.groupBy(group, F.pmod(F.xxhash64(*values.columns, F.lit(seed)), F.lit(3)).alias("_g")).agg(*[p(F.col(c)).alias(c) for c, p, _ in nested])
        outs.append(first.groupBy(group).agg(*[F.round(m(F.col(c)), 9).alias(c) if dict(first.dtypes)[c] == "double" else m(F.col(c)).alias(c) for c, _, m in nested]))
    return outs[0].exceptAll(outs[1]).isEmpty() and outs[1].exceptAll(outs[0]).isEmpty()
