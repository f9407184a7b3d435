"""Specifications of progressive queries, and their validation."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SINGLE_OPS = ("sum", "count", "avg", "variance", "stddev")
JOIN_OPS = ("sum", "count", "avg")


@dataclass(frozen=True)
class ProgressiveQuery:
    """op(expr) of the rows of one table that pass ``where``, per group.

    COUNT without an expression counts rows, with one its non-null values;
    null values add nothing to a sum; a null group is a group.
    """

    source: DataFrame
    op: str
    expr: str | None = None
    where: str | None = None
    group_by: Sequence[str] = ()

    def __post_init__(self) -> None:
        if self.op not in SINGLE_OPS:
            raise ValueError(f"op is one of {SINGLE_OPS}")
        if self.expr is None and self.op != "count":
            raise ValueError(f"{self.op} needs an expression")

    def value(self) -> Column:
        """What a row adds: the expression, or 1 for a counted row."""
        if self.op == "count":
            return F.lit(1) if self.expr is None else F.when(F.expr(self.expr).isNotNull(), 1).otherwise(0)
        return F.expr(self.expr)

    def rows(self) -> DataFrame:
        """Rows that pass the predicate; blocks without any still count, for their number is kept apart."""
        return self.source if self.where is None else self.source.where(self.where)


@dataclass(frozen=True)
class BlockLayout:
    """Logical blocks: ``rows_per_block`` consecutive ids, or any expression that gives a block id.

    ``manifest``, if known, lists block_id and n_rows of every block, so that
    nothing is scanned to count blocks; with a partition column as the id, as
    ``sources.blocks.BlockStore`` gives it, only drawn blocks are opened.
    """

    id_expr: str
    rows_per_block: int = 1
    manifest: DataFrame | None = None

    @property
    def block(self) -> Column:
        return F.floor(F.expr(self.id_expr) / self.rows_per_block).cast("bigint")


@dataclass(frozen=True)
class Schedule:
    """Block counts at which an answer is reported.

    'fraction': every ``every`` percent of the blocks; 'absolute': every
    ``every`` blocks; 'geometric': from ``first`` blocks on, times ``ratio``.
    """

    kind: str = "fraction"
    every: int = 2
    first: int = 200
    ratio: float = 2.0

    def counts(self, n_blocks: int) -> list[int]:
        if n_blocks <= 0:
            return []
        if self.kind == "fraction":
            steps = [-(-n_blocks * s * self.every // 100) for s in range(1, -(-100 // self.every) + 1)]
        elif self.kind == "absolute":
            steps = list(range(self.every, n_blocks + self.every, self.every))
        elif self.kind == "geometric":
            steps, at = [], float(self.first)
            while at < n_blocks:
                steps.append(int(at))
                at *= self.ratio
            steps.append(n_blocks)
        else:
            raise ValueError("fraction, absolute or geometric")
        return sorted({min(max(1, s), n_blocks) for s in steps})


@dataclass(frozen=True)
class JoinQuery:
    """op(expr) over an equi-join, per group.

    ``form`` says how the value is made of a left value u and a right value v:
    'u', 'v', 'u*v', 'u+v' or '1', which factorise by key. Any other value of
    both sides is ``pair``, an SQL expression of u and v; it makes the pairs of
    a key. ``on`` pairs columns of both sides.
    ``left_where`` and ``right_where`` are applied in the map. ``dims`` are
    small tables joined to the left side in full before it is sampled.
    """

    left: DataFrame
    right: DataFrame
    on: Sequence[tuple[str, str]]
    left_blocks: BlockLayout
    right_blocks: BlockLayout
    op: str = "sum"
    form: str = "u"
    u: str | None = None
    v: str | None = None
    left_where: str | None = None
    right_where: str | None = None
    group_by: Sequence[str] = ()
    group_side: str = "left"
    left_id: Sequence[str] = ()
    right_id: Sequence[str] = ()
    dims: Sequence[tuple[DataFrame, str]] = field(default_factory=tuple)
    how: str = "inner"
    pair: str | None = None

    def __post_init__(self) -> None:
        if self.pair is not None and (self.u is None or self.v is None or self.op != "sum"):
            raise ValueError("a pair expression is summed, and needs u and v")
        if self.how != "inner" or not self.on:
            raise ValueError("only inner equi-joins are estimated; compute other joins exactly")
        if self.op not in JOIN_OPS or self.form not in ("u", "v", "u*v", "u+v", "1"):
            raise ValueError("sum, count or avg of u, v, u*v, u+v or 1")
        if self.op == "avg" and self.form not in ("u", "v"):
            raise ValueError("avg takes a value of one side")
        if ("u" in self.form and self.u is None) or ("v" in self.form and self.v is None):
            raise ValueError("the form needs the expression of its side")
        if self.group_side not in ("left", "right"):
            raise ValueError("group_side is left or right")
