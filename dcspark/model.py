"""Predicates over two tuples x and y, and denial constraints made of them."""

from __future__ import annotations

import re
from dataclasses import dataclass
from enum import Enum
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


class Op(Enum):
    EQ, NE, LT, LE, GT, GE = "=", "!=", "<", "<=", ">", ">="

    @property
    def implied(self) -> frozenset[Op]:
        """Operators that hold whenever this one does, itself included."""
        return IMPLIES[self]


IMPLIES = {
    Op.EQ: frozenset({Op.EQ, Op.LE, Op.GE}),
    Op.LT: frozenset({Op.LT, Op.LE, Op.NE}),
    Op.GT: frozenset({Op.GT, Op.GE, Op.NE}),
    Op.NE: frozenset({Op.NE}),
    Op.LE: frozenset({Op.LE}),
    Op.GE: frozenset({Op.GE}),
}
NEGATE = {Op.EQ: Op.NE, Op.NE: Op.EQ, Op.LT: Op.GE, Op.GE: Op.LT, Op.GT: Op.LE, Op.LE: Op.GT}
MIRROR = {Op.EQ: Op.EQ, Op.NE: Op.NE, Op.LT: Op.GT, Op.GT: Op.LT, Op.LE: Op.GE, Op.GE: Op.LE}
#: Operators true in each state of an ordered pair of values: 0 is <, 1 is =, 2 is >.
STATE_OPS = ({Op.NE, Op.LT, Op.LE}, {Op.EQ, Op.LE, Op.GE}, {Op.NE, Op.GT, Op.GE})
ORDERED, NOMINAL = tuple(Op), (Op.EQ, Op.NE)


@dataclass(frozen=True)
class Attribute:
    """A column and how it compares: `kind` is long, double, string, ordered or nominal."""

    name: str
    kind: str

    @property
    def ordered(self) -> bool:
        return self.kind in ("long", "double", "ordered")


@dataclass(frozen=True)
class AttrPair:
    """Attribute `left` of x beside attribute `right` of y; predicates of one pair are similar."""

    left: str
    right: str
    ordered: bool

    @property
    def ops(self) -> tuple[Op, ...]:
        return ORDERED if self.ordered else NOMINAL

    @property
    def same(self) -> bool:
        return self.left == self.right


@dataclass(frozen=True)
class Predicate:
    left: str
    op: Op
    right: str

    def negate(self) -> Predicate:
        return Predicate(self.left, NEGATE[self.op], self.right)

    def mirror(self) -> Predicate:
        """The same condition with the tuples swapped."""
        return Predicate(self.right, MIRROR[self.op], self.left)

    def to_column(self, x: str = "x", y: str = "y", null_safe: bool = False) -> Column:
        a, b = F.col(f"{x}.`{self.left}`"), F.col(f"{y}.`{self.right}`")
        if null_safe and self.op in NOMINAL:
            return a.eqNullSafe(b) if self.op is Op.EQ else ~a.eqNullSafe(b)
        return {Op.EQ: a == b, Op.NE: a != b, Op.LT: a < b, Op.LE: a <= b, Op.GT: a > b, Op.GE: a >= b}[self.op]

    def to_sql(self, x: str = "x", y: str = "y") -> str:
        return f'{x}."{self.left}" {"<>" if self.op is Op.NE else self.op.value} {y}."{self.right}"'

    def reflexive(self) -> bool | None:
        """Truth for a tuple with itself; None where it depends on the tuple."""
        return self.op in (Op.EQ, Op.LE, Op.GE) if self.left == self.right else None

    def __str__(self) -> str:
        return f"x.{self.left} {self.op.value} y.{self.right}"


_PRED = re.compile(r"\s*x\.(?:`([^`]+)`|(\S+))\s*(!=|<>|<=|>=|=|<|>)\s*y\.(?:`([^`]+)`|(\S+))\s*")


@dataclass(frozen=True)
class DenialConstraint:
    """No two distinct tuples satisfy all the predicates together."""

    predicates: frozenset[Predicate]

    @classmethod
    def of(cls, *predicates: Predicate) -> DenialConstraint:
        return cls(frozenset(predicates))

    @classmethod
    def parse(cls, text: str) -> DenialConstraint:
        """From `not(x.A = y.A and x.B != y.B)`."""
        inner = re.fullmatch(r"\s*not\s*\((.*)\)\s*", text, re.S)
        if not inner:
            raise ValueError(f"not a denial constraint: {text}")
        out = []
        for part in re.split(r"\band\b", inner[1]):
            m = _PRED.fullmatch(part)
            if not m:
                raise ValueError(f"not a predicate: {part.strip()}")
            out.append(Predicate(m[1] or m[2], Op("!=" if m[3] == "<>" else m[3]), m[4] or m[5]))
        return cls(frozenset(out))

    def __str__(self) -> str:
        return "not(" + " and ".join(sorted(map(str, self.predicates))) + ")"

    def __len__(self) -> int:
        return len(self.predicates)

    @property
    def attributes(self) -> set[str]:
        return {a for p in self.predicates for a in (p.left, p.right)}

    @property
    def symbols(self) -> int:
        """Distinct attributes plus distinct operators."""
        return len(self.attributes) + len({p.op for p in self.predicates})

    def mirror(self) -> DenialConstraint:
        return DenialConstraint(frozenset(p.mirror() for p in self.predicates))

    def violated(self, x: str = "x", y: str = "y") -> Column:
        """The conjunction that must not hold."""
        return reduce(lambda a, b: a & b, (p.to_column(x, y) for p in sorted(self.predicates, key=str)), F.lit(True))

    def to_sql(self, x: str = "x", y: str = "y") -> str:
        return " AND ".join(p.to_sql(x, y) for p in sorted(self.predicates, key=str)) or "TRUE"
