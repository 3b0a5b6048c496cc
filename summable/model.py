"""Shapes that the operators exchange, and the specification of a sketch."""

from __future__ import annotations

from dataclasses import asdict, dataclass, replace

from pyspark.sql import types as T

UPDATE = T.StructType([
    T.StructField("node", T.LongType()), T.StructField("element", T.StringType()), T.StructField("cnt", T.LongType()), T.StructField("ts", T.TimestampType()),
])
SKETCH = T.StructType([
    T.StructField("grp", T.IntegerType()), T.StructField("counters", T.ArrayType(T.LongType())), T.StructField("mass", T.LongType()), T.StructField("updates", T.LongType()),
])
VERDICT = T.StructType([T.StructField("grp", T.IntegerType()), T.StructField("f2_hat", T.DoubleType()), T.StructField("flagged", T.BooleanType())])
TREE = T.StructType([T.StructField("node", T.LongType()), T.StructField("parent", T.LongType()), T.StructField("depth", T.IntegerType())])
EDGE = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType())])

VERSION = 1
SLICE = 60  # sign bits taken from one polynomial value


class SpecMismatch(ValueError):
    """Sketches made with different functions cannot be added."""


@dataclass(frozen=True)
class SketchSpec:
    """Everything two nodes must agree on before their sketches can be added.

    ``rows`` blocks of ``width`` counters; their product is the counters per group. One row means a
    plain average of squares, several a median of averages.
    """

    groups: int
    rows: int = 1
    width: int = 10
    seed: int = 1
    key_kind: str = "int"
    version: int = VERSION

    def __post_init__(self):
        if min(self.groups, self.rows, self.width) < 1:
            raise ValueError("groups, rows and width are at least 1")

    @property
    def counters(self) -> int:
        return self.rows * self.width

    @property
    def slices(self) -> int:
        """Polynomials a row needs for its signs."""
        return -(-self.width // SLICE)

    def reseed(self, level: int) -> SketchSpec:
        """An independent draw of all functions, for a recursion level or a trial."""
        return replace(self, seed=self.seed * 1_000_003 + level + 1)

    def with_groups(self, groups: int) -> SketchSpec:
        return replace(self, groups=groups)

    def as_dict(self) -> dict:
        return asdict(self)

    @classmethod
    def practical(cls, groups: int, **other) -> SketchSpec:
        """Ten counters a group, enough where one element dominates its group."""
        return cls(groups=groups, rows=1, width=10, **other)


def require_same(a: SketchSpec, b: SketchSpec) -> None:
    if a != b:
        raise SpecMismatch(f"{a} and {b}")
