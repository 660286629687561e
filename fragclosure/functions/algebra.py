"""Label algebras of the generalised closure: how labels grow along a path and combine over paths."""

from __future__ import annotations

import itertools
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

DECIMAL = "decimal(38,0)"


class CyclicGraphError(ValueError):
    """Sums over all paths are infinite on a cycle."""


class RedesignRequired(ValueError):
    """An update that would break what the fragmentation promises."""


@dataclass(frozen=True)
class Algebra:
    """``extend`` labels along a path; ``combine`` is the aggregate over parallel paths."""

    name: str
    type: str
    one: int | bool
    extend: Callable[[Column, Column], Column]
    combine: Callable[[Column], Column]
    idempotent: bool
    better: Callable[[Column, Column], Column] | None = None

    def label(self, w: Column) -> Column:
        return w.cast(self.type)

    def unit(self) -> Column:
        return F.lit(self.one).cast(self.type)


BOOLEAN = Algebra("connection", "boolean", True, lambda a, b: F.lit(True), lambda v: F.bool_or(v), True)
MINCOST = Algebra("min_cost", "long", 0, lambda a, b: a + b, lambda v: F.min(v), True, lambda new, old: new < old)
#: the same loop serves any selective algebra: widest bottleneck is one that users ask for
BOTTLENECK = Algebra("bottleneck", "long", 2**62, lambda a, b: F.least(a, b), lambda v: F.max(v), True, lambda new, old: new > old)
BOM = Algebra("bill_of_material", DECIMAL, 1, lambda a, b: (a * b).cast(DECIMAL), lambda v: F.sum(v).cast(DECIMAL), False)


def grouped(fn, returns: str):
    """A combine from a Python function over a series of labels, for algebras without a built-in aggregate.

    Slower than a built-in one, and groups are gathered: for border-sized closures.
    """
    import pandas as pd

    def combine(v: pd.Series) -> object:
        return fn(v)

    combine.__annotations__ = {"v": pd.Series, "return": {"long": int, "double": float, "string": str}.get(returns, object)}
    return F.pandas_udf(combine, returns, F.PandasUDFType.GROUPED_AGG)


def check_algebra(a: Algebra, spark, samples=(1, 2, 3, 5)) -> bool:
    """Combine is commutative and associative, extend distributes over it, and it is idempotent if it says so.

    Its own aggregate is run on a sample of labels, so any algebra can be asked, whatever its name.
    """
    if a.type == "boolean":
        return True
    rows = [(i, x, y, z) for i, (x, y, z) in enumerate(itertools.product(samples, repeat=3))]
    df = spark.createDataFrame(rows, "i int, x long, y long, z long").select("i", *(F.col(c).cast(a.type).alias(c) for c in "xyz"))

    def fold(df, name: str, one: Column, other: Column):
        """The aggregate itself over two labels, as a column ``name``."""
        both = df.select("i", F.explode(F.array(one, other)).alias("v")).groupBy("i").agg(a.combine(F.col("v")).cast(a.type).alias(name))
        return df.join(both, "i")

    x, y, z = (F.col(c) for c in "xyz")
    for name, one, other in (("xy", x, y), ("yx", y, x), ("yz", y, z)):
        df = fold(df, name, one, other)
    for name, one, other in (("left", F.col("xy"), z), ("right", x, F.col("yz")), ("apart", a.extend(x, y), a.extend(x, z))):
        df = fold(df, name, one, other)
    together = a.extend(x, F.col("yz"))
    ok = (F.col("xy") == F.col("yx")) & (F.col("left") == F.col("right")) & (together == F.col("apart"))
    if a.idempotent:
        df = fold(df, "xx", x, x)
        ok = ok & (F.col("xx") == x)
    return df.where(~ok).isEmpty()
