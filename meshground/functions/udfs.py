"""User functions around meshes, and their registration for SQL.

They are for callers' own SQL; the engine itself uses built-in expressions.  Each has a twin there, which
the tests hold it to: ``ring_area`` the shoelace sum, ``two_least`` the label rule of ``detect.absorb``,
``ring_sides`` ``mesh.element_sides``.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.plans.shipping import ship
from meshground.sources.tables import Mesh


def ring_area_expression(ring: str | Column, stride: int) -> Column:
    """Twice the signed area of a ring of lattice vertices: above 0 where it runs counter-clockwise."""
    r = F.col(ring) if isinstance(ring, str) else ring
    n = F.size(r)

    def term(i: Column) -> Column:
        a, b = F.element_at(r, (i + 1).cast("int")), F.element_at(r, ((i + 1) % n + 1).cast("int"))
        x, y = lambda v: v % stride, lambda v: F.floor(v / stride)
        return x(a) * y(b) - x(b) * y(a)

    return F.aggregate(F.transform(F.sequence(F.lit(0), n - 1), term), F.lit(0).cast("long"), lambda s, t: s + t)


def ring_area_function(stride: int):
    """The same as a vectorised user function."""

    def area(rings: pd.Series) -> pd.Series:
        def one(ring) -> int:
            at = [(int(v) % stride, int(v) // stride) for v in ring]
            return sum(a[0] * b[1] - b[0] * a[1] for a, b in zip(at, at[1:] + at[:1], strict=True))

        return rings.map(one)

    area.__annotations__ = {"rings": pd.Series, "return": pd.Series}
    return F.pandas_udf(area, "long")


def _two_least(ids: pd.Series) -> str:
    return ",".join(map(str, sorted(set(ids.dropna().astype("int64").tolist()))[:2]))


_two_least.__annotations__ = {"ids": pd.Series, "return": str}


def two_least(spark: SparkSession):
    """Grouped aggregate: the two least different ids, comma-joined."""
    ship(spark)
    return F.pandas_udf(_two_least, "string")


class RingSides:
    """Sides (u, v), u < v, of a ring of vertices."""

    def eval(self, ring: list[int]):
        for a, b in zip(ring, ring[1:] + ring[:1], strict=True):
            yield min(a, b), max(a, b)


def register(spark: SparkSession, mesh: Mesh | None = None, verdict: DataFrame | None = None, stride: int = 1 << 20) -> None:
    """Functions ``ring_area``, ``two_least`` and ``ring_sides`` for SQL, and views of a mesh and its verdict."""
    spark.udf.register("ring_area", ring_area_function(stride))
    spark.udf.register("two_least", two_least(spark))
    spark.udtf.register("ring_sides", F.udtf(RingSides, returnType="u: bigint, v: bigint"))
    if mesh is not None:
        for name in ("elements", "vertices", "edges", "ground"):
            if getattr(mesh, name) is not None:
                getattr(mesh, name).createOrReplaceTempView(f"mesh_{name}")
    if verdict is not None:
        verdict.createOrReplaceTempView("mesh_verdict")
