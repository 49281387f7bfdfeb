"""A hand-made mesh on which one phase of label spreading is not enough.

Grounded are A, F (neighbours, no potential points) and B (a potential point).  E and G are potential
points of the part that A and F fill; a piece hangs from G.  H is reached by B's id over one element, by
E's over two, and by the chain c1, c2 from B's other side last: it hands B's id into the chain before it
holds a second id, so the chain's vertices wait with B's id alone for a second phase, which starts at H.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from meshground.operators.detect import detect
from meshground.operators.mesh import mesh_to_graph
from meshground.sources.tables import Mesh

NAMES = ("A", "F", "E", "p", "q", "G", "d1", "d2", "d3", "a1", "a2", "e1", "b1", "b2", "H", "t1", "t2", "B", "u1", "u2", "c2", "v1", "v2", "c1", "w1", "w2")
ID = {name: i for i, name in enumerate(NAMES, 1)}
ELEMENTS = ("A F E p", "F A q G", "G d1 d2 d3", "E a1 e1 a2", "e1 b1 H b2", "H t1 B t2", "H u1 c2 u2", "c2 v1 c1 v2", "c1 w1 B w2")
GROUND = ("A", "B", "F")
#: What hangs from G, and what one phase alone leaves with B's id.
HANGING = ("d1", "d2", "d3")
WAITING = ("c1", "c2", "u1", "u2", "v1", "v2", "w1", "w2")


def example(spark: SparkSession) -> Mesh:
    elements = spark.createDataFrame([(i, [ID[n] for n in ring.split()]) for i, ring in enumerate(ELEMENTS)], "eid long, ring array<long>")
    vertices, edges = mesh_to_graph(elements)
    return Mesh(elements, vertices, edges, spark.createDataFrame([(ID[n],) for n in GROUND], "vid long"))


def example_verdict(spark: SparkSession) -> DataFrame:
    """The verdict of label spreading with restarts."""
    return detect(example(spark), method="bsp")


EXPECTED_SQL = f"""SELECT CAST(i AS BIGINT) AS vid, CASE WHEN i IN (7, 8, 9) THEN 'hinged' ELSE 'grounded' END AS status, i NOT IN (7, 8, 9) AS keep,
 CASE WHEN i IN (7, 8, 9) THEN CAST({ID["G"]} AS BIGINT) END AS gateway FROM range(1, {len(NAMES) + 1}) r(i)"""
