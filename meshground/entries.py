"""Registered queries of the mesh engine, each with DuckDB text where SQL can say the same."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from meshground.functions import relational as R
from meshground.operators import baselines as B
from meshground.operators import blocks as K
from meshground.operators import mesh as M
from meshground.operators import partition as P
from meshground.operators.detect import RunStats, detect
from meshground.plans import scaling as S
from meshground.sources import example as X
from meshground.sources import tables as T
from meshground.plans import workloads as W
from meshground.plans.staging import staged
from meshground.streaming.steps import detect_steps, detect_stream, step_changes

# ---- DuckDB side -----------------------------------------------------------------------------
_S, _W = 1 << 40, 1 << 20
_K = "CAST(json_extract_string(props,'$.k') AS BIGINT)"
PULSE = f"""SELECT datediff('day', DATE '2024-01-01', CAST(ts AS DATE))//7 AS step, user_id%50 AS x, {_K}%50 AS y, (event_type='signup' AND value>100) AS g FROM events"""
TIDE = """SELECT (year(l_shipdate)-1992)*4+quarter(l_shipdate)-1 AS step, CAST(trunc(l_quantity) AS BIGINT) AS x, CAST(round(l_tax*100)*11+round(l_discount*100) AS BIGINT) AS y,
 (l_returnflag='R' AND l_linestatus='F' AND l_discount>0.05) AS g FROM lineitem"""
SCATTER = """SELECT 0 AS step, CAST(least(39, greatest(0, floor((CAST(embedding[1] AS DOUBLE)+1)*40/2))) AS BIGINT) AS x, CAST(least(39, greatest(0, floor((CAST(embedding[2] AS DOUBLE)+1)*40/2))) AS BIGINT) AS y, label < 2 AS g FROM embeddings"""
LEDGER = "SELECT 0 AS step, o_custkey%60 AS x, (year(o_orderdate)-1992)*12+month(o_orderdate)-1 AS y, (o_orderstatus='F' AND o_orderkey%7=0) AS g FROM orders"


def _binned_sql(rows: str, side: str) -> str:
    return f"""SELECT 0 AS step, x, y, (k > 0 AND k*s*s >= all_k) AS g FROM (
 SELECT x, y, count(*) AS n, count(*) FILTER (g) AS k FROM ({rows}) GROUP BY x, y), (SELECT count(*) AS all_n, count(*) FILTER (g) AS all_k FROM ({rows})), (SELECT {side} AS s) WHERE 10*n*s*s >= 9*all_n"""


def _coarse_sql(side: int) -> str:
    return _binned_sql(f"SELECT user_id%{side} AS x, {_K}%{side} AS y, (event_type='signup' AND value>100) AS g FROM events", str(side))




def _ladder_sql(rung: int) -> str:
    side = f"(SELECT greatest(4, CAST(floor(sqrt(4*count(*)/1.2)) AS BIGINT) >> {rung}) FROM orders)"
    return _binned_sql(f"SELECT (l_orderkey*7+l_linenumber)%{side} AS x, l_partkey%{side} AS y, l_returnflag='R' AS g FROM lineitem", side)


def _mesh_sql(cells: str) -> str:
    """Tables of a mesh; ids have the step above the bits of y and those of x."""
    return f"""cell AS (SELECT step, x, y, max(CAST(g AS INT)) AS g FROM ({cells}) GROUP BY step, x, y),
quad AS (SELECT i AS a, i+1 AS b, i+{_W}+1 AS c, i+{_W} AS d, x, y, g FROM (SELECT step*{_S}+y*{_W}+x AS i, * FROM cell)),
edge AS (SELECT least(p,q) AS u, greatest(p,q) AS v, CAST(count(*) AS INT) AS n_elem FROM (
 SELECT a AS p, b AS q FROM quad UNION ALL SELECT b, c FROM quad UNION ALL SELECT c, d FROM quad UNION ALL SELECT d, a FROM quad) GROUP BY 1, 2),
vert AS (SELECT vid, vid//{_S} AS part FROM (SELECT a AS vid FROM quad UNION SELECT b FROM quad UNION SELECT c FROM quad UNION SELECT d FROM quad)),
ground AS (SELECT DISTINCT unnest([a,b,c,d]) AS vid FROM quad WHERE g = 1),
adj AS (SELECT u AS vid, v AS nbr FROM edge UNION ALL SELECT v, u FROM edge)"""


def _graph_sql(edges: str, ground: str, part: str = "0") -> str:
    return f"""edge AS (SELECT DISTINCT least(u,v) AS u, greatest(u,v) AS v FROM ({edges}) WHERE u <> v),
vert AS (SELECT vid, {part} AS part FROM (SELECT u AS vid FROM edge UNION SELECT v FROM edge)),
ground AS (SELECT DISTINCT vid FROM ({ground}) WHERE vid IN (SELECT vid FROM vert)),
adj AS (SELECT u AS vid, v AS nbr FROM edge UNION ALL SELECT v, u FROM edge)"""


#: Verdicts by removal: what each vertex's absence leaves in reach of the ground, part by part of the graph.
_LABEL = """hold(vid, g) AS (SELECT vid, vid FROM ground UNION SELECT adj.nbr, hold.g FROM hold JOIN adj USING (vid)),
held AS (SELECT vid, count(*) AS n, min(g) AS lone FROM hold GROUP BY vid),
reach(s, vid) AS (SELECT v.vid, g.vid FROM vert v JOIN (SELECT vid, part FROM ground JOIN vert USING (vid)) g ON v.vid <> g.vid AND v.part = g.part
 UNION SELECT reach.s, adj.nbr FROM reach JOIN adj USING (vid) WHERE adj.nbr <> reach.s),
free AS (SELECT vid, count(*) AS n FROM reach GROUP BY vid),
many AS (SELECT part, count(*) AS m FROM vert GROUP BY part),
kept AS (SELECT v.vid, v.part, CASE WHEN v.vid IN (SELECT vid FROM ground) THEN coalesce(h.n, 0) > 1
  ELSE coalesce(f.n, 0) = m - 1 END AS keep, coalesce(h.n, 0) AS grounds, h.lone
 FROM vert v JOIN many USING (part) LEFT JOIN held h USING (vid) LEFT JOIN free f USING (vid)),
miss AS (SELECT k.vid, min(s.vid) AS s FROM kept k JOIN kept s ON k.part = s.part AND NOT k.keep AND k.grounds > 1 AND s.keep
 ANTI JOIN reach r ON r.s = s.vid AND r.vid = k.vid GROUP BY k.vid)"""

_VERDICT = """SELECT vid, CASE WHEN keep THEN 'grounded' WHEN grounds > 0 THEN 'hinged' ELSE 'floating' END AS status, keep,
 CASE WHEN keep THEN NULL WHEN grounds = 1 THEN lone ELSE miss.s END AS gateway FROM kept LEFT JOIN miss USING (vid)"""

#: Components of a graph without one vertex, for every vertex: where a neighbour isn't reached from the least one, it cuts.
_CUTS = """first AS (SELECT vid AS s, min(nbr) AS n FROM adj GROUP BY vid),
flood(s, vid) AS (SELECT s, n FROM first UNION SELECT flood.s, adj.nbr FROM flood JOIN adj USING (vid) WHERE adj.nbr <> flood.s),
cuts AS (SELECT DISTINCT adj.vid FROM adj ANTI JOIN flood ON flood.s = adj.vid AND flood.vid = adj.nbr)"""
#: The same without one edge: an edge whose end is only reached through it is a bridge.
_BRIDGES = """span(u, v, vid) AS (SELECT u, v, u FROM edge UNION SELECT span.u, span.v, adj.nbr FROM span JOIN adj USING (vid)
 WHERE NOT (span.vid = span.u AND adj.nbr = span.v) AND NOT (span.vid = span.v AND adj.nbr = span.u)),
bridge AS (SELECT u, v FROM edge ANTI JOIN (SELECT u, v, vid FROM span) r ON r.u = edge.u AND r.v = edge.v AND r.vid = edge.v)"""


def _sql(parts: str, tail: str, labels: bool = False) -> str:
    return f"WITH RECURSIVE {parts}{', ' + _LABEL if labels else ''} {tail}"


_TEXT = "CAST('0x' || substr(md5({0}), 1, 15) AS BIGINT)*8+6"
_SUPPLIERS = "SELECT s_suppkey*8+2 AS vid FROM supplier JOIN nation ON n_nationkey = s_nationkey WHERE n_regionkey = 1"
_YEAR = f"(year(l_shipdate)-1992)*{1 << 50}"
SUPPLY = _graph_sql(
    f"SELECT {_YEAR}+l_partkey*8+4 AS u, {_YEAR}+l_suppkey*8+2 AS v FROM lineitem", f"SELECT DISTINCT {_YEAR}+l_suppkey*8+2 AS vid FROM lineitem WHERE l_suppkey*8+2 IN ({_SUPPLIERS})", f"vid//{1 << 50}"
)
TRADE = _graph_sql("SELECT o_custkey*8+3 AS u, l_suppkey*8+2 AS v FROM lineitem JOIN orders ON o_orderkey = l_orderkey", _SUPPLIERS)
ORG = _graph_sql(
    "SELECT n_nationkey*8+1 AS u, n_regionkey*8 AS v FROM nation UNION ALL SELECT s_suppkey*8+2, s_nationkey*8+1 FROM supplier UNION ALL SELECT c_custkey*8+3, c_nationkey*8+1 FROM customer",
    "SELECT r_regionkey*8 AS vid FROM region",
)
LINKS = _graph_sql(
    f"SELECT page_id*8+5 AS u, coalesce(o.v, {_TEXT.format('t')}) AS v FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS t FROM pages) LEFT JOIN (SELECT url, min(page_id)*8+5 AS v FROM pages GROUP BY url) o ON o.url = t",
    "SELECT page_id*8+5 AS vid FROM pages WHERE page_id % 10 = 0",
)


def _shared_sql(rows: str) -> str:
    return f"SELECT u, v FROM (SELECT DISTINCT u, {_TEXT.format('t')} AS v FROM ({rows})) JOIN (SELECT {_TEXT.format('t')} AS v FROM ({rows}) GROUP BY 1 HAVING count(DISTINCT u) > 1) USING (v)"


DUPS = _graph_sql(
    _shared_sql("SELECT * FROM (SELECT doc_id*8+7 AS u, unnest(string_split(text, chr(10))) AS t FROM documents UNION ALL SELECT item_id*8+4, unnest(string_split(text, chr(10))) FROM benchmark) WHERE regexp_matches(t, '[^\\x20\\x09-\\x0D]')"),
    "SELECT doc_id*8+7 AS vid FROM labels WHERE quality = 1",
)
_TURN = "(conv_id*1048576+turn)*8+5"
THREADS = _graph_sql(
    f"SELECT {_TURN} AS u, {_TURN}+8 AS v FROM conversations WHERE (conv_id, turn+1) IN (SELECT (conv_id, turn) FROM conversations) UNION ALL " + _shared_sql(f"SELECT {_TURN} AS u, text AS t FROM conversations"),
    f"SELECT {_TURN} AS vid FROM conversations WHERE turn = 0 AND role = 'user'",
)
_P, _C, _T, _L = _mesh_sql(PULSE), _mesh_sql(_coarse_sql(20)), _mesh_sql(TIDE), _mesh_sql(_ladder_sql(0))
_CAND = "(SELECT vid FROM (SELECT u AS vid FROM edge WHERE n_elem=1 UNION ALL SELECT v FROM edge WHERE n_elem=1) GROUP BY vid HAVING count(*) > 2)"
_TRI = """SELECT least(p,q) AS u, greatest(p,q) AS v, CAST(count(*) AS INT) AS n_elem FROM (
 SELECT a AS p, b AS q FROM quad UNION ALL SELECT b, c FROM quad UNION ALL SELECT c, d FROM quad UNION ALL SELECT d, a FROM quad
 UNION ALL SELECT CASE WHEN (x+y)%2=0 THEN a ELSE b END, CASE WHEN (x+y)%2=0 THEN c ELSE d END FROM quad UNION ALL SELECT CASE WHEN (x+y)%2=0 THEN a ELSE b END, CASE WHEN (x+y)%2=0 THEN c ELSE d END FROM quad) GROUP BY 1, 2"""
_WALK = "walk(vid, r) AS (SELECT vid, vid FROM vert UNION SELECT adj.nbr, walk.r FROM walk JOIN adj USING (vid))"
#: Removed vertices of one status and gateway that hang together.
_FEATURES = f"""gone AS (SELECT * FROM ({_VERDICT}) WHERE NOT keep),
trail(vid, f) AS (SELECT vid, vid FROM gone UNION SELECT b.vid, trail.f FROM trail JOIN gone a ON a.vid = trail.vid JOIN adj ON adj.vid = a.vid
 JOIN gone b ON b.vid = adj.nbr AND b.status = a.status AND b.gateway IS NOT DISTINCT FROM a.gateway),
piece AS (SELECT vid, min(f) AS feature FROM trail GROUP BY vid)"""


def _quality_sql(owner: str) -> str:
    return f"""own AS ({owner}), cross_ AS (SELECT u, v, p.part AS pu, q.part AS pv FROM edge JOIN own p ON p.vid = u JOIN own q ON q.vid = v WHERE p.part <> q.part)
SELECT (SELECT count(*) FROM cross_) AS cut_edges, (SELECT count(*) FROM (SELECT pu, v FROM cross_ UNION SELECT pv, u FROM cross_)) AS ghosts,
 count(*) AS parts, max(n) AS most_owned, avg(n) AS mean_owned FROM (SELECT part, count(*) AS n FROM own GROUP BY part)"""


def _ranked_sql(key: str, parts: int = 4) -> str:
    return f"SELECT vid, ((row_number() OVER (ORDER BY {key}, vid) - 1) * {parts}) // (SELECT count(*) FROM vert) AS part FROM vert"


_CURVE = f"list_sum(list_transform(range(31), lambda b: (((vid%{_W}) >> b) & 1) * (CAST(1 AS BIGINT) << (2*b)) + (((vid//{_W}) >> b) & 1) * (CAST(1 AS BIGINT) << (2*b+1))))"

# ---- Spark side ------------------------------------------------------------------------------
Query = Callable[[SparkSession, str], DataFrame]


def _pulse(s: SparkSession, d: str) -> T.Mesh:
    return T.mesh_of(T.pulse(s, d))


def _coarse(s: SparkSession, d: str) -> T.Mesh:
    return T.mesh_of(T.coarse(s, d), T.WIDE)


def _tide(s: SparkSession, d: str) -> T.Mesh:
    return T.mesh_of(T.tide(s, d))


def _ladder(s: SparkSession, d: str) -> T.Mesh:
    return T.mesh_of(T.ladder(s, d, 0), T.WIDE)


def _inventory(m: T.Mesh) -> DataFrame:
    m = T.settled(m)
    return B.mesh_inventory(m, detect(m), M.candidates(m.edges))


def _clean(m: T.Mesh) -> DataFrame:
    m = T.settled(m)
    return M.remove_degenerate(m.elements, detect(m)).select("eid")


def _blockwise(parts: Callable[[DataFrame, int], DataFrame]) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        m = T.settled(_coarse(s, d))
        return detect(m, method="blockwise", owner=parts(m.vertices, 4))

    return run


def ladder_inventory(s: SparkSession, d: str) -> DataFrame:
    """Sizes and removals over five rungs, all rungs as steps of one graph in one run."""
    orders = T.load(s, d, "orders").count()
    cells = [T.ladder(s, d, k, orders).select(F.lit(k).alias("step"), "x", "y", "g") for k in (4, 3, 2, 1, 0)]
    m = T.settled(T.mesh_of(reduce(DataFrame.unionByName, cells)))
    rung = lambda c: F.floor(F.col(c) / T.STEP).cast("int").alias("rung")
    n = lambda df, c, name: df.groupBy(rung(c)).agg(F.count(F.lit(1)).alias(name))
    v = detect(m).groupBy(rung("vid")).agg(F.count(F.lit(1)).alias("vertices"), F.count_if(~F.col("keep")).alias("removed"))
    out = v.join(n(m.edges, "u", "edges"), "rung").join(n(m.elements, "eid", "elements"), "rung")
    out = out.join(n(m.ground, "vid", "grounded"), "rung", "left").join(n(M.candidates(m.edges), "vid", "potential"), "rung", "left")
    return out.fillna(0)


def propagation_stats(s: SparkSession, d: str) -> DataFrame:
    """Phases, rounds and switches of the label methods on one mesh, with what each keeps."""
    rows = []
    m = T.settled(_coarse(s, d))
    for name, kw in (("two_frontier", {}), ("single_frontier", {"schedule": "single_frontier"}), ("one_phase", {"restart": "none"}), ("trigger", {"restart": "trigger", "max_phases": 6, "unsettled": True})):
        st = RunStats()
        kept = detect(m, method="bsp", stats=st, **kw).where("keep").count()
        rows.append((name, st.phases, st.rounds, st.switches, st.converged, kept))
    return s.createDataFrame(rows, "method string, phases int, rounds int, switches int, converged boolean, kept long")


def overlaid(s: SparkSession, d: str) -> DataFrame:
    """Problems of two meshes laid over each other, quads and their triangles: sides of too many elements."""
    cells = T.pulse(s, d)
    quads, tri = T.mesh_of(cells).elements, T.mesh_of(cells, triangles=True).elements
    return M.validate_mesh(quads.unionByName(tri.select((-F.col("eid") - 1).alias("eid"), "ring")))


def agreement(s: SparkSession, d: str) -> DataFrame:
    """How the floating-only baseline's removals compare with the exact ones."""
    m = T.settled(_pulse(s, d))
    return B.compare_verdicts(B.components_only(m), detect(m))


def closed_weeks(s: SparkSession, d: str) -> DataFrame:
    return detect_stream(s, f"{d}/events.parquet").select(F.datediff(F.col("start").cast("date"), F.lit("2024-01-01").cast("date")).cast("int").alias("day"), "cells", "removed")


def jacobi_step(s: SparkSession, d: str) -> DataFrame:
    """One relaxation step of the mesh Laplacian with grounded vertices fixed: the stand-in solver step."""
    return S.solver_step(T.settled(_pulse(s, d))).select("vid", F.round("x", 9).alias("x"))


def portable(text: str, *tables: str) -> Query:
    """The same SQL text in both engines."""

    def run(s: SparkSession, d: str) -> DataFrame:
        for t in tables:
            T.load(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    return run


OPS: dict[str, tuple[str, tuple[str, ...]]] = {
    "op_scan_filter": ("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_quantity BETWEEN 5 AND 9", ("lineitem",)),
    "op_semi_join": ("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')", ("customer", "orders")),
    "op_rollup": ("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)", ("lineitem",)),
    "op_cube": ("SELECT event_type, user_id % 3 AS k, count(*) AS n FROM events GROUP BY CUBE (event_type, user_id % 3)", ("events",)),
    "op_grouping_sets": ("SELECT o_orderstatus, o_custkey % 5 AS k, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_custkey % 5))", ("orders",)),
    "op_window_rank": ("SELECT o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS rn FROM orders", ("orders",)),
    "op_window_lag": ("SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM events", ("events",)),
    "op_top_k": ("SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 10", ("lineitem",)),
    "op_set_intersect": ("SELECT l_partkey AS k FROM lineitem WHERE l_quantity < 5 INTERSECT SELECT l_partkey FROM lineitem WHERE l_quantity > 45", ("lineitem",)),
    "op_scalar_subquery": ("SELECT count(*) AS n FROM orders WHERE o_custkey > (SELECT avg(c_custkey) FROM customer)", ("orders", "customer")),
    "op_range_join": ("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND b.s_suppkey BETWEEN a.s_suppkey + 1 AND a.s_suppkey + 20", ("supplier",)),
}


def queries() -> dict[str, Query]:
    q: dict[str, Query] = {
        "verdict_contract_pulse": lambda s, d: detect(_pulse(s, d)),
        "graph_edges_tide": lambda s, d: M.mesh_edges(_tide(s, d).elements),
        "graph_edges_tri_pulse": lambda s, d: T.mesh_of(T.pulse(s, d), triangles=True).edges,
        "graph_edges_ladder": lambda s, d: _ladder(s, d).edges,
        "boundary_edges_tide": lambda s, d: M.boundary_edges(_tide(s, d).edges).select("u", "v"),
        "candidates_tide": lambda s, d: M.candidates(_tide(s, d).edges),
        "candidates_pulse": lambda s, d: M.candidates(_pulse(s, d).edges),
        "candidates_ladder": lambda s, d: M.candidates(_ladder(s, d).edges),
        "candidates_all_pulse": lambda s, d: M.candidates(_pulse(s, d).edges, "all"),
        "candidates_exact_coarse": lambda s, d: M.candidates(_coarse(s, d).edges, "exact"),
        "candidates_given_coarse": lambda s, d: (lambda e: M.candidates(e, "given", M.candidates(e), check=True))(T.settled(_coarse(s, d)).edges),
        "separation_pairs_coarse": lambda s, d: K.separation_pairs(_coarse(s, d).edges),
        "fan_vertices_tide": lambda s, d: M.fan_vertices(_tide(s, d).elements),
        "validate_overlaid_pulse": overlaid,
        "components_pulse": lambda s, d: B.component_ids(_pulse(s, d)),
        "components_only_pulse": lambda s, d: B.components_only(_pulse(s, d)),
        "verdict_serial_pulse": lambda s, d: detect(_pulse(s, d), method="serial"),
        "verdict_contract_tide": lambda s, d: detect(_tide(s, d)),
        "verdict_contract_ladder": lambda s, d: detect(_ladder(s, d)),
        "verdict_serial_ladder": lambda s, d: detect(_ladder(s, d), method="serial"),
        "verdict_contract_coarse": lambda s, d: detect(_coarse(s, d)),
        "verdict_contract_distributed_coarse": lambda s, d: detect(T.settled(_coarse(s, d)), local_limit=0),
        "verdict_bsp_coarse": lambda s, d: detect(T.settled(_coarse(s, d)), method="bsp"),
        "verdict_bsp_single_frontier_coarse": lambda s, d: detect(T.settled(_coarse(s, d)), method="bsp", schedule="single_frontier"),
        "verdict_all_candidates_coarse": lambda s, d: (lambda m: detect(m, cand=M.candidates(m.edges, "all")))(T.settled(_coarse(s, d))),
        "verdict_exact_candidates_coarse": lambda s, d: (lambda m: detect(m, cand=M.candidates(m.edges, "exact")))(T.settled(_coarse(s, d))),
        "verdict_blockwise_linear_coarse": _blockwise(P.linear_parts),
        "verdict_blockwise_curve_coarse": _blockwise(P.curve_parts),
        "verdict_blockwise_inertial_coarse": _blockwise(P.inertial_parts),
        "verdict_blocks_coarse": lambda s, d: (lambda m: K.rooted_verdict(m.vertices, m.edges, m.ground))(T.settled(_coarse(s, d))),
        "verdict_auxgraph_coarsest": lambda s, d: (lambda m: K.rooted_verdict(m.vertices, m.edges, m.ground, local_limit=0))(T.settled(T.mesh_of(T.coarse(s, d, 7), T.WIDE))),
        "verdict_bruteforce_coarse": lambda s, d: B.removal_bruteforce(T.settled(_coarse(s, d))),
        "verdict_keep_grounded_pulse": lambda s, d: detect(_pulse(s, d), keep_grounded=True).select("vid", "keep"),
        "verdict_one_path_pulse": lambda s, d: detect(_pulse(s, d), min_paths=1).select("vid", "keep"),
        "inventory_pulse": lambda s, d: _inventory(_pulse(s, d)),
        "inventory_ladder": ladder_inventory,
        "gateways_pulse": lambda s, d: B.gateways(detect(_pulse(s, d))),
        "features_pulse": lambda s, d: (lambda m: B.feature_report(m, detect(m)))(T.settled(_pulse(s, d))),
        "missed_by_components_pulse": lambda s, d: B.missed_by_components(_pulse(s, d)),
        "agreement_pulse": agreement,
        "clean_mesh_pulse": lambda s, d: _clean(_pulse(s, d)),
        "verdict_supply": lambda s, d: detect(T.supply(s, d)),
        "verdict_trade": lambda s, d: detect(T.trade(s, d)),
        "verdict_org": lambda s, d: detect(T.org(s, d)),
        "verdict_weblinks": lambda s, d: detect(T.weblinks(s, d)),
        "verdict_dupgraph": lambda s, d: detect(T.dupgraph(s, d)),
        "verdict_threads": lambda s, d: detect(T.threads(s, d)),
        "verdict_scatter": lambda s, d: detect(T.mesh_of(T.scatter(s, d), T.WIDE)),
        "verdict_ledger": lambda s, d: detect(T.mesh_of(T.ledger(s, d), T.WIDE)),
        "bridges_threads": lambda s, d: K.bridges(T.threads(s, d).edges),
        "hinge_points_weblinks": lambda s, d: K.cut_vertices(T.weblinks(s, d).edges),
        "bridges_org": lambda s, d: K.bridges(T.org(s, d).edges),
        "hinge_points_threads": lambda s, d: K.cut_vertices(T.threads(s, d).edges),
        "partition_linear": lambda s, d: (lambda m: B.partition_quality(m.edges, P.linear_parts(m.vertices, 4)))(T.settled(_pulse(s, d))),
        "partition_curve": lambda s, d: (lambda m: B.partition_quality(m.edges, P.curve_parts(m.vertices, 4)))(T.settled(_pulse(s, d))),
        "partition_inertial": lambda s, d: (lambda m: B.partition_quality(m.edges, P.inertial_parts(m.vertices, 4)))(T.settled(_pulse(s, d))),
        "partition_hash": lambda s, d: (lambda m: B.partition_quality(m.edges, P.hash_parts(m.vertices, 4)))(T.settled(_pulse(s, d))),
        "partition_application": lambda s, d: (lambda m: B.partition_quality(m.edges, P.app_parts(m.vertices.withColumn("week", F.floor(F.col("vid") / T.STEP) % 3), "week")))(T.settled(_pulse(s, d))),
        "propagation_stats_coarse": propagation_stats,
        "jacobi_step_pulse": jacobi_step,
        "steps_pulse": lambda s, d: detect_steps(T.pulse(s, d)),
        "step_changes_pulse": lambda s, d: step_changes(staged(detect_steps(T.pulse(s, d)), "steps")),
        "static_once_pulse": lambda s, d: (lambda v: B.static_once(v.select("step"), v))(staged(detect_steps(T.pulse(s, d)), "steps")),
        "stream_pulse": closed_weeks,
        "step_share_coarse": lambda s, d: S.step_share(s, T.settled(_coarse(s, d))),
        "send_counts_coarse": lambda s, d: S.send_counts(T.settled(_coarse(s, d))),
        "worked_example": lambda s, d: X.example_verdict(s),
    }
    return q | {k: portable(v[0], *v[1]) for k, v in OPS.items()} | R.QUERIES | W.WORKLOADS


def oracle_sql() -> dict[str, str]:
    v = lambda mesh: _sql(mesh, _VERDICT, True)
    o = {k: text for k, (text, _) in OPS.items()} | R.ORACLES
    o |= {k: v(_P) for k in ("verdict_contract_pulse", "verdict_serial_pulse")}
    o |= {
        f"verdict_{k}_coarse": v(_C)
        for k in ("contract", "contract_distributed", "bsp", "bsp_single_frontier", "all_candidates", "exact_candidates", "blockwise_linear", "blockwise_curve", "blockwise_inertial")
    }
    o |= {k: _sql(_C, "SELECT vid, keep FROM kept", True) for k in ("verdict_blocks_coarse", "verdict_bruteforce_coarse")}
    o["verdict_auxgraph_coarsest"] = _sql(_mesh_sql(_coarse_sql(7)), "SELECT vid, keep FROM kept", True)
    o |= {"verdict_supply": v(SUPPLY), "verdict_trade": v(TRADE), "verdict_org": v(ORG), "verdict_weblinks": v(LINKS), "verdict_dupgraph": v(DUPS), "verdict_threads": v(THREADS)}
    o |= {"verdict_scatter": v(_mesh_sql(SCATTER)), "verdict_ledger": v(_mesh_sql(LEDGER))}
    o |= {"graph_edges_tide": _sql(_T, "SELECT u, v, n_elem FROM edge"), "graph_edges_ladder": _sql(_L, "SELECT u, v, n_elem FROM edge"), "graph_edges_tri_pulse": _sql(_P, _TRI)}
    o["boundary_edges_tide"] = _sql(_T, "SELECT u, v FROM edge WHERE n_elem = 1")
    o |= {f"candidates_{k}": _sql(m, f"SELECT vid FROM {_CAND}") for k, m in (("tide", _T), ("pulse", _P), ("ladder", _L), ("given_coarse", _C))}
    o["candidates_all_pulse"] = _sql(_P, "SELECT vid FROM vert")
    o["candidates_exact_coarse"] = _sql(f"{_C}, {_CUTS}", "SELECT vid FROM cuts")
    o["fan_vertices_tide"] = _sql(_T, "SELECT vid FROM (SELECT unnest([a,b,c,d]) AS vid FROM quad) JOIN (SELECT vid, count(*) AS s FROM adj GROUP BY vid) USING (vid) GROUP BY vid, s HAVING s - count(*) > 1")
    o["validate_overlaid_pulse"] = _sql(f"{_P}, tri AS ({_TRI})", "SELECT CAST(NULL AS BIGINT) AS eid, u, v, 'side_of_many' AS problem FROM (SELECT u, v, n_elem FROM edge UNION ALL SELECT u, v, n_elem FROM tri) GROUP BY u, v HAVING sum(n_elem) > 2")
    o["components_pulse"] = _sql(f"{_P}, {_WALK}", "SELECT vid, min(r) AS comp FROM walk GROUP BY vid")
    o["components_only_pulse"] = _sql(_P, "SELECT vid, grounds > 0 AS keep FROM kept", True)
    o["verdict_one_path_pulse"] = o["components_only_pulse"]
    o["verdict_keep_grounded_pulse"] = _sql(_P, "SELECT vid, keep OR vid IN (SELECT vid FROM ground) AS keep FROM kept", True)
    o["inventory_pulse"] = _sql(_P, f"SELECT (SELECT count(*) FROM vert) AS vertices, (SELECT count(*) FROM edge) AS edges, (SELECT count(*) FROM ground) AS grounded, (SELECT count(*) FROM {_CAND}) AS potential, (SELECT count(*) FROM kept WHERE NOT keep) AS removed, (SELECT count(*) FROM quad) AS elements", True)
    o["gateways_pulse"] = _sql(_P, f"SELECT gateway, count(*) AS hanging FROM ({_VERDICT}) WHERE status = 'hinged' GROUP BY gateway", True)
    box = ", ".join(f"{f}({e}) AS {f}_{n}" for n, e in (("x", f"vid%{_W}"), ("y", f"vid//{_W}")) for f in ("min", "max"))
    o["features_pulse"] = f"WITH RECURSIVE {_P}, {_LABEL}, {_FEATURES} SELECT feature, status, gateway, count(*) AS size, {box} FROM piece JOIN gone USING (vid) GROUP BY feature, status, gateway"
    o["missed_by_components_pulse"] = _sql(_P, "SELECT count(*) FILTER (NOT keep) AS removed, count(*) FILTER (grounds = 0) AS floating, count(*) FILTER (NOT keep AND grounds > 0) AS missed FROM kept", True)
    o["agreement_pulse"] = _sql(_P, "SELECT count(*) AS vertices, count(*) FILTER (keep = (grounds > 0)) AS agree, count(*) FILTER (NOT keep AND grounds = 0) AS tp, count(*) FILTER (keep AND grounds = 0) AS fp, count(*) FILTER (NOT keep AND grounds > 0) AS fn FROM kept", True)
    o["clean_mesh_pulse"] = _sql(_P, "SELECT a AS eid FROM quad WHERE NOT EXISTS (SELECT 1 FROM kept WHERE NOT keep AND vid IN (a, b, c, d))", True)
    o["bridges_threads"], o["bridges_org"] = _sql(f"{THREADS}, {_BRIDGES}", "SELECT u, v FROM bridge"), _sql(ORG, "SELECT u, v FROM edge")
    o["hinge_points_weblinks"], o["hinge_points_threads"] = _sql(f"{LINKS}, {_CUTS}", "SELECT vid FROM cuts"), _sql(f"{THREADS}, {_CUTS}", "SELECT vid FROM cuts")
    o |= {
        "partition_linear": _sql(_P, ", " + _quality_sql(_ranked_sql("vid"))), "partition_curve": _sql(_P, ", " + _quality_sql(_ranked_sql(_CURVE))),
        "partition_hash": _sql(_P, ", " + _quality_sql("SELECT vid, vid % 4 AS part FROM vert")), "partition_application": _sql(_P, ", " + _quality_sql(f"SELECT vid, (vid//{_S})%3 AS part FROM vert")),
    }
    o["jacobi_step_pulse"] = _sql(_P, "SELECT vid, round(CASE WHEN vid IN (SELECT vid FROM ground) THEN 1.0 ELSE avg(CASE WHEN nbr IN (SELECT vid FROM ground) THEN 1.0 ELSE 0.0 END) END, 9) AS x FROM adj GROUP BY vid")
    steps = f"SELECT CAST(vid//{_S} AS INT) AS step, vid%{_S} AS vid, status, keep, gateway%{_S} AS gateway FROM ({_VERDICT})"
    o["steps_pulse"] = _sql(_P, steps, True)
    o["step_changes_pulse"] = _sql(
        _P,
        f", now AS ({steps}) SELECT step, count(*) FILTER (was IS NULL) AS came, count(*) FILTER (keep IS NULL) AS went, count(*) FILTER (keep <> was) AS turned "
        "FROM (SELECT coalesce(a.step, b.step + 1) AS step, a.keep, b.keep AS was FROM now a FULL JOIN now b ON a.step = b.step + 1 AND a.vid = b.vid) WHERE step <= (SELECT max(step) FROM now) GROUP BY step",
        True,
    )
    o["static_once_pulse"] = _sql(_P, f", now AS ({steps}) SELECT step, count(*) AS removed, count(*) FILTER (vid IN (SELECT vid FROM now WHERE NOT keep AND step = (SELECT min(step) FROM now))) AS seen_first FROM now WHERE NOT keep GROUP BY step", True)
    o["stream_pulse"] = _sql(
        _P,
        f", now AS ({steps}), size AS (SELECT step, count(*) AS cells FROM cell GROUP BY step) SELECT CAST(step*7 AS INT) AS day, cells, count(*) FILTER (NOT keep) AS removed "
        "FROM now JOIN size USING (step) WHERE TIMESTAMP '2024-01-01' + to_days(CAST(step*7+7 AS INT)) <= (SELECT max(ts) - INTERVAL 7 DAY FROM events) GROUP BY step, cells",
        True,
    )
    o["worked_example"] = X.EXPECTED_SQL
    return o
