"""The relational operators around the methods, one query each, through the DataFrame API, with DuckDB text."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from meshground.functions import udfs
from meshground.functions.asof import as_of
from meshground.operators.mesh import element_sides
from meshground.plans.staging import shared_dir, staged
from meshground.sources import files
from meshground.sources.tables import WIDE, load, pulse, quads, stepped

Query = Callable[[SparkSession, str], DataFrame]


def _hinted(hint: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        o = load(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
        li = load(s, d, "lineitem").select("l_orderkey", "l_suppkey")
        side = load(s, d, "nation").select(F.col("n_nationkey").alias("s_nationkey"), "n_regionkey") if hint == "broadcast" else None
        if side is not None:
            return load(s, d, "supplier").join(side.hint("broadcast"), "s_nationkey").select("s_suppkey", "n_regionkey")
        return li.join(o.hint(hint), "l_orderkey").groupBy("o_custkey").agg(F.count_distinct("l_suppkey").alias("suppliers"))

    return run


def full_join(s: SparkSession, d: str) -> DataFrame:
    """Customers and suppliers of the same number, either side missing."""
    c = load(s, d, "customer").select("c_custkey", "c_nationkey")
    return c.join(load(s, d, "supplier").select("s_suppkey", "s_nationkey"), F.col("c_custkey") == F.col("s_suppkey"), "full")


def anti_join(s: SparkSession, d: str) -> DataFrame:
    """Parts never returned by a customer."""
    back = load(s, d, "lineitem").where("l_returnflag = 'R' and l_linestatus = 'F' and l_discount > 0.08").select(F.col("l_partkey").alias("p_partkey"))
    return load(s, d, "part").select("p_partkey").join(back, "p_partkey", "left_anti")


def theta_join(s: SparkSession, d: str) -> DataFrame:
    """Pairs of nations and regions whose numbers are so ordered: a nested loop over a broadcast side of five rows."""
    return load(s, d, "nation").join(F.broadcast(load(s, d, "region")), F.col("n_nationkey") > 4 * F.col("r_regionkey")).select("n_nationkey", "r_regionkey")


def interval_join(s: SparkSession, d: str) -> DataFrame:
    """Errors within an hour after a sign-up of the same user, found in hour-long spans and the one before."""
    e = load(s, d, "events").select("event_id", "user_id", "event_type", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"))
    up = e.where("event_type = 'signup'").select(F.col("event_id").alias("signup"), "user_id", F.col("t").alias("t0"), F.explode(F.array(F.floor(F.col("t") / 3600), F.floor(F.col("t") / 3600) + 1)).alias("span"))
    bad = e.where("event_type = 'error'").select("event_id", "user_id", "t", F.floor(F.col("t") / 3600).alias("span"))
    return up.join(bad, ["user_id", "span"]).where("t between t0 and t0 + 3600").select("signup", "event_id")


def as_of_join(s: SparkSession, d: str) -> DataFrame:
    """The latest sign-up of the same user at or before each event."""
    e = load(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    up = e.where("event_type = 'signup'")
    return as_of(e.select("event_id", "user_id", "ts"), up, "user_id", "ts", "event_id", ["event_id"]).select("event_id", F.col("event_id_as_of").alias("signup"))


def self_join(s: SparkSession, d: str) -> DataFrame:
    """Vertices two sides apart in the tree of regions and nations: nations of one region."""
    n = load(s, d, "nation").select("n_nationkey", "n_regionkey")
    return n.join(n.withColumnRenamed("n_nationkey", "other"), "n_regionkey").where("n_nationkey < other").select("n_nationkey", "other")


def pivoted(s: SparkSession, d: str) -> DataFrame:
    """Orders of each status by year, a column for each status."""
    o = load(s, d, "orders").select(F.year("o_orderdate").cast("long").alias("year"), "o_orderstatus")
    return o.groupBy("year").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).select("year", *[F.coalesce(c, F.lit(0)).alias(f"n_{c.lower()}") for c in ("F", "O", "P")])


def unpivoted(s: SparkSession, d: str) -> DataFrame:
    """The counts of ``pivoted`` as rows again."""
    return pivoted(s, d).unpivot("year", ["n_f", "n_o", "n_p"], "status", "n")


def many_aggregates(s: SparkSession, d: str) -> DataFrame:
    """Plain, filtered, distinct and ordered aggregates, and moments, of line items by flag."""
    df = load(s, d, "lineitem")
    return df.groupBy("l_returnflag").agg(
        F.count_if(F.col("l_quantity") > 25).alias("large"), F.count_distinct("l_suppkey").alias("suppliers"), F.min_by("l_orderkey", F.struct("l_quantity", "l_orderkey")).alias("least"),
        F.max_by("l_orderkey", F.struct("l_quantity", "l_orderkey")).alias("most"), F.round(F.var_pop("l_quantity"), 6).alias("variance"), F.round(F.covar_pop("l_quantity", "l_discount"), 6).alias("covariance"),
        F.size(F.collect_set("l_linestatus")).cast("long").alias("states"),
    )


def windows(s: SparkSession, d: str) -> DataFrame:
    """Ranks, tiles and running sums over each customer's orders, ties broken by key."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return load(s, d, "orders").select(
        "o_orderkey", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.ntile(3).over(w).cast("long").alias("tile"),
        F.lead("o_orderkey").over(w).alias("next"), F.first("o_orderkey").over(w).alias("first"), F.sum("o_orderkey").over(w.rowsBetween(-2, 0)).alias("last_three"),
    )


def top_of_groups(s: SparkSession, d: str) -> DataFrame:
    """The three users with the most events of each kind: a report, so the limit is its purpose."""
    n = load(s, d, "events").groupBy("event_type", "user_id").agg(F.count(F.lit(1)).alias("n"))
    at = F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("n"), "user_id"))
    return n.withColumn("place", at.cast("long")).where("place <= 3")


def sets(s: SparkSession, d: str) -> DataFrame:
    """Pairs with copies kept: those of one table less those of the other."""
    a, b = load(s, d, "customer").select(F.col("c_nationkey").alias("k")), load(s, d, "supplier").select(F.col("s_nationkey").alias("k"))
    return a.exceptAll(b).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


def lateral(s: SparkSession, d: str) -> DataFrame:
    """For each region the number of its nations and of suppliers there, by a lateral subquery."""
    for t in ("region", "nation", "supplier"):
        load(s, d, t).createOrReplaceTempView(t)
    return s.sql(
        "SELECT r_regionkey, nations, suppliers FROM region, LATERAL (SELECT count(DISTINCT n_nationkey) AS nations, count(s_suppkey) AS suppliers "
        "FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey WHERE n_regionkey = r_regionkey)"
    )


def strings(s: SparkSession, d: str) -> DataFrame:
    """Words, first links and trimmed heads of pages."""
    p = load(s, d, "pages")
    return p.select("page_id", F.size(F.split("url", "/")).cast("long").alias("depth"), F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("title"), F.length("html").cast("long").alias("chars"), F.upper(F.substring("url", 1, 12)).alias("head"))


def dates(s: SparkSession, d: str) -> DataFrame:
    """Weeks, months and distances of orders."""
    o = F.col("o_orderdate")
    return load(s, d, "orders").select("o_orderkey", F.date_trunc("month", o).cast("date").alias("month"), F.datediff(o, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.add_months(o.cast("date"), 2).alias("due"), F.weekday(o.cast("date")).cast("long").alias("day"))


def arrays(s: SparkSession, d: str) -> DataFrame:
    """Suppliers of each order as a sorted array, with slices, filters and sums over it."""
    a = load(s, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("a"))
    return a.select("l_orderkey", F.size("a").cast("long").alias("n"), F.concat_ws(",", F.slice("a", 1, 2).cast("array<string>")).alias("first"), F.size(F.filter("a", lambda x: x % 2 == 0)).cast("long").alias("even"), F.aggregate("a", F.lit(0).cast("long"), lambda x, y: x + y).alias("total"))


def json_fields(s: SparkSession, d: str) -> DataFrame:
    """The number in the events' properties by a declared schema, and back as JSON."""
    k = F.from_json("props", "struct<k: bigint>")["k"]
    return load(s, d, "events").select("event_id", k.alias("k"), F.to_json(F.struct((k * 2).alias("twice"))).alias("again"))


def vectors(s: SparkSession, d: str) -> DataFrame:
    """Squared length of each embedding, rounded."""
    e = F.col("embedding").cast("array<double>")
    return load(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(e, e, lambda a, b: a * b), F.lit(0.0), lambda x, y: x + y), 4).alias("squared"))


def bits(s: SparkSession, d: str) -> DataFrame:
    """Shifts, bit operations, roots and remainders of part keys."""
    k = F.col("p_partkey")
    return load(s, d, "part").select("p_partkey", F.shiftleft(k, 3).alias("up"), F.shiftright(k, 2).alias("down"), k.bitwiseAND(F.lit(6)).alias("masked"), F.floor(F.sqrt(k.cast("double"))).alias("root"), F.pmod(-k, F.lit(7)).alias("rest"))


def reached(s: SparkSession, d: str) -> DataFrame:
    """Nodes reachable from each region in the tree of nations and suppliers, by a recursive query."""
    for t in ("region", "nation", "supplier"):
        load(s, d, t).createOrReplaceTempView(t)
    return s.sql(REACHED)


REACHED = """WITH RECURSIVE arc(a, b) AS (SELECT CAST(n_regionkey AS BIGINT), CAST(1000 + n_nationkey AS BIGINT) FROM nation UNION ALL SELECT CAST(1000 + s_nationkey AS BIGINT), CAST(100000 + s_suppkey AS BIGINT) FROM supplier),
walk(root, node, depth) AS (SELECT CAST(r_regionkey AS BIGINT), CAST(r_regionkey AS BIGINT), 0 FROM region UNION ALL SELECT root, b, depth + 1 FROM walk JOIN arc ON node = a WHERE depth < 3)
SELECT CAST(root AS BIGINT) AS root, CAST(depth AS BIGINT) AS depth, count(*) AS n FROM walk GROUP BY root, depth"""


def _through(fmt: str) -> Query:
    """Orders written in a format, in a folder for each status, and read again by a declared schema."""

    def run(s: SparkSession, d: str) -> DataFrame:
        o = load(s, d, "orders").select("o_orderkey", "o_custkey", F.col("o_orderdate").cast("date").alias("o_orderdate"), "o_orderstatus")
        path = f"{shared_dir(s)}/orders-{fmt}-{uuid.uuid4().hex}"
        files.write_table(o, path, fmt, partition_by=("o_orderstatus",))
        return files.read_table(s, path, "o_orderkey long, o_custkey long, o_orderdate date, o_orderstatus string", fmt).select(*o.columns)

    return run


def edge_list(s: SparkSession, d: str) -> DataFrame:
    """Nation-region edges written as text lines, with a comment, and read again."""
    path = f"{shared_dir(s)}/edges-{uuid.uuid4().hex}"
    n = load(s, d, "nation").select(F.concat_ws(" ", "n_nationkey", "n_regionkey").alias("value"))
    n.union(s.createDataFrame([("# nation region",), ("",)], "value string")).write.text(path)
    return files.read_edge_list(s, path)


def _sheet(s: SparkSession, d: str) -> DataFrame:
    return staged(quads(stepped(pulse(s, d)), WIDE)[0], "sheet")


def user_function(s: SparkSession, d: str) -> DataFrame:
    """Twice the area of every element by a user function and by an expression."""
    return _sheet(s, d).select("eid", udfs.ring_area_function(WIDE)("ring").alias("area"), udfs.ring_area_expression("ring", WIDE).alias("same"))


def user_aggregate(s: SparkSession, d: str) -> DataFrame:
    """The two least suppliers of each order, by a grouped user function."""
    return load(s, d, "lineitem").groupBy("l_orderkey").agg(udfs.two_least(s)(F.col("l_suppkey")).alias("two"))


def user_table_function(s: SparkSession, d: str) -> DataFrame:
    """How many elements each side has, by a table function in SQL."""
    udfs.register(s)
    _sheet(s, d).createOrReplaceTempView("sheet")
    return s.sql("SELECT side.u, side.v, CAST(count(*) AS INT) AS n_elem FROM sheet, LATERAL ring_sides(ring) AS side GROUP BY side.u, side.v")


def sides_of_elements(s: SparkSession, d: str) -> DataFrame:
    return element_sides(_sheet(s, d))


QUERIES: dict[str, Query] = {
    "op_join_broadcast": _hinted("broadcast"), "op_join_shuffle_hash": _hinted("shuffle_hash"), "op_join_merge": _hinted("merge"), "op_full_join": full_join, "op_anti_join": anti_join,
    "op_theta_join": theta_join, "op_interval_join": interval_join, "op_as_of": as_of_join, "op_self_join": self_join, "op_pivot": pivoted, "op_unpivot": unpivoted,
    "op_aggregates": many_aggregates, "op_windows": windows, "op_top_of_groups": top_of_groups, "op_set_except": sets, "op_lateral": lateral, "op_strings": strings, "op_dates": dates,
    "op_arrays": arrays, "op_json": json_fields, "op_vectors": vectors, "op_bits": bits, "op_recursion": reached,
    "op_file_csv": _through("csv"), "op_file_json": _through("json"), "op_file_orc": _through("orc"), "op_file_parquet": _through("parquet"), "op_file_edge_list": edge_list,
    "op_udf": user_function, "op_udaf": user_aggregate, "op_udtf": user_table_function, "op_element_sides": sides_of_elements,
}

_SUPPLIERS = "SELECT o_custkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"
_PIVOT = "SELECT CAST(year(o_orderdate) AS BIGINT) AS year, count(*) FILTER (o_orderstatus='F') AS n_f, count(*) FILTER (o_orderstatus='O') AS n_o, count(*) FILTER (o_orderstatus='P') AS n_p FROM orders GROUP BY 1"
_FILE = "SELECT o_orderkey, o_custkey, CAST(o_orderdate AS DATE) AS o_orderdate, o_orderstatus FROM orders"
_QUAD = """WITH cell AS (SELECT DISTINCT datediff('day', DATE '2024-01-01', CAST(ts AS DATE))//7 AS step, user_id%50 AS x, CAST(json_extract_string(props,'$.k') AS BIGINT)%50 AS y FROM events),
quad AS (SELECT b AS a, b + 1 AS b, b + 1048577 AS c, b + 1048576 AS d FROM (SELECT step*1099511627776 + y*1048576 + x AS b FROM cell)),
side AS (SELECT a AS eid, least(p,q) AS u, greatest(p,q) AS v FROM (SELECT a, a AS p, b AS q FROM quad UNION ALL SELECT a, b, c FROM quad UNION ALL SELECT a, c, d FROM quad UNION ALL SELECT a, d, a FROM quad))"""

ORACLES: dict[str, str] = {
    "op_join_broadcast": "SELECT s_suppkey, n_regionkey FROM supplier JOIN nation ON s_nationkey = n_nationkey",
    "op_join_shuffle_hash": _SUPPLIERS, "op_join_merge": _SUPPLIERS,
    "op_full_join": "SELECT c_custkey, c_nationkey, s_suppkey, s_nationkey FROM customer FULL JOIN supplier ON c_custkey = s_suppkey",
    "op_anti_join": "SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND l_discount > 0.08)",
    "op_theta_join": "SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_nationkey > 4 * r_regionkey",
    "op_interval_join": "SELECT a.event_id AS signup, b.event_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'error' AND floor(epoch(b.ts)) BETWEEN floor(epoch(a.ts)) AND floor(epoch(a.ts)) + 3600",
    "op_as_of": "SELECT e.event_id, (SELECT max_by(p.event_id, (p.ts, p.event_id)) FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'signup' AND p.ts <= e.ts) AS signup FROM events e",
    "op_self_join": "SELECT a.n_nationkey, b.n_nationkey AS other FROM nation a JOIN nation b USING (n_regionkey) WHERE a.n_nationkey < b.n_nationkey",
    "op_pivot": _PIVOT, "op_unpivot": f"WITH p AS ({_PIVOT}) SELECT year, 'n_f' AS status, n_f AS n FROM p UNION ALL SELECT year, 'n_o', n_o FROM p UNION ALL SELECT year, 'n_p', n_p FROM p",
    "op_aggregates": "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS large, count(DISTINCT l_suppkey) AS suppliers, arg_min(l_orderkey, (l_quantity, l_orderkey)) AS least, arg_max(l_orderkey, (l_quantity, l_orderkey)) AS most, round(var_pop(l_quantity), 6) AS variance, round(covar_pop(l_quantity, l_discount), 6) AS covariance, count(DISTINCT l_linestatus) AS states FROM lineitem GROUP BY l_returnflag",
    "op_windows": "SELECT o_orderkey, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(3) OVER w AS tile, lead(o_orderkey) OVER w AS next, first_value(o_orderkey) OVER w AS first, CAST(sum(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS last_three FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)",
    "op_top_of_groups": "SELECT * FROM (SELECT event_type, user_id, count(*) AS n, row_number() OVER (PARTITION BY event_type ORDER BY count(*) DESC, user_id) AS place FROM events GROUP BY 1, 2) WHERE place <= 3",
    "op_set_except": "SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) GROUP BY k",
    "op_lateral": "SELECT r_regionkey, count(DISTINCT n_nationkey) AS nations, count(s_suppkey) AS suppliers FROM region LEFT JOIN nation ON n_regionkey = r_regionkey LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY r_regionkey",
    "op_strings": "SELECT page_id, CAST(len(string_split(url, '/')) AS BIGINT) AS depth, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, length(html) AS chars, upper(substr(url, 1, 12)) AS head FROM pages",
    "op_dates": "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, datediff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(CAST(o_orderdate AS DATE) + INTERVAL 2 MONTH AS DATE) AS due, isodow(o_orderdate) - 1 AS day FROM orders",
    "op_arrays": "SELECT l_orderkey, CAST(len(a) AS BIGINT) AS n, array_to_string(a[1:2], ',') AS first, CAST(len(list_filter(a, lambda x: x % 2 = 0)) AS BIGINT) AS even, CAST(list_sum(a) AS BIGINT) AS total FROM (SELECT l_orderkey, list_sort(list(DISTINCT l_suppkey)) AS a FROM lineitem GROUP BY l_orderkey)",
    "op_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, '{\"twice\":' || 2 * CAST(json_extract_string(props, '$.k') AS BIGINT) || '}' AS again FROM events",
    "op_vectors": "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 4) AS squared FROM embeddings",
    "op_bits": "SELECT p_partkey, p_partkey << 3 AS up, p_partkey >> 2 AS down, p_partkey & 6 AS masked, CAST(floor(sqrt(p_partkey)) AS BIGINT) AS root, (7 - p_partkey % 7) % 7 AS rest FROM part",
    "op_recursion": REACHED,
    "op_file_csv": _FILE, "op_file_json": _FILE, "op_file_orc": _FILE, "op_file_parquet": _FILE, "op_file_edge_list": "SELECT CAST(n_nationkey AS BIGINT) AS u, CAST(n_regionkey AS BIGINT) AS v FROM nation",
    "op_udf": f"{_QUAD} SELECT a AS eid, CAST(2 AS BIGINT) AS area, CAST(2 AS BIGINT) AS same FROM quad",
    "op_udaf": "SELECT l_orderkey, array_to_string(list_sort(list(DISTINCT l_suppkey))[1:2], ',') AS two FROM lineitem GROUP BY l_orderkey",
    "op_udtf": f"{_QUAD} SELECT u, v, CAST(count(*) AS INT) AS n_elem FROM side GROUP BY u, v", "op_element_sides": f"{_QUAD} SELECT eid, u, v FROM side",
}
