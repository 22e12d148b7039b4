"""Operators around the cubes: scans, sinks, filters, joins, aggregates, windows, set operations, functions, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import sqlfunc
from .operators import background as bg
from .operators import choose
from .runtime import work_dir
from .sources.facts import FACTS, fact, sql, views
from .spec import IcebergSpec
from .streaming import cubes

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
DIMS = FACTS["W3"].dims
W3 = f"WITH f AS ({sql('W3')})"
CELLS = f"{W3}, cells AS (SELECT mon, nation, segment, CAST(GROUPING(mon, nation, segment) AS BIGINT) AS gid, COUNT(*) AS cnt, CAST(SUM(price) AS DOUBLE) AS total, CAST(SUM(price) AS DOUBLE) / COUNT(*) AS avg FROM f GROUP BY CUBE(mon, nation, segment) HAVING COUNT(*) >= 20)"


def register(name: str, run, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle is not None:
        ORACLES[name] = oracle


def on(name: str, run):
    return lambda spark, sf_dir: run(fact(spark, sf_dir, name))


def cells(run):
    return on("W3", lambda f: run(bg.base_first_cube(f, IcebergSpec(DIMS, "price", (), 20))))


def same(name: str, text: str, spark_text: str | None = None) -> None:
    """A statement that both engines read alike; Spark runs it through Catalyst over pruned scans."""
    register(name, lambda spark, d: spark.sql(views(spark, d, spark_text or text)), text)


def round_trip(fmt: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = f"{work_dir(spark)}/{fmt}-{uuid.uuid4().hex}"
        nation = spark.read.parquet(f"{sf_dir}/nation.parquet")
        nation.write.format(fmt).save(path)
        return spark.read.format(fmt).schema(nation.schema).load(path)

    return run


for _f in ("parquet", "csv", "json", "orc"):
    register(f"op_scan_{_f}", round_trip(_f), "SELECT * FROM nation")


def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base cells in a table bucketed by a dim: later group-bys on it need no exchange."""
    name = f"cells_{uuid.uuid4().hex}"
    fact(spark, sf_dir, "W5").groupBy("p_type", "c_mktsegment").agg(F.count(F.lit(1)).alias("n")).write.bucketBy(8, "p_type").saveAsTable(name)
    return spark.table(name).groupBy("p_type").agg(F.sum("n").alias("n"))


register("op_sink_bucketed", bucketed, f"WITH f AS ({sql('W5')}) SELECT p_type, COUNT(*) AS n FROM f GROUP BY p_type")

register("op_filter_slice", cells(lambda c: choose.slice_cells(c, DIMS, segment="BUILDING")), f"{CELLS} SELECT * FROM cells WHERE segment = 'BUILDING'")
register("op_filter_dice", cells(lambda c: choose.dice_cells(c, DIMS, "mon", [1, 2, 3])), f"{CELLS} SELECT * FROM cells WHERE mon IN (1, 2, 3)")
register("op_filter_descendants", cells(lambda c: choose.descendants(c, DIMS, mon=5)), f"{CELLS} SELECT * FROM cells WHERE mon = 5 AND gid <> 3")
register("op_filter_ancestors", cells(lambda c: choose.ancestors_of(c, DIMS, mon=5, segment="BUILDING")), f"{CELLS} SELECT * FROM cells WHERE nation IS NULL AND (mon IS NULL OR mon = 5) AND (segment IS NULL OR segment = 'BUILDING') AND gid <> 2")
register("op_drill", cells(lambda c: choose.drill(c, DIMS, 7, "segment")[1]), f"{CELLS} SELECT * FROM cells WHERE gid = 6")
register("op_pivot", on("W3", lambda f: f.groupBy("mon").pivot("segment", ["BUILDING", "MACHINERY"]).agg(F.count(F.lit(1)))), f"{W3} SELECT mon, NULLIF(COUNT(*) FILTER (segment = 'BUILDING'), 0) AS \"BUILDING\", NULLIF(COUNT(*) FILTER (segment = 'MACHINERY'), 0) AS \"MACHINERY\" FROM f GROUP BY mon")

for _n, _h in (("broadcast", "BROADCAST(nation)"), ("merge", "MERGE(customer)"), ("hash", "SHUFFLE_HASH(customer)")):
    _t = "SELECT {hint}n_name, COUNT(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name"
    same(f"op_join_{_n}", _t.format(hint=""), _t.format(hint=f"/*+ {_h} */ "))
same("op_join_left", "SELECT documents.doc_id, quality FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
same("op_join_semi", "SELECT c_custkey FROM customer SEMI JOIN orders ON c_custkey = o_custkey", "SELECT c_custkey FROM customer LEFT SEMI JOIN orders ON c_custkey = o_custkey")
_anti = "SELECT c_custkey FROM customer {how} JOIN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT' AND o_totalprice > 200000) o ON c_custkey = o_custkey"
same("op_join_anti", _anti.format(how="ANTI"), _anti.format(how="LEFT ANTI"))
same("op_join_cross", "SELECT o_orderkey FROM orders CROSS JOIN (SELECT AVG(CAST(o_totalprice AS DOUBLE)) AS a FROM orders) t WHERE o_totalprice >= 1.5 * a")
same("op_join_range", "SELECT lo, COUNT(*) AS n FROM (SELECT CAST(o_totalprice AS DECIMAL(14,2)) AS p FROM orders) o JOIN (VALUES (0, 100000), (100000, 200000), (200000, 900000)) b(lo, hi) ON p >= lo AND p < hi GROUP BY lo")


def child_parent(c: DataFrame) -> DataFrame:
    """Two-dim cells beside their one-dim parents, by an equi-join on the masked key."""
    child = c.where("gid = 1").select("mon", "nation", F.col("cnt").alias("child"))
    return child.join(c.where("gid = 3").select("mon", F.col("cnt").alias("parent")), "mon")


register("op_join_self", cells(child_parent), f"{CELLS} SELECT a.mon, a.nation, a.cnt AS child, b.cnt AS parent FROM cells a JOIN cells b ON a.mon = b.mon WHERE a.gid = 1 AND b.gid = 3")
register("op_join_nullsafe", cells(lambda c: c.alias("a").join(c.alias("b").where("gid >= 4"), F.col("a.mon").eqNullSafe(F.col("b.mon")) & F.col("a.nation").eqNullSafe(F.col("b.nation")) & F.col("a.segment").eqNullSafe(F.col("b.segment")) & (F.col("a.gid") == F.col("b.gid"))).select("a.gid", "a.cnt", F.col("b.total").alias("total"))), f"{CELLS} SELECT gid, cnt, total FROM cells WHERE gid >= 4")
register("op_join_theta", cells(lambda c: c.where("gid = 6").alias("a").join(c.where("gid = 3").alias("b"), F.col("a.avg") < F.col("b.avg")).groupBy(F.col("a.segment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))), f"{CELLS} SELECT a.segment AS segment, COUNT(*) AS n FROM cells a JOIN cells b ON a.avg < b.avg WHERE a.gid = 6 AND b.gid = 3 GROUP BY 1")
_asof = "SELECT event_id, LAST_VALUE({x}) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_purchase FROM events"
_bought = "CASE WHEN event_type = 'purchase' THEN value END"
same("op_join_asof", _asof.format(x=f"{_bought} IGNORE NULLS"), _asof.format(x=f"{_bought}, TRUE"))

same("op_agg_cube", f"{W3} SELECT mon, segment, COUNT(*) AS n FROM f GROUP BY CUBE(mon, segment)")
same("op_agg_rollup", f"{W3} SELECT mon, segment, COUNT(*) AS n FROM f GROUP BY ROLLUP(mon, segment)")
same("op_agg_grouping_sets", f"{W3} SELECT mon, segment, COUNT(*) AS n FROM f GROUP BY GROUPING SETS ((mon), (segment), ())")
same("op_agg_distinct", f"{W3} SELECT mon, COUNT(DISTINCT nation) AS nations FROM f GROUP BY mon")
register("op_agg_approx_distinct", on("W3", lambda f: f.agg(F.approx_count_distinct("nation").alias("nations"))))
same("op_agg_bool_or", f"{W3} SELECT segment, BOOL_OR(price > 104000) AS large FROM f GROUP BY segment")
same("op_agg_filter", f"{W3} SELECT segment, COUNT(*) FILTER (WHERE price >= 50000) AS n FROM f GROUP BY segment")
register("op_agg_percentile", on("W3", lambda f: f.groupBy("segment").agg(F.round(F.percentile(F.col("price").cast("double"), F.lit(0.9)), 3).alias("p90"))), f"{W3} SELECT segment, round(quantile_cont(CAST(price AS DOUBLE), 0.9), 3) AS p90 FROM f GROUP BY segment")

for _n, _e in {
    "row_number": "CAST(ROW_NUMBER() OVER (PARTITION BY gid ORDER BY avg DESC, mon, nation, segment) AS INT)", "rank": "CAST(RANK() OVER (PARTITION BY gid ORDER BY cnt DESC) AS INT)", "dense_rank": "CAST(DENSE_RANK() OVER (PARTITION BY gid ORDER BY cnt DESC) AS INT)",
    "running": "SUM(cnt) OVER (PARTITION BY gid ORDER BY mon, nation, segment ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)", "lag": "LAG(cnt) OVER (PARTITION BY gid ORDER BY mon, nation, segment)", "ntile": "CAST(NTILE(4) OVER (PARTITION BY gid ORDER BY mon, nation, segment) AS INT)",
    "share": "CAST(cnt AS DOUBLE) / SUM(cnt) OVER (PARTITION BY gid)", "range_frame": "SUM(cnt) OVER (PARTITION BY gid ORDER BY cnt RANGE BETWEEN 10 PRECEDING AND CURRENT ROW)",
}.items():
    _d = f"{CELLS.replace('HAVING COUNT(*) >= 20)', 'HAVING COUNT(*) >= 20 AND GROUPING(mon, nation, segment) IN (1, 3))')} SELECT gid, mon, nation, {_e} AS x FROM cells"
    same(f"op_window_{_n}", _d, _d.replace("GROUPING(mon, nation, segment)", "GROUPING_ID(mon, nation, segment)").replace(" AS BIGINT) AS gid", " AS BIGINT) AS gid"))

same("op_sort", "SELECT n_name FROM nation ORDER BY n_name")
register("op_topn", cells(lambda c: c.orderBy(F.desc("avg"), "gid", "mon", "nation", "segment").limit(20)), f"{CELLS} SELECT * FROM cells ORDER BY avg DESC, gid, mon, nation, segment LIMIT 20")
register("op_limit", cells(lambda c: c.orderBy("gid", "mon", "nation", "segment").limit(50)), f"{CELLS} SELECT * FROM cells ORDER BY gid, mon NULLS FIRST, nation NULLS FIRST, segment NULLS FIRST LIMIT 50")
same("op_except", "SELECT user_id AS k FROM events EXCEPT SELECT user_id AS k FROM events WHERE event_type = 'purchase' AND value > 60")
same("op_except_all", "SELECT o_orderpriority AS k, o_orderstatus AS st FROM orders EXCEPT ALL SELECT o_orderpriority AS k, o_orderstatus AS st FROM orders WHERE o_totalprice > 100000")
for _n, _op in (("union", "UNION ALL"), ("intersect", "INTERSECT")):
    same(f"op_{_n}", f"SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 5000 {_op} SELECT s_nationkey AS k FROM supplier")
same("op_distinct", "SELECT DISTINCT event_type FROM events")
same("op_fn_string", "SELECT page_id, lower(substring(url, 1, 12)) AS head, length(url) AS n, concat_ws('-', split_part(url, ':', 1), CAST(page_id AS VARCHAR(20))) AS tag FROM pages")
same("op_fn_date", "SELECT event_id, CAST(year(ts) AS INT) AS y, CAST(quarter(ts) AS INT) AS q, CAST(dayofmonth(ts) AS INT) AS d, CAST(hour(ts) AS INT) AS h FROM events", "SELECT event_id, year(ts) AS y, quarter(ts) AS q, day(ts) AS d, hour(ts) AS h FROM events")
same("op_fn_math", "SELECT o_orderkey, CAST(floor(o_totalprice / 1000) AS BIGINT) AS b, greatest(o_totalprice, 100000.0::DOUBLE) AS g, abs(o_totalprice - 1000) AS a FROM orders", "SELECT o_orderkey, CAST(floor(o_totalprice / 1000) AS BIGINT) AS b, greatest(o_totalprice, 100000.0D) AS g, abs(o_totalprice - 1000) AS a FROM orders")
register("op_fn_array", lambda spark, d: spark.read.parquet(f"{d}/embeddings.parquet").select("vec_id", F.size("embedding").cast("long").alias("n"), F.element_at("embedding", 1).cast("double").alias("head"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive")), "SELECT vec_id, len(embedding) AS n, CAST(embedding[1] AS DOUBLE) AS head, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
register("op_fn_map", cells(lambda c: c.select("gid", "cnt", F.size(F.map_filter(F.create_map(F.lit("mon"), F.col("mon").cast("string"), F.lit("nation"), "nation", F.lit("segment"), "segment"), lambda k, v: v.isNotNull())).cast("long").alias("fixed"))), f"{CELLS} SELECT gid, cnt, CAST(3 - bit_count(gid) AS BIGINT) AS fixed FROM cells")
register("op_fn_json", lambda spark, d: spark.read.parquet(f"{d}/events.parquet").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
register("op_fn_bit", cells(lambda c: c.select("gid", "cnt", F.bit_count("gid").cast("long").alias("wild"), F.shiftleft(F.lit(1), 3).cast("long").alias("all_cells"))), f"{CELLS} SELECT gid, cnt, CAST(bit_count(gid) AS BIGINT) AS wild, CAST(8 AS BIGINT) AS all_cells FROM cells")
same("op_fn_cast", "SELECT l_orderkey, l_linenumber, CAST(CAST(l_extendedprice AS DECIMAL(12,2)) AS VARCHAR(20)) AS price, COALESCE(NULLIF(l_returnflag, 'N'), '-') AS flag FROM lineitem")


def stream_sql(start: str, having: str) -> str:
    return f"SELECT {start} AS start, event_type, COUNT(*) AS cnt, CAST(SUM(CAST(value AS DECIMAL(14,2))) AS DOUBLE) AS total FROM events GROUP BY ALL HAVING {having}"


# an append stream emits windows that the watermark has closed: those that end an hour before the last event
_closed = "COUNT(*) >= 5 AND SUM(CAST(value AS DECIMAL(14,2))) >= 20 * COUNT(*)"
register("s01_tumbling", cubes.tumbling, f"SELECT * FROM ({stream_sql('date_trunc($$day$$, ts)::TIMESTAMP', _closed)}) WHERE start + INTERVAL 1 DAY <= (SELECT MAX(ts) - INTERVAL 1 HOUR FROM events)".replace("$$day$$", "'day'"))
_six = "date_trunc('day', ts) + to_hours(CAST(floor(hour(ts) / 6) * 6 - 6 * k AS BIGINT))"
register("s02_sliding", cubes.sliding, f"SELECT * FROM (SELECT {_six} AS start, event_type, COUNT(*) AS cnt, CAST(SUM(CAST(value AS DECIMAL(14,2))) AS DOUBLE) AS total FROM events, range(4) r(k) GROUP BY ALL HAVING {_closed}) WHERE start + INTERVAL 1 DAY <= (SELECT MAX(ts) - INTERVAL 1 HOUR FROM events)")
_gaps = "SELECT *, SUM(CASE WHEN ts > before + INTERVAL 30 MINUTE OR before IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM (SELECT *, LAG(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events)"
register("s02_session", cubes.sessions, f"SELECT start, user_id, cnt, total FROM (SELECT MIN(ts) AS start, MAX(ts) + INTERVAL 30 MINUTE AS stop, user_id, COUNT(*) AS cnt, CAST(SUM(CAST(value AS DECIMAL(14,2))) AS DOUBLE) AS total FROM ({_gaps}) GROUP BY user_id, sess) WHERE cnt >= 2 AND stop <= (SELECT MAX(ts) - INTERVAL 1 HOUR FROM events)")
register("s03_running_base", cubes.running_base, "SELECT event_type, user_id, COUNT(*) AS cnt, CAST(SUM(CAST(value AS DECIMAL(14,2))) AS DOUBLE) AS total FROM events GROUP BY ALL")
_cents = "CAST(value AS DECIMAL(14,2))"
register("s04_stateful", cubes.stateful, f"SELECT event_type, user_id, COUNT(*) AS cnt, CAST(SUM({_cents}) AS DOUBLE) AS total, COUNT(*) FILTER ({_cents} >= 60) AS large, COALESCE(CAST(SUM({_cents}) FILTER ({_cents} >= 60) AS DOUBLE), 0) AS large_total FROM events GROUP BY ALL")
register("s05_late", cubes.late, "WITH l AS (SELECT MAX(ts) AS last FROM events), kept AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type FROM events, l WHERE NOT (event_id % 10 = 0 AND ts < last - INTERVAL 3 DAY)) SELECT start, event_type, COUNT(*) AS cnt FROM kept WHERE start + INTERVAL 1 DAY <= (SELECT last - INTERVAL 1 HOUR FROM l) GROUP BY start, event_type")
register("s06_static_join", cubes.enriched, "SELECT c_mktsegment, event_type, COUNT(*) AS cnt, CAST(SUM(CAST(value AS DECIMAL(14,2))) AS DOUBLE) AS total FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL")


_tops = [f"COUNT(*) FILTER (WHERE price >= {a}{b})" for a, b in ((100000, ""), (90000, " AND price < 100000"))], [f"CAST(SUM(price) FILTER (WHERE price >= {a}{b}) AS DOUBLE)" for a, b in ((100000, ""), (90000, " AND price < 100000"))]


def bound_udf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The bound as a SQL function over the bins of each segment: 100,000 and up, 90,000 and up, the rest."""
    sqlfunc.register(spark)
    (c0, c1), (s0, s1) = _tops
    text = f"{sql('W3', 'spark')}"
    return spark.sql(views(spark, sf_dir, f"SELECT segment, topk_ub(array(CAST({c0} AS INT), CAST({c1} AS INT), 1000000), array({s0}, {s1}, 0.0D), array(100000.0D, 90000.0D), 2000) AS bound FROM ({text}) GROUP BY segment"))


(_c0, _c1), (_s0, _s1) = _tops
register("u01_udf", bound_udf, f"{W3} SELECT segment, CASE WHEN {_c0} >= 2000 THEN {_s0} / {_c0} WHEN {_c0} + {_c1} >= 2000 THEN ({_s0} + 100000.0::DOUBLE * (2000 - {_c0})) / 2000 ELSE ({_s0} + {_s1} + 90000.0::DOUBLE * (2000 - {_c0} - {_c1})) / 2000 END AS bound FROM f GROUP BY segment")


def mean_udaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlfunc.register(spark)
    return spark.sql(views(spark, sf_dir, f"SELECT nation, round(topk_mean(CAST(price AS DOUBLE), 20), 3) AS top FROM ({sql('W3', 'spark')}) GROUP BY nation"))


register("u02_udaf", mean_udaf, f"{W3} SELECT nation, round(CAST(list_sum(max(price, 20)) AS DOUBLE) / 20, 3) AS top FROM f GROUP BY nation")


def expand_udtf(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlfunc.register(spark)
    return spark.sql(views(spark, sf_dir, "SELECT gid, key, COUNT(*) AS n FROM (SELECT l_returnflag AS a, l_linestatus AS b FROM lineitem) l, LATERAL cell_expand(l.a, l.b) GROUP BY gid, key"))


register("u03_udtf", expand_udtf, "SELECT CAST(GROUPING(l_returnflag, l_linestatus) AS INT) AS gid, COALESCE(l_returnflag, '*') || '|' || COALESCE(l_linestatus, '*') AS key, COUNT(*) AS n FROM lineitem GROUP BY CUBE(l_returnflag, l_linestatus)")


def sql_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    fact(spark, sf_dir, "W3").createOrReplaceTempView("w3_facts")
    return sqlfunc.iceberg_view(spark, "w3_facts", list(DIMS), "price", {"avg >=": 55000}, 50)


register("u04_sql_view", sql_view, f"{W3} SELECT mon, nation, segment, CAST(GROUPING(mon, nation, segment) AS BIGINT) AS gid, COUNT(*) AS cnt, CAST(SUM(price) AS DOUBLE) AS total, CAST(SUM(price) AS DOUBLE) / COUNT(*) AS avg FROM f GROUP BY CUBE(mon, nation, segment) HAVING COUNT(*) >= 50 AND SUM(price) >= 55000 * COUNT(*)")

