"""Fact tables over the given tables, as DataFrames and as the SQL that says the same."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..runtime import reach

_LINE = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey"
_FIVE = "l_returnflag, l_linestatus, p_type, o_orderpriority, c_mktsegment"
_PRICE = "CAST(l_extendedprice AS DECIMAL(14,2))"
_PROFIT = "CAST(CAST(l_extendedprice AS DECIMAL(12,2)) * (1 - CAST(l_discount AS DECIMAL(4,2))) - 2 * CAST(l_quantity AS DECIMAL(8,2)) * CAST(p_retailprice AS DECIMAL(10,2)) AS DECIMAL(14,2))"


@dataclass(frozen=True)
class Fact:
    """sql: one SELECT that Spark and DuckDB both read, with the measure as price."""

    dims: tuple[str, ...]
    sql: str


def _i(x: str) -> str:
    return f"CAST({x} AS INT)"


FACTS = {
    "W3": Fact(("mon", "nation", "segment"), f"SELECT {_i('month(l_shipdate)')} AS mon, n_name AS nation, c_mktsegment AS segment, {_PRICE} AS price FROM {_LINE} JOIN nation ON c_nationkey = n_nationkey"),
    "W5": Fact(("l_returnflag", "l_linestatus", "p_type", "o_orderpriority", "c_mktsegment"), f"SELECT {_FIVE}, {_PRICE} AS price FROM {_LINE} JOIN part ON l_partkey = p_partkey"),
    "W7": Fact(("l_returnflag", "l_linestatus", "p_type", "o_orderpriority", "c_mktsegment", "yr", "l_linenumber"), f"SELECT {_FIVE}, {_i('year(l_shipdate)')} AS yr, l_linenumber, {_PRICE} AS price FROM {_LINE} JOIN part ON l_partkey = p_partkey"),
    "W10": Fact(("l_returnflag", "l_linestatus", "p_type", "o_orderpriority", "c_mktsegment", "yr", "l_linenumber", "mon", "disc", "tax"), f"SELECT {_FIVE}, {_i('year(l_shipdate)')} AS yr, l_linenumber, {_i('month(l_shipdate)')} AS mon, CAST(l_discount AS DECIMAL(4,2)) AS disc, CAST(l_tax AS DECIMAL(4,2)) AS tax, {_PRICE} AS price FROM {_LINE} JOIN part ON l_partkey = p_partkey"),
    "WK": Fact(("p_type", "p_brand", "p_size", "l_returnflag", "c_mktsegment"), f"SELECT p_type, p_brand, p_size, l_returnflag, c_mktsegment, {_PRICE} AS price FROM {_LINE} JOIN part ON l_partkey = p_partkey"),
    "WP": Fact(("yr", "mon", "nation", "segment"), f"SELECT {_i('year(l_shipdate)')} AS yr, {_i('month(l_shipdate)')} AS mon, n_name AS nation, c_mktsegment AS segment, {_PROFIT} AS price FROM {_LINE} JOIN part ON l_partkey = p_partkey JOIN nation ON c_nationkey = n_nationkey"),
    "W3P": Fact(("mon", "nation", "segment"), f"SELECT {_i('month(l_shipdate)')} AS mon, n_name AS nation, c_mktsegment AS segment, o_custkey, {_PRICE} AS price, {_PROFIT} AS profit FROM {_LINE} JOIN part ON l_partkey = p_partkey JOIN nation ON c_nationkey = n_nationkey"),
    "WO": Fact(("yr", "o_orderstatus", "o_orderpriority", "segment", "nation"), f"SELECT {_i('year(o_orderdate)')} AS yr, o_orderstatus, o_orderpriority, c_mktsegment AS segment, n_name AS nation, CAST(o_totalprice AS DECIMAL(14,2)) AS price FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"),
    "WE": Fact(("event_type", "dow", "hr", "user_id"), f"SELECT event_type, {_i('date_diff_days')} AS dow, {_i('hour(ts)')} AS hr, user_id, CAST(value AS DECIMAL(14,2)) AS price FROM events"),
    "WD": Fact(("lang", "source", "quality", "toxic"), "SELECT lang, source, quality, toxic, CAST(n_chars AS DECIMAL(14,2)) AS price FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id"),
    "WC": Fact(("segment", "nation"), "SELECT c_mktsegment AS segment, n_name AS nation, CAST(c_acctbal AS DECIMAL(14,2)) AS price FROM customer JOIN nation ON c_nationkey = n_nationkey"),
    "WV": Fact(("role", "turn"), "SELECT role, CAST(turn AS INT) AS turn, CAST(length(text) AS DECIMAL(14,2)) AS price FROM conversations"),
    "WB": Fact(("width",), "SELECT CAST(length(text) / 50 AS INT) AS width, CAST(length(text) AS DECIMAL(14,2)) AS price FROM benchmark"),
    "WG": Fact(("scheme", "secure"), "SELECT split_part(url, ':', 1) AS scheme, url LIKE '%utm%' AS secure, CAST(length(html) AS DECIMAL(14,2)) AS price FROM pages"),
}
FACTS["WE"] = Fact(FACTS["WE"].dims, FACTS["WE"].sql.replace(_i("date_diff_days"), _i("{dow}")))
FACTS["WB"] = Fact(("width",), FACTS["WB"].sql.replace("CAST(length(text) / 50 AS INT)", "CAST(floor(length(text) / 50) AS INT)"))
DOW = {"spark": "weekday(ts)", "duck": "isodow(ts) - 1"}


def sql(name: str, engine: str = "duck") -> str:
    return FACTS[name].sql.replace("{dow}", DOW[engine])


def views(spark: SparkSession, sf_dir: str, text: str) -> str:
    """`text` with each table name replaced by a temp view over sf_dir; only the tables it names are opened."""
    import re
    import zlib

    tables = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
    for t in tables:
        if re.search(rf"\b(?:FROM|JOIN) {t}\b", text):
            view = f"{t}_{zlib.crc32(sf_dir.encode()):08x}"
            spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(view)
            text = re.sub(rf"\b(FROM|JOIN) {t}\b", rf"\1 {view} AS {t}", text)
    return text


def fact(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The fact as one plan: column-pruned scans and equi-joins; join strategies are left to the planner."""
    reach(spark)
    return spark.sql(views(spark, sf_dir, sql(name, "spark")))
