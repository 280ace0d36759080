"""The test graphs of FIXTURES.md as queries over the given tables; plain SQL for Spark and DuckDB alike."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

_H10 = "l_partkey % 390 AS src, (l_partkey % 390 + (CASE WHEN l_suppkey % 2 = 0 THEN 1 ELSE -1 END) * (1 + l_linenumber % 3) + 390) % 390 AS dst"
_T1 = "p_partkey - 1 - least(p_partkey - 1, p_size % 50)"
_T10 = "CAST(floor(greatest(p_partkey - 1 - p_size % 10, 0) / 10.0) AS BIGINT)"

FIXTURES: dict[str, str] = {
    "u1": "SELECT DISTINCT o_custkey AS src, CAST(floor(o_totalprice) AS BIGINT) % (SELECT count(*) FROM customer) AS dst FROM orders",
    "u10": "SELECT DISTINCT o_custkey % 230 AS src, CAST(floor(o_totalprice) AS BIGINT) % 230 AS dst FROM orders",
    "h1": "SELECT DISTINCT l_partkey AS src, (l_partkey + (CASE WHEN l_suppkey % 2 = 0 THEN 1 ELSE -1 END) * (1 + l_linenumber % 2) + (SELECT count(*) FROM part)) % (SELECT count(*) FROM part) AS dst FROM lineitem",
    "h10": f"SELECT DISTINCT {_H10} FROM lineitem",
    "m1": "SELECT DISTINCT l_partkey AS src, (l_partkey + (CASE WHEN l_suppkey % 2 = 0 THEN 1 ELSE -1 END) * (CAST(floor(l_quantity) AS BIGINT) % 25) + (SELECT count(*) FROM part)) % (SELECT count(*) FROM part) AS dst FROM lineitem",
    "m10": "SELECT DISTINCT l_partkey % 230 AS src, (l_partkey % 230 + (CASE WHEN l_suppkey % 2 = 0 THEN 1 ELSE -1 END) * (CAST(floor(l_quantity) AS BIGINT) % 21) + 230) % 230 AS dst FROM lineitem",
    "t1": f"SELECT {_T1} AS src, p_partkey AS dst FROM part WHERE p_partkey > 0",
    "t10": f"SELECT {_T10} AS src, p_partkey AS dst FROM part WHERE p_partkey > 0",
    "it1": f"SELECT p_partkey AS src, {_T1} AS dst FROM part WHERE p_partkey > 0",
    "it10": f"SELECT p_partkey AS src, {_T10} AS dst FROM part WHERE p_partkey > 0",
    "geo": "SELECT concat('R', CAST(n_regionkey AS VARCHAR(20))) AS src, concat('N', CAST(n_nationkey AS VARCHAR(20))) AS dst FROM nation UNION SELECT concat('N', CAST(c_nationkey AS VARCHAR(20))), concat('C', CAST(c_custkey AS VARCHAR(20))) FROM customer UNION SELECT concat('C', CAST(o_custkey AS VARCHAR(20))), concat('O', CAST(o_orderkey AS VARCHAR(20))) FROM orders",
    "evnext": "SELECT src, dst FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) q WHERE dst IS NOT NULL",
    "conv": "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
    "dup": "SELECT src, dst FROM (SELECT min(doc_id) OVER (PARTITION BY md5(text)) AS src, doc_id AS dst FROM documents) q WHERE src < dst",
    "w": f"SELECT {_H10}, min(CAST(floor(l_quantity) AS BIGINT)) AS val FROM lineitem GROUP BY 1, 2",
    "rel": f"SELECT {_H10}, round(1 - min(l_discount), 4) AS val FROM lineitem GROUP BY 1, 2",
    "evgap": "SELECT src, dst, CAST(date_part('epoch', later) AS BIGINT) - CAST(date_part('epoch', ts) AS BIGINT) AS val FROM (SELECT event_id AS src, ts, lead(event_id) OVER w AS dst, lead(ts) OVER w AS later FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) q WHERE dst IS NOT NULL",
    "m1w": "SELECT l_partkey AS src, (l_partkey + (CASE WHEN l_suppkey % 2 = 0 THEN 1 ELSE -1 END) * (CAST(floor(l_quantity) AS BIGINT) % 25) + (SELECT count(*) FROM part)) % (SELECT count(*) FROM part) AS dst, min(CAST(floor(l_quantity) AS BIGINT)) AS val FROM lineitem GROUP BY 1, 2",
    "t1w": f"SELECT {_T1} AS src, p_partkey AS dst, CAST(p_size AS BIGINT) AS val FROM part WHERE p_partkey > 0",
}

def views(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    for n in names:
        spark.read.parquet(f"{sf_dir}/{n}.parquet").createOrReplaceTempView(n)


def fixture(spark: SparkSession, sf_dir: str, name: str, repeated: bool = False) -> DataFrame:
    """``repeated``: rows that the text makes distinct come as often as they are, for those who count them once themselves."""
    text = FIXTURES[name]
    if repeated:
        text = text.replace("SELECT DISTINCT", "SELECT", 1)
    views(spark, sf_dir, tuple(t for t in TABLES if f" {t}" in text))
    return spark.sql(text)
