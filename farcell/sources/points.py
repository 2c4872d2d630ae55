"""Point sets on the given tables, as Spark frames and as SQL text for the comparison runs.

Coordinates are whole numbers on a lattice of side 100000: (value - low) * 100000 div (high - low), bounds declared here
and never taken from the data.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

SIDE = 100_000


@dataclass(frozen=True)
class PointSet:
    """Expressions in the common part of both dialects; {div} is whole division, {days:c:origin} a day count."""

    table: str
    pid: str
    x: str
    x_box: tuple[int, int]
    y: str
    y_box: tuple[int, int]
    source: str = ""


def cents(c: str) -> str:
    return f"CAST(round({c} * 100) AS BIGINT)"


PRICE = cents("l_extendedprice")
LINE_ID = "((((l_orderkey * 8 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey) * 4096 + DAYS(l_shipdate,1992-01-01))"
SETS = {
    "PT_ORDERS": PointSet("orders", "o_orderkey", cents("o_totalprice"), (0, 50000000), "DAYS(o_orderdate,1995-01-01)", (0, 2500)),
    "PT_LINE": PointSet("lineitem", LINE_ID, PRICE, (0, 10500000), "CAST(l_quantity AS BIGINT)", (0, 50)),
    "PT_LINE_DATE": PointSet("lineitem", LINE_ID, PRICE, (0, 10500000), "DAYS(l_shipdate,1995-01-01)", (0, 2510)),
    "PT_CUST": PointSet("customer", "c_custkey", cents("c_acctbal"), (-100000, 1000000), "c_nationkey", (0, 24)),
    "PT_PART": PointSet("part", "p_partkey", cents("p_retailprice"), (90000, 100000), "p_size", (0, 50)),
    "PT_EVENTS": PointSet("events", "event_id", cents("value"), (0, 60000), "SECONDS(ts,2024-01-01)", (0, 2592000)),
    "PT_DOCS": PointSet("documents", "doc_id", "n_chars", (0, 131072), "WORDS(text)", (0, 20480)),
    "PT_CUSTAGG": PointSet("orders", "pid", "v", (0, 800000000), "w", (0, 64), f"(SELECT o_custkey AS pid, CAST(sum({cents('o_totalprice')}) AS BIGINT) AS v, count(*) AS w FROM orders GROUP BY o_custkey)"),
    "QG_SUPP": PointSet("supplier", "s_suppkey", cents("s_acctbal"), (-100000, 1000000), "s_nationkey", (0, 24)),
}
CLUSTER_X = f"((c_nationkey * 37 + 11) % 25) * 4000 + ({cents('c_acctbal')} + 100000) * 3000 DIV 1100000"
CLUSTER_Y = "((c_nationkey * 14 + 3) % 25) * 4000 + c_custkey * 7919 % 3000"
# sets whose coordinates are on the lattice already: table, id, x, y
READY = {
    "PT_CLUST": ("customer", "c_custkey", CLUSTER_X, CLUSTER_Y),
    "PT_EMB": ("embeddings", "vec_id", "CAST(floor((CAST(ELEMENT(embedding,1) AS DOUBLE) + 0.5) * 100000) AS BIGINT)", "CAST(floor((CAST(ELEMENT(embedding,2) AS DOUBLE) + 0.5) * 100000) AS BIGINT)"),
    "QG_PARAB": ("customer", "c_custkey", "c_custkey", "c_custkey * c_custkey"),
}


def _dialect(sql: str, duck: bool) -> str:
    import re

    one = {
        r"DAYS\((\w+),([\d-]+)\)": r"CAST(datediff('day', DATE '\2', CAST(\1 AS DATE)) AS BIGINT)" if duck else r"CAST(datediff(CAST(\1 AS DATE), DATE'\2') AS BIGINT)",
        r"SECONDS\((\w+),([\d-]+)\)": r"CAST(floor(epoch(CAST(\1 AS TIMESTAMP)) - epoch(TIMESTAMP '\2')) AS BIGINT)" if duck else r"CAST(timestampdiff(SECOND, TIMESTAMP_NTZ'\2', CAST(\1 AS TIMESTAMP_NTZ)) AS BIGINT)",
        r"WORDS\((\w+)\)": r"CAST(len(string_split(\1, ' ')) AS BIGINT)" if duck else r"CAST(size(split(\1, ' ')) AS BIGINT)",
        r"ELEMENT\((\w+),(\d+)\)": r"\1[\2]" if duck else r"element_at(\1, \2)",
        r" DIV ": " // " if duck else " DIV ",
    }
    for a, b in one.items():
        sql = re.sub(a, b, sql)
    return sql


def points_sql(name: str, duck: bool = True) -> str:
    """SELECT pid, x, y of a set, in DuckDB's or Spark's dialect."""
    if name == "PT_MAP":
        parts = [f"SELECT {pid} AS pid, x, y FROM ({points_sql(n, duck)}) t" for n, pid in (("PT_LINE", "pid"), ("PT_EVENTS", "-(2 * pid + 1)"), ("PT_DOCS", "-(2 * pid + 2)"))]
        return " UNION ALL ".join(parts)
    if name in READY:
        table, pid, x, y = READY[name]
        return _dialect(f"SELECT CAST({pid} AS BIGINT) AS pid, CAST({x} AS BIGINT) AS x, CAST({y} AS BIGINT) AS y FROM {table}", duck)
    s = SETS[name]

    def lattice(v: str, box: tuple[int, int]) -> str:
        return f"(CAST({v} AS BIGINT) - ({box[0]})) * {SIDE} DIV {box[1] - box[0]}"

    return _dialect(f"SELECT CAST({s.pid} AS BIGINT) AS pid, {lattice(s.x, s.x_box)} AS x, {lattice(s.y, s.y_box)} AS y FROM {s.source or s.table} WHERE {s.x} IS NOT NULL AND {s.y} IS NOT NULL", duck)


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Spark SQL over the tables of sf_dir, named as in the catalogue; Spark scans only what the text reads."""
    import re

    names = {t for t in TABLES if re.search(rf"\b(?:FROM|JOIN)\s+{t}\b", sql)}
    for t in names:
        sql = re.sub(rf"\b(FROM|JOIN)\s+{t}\b", rf"\1 {{{t}}}", sql)
    return spark.sql(sql, **{t: table(spark, sf_dir, t) for t in names})


def load_points(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(pid, x, y) of a set; only the columns that its coordinates need are read."""
    return run_sql(spark, sf_dir, points_sql(name, duck=False))


def window_sql(inner: str, area_percent: float, x0: int = 30000, y0: int = 40000, first: int | None = None) -> str:
    """A query group squeezed into a square window that has area_percent of the space; optionally its first ids."""
    import math

    side = math.isqrt(int(area_percent * 10**10 / 100))
    x0, y0 = min(x0, SIDE - side), min(y0, SIDE - side)
    where = f" WHERE pid <= {first}" if first else ""
    return f"SELECT pid, {x0} + x * {side} DIV {SIDE} AS x, {y0} + y * {side} DIV {SIDE} AS y FROM ({inner}) g{where}"


def group_sql(name: str, area_percent: float, first: int | None = None, duck: bool = True) -> str:
    return _dialect(window_sql(points_sql(name, duck), area_percent, first=first), duck)


def load_group(spark: SparkSession, sf_dir: str, name: str, area_percent: float, first: int | None = None) -> DataFrame:
    return run_sql(spark, sf_dir, group_sql(name, area_percent, first, duck=False))


def as_points(df: DataFrame, pid: str, x: str, y: str, x_box: tuple[int, int], y_box: tuple[int, int]) -> DataFrame:
    """Any two whole-number expressions as lattice points; rows without a coordinate are left out."""
    lattice = lambda v, b: f"(CAST({v} AS BIGINT) - ({b[0]})) * {SIDE} DIV {b[1] - b[0]}"
    return df.where(f"({x}) IS NOT NULL AND ({y}) IS NOT NULL").selectExpr(f"CAST({pid} AS BIGINT) AS pid", f"{lattice(x, x_box)} AS x", f"{lattice(y, y_box)} AS y")


def read_points(spark: SparkSession, path: str, kind: str = "csv") -> DataFrame:
    """(pid, x, y) from CSV, JSON, ORC or Parquet with a fixed schema; malformed rows fail the read."""
    reader = spark.read.schema("pid long, x long, y long")
    return (reader.option("mode", "FAILFAST") if kind in ("csv", "json") else reader).format(kind).load(path)


def save(df: DataFrame, path: str, kind: str = "parquet", by: tuple[str, ...] = ()) -> None:
    writer = df.write.format(kind).mode("overwrite")
    (writer.partitionBy(*by) if by else writer).save(path)
