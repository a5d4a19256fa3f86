"""Point tables: adapter with validation, the views over the given tables, readers and writers, projections."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from scanspark.functions.hashing import unit_hash, unit_hash_sql


def as_points(df: DataFrame, pid: str | Column, x: str | Column, y: str | Column, b: str | Column = "1", m: str | Column = "0", on_bad: str = "fail") -> DataFrame:
    """``pid STRING, x, y, b, m DOUBLE`` from columns or SQL text.

    Bad rows (null or not finite coordinates, negative or null weights, null pid) fail the job when read
    or are dropped (``on_bad='drop'``). Decimals become doubles.
    """
    col = lambda v: F.expr(v) if isinstance(v, str) else v
    out = df.select(col(pid).cast("string").alias("pid"), *[col(v).cast("double").alias(n) for n, v in (("x", x), ("y", y), ("b", b), ("m", m))])
    finite = lambda c: F.col(c).isNotNull() & ~F.isnan(c) & (F.abs(F.col(c)) < float("inf"))
    ok = F.col("pid").isNotNull() & finite("x") & finite("y") & finite("b") & finite("m") & (F.col("b") >= 0) & (F.col("m") >= 0)
    if on_bad == "drop":
        return out.where(ok)
    checked = F.when(ok, F.col("pid")).otherwise(F.raise_error(F.lit("point with bad coordinates or weights")).cast("string"))
    return out.withColumn("pid", checked)


def totals(points: DataFrame) -> dict:
    """Row count, baseline and measured totals, rows of either weight, whether weights are other than 0 and 1; raises on an empty total."""
    odd = (F.col("b") != 1) | ~F.col("m").isin(0.0, 1.0)
    r = points.agg(
        F.count("*").alias("n"), F.sum("b").alias("b"), F.sum("m").alias("m"), F.count(F.when(F.col("m") > 0, 1)).alias("n_m"), F.count(F.when(F.col("b") > 0, 1)).alias("n_b"),
        F.coalesce(F.max(odd), F.lit(False)).alias("weighted"),
    ).first()
    if not r["b"] or not r["m"]:
        raise ValueError("points need a positive baseline and a positive measured total")
    return r.asDict()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _days(ts: str, start: str, span: int) -> Column:
    return F.date_diff(F.col(ts).cast("date"), F.lit(start).cast("date")).cast("double") / float(span)


#: Key columns that identify a line.
LINE_KEY = "concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(round(l_extendedprice * 100) as bigint), date_diff(cast(l_shipdate as date), date'1970-01-01'))"


def p_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return as_points(o, "o_orderkey", (F.col("o_totalprice") - 1000.0) / 499000.0, _days("o_orderdate", "1995-01-01", 2404), "1", "if(o_orderpriority = '1-URGENT', 1, 0)")


def p_lineitem(spark: SparkSession, sf_dir: str, weighted: bool = False) -> DataFrame:
    li = table(spark, sf_dir, "lineitem")
    b, m = ("l_quantity", "if(l_returnflag = 'R', l_quantity, 0)") if weighted else ("1", "if(l_returnflag = 'R', 1, 0)")
    return as_points(li, LINE_KEY, (F.col("l_extendedprice") - 900.0) / 104100.0, _days("l_shipdate", "1995-01-02", 2498), b, m)


def p_events(spark: SparkSession, sf_dir: str, raw: bool = False) -> DataFrame:
    e = table(spark, sf_dir, "events")
    seconds = (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lit("2024-01-01 00:00:00").cast("timestamp"))) / F.lit(1e6)
    y = F.col("value") / 601.0 if raw else F.ln(1.0 + F.col("value")) / math.log(601.0)
    return as_points(e, "event_id", seconds / 2592000.0, y, "1", "if(event_type = 'error', 1, 0)")


def p_embed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_points(table(spark, sf_dir, "embeddings"), "vec_id", "embedding[0]", "embedding[1]", "1", "if(label = 3, 1, 0)")


def p_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = table(spark, sf_dir, "documents").select("doc_id", "n_chars").join(table(spark, sf_dir, "labels").select("doc_id", "toxic"), "doc_id")
    return as_points(joined, "doc_id", F.ln(F.col("n_chars").cast("double")) / math.log(131072.0), unit_hash(F.col("doc_id"), "docs"), "1", "toxic")


def r_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers with their nation and region names: predefined regions."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("pid"), "c_nationkey", "c_mktsegment")
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    r = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    joined = c.join(n, c.c_nationkey == n.n_nationkey).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.select(F.col("pid").cast("string").alias("pid"), "r_name", "n_name", F.lit(1.0).alias("b"), F.when(F.col("c_mktsegment") == "BUILDING", 1.0).otherwise(0.0).alias("m"))


#: The same views as DuckDB text, for the oracles.
VIEWS_SQL = {
    "p_orders": "select cast(o_orderkey as varchar) pid, (o_totalprice - 1000.0) / 499000.0 x, cast(date_diff('day', date '1995-01-01', cast(o_orderdate as date)) as double) / 2404.0 y, 1.0::double b, case when o_orderpriority = '1-URGENT' then 1.0 else 0.0 end::double m from orders",
    "p_lineitem": "select concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(round(l_extendedprice * 100) as bigint), date_diff('day', date '1970-01-01', cast(l_shipdate as date))) pid, (l_extendedprice - 900.0) / 104100.0 x, cast(date_diff('day', date '1995-01-02', cast(l_shipdate as date)) as double) / 2498.0 y, 1.0::double b, case when l_returnflag = 'R' then 1.0 else 0.0 end::double m from lineitem",
    "p_lineitem_w": "select concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(round(l_extendedprice * 100) as bigint), date_diff('day', date '1970-01-01', cast(l_shipdate as date))) pid, (l_extendedprice - 900.0) / 104100.0 x, cast(date_diff('day', date '1995-01-02', cast(l_shipdate as date)) as double) / 2498.0 y, cast(l_quantity as double) b, case when l_returnflag = 'R' then cast(l_quantity as double) else 0.0 end m from lineitem",
    "p_events": "select cast(event_id as varchar) pid, (epoch_us(ts) - epoch_us(timestamp '2024-01-01')) / 1e6 / 2592000.0 x, ln(1.0 + value) / ln(601.0) y, 1.0::double b, case when event_type = 'error' then 1.0 else 0.0 end::double m from events",
    "p_embed": "select cast(vec_id as varchar) pid, cast(embedding[1] as double) x, cast(embedding[2] as double) y, 1.0::double b, case when label = 3 then 1.0 else 0.0 end::double m from embeddings",
    "p_docs": f"select cast(d.doc_id as varchar) pid, ln(cast(n_chars as double)) / ln(131072.0) x, {unit_hash_sql('d.doc_id', chr(39) + 'docs' + chr(39))} y, 1.0::double b, cast(toxic as double) m from documents d join labels l on d.doc_id = l.doc_id",
    "r_customer": "select cast(c_custkey as varchar) pid, r_name, n_name, 1.0::double b, case when c_mktsegment = 'BUILDING' then 1.0 else 0.0 end::double m from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
}


def read_points(spark: SparkSession, path: str, kind: str = "parquet", **columns) -> DataFrame:
    """Points from Parquet, CSV, JSON or ORC files; ``columns`` as in ``as_points``."""
    reader = spark.read.option("header", True) if kind == "csv" else spark.read
    return as_points(reader.format(kind).load(path), **columns)


def write_result(df: DataFrame, path: str, kind: str = "parquet", by: str | None = None, mode: str = "overwrite") -> None:
    writer = df.write.mode(mode)
    (writer.partitionBy(by) if by else writer).format(kind).save(path)


def unit_box(points: DataFrame) -> DataFrame:
    """Both axes scaled to [0, 1]; one extra aggregate over the points."""
    r = points.agg(*[f(c).alias(f"{c}{i}") for c in ("x", "y") for i, f in enumerate((F.min, F.max))]).first()
    scale = lambda c: (F.col(c) - r[f"{c}0"]) / ((r[f"{c}1"] - r[f"{c}0"]) or 1.0)
    return points.withColumn("x", scale("x")).withColumn("y", scale("y"))


def project_equirect(points: DataFrame, latitude: float) -> DataFrame:
    """Degrees to a plane that is true along one latitude."""
    return points.withColumn("x", F.radians("x") * math.cos(math.radians(latitude))).withColumn("y", F.radians("y"))


def log_axis(points: DataFrame, axis: str) -> DataFrame:
    return points.withColumn(axis, F.log1p(axis))
