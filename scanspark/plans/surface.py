"""Queries of the operators around the scans: projections, SQL names, and streams of sessions, sliding windows and samples."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from scanspark.cluster import shared_dir
from scanspark.functions.score import phi_poisson_sql
from scanspark.plans.queries import query, r9, u, view_sql
from scanspark.sources import points as src
from scanspark.sources import sql
from scanspark.streaming import windows


def places(points: DataFrame) -> DataFrame:
    return points.select("pid", r9(F.col("x"), "x"), r9(F.col("y"), "y"))


@query(f"with {view_sql('p_orders')}, e as (select min(x) x0, max(x) x1, min(y) y0, max(y) y1 from pts) select pid, round((x - x0) / (x1 - x0), 9) x, round((y - y0) / (y1 - y0), 9) y from pts, e")
def project_unit_box(spark, sf_dir):
    return places(src.unit_box(src.p_orders(spark, sf_dir)))


@query(f"with {view_sql('p_orders')} select pid, round(radians(x * 360.0 - 180.0) * cos(radians(45.0)), 9) x, round(radians(y * 180.0 - 90.0), 9) y from pts")
def project_plane(spark, sf_dir):
    """The orders laid over longitudes and latitudes, then on a plane that is true at 45 degrees."""
    degrees = src.p_orders(spark, sf_dir).withColumn("x", F.col("x") * 360.0 - 180.0).withColumn("y", F.col("y") * 180.0 - 90.0)
    return places(src.project_equirect(degrees, 45.0))


@query(f"with {view_sql('p_orders')} select pid, round(ln(1.0 + x), 9) x, round(y, 9) y from pts")
def project_log_axis(spark, sf_dir):
    return places(src.log_axis(src.p_orders(spark, sf_dir), "x"))


@query(f"""with p as ({src.VIEWS_SQL['r_customer']}), t as (select sum(m) m_all, sum(b) b_all from p), g as (select n_name, sum(m) m_in, sum(b) b_in from p group by 1)
    select n_name, round({phi_poisson_sql('m_in / m_all', 'b_in / b_all')}, 9) phi from g, t where m_in > 0""")
def sql_region_scores(spark, sf_dir):
    sql.register(spark, sf_dir)
    return spark.sql("""select n_name, round(scan_phi(m_in / m_all, b_in / b_all), 9) phi from (select n_name, sum(m) m_in, sum(b) b_in from r_customer group by n_name)
        cross join (select sum(m) m_all, sum(b) b_all from r_customer) where m_in > 0""")


@query(f"with {view_sql('p_orders')}, d as (select * from pts order by {u('sql')}, pid limit 500) select pid, (x - 0.5) * (x - 0.5) + (y - 0.5) * (y - 0.5) <= 0.04 inside from d")
def sql_draw(spark, sf_dir):
    """A draw and a disk predicate by SQL names only."""
    sql.register(spark, sf_dir)
    return spark.sql("select pid, scan_in_disk(x, y, 0.5D, 0.5D, 0.04D) inside from (select *, scan_unit(pid, 'sql') at from p_orders order by at, pid limit 500)")


def event_stream(spark, sf_dir) -> DataFrame:
    schema = src.table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet")
    return stream.select(F.col("event_id").cast("string").alias("pid"), "event_type", F.col("ts").cast("timestamp").alias("ts"), F.lit(1.0).alias("b"), F.when(F.col("event_type") == "error", 1.0).otherwise(0.0).alias("m"))


def replayed(found: DataFrame, mode: str, sink: Callable[[str], Callable] | None = None) -> str:
    """Folder of what a stream gave until its input ended, one part per batch."""
    base = f"{shared_dir(found.sparkSession)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id}")

    found.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").foreachBatch(sink(f"{base}/out") if sink else keep).trigger(availableNow=True).start().awaitTermination()
    return f"{base}/out"


@query("""select "start", count(*)::bigint n, sum(m)::double m from (select unnest([time_bucket(interval '12 hours', ts, timestamp '1970-01-01'), time_bucket(interval '12 hours', ts, timestamp '1970-01-01') - interval '12 hours']) as "start",
    case when event_type = 'error' then 1.0 else 0.0 end m from events) group by 1""")
def stream_sliding_totals(spark, sf_dir):
    """Days that start every twelve hours."""
    totals = windows.window_totals(event_stream(spark, sf_dir), slide="12 hours").select("start", "n", "m")
    out = replayed(totals, "update")
    latest = spark.read.option("basePath", out).parquet(f"{out}/batch=*").groupBy("start").agg(F.max_by(F.struct("n", "m"), "batch").alias("r"))
    return latest.select(F.col("start").cast("timestamp_ntz").alias("start"), "r.n", "r.m")


@query("""with g as (select *, case when ts - lag(ts) over w <= interval '10 minutes' then 0 else 1 end opens from events window w as (partition by event_type order by ts)),
    s as (select *, sum(opens) over (partition by event_type order by ts rows unbounded preceding) k from g),
    t as (select event_type, min(ts) "start", max(ts) + interval '10 minutes' "end", count(*)::bigint n from s group by event_type, k)
    select event_type, "start", "end", n from t where "end" <= (select max(ts) - interval '1 hour' from events)""")
def stream_sessions(spark, sf_dir):
    """Sessions of each event type; those that the watermark has not yet passed stay open and are not given."""
    out = replayed(windows.session_totals(event_stream(spark, sf_dir), ["event_type"]), "append")
    rows = spark.read.option("basePath", out).parquet(f"{out}/batch=*")
    return rows.select("event_type", F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "n")


@query(f"""with p as (select distinct date_trunc('day', ts)::timestamp "start", cast(event_id as varchar) pid from events)
    select "start", pid from p qualify row_number() over (partition by "start" order by {u('stream')}, pid) <= 20""")
def stream_samples(spark, sf_dir):
    """Bottom 20 points of every day of a stream that brings every point twice."""
    points = event_stream(spark, sf_dir)
    once = windows.distinct_points(points.unionByName(event_stream(spark, sf_dir)))
    out = replayed(once, "append", lambda path: windows.sample_sink(path, 20, "stream"))
    return windows.merged_sample(spark, out, 20, "stream").select(F.col("start").cast("timestamp_ntz").alias("start"), "pid")
