"""SQL surface: the point views and the scan's functions under names that ``spark.sql`` can use."""

from __future__ import annotations

from pyspark.sql import SparkSession

from scanspark.sources import points as src

VIEWS = {"p_orders": src.p_orders, "p_lineitem": src.p_lineitem, "p_events": src.p_events, "p_embed": src.p_embed, "p_docs": src.p_docs, "r_customer": src.r_customer}

#: Name and arguments, and the expression; the same formulas as in functions/.
FUNCTIONS = {
    "scan_phi(m double, b double)": """case when m <= 0 then 0D when b <= 0 then double('inf') else m * ln(m / b) end
        + case when m >= 1 then 0D when b >= 1 then double('inf') else (1 - m) * ln((1 - m) / (1 - b)) end""",
    "scan_unit(pid string, salt string)": "cast(conv(substr(md5(concat(salt, ':', pid)), 1, 13), 16, 10) as double) / 4503599627370496D",
    "scan_in_disk(x double, y double, cx double, cy double, radius2 double)": "(x - cx) * (x - cx) + (y - cy) * (y - cy) <= radius2",
}
RETURNS = {"scan_in_disk": "boolean"}


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views of the point tables and temporary SQL functions, which Catalyst inlines; a later call replaces them."""
    for name, make in VIEWS.items():
        make(spark, sf_dir).createOrReplaceTempView(name)
    for head, body in FUNCTIONS.items():
        spark.sql(f"create or replace temporary function {head} returns {RETURNS.get(head.split('(')[0], 'double')} return {body}")
