"""The SQL surface: views of the coded trees beside the SQL functions."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..functions import sql, udfs
from .pages import dom_nodes
from .tables import calendar_events, trade_tree


def register(spark: SparkSession, sf_dir: str) -> dict[str, int]:
    """Views trade_region .. trade_lineitem, dom_nodes and calendar_events, and all functions; gives the trees' heights."""
    sql.register(spark)
    udfs.register(spark)
    trade, meta = trade_tree(spark, sf_dir)
    for name, level in trade.items():
        level.createOrReplaceTempView(f"trade_{name}")
    dom, dom_meta = dom_nodes(spark, sf_dir)
    dom.createOrReplaceTempView("dom_nodes")
    calendar, calendar_meta = calendar_events(spark, sf_dir)
    calendar.createOrReplaceTempView("calendar_events")
    return {"trade": meta.height, "dom": dom_meta.height, "calendar": calendar_meta.height}
