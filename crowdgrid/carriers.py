"""Movers derived from the given tables, as one SQL text that Spark and DuckDB both run.

A deterministic stand-in for a generator of vehicles on a route network: two-way routes between D uniformly spread
destinations, three groups of top speeds, speeding up when leaving and slowing down when arriving. All values are integers;
operands of whole-number division are non-negative, and signed steps are floors of doubles, so both engines agree exactly.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CARRIERS = ("orders", "lineitem", "customer", "embeddings", "events")

# Per table: key of origin, key of destination, phase, top speed, report tick, label, row filter.
_ROUTES = {
    "orders": ("o_custkey", "31 * o_orderkey + 7", "7919 * o_orderkey + {price:o_totalprice}", "CASE o_orderstatus WHEN 'F' THEN 750 WHEN 'O' THEN 1500 ELSE 3000 END", "-(o_orderkey % {U})", "o_orderkey"),
    "lineitem": ("l_partkey", "31 * l_suppkey + l_orderkey + 7", "7919 * l_orderkey + {price:l_extendedprice}", "CASE l_returnflag WHEN 'A' THEN 750 WHEN 'N' THEN 1500 ELSE 3000 END", "-(l_orderkey % {U})", "8 * l_orderkey + l_linenumber"),
    "customer": ("c_custkey", "31 * c_custkey + 7", "7919 * c_custkey + {price:c_acctbal + 1000}", "CASE WHEN c_mktsegment IN ('AUTOMOBILE', 'HOUSEHOLD') THEN 750 WHEN c_mktsegment IN ('BUILDING', 'MACHINERY') THEN 1500 ELSE 3000 END", "-(c_custkey % {U})", "c_custkey"),
    "events": ("user_id + event_id", "31 * event_id + {k}", "7919 * event_id + {price:value}", "CASE user_id % 3 WHEN 0 THEN 750 WHEN 1 THEN 1500 ELSE 3000 END", "{tick}", "user_id"),
}


def mover_sql(carrier: str, engine: str = "spark", destinations: int = 50, update: int = 60, extra: str = "", where: str = "") -> str:
    """SELECT of ``mover_id, t_upd, x, y, vx, vy`` (and ``extra`` columns) from a table."""
    div = "div" if engine == "spark" else "//"
    big, real = "BIGINT", "DOUBLE"
    if carrier == "embeddings":
        item = (lambda k: f"embedding[{k - 1}]") if engine == "spark" else (lambda k: f"embedding[{k}]")
        place = lambda k: f"CAST(floor((CAST({item(k)} AS {real}) + CAST(0.5 AS {real})) * 1000000) AS {big})"
        speed = lambda k: f"CAST(floor(CAST({item(k)} AS {real}) * 3000) AS {big})"
        key = "vec_id"
        return f"SELECT CAST({key} AS {big}) AS mover_id, CAST(0 AS {big}) AS t_upd, {place(1)} AS x, {place(2)} AS y, {speed(3)} AS vx, {speed(4)} AS vy{extra} FROM embeddings{where}"
    a, b, phase, top, tick, label = _ROUTES[carrier]
    fill = lambda s: _fill(s, engine, update, big, real)
    at = lambda d, p, q, r, m: f"(({p} * {d} * {d} + {q} * {d} + {r}) % {m}) * 1000000 {div} {m}"
    d = destinations
    return f"""
SELECT mover_id, t_upd,
  xa + CAST(floor(CAST((xb - xa) * f AS {real}) / CAST(1000 AS {real})) AS {big}) AS x,
  ya + CAST(floor(CAST((yb - ya) * f AS {real}) / CAST(1000 AS {real})) AS {big}) AS y,
  CASE WHEN far = 0 THEN CAST(0 AS {big}) ELSE CAST(floor(speed * CAST(xb - xa AS {real}) / far) AS {big}) END AS vx,
  CASE WHEN far = 0 THEN CAST(0 AS {big}) ELSE CAST(floor(speed * CAST(yb - ya AS {real}) / far) AS {big}) END AS vy{extra}
FROM (SELECT *, sqrt(CAST((xb - xa) * (xb - xa) + (yb - ya) * (yb - ya) AS {real})) AS far,
    CASE WHEN ph < 250 THEN 2 * ph * ph {div} 750 WHEN ph < 750 THEN (2 * ph - 250) * 1000 {div} 1500 ELSE 1000 - 2 * (1000 - ph) * (1000 - ph) {div} 750 END AS f,
    CAST(top AS {real}) * CAST(CASE WHEN ph < 250 THEN ph + 1 WHEN ph < 750 THEN 250 ELSE 1000 - ph END AS {real}) / CAST(250 AS {real}) AS speed
  FROM (SELECT *, {at('da', 7919, 104729, 12345, 99991)} AS xa, {at('da', 6101, 52361, 777, 99989)} AS ya, {at('db', 7919, 104729, 12345, 99991)} AS xb, {at('db', 6101, 52361, 777, 99989)} AS yb
    FROM (SELECT *, CASE WHEN d0 = da THEN (d0 + 1) % {d} ELSE d0 END AS db
      FROM (SELECT *, CAST(({fill(a)}) % {d} AS {big}) AS da, CAST(({fill(b)}) % {d} AS {big}) AS d0, CAST(({fill(phase)}) % 1000 AS {big}) AS ph,
          CAST({top} AS {big}) AS top, CAST({fill(tick)} AS {big}) AS t_upd, CAST({label} AS {big}) AS mover_id FROM {carrier}{where}) r0) r1) r2) r3"""


def _fill(text: str, engine: str, update: int, big: str, real: str) -> str:
    while "{price:" in text:
        head, _, rest = text.partition("{price:")
        value, _, tail = rest.partition("}")
        text = f"{head}CAST(round(CAST(100 AS {real}) * CAST({value} AS {real})) AS {big}){tail}"
    k = f"CAST(get_json_object(props, '$.k') AS {big})" if engine == "spark" else f"CAST(json_extract_string(props, '$.k') AS {big})"
    epoch = f"CAST(unix_timestamp(CAST(ts AS TIMESTAMP)) AS {big})" if engine == "spark" else f"CAST(floor(epoch(ts)) AS {big})"
    tick = f"({epoch} - 1704067200) {'div' if engine == 'spark' else '//'} 640"
    return text.replace("{k}", k).replace("{tick}", tick).replace("{U}", str(update))


def movers(spark: SparkSession, sf_dir: str, carrier: str = "orders", destinations: int = 50, update: int = 60, extra: str = "", where: str = "") -> DataFrame:
    """The movers of a table; only the columns used are read.

    Rows pass through a generator of one row each. Filters on positions would otherwise be pushed through the steps of the
    SQL text, and each would write the whole derivation out anew, many times over: plans of megabytes.
    """
    spark.read.parquet(f"{sf_dir}/{carrier}.parquet").createOrReplaceTempView(carrier)
    derived = spark.sql(mover_sql(carrier, "spark", destinations, update, extra, where))
    return derived.select(F.inline(F.array(F.struct(*derived.columns))))
