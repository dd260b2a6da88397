"""Deterministic range sharding: rows go to shards by id ranges that depend on the data only, not on sampling or task order.

A histogram of bytes over at most ``MAX_BUCKETS`` equal ranges of the id is made by one aggregation; a range that is fuller than
the target is split alike, and so on, so a few outlying ids don't put all others in one range. Neighbouring ranges are
filled up to the target size. The tables of ranges have at most ``MAX_BUCKETS`` rows for each range that was split, so they are
broadcast. A single id that outgrows the target is dealt by a hash of its rows, as their order among each other is free. Null
ids come first.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_BUCKETS = 1 << 16


def plan_ranges(light: DataFrame, id_col: str, weight: Column, target: int, tie: list[str] | None = None) -> Callable[..., DataFrame]:
    """Find the ranges from light columns; the result deals any table with these ids: one partition per shard, sorted by id.

    Rows of one id stay together if they are equal in the ``tie`` columns (all, if none are named).
    """
    spark, whole = light.sparkSession, "decimal(38,0)"
    i = F.col(id_col).cast(whole)
    lo, hi, total = light.agg(F.min(i), F.max(i), F.sum(weight)).first()
    lo, hi, total = int(lo or 0), int(hi or 0), int(total or 0)

    def split(start: int, size: int, held: int) -> tuple[int, int]:
        """Start and width of the equal ranges of a node."""
        return start, (size - 1) // max(1, min(MAX_BUCKETS, 16 * (held // target + 1))) + 1

    def bucket(c: str) -> Column:
        offset = F.col(c).cast(whole) - F.col("_lo")
        return F.when(F.col(c).isNull(), F.lit(-1).cast("long")).otherwise(F.call_function("div", offset, F.col("_width")).cast("long"))

    def rooted(df: DataFrame, c: str) -> DataFrame:
        first, width = nodes[0]
        return df.withColumns({"_node": F.lit(0), "_lo": F.lit(str(first)).cast(whole), "_width": F.lit(str(width)).cast(whole)}).withColumn("_b", bucket(c))

    nodes = {0: split(lo, hi - lo + 1, total)}
    held: dict[int, list[tuple[int, int]]] = {}  # the ranges of each node, in order, with their bytes
    child: dict[tuple[int, int], int] = {}
    levels, now, rows = [], [0], rooted(light, id_col)
    while now:
        for r in rows.groupBy("_node", "_b").agg(F.sum(weight).alias("w")).collect():
            held.setdefault(r["_node"], []).append((r["_b"], int(r["w"] or 0)))
        below = []
        for node in now:
            start, width = nodes[node]
            for b, w in held.get(node, ()):
                if w > target and width > 1 and b >= 0:
                    child[node, b] = len(nodes)
                    below.append(len(nodes))
                    nodes[len(nodes)] = split(start + b * width, width, w)
        levels.append(now)
        if below:
            steps = spark.createDataFrame([(n, b, c, str(nodes[c][0]), str(nodes[c][1])) for (n, b), c in child.items() if n in set(now)], "_node int, _b long, _child int, _l string, _w string")
            rows = rows.join(F.broadcast(steps), ["_node", "_b"]).withColumns({"_node": F.col("_child"), "_lo": F.col("_l").cast(whole), "_width": F.col("_w").cast(whole)}).drop("_child", "_l", "_w").withColumn("_b", bucket(id_col))
        now = below

    placed: dict[tuple[int, int], tuple[int, int]] = {}
    shard, filled, todo = 0, 0, [(0, b, w) for b, w in sorted(held.get(0, ()), reverse=True)]
    while todo:  # ranges from the least id on, a split one in its place
        node, b, w = todo.pop()
        if (node, b) in child:
            c = child[node, b]
            todo += [(c, x, y) for x, y in sorted(held.get(c, ()), reverse=True)]
            continue
        if filled and filled + w > target:
            shard, filled = shard + 1, 0
        parts = max(1, -(-w // target)) if nodes[node][1] == 1 or b == -1 else 1
        placed[node, b] = shard, parts
        shard, filled = (shard + parts, 0) if parts > 1 else (shard, filled + w)
    n = max([1, *(s + p for s, p in placed.values())])
    tables = []
    for level in levels:
        here, table = set(level), []
        table += [(k, b, s, p, None, None, None) for (k, b), (s, p) in placed.items() if k in here]
        table += [(k, b, None, None, c, str(nodes[c][0]), str(nodes[c][1])) for (k, b), c in child.items() if k in here]
        tables.append(spark.createDataFrame(table, "_node int, _b long, _f int, _p int, _child int, _l string, _w string"))

    def deal(df: DataFrame, c: str, then: tuple[str, ...] | list[str] = ()) -> DataFrame:
        at = rooted(df.withColumn("_tie", F.xxhash64(*(tie or df.columns))), c).withColumns({"_first": F.lit(None).cast("int"), "_parts": F.lit(None).cast("int")})
        for depth, table in enumerate(tables):
            at = at.join(F.broadcast(table), ["_node", "_b"], "left" if depth else "inner")
            at = at.withColumns({"_first": F.coalesce("_first", "_f"), "_parts": F.coalesce("_parts", "_p"), "_node": F.col("_child"), "_lo": F.col("_l").cast(whole), "_width": F.col("_w").cast(whole)}).drop("_f", "_p", "_child", "_l", "_w")
            at = at.withColumn("_b", F.when(F.col("_node").isNotNull(), bucket(c))) if depth + 1 < len(tables) else at
        shard = (F.col("_first") + F.pmod(F.col("_tie"), F.col("_parts").cast("long"))).cast("int")
        dealt = at.withColumn("_shard", shard).drop("_b", "_first", "_parts", "_node", "_lo", "_width")
        return dealt.repartitionById(n, F.col("_shard")).sortWithinPartitions("_shard", F.col(c).asc_nulls_first(), *then, "_tie").drop("_tie")

    return deal


def task_tag() -> str:
    """Names this attempt of this task, for temporary files."""
    from pyspark import TaskContext

    t = TaskContext.get()
    return f"{t.stageId()}-{t.partitionId()}-{t.attemptNumber()}-{t.taskAttemptId()}" if t else "driver"


def one_task_each(files: DataFrame, at: str = "at") -> DataFrame:
    """Deal a manifest's rows so that each file is read by a task of its own (``at``: its place, from 0)."""
    n = max(1, files.count())
    return files.repartitionById(n, F.col(at).cast("int"))
