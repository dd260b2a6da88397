from pyspark.sql import functions as F

from crowdgrid.llm.shards import plan_ranges


def shards_of(spark, ids, target):
    rows = spark.createDataFrame([(i, k, 10) for k, i in enumerate(ids)], "id long, k long, n long")
    dealt = plan_ranges(rows, "id", F.col("n"), target)(rows, "id").withColumn("p", F.spark_partition_id()).collect()
    out = {}
    for r in dealt:
        out.setdefault(r._shard, []).append(r)
    assert len(dealt) == len(ids) and all(len({r.p for r in v}) == 1 for v in out.values())
    return out


def test_outlying_ids_leave_the_others_apart(spark):
    """One far id, a dense stretch, and another dense stretch far away: every shard is near the target, ids ascend over shards."""
    ids = [*range(500), (1 << 62) + 5, *range(10**15, 10**15 + 300), -(1 << 62)]
    out = shards_of(spark, ids, 400)
    assert max(len(v) for v in out.values()) <= 40 and len(out) >= 20
    whole = [r.id for k in sorted(out) for r in out[k]]
    assert whole == sorted(ids)


def test_a_full_id_is_dealt_out_and_null_ids_come_first(spark):
    out = shards_of(spark, [None] * 3 + [7] * 100 + list(range(8, 60)), 200)
    assert max(len(v) for v in out.values()) < 60 and {r.id for r in out[0]} >= {None}
    assert [k for k in sorted(out) if any(r.id == 7 for r in out[k])].__len__() >= 3
    assert shards_of(spark, [], 100) == {} and len(shards_of(spark, [None, 5], 100)) == 1
