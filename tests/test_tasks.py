"""The tasks that the measures count in, and methods that run in one task."""

import pyarrow as pa
from pyspark.sql import functions as F

from bandsample.functions import keys
from bandsample.operators import audit, baselines, online
from bandsample.queries import core
from bandsample.queries.base import IDS, t


def test_tasks_stay_whole_whatever_a_file_may_hold(spark, sf):
    lines, key, ids = t(spark, sf, "lineitem"), F.col("l_orderkey") + F.col("l_partkey"), IDS["lineitem"]
    most = "spark.sql.files.maxPartitionBytes"
    before = spark.conf.get(most)
    spark.conf.set(most, "20000")
    try:
        for m in (1, 4):
            table = core.in_tasks(lines, m, key, ids)
            assert table.rdd.getNumPartitions() == m
            seen = online.local_position(table.withColumn("task", F.spark_partition_id())).groupBy("task").agg(F.max("seen").alias("seen"), F.count("*").alias("rows"))
            assert {(r["task"], r["seen"]) for r in seen.collect()} == {(r["task"], r["rows"]) for r in lines.groupBy(F.pmod(key, F.lit(m)).alias("task")).agg(F.count("*").alias("rows")).collect()}
    finally:
        spark.conf.set(most, before)


def test_reservoir_makes_no_python_object_of_a_row(spark):
    k, ids = 40_000, ["id"]
    lines = spark.range(600_000).select("id", *[(F.col("id") * i).cast("string").alias(f"c{i}") for i in range(8)])
    columns = lines.columns

    def plain(batches):
        slots, seen = [], 0
        for batch in batches:
            for x, row in zip(batch.column(batch.schema.names.index("u")).to_pylist(), batch.select(columns).to_pylist()):
                seen += 1
                if seen <= k:
                    slots.append(row)
                elif (at := int(x * seen)) < k:
                    slots[at] = row
        yield pa.RecordBatch.from_pylist(slots, schema=batch.select(columns).schema)

    one = keys.portable(lines, ids).repartition(1).sortWithinPartitions("id").mapInArrow(plain, lines.schema)
    ours = baselines.reservoir_one_task(lines, k, ids, ids)
    assert audit.same_rows(one, ours)
    assert audit.timed(lambda: ours) < 0.7 * audit.timed(lambda: one)
