"""What only a stream can show: late rows, and ranks that go on from batch to batch."""

import pytest
from pyspark.sql import functions as F

from seedrank.plans.graph import from_edges
from seedrank.plans.iterate import updates
from seedrank.streaming.streams import rerank_on_batches


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    src, out, log = (str(tmp_path / x) for x in ("src", "out", "log"))
    put = lambda rows: spark.createDataFrame(rows, "t string, v int").select(F.to_timestamp("t").alias("t"), "v").coalesce(1).write.mode("append").parquet(src)

    def run():
        s = spark.readStream.schema("t timestamp, v int").parquet(src).withWatermark("t", "10 minutes").groupBy(F.window("t", "5 minutes")).agg(F.sum("v").alias("v"))
        q = s.writeStream.format("parquet").option("path", out).option("checkpointLocation", log).trigger(availableNow=True).start()
        q.awaitTermination()
        return sum(o.numRowsDroppedByWatermark for p in q.recentProgress for o in p.stateOperators)

    put([("2024-01-01 10:00:00", 1), ("2024-01-01 11:00:00", 2)])
    run()
    put([("2024-01-01 10:01:00", 100), ("2024-01-01 12:00:00", 3)])
    dropped = run()
    put([("2024-01-01 15:00:00", 4)])
    run()
    got = {r["v"] for r in spark.read.parquet(out).collect()}
    assert dropped >= 1 and 1 in got and 101 not in got and 100 not in got


def test_rerank_goes_on_from_the_ranks_before(spark):
    edges = [(i, (i * 7 + 1) % 40) for i in range(40)] + [(i, i + 1) for i in range(39)]
    df = spark.createDataFrame(edges, "src long, dst long")
    batches = [df.filter("src < 20"), df.filter("src >= 20")]
    ranks = {r["id"]: r["pr"] for r in rerank_on_batches(batches, 12).collect()}
    g = from_edges(df)
    long = {r["id"]: r["pr"] for r in updates(g, g.vertices.select("id", F.lit(1.0 / g.n).alias("pr")), 60).collect()}
    assert sum(ranks.values()) == pytest.approx(1) and sum(abs(ranks[i] - long[i]) for i in long) < 0.05
