"""Streams of edges: windowed degrees, distinct edges under a watermark, interval joins, heavy values, delta joins."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.engine import worst_case_join
from ..plans.hypercube import Instance
from ..query import JoinQuery
from ..sources.files import shared_dir, table


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stored events replayed as a stream."""
    schema = table(spark, sf_dir, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """All that the stream gives for what is there now, written once each to the shared folder and read back."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/coverjoin-stream-{uuid.uuid4().hex}"
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    else:  # update: each batch is kept apart, so the last word on a key can be told

        def keep(batch: DataFrame, n: int) -> None:
            batch.withColumn("_batch", F.lit(n)).write.mode("overwrite").parquet(f"{at}/out/n={n}")

        query = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{at}/out")


def distinct_edges(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Each (user, type) edge once within the watermark's delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")


def interval_join(left: DataFrame, right: DataFrame, minutes: int = 10, delay: str = "1 hour") -> DataFrame:
    """Pairs of one user's events, the right one within some minutes after the left."""
    a = left.withWatermark("ts", delay).select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = right.withWatermark("ts", delay).select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    return a.join(b, F.expr(f"u = user_id and t2 > t1 and t2 <= t1 + interval {minutes} minutes")).select("e1", "e2")


def heavy_stream(events: DataFrame, key: str, threshold: int) -> DataFrame:
    """Values whose degree has passed the threshold so far: a counter is the state of each value."""

    def count(value: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"value": [value[0]], "degree": [n]}) if n > threshold else pd.DataFrame({"value": pd.Series([], dtype="int64"), "degree": pd.Series([], dtype="int64")})

    return events.select(F.col(key).cast("long").alias(key)).groupBy(key).applyInPandasWithState(count, "value long, degree long", "n long", "update", "NoTimeout")


def delta_join(q: JoinQuery, old: Instance, new: Instance, p: int, changed: set[str] | None = None) -> DataFrame:
    """Results that new facts add: one term for each atom, new there, old before it and both after it, so none comes twice.
    changed: the atoms that may have new facts; all, if it isn't given."""
    out = None
    for i, a in enumerate(q.atoms):
        if changed is not None and a.name not in changed:
            continue
        own = {}
        for j, b in enumerate(q.atoms):
            if changed is not None and b.name not in changed:
                own[b.name] = old[b.name]
                continue
            fresh = new[b.name].join(old[b.name], list(b.vars), "left_anti")
            own[b.name] = fresh if j == i else old[b.name] if j < i else old[b.name].unionByName(fresh)
        term = worst_case_join(q, own, p)
        out = term if out is None else out.unionByName(term)
    return out


def delta_stream(q: JoinQuery, inst: Instance, grows: str, facts: DataFrame, at: str, p: int) -> DataFrame:
    """A join kept up to date while one relation grows: each micro-batch of its facts (a stream) gives the results that it
    adds. Facts and results are kept by batch under ``at``, so a batch that is run again takes its own place again."""
    spark, columns = facts.sparkSession, list(q.atom(grows).vars)

    def step(batch: DataFrame, n: int) -> None:
        batch.select(*columns).dropna().write.mode("overwrite").parquet(f"{at}/facts/batch={n}")
        kept = spark.read.parquet(f"{at}/facts")
        new = kept.where(F.col("batch") == n).select(*columns).distinct()
        old = kept.where(F.col("batch") < n).select(*columns).distinct()
        delta_join(q, inst | {grows: old}, inst | {grows: new}, p, {grows}).write.mode("overwrite").parquet(f"{at}/out/batch={n}")

    facts.writeStream.foreachBatch(step).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{at}/out").select(*q.head)


def _delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The orders arrive in three files, each a micro-batch."""
    from ..sources.relations import load

    q = JoinQuery.of("d", "order_cust(o, c), cust_nation(c, n), nation_region(n, r)")
    inst, at = load(spark, sf_dir, q), f"{shared_dir(spark)}/coverjoin-delta-{uuid.uuid4().hex}"
    inst["order_cust"].repartitionByRange(3, "o").write.parquet(f"{at}/arriving")
    facts = spark.readStream.schema(inst["order_cust"].schema).option("maxFilesPerTrigger", 1).parquet(f"{at}/arriving")
    return delta_stream(q, inst, "order_cust", facts, at, 8)


def _windowed(window: Callable) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: table(spark, sf_dir, "events").groupBy(window().alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


SURROUND: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {
    "win_tumbling": (_windowed(lambda: F.window("ts", "1 hour")), "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL"),
    "win_sliding": (_windowed(lambda: F.window("ts", "2 hours", "1 hour")), "SELECT date_trunc('hour', ts) - to_hours(k) AS start, event_type, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY ALL"),
    "win_session": (
        lambda spark, sf_dir: table(spark, sf_dir, "events").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n"),
        "WITH g AS (SELECT user_id, ts, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS s FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events)) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, s",
    ),
    "stream_distinct_edges": (lambda spark, sf_dir: drained(distinct_edges(event_stream(spark, sf_dir), "60 days")), "SELECT DISTINCT user_id, event_type FROM events"),
    "stream_interval_join": (lambda spark, sf_dir: drained(interval_join(event_stream(spark, sf_dir), event_stream(spark, sf_dir), delay="60 days")), "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE"),
    "stream_heavy": (lambda spark, sf_dir: drained(heavy_stream(event_stream(spark, sf_dir), "user_id", 70), "update").groupBy("value").agg(F.max("degree").alias("degree")), "SELECT user_id AS value, count(*) AS degree FROM events GROUP BY 1 HAVING count(*) > 70"),
    "stream_delta_join": (_delta, "SELECT o_orderkey AS o, o_custkey AS c, CAST(c_nationkey AS BIGINT) AS n, CAST(n_regionkey AS BIGINT) AS r FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"),
}
