"""Reading and writing: the stored tables, other formats with a stated schema, layouts by server or by variable."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Where driver and executors both write; a local folder only if the session names none and runs on one machine."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not at and (not spark.sparkContext.master.startswith("local") or "cluster" in spark.sparkContext.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    return at or "file:///tmp/checkpoints"


def round_trip(df: DataFrame, kind: str, **options) -> DataFrame:
    """Written in a format and read back with the schema stated, not inferred."""
    at = f"{shared_dir(df.sparkSession)}/coverjoin-{kind}-{uuid.uuid4().hex}"
    df.write.format(kind).options(**options).save(at)
    return df.sparkSession.read.schema(df.schema).format(kind).options(**options).load(at)


def write_by_server(df: DataFrame, path: str, server: str = "_server") -> None:
    """A folder for each logical server; rows are placed first, so each folder has one file."""
    df.repartition(server).write.mode("overwrite").partitionBy(server).parquet(path)


def write_bucketed(df: DataFrame, name: str, variable: str, buckets: int) -> None:
    """A table bucketed and sorted by a variable: joins on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, variable).sortBy(variable).saveAsTable(name)


def _bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two tables bucketed alike meet without an exchange."""
    run = uuid.uuid4().hex[:12]
    write_bucketed(table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), f"coverjoin_orders_{run}", "o_custkey", 8)
    write_bucketed(table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey")), f"coverjoin_customers_{run}", "o_custkey", 8)
    both = spark.table(f"coverjoin_orders_{run}").join(spark.table(f"coverjoin_customers_{run}").hint("merge"), "o_custkey")
    return both.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))


def _by_server(spark: SparkSession, sf_dir: str) -> DataFrame:
    at = f"{shared_dir(spark)}/coverjoin-servers-{uuid.uuid4().hex}"
    write_by_server(table(spark, sf_dir, "customer").select("c_custkey", F.pmod("c_custkey", F.lit(8)).alias("_server")), at)
    return spark.read.parquet(at).where("_server = 3").select("c_custkey")


SURROUND: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {
    f"scan_{kind}_roundtrip": (lambda spark, sf_dir, kind=kind: round_trip(table(spark, sf_dir, "nation"), kind), "SELECT * FROM nation") for kind in ("csv", "json", "orc")
} | {"sink_bucketed": (_bucketed, "SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey"), "sink_partitioned": (_by_server, "SELECT c_custkey FROM customer WHERE c_custkey % 8 = 3")}
