"""Change feeds over event files, matching, deduplication and derived notices on Structured Streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.checkpoints import shared_path
from ..operators.pubsub import match
from ..operators.store import Splits
from ..plans import rules

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def changes(feed: DataFrame, op: Column | str = "insert") -> DataFrame:
    """Events as changed triples (op, s, p, o, ts); ``op`` is insert, update or delete, for all or as a column of the feed."""
    who = F.struct(F.lit("performedBy").alias("p"), F.concat(F.lit("u:"), F.col("user_id").cast("string")).alias("o"))
    what = F.struct(F.lit("type").alias("p"), F.concat(F.lit("Ev_"), "event_type").alias("o"))
    feed = feed.withColumn("_op", F.lit(op) if isinstance(op, str) else op)
    out = feed.select("_op", F.concat(F.lit("e:"), F.col("event_id").cast("string")).alias("s"), F.explode(F.array(who, what)).alias("x"), "ts")
    return out.select(F.col("_op").alias("op"), "s", "x.p", "x.o", "ts")


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all that is there and returns what it wrote.  Complete and update results overwrite per batch."""
    spark = stream.sparkSession
    out, state = shared_path(spark, "sink"), shared_path(spark, "state")
    writer = stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").outputMode("append").start(out).awaitTermination()
    else:
        # a batch writes a folder of its own, so a batch that is run again replaces its own output and nothing else
        writer.outputMode(mode).foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(f"{out}/batch={k}")).start().awaitTermination()
        rows = spark.read.schema(f"{', '.join(f'`{f.name}` {f.dataType.simpleString()}' for f in stream.schema)}, batch long").parquet(out)
        return rows.where(F.col("batch") == F.lit(rows.agg(F.max("batch")).first()[0])).drop("batch") if mode == "complete" else rows.drop("batch")
    return spark.read.schema(stream.schema).parquet(out)


def notices(feed: DataFrame, subs: DataFrame, dedup: bool = True, watermark: str = "1 hour", splits: Splits | None = None) -> DataFrame:
    """One notice a group and change: a stream-static join on the zones of a store, then state bounded by the watermark."""
    found = match(feed, subs, dedup=False, splits=splits)
    return found.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["group_id", "op", "s", "p", "o"]) if dedup else found


def with_inference(feed: DataFrame, ontology: DataFrame, subs: DataFrame) -> DataFrame:
    """Notices of inserted and derived triples: each micro-batch is closed under the schema before it is matched."""
    spark = feed.sparkSession
    out = shared_path(spark, "derived")
    schema = rules.schema_of(ontology)

    def one(batch: DataFrame, k: int) -> None:
        new = batch.select("s", "p", "o", F.lit("iri").alias("o_kind"))
        every = new.select("s", "p", "o").unionByName(rules.derived(new, schema=schema)).where(~F.col("p").isin("sc", "sp", "domain", "range")).distinct()
        match(every.withColumn("op", F.lit("insert")), subs).write.mode("overwrite").parquet(f"{out}/batch={k}")

    feed.writeStream.option("checkpointLocation", shared_path(spark, "state")).trigger(availableNow=True).foreachBatch(one).start().awaitTermination()
    return spark.read.parquet(out).select("group_id", "s", "p", "o")


def counted(feed: DataFrame, key: str) -> DataFrame:
    """Rows a key so far, as arbitrary state; one row a key and micro-batch."""
    import pandas as pd

    def run(k, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({key: [k[0]], "n": [n]})

    return feed.groupBy(key).applyInPandasWithState(run, f"{key} bigint, n bigint", "n bigint", "update", "NoTimeout")


Stage = Callable[[DataFrame], DataFrame]
