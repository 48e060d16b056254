"""The archive's change feed as streams, and tables that are kept up to date by it.

Events stand for changes: signup is a new report, purchase a revision, error a failed extraction,
view and click are accesses. Every transformation takes a batch or a streaming DataFrame alike.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from corpuslab.storage import new_path, stage

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
BUCKETS = 64  # of a published table that is kept up to date
STAMP = "yyyy-MM-dd HH:mm:ss"


def file_stream(spark: SparkSession, sf_dir: str, table: str, schema: str) -> DataFrame:
    """A table's files as a stream, be it one file or a folder of them. The path is a pattern, which alone
    may name a single file: of other paths Spark's streams take folders only."""
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/{table}.parque[t]")


def feed(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """Events with a real timestamp, a watermark and the report they are about: they are dealt over the
    ids of all documents, which count from 0."""
    reports = max(1, spark.read.parquet(f"{sf_dir}/documents.parquet").count())  # out of the files' footers
    rows = file_stream(spark, sf_dir, "events", EVENTS).withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.withColumn("doc_id", F.col("event_id") % reports).withWatermark("ts", delay)


def shuffled_arrival(rows: DataFrame) -> DataFrame:
    """Adds arrival, an order in which events come that isn't that of their times."""
    return rows.withColumn("arrival", F.col("event_id") * 7919 % 1_000_003)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all there is and returns what its sink holds. Appended rows go to
    Parquet; of other modes each batch replaces the last."""
    spark = stream.sparkSession
    path, state = new_path(spark, "stream"), new_path(spark, "state")
    writer = stream.writeStream.option("checkpointLocation", state).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", path).outputMode("append").start().awaitTermination()
    else:
        last: list[str] = []

        def replace(df: DataFrame, batch: int) -> None:
            df.write.mode("overwrite").parquet(f"{path}/{batch}")
            last.append(f"{path}/{batch}")

        writer.outputMode(mode).foreachBatch(replace).start().awaitTermination()
        path = last[-1] if last else path
    return spark.read.schema(stream.schema).parquet(path)


def _stamp(c) -> F.Column:
    return F.date_format(c, STAMP)


def tumbling(rows: DataFrame, width: str = "1 day") -> DataFrame:
    by = rows.groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return by.select(_stamp("window.start").alias("start"), "event_type", "n")


def sliding(rows: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    by = rows.groupBy(F.window("ts", width, step)).agg(F.count(F.lit(1)).alias("n"))
    return by.select(_stamp("window.start").alias("start"), "n")


def sessions(rows: DataFrame, gap: str = "6 hours") -> DataFrame:
    by = rows.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return by.select("user_id", _stamp("session_window.start").alias("start"), "n")


def first_of_kind(rows: DataFrame) -> DataFrame:
    return rows.dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type")


def late_rows(rows: DataFrame, delay_s: int = 86400) -> DataFrame:
    """Rows that come, in the order of arrival, more than delay_s behind the newest before them of
    their user: the side table of refreshing. Keyed state holds that newest time."""

    def check(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        newest = state.get[0] if state.exists else -1
        part = pd.concat(list(frames)).sort_values(["arrival", "event_id"])
        late = []
        for event, ts in zip(part["event_id"], part["s"]):
            if newest - ts > delay_s:
                late.append(event)
            newest = max(newest, int(ts))
        state.update((newest,))
        yield pd.DataFrame({"user_id": [key[0]] * len(late), "event_id": late})

    seconds = rows.select("user_id", "event_id", "arrival", F.unix_timestamp("ts").alias("s"))
    return seconds.groupBy("user_id").applyInPandasWithState(check, "user_id long, event_id long", "newest long", "append", GroupStateTimeout.NoTimeout)


def latest(rows: DataFrame) -> DataFrame:
    """The newest change of each report: (doc_id, event_id, kind)."""
    changes = rows.where(F.col("event_type").isin("signup", "purchase", "error"))
    return changes.groupBy("doc_id").agg(F.max(F.struct("ts", "event_id", "event_type")).alias("last")).select("doc_id", "last.event_id", F.col("last.event_type").alias("kind"))


def enriched(rows: DataFrame, docs: DataFrame) -> DataFrame:
    return rows.join(docs.select("doc_id", "lang"), "doc_id").select("event_id", "doc_id", "lang", "event_type")


def revised_soon(rows: DataFrame, again: DataFrame, hours: int = 48) -> DataFrame:
    """New reports and revisions of the same user within so many hours: a join of two streams that
    keeps only as much as the watermarks and the bound allow."""
    new = rows.where("event_type = 'signup'").select(F.col("user_id"), F.col("event_id").alias("new_id"), F.col("ts").alias("new_ts"))
    rev = again.where("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("event_id").alias("rev_id"), F.col("ts").alias("rev_ts"))
    near = (F.col("user_id") == F.col("u")) & (F.col("rev_ts") >= F.col("new_ts")) & (F.col("rev_ts") <= F.col("new_ts") + F.expr(f"INTERVAL {hours} HOURS"))
    return new.join(rev, near).select("user_id", "new_id", "rev_id")


def as_of(facts: DataFrame, revisions: DataFrame, key: str = "doc_id") -> DataFrame:
    """Each fact (key, ts, …) with the newest revision (key, rev_ts, version) not after it: both are
    laid on one time line, so no pair is formed."""
    from pyspark.sql import Window

    extra = [c for c in facts.columns if c not in (key, "ts")]
    line = facts.select(key, F.col("ts"), F.lit(1).alias("kind"), F.lit(None).cast("string").alias("version"), F.struct(*extra).alias("fact") if extra else F.struct(F.lit(0).alias("x")).alias("fact"))
    other = revisions.select(key, F.col("rev_ts").alias("ts"), F.lit(0).alias("kind"), F.col("version").cast("string").alias("version"), F.lit(None).cast(line.schema["fact"].dataType).alias("fact"))
    order = Window.partitionBy(key).orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return line.unionByName(other).withColumn("version", F.last("version", True).over(order)).where("kind = 1").select(key, "ts", *[F.col("fact")[c].alias(c) for c in extra], "version")


class Counts:
    """A published table of counts (by, files, bytes) that batches of changed documents update: what
    a document gave before is taken away, what it gives now is added. What documents give is kept as
    Parquet in BUCKETS of their ids; a batch writes new versions of the buckets that it touches and no
    others. A batch that is run again writes the same once more."""

    def __init__(self, spark: SparkSession, measure: Callable[[DataFrame], DataFrame]):
        self.spark, self.measure, self.root = spark, measure, new_path(spark, "counts")
        self.versions: dict[int, int] = {}
        self.schema = None

    def state(self, buckets: set[int] | None = None) -> DataFrame | None:
        paths = [f"{self.root}/{v}/bucket={b}" for b, v in sorted(self.versions.items()) if buckets is None or b in buckets]
        return self.spark.read.schema(self.schema).parquet(*paths) if paths else None

    def apply(self, changed: DataFrame, batch: int) -> None:
        """changed: documents of a batch, each id once."""
        now = stage(self.measure(changed), "changes")
        self.schema = now.schema
        own = F.pmod(F.xxhash64("doc_id"), F.lit(BUCKETS)).cast("int")
        touched = {r.b for r in now.select(own.alias("b")).distinct().collect()}
        if not touched:
            return
        old = self.state(touched)
        # staged, so that a batch that is run again may write where it reads
        merged = now if old is None else stage(old.join(now, "doc_id", "left_anti").unionByName(now), "merged")
        merged.withColumn("bucket", own).repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(f"{self.root}/{batch}")
        self.versions |= dict.fromkeys(touched, batch)

    def table(self) -> DataFrame:
        return self.state().groupBy("label").agg(F.count(F.lit(1)).alias("files"), F.sum("bytes").alias("bytes"))
