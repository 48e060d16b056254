"""Streaming workloads (s01 - s10, w39) with SQL for what they leave behind."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpuslab.functions import lid
from corpuslab.operators import annotate, compose, corpus
from corpuslab.plans.database import ORACLE_SQL as DATABASE_SQL
from corpuslab.storage import new_path, read_table
from corpuslab.streaming import refresh


def s01_tumbling_daily(spark, sf):
    return refresh.drained(refresh.tumbling(refresh.feed(spark, sf)))


def s02_sliding(spark, sf):
    return refresh.drained(refresh.sliding(refresh.feed(spark, sf)))


def s03_session_by_user(spark, sf):
    return refresh.drained(refresh.sessions(refresh.feed(spark, sf)))


def s04_dedup_watermark(spark, sf):
    return refresh.drained(refresh.first_of_kind(refresh.feed(spark, sf)))


def s05_late_rows(spark, sf):
    return refresh.drained(refresh.late_rows(refresh.shuffled_arrival(refresh.feed(spark, sf))))


def s06_latest_revision_state(spark, sf):
    return refresh.drained(refresh.latest(refresh.feed(spark, sf)), "complete")


def s07_stream_static_enrich(spark, sf):
    return refresh.drained(refresh.enriched(refresh.feed(spark, sf), read_table(spark, sf, "documents")))


def s08_interval_join(spark, sf):
    return refresh.drained(refresh.revised_soon(refresh.feed(spark, sf), refresh.feed(spark, sf)))


def s09_incremental_table1(spark, sf):
    docs = refresh.file_stream(spark, sf, "documents", refresh.DOCS)
    classes = refresh.drained(lid.doc_mix(docs).groupBy("class", "class_kind").agg(F.count(F.lit(1)).alias("n")), "complete")
    return compose.language_table(classes, files=F.sum("n"))


def s10_incremental_sizes(spark, sf):
    """Sketches of word forms a batch, merged when they are read."""
    path = new_path(spark, "sketches")

    def keep(docs, batch):
        corpus.type_sketches(annotate.tokens(docs)).write.mode("overwrite").parquet(f"{path}/{batch}")

    docs = refresh.file_stream(spark, sf, "documents", refresh.DOCS)
    docs.writeStream.option("checkpointLocation", new_path(spark, "state")).trigger(availableNow=True).foreachBatch(keep).start().awaitTermination()
    return corpus.merged_types(spark.read.option("recursiveFileLookup", True).parquet(path))


def w39_refresh(spark, sf):
    """Counts by class of the documents that the feed has named, kept by upserts."""
    docs = read_table(spark, sf, "documents")
    counts = refresh.Counts(spark, lambda d: lid.doc_mix(d).select("doc_id", F.col("class").alias("label"), F.col("total_bytes").alias("bytes")))

    def upsert(rows, batch):
        named = rows.where(F.col("event_type").isin("signup", "purchase")).select("doc_id").distinct()
        counts.apply(docs.join(named, "doc_id", "left_semi"), batch)

    refresh.feed(spark, sf).writeStream.option("checkpointLocation", new_path(spark, "state")).trigger(availableNow=True).foreachBatch(upsert).start().awaitTermination()
    return counts.table()


QUERIES = {k: v for k, v in globals().items() if k[0] in "sw" and k[1:3].isdigit()}

_CLOSED = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
_START = "strftime(start, '%Y-%m-%d %H:%M:%S') AS start"

ORACLE_SQL = {
    "s01_tumbling_daily": f"WITH w AS (SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS start, event_type, count(*) AS n FROM events GROUP BY ALL) SELECT {_START}, event_type, n FROM w WHERE start + INTERVAL 1 DAY <= {_CLOSED}",
    "s02_sliding": f"""WITH d AS (SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS day FROM events), w AS (SELECT day AS start FROM d UNION ALL SELECT day - INTERVAL 1 DAY FROM d), c AS (SELECT start, count(*) AS n FROM w GROUP BY start)
        SELECT {_START}, n FROM c WHERE start + INTERVAL 2 DAY <= {_CLOSED}""",
    "s03_session_by_user": f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
        s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g), c AS (SELECT user_id, min(ts) AS start, max(ts) AS stop, count(*) AS n FROM s GROUP BY user_id, k)
        SELECT user_id, {_START}, n FROM c WHERE stop + INTERVAL 6 HOUR <= {_CLOSED}""",
    "s04_dedup_watermark": "SELECT DISTINCT user_id, event_type FROM events",
    "s05_late_rows": "WITH m AS (SELECT user_id, event_id, epoch(ts)::BIGINT AS s, max(floor(epoch(ts))::BIGINT) OVER (PARTITION BY user_id ORDER BY event_id * 7919 % 1000003, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS newest, floor(epoch(ts))::BIGINT AS f FROM events) SELECT user_id, event_id FROM m WHERE newest - f > 86400",
    "s06_latest_revision_state": "WITH r AS (SELECT event_id % (SELECT count(*) FROM documents) AS doc_id, event_id, event_type AS kind, row_number() OVER (PARTITION BY event_id % (SELECT count(*) FROM documents) ORDER BY ts DESC, event_id DESC) AS k FROM events WHERE event_type IN ('signup', 'purchase', 'error')) SELECT doc_id, event_id, kind FROM r WHERE k = 1",
    "s07_stream_static_enrich": "SELECT event_id, doc_id, lang, event_type FROM (SELECT event_id, event_id % (SELECT count(*) FROM documents) AS doc_id, event_type FROM events) JOIN (SELECT doc_id, lang FROM documents) USING (doc_id)",
    "s08_interval_join": "SELECT a.user_id, a.event_id AS new_id, b.event_id AS rev_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 48 HOUR",
    "s09_incremental_table1": DATABASE_SQL["w04_language_table"],
    "w39_refresh": DATABASE_SQL["w04_language_table"].split("c AS (SELECT class")[0].rstrip().rstrip(",") + " SELECT class AS label, count(*) AS files, sum(total_bytes)::BIGINT AS bytes FROM mix WHERE doc_id IN (SELECT event_id % (SELECT count(*) FROM documents) FROM events WHERE event_type IN ('signup', 'purchase')) GROUP BY class",
}
