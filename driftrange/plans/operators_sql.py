"""Ad-hoc operators that a reader of a layout uses: joins, aggregates, windows, sets and functions, and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..config import Options
from ..operators.query import range_query
from ..shipping import ship
from ..sources.workloads import PLASMA_SQL, plasma, table
from ..streaming.ingest import StreamIngest
from .catalog import P, entry, scratch, store

entry("op_filter_project", "SELECT event_id, value * 2 AS v FROM events WHERE value BETWEEN 5 AND 9 AND event_type IS NOT NULL AND user_id IN (1, 2, 3, 5, 8)")(
    lambda s, d: table(s, d, "events").filter("value between 5 and 9 and event_type is not null and user_id in (1, 2, 3, 5, 8)").select("event_id", (F.col("value") * 2).alias("v"))
)
for _how, _sql in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("right", "RIGHT JOIN"), ("full", "FULL JOIN")):
    entry(f"op_join_{_how}", f"SELECT c_custkey, o_orderkey FROM customer {_sql} (SELECT * FROM orders WHERE o_totalprice > 400000) o ON c_custkey = o_custkey")(
        lambda s, d, how=_how: table(s, d, "customer").join(table(s, d, "orders").filter("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), how).select("c_custkey", "o_orderkey")
    )
for _how, _sql in (("semi", "IN"), ("anti", "NOT IN")):
    entry(f"op_join_{_how}", f"SELECT c_custkey FROM customer WHERE c_custkey {_sql} (SELECT o_custkey FROM orders WHERE o_totalprice > 400000 AND o_custkey IS NOT NULL)")(
        lambda s, d, how=_how: table(s, d, "customer").join(table(s, d, "orders").filter("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), f"left_{how}").select("c_custkey")
    )
entry("op_join_star", """SELECT n_name, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey
WHERE l_extendedprice BETWEEN 20000 AND 21000 GROUP BY n_name""")(
    lambda s, d: table(s, d, "lineitem").filter("l_extendedprice between 20000 and 21000").join(table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    .join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))
)
_BANDS = [(0, 0.0, 10.0), (1, 10.0, 50.0), (2, 40.0, 1000.0)]
entry("op_range_join", "SELECT b, count(*) AS n FROM events JOIN (VALUES (0, 0, 10), (1, 10, 50), (2, 40, 1000)) t(b, lo, hi) ON value >= lo AND value < hi GROUP BY b")(
    lambda s, d: table(s, d, "events").join(F.broadcast(s.createDataFrame(_BANDS, "b int, lo double, hi double")), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).groupBy("b").agg(F.count("*").alias("n"))
)
entry("op_asof_version", "SELECT event_id, CAST((event_id // 500) AS BIGINT) AS version FROM events")(
    # versions in force from every 500th event: the latest that is not later, by a running maximum over both
    lambda s, d: table(s, d, "events").select("event_id", F.lit(None).cast("long").alias("version"), F.lit(1).alias("o"))
    .unionByName(table(s, d, "events").filter("event_id % 500 = 0").select("event_id", F.expr("event_id div 500").alias("version"), F.lit(0).alias("o")))
    .withColumn("block", F.expr("event_id div 500")).withColumn("version", F.max("version").over(Window.partitionBy("block").orderBy("event_id", "o"))).filter("o = 1").select("event_id", "version")
)
entry("op_interval_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(
    lambda s, d: table(s, d, "events").select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta")).join(table(s, d, "events").select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb")), "user_id")
    .filter("tb > ta and tb <= ta + interval 1 hour").select("a", "b")
)
entry("op_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(*) AS n, min_by(event_id, value) AS least FROM events GROUP BY event_type")(
    # of the rows with the least value, the one with the smallest id; a row without a value or an id takes no part
    lambda s, d: table(s, d, "events").groupBy("event_type").agg(
        F.countDistinct("user_id").alias("users"), F.count("*").alias("n"), F.min_by("event_id", F.when(F.col("value").isNotNull() & F.col("event_id").isNotNull(), F.struct("value", "event_id"))).alias("least")
    )
)
for _kind in ("rollup", "cube"):
    entry(f"op_agg_{_kind}", f"SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {_kind} (l_returnflag, l_linestatus)")(
        lambda s, d, kind=_kind: getattr(table(s, d, "lineitem"), kind)("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))
    )


@entry("op_agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def _sets(s, d):
    return s.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM {li} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))", li=table(s, d, "lineitem"))


entry("op_pivot", "SELECT l_returnflag, count_if(l_linestatus = 'F') AS f, count_if(l_linestatus = 'O') AS o FROM lineitem GROUP BY l_returnflag")(
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))
)


def _by_user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


entry("op_window_rank", "SELECT event_id, row_number() OVER w AS rn, dense_rank() OVER w AS dr, ntile(4) OVER w AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda s, d: table(s, d, "events").select("event_id", F.row_number().over(_by_user()).alias("rn"), F.dense_rank().over(_by_user()).alias("dr"), F.ntile(4).over(_by_user()).alias("quarter"))
)
entry("op_window_frame", "SELECT event_id, count(*) OVER w AS n, max(value) OVER w AS most FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)")(
    lambda s, d: table(s, d, "events").select("event_id", F.count("*").over(_by_user().rowsBetween(-3, 0)).alias("n"), F.max("value").over(_by_user().rowsBetween(-3, 0)).alias("most"))
)
entry("op_window_lag", "SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda s, d: table(s, d, "events").select("event_id", F.lag("value").over(_by_user()).alias("before"), F.lead("value").over(_by_user()).alias("after"))
)
entry("op_topk", "SELECT event_id, value FROM events ORDER BY value DESC, event_id LIMIT 25")(lambda s, d: table(s, d, "events").orderBy(F.desc("value"), "event_id").limit(25).select("event_id", "value"))
entry("op_topk_per_group", "SELECT event_type, event_id FROM events QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) <= 3")(
    lambda s, d: table(s, d, "events").withColumn("r", F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("value"), "event_id"))).filter("r <= 3").select("event_type", "event_id")
)
for _name, _sql in (("union", "UNION ALL"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):
    entry(f"op_set_{_name}", f"SELECT user_id, event_type FROM events WHERE value > 60 {_sql} SELECT user_id, event_type FROM events WHERE value BETWEEN 60 AND 80")(
        lambda s, d, name={"union": "unionByName", "intersect": "intersect", "except": "subtract"}[_name]: getattr(table(s, d, "events").filter("value > 60").select("user_id", "event_type"), name)(table(s, d, "events").filter("value between 60 and 80").select("user_id", "event_type"))
    )
entry("op_string", "SELECT page_id, length(html) AS n, lower(substring(url, 1, 8)) AS head, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host FROM pages")(
    lambda s, d: table(s, d, "pages").select("page_id", F.length("html").cast("long").alias("n"), F.lower(F.substring("url", 1, 8)).alias("head"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"))
)
entry("op_date", "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, count(*) AS n FROM orders GROUP BY ALL")(lambda s, d: table(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m")).agg(F.count("*").alias("n")))
entry("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k")))
entry("op_array", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS up, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top FROM embeddings")(
    lambda s, d: table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("up"), F.round(F.array_max("embedding").cast("double"), 6).alias("top"))
)
entry("op_math", "SELECT event_id, CAST(floor(value) AS BIGINT) AS f, CAST(ceil(value) AS BIGINT) AS c, round(value % 7, 6) AS m, greatest(value, 10.0E0) AS g FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.floor("value").alias("f"), F.ceil("value").alias("c"), F.round(F.col("value") % 7, 6).alias("m"), F.greatest("value", F.lit(10.0)).alias("g"))
)
entry("op_over_layout", f"WITH {PLASMA_SQL} SELECT event_type, count(*) AS n FROM plasma WHERE energy BETWEEN 16 AND 40 GROUP BY event_type")(
    lambda s, d: range_query(store(s, d), 16.0, 40.0).groupBy("event_type").agg(F.count("*").alias("n"))
)


@entry("store_data_source", f"WITH {PLASMA_SQL} SELECT event_id, energy FROM plasma WHERE energy BETWEEN 24 AND 26")
def _source(s, d):
    """The store read through its data source, which needs a manifest on a mounted path."""
    from ..sources.store_source import register

    ship(s)
    register(s)
    got = s.read.format("driftrange").options(path=store(s, d).path, key="energy", columns="event_id bigint, energy double").load()
    return got.filter(F.col("energy").between(24.0, 26.0))


# ---- streams -----------------------------------------------------------------------------------------------------


def _stream(s, d):
    batch = table(s, d, "events")
    return s.readStream.schema(batch.schema).option("pathGlobFilter", "events.parquet").parquet(d)


def _drained(df, mode: str = "append"):
    """The final content of a finite stream, through the memory sink."""
    s, name = df.sparkSession, "stream_" + uuid.uuid4().hex
    df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", scratch(s, "checkpoint")).trigger(availableNow=True).start().awaitTermination()
    return s.table(name)


entry("stream_ingest_rowcount", "SELECT count(*) AS n FROM events")(lambda s, d: _drained(_stream(s, d).groupBy().agg(F.count("*").alias("n")), "complete"))
entry("stream_tumbling", "SELECT date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY 1")(
    lambda s, d: _drained(_stream(s, d).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("day"), "n"), "complete")
)
entry("stream_sliding", """SELECT b AS start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) + CASE WHEN hour(ts) >= 12 THEN INTERVAL 12 HOUR ELSE INTERVAL (-12) HOUR END]) AS b FROM events) GROUP BY b""")(
    lambda s, d: _drained(_stream(s, d).groupBy(F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n"), "complete")
)
entry("stream_session", """SELECT user_id, count(*) AS n FROM (SELECT user_id, ts, sum(CASE WHEN gap IS NULL OR gap >= INTERVAL 6 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts) AS k
FROM (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events)) GROUP BY user_id, k""")(
    lambda s, d: _drained(_stream(s, d).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n")).select("user_id", "n"), "complete")
)
entry("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")(
    lambda s, d: _drained(_stream(s, d).join(table(s, d, "customer"), F.col("user_id") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")
)
entry("stream_dedupe", "SELECT DISTINCT user_id FROM events")(lambda s, d: _drained(_stream(s, d).select("user_id").dropDuplicates(["user_id"])))


@entry("stream_equals_batch", f"WITH {PLASMA_SQL} SELECT epoch, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM plasma GROUP BY epoch")
def _adaptive(s, d):
    """Adaptive ingest of a stream of files, a round per micro-batch."""
    rows = plasma(s, d).select("event_id", "epoch", "energy", F.pmod("event_id", F.lit(4)).cast("int").alias("rank"))
    files, path = scratch(s, "stream-in"), scratch(s, "stream-store")
    rows.repartitionByRange(3, "event_id").write.parquet(files)
    ingest = StreamIngest("energy", path, Options(partitions=P, pivots=64, oob_capacity=64))
    stream = s.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(files)
    stream.writeStream.foreachBatch(ingest.on_batch).option("checkpointLocation", scratch(s, "checkpoint")).trigger(availableNow=True).start().awaitTermination()
    return ingest.finish(s).data.groupBy("epoch").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))
