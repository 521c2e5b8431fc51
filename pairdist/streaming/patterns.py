"""Patterns of events: strings with one letter for each event, in batch and on a stream."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairdist.operators import pairs as P

#: Letters of the event types; any other type is o.
CODES = {"click": "c", "view": "v", "signup": "s", "purchase": "p", "error": "e"}
#: Weeks are counted from this Monday.
EPOCH = "2024-01-01"


def code(kind: Column) -> Column:
    out = F.lit("o")
    for name, letter in CODES.items():
        out = F.when(kind == name, letter).otherwise(out)
    return out


def weekly(events: DataFrame) -> DataFrame:
    """(user_id, week, pattern) of each user's week, events ordered by time and id."""
    week = F.expr(f"datediff(ts, date '{EPOCH}') div 7").cast("bigint")
    rows = events.select("user_id", week.alias("week"), F.struct("ts", "event_id", code(F.col("event_type")).alias("code")).alias("e"))
    return rows.groupBy("user_id", "week").agg(F.array_join(F.transform(F.array_sort(F.collect_list("e")), lambda e: e["code"]), "").alias("pattern"))


def weights(patterns: DataFrame) -> DataFrame:
    return patterns.groupBy("pattern").agg(F.count(F.lit(1)).cast("bigint").alias("weight"))


def recent(events: DataFrame, days: int = 7) -> DataFrame:
    """Every event with the pattern of its user's last ``days`` days."""
    w = Window.partitionBy("user_id").orderBy(F.col("ts").cast("timestamp").cast("long")).rangeBetween(-days * 86_400, 0)
    last = F.collect_list(F.struct("ts", "event_id", code(F.col("event_type")).alias("code"))).over(w)
    return events.select("event_id", "user_id", F.array_join(F.transform(F.array_sort(last), lambda e: e["code"]), "").alias("pattern"))


def read_events(spark: SparkSession, directory: str, schema) -> DataFrame:
    """The events' files as a stream; the time gets a zone so that it can carry a watermark."""
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(directory)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(events: DataFrame, kind: str = "tumbling", size: str = "7 days", slide: str = "1 day", gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """(user_id, start, pattern) by tumbling, sliding or session windows; later rows than ``late`` are dropped."""
    if kind == "session":
        when = F.session_window("ts", gap)
    elif kind in ("tumbling", "sliding"):
        when = F.window("ts", size, slide if kind == "sliding" else size)
    else:
        raise ValueError(f"no such window: {kind}")
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    found = rows.groupBy("user_id", when.alias("w")).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", code(F.col("event_type")).alias("code")))).alias("es"))
    return found.select("user_id", F.col("w.start").alias("start"), F.array_join(F.transform("es", lambda e: e["code"]), "").alias("pattern"))


#: A row of this user, later than all events, tells a stream of events that its input has ended.
LAST_USER, LAST_TIME = -1, "2200-01-01"


def ended(events: DataFrame, folder: str) -> DataFrame:
    """The stream ``events`` followed by one last row from ``folder``, which moves the watermark past all windows.

    ``windowed`` then closes every window of the input; the last row's own stays open.
    """
    spark = events.sparkSession
    names = [f.name for f in events.schema.fields]
    last = {"user_id": F.lit(LAST_USER), "ts": F.lit(LAST_TIME)}
    row = spark.range(1).select(*(last.get(f.name, F.lit(None)).cast(f.dataType).alias(f.name) for f in events.schema.fields))
    row.write.mode("overwrite").parquet(folder)
    return events.unionByName(spark.readStream.schema(row.schema).parquet(folder).select(*names))


def new_strings(stream: DataFrame, column: str, late: str = "1 day") -> DataFrame:
    """Strings not seen before within the watermark; the state is bounded by it."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([column])


def incremental_pairs(known_path: str, out_path: str):
    """A ``foreachBatch`` function: new strings against known ones and each other.

    Batches are kept in folders by their number and overwritten on a repeat, so a batch that
    is run again changes nothing.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        fs = spark._jvm.org.apache.hadoop.fs.Path(known_path)
        there = fs.getFileSystem(spark._jsc.hadoopConfiguration()).exists(fs)
        known = spark.read.parquet(known_path).where(F.col("batch") < number).select("s") if there else spark.createDataFrame([], "s string")
        new = batch.select("s").distinct().join(known, "s", "left_anti").cache()
        across = P.between(new, known).select(F.least("s", "t").alias("s"), F.greatest("s", "t").alias("t"))
        within = P.all_pairs(new.withColumn("scope", F.lit(0))).select("s", "t")
        across.unionByName(within).withColumn("distance", F.levenshtein("s", "t")).write.mode("overwrite").parquet(f"{out_path}/batch={number}")
        new.write.mode("overwrite").parquet(f"{known_path}/batch={number}")
        new.unpersist()

    return run


def dictionary(stream: DataFrame, at: str = "start", span: str = "30 days", late: str = "1 day") -> DataFrame:
    """Running weight of every pattern within spans of time (update mode); a span's state goes with the watermark."""
    rows = stream.withWatermark(at, late) if stream.isStreaming else stream
    found = rows.groupBy(F.window(at, span).alias("w"), "pattern").agg(F.count(F.lit(1)).cast("bigint").alias("weight"))
    return found.select(F.col("w.start").alias("since"), "pattern", "weight")


def matched(stream: DataFrame, known: DataFrame, k: int) -> DataFrame:
    """Stream patterns within ``k`` of a static dictionary: stateless."""
    return stream.join(known.select(F.col("pattern").alias("entry")), F.levenshtein("pattern", "entry", k) >= 0)


def dictionary_as_of(events: DataFrame, versions: DataFrame) -> DataFrame:
    """Each event with the latest dictionary version at or before it, by one window over both."""
    both = events.select("event_id", "user_id", "ts", F.lit(None).cast("string").alias("version")).unionByName(versions.select(F.lit(None).cast("bigint").alias("event_id"), "user_id", "ts", "version"))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_id").isNotNull()).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("valid", F.last("version", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "user_id", "ts", F.col("valid").alias("version"))


def overlapping(spans: DataFrame) -> DataFrame:
    """Pairs of spans (id, begin, end) of days that overlap: equi-join on the days covered, met on the first common day."""
    days = spans.select("*", F.explode(F.sequence(F.to_date("begin"), F.to_date("end"))).alias("day"))
    other = days.select(F.col("id").alias("other_id"), F.col("begin").alias("b2"), F.col("end").alias("e2"), "day")
    met = days.join(other, "day").where((F.col("id") < F.col("other_id")) & (F.col("begin") <= F.col("e2")) & (F.col("b2") <= F.col("end")))
    return met.where(F.col("day") == F.to_date(F.greatest("begin", "b2"))).select("id", "other_id")
