"""From tables to streams: ordered points, windows of each update, and changes between updates.

Values are whole numbers (hundredths or thousandths), so that sums, medians and distances don't hang on the order of
addition and any engine gives the same.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.store import Scratch

POINTS = T.StructType([T.StructField("stream_id", T.LongType()), T.StructField("tick", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("v", T.LongType())])
LINE_ORDER = ("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def instant(column: str | Column) -> Column:
    """A time column as a timestamp with a zone, which watermarks need."""
    return (F.col(column) if isinstance(column, str) else column).cast("timestamp")


def hundredths(column: str | Column) -> Column:
    """Whole hundredths, halves away from zero, by the whole part and what is left of it: both are exact in doubles, and no decimal is made for a row."""
    y = (F.col(column) if isinstance(column, str) else column) * 100
    whole = y.cast("long")
    rest = y - whole
    return whole + F.when(rest >= 0.5, 1).when(rest <= -0.5, -1).otherwise(0)


def to_points(df: DataFrame, key: str | Column, order: Sequence[str], value: Column, ts: str | None = None) -> DataFrame:
    """(stream_id, tick, ts, v): rows of each key numbered from 0 in a total order. Rows without key, value or finite value are left out."""
    key = F.col(key) if isinstance(key, str) else key
    rows = df.withColumns({"stream_id": key.cast("long"), "v": value.cast("long")}).where("stream_id is not null and v is not null")
    by = Window.partitionBy("stream_id").orderBy(*order)
    return rows.select("stream_id", (F.row_number().over(by) - 1).cast("long").alias("tick"), (instant(ts) if ts else F.lit(None).cast("timestamp")).alias("ts"), "v")


#: Streams up to which a number for each goes to all tasks.
KEYS = 1 << 20


def starts(df: DataFrame, key: str, order: Sequence[str], value: Column, ts: str, upto: int) -> tuple[DataFrame, DataFrame]:
    """(points, mean): the points of ``to_points`` at ticks below ``upto``, where the order begins with a time, and (stream_id, mean) over all points.

    A pass without a sort counts and sums up each stream by spans of 91 days; only rows up to the span that has a stream's ``upto``-th are put in order.
    Times that are null come first.
    """
    rows = df.withColumns({"stream_id": F.col(key).cast("long"), "v": value.cast("long")}).where("stream_id is not null and v is not null")
    span = F.coalesce(F.expr(f"unix_date(cast({order[0]} as date)) div 91"), F.lit(-(1 << 40)))
    sums = Scratch(df.sparkSession, "starts").cut(rows.groupBy("stream_id", span.alias("span")).agg(F.count("*").alias("n"), F.sum("v").alias("s")))
    before = F.sum("n").over(Window.partitionBy("stream_id").orderBy("span")) - F.col("n")
    last = sums.withColumn("before", before).where(F.col("before") < upto).groupBy("stream_id").agg(F.max("span").alias("last")).withColumnRenamed("stream_id", "own")
    last = F.broadcast(last) if sums.agg(F.count_distinct("stream_id")).first()[0] <= KEYS else last
    early = df.join(last, F.col(key).cast("long") == F.col("own")).where(span <= F.col("last")).select(df.columns)
    mean = sums.groupBy("stream_id").agg(F.expr("sum(s) div sum(n)").alias("mean"))
    return to_points(early, key, order, value, ts).where(F.col("tick") < upto), mean


def supplier_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prices of each supplier's lines by shipping date."""
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", *LINE_ORDER)
    return to_points(lines, "l_suppkey", LINE_ORDER, hundredths("l_extendedprice"), "l_shipdate")


def supplier_starts(spark: SparkSession, sf_dir: str, upto: int) -> tuple[DataFrame, DataFrame]:
    """The first of ``supplier_prices``, and the mean of all of each supplier's."""
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", *LINE_ORDER)
    return starts(lines, "l_suppkey", LINE_ORDER, hundredths("l_extendedprice"), "l_shipdate", upto)


def hashed_prices(spark: SparkSession, sf_dir: str, streams: int = 75) -> DataFrame:
    """Few long streams: lines dealt out by order key."""
    lines = table(spark, sf_dir, "lineitem").select(*LINE_ORDER)
    return to_points(lines, F.pmod(F.col("l_orderkey"), F.lit(streams)), LINE_ORDER, hundredths("l_extendedprice"), "l_shipdate")


def part_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Many short streams: prices of each part's lines."""
    return to_points(table(spark, sf_dir, "lineitem").select(*LINE_ORDER), "l_partkey", LINE_ORDER, hundredths("l_extendedprice"), "l_shipdate")


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value")
    return to_points(events, "user_id", ("ts", "event_id"), hundredths("value"), "ts")


def nation_weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weekly order totals of each nation, weeks without orders filled by the last total."""
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_totalprice")
    people = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    week = F.date_trunc("week", "o_orderdate").cast("date")
    sums = orders.join(people, F.col("o_custkey") == F.col("c_custkey")).groupBy(F.col("c_nationkey").cast("long").alias("stream_id"), week.alias("week")).agg(F.sum(hundredths("o_totalprice")).alias("v"))
    return fill_gaps(sums, "week", "7 days")


def customer_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Short streams of unequal lengths."""
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderkey", "o_totalprice")
    return to_points(orders, "o_custkey", ("o_orderdate", "o_orderkey"), hundredths("o_totalprice"), "o_orderdate")


def fill_gaps(df: DataFrame, at: str, step: str) -> DataFrame:
    """(stream_id, tick, ts, v) on a regular calendar between each stream's first and last time; a missing tick has the latest value before it."""
    span = df.groupBy("stream_id").agg(F.min(at).alias("a"), F.max(at).alias("b"))
    grid = span.select("stream_id", F.explode(F.expr(f"sequence(a, b, interval {step})")).alias(at))
    by = Window.partitionBy("stream_id").orderBy(at)
    full = grid.join(df, ["stream_id", at], "left")
    return full.select("stream_id", (F.row_number().over(by) - 1).cast("long").alias("tick"), F.col(at).cast("timestamp").alias("ts"), F.last("v", ignorenulls=True).over(by).alias("v"))


def normalise(points: DataFrame, lo: int = 0, hi: int = 1000, scale: int = 1000, scope: str = "stream") -> DataFrame:
    """Values scaled to [lo, hi] in units of 1/scale, over each stream or over all; a constant stream lies at ``lo``. Halves round up."""
    keys = ["stream_id"] if scope == "stream" else []
    ends = points.groupBy(*keys).agg(F.min("v").alias("least"), F.max("v").alias("most"))
    joined = points.join(ends, keys) if keys else points.crossJoin(F.broadcast(ends))  # one row of two numbers
    size = (hi - lo) * scale
    scaled = F.when(F.col("most") == F.col("least"), 0).otherwise(F.expr(f"((v - least) * {2 * size} + (most - least)) div nullif(2 * (most - least), 0)"))
    return joined.select("stream_id", "tick", "ts", (scaled + lo * scale).cast("long").alias("v"))


def integrate(points: DataFrame, mean: DataFrame | None = None) -> DataFrame:
    """Running sums of the values less their stream's mean (whole numbers): a stream of small steps whose drift adds up.

    ``mean``: (stream_id, mean) of whole streams, if ``points`` are only their first ticks.
    """
    mean = points.groupBy("stream_id").agg(F.expr("sum(v) div count(*)").alias("mean")) if mean is None else mean
    by = Window.partitionBy("stream_id").orderBy("tick").rowsBetween(Window.unboundedPreceding, 0)
    return points.join(mean, "stream_id").select("stream_id", "tick", "ts", F.sum(F.col("v") - F.col("mean")).over(by).alias("v"))


def expire(points: DataFrame, ws: int) -> DataFrame:
    """Only the last ``ws`` ticks of each stream."""
    last = points.groupBy("stream_id").agg(F.max("tick").alias("last"))
    return points.join(last, "stream_id").where(F.col("tick") > F.col("last") - ws).drop("last")


def whole_series(points: DataFrame) -> DataFrame:
    """(stream_id, vs): each stream once, as an array in tick order."""
    return points.groupBy("stream_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("tick", "v"))), lambda x: x["v"]).alias("vs"))


def windows(points: DataFrame, ws: int, shift: int = 1, updates: int | None = None, first: int = 0) -> DataFrame:
    """(update_no, stream_id, w, area): the window of each stream at each update; at update u no tick from ``first + u * shift + ws`` on is seen."""
    most = F.floor((F.size("vs") - ws - first) / shift)
    if updates is not None:
        most = F.least(most, F.lit(updates))
    cut = whole_series(points).where(F.size("vs") >= ws + first).withColumn("update_no", F.explode(F.sequence(F.lit(0).cast("long"), most.cast("long"))))
    w = F.expr(f"slice(vs, cast({first} + update_no * {shift} + 1 as int), {ws})")
    return cut.select(F.col("update_no").cast("int").alias("update_no"), "stream_id", w.alias("w")).withColumn("area", F.expr("aggregate(w, cast(0 as bigint), (s, x) -> s + x)"))


def framed_windows(points: DataFrame, ws: int) -> DataFrame:
    """The same windows for a shift of one by a frame over rows: for long streams that shouldn't stand in one row."""
    by = Window.partitionBy("stream_id").orderBy("tick").rowsBetween(-(ws - 1), 0)
    rows = points.select("stream_id", "tick", F.collect_list("v").over(by).alias("w")).where(F.size("w") == ws)
    return rows.select((F.col("tick") - (ws - 1)).cast("int").alias("update_no"), "stream_id", "w", F.expr("aggregate(w, cast(0 as bigint), (s, x) -> s + x)").alias("area"))


def history_windows(points: DataFrame, ws: int, hop: int) -> DataFrame:
    """(stream_id, end_tick, w): windows at many places of each stream, older ones too."""
    cut = whole_series(points).where(F.size("vs") >= ws).withColumn("end_tick", F.explode(F.expr(f"sequence({ws}, size(vs), {hop})")))
    return cut.select("stream_id", (F.col("end_tick") - 1).cast("long").alias("end_tick"), F.expr(f"slice(vs, end_tick - {ws} + 1, {ws})").alias("w"))


def changes(windows_df: DataFrame) -> DataFrame:
    """(update_no, stream_id, op, w_old, w_new) between neighbouring updates; streams first seen later are inserted."""
    by = Window.partitionBy("stream_id").orderBy("update_no")
    first = windows_df.agg(F.min("update_no").alias("first"))
    rows = windows_df.select("update_no", "stream_id", F.lag("w").over(by).alias("w_old"), F.col("w").alias("w_new")).crossJoin(F.broadcast(first))
    return rows.where("w_old is not null or update_no > first").select("update_no", "stream_id", F.when(F.col("w_old").isNull(), "I").otherwise("M").alias("op"), "w_old", "w_new")


def window_variance(points: DataFrame, ws: int) -> DataFrame:
    """(stream_id, tick, var): variance of the last ``ws`` values at every tick."""
    by = Window.partitionBy("stream_id").orderBy("tick").rowsBetween(-(ws - 1), 0)
    return points.select("stream_id", "tick", F.var_pop("v").over(by).alias("var"))


def checked(points: DataFrame) -> DataFrame:
    """``points`` after a check of the schema: fails early on missing or wrong columns."""
    have = {f.name: f.dataType for f in points.schema}
    for f in POINTS:
        if f.name != "ts" and have.get(f.name) != f.dataType:
            raise TypeError(f"points need {f.name} {f.dataType.simpleString()}, not {have.get(f.name)}")
    return points


def of_length(windows_df: DataFrame, ws: int) -> DataFrame:
    """Windows whose length is checked row by row as they are read."""
    return windows_df.where(F.when((F.size("w") == ws) & ~F.exists("w", lambda x: x.isNull()), True).otherwise(F.raise_error(F.lit(f"a window isn't {ws} values long, or has nulls")).cast("boolean")))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings as objects of whole numbers (millionths)."""
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("stream_id"), F.expr("transform(embedding, x -> cast(round(cast(x as double) * 1000000) as bigint))").alias("w"), "label")


def word_lengths(df: DataFrame, key: str, text: str = "text", most: int | None = 64) -> DataFrame:
    """Texts as series of the lengths of their first words, or of all words if ``most`` is None."""
    words = f"filter(split({text}, '[ \\\\n]+'), x -> x <> '')"
    first = words if most is None else f"slice({words}, 1, {most})"
    return df.select(F.col(key).alias("stream_id"), F.expr(f"transform({first}, x -> cast(length(x) as bigint))").alias("w")).where(F.size("w") > 0)


def read_series(spark: SparkSession, path: str, form: str = "csv") -> DataFrame:
    """points from files with a declared schema: CSV or JSON lines of (stream_id, tick, v), or text with one value a line and a stream a file."""
    fields = "stream_id long, tick long, v long"
    if form == "csv":
        rows = spark.read.csv(path, schema=fields, header=True)
    elif form == "json":
        rows = spark.read.json(path, schema=fields)
    elif form == "text":
        # a file is one stream; its lines are numbered by where they stand in it
        rows = spark.read.text(path, wholetext=True).select(F.xxhash64(F.input_file_name()).alias("stream_id"), F.posexplode(F.split(F.trim("value"), r"\s+")).alias("tick", "x")).select("stream_id", F.col("tick").cast("long").alias("tick"), F.expr("try_cast(x as bigint)").alias("v"))
    else:
        raise ValueError(f"form must be csv, json or text, not {form!r}")
    return rows.where("v is not null").select("stream_id", "tick", F.lit(None).cast("timestamp").alias("ts"), "v")
