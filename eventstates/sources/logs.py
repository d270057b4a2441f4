"""Event logs (seq_id, ts, event) from the given tables, from text files and from documents."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

#: Stop words of four languages, the event types of the text timeline.
STOP_WORDS = {
    "de": "der die und in den von zu das mit sich auf er für ein".split(),
    "en": "the of and to a is that it for was on with be by".split(),
    "es": "de la que el en y los se del las por no con su".split(),
    "fr": "le et les des un du une pour est qui par dans sur au".split(),
}
LETTERS = r"[^\p{L}]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def event_log(spark: SparkSession, sf_dir: str, wide: bool = False, per_user: bool = False) -> DataFrame:
    """The events table as one log, or one per user; ``wide`` crosses the type with the tens of the ``k`` property."""
    rows = table(spark, sf_dir, "events")
    kind = F.col("event_type")
    if wide:
        kind = F.concat_ws("#", kind, F.floor(F.get_json_object("props", "$.k").cast("int") / 10).cast("string"))
    seq = F.col("user_id") if per_user else F.lit(0).cast("long")
    return rows.select(seq.alias("seq_id"), "ts", kind.alias("event"))


def split_event_log(spark: SparkSession, sf_dir: str, parts: int) -> DataFrame:
    """The events table as one log whose types are its own, each in ``parts`` equal ranges of the ``k`` property."""
    part = F.floor(F.get_json_object("props", "$.k").cast("int") * parts / 100).cast("string")
    return table(spark, sf_dir, "events").select(F.lit(0).cast("long").alias("seq_id"), "ts", F.concat_ws("#", "event_type", part).alias("event"))


def order_log(spark: SparkSession, sf_dir: str, kind: str = "status") -> DataFrame:
    """Orders by day; types are statuses, priorities or pairs of both."""
    names = {"status": F.col("o_orderstatus"), "priority": F.col("o_orderpriority"), "pair": F.concat_ws("#", "o_orderstatus", "o_orderpriority")}
    return table(spark, sf_dir, "orders").select(F.lit(0).cast("long").alias("seq_id"), F.col("o_orderdate").alias("ts"), names[kind].alias("event"))


def shipment_log(spark: SparkSession, sf_dir: str, kind: str = "p_brand") -> DataFrame:
    """Line items by ship day; types are brands or part types."""
    items = table(spark, sf_dir, "lineitem").select("l_partkey", "l_shipdate")
    parts = table(spark, sf_dir, "part").select("p_partkey", kind)
    return items.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.lit(0).cast("long").alias("seq_id"), F.col("l_shipdate").alias("ts"), F.col(kind).alias("event"))


def nation_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders by day; types are the customers' nations."""
    orders = table(spark, sf_dir, "orders").select("o_custkey", "o_orderdate")
    home = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey").join(table(spark, sf_dir, "nation").select("n_nationkey", "n_name"), F.col("c_nationkey") == F.col("n_nationkey"))
    return orders.join(home, F.col("o_custkey") == F.col("c_custkey")).select(F.lit(0).cast("long").alias("seq_id"), F.col("o_orderdate").alias("ts"), F.col("n_name").alias("event"))


def conversation_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A sequence per conversation, a tick per turn, roles as types."""
    return table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("seq_id"), F.col("turn").alias("ts"), F.col("role").alias("event"))


def embedding_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tick per vector; a type per dimension, present where its value is positive."""
    signs = table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("d", "x")).filter("x > 0")
    return signs.select(F.lit(0).cast("long").alias("seq_id"), F.col("vec_id").alias("ts"), F.format_string("d%03d", "d").alias("event"))


def first_lines(docs: DataFrame) -> DataFrame:
    """(doc_id, before) of documents (doc_id, n): how many lines the documents before it have.

    Line counts of documents are summed up in two levels, so no window spans all documents.
    """
    sizes = docs.select("doc_id", "n", F.floor(F.col("doc_id") / 4096).alias("slice"))
    ahead = Window.orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    slices = sizes.groupBy("slice").agg(F.sum("n").alias("s")).select("slice", F.coalesce(F.sum("s").over(ahead), F.lit(0)).alias("base"))
    inside = Window.partitionBy("slice").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, -1)
    return sizes.withColumn("inner", F.coalesce(F.sum("n").over(inside), F.lit(0))).join(slices, "slice").select("doc_id", (F.col("base") + F.col("inner")).alias("before"))


def documents_in_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "documents").select("doc_id", "lang", F.split(F.coalesce("text", F.lit("")), "\n").alias("lines"))


def words_of(line: Column) -> Column:
    return F.array_distinct(F.split(F.lower(line), LETTERS))


def text_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(t, doc_id, line, lang, words): the lines of all documents, numbered in order of document and line."""
    docs = documents_in_lines(spark, sf_dir)
    first = first_lines(docs.select("doc_id", F.size("lines").alias("n")))
    lines = docs.join(first, "doc_id").select("doc_id", "lang", "before", F.posexplode("lines").alias("line", "text"))
    return lines.select((F.col("before") + F.col("line") + 1).alias("t"), "doc_id", "line", "lang", words_of(F.col("text")).alias("words"))


def text_langs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(t, lang): the numbered lines of :func:`text_lines`, from their counts alone."""
    docs = documents_in_lines(spark, sf_dir).select("doc_id", "lang", F.size("lines").alias("n"))
    return docs.join(first_lines(docs), "doc_id").select(F.explode(F.sequence(F.col("before") + 1, F.col("before") + F.col("n"))).alias("t"), "lang")


def text_bins(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(bin, present): the lines of :func:`text_lines` by number, with their stop words by theirs, in order; lines without any too.

    Words are looked up where the texts lie, before lines are numbered, so what is shuffled is small.
    """
    docs = documents_in_lines(spark, sf_dir)
    first = first_lines(docs.select("doc_id", F.size("lines").alias("n")))
    known = F.array(*[F.lit(w) for w in stop_words()])
    lines = docs.select("doc_id", F.posexplode("lines").alias("line", "text"))
    found = F.transform(F.array_intersect(known, words_of(F.col("text"))), lambda w: (F.array_position(known, w) - 1).cast("int"))
    rows = lines.select("doc_id", "line", found.alias("present")).join(first, "doc_id")
    return rows.select((F.col("before") + F.col("line") + 1).alias("bin"), "present")


def stop_words() -> list[str]:
    return sorted({w for ws in STOP_WORDS.values() for w in ws})


def text_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as a log: a tick per line, stop words as types."""
    words = F.array_intersect("words", F.array(*[F.lit(w) for w in stop_words()]))
    return text_lines(spark, sf_dir).select(F.lit(0).cast("long").alias("seq_id"), F.col("t").alias("ts"), F.explode(words).alias("event"))


def parse_lines(lines: DataFrame, pattern: str, ts_format: str = "yyyy-MM-dd HH:mm:ss", column: str = "value") -> DataFrame:
    """Text log lines to events by a pattern with two groups, time and type; lines that don't match are left out."""
    made = lines.select(F.regexp_extract(column, pattern, 1).alias("at"), F.regexp_extract(column, pattern, 2).alias("event"))
    ts = F.try_to_timestamp("at", F.lit(ts_format)).cast("timestamp_ntz")
    return made.filter("at <> ''").select(F.lit(0).cast("long").alias("seq_id"), ts.alias("ts"), "event")


def read_events(spark: SparkSession, path: str, fmt: str = "parquet", ts: str = "ts", event: str = "event_type", seq: str | None = None, start: str | None = None, end: str | None = None, **options) -> DataFrame:
    """A user's log in any Spark format; time bounds reach the scan, and no other column is read."""
    rows = spark.read.options(**options).format(fmt).load(path)
    if start:
        rows = rows.filter(F.col(ts) >= F.lit(start).cast("timestamp_ntz"))
    if end:
        rows = rows.filter(F.col(ts) < F.lit(end).cast("timestamp_ntz"))
    return rows.select((F.col(seq) if seq else F.lit(0)).cast("long").alias("seq_id"), F.col(ts).alias("ts"), F.col(event).alias("event"))


def unknown_symbols(events: DataFrame, known: list[str]) -> DataFrame:
    """Types outside the alphabet and how often they come: reported, never mapped to others."""
    names = events.sparkSession.createDataFrame([(k,) for k in known], "event string")
    return events.join(F.broadcast(names), "event", "left_anti").groupBy("event").agg(F.count("*").alias("n"))


def write_path(path: DataFrame, folder: str, buckets: int = 16) -> None:
    """State paths as Parquet, partitioned by a bucket of the sequence."""
    bucket = F.pmod(F.xxhash64("seq_id"), F.lit(buckets))
    path.withColumn("seq_bucket", bucket).repartition("seq_bucket").sortWithinPartitions("seq_id", "t").write.mode("overwrite").partitionBy("seq_bucket").parquet(folder)


def write_segments(segments: DataFrame, table: str, buckets: int = 16) -> None:
    """Segments as a table bucketed and sorted by sequence, so that joins of such tables on the sequence need no shuffle."""
    segments.write.mode("overwrite").bucketBy(buckets, "seq_id").sortBy("seq_id", "start_t").saveAsTable(table)


def observed(events: DataFrame, known: list[str], name: str = "events") -> tuple[DataFrame, Observation]:
    """The same events, and what is counted while they pass: rows, rows without a time, and rows of unknown types."""
    seen = Observation(name)
    strange = F.col("event").isNull() | ~F.col("event").isin(known)
    counts = [F.count(F.lit(1)).alias("rows"), F.count_if(F.col("ts").isNull()).alias("without_time"), F.count_if(strange).alias("unknown")]
    return events.observe(seen, *counts), seen


def kafka_events(spark: SparkSession, servers: str, topic: str, schema: str = "seq_id long, ts timestamp, event string", **options) -> DataFrame:
    """A stream of JSON events from a Kafka topic; needs Spark's Kafka connector on the class path."""
    raw = spark.readStream.format("kafka").option("kafka.bootstrap.servers", servers).option("subscribe", topic).options(**options).load()
    return raw.select(F.from_json(F.col("value").cast("string"), schema).alias("e")).select("e.*")
