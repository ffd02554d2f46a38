"""Documents and events that arrive over time: signatures, an index probed by each batch, first arrivals, windows.

The index is a table of postings in the shared scratch folder, one folder for each batch, so a batch that is run
again after a failure overwrites its own rows and no others.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.functions.kernels import Spec
from docsim.operators.pairs import SCORED, expand, recount
from docsim.operators.signatures import signatures
from docsim.session import drop_scratch, scratch_path, write_scratch


#: Postings of a batch that are broadcast to the stored index at most; a larger batch meets it by a shuffle.
MAX_BATCH_ENTRIES = 1_000_000
EPOCH = 1_000_000_000  # seconds: when the document of id 0 is taken to arrive


def _work(spark: SparkSession, name: str) -> str:
    return scratch_path(spark, f"stream-{name}")


def arrivals(spark: SparkSession, path: str, max_files: int = 1000) -> DataFrame:
    """A stream of the Parquet files of a table, present and future."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path if "*" in path or not _is_file(spark, path) else path.rsplit("/", 1)[0] + "/[" + path.rsplit("/", 1)[1][0] + "]" + path.rsplit("/", 1)[1][1:])


def _is_file(spark: SparkSession, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isFile()


def _run(writer, work: str) -> None:
    writer.option("checkpointLocation", f"{work}/state").trigger(availableNow=True).start().awaitTermination()


def stream_signatures(spark: SparkSession, path: str, spec: Spec) -> DataFrame:
    """Signatures of documents as they arrive, appended to a table; stateless."""
    work = _work(spark, "signatures")
    sigs = signatures(arrivals(spark, path), spec.method, spec.w, spec.n)
    _run(sigs.writeStream.format("parquet").option("path", f"{work}/out"), work)
    return spark.read.schema(sigs.schema).parquet(f"{work}/out")


def stream_pairs(spark: SparkSession, path: str, spec: Spec, t: float, max_files: int = 1) -> DataFrame:
    """Pairs of at least t among all documents that arrived: each batch meets itself and what is stored.

    Equal signatures form a class, told by 128 bits, and only the first of each class to arrive is stored and looked up. The rarest
    entries of a new signature, enough of them that a pair of t shares one, meet all stored entries of sizes within t, so an
    entry that very many documents hold is looked up by those alone that hold little else; what meets is counted on whole
    signatures. A document that arrives again with the same text changes nothing. Null ids and texts without windows
    meet nothing.
    """
    work = _work(spark, "pairs")
    keys = ["k1", "k2"]
    tables = {"index": "doc_id long, size long, fp long", "heads": "doc_id long, k1 long, k2 long, sig array<long>", "members": "doc_id long, k1 long, k2 long", "pairs": ", ".join(f"{c} {'double' if c == 'sim' else 'long'}" for c in SCORED)}

    def stored(name: str, last: int | None = None) -> DataFrame:
        rows = spark.read.schema(tables[name] + ", batch int").parquet(f"{work}/{name}")
        return (rows if last is None else rows.filter(F.col("batch") <= last)).drop("batch")

    def put(rows: DataFrame, name: str, batch_id: int) -> DataFrame:
        own = f"{work}/{name}/batch={batch_id}"
        rows.write.mode("overwrite").parquet(own)
        return spark.read.schema(tables[name]).parquet(own)

    def probe(batch: DataFrame, batch_id: int) -> None:
        sigs = signatures(batch.filter(F.col("doc_id").isNotNull()), spec.method, spec.w, spec.n).filter(F.size("sig") > 0)
        sigs = write_scratch(sigs.select("doc_id", F.xxhash64("sig").alias("k1"), F.xxhash64(F.lit(1), "sig").alias("k2"), "sig"), "arrived")
        put(sigs.select(*tables_of("members")).distinct(), "members", batch_id)
        fresh = sigs.groupBy(*keys).agg(F.min("doc_id").alias("doc_id"))
        if batch_id:
            fresh = fresh.join(stored("heads", batch_id - 1).select(*keys), keys, "left_anti")
        new = sigs.join(fresh, ["doc_id", *keys]).dropDuplicates(keys).select("doc_id", *keys, "sig")
        new = put(new, "heads", batch_id)
        drop_scratch(sigs)
        own = put(new.select("doc_id", F.size("sig").cast("long").alias("size"), F.explode("sig").alias("fp")), "index", batch_id)
        held = stored("index", batch_id)
        few = own.count() <= MAX_BATCH_ENTRIES
        ask = (lambda x: F.broadcast(x)) if few else (lambda x: x)  # then the stored index is read but not shuffled
        df = held.join(ask(own.select("fp").distinct()), "fp", "left_semi").groupBy("fp").agg(F.count("*").alias("df"))
        rarest = Window.partitionBy("doc_id").orderBy("df", "fp")
        front = own.join(df, "fp").withColumn("r", F.row_number().over(rarest)).filter((F.col("df") > 1) & (F.col("r") <= F.col("size") - F.ceil(F.col("size") * t - 1e-9) + 1))
        x, y = front.select("fp", F.col("doc_id").alias("x"), F.col("size").alias("n")), held.select("fp", F.col("doc_id").alias("y"), F.col("size").alias("m"))
        near = (F.col("n") >= F.col("m") * t - 1e-9) & (F.col("m") >= F.col("n") * t - 1e-9) & (F.col("x") != F.col("y"))
        met = y.join(ask(x), "fp").filter(near).select(F.least("x", "y").alias("doc_a"), F.greatest("x", "y").alias("doc_b")).distinct()
        put(recount(met, stored("heads", batch_id).select("doc_id", "sig"), t), "pairs", batch_id)

    def tables_of(name: str) -> list[str]:
        return [c.split()[0] for c in tables[name].split(", ")]

    _run(arrivals(spark, path, max_files).writeStream.foreachBatch(probe), work)
    heads = stored("heads")
    members = stored("members").distinct().join(heads.select(*keys, F.col("doc_id").alias("head")), keys).select("head", "doc_id")
    several = members.groupBy("head").agg(F.count("*").alias("n")).filter("n > 1").select("head")
    same = heads.select(F.col("doc_id").alias("head"), F.size("sig").cast("long").alias("size")).join(several, "head").select("head", "size", F.col("size").alias("inter"), F.lit(1.0).alias("sim"))
    return expand(stored("pairs"), members, same).select(*SCORED)


def stream_first_arrivals(spark: SparkSession, path: str, delay: str = "7 days") -> DataFrame:
    """(digest): the texts that arrived, each told once within ``delay``. Arrival is the id, in seconds; older state goes."""
    work = _work(spark, "first")
    seen = arrivals(spark, path).select(F.sha2(F.coalesce("text", F.lit("")), 256).alias("digest"), F.timestamp_seconds(F.col("doc_id") + EPOCH).alias("arrived"))
    first = seen.withWatermark("arrived", delay).dropDuplicatesWithinWatermark(["digest"])
    _run(first.writeStream.format("parquet").option("path", f"{work}/out"), work)
    return spark.read.schema(first.schema).parquet(f"{work}/out").select("digest")


def stream_activity(spark: SparkSession, path: str, kind: str, delay: str = "1 hour") -> DataFrame:
    """Events in tumbling or sliding hours, or in sessions of each user.

    Windows older than the watermark leave the state and late rows for them are dropped. Tumbling and sliding windows are
    put out as they change, and the last state of each counts; users are counted over (window, user), so no
    state holds a set. Sessions come out once, when the watermark has passed their end; those still open do not.
    """
    work = _work(spark, kind)
    events = arrivals(spark, path).select(F.col("ts").cast("timestamp").alias("ts"), "user_id").withWatermark("ts", delay)
    start = lambda c: F.col(c).cast("timestamp_ntz").alias("start")
    if kind == "session":
        out = events.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("events")).select("user_id", start("session_window.start"), "events")
        _run(out.writeStream.outputMode("append").format("parquet").option("path", f"{work}/out"), work)
        return spark.read.schema(out.schema).parquet(f"{work}/out")
    span = F.window("ts", "1 hour") if kind == "tumbling" else F.window("ts", "2 hours", "1 hour")
    keys = ["start", "user_id"] if kind == "tumbling" else ["start"]
    out = events.groupBy(span, *keys[1:]).agg(F.count("*").alias("events")).select(start("window.start"), *keys[1:], "events")

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{work}/out/batch={batch_id}")

    _run(out.writeStream.outputMode("update").foreachBatch(put), work)
    parts = spark.read.schema(", ".join(f"{f.name} {f.dataType.simpleString()}" for f in out.schema.fields) + ", batch int").parquet(f"{work}/out")
    last = parts.groupBy(*keys).agg(F.max_by("events", "batch").alias("events"))
    return last.groupBy("start").agg(F.sum("events").alias("events"), F.count("*").alias("users")) if kind == "tumbling" else last
