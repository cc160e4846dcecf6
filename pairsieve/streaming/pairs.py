"""Streams of sentence pairs: rules, windowed funnels, deduplication and scores as pairs arrive."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.operators import dedup, rules
from pairsieve.runtime import table
from pairsieve.sources import views

ARRIVAL = "pair_id long, src string, tgt string, cls string, ts timestamp"


def arrivals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planted pairs with the event time of the event of the same number."""
    events = table(spark, sf_dir, "events").select("event_id", "ts")
    pairs = views.bitext_planted(spark, sf_dir)
    return pairs.join(events, F.col("pair_id") == F.col("event_id")).select("pair_id", "src", "tgt", "cls", F.col("ts").cast("timestamp").alias("ts"))


def replay(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A stream of Parquet files of :data:`ARRIVAL`, some at a time."""
    return spark.readStream.schema(ARRIVAL).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def judge(stream: DataFrame, until: str = "R7", **how) -> DataFrame:
    """The rules on a stream: the batch code as it is, without state."""
    return rules.cascade(stream, until, **how)


def funnel(stream: DataFrame, window: str = "1 hour", slide: str | None = None, gap: str | None = None, watermark: str = "30 minutes") -> DataFrame:
    """Pairs and target tokens per verdict and event-time window: tumbling, sliding (``slide``) or session (``gap``)."""
    judged = judge(stream).withWatermark("ts", watermark)
    span = F.session_window("ts", gap) if gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    verdict = F.coalesce("rejected_by", F.lit("kept")).alias("verdict")
    sums = judged.groupBy(span.alias("w"), verdict).agg(F.count(F.lit(1)).alias("pairs"), F.sum("n_tgt").alias("tgt_tokens"))
    return sums.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "verdict", "pairs", "tgt_tokens")


def late_rows(query) -> int:
    """Rows that a finished or running query has dropped because they came behind the watermark."""
    found = 0
    for progress in query.recentProgress:
        for state in progress["stateOperators"] or []:
            found += int(state["numRowsDroppedByWatermark"])
    return found


def exact_dedup(stream: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Pairs whose two sentences did not come together within the horizon; the first arrival stays."""
    keyed = stream.withWatermark("ts", watermark).withColumn("pair_hash", F.xxhash64("src", "tgt"))
    return keyed.dropDuplicatesWithinWatermark(["pair_hash"])


class NearDedup:
    """Leave-one-out deduplication of a stream: each micro-batch against the stored signatures of earlier ones.

    The store is a Parquet folder partitioned by batch, so a batch that is replayed overwrites its own part. Results
    are written the same way. Equal to one pass over all pairs when batches come in corpus order.
    """

    def __init__(self, spark: SparkSession, folder: str, variant: str = "leave_one_out"):
        self.spark, self.folder, self.variant = spark, folder, variant

    def _path(self, kind: str, batch_id: int) -> str:
        return f"{self.folder}/{kind}/batch={batch_id}"

    def stored(self, before: int) -> DataFrame | None:
        try:
            found = self.spark.read.parquet(f"{self.folder}/signatures")
        except Exception as error:  # no batch has been written yet
            if "PATH_NOT_FOUND" not in str(error) and "UNABLE_TO_INFER_SCHEMA" not in str(error):
                raise
            return None
        return found.where(F.col("batch") < before).select("h1", "h2")

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        judged, added = dedup.near_dedup_batch(batch, self.stored(batch_id), self.variant)
        judged.write.mode("overwrite").parquet(self._path("judged", batch_id))
        added.write.mode("overwrite").parquet(self._path("signatures", batch_id))

    def results(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.folder}/judged").drop("batch")


def first_owners(stream: DataFrame) -> DataFrame:
    """A keyed-state variant: for every signature the least pair id seen so far, one update per batch and signature.

    Each signature is decided by itself, so the result is an upper bound on what one pass would drop.
    """

    def owner(key, batches, state):
        least = state.get[0] if state.exists else None
        for pdf in batches:
            low = int(pdf["v"].min())
            least = low if least is None else min(least, low)
        state.update((least,))
        yield pd.DataFrame({"h1": [key[0]], "h2": [key[1]], "first": [least]})

    rows = dedup.stacked(stream.select("pair_id", "src", "tgt")).withColumnRenamed("sid", "v")
    keyed = dedup.signatures(rows).groupBy("h1", "h2")
    return keyed.applyInPandasWithState(owner, "h1 long, h2 long, first long", "first long", "update", "NoTimeout")


def lexicon_scores(stream: DataFrame, lexicon_table: DataFrame, floor: float = 1e-7) -> DataFrame:
    """Log probability of the target side by a static lexicon, without state: the lexicon travels as a broadcast map.

    For lexicons of a checked size; larger ones score micro-batches with the batch operator in ``foreachBatch``.
    """
    rows = lexicon_table.limit(1_000_001).collect()
    if len(rows) > 1_000_000:
        raise ValueError("this lexicon is too large to broadcast; score micro-batches instead")
    probs: dict[str, dict[str, float]] = {}
    for r in rows:
        probs.setdefault(r["f"], {})[r["e"]] = r["t"]
    sent = stream.sparkSession.sparkContext.broadcast(probs)

    @F.pandas_udf("double")
    def score(src: pd.Series, tgt: pd.Series) -> pd.Series:
        import math

        found = []
        for s, t in zip(src, tgt):
            words = ["", *(s or "").split()]
            lp = 0.0
            for e in (t or "").split():
                lp += math.log(max(sum(sent.value.get(f, {}).get(e, 0.0) for f in words), floor) / len(words))
            found.append(lp)
        return pd.Series(found)

    return stream.withColumn("lp_lex_s2t", score("src", "tgt"))


def lexicon_sink(stream: DataFrame, lexicon_table: DataFrame, folder: str, log: str):
    """Scores of a stream by a lexicon of any size: every micro-batch is scored by the batch operator's joins and written
    under its own number, so a batch that is replayed overwrites its own part. Returns the started query's writer."""
    from pairsieve.operators import lexicon

    def write(batch, batch_id):
        lexicon.score(batch, lexicon_table).write.mode("overwrite").parquet(f"{folder}/batch={batch_id}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", log)


def pair_streams(src: DataFrame, tgt: DataFrame, tolerance: str = "10 minutes", watermark: str = "30 minutes") -> DataFrame:
    """Source and target lines (line_id, text, ts) that arrive apart, met within ``tolerance``; sources
    without a partner come out with a null target once the watermark has passed."""
    a = src.withWatermark("ts", watermark).select("line_id", F.col("text").alias("src"), F.col("ts").alias("src_ts"))
    b = tgt.withWatermark("ts", watermark).select(F.col("line_id").alias("other"), F.col("text").alias("tgt"), F.col("ts").alias("tgt_ts"))
    near = F.expr(f"tgt_ts BETWEEN src_ts - INTERVAL {tolerance} AND src_ts + INTERVAL {tolerance}")
    return a.join(b, (F.col("line_id") == F.col("other")) & near, "left_outer").select(F.col("line_id").alias("pair_id"), "src", "tgt", "src_ts")


def run_once(spark: SparkSession, sf_dir: str, make, name: str, files: int = 4, mode: str = "append") -> DataFrame:
    """The rows that ``make(stream)`` gives for all arrivals, replayed in ``files`` micro-batches of event time."""
    from pairsieve.runtime import work_path

    folder = work_path(spark, "arrivals")
    arrivals(spark, sf_dir).repartitionByRange(files, "ts").sortWithinPartitions("ts").write.parquet(folder)
    out = work_path(spark, f"stream-{name}")
    query = (
        make(replay(spark, folder)).writeStream.format("parquet").option("path", out).option("checkpointLocation", work_path(spark, "stream-state"))
        .outputMode(mode).trigger(availableNow=True).start()
    )
    query.awaitTermination()
    return spark.read.parquet(out)


def stream_judged(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rules on the replayed stream: pair_id, rejected_by."""
    return run_once(spark, sf_dir, lambda s: judge(s).select("pair_id", "rejected_by"), "judged")


def stream_funnel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed hourly windows of the replayed stream."""
    return run_once(spark, sf_dir, funnel, "funnel")


def stream_sliding_funnel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed two-hour windows of the replayed stream, a new one each hour."""
    return run_once(spark, sf_dir, lambda s: funnel(s, "2 hours", slide="1 hour"), "sliding")


def stream_session_funnel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Closed sessions of the replayed stream: per verdict, arrivals with gaps of less than six hours."""
    return run_once(spark, sf_dir, lambda s: funnel(s, gap="6 hours"), "session")


def stream_lexicon_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lexicon's scores of the replayed stream, batch by batch."""
    from pairsieve.plans import systems
    from pairsieve.runtime import work_path

    folder, out = work_path(spark, "arrivals"), work_path(spark, "stream-lexicon")
    arrivals(spark, sf_dir).repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(folder)
    writer = lexicon_sink(replay(spark, folder), systems.lexicons(spark, sf_dir)[0], out, work_path(spark, "stream-state"))
    writer.trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out).select("pair_id", F.round("lp_lex_s2t", 6).alias("lp_lex_s2t"))


def stream_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_once(spark, sf_dir, lambda s: exact_dedup(s).select("pair_id"), "exact")


def stream_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near deduplication of the survivors in corpus order, in three micro-batches."""
    from pairsieve.runtime import work_path

    alive = rules.filtered(views.bitext_planted(spark, sf_dir)).select("pair_id", "src", "tgt")
    folder, state = work_path(spark, "survivors"), work_path(spark, "near-state")
    bounds = [r[0] for r in alive.select(F.explode(F.percentile_approx("pair_id", [0.33, 0.66])).alias("x")).collect()]
    parts = [alive.where(F.col("pair_id") <= bounds[0]), alive.where(F.col("pair_id").between(bounds[0] + 1, bounds[1])), alive.where(F.col("pair_id") > bounds[1])]
    store = NearDedup(spark, state)
    for k, part in enumerate(parts):
        part.write.parquet(f"{folder}/{k}")
        stream = spark.readStream.schema("pair_id long, src string, tgt string").parquet(f"{folder}/{k}")
        query = stream.writeStream.foreachBatch(lambda df, _, k=k: store(df, k)).option("checkpointLocation", f"{state}/log-{k}").trigger(availableNow=True).start()
        query.awaitTermination()
    return store.results().select("pair_id", "redundant")


def queries() -> dict:
    return {f.__name__: f for f in (stream_judged, stream_funnel, stream_sliding_funnel, stream_session_funnel, stream_lexicon_scores, stream_exact_dedup, stream_near_dedup)}
