"""Statistics and tags over streams: the counts are sums, so batches merge by adding."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import dsf, tags, text
from .taggers import crf

SCHEMA = "doc_id long, text string, ts timestamp"


def read_sentences(spark: SparkSession, path: str, schema: str = SCHEMA, files: int | None = None) -> DataFrame:
    """A stream of labeled sentences out of Parquet files that arrive in path; other columns are kept."""
    reader = spark.readStream.schema(schema)
    docs = (reader.option("maxFilesPerTrigger", files) if files else reader).parquet(path)
    return tags.encode_bmes(text.sentences(docs))


def tag(stream: DataFrame, model: crf.CrfModel) -> DataFrame:
    """Stateless tagging, as in batch."""
    return model.transform(stream)


def maintain_counts(stream: DataFrame, path: str, checkpoint: str, templates: tuple[str, ...] = dsf.TEMPLATES):
    """Keeps context counts of all that came: generation n+1 = generation n + the batch.

    Generations are named by batch, so a batch that is tried again writes the same generation again.  The current one is
    the last with a _SUCCESS file; read it with latest_counts.
    """

    def add(batch: DataFrame, number: int) -> None:
        new = dsf.context_counts(batch, templates)
        if number > 0:
            new = dsf.merge(batch.sparkSession.read.parquet(f"{path}/gen={number - 1}"), new)
        new.write.mode("overwrite").parquet(f"{path}/gen={number}")

    return stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint)


def latest_counts(spark: SparkSession, path: str) -> DataFrame:
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs
    root = hadoop.Path(path)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    done = [int(s.getPath().getName().split("=")[1]) for s in fs.listStatus(root) if s.getPath().getName().startswith("gen=") and fs.exists(hadoop.Path(s.getPath(), "_SUCCESS"))]
    return spark.read.parquet(f"{path}/gen={max(done)}")


def tag_mix(stream: DataFrame, window: str = "10 minutes", slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """Tags by window of event time; rows later than delay are dropped."""
    rows = stream.withWatermark("ts", delay).select("ts", F.explode("tags").alias("tag"))
    return rows.groupBy(F.window("ts", window, slide or window), "tag").agg(F.count(F.lit(1)).alias("n"))


def sessions(stream: DataFrame, gap: str = "8 hours", delay: str = "1 day") -> DataFrame:
    """Sessions of events by user."""
    return stream.withWatermark("ts", delay).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def dedup(stream: DataFrame, delay: str = "1 day") -> DataFrame:
    """The first of equal sentences within the delay."""
    return stream.withColumn("_key", F.xxhash64(F.array_join("chars", ""))).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["_key"]).drop("_key")


def click_to_purchase(events: DataFrame, within: str = "1 hour", delay: str = "1 day") -> DataFrame:
    """Stream-stream join: clicks with the same user's purchases within an hour."""
    side = lambda kind: events.where(F.col("event_type") == kind).withWatermark("ts", delay).select(F.col("user_id").alias(f"{kind}_user"), F.col("ts").alias(f"{kind}_ts"), F.col("event_id").alias(f"{kind}_id"))
    return side("click").join(side("purchase"), F.expr(f"click_user = purchase_user AND purchase_ts >= click_ts AND purchase_ts <= click_ts + INTERVAL {within}"))


def with_documents(stream: DataFrame, documents: DataFrame) -> DataFrame:
    """Stream-static join: rows of the stream (doc_id, ...) with the static source and lang of their document, null where there is none."""
    return stream.join(documents.select("doc_id", "source", "lang"), "doc_id", "left")


def online_segments(stream: DataFrame, model: crf.CrfModel, lag: int = 8, quiet_ms: int = 10_000) -> DataFrame:
    """Symbols (doc_id, symbol) that arrive one by one are tagged with a look-ahead of at most lag symbols of each doc_id.

    State of a sequence: the symbols not yet given out and those before them that attributes may see, and the Viterbi
    scores of the labels at the last symbol given out, so a later batch goes on where the path stands: with a lag as long
    as the sequence the tags are those of the batch tagger.  Output: doc_id, pos, symbol, tag.  A sequence that is quiet
    for quiet_ms ends: its last symbols come out with the weights of an end, and its state is dropped.
    """
    import numpy as np
    from pyspark.sql.streaming.state import GroupStateTimeout

    from .featurize import Sequence, symbol_codes

    shared = model._shared(stream)
    reach = 4  # symbols on each side that attributes see

    def run(key, batches, state):
        w, featurizer, tagset = shared.value
        at, held, given, scores = state.get if state.exists else (0, [], 0, [])
        held = list(held)
        for pdf in batches:
            held += pdf["symbol"].tolist()
        over, out = state.hasTimedOut, []
        if len(held) > given:
            ok_start, ok_end, ok = tagset.allowed()
            u = crf._state_scores(featurizer.ids(Sequence(symbol_codes(held), np.array([len(held)]))), w.state)[given:]
            step = np.where(ok, w.step, crf._NO)
            first = (np.array(scores)[:, None] + step).max(axis=0) if len(scores) else np.where(ok_start, w.start, crf._NO)
            end = np.where(ok_end, w.end, crf._NO) if over else np.zeros(len(w.start))
            found = crf.viterbi(u[None], np.array([len(u)]), crf.Weights(w.state, step, first, end))[0]
            ready = len(u) if over else max(0, len(u) - lag)
            out = [(key[0], at + given + i, held[given + i], tagset.labels[found[i]]) for i in range(ready)]
            if ready:  # the path is fixed up to here: only labels that agree with it may go on
                best = np.full(len(w.start), crf._NO)
                best[found[ready - 1]] = 0.0
                given, scores = given + ready, best.tolist()
                drop = max(0, given - reach)
                at, held, given = at + drop, held[drop:], given - drop
        if over:
            state.remove()
        else:
            state.update((at, held, given, [float(x) for x in scores]))
            state.setTimeoutDuration(quiet_ms)
        yield pd.DataFrame(out, columns=["doc_id", "pos", "symbol", "tag"])

    return stream.groupBy("doc_id").applyInPandasWithState(run, "doc_id long, pos long, symbol string, tag string", "at long, held array<string>, given long, scores array<double>", "append", GroupStateTimeout.ProcessingTimeTimeout)
