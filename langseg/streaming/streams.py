"""Segmentation of streams: the batch kernel row by row, reports over event time, and texts that grow turn by turn."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from langseg.operators import kernel, models, segment

STREAM_SCHEMA = "doc_id bigint, text string, event_time timestamp, user_id bigint"


def stream_docs(documents: DataFrame, events: DataFrame) -> DataFrame:
    """(doc_id, text, event_time, user_id): documents with the arrival time of the event of the same number."""
    e = events.select("event_id", F.col("ts").cast("timestamp").alias("event_time"), "user_id")
    return documents.select("doc_id", "text").join(e, F.col("doc_id") == F.col("event_id")).select("doc_id", "text", "event_time", "user_id")


def segments(stream: DataFrame, packed: dict, gamma: float = 16.0, **options) -> DataFrame:
    """segment.segment over a stream or a table: no state, append mode."""
    return segment.segment(stream, packed, (gamma,), **options)


def with_language(stream: DataFrame, packed: dict, *keep: str) -> DataFrame:
    """(doc_id, keep, n_chars, lang) of each text, by the models of their folds where the stream has a fold."""
    sized = stream.withColumn("n_chars", F.length("text"))
    return segment.identify(sized, packed, *keep, "n_chars").select("doc_id", *keep, "n_chars", "lang")


def lang_share(stream: DataFrame, packed: dict, window: str = "1 day", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """(window, lang, n, n_chars) per tumbling or sliding window; in append and update mode rows later than `late` are dropped."""
    x = with_language(stream, packed, "event_time").withWatermark("event_time", late)
    return x.groupBy(F.window("event_time", window, slide) if slide else F.window("event_time", window), "lang").agg(F.count("*").alias("n"), F.sum("n_chars").alias("n_chars"))


def sessions(stream: DataFrame, packed: dict, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, session, langs, n): the languages of each user's sessions."""
    x = with_language(stream, packed, "event_time", "user_id").withWatermark("event_time", late)
    return x.groupBy("user_id", F.session_window("event_time", gap).alias("session")).agg(F.array_sort(F.collect_set("lang")).alias("langs"), F.count("*").alias("n"))


def without_copies(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    """The stream without texts seen before within the watermark."""
    return stream.withWatermark("event_time", late).withColumn("text_hash", F.xxhash64("text")).dropDuplicatesWithinWatermark(["text_hash"]).drop("text_hash")


def joined(texts: DataFrame, labels: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """texts (doc_id, event_time, ...) beside labels (label_of, label_time, ...) that arrive at most `within` after them; both may be streams, and state is kept no longer than that and `late`."""
    l, r = texts.withWatermark("event_time", late), labels.withWatermark("label_time", late)
    return l.join(r, F.expr(f"doc_id = label_of AND label_time >= event_time AND label_time <= event_time + INTERVAL {within}"))


def refreshed_now(stream: DataFrame, model_path: str, coder: str, path: str, checkpoint: str, gamma: float = 16.0) -> StreamingQuery:
    """Segments of everything that has arrived, appended to path; before each batch the stored model is looked at, and loaded again if its version has changed."""
    held: dict = {}

    def one(batch: DataFrame, _: int) -> None:
        spark = batch.sparkSession
        version = models.version(spark, model_path, coder)
        if held.get("version") != version:
            held.update(version=version, models=models.load(spark, model_path, coder))
        segment.segment(batch, held["models"], (gamma,)).withColumn("model_version", F.lit(version)).write.mode("append").parquet(path)

    q = stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def late_rows(q: StreamingQuery) -> int:
    """Rows that a query's watermark has dropped so far."""
    return sum(o.get("numRowsDroppedByWatermark", 0) for p in map(_as_dict, q.recentProgress) for o in p.get("stateOperators", []))


def _as_dict(progress) -> dict:
    return progress if isinstance(progress, dict) else json.loads(progress.json)


def growing(stream: DataFrame, model: dict, gamma: float = 16.0, hold: int = 400, most: int = 4000) -> DataFrame:
    """(conv_id, start, end, lang): segments of conversations that arrive turn by turn.

    stream: conv_id, turn, text. The state of a conversation is the text that isn't settled. A
    segment that is followed by two more and `hold` characters is given out and forgotten; of more than `most`
    characters all but the last `hold` are, a stretch that runs on coming out in pieces of one language. So the state
    is bounded. What is left comes out when the conversation sends an empty turn. After a cut the program
    starts anew: segments can differ from those of the whole text near it.
    """
    def update(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        text, base = state.get if state.exists else ("", 0)
        rows = pd.concat(list(frames)).sort_values("turn")
        out, closed = [], False
        for t in rows["text"]:
            closed = closed or not t
            text += (t + "\n") if t else ""
        segs = [s[:3] for s in kernel.segment_texts(model, [text], [gamma])[0][0][1]] if text else []
        settled = segs if closed else [s for i, s in enumerate(segs) if i + 2 < len(segs) and len(text) - s[1] >= hold]
        if not closed and len(text) - (settled[-1][1] if settled else 0) > most:
            settled = [(s, min(e, len(text) - hold), l) for s, e, l in segs if s < len(text) - hold]
        for s, e, l in settled:
            out.append((key[0], base + s, base + e, model["langs"][l]))
        if settled:
            cut = settled[-1][1]
            text, base = text[cut:], base + cut
        state.update((text, base))
        yield pd.DataFrame(out, columns=["conv_id", "start", "end", "lang"])

    return stream.groupBy("conv_id").applyInPandasWithState(update, "conv_id long, start long, end long, lang string", "text string, base long", "append", "NoTimeout")


def run_now(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Everything that has arrived, written to Parquet; a restart goes on from the checkpoint."""
    q = df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return q


def complete_now(df: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """The whole result of an aggregation over everything that has arrived: each trigger replaces the table at path, which is read back."""
    def replace(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite").parquet(path)

    q = df.writeStream.foreachBatch(replace).option("checkpointLocation", checkpoint).outputMode("complete").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(path)
