"""Streaming forms: scoring of arriving documents, counts in windows and sessions, one sense over the turns of a conversation."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.tokens import tokenize
from ..operators import extractor
from ..shipping import ship


def extract_stream(docs: DataFrame, model: dict, lengths: DataFrame, starred: bool = True) -> DataFrame:
    """Candidate spans of arriving documents; without state, as everything is local to a document."""
    return extractor.predict(tokenize(docs), model, lengths, starred)


def counts_in_windows(rows: DataFrame, key: str, window: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(window start, key, n); rows(ts, key).  Rows later than the watermark go."""
    when = F.window("ts", window, slide) if slide else F.window("ts", window)
    return rows.withWatermark("ts", watermark).groupBy(when.alias("window"), key).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), key, "n")


def sessions(rows: DataFrame, key: str, gap: str, watermark: str = "1 hour") -> DataFrame:
    return rows.withWatermark("ts", watermark).groupBy(key, F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n")).select(key, F.col("s.start").alias("start"), "n")


def resent(rows: DataFrame, key: str, watermark: str = "1 hour") -> DataFrame:
    """Rows without those sent again within the watermark."""
    return rows.withWatermark("ts", watermark).dropDuplicatesWithinWatermark([key])


def running_vocabulary(docs: DataFrame) -> DataFrame:
    """(norm, n) so far; for update or complete mode."""
    return tokenize(docs).select(F.explode("toks").alias("tok")).groupBy(F.lower("tok").alias("norm")).agg(F.count("*").alias("n"))


def one_sense_turns(turns: DataFrame, hold_ms: int | None = None) -> DataFrame:
    """(conv_id, turn, field, start, len): accepted instances, and equal strings of the same or later turns of the conversation.

    turns(conv_id, turn, toks, spans array<struct<field,start,len>>).  The state of a
    conversation is its set of instance strings; it is let go after
    ``hold_ms`` without a turn, for which a stream must run on (not with ``availableNow``, which
    never ends while timeouts are awaited).
    """
    ship(turns.sparkSession)

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        known = dict(zip(*state.get, strict=True)) if state.exists else {}
        out = []
        for r in pd.concat(list(frames)).sort_values("turn").itertuples():
            toks, covered = list(r.toks), set()
            for s in r.spans:
                covered.update(range(s["start"], s["start"] + s["len"]))
                known.setdefault("\u0001".join(toks[s["start"] : s["start"] + s["len"]]), s["field"])
                out.append((key[0], r.turn, s["field"], s["start"], s["len"]))
            for text, field in sorted(known.items(), key=lambda x: (-x[0].count("\u0001"), x[0])):
                words = text.split("\u0001")
                for i in range(len(toks) - len(words) + 1):
                    place = range(i, i + len(words))
                    if toks[i : i + len(words)] == words and covered.isdisjoint(place):
                        covered.update(place)
                        out.append((key[0], r.turn, field, i, len(words)))
        state.update((list(known), list(known.values())))
        if hold_ms:
            state.setTimeoutDuration(hold_ms)
        yield pd.DataFrame(out, columns=["conv_id", "turn", "field", "start", "len"])

    return turns.groupBy("conv_id").applyInPandasWithState(step, "conv_id long, turn long, field string, start int, len int", "surfaces array<string>, fields array<string>", "append", GroupStateTimeout.ProcessingTimeTimeout if hold_ms else GroupStateTimeout.NoTimeout)
