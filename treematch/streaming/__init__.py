"""Patterns over streams: documents that arrive whole, and events that nest as they arrive."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.run import run, streams
from ..plans.pattern import TwigPattern


def match_arriving_documents(arriving: DataFrame, shredder, pattern: TwigPattern, write, checkpoint: str, method: str = "twig_sweep"):
    """Every micro-batch is shredded and matched like a table; ``write(answers, batch_id)`` stores the answers.  A
    document arrives whole, so no state crosses batches."""

    def each(batch: DataFrame, batch_id: int) -> None:
        write(run(streams(shredder(batch), pattern), pattern.shape(), method), batch_id)

    return arriving.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint)


def match_event_chains(events: DataFrame, steps: list[str], key: str = "user_id", time: str = "ts", label: str = "event_type", delay: str = "1 day") -> DataFrame:
    """Answers of the path ``steps`` per key as events arrive, counted: (key, time, n) for each event of the last step.

    Every event nests in the key's earlier ones.  The state of a key is one running count for each step, the number of
    partial paths that end there up to the watermark, and the events past the watermark in time order.  A batch's events
    are sorted in among those and counted again from the watermark on; an event of the last step gives a row with the
    answers that are new, so one that comes out of order adds rows for the later leaves it leads to.  The sum of ``n``
    over the rows of a (key, time) is the leaf's count, whatever the batches.  Only an event behind the watermark is
    dropped, and counted in ``late``.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    n = len(steps)

    def add(counts: list[int], name: str) -> None:
        for i in reversed(range(n - 1)):
            if name == steps[i]:
                counts[i] += counts[i - 1] if i else 1

    def update(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState):
        base, upto, late, *held = state.get if state.exists else ([0] * n, -(1 << 62), 0, [], [], [], [])
        base, events, out = list(base), [list(x) for x in zip(*held)], []
        if (mark := state.getCurrentWatermarkMs()) > 0:
            upto = max(upto, mark * 1000)
        for rows in batches:
            for t, tie, name in rows[["t", "tie", "label"]].itertuples(index=False):
                if t <= upto:
                    late += 1
                elif name in steps:
                    events.append([int(t), int(tie), name, 0])
        events.sort(key=lambda x: (x[0], x[1]))
        counts = list(base)
        for x in events:
            if x[2] == steps[-1] and n > 1 and counts[-2] > x[3]:
                out.append((k[0], x[0], counts[-2] - x[3], late))
                x[3] = counts[-2]
            add(counts, x[2])
        for x in events:
            if x[0] <= upto:
                add(base, x[2])
        events = [x for x in events if x[0] > upto]
        state.update((base, upto, late, *([x[i] for x in events] for i in range(4))))
        yield pd.DataFrame(out, columns=["key", "t", "n", "late"]).astype("int64")

    watched = events.withWatermark(time, delay)
    keyed = watched.select(F.col(key).alias("key"), F.col(time).alias("at"), F.unix_micros(F.col(time)).alias("t"), F.col(label).alias("label"), F.col("event_id").alias("tie"))
    kept = "counts array<bigint>, upto bigint, late bigint, times array<bigint>, ties array<bigint>, labels array<string>, given array<bigint>"
    found = keyed.groupBy("key").applyInPandasWithState(update, "key bigint, t bigint, n bigint, late bigint", kept, "append", GroupStateTimeout.NoTimeout)
    return found.select("key", F.timestamp_micros("t").alias("t"), "n", "late")


def windowed_counts(events: DataFrame, width: str = "1 day", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Events by type in tumbling or sliding windows, late data up to ``delay``."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"))


def session_counts(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    """Sessions of each user: the documents of session chains."""
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def batch_matches_per_window(events: DataFrame) -> DataFrame:
    """The batch form of ``windowed_counts``, by day."""
    return events.groupBy(F.window("ts", "1 day").start.alias("day"), "event_type").agg(F.count("*").alias("n"))


def with_static(found: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Stream-static join: arriving answers with a table, which is read anew for every micro-batch."""
    return found.join(static, key)


def paired_within(first: DataFrame, second: DataFrame, key: str = "user_id", time: str = "ts", within: str = "6 hours", delay: str = "1 day") -> DataFrame:
    """Stream-stream join as the two-node path: events of ``second`` after one of ``first`` with the same key, at most
    ``within`` later.  Both sides are watermarked, so their state is dropped once no partner can come."""
    a = first.select(F.col(key).alias("key"), F.col(time).alias("t1"), F.col("event_id").alias("e1")).withWatermark("t1", delay)
    b = second.select(F.col(key).alias("key2"), F.col(time).alias("t2"), F.col("event_id").alias("e2")).withWatermark("t2", delay)
    on = (F.col("key") == F.col("key2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on).select("key", "e1", "e2")


def without_replays(events: DataFrame, key: str = "event_id", time: str = "ts", delay: str = "1 day") -> DataFrame:
    """Each event once, however often it is replayed within the watermark's delay."""
    return events.withWatermark(time, delay).dropDuplicatesWithinWatermark([key])
