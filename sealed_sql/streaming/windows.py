"""Event time in streams.  Ciphertexts keep no distances in time, so watermarks, windows and sessions belong to the client zone, before
encryption; the server can drop repeated events and join static tables by deterministic ids, with a watermark on its own arrival time.

Defined cases: rows without a time never enter a window; late rows are left out and counted; sums are whole cents, so they do not depend on
the order of arrival; rows without an id are each an event of their own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.listener import QueryProgressEvent, QueryStartedEvent, QueryTerminatedEvent, StreamingQueryListener


def _cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("long")


def tumbling(events: DataFrame, width: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Client zone: (event_type, start, n, cents) per window of event time; a window closes when the watermark passes its end."""
    w = events.where("ts IS NOT NULL").withWatermark("ts", late).groupBy(F.window("ts", width).alias("w"), "event_type")
    return w.agg(F.count(F.lit(1)).alias("n"), F.sum(_cents("value")).alias("cents")).select("event_type", F.col("w.start").alias("start"), "n", "cents")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Client zone: (user_id, start, end, n, cents) per run of a user's events with less than ``gap`` between neighbours."""
    w = events.where("ts IS NOT NULL").withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id")
    return w.agg(F.count(F.lit(1)).alias("n"), F.sum(_cents("value")).alias("cents")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "cents")


def once(sealed: DataFrame, ident: str = "id_det", arrival: str = "arrived", within: str = "1 day") -> DataFrame:
    """Server zone: the first row of each deterministic id among those that arrive within ``within`` of each other."""
    known = sealed.where(F.col(ident).isNotNull())
    if not sealed.isStreaming:
        return known.dropDuplicates([ident]).unionByName(sealed.where(F.col(ident).isNull()))
    return known.withWatermark(arrival, within).dropDuplicatesWithinWatermark([ident]).unionByName(sealed.where(F.col(ident).isNull()))


def with_static(sealed: DataFrame, static: DataFrame, stream_key: str, static_key: str, how: str = "inner") -> DataFrame:
    """Server zone: the stream joined with an encrypted table by equal deterministic ciphertexts of one family; no state is kept."""
    return sealed.join(static, sealed[stream_key] == static[static_key], how)


class LateRows(StreamingQueryListener):
    """Counts rows that the watermark left out, per query."""

    def __init__(self):
        self.late: dict[str, int] = {}

    def onQueryStarted(self, event: QueryStartedEvent) -> None:
        self.late.setdefault(str(event.id), 0)

    def onQueryProgress(self, event: QueryProgressEvent) -> None:
        p = event.progress
        self.late[str(p.id)] = self.late.get(str(p.id), 0) + sum(s.numRowsDroppedByWatermark for s in p.stateOperators)

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event: QueryTerminatedEvent) -> None:
        pass
