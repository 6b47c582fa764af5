"""Mining pages and summing events as they arrive."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recordseam.operators.dom import host_of, per_row
from recordseam.options import MinerOptions
from recordseam.plans.pipeline import extract_records, region_rows


def stream_extract(pages: DataFrame, opts: MinerOptions = MinerOptions()) -> DataFrame:  # noqa: B008
    """Records of a stream of pages; stateless, for append mode."""
    return extract_records(pages, opts)


def with_fetch_time(pages: DataFrame) -> DataFrame:
    """pages has no time: one minute per page_id from 2024 on."""
    return pages.withColumn("fetched_at", F.timestamp_seconds(F.lit(1704067200) + F.col("page_id") * 60))


def windowed_counts(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Events and their value per window and type; rows later than ``late`` are dropped."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 6).alias("total")).select(F.col("w.start").alias("window_start"), "event_type", "n", "total")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), "n")


def new_pages(pages: DataFrame, late: str = "1 day", by: tuple[str, ...] = ("url",)) -> DataFrame:
    """Each url (or what ``by`` names) once within the watermark."""
    return with_fetch_time(pages).withWatermark("fetched_at", late).dropDuplicatesWithinWatermark([*by])


def clicks_after_views(events: DataFrame, within: str = "10 minutes", late: str = "2 hours") -> DataFrame:
    """Interval join of a stream with itself: clicks of a user within some time of a view."""
    views = events.filter("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("ts").alias("viewed_at"), F.col("event_id").alias("view_id")).withWatermark("viewed_at", late)
    clicks = events.filter("event_type = 'click'").select("user_id", F.col("ts").alias("clicked_at"), F.col("event_id").alias("click_id")).withWatermark("clicked_at", late)
    return clicks.join(views, F.expr(f"user_id = v_user and clicked_at >= viewed_at and clicked_at <= viewed_at + interval {within}"), "inner").select("user_id", "view_id", "click_id", "viewed_at", "clicked_at")


SLICE = 10_000  # rows given out at a time
TEMPLATES = "host string, page_id long, paths string, changed boolean, seen long"


def host_templates(pages: DataFrame, opts: MinerOptions = MinerOptions(), idle_minutes: int | None = None) -> DataFrame:  # noqa: B008
    """host, page_id, paths, changed, seen: the first region's pattern of each page against the last one kept for its host.

    Pages are mined before they are dealt, so only ids and paths meet by host. Of one batch of the stream a host's pages are taken by
    page_id, however many there are: held are 16 bytes a page and each different pattern once. State per host is one pattern and a count. With
    ``idle_minutes`` it goes after so much processing time without a page; such a query keeps its clock by empty batches, so it
    never comes to an end by itself (availableNow included).
    """

    def first_paths(host: str, page_id: int, page: str) -> Iterator[tuple]:
        if first := next(iter(region_rows(page_id, page, opts)), None):
            yield host, page_id, ",".join(first[3])

    def update(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last, seen = state.get if state.exists else ("", 0)
        codes: dict[str, int] = {last: 0}
        ids, at = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for batch in batches:  # Spark cuts large groups
            ids.append(batch.page_id.to_numpy(np.int64))
            at.append(np.array([codes.setdefault(p, len(codes)) for p in batch.paths], np.int64))
        page_id, code = np.concatenate(ids), np.concatenate(at)
        order, patterns = np.argsort(page_id, kind="stable"), np.array(list(codes), object)
        page_id, code = page_id[order], np.r_[0, code[order]]
        for k in range(0, len(page_id), SLICE):
            paths, before = code[k + 1 : k + 1 + SLICE], code[k : k + SLICE][: len(page_id) - k]
            changed = (paths != before) & (patterns[before] != "")
            yield pd.DataFrame({"host": key[0], "page_id": page_id[k : k + SLICE], "paths": patterns[paths], "changed": changed.astype(bool), "seen": np.arange(len(paths)) + seen + k + 1})
        last, seen = str(patterns[code[-1]]), seen + len(page_id)
        state.update((last, seen))
        if idle_minutes:
            state.setTimeoutDuration(idle_minutes * 60_000)

    mined = per_row(pages.select(host_of(F.col("url")).alias("host"), "page_id", "html"), "host string, page_id long, paths string", first_paths, "host", "page_id", "html")
    return mined.groupBy("host").applyInPandasWithState(update, TEMPLATES, "last string, seen long", "append", "ProcessingTimeTimeout" if idle_minutes else "NoTimeout")


def upsert_into(path: str, key: str):
    """A foreachBatch function that keeps the last row of each key: batches are written under their number, so a repeated one replaces itself."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    def read(spark) -> DataFrame:
        rows = spark.read.parquet(path)
        rest = [c for c in rows.columns if c not in (key, "batch")]
        return rows.groupBy(key).agg(F.max_by(F.struct(*rest), "batch").alias("_r")).select(key, "_r.*")

    write.read = read
    return write
