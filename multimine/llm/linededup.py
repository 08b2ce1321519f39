"""Removal of repeated runs of lines, in DataFrame functions only.

A window is three consecutive lines of one text.  Of all windows with the same
lines the one with the smallest (doc_id, text hash, position) stays; lines
covered by any other occurrence go.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WINDOW_LINES = 3
_ID, _HASH, _LATER = "__mm_id", "__mm_hash", "__mm_later"


def dedupe_lines(docs: DataFrame, width: int = WINDOW_LINES) -> DataFrame:
    """``docs`` with ``text`` less its repeated lines, and the columns n_lines and n_removed (replaced if present).

    A null text stays null with no lines; an empty text is one empty line.
    A text of fewer lines than a window has none.  A null doc_id sorts before
    all others.  Rows that repeat both doc_id and text tie: neither is later
    than the other.  Other columns pass through.
    """
    lines = F.split("text", "\n", -1)
    ident = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63)))
    texts = docs.select(ident.alias("id"), F.xxhash64("text").alias("th"), lines.alias("lines")).where(F.size("lines") >= width)

    def window(i):
        parts = [F.element_at("lines", (i + (k + 1)).cast("int")) for k in range(width)]
        return F.struct(F.xxhash64(*parts).alias("h1"), F.xxhash64(F.lit(7), *parts).alias("h2"))

    windows = texts.select("id", "th", F.posexplode(F.transform(F.sequence(F.lit(0), F.size("lines") - width), window)).alias("pos", "w"))
    windows = windows.select("id", "th", "pos", "w.h1", "w.h2")
    place = F.struct("id", "th", "pos")
    repeated = windows.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min(place).alias("first")).where("n > 1").select("h1", "h2", "first")
    later = windows.join(repeated, ["h1", "h2"]).where(place > F.col("first"))
    later = later.groupBy(F.col("id").alias(_ID), F.col("th").alias(_HASH)).agg(F.collect_set("pos").alias(_LATER))

    out = docs.withColumns({_ID: ident, _HASH: F.xxhash64("text")}).join(later, [_ID, _HASH], "left")
    count = F.when(F.col("text").isNull(), 0).otherwise(F.size(lines))
    gone = F.array_distinct(F.flatten(F.transform(_LATER, lambda p: F.sequence(p, p + (width - 1)))))
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
    kept = F.array_join(F.transform(left, lambda i: F.element_at(lines, i + 1)), "\n")
    fresh = {
        "n_lines": count.cast("long"),
        "n_removed": F.when(F.col(_LATER).isNull(), 0).otherwise(F.size(gone)).cast("long"),
        "text": F.when(F.col(_LATER).isNull(), F.col("text")).otherwise(kept),
    }
    return out.withColumns(fresh).select(*docs.columns, *(c for c in ("n_lines", "n_removed") if c not in docs.columns))
