"""Removal of repeated passages by difference-cover anchors.

A passage of ``WINDOW`` words that occurs twice has, whatever its two positions modulo ``PERIOD``, an offset below the period at which
both copies stand on a cover position (the cover's differences are all residues). So it suffices to hash short anchors at cover positions,
4 of 13. An anchor that occurs once rules out all windows over it; the others extend: only windows around a repeated anchor are
hashed in full (two independent 64-bit hashes under a key drawn for the run) and each distinct one keeps its first place (smallest doc_id, then start).

Data flow: blocks of texts become packed runs, one per hash range; within a block equal hashes are collapsed first, so a passage held by a
third of all rows is shuffled once per block and never meets as a group. Places come back per document and are joined to the texts that have any.

Nulls: a null text has no words. A null doc_id sorts after all others. Rows with one doc_id and one text are one document: they do not repeat each other and get
one and the same result. Different texts under one doc_id, or under none, are documents of their own, in the order of a hash of the text. Empty tables give no
rows; texts are read whole however long. Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, Scratch, frugal, hash_ranges, table, text_buffer
from .runs import NO_ID, RUN, emit_runs, later_places, place_lists, repeated
from .wordhash import Words, blocks, fresh_key

#: Words of a window; words of an anchor; the period and its perfect difference cover (fixed values).
WINDOW, ANCHOR, PERIOD = 20, 8, 13
COVER = (0, 1, 3, 9)


def _anchors(buckets: int, key: int):
    on_cover = np.zeros(PERIOD, bool)
    on_cover[list(COVER)] = True

    def mapper(batches):
        for batch in batches:
            raw, offsets = text_buffer(batch.column("text"))
            ids = batch.column("id").to_numpy(zero_copy_only=False)
            for a, b in blocks(offsets):
                w = Words(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], key=key)
                at = np.flatnonzero(on_cover[w.place % PERIOD] & w.room(ANCHOR) & (w.count[w.row] >= WINDOW))
                if not len(at):
                    continue
                h = (w.windows(ANCHOR)[at] >> np.uint64(16)) << np.uint64(16)  # 48 bits: anchors only select
                order = np.argsort(h, kind="stable")
                h, at = h[order], at[order]
                again = repeated(h)
                doubled = again | np.r_[again[1:], False]
                known = np.column_stack([ids[a:b][w.row[at[doubled]]], w.place[at[doubled]]])
                h, at = h[~again], at[~again]
                six = [(h >> np.uint64(32)).astype("<u4"), ((h >> np.uint64(16)) & np.uint64(0xFFFF)).astype("<u2")]
                yield from emit_runs(h, six, ids[a:b][w.row[at]], w.place[at], buckets, known)

    return mapper


def _windows(buckets: int, key: int):
    """Full windows over repeated anchors, collapsed within the block."""

    def mapper(batches):
        for batch in batches:
            raw, offsets = text_buffer(batch.column("text"))
            ids = batch.column("id").to_numpy(zero_copy_only=False)
            lists = batch.column("places")
            lo, values = np.asarray(lists.offsets), np.asarray(lists.values)
            for a, b in blocks(offsets):
                w = Words(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], key=key)
                n = len(w.start)
                live = np.zeros(n + PERIOD + 1, np.int64)
                rows = np.repeat(np.arange(b - a), np.diff(lo[a : b + 1]))
                seen = values[lo[a] : lo[b]]
                fits = seen < w.count[rows]
                live[w.first[:-1][rows[fits]] + seen[fits]] = 1
                total = np.r_[0, np.cumsum(live)]
                at = np.flatnonzero((total[PERIOD : n + PERIOD] - total[:n] > 0) & w.room(WINDOW))
                if not len(at):
                    continue
                h, h2 = w.windows(WINDOW)[at], w.windows(WINDOW, second=True)[at].astype("<u8")
                doc, place = ids[a:b][w.row[at]], w.place[at]
                order = np.lexsort((place, doc, h2, h))
                h, h2, doc, place = h[order], h2[order], doc[order], place[order]
                again = repeated(h, h2)
                later = later_places(again, doc, place)
                known = np.column_stack([doc[later], place[later]])
                keep = ~again
                yield from emit_runs(h[keep], [h[keep].astype("<u8"), h2[keep]], doc[keep], place[keep], buckets, known)

    return mapper


def _cut_out(batches):
    """What is left of each text without the words under repeated windows."""
    for batch in batches:
        raw, offsets = text_buffer(batch.column("text"))
        lists = batch.column("places")
        lo, values = np.asarray(lists.offsets), np.asarray(lists.values)
        removed, kept = [], []
        for i in range(batch.num_rows):
            words = raw[offsets[i] : offsets[i + 1]].tobytes().split()
            edge = np.zeros(len(words) + WINDOW + 1, np.int64)
            at = values[lo[i] : lo[i + 1]]
            at = at[at + WINDOW <= len(words)]
            np.add.at(edge, at, 1)
            np.add.at(edge, at + WINDOW, -1)
            stays = np.cumsum(edge)[: len(words)] == 0
            removed.append(len(words) - int(stays.sum()))
            kept.append(b" ".join(compress(words, stays.tolist())))
        yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("tag"), pa.array(removed, pa.int64()), pa.array(kept, pa.binary())], ["id", "tag", "n_removed", "kept"])


def repeated_places(docs: DataFrame, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(texts over repeated anchors with id, tag, text, places; starts of windows that occur earlier, by id)."""
    # an anchor takes about as many bytes in its run as the text has per anchor
    buckets, key = hash_ranges(docs.sparkSession, docs.agg(F.sum(F.octet_length("text").cast("long"))).first()[0]), fresh_key()
    runs = docs.select("id", "text").mapInArrow(frugal(_anchors(buckets, key)), RUN)
    live = place_lists(runs, ["<u4", "<u2"], True, buckets)
    live = scratch.keep(live, "live")
    scratch.sweep()
    texts = scratch.keep(docs.withColumn("tag", F.xxhash64("text")).join(live, "id"), "texts")
    scratch.sweep()
    windows = texts.select("id", "text", "places").mapInArrow(frugal(_windows(buckets, key)), RUN)
    found = place_lists(windows, ["<u8", "<u8"], False, buckets)
    return texts.select("id", "tag", "text"), scratch.keep(found, "found")


def strip_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, tag, n_removed and the kept words (UTF-8 bytes, joined by one space) of every document that loses a word."""
    scratch = Scratch(docs.sparkSession, "substring")
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(int(NO_ID))).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    own = None
    if not rows.groupBy("id").count().where("count > 1").isEmpty():  # an id does not tell its texts apart: each gets a number that ascends with the id
        own = rows.withColumn("tag", F.xxhash64("text")).dropDuplicates(["id", "tag"]).repartitionByRange("id", "tag").sortWithinPartitions("id", "tag")
        own = scratch.keep(own.select(F.col("id").alias("of"), F.monotonically_increasing_id().alias("id"), "text"), "documents")
        rows = own.select("id", "text")
    texts, found = repeated_places(rows, scratch)
    cut = texts.join(found, "id").mapInArrow(frugal(_cut_out), "id long, tag long, n_removed long, kept binary")
    return cut if own is None else cut.join(own.select("id", "of"), "id").select(F.col("of").alias("id"), "tag", "n_removed", "kept")


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    cut = strip_repeats(docs).select("id", "tag", "n_removed", F.sha2("kept", 256).alias("cut_sha"))
    text = F.coalesce(F.col("text"), F.lit(""))
    whole = docs.select(
        "doc_id", F.coalesce("doc_id", F.lit(int(NO_ID))).alias("id"), F.xxhash64(text).alias("tag"), F.regexp_count(text, F.lit(f"[^{SPACE}]+")).cast("long").alias("n_words"),
        F.sha2(F.trim(F.regexp_replace(text, f"[{SPACE}]+", " ")).cast("binary"), 256).alias("whole_sha"),
    )
    return whole.join(cut, ["id", "tag"], "left").select("doc_id", "n_words", F.coalesce("n_removed", F.lit(0)).cast("long").alias("n_removed"), F.coalesce("cut_sha", "whole_sha").alias("kept_sha256"))


OP6_SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + 19], ' ') AS k FROM w, unnest(range(1, len(ws) - 18)) AS t(i)),
dup AS (SELECT doc_id, i FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY doc_id, i) AS rn FROM win) WHERE rn > 1),
cov AS (SELECT DISTINCT doc_id, p FROM dup, unnest(range(i, i + 20)) AS t(p)),
word AS (SELECT doc_id, p, ws[p] AS word FROM w, unnest(range(1, len(ws) + 1)) AS t(p)),
kept AS (SELECT word.doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY p) AS t FROM word ANTI JOIN cov USING (doc_id, p) GROUP BY word.doc_id)
SELECT w.doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept USING (doc_id)
"""
