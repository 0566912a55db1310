"""Near-duplicate detection by fast similarity sketching, banding and exact verification.

Sketch: in round i every shingle goes to a hashed bin with a hashed value; a bin keeps the smallest value of the first round that reaches it. Rounds go on
until all bins are full; from round ``BINS`` on, bin i - BINS takes every shingle, so all bins are full after twice ``BINS`` rounds whatever the set.
Two sketches agree in a bin with probability equal to the Jaccard similarity, concentrated as for independent bins. Bands of ``ROWS``
bins are the candidate buckets: a pair at similarity 0.8 shares none with probability below 1e-7.

Only distinct shingle sets are compared: equal sets are one class, and a class is a node with a number of its own, whatever the ids of its rows; a component is named by
the smallest id of its classes at the end. In a bucket, members are first
verified against one center, the member that meets most others over all its buckets; links are united to components; then, in buckets that still hold two
or more components, the pairs between them are verified as well, so no pair that a bucket holds goes unlinked. Verification
intersects full sets of 64-bit shingle hashes, keyed anew in every run.

Nulls: a null text, or one without words, has an empty set and is linked with nothing. Null ids sort last. Different texts that share an
id, or have none, are nodes of their own and may lie in different components. Repeated rows are one class. An empty table gives no rows. Whole texts are read; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, frugal, hash_ranges, mix64, table, text_buffer
from .components import components
from .runs import NO_ID, RUN, emit_runs, place_lists, repeated
from .wordhash import Words, blocks, fresh_key

BINS, ROWS = 128, 4
_SEED2 = np.uint64(0x8CB92BA72F3D8DD7)
_VALUE_BITS = np.uint64(40)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, size: int, key: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of rows, sorted by (row, hash), and the first of each row."""
    w = Words(raw, offsets, lower=True, key=key)
    h = w.windows(size)
    keep = w.room(size)
    rows, hashes = [w.row[keep]], [h[keep]]
    for n in range(1, size):  # fewer words: the whole sequence is the one shingle
        few = np.flatnonzero(w.count == n)
        if len(few):
            rows.append(few)
            hashes.append(w.windows(n)[w.first[:-1][few]])
    row, h = np.concatenate(rows), np.concatenate(hashes)
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    fresh = np.r_[True, (row[1:] != row[:-1]) | (h[1:] != h[:-1])] if len(row) else np.zeros(0, bool)
    row, h = row[fresh], h[fresh]
    return h, np.searchsorted(row, np.arange(len(offsets)))


def sketches(h: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Rows x BINS values; rows without shingles stay zero."""
    n = len(first) - 1
    out = np.zeros((n, BINS), np.uint64)
    filled = np.zeros((n, BINS), bool)
    todo = np.flatnonzero(np.diff(first) > 0)
    for i in range(2 * BINS):
        if not len(todo):
            break
        counts = first[todo + 1] - first[todo]
        at = np.repeat(first[todo] - (np.cumsum(counts) - counts), counts) + np.arange(counts.sum())
        slot = np.repeat(np.arange(len(todo), dtype=np.uint64), counts)
        v = mix64(h[at] ^ mix64(np.array([i + 1], np.uint64) * _SEED2))
        bins = v & np.uint64(BINS - 1) if i < BINS else np.full(len(v), i - BINS, np.uint64)
        for lo in range(0, len(todo), 1 << 14):  # slot and bin take 21 bits, the value the rest
            part = (slot >= lo) & (slot < lo + (1 << 14)) if len(todo) > 1 << 14 else slice(None)
            key = np.sort((((slot[part] - np.uint64(lo)) * np.uint64(BINS) + bins[part]) << _VALUE_BITS) | (v[part] >> (np.uint64(64) - _VALUE_BITS)))
            where = (key >> _VALUE_BITS).astype(np.int64)
            lead = np.r_[True, where[1:] != where[:-1]]
            where, value = where[lead], key[lead] & ((np.uint64(1) << _VALUE_BITS) - np.uint64(1))
            r, b = todo[lo + where // BINS], where % BINS
            new = ~filled[r, b]
            r, b = r[new], b[new]
            out[r, b] = mix64(value[new] + np.uint64(i * int(_SEED2) % (1 << 64)))
            filled[r, b] = True
        todo = todo[~filled[todo].all(axis=1)]
    return out


def band_keys(s: np.ndarray) -> np.ndarray:
    """One 64-bit bucket key per row and band."""
    s = s.reshape(len(s), BINS // ROWS, ROWS)
    key = np.broadcast_to(mix64(np.arange(1, BINS // ROWS + 1, dtype=np.uint64)), s.shape[:2]).copy()
    for k in range(ROWS):
        key = mix64(key * np.uint64(3) + s[:, :, k])
    return key


def _sketched(size: int, key: int):
    def mapper(batches):
        for batch in batches:
            raw, offsets = text_buffer(batch.column("text"))
            for a, b in blocks(offsets):
                h, first = shingle_sets(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], size, key)
                n = np.diff(first)
                sums = _sums(h, first)
                keys = band_keys(sketches(h, first)).view(np.int64)
                full = np.where(n > 0, BINS // ROWS, 0)
                lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(full)].astype(np.int32)), pa.array(keys[n > 0].ravel()))
                yield pa.RecordBatch.from_arrays([batch.column("id").slice(a, b - a), batch.column("row").slice(a, b - a), pa.array(n.astype(np.int64)), pa.array(sums[0]), pa.array(sums[1]), lists], ["id", "row", "n", "k1", "k2", "bands"])

    return mapper


def _sums(h: np.ndarray, first: np.ndarray) -> list[np.ndarray]:
    """Two 64-bit sums over each row's set; with its size, they name the class."""
    n = np.diff(first)
    at = np.minimum(first[:-1], len(h))
    return [np.where(n > 0, np.add.reduceat(np.r_[mix64(h ^ s), np.uint64(0)], at), np.uint64(0)).view(np.int64) for s in (np.uint64(0), _SEED2)]


def _sets(size: int, key: int):
    def mapper(batches):
        for batch in batches:
            raw, offsets = text_buffer(batch.column("text"))
            for a, b in blocks(offsets):
                h, first = shingle_sets(raw[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a], size, key)
                packed = [h[first[i] : first[i + 1]].tobytes() for i in range(b - a)]
                sums = _sums(h, first)
                yield pa.RecordBatch.from_arrays([pa.array(sums[0]), pa.array(sums[1]), pa.array(np.diff(first).astype(np.int64)), pa.array(packed, pa.binary())], ["k1", "k2", "n", "shingles"])

    return mapper


def _verify(share: int):
    def mapper(batches):
        for batch in batches:
            left, right = batch.column("left"), batch.column("right")
            common, linked = [], []
            for i in range(batch.num_rows):
                x, y = np.frombuffer(left[i].as_buffer(), np.uint64), np.frombuffer(right[i].as_buffer(), np.uint64)
                both = np.sort(np.concatenate([x, y]), kind="stable")
                common.append(int((both[1:] == both[:-1]).sum()))
                linked.append(100 * common[-1] >= share * (len(both) - common[-1]))
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(common, pa.int64()), pa.array(linked, pa.bool_())], ["a", "b", "common", "linked"])

    return mapper


def compared(pairs: DataFrame, sets: DataFrame, share: int) -> DataFrame:
    """The pairs (a, b) with the number of shingles in common, and whether these are ``share`` percent of the union."""
    left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("left"))
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("right"))
    return pairs.select("a", "b").join(right, "b").join(left, "a").mapInArrow(frugal(_verify(share)), "a long, b long, common long, linked boolean")


def _shared(buckets: int):
    """Runs of the shingles of sets; a shingle's place is its index in the set."""

    def mapper(batches):
        for batch in batches:
            raw, offsets = text_buffer(batch.column("shingles"))
            ids = batch.column("id").to_numpy(zero_copy_only=False)
            for a, b in blocks(offsets):
                h = np.frombuffer(raw[offsets[a] : offsets[b]].tobytes(), np.uint64)
                sizes = np.diff(offsets[a : b + 1]) // 8
                doc, place = np.repeat(ids[a:b], sizes), np.arange(len(h)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
                order = np.argsort(h, kind="stable")
                h, doc, place = h[order], doc[order], place[order]
                again = repeated(h)
                doubled = again | np.r_[again[1:], False]
                yield from emit_runs(h[~again], [h[~again].astype("<u8")], doc[~again], place[~again], buckets, np.column_stack([doc[doubled], place[doubled]]))

    return mapper


def shared_counts(sets: DataFrame, n_shingles: int | None) -> DataFrame:
    """id, m: how many of a set's shingles other sets hold, too. No partner can have more in common with it. ``n_shingles``: of all sets together."""
    buckets = hash_ranges(sets.sparkSession, 20 * (n_shingles or 0))  # hash, id and place of every shingle
    runs = sets.select("id", "shingles").mapInArrow(frugal(_shared(buckets)), RUN)
    return place_lists(runs, ["<u8"], True, buckets).select("id", F.size("places").cast("long").alias("m"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, share: int = 80, row_col: str | None = None) -> DataFrame:
    """id, (row,) n_shingles, component_id and kept of every row.

    ``row_col`` names a column with a number of each row: it breaks ties of the id, is returned, and exactly one row of a component is kept."""
    spark, key = docs.sparkSession, fresh_key()
    scratch = Scratch(spark, "near")
    row = F.lit(0) if row_col is None else F.col(row_col)
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(int(NO_ID))).alias("id"), row.cast("long").alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sketched = scratch.keep(rows.mapInArrow(frugal(_sketched(size, key)), "id long, row long, n long, k1 long, k2 long, bands array<long>"), "banded")
    classes = sketched.where("n > 0").groupBy("k1", "k2", "n").agg(F.min(F.struct("id", "row", "bands")).alias("lead"), F.count("*").alias("members"))
    # numbered as they are written: from here on a class goes by its number ``rep``, never by an id
    classes = scratch.keep(classes.select("k1", "k2", "n", "members", F.monotonically_increasing_id().alias("rep"), F.col("lead.id").alias("lead"), F.col("lead.row").alias("lead_row"), F.col("lead.bands").alias("bands")), "classes")
    sketched = scratch.keep(sketched.select("id", "row", "n", "k1", "k2"), "sketches")  # the bands of copies are not kept
    scratch.drop("banded")
    scratch.sweep()
    placed = classes.select("rep", "n", F.explode("bands").alias("key"))
    # places in buckets of two or more; one shuffle counts and keeps them
    met = scratch.keep(placed.withColumn("size", F.count("*").over(Window.partitionBy("key"))).where("size > 1"), "met")
    scratch.sweep()
    weight = met.groupBy("rep").agg(F.sum("size").alias("meets"))
    met = scratch.keep(met.join(weight, "rep"), "weighed")
    scratch.drop("met")
    scratch.sweep()
    centers = met.groupBy("key").agg(F.max(F.struct("meets", (-F.col("rep")).alias("order"), "n")).alias("c")).select("key", (-F.col("c.order")).alias("center"), F.col("c.n").alias("center_n"))
    fits = "100 * least(n, other_n) >= {s} * greatest(n, other_n)".format(s=share)
    centers = scratch.keep(centers, "centers")
    first = met.join(centers, "key").withColumnRenamed("center_n", "other_n").where(f"rep <> center and {fits}").select(F.least("rep", "center").alias("a"), F.greatest("rep", "center").alias("b"))
    first = scratch.keep(first.distinct(), "pairs")
    wanted = classes.select("k1", "k2", "n", "rep", F.col("lead").alias("id"), F.col("lead_row").alias("row")).join(met.select("rep").distinct(), "rep", "left_semi")
    wanted = scratch.keep(wanted, "wanted")
    scratch.sweep()
    # a lead's id may name other rows, too: the set itself tells which class it is of
    sets = rows.join(scratch.keep(wanted.select("id", "row").distinct(), "leads"), ["id", "row"], "left_semi").mapInArrow(frugal(_sets(size, key)), "k1 long, k2 long, n long, shingles binary").dropDuplicates(["k1", "k2", "n"])
    sets = scratch.keep(sets.join(wanted, ["k1", "k2", "n"]).select(F.col("rep").alias("id"), "shingles"), "sets")
    scratch.sweep()
    tried = scratch.keep(compared(first, sets, share), "tried")
    links = tried.where("linked").select("a", "b")
    scratch.sweep()
    united = scratch.keep(components(links, scratch), "united")
    # pairs of different components that still share a bucket
    tagged = met.join(united.select(F.col("node").alias("rep"), "component"), "rep", "left").select("key", "rep", "n", F.coalesce("component", "rep").alias("component"))
    tagged = scratch.keep(tagged, "tagged")
    scratch.sweep()
    open_ = scratch.keep(tagged.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("size")).where("lo <> hi and size > 2").select("key"), "open")
    still = scratch.keep(tagged.join(open_, "key"), "still")
    scratch.drop("tagged")
    members = scratch.keep(still.select("rep", "n").distinct(), "members")
    scratch.sweep()
    # the sets move once: what they hold is summed beside them
    common = shared_counts(sets.join(members.select(F.col("rep").alias("id")), "id", "left_semi"), members.agg(F.sum("n")).first()[0])
    still = still.join(common.withColumnRenamed("id", "rep"), "rep").join(centers.select("key", "center"), "key")
    # what a member has in common with its bucket's center is known from the first pass; the rest of m lies outside the center
    known = tried.select("a", "b", F.col("common").alias("core"))
    still = still.withColumn("a", F.least("rep", "center")).withColumn("b", F.greatest("rep", "center")).join(known, ["a", "b"], "left")
    still = scratch.keep(still.select("key", "rep", "n", "component", F.coalesce("m", F.lit(0)).alias("m"), F.when(F.col("rep") == F.col("center"), F.col("n")).otherwise(F.col("core")).alias("core")), "bounded")
    scratch.sweep()
    # at most m in common leaves partners of at most ``bound`` shingles; a member with none of that size in its bucket is done
    bound = f"(100 + {share}) * m div {share} - n"
    least = still.groupBy("key").agg(F.min("n").alias("least_n"))
    still = still.join(least, "key").where(f"{bound} >= least_n and 100 * ({bound}) >= {share} * n").drop("least_n")
    still = still.join(classes.select("rep", "bands"), "rep")
    other = still.select("key", *(F.col(c).alias(f"other_{c}") for c in ("rep", "n", "m", "core", "component", "bands")))
    outside = "least(greatest(m - core, 0), greatest(other_m - other_core, 0))"
    most = f"if(core is null or other_core is null, least(m, other_m), least(core, other_core) + {outside})"
    here = "array_intersect(bands, other_bands)[0] = key"  # a pair is listed in the first bucket that it shares
    possible = f"100 * ({most}) >= {share} * (n + other_n - ({most}))"
    rest = still.join(other, "key").where(f"rep < other_rep and component <> other_component and {fits} and {possible} and {here}").select(F.col("rep").alias("a"), F.col("other_rep").alias("b"))
    rest = scratch.keep(rest.join(first, ["a", "b"], "left_anti"), "rest")
    scratch.sweep()
    more = scratch.keep(compared(rest, sets, share).where("linked").select("a", "b"), "more")
    final = united
    if more.limit(1).count():
        final = scratch.keep(components(links.unionByName(more), scratch, "cc2"), "final")
    for name in ("weighed", "centers", "pairs", "wanted", "leads", "sets", "tried", "open", "still", "members", "bounded", "rest", "more"):
        scratch.drop(name)  # what is returned reads sketches, classes and components
    least = final.join(classes.select(F.col("rep").alias("node"), "lead", "lead_row"), "node").groupBy("component").agg(F.min(F.struct("lead", "lead_row")).alias("least"))
    linked = final.join(least, "component").select(F.col("node").alias("rep"), "least")
    groups = classes.select("k1", "k2", "n", "members", "rep", "lead", "lead_row").join(linked, "rep", "left").where("members > 1 or least is not null")
    groups = groups.select("k1", "k2", "n", F.coalesce("least", F.struct("lead", "lead_row")).alias("least"))
    named = sketched.select("id", "row", "n", "k1", "k2").join(groups, ["k1", "k2", "n"], "left").select("id", "row", "n", F.coalesce("least.lead", "id").alias("component"), F.coalesce("least.lead_row", "row").alias("first"))
    null_id = lambda c: F.when(F.col(c) != int(NO_ID), F.col(c))
    own = [F.col("row").alias(row_col)] if row_col else []
    return named.select(null_id("id").alias(id_col), *own, F.col("n").alias("n_shingles"), null_id("component").alias("component_id"), ((F.col("id") == F.col("component")) & (F.col("row") == F.col("first"))).alias("kept"))


def op8_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), size=4)


OP8_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
sh AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 3], ' ') AS s FROM w, unnest(range(1, greatest(len(ws) - 2, 2))) AS t(i) WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
r AS (SELECT doc_id AS a, doc_id AS b FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a)
SELECT d.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, min(r.b) AS component_id, d.doc_id = min(r.b) AS kept
FROM documents d JOIN r ON r.a = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id GROUP BY d.doc_id
"""
