"""Mixing sources to target weights by weighted fair queueing.

Every source is a flow whose documents arrive in a seeded shuffle, again and again for at most ``max_repeats``
passes. A document's virtual finish time is the source's cumulative size up to and including it, over the source's target.
The server takes documents in the order of finish times until the budget (the size of the whole corpus) is spent.
Both cumulative sums run over fixed bins first (a few rows per source) and inside a bin second, so neither a hot source nor
the global order ever meets in one task. Targets are the water-filling shares: weights 5, 2, 1 over sources in code point order,
no target above ``max_repeats`` times its source's size, what is over dealt anew by weight.

Nulls: a null text has size 0; the null source is a source of its own and comes last; a null id shuffles as an empty string. Documents of
size 0 are returned with taken 0. An empty table gives no rows. Equal ids are told apart by their size only; where that
ties, too, the rows are interchangeable, unless ``row_col`` names a column with a key of each row: it breaks ties and is returned. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import SPACE, Scratch, shuffle_width, table

WEIGHTS = (5.0, 2.0, 1.0)
SEED = "mix-1"


def sized(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", row_col: str | None = None) -> DataFrame:
    size = F.coalesce(F.regexp_count(F.col(text_col), F.lit(f"[^{SPACE}]+")), F.lit(0)).cast("long")
    key = F.md5(F.concat(F.lit(f"{SEED}:"), F.coalesce(F.col(id_col).cast("string"), F.lit(""))).cast("binary"))
    return docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("src"), size.alias("size"), key.alias("key"), *([F.col(row_col).alias("row")] if row_col else []))


def targets(rows: DataFrame, max_repeats: int = 3) -> DataFrame:
    """src, source_size, target: one row per source. Its windows see one row per source, never documents."""
    order = Window.orderBy(F.col("src").isNull(), F.col("src"))
    ranked = rows.groupBy("src").agg(F.sum("size").alias("source_size")).withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), ((F.row_number().over(order) - 1) % len(WEIGHTS) + 1).cast("int")))
    cap = F.col("source_size").cast("double") * max_repeats
    everything = Window.partitionBy(F.lit(1))
    fill = Window.partitionBy(F.lit(1)).orderBy(cap / F.col("weight"), F.col("src").isNull(), F.col("src"))
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    level = (F.sum("source_size").over(everything) - F.coalesce(F.sum(cap).over(before), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    leveled = ranked.withColumn("level", level).withColumn("capped", cap <= F.col("level") * F.col("weight"))
    # sources fill in the order of cap / weight, so the first that is not capped has the highest level of those and sets it for all
    common = F.max(F.when(~F.col("capped"), F.col("level"))).over(everything)
    return leveled.select("src", "source_size", F.when(F.col("capped"), cap).otherwise(common * F.col("weight")).alias("target"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", max_repeats: int = 3, row_col: str | None = None) -> DataFrame:
    """One row per document: id, (row,) size, source_size, target, taken."""
    own = ["row"] if row_col else []
    spark = docs.sparkSession
    scratch = Scratch(spark, "mix")
    bins = max(64, 2 * shuffle_width(spark))
    rows = scratch.keep(sized(docs, id_col, text_col, source_col, row_col).withColumn("bin", (F.conv(F.substring("key", 1, 7), 16, 10).cast("long") * bins / (1 << 28)).cast("int")), "sizes")
    goal = scratch.keep(targets(rows, max_repeats).coalesce(1), "targets")
    # arrival position inside each source: bin totals, then inside the bin
    per_bin = rows.groupBy("src", "bin").agg(F.sum("size").alias("bin_size"))
    earlier = Window.partitionBy("src").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    starts = per_bin.select(F.col("src").alias("s_"), F.col("bin").alias("b_"), F.coalesce(F.sum("bin_size").over(earlier), F.lit(0)).alias("start"))
    inside = Window.partitionBy("src", "bin").orderBy("key", "id", "size", *own).rowsBetween(Window.unboundedPreceding, 0)
    placed = rows.withColumn("inner", F.sum("size").over(inside)).join(starts, F.col("src").eqNullSafe(F.col("s_")) & (F.col("bin") == F.col("b_")))
    g = goal.select(F.col("src").alias("g_"), "source_size", "target")
    flow = placed.join(g, F.col("src").eqNullSafe(F.col("g_"))).select("id", *own, "src", "key", "size", "source_size", "target", (F.col("start") + F.col("inner")).alias("upto"))
    arrived = scratch.keep(flow, "arrived")
    # virtual finish times of each pass; a pass whose first word lies beyond the target never ends in time
    passes = F.explode(F.sequence(F.lit(0), F.lit(max_repeats - 1)))
    queue = arrived.where("size > 0").withColumn("pass", passes).withColumn("finish", (F.col("pass") * F.col("source_size") + F.col("upto")).cast("double") / F.col("target"))
    queue = queue.where("finish <= 1.0 or (pass * source_size + upto - size) < target").withColumn("slot", F.floor(F.col("finish") * 8 * bins).cast("long"))
    slots = queue.groupBy("slot").agg(F.sum("size").alias("slot_size"))
    sums = Window.orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    slots = slots.select(F.col("slot").alias("o_"), F.coalesce(F.sum("slot_size").over(sums), F.lit(0)).alias("before"))
    turn = Window.partitionBy("slot").orderBy("finish", F.col("src").isNull(), "src", "pass", "key", "id").rowsBetween(Window.unboundedPreceding, 0)
    budget = goal.agg(F.sum("source_size").alias("budget"))
    served = queue.withColumn("within", F.sum("size").over(turn)).join(slots, F.col("slot") == F.col("o_")).join(F.broadcast(budget)).where("before + within <= budget")
    taken = served.groupBy("id", "src", "key", "size", "upto").agg(F.sum("size").alias("got")).select(F.col("id").alias("i_"), F.col("src").alias("c_"), F.col("upto").alias("u_"), "got")
    out = arrived.join(taken, F.col("id").eqNullSafe(F.col("i_")) & F.col("src").eqNullSafe(F.col("c_")) & (F.col("upto") == F.col("u_")) & (F.col("size") > 0), "left")
    return out.select(F.col("id").alias(id_col), *(F.col(c).alias(row_col) for c in own), "size", "source_size", "target", F.coalesce("got", F.lit(0)).cast("long").alias("taken"))


def op10_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))


OP10_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size, md5('mix-1:' || coalesce(doc_id::VARCHAR, '')) AS key FROM documents),
s0 AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
s1 AS (SELECT *, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::INT]::DOUBLE AS w FROM s0),
s2 AS (SELECT *, 3.0::DOUBLE * source_size AS cap,
         (sum(source_size) OVER () - coalesce(sum(3.0::DOUBLE * source_size) OVER f, 0))::DOUBLE / (sum(w) OVER () - coalesce(sum(w) OVER f, 0)) AS level
       FROM s1 WINDOW f AS (ORDER BY 3.0::DOUBLE * source_size / w, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
s3 AS (SELECT source, source_size, CASE WHEN cap <= level * w THEN cap ELSE max(CASE WHEN cap > level * w THEN level END) OVER () * w END AS target FROM s2),
a AS (SELECT d.*, source_size, target, sum(size) OVER (PARTITION BY d.source ORDER BY key, doc_id, size ROWS UNBOUNDED PRECEDING) AS upto
      FROM d JOIN s3 ON d.source IS NOT DISTINCT FROM s3.source),
q AS (SELECT *, (pass * source_size + upto)::DOUBLE / target AS finish FROM a, range(3) r(pass) WHERE size > 0 AND pass * source_size + upto - size < target),
c AS (SELECT *, sum(size) OVER (ORDER BY finish, source IS NULL, source, pass, key, doc_id ROWS UNBOUNDED PRECEDING) AS served FROM q),
t AS (SELECT doc_id, source, upto, sum(size) AS got FROM c WHERE served <= (SELECT sum(source_size) FROM s3) GROUP BY ALL)
SELECT a.doc_id, a.size::BIGINT AS size, a.source_size, a.target, coalesce(t.got, 0)::BIGINT AS taken
FROM a LEFT JOIN t ON a.doc_id IS NOT DISTINCT FROM t.doc_id AND a.source IS NOT DISTINCT FROM t.source AND a.upto = t.upto AND a.size > 0
"""
