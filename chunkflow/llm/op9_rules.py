"""Quality rules as a learned decision list, in DataFrame and SQL functions only.

Measures of a text are SQL expressions over its word and line arrays; nothing is exploded, so a document stays one row. The list is learned by
sequential covering from a bounded sample of labelled measures: a rule is grown condition by condition on two
thirds of the sample (information gain on thresholds), pruned from its tail on the last third, and added while it stays precise on
both; the rows that it covers leave. The list becomes one CASE expression, read from the top, default: keep.

Nulls: a null text has no words (all counts 0) and fails the base rule. A null id keeps its row and is never
labelled. Repeated rows give repeated rows. Empty tables give none; without labels the list is empty and the base rule decides alone. Very long
texts are measured whole. Extra columns are ignored; equal names in ``labels`` do not clash, as only its three columns are read.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, Scratch, table, words_expr

#: Bound of the labelled rows that the list is learned from (the smallest by a seeded digest of the id).
SAMPLE_ROWS = 12_000
BASE_MIN_WORDS, BASE_MAX_REPEAT = 50, 50

# measures of which conditions are made; every one is a ratio, so a long text is no different from a short one
RATIOS = {
    "symbols_per_word": "n_symbols / greatest(n_words, 1)",
    "repeat_share": "n_repeat_words / greatest(n_words, 1)",
    "echo_share": "n_echo_words / greatest(n_words, 1)",
    "dup_line_share": "n_dup_lines / greatest(n_lines, 1)",
    "distinct_share": "n_distinct_words / greatest(n_words, 1)",
    "chars_per_word": "word_chars / greatest(n_words, 1)",
}


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and the counts of the rules, one row per row."""
    base = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    words = base.withColumn("words", F.expr(words_expr("t"))).withColumn("n_words", F.size("words").cast("long"))
    # a hash per 3-word window; Spark sorts such an array of longs in place
    triples = words.withColumn("triples", F.expr("if(n_words < 3, array(), transform(sequence(0, size(words) - 3), i -> xxhash64(words[i], words[i + 1], words[i + 2])))").cast("array<bigint>"))
    seen = triples.withColumn("n_seen", F.expr("size(array_distinct(triples))"))
    # windows that occur twice or more: neighbours in (hash, place) order; a place list then gives the words covered
    ordered = seen.withColumn("ordered", F.expr("if(n_seen = size(triples), array(), sort_array(transform(triples, (h, i) -> struct(h as h, i as i))))").cast("array<struct<h:bigint,i:int>>"))
    twice = ordered.withColumn(
        "places",
        F.expr("sort_array(transform(filter(ordered, (x, k) -> (k > 0 and ordered[k - 1].h = x.h) or (k < size(ordered) - 1 and ordered[k + 1].h = x.h)), x -> x.i))"),
    )
    covered = "if(size(places) = 0, 0L, 3L + aggregate(sequence(0, greatest(size(places) - 2, 0)), 0L, (a, k) -> if(k + 1 < size(places), a + least(3, places[k + 1] - places[k]), a)))"
    return (
        twice.withColumn("lines", F.filter(F.split("t", "\n"), lambda line: line.rlike(f"[^{SPACE}]")))
        .select(
            "doc_id", "n_words",
            (F.length("t") - F.length(F.regexp_replace("t", f"[^{SPACE}]+", ""))).cast("long").alias("word_chars"),
            F.regexp_count("t", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
            (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
            F.expr(covered).cast("long").alias("n_repeat_words"),
            F.size("lines").cast("long").alias("n_lines"),
            F.size(F.array_distinct("words")).cast("long").alias("n_distinct_words"),
            F.expr("size(filter(words, (w, i) -> i > 0 and words[i - 1] = w))").cast("long").alias("n_echo_words"),
        )
    )


@dataclass(frozen=True)
class Condition:
    measure: str
    above: bool
    threshold: float

    def holds(self, row: dict) -> bool:
        return (row[self.measure] >= self.threshold) == self.above

    def column(self) -> Column:
        value = F.expr(RATIOS[self.measure])
        return value >= F.lit(self.threshold) if self.above else value < F.lit(self.threshold)


def _gain(pos: int, neg: int, pos0: int, neg0: int) -> float:
    """Information gain of a narrowed rule that still covers pos of pos0 and neg of neg0."""
    if not pos:
        return 0.0
    return pos * (math.log2(pos / (pos + neg)) - math.log2(pos0 / (pos0 + neg0)))


def _grow(rows: list[dict], most: int) -> list[Condition]:
    rule: list[Condition] = []
    while len(rule) < most:
        pos0 = sum(r["bad"] for r in rows)
        neg0 = len(rows) - pos0
        if not pos0 or not neg0:
            break
        best = (0.0, None)
        for name in RATIOS:
            ordered = sorted(rows, key=lambda r: r[name])
            pos = neg = 0  # below the threshold that stands before ordered[i]
            for i, r in enumerate(ordered):
                if i and r[name] > ordered[i - 1][name]:
                    cut = (r[name] + ordered[i - 1][name]) / 2
                    for above, p, n in ((False, pos, neg), (True, pos0 - pos, neg0 - neg)):
                        if (g := _gain(p, n, pos0, neg0)) > best[0]:
                            best = (g, Condition(name, above, cut))
                pos += r["bad"]
                neg += not r["bad"]
        if best[1] is None:
            break
        rule.append(best[1])
        rows = [r for r in rows if best[1].holds(r)]
    return rule


def _worth(rule: list[Condition], rows: list[dict]) -> tuple[float, int]:
    hit = [r for r in rows if all(c.holds(r) for c in rule)]
    bad = sum(r["bad"] for r in hit)
    return (bad + 1) / (len(hit) + 2), bad


def learn(rows: list[dict], max_rules: int = 12, max_conditions: int = 3, precision: float = 0.9) -> list[list[Condition]]:
    """Ordered rejection rules from labelled rows (keys: the names of RATIOS, and bad)."""
    rules: list[list[Condition]] = []
    for _ in range(max_rules):
        grow, prune = [r for r in rows if r["fold"] < 2], [r for r in rows if r["fold"] == 2]
        rule = _grow(grow, max_conditions)
        while len(rule) > 1 and _worth(rule[:-1], prune)[0] >= _worth(rule, prune)[0]:
            rule = rule[:-1]
        if not rule or _worth(rule, grow)[0] < precision or _worth(rule, rows)[0] < precision or _worth(rule, rows)[1] < 4:
            break
        rules.append(rule)
        rows = [r for r in rows if not all(c.holds(r) for c in rule)]
    return rules


def labelled_sample(counts: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> list[dict]:
    known = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    digest = F.md5(F.col("doc_id").cast("string").cast("binary"))
    # a rate first, so that no task sends more than its share of the sample to the final choice
    rate = min(1.0, 1.2 * sample_rows / max(known.count(), 1))
    drawn = F.conv(F.substring("order", 5, 8), 16, 10).cast("double") < rate * (1 << 32)
    sample = (
        counts.where("n_words > 0").join(known, "doc_id").withColumn("order", digest).where(drawn).orderBy("order", "doc_id").limit(sample_rows)
        .select((F.col("quality") == 0).alias("bad"), (F.conv(F.substring("order", 1, 4), 16, 10).cast("int") % 3).alias("fold"), *(F.expr(e).cast("double").alias(k) for k, e in RATIOS.items()))
    )
    return [r.asDict() for r in sample.collect()]  # at most sample_rows rows of a few numbers


def verdict(rules: list[list[Condition]]) -> tuple[Column, Column]:
    """kept and the number of the first rule that holds (0: none)."""
    fired = F.lit(0)
    for k, rule in reversed(list(enumerate(rules, 1))):
        test = F.lit(True)
        for c in rule:
            test = test & c.column()
        fired = F.when(test, F.lit(k)).otherwise(fired)
    return fired == 0, fired


def quality_rules(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    counts = Scratch(docs.sparkSession, "rules").keep(measures(docs), "counts")
    good, fired = verdict(learn(labelled_sample(counts, labels, sample_rows)))
    failed = (F.col("n_words") < BASE_MIN_WORDS) | (100 * F.col("n_repeat_words") > BASE_MAX_REPEAT * F.col("n_words"))
    return counts.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & good).alias("kept"), fired.cast("int").alias("fired_rule"))


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
