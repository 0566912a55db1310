"""Toxicity by a weighted lexicon.

A text is lower-cased and folded character by character: look-alike letters of other scripts, full-width and accented letters, and
digits or signs that stand for letters. An Aho-Corasick automaton then finds the lexicon's terms and the exception phrases in one pass; a term counts if
it stands as a word and no exception phrase covers it. The weights found, over the logarithm of the length, become a probability by a small logistic layer.

The lexicon is learned: stems of four to nine letters, or whole shorter words, that are over-represented in toxic texts of a bounded labelled sample get their log
odds as weights, as long as one more gains likelihood. Phrases of a term with a neighbour that clean texts hold at least ``EXCEPTION_TEXTS`` times and toxic ones never are
exceptions; none is built in, but a caller may add its own.

Nulls: a null or empty text has no term and gets the score of such a text; with nothing to learn from, every score is 0. Null or repeated ids stay rows. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import heapq
import math
import re
import unicodedata
from collections import Counter
from dataclasses import dataclass

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_bucket, frugal, table
from .op3_quality import logistic
from .sampling import labelled_texts

#: Bound of the training sample: texts of each label.
PER_LABEL = 3000
#: Weight from which one occurrence settles it.
SURE = 4.5
#: Signs and digits for letters, and letters of other scripts by the Latin letter they look like.
SIGNS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i", "|": "i"}
LOOK_ALIKES = {
    "а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "х": "x", "у": "y", "і": "i", "ј": "j", "ѕ": "s", "м": "m", "т": "t", "к": "k", "в": "b", "н": "h", "ԁ": "d", "ո": "n",
    "α": "a", "ε": "e", "ο": "o", "ρ": "p", "ι": "i", "κ": "k", "ν": "v", "τ": "t", "υ": "u", "χ": "x", "ı": "i", "ɑ": "a", "ɡ": "g", "ⅼ": "l", "ℓ": "l",
}
#: Clean texts that must hold a phrase for it to be an exception.
EXCEPTION_TEXTS = 3
WORD = re.compile(r"[^\W\d_]+")


def _folding() -> dict[int, str]:
    out = {}
    for cp in [*range(0xA0, 0x250), *range(0x1E00, 0x1F00), *range(0xFF01, 0xFF5F), *range(0x1D400, 0x1D6A4)]:
        base = unicodedata.normalize("NFKD", chr(cp))[0].lower()
        if base.isascii() and base.isalpha():
            out[cp] = base
    out |= {ord(k): v for k, v in SIGNS.items()} | {ord(k): v for k, v in LOOK_ALIKES.items()}
    return out


FOLDING = _folding()


def fold(text: str) -> tuple[str, str]:
    """The lower-cased text and its folded image, character by character."""
    low = text.lower()
    return low, low.translate(FOLDING)


@dataclass
class ToxicityModel:
    """terms: (term, whether any ending may follow) -> weight."""

    terms: dict[tuple[str, bool], float]
    exceptions: tuple[str, ...] = ()
    layer: tuple[float, ...] = (-4.0, 3.0, 0.0, 0.0)

    def automaton(self) -> ahocorasick.Automaton:
        a = ahocorasick.Automaton()
        for (term, stem), w in self.terms.items():
            a.add_word(term, (len(term), w, stem))
        for phrase in self.exceptions:
            a.add_word(phrase, (len(phrase), None, False))
        if len(a):
            a.make_automaton()
        return a


def spans(automaton, text: str) -> list[tuple[int, int, float]]:
    """(start, end, weight) of the terms that count."""
    if not len(automaton):
        return []
    low, folded = fold(text)
    hits, excused = [], []
    for last, (n, w, stem) in automaton.iter(folded):
        a, b = last + 1 - n, last + 1
        # a border is no letter in the text as written: a sign only stands for a letter inside a term
        if (a and low[a - 1].isalpha()) or (not stem and b < len(low) and low[b].isalpha()):
            continue
        if w is None:
            excused.append((a, b))
        elif any(c.isalpha() for c in low[a:b]):
            hits.append((a, b, w))
    # one sweep: of the phrases that start at or before a hit, the one that reaches furthest
    excused.sort()
    out, k, reach = [], 0, -1
    for h in sorted(hits):
        while k < len(excused) and excused[k][0] <= h[0]:
            reach = max(reach, excused[k][1])
            k += 1
        if h[1] > reach:
            out.append(h)
    return out


def signal(automaton, text: str) -> tuple[float, float, float]:
    """Weight found over the logarithm of the length; weight by the word; whether a term of great weight was found."""
    found = [w for _, _, w in spans(automaton, text)]
    total = sum(found)
    return math.log1p(total) * 4 / math.log(8 + len(text)), 10 * total / (10 + text.count(" ")), float(max(found, default=0) >= SURE)


def _terms(bad: list[list[str]], good: list[list[str]], least: int, odds: float, gain: float) -> dict[tuple[str, bool], float]:
    """Greedy choice of stems, or whole words of three letters or less, by the log-likelihood ratio of their occurrences until it falls below ``gain``; a chosen one
    takes its words away. Keys: (term, whether any ending may follow)."""
    in_bad, in_good, docs = Counter(), Counter(), Counter()
    for words in bad:
        in_bad.update(set(words))  # a word counts once a text, or one text that repeats a word would speak for it
        docs.update(set(words))
    for words in good:
        in_good.update(set(words))
    n_bad, n_good = sum(in_bad.values()) or 1, sum(in_good.values()) or 1
    held: dict[str, list[str]] = {}
    for w in in_bad.keys() | in_good.keys():
        if len(w) < 4:
            held[w] = [w]
        for n in range(4, min(len(w), 9) + 1):
            held.setdefault(w[:n], []).append(w)
    gone: set[str] = set()
    out: dict[tuple[str, bool], float] = {}

    def worth(stem: str) -> tuple[float, float]:
        words = [w for w in held[stem] if w not in gone]
        a, b = sum(in_bad[w] for w in words), sum(in_good[w] for w in words)
        ratio = ((a + 0.5) / n_bad) / ((b + 0.5) / n_good)
        if sum(docs[w] for w in words) < least or ratio < odds:
            return 0.0, ratio
        share = (a + b) / (n_bad + n_good)
        return a * math.log(a / (n_bad * share)) + (b * math.log(b / (n_good * share)) if b else 0.0), ratio

    # worth only falls as words are taken away, so the first whose worth still stands is the best
    queue = [(-worth(s)[0], -len(s), s) for s in held]
    queue = [x for x in queue if -x[0] > gain]
    heapq.heapify(queue)
    while queue:
        old, size, stem = heapq.heappop(queue)
        now, ratio = worth(stem)
        if now < -old:
            if now > gain:
                heapq.heappush(queue, (-now, size, stem))
            continue
        out[stem, len(stem) > 3] = round(math.log(ratio), 4)
        gone.update(held[stem])
    return out


def learn(samples: list[tuple], least: int = 5, odds: float = 10.0, gain: float = 12.0, exceptions: tuple[str, ...] = ()) -> ToxicityModel:
    """A model from (id, text, label) rows; label 1 is toxic. Labels are learned only from these rows."""
    bad, good, seen = [], [], set()
    for _, text, label in samples:
        if text not in seen:  # copies of one text are no evidence for its words
            seen.add(text)
            (bad if label == "1" else good).append(text)
    if not bad or not good:
        return ToxicityModel({})
    folded = [[WORD.findall(fold(t)[1]) for t in part] for part in (bad, good)]
    terms = _terms(folded[0], folded[1], max(least, len(bad) // 200), odds, gain)
    # phrases of a term and its neighbour: exceptions if clean texts have them and toxic ones do not
    phrases = [Counter(), Counter()]
    stems = tuple(t for t, _ in terms)
    for part, count in zip((folded[1], folded[0]), phrases):
        for words in part:
            near = set()  # a phrase counts once a text
            for i, w in enumerate(words):
                if stems and w.startswith(stems):
                    near |= {f"{words[i - 1]} {w}"} if i else set()
                    near |= {f"{w} {words[i + 1]}"} if i + 1 < len(words) else set()
            count.update(near)
    learned = tuple(p for p, n in sorted(phrases[0].items()) if n >= EXCEPTION_TEXTS and not phrases[1][p])
    if learned:  # what an exception covers is no evidence against the term
        excused = set(learned)
        clear = [[w for i, w in enumerate(words) if not (i and f"{words[i - 1]} {w}" in excused) and not (i + 1 < len(words) and f"{w} {words[i + 1]}" in excused)] for words in folded[1]]
        terms = _terms(folded[0], clear, max(least, len(bad) // 200), odds, gain)
    model = ToxicityModel(terms, (*exceptions, *learned))
    a = model.automaton()
    f = np.array([signal(a, t) for t in bad + good])
    y = np.array([1] * len(bad) + [0] * len(good))
    model.layer = tuple(float(x) for x in logistic(f, y, ridge=0.2))
    return model


def score(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, score and signal (the weight found over the logarithm of the length) of every row; ``spans`` lists the terms of a text."""
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = rows.schema["id"].dataType.simpleString()

    def mapper(batches):
        a = model.automaton()
        base, *layer = model.layer
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                f = [signal(a, t) for t in part.column("text").to_pylist()]
                p = [1 / (1 + math.exp(-max(-30.0, min(30.0, base + sum(x * v for x, v in zip(layer, row)))))) if model.terms else 0.0 for row in f]
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(p, pa.float64()), pa.array([row[0] for row in f], pa.float64())], ["id", "score", "signal"])

    return rows.mapInArrow(frugal(mapper), f"id {kind}, score double, signal double").withColumnRenamed("id", id_col)


def held_out(column: str = "doc_id"):
    return F.coalesce(crc_bucket(F.col(column), 5) == 0, F.lit(False))


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = learn(labelled_texts(docs, labels, F.col("toxic"), ~held_out(), PER_LABEL))
    return score(docs, model).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
