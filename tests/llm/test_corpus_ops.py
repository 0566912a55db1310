import hashlib
import random
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pandas as pd
import pytest

from chunkflow.llm import common
from chunkflow.llm import op6_substring as sub
from chunkflow.llm import op7_exact as exact
from chunkflow.llm import op8_near as near
from chunkflow.llm import op9_rules as rules
from chunkflow.llm import op10_mix as mixing
from chunkflow.llm.bpe import codec
from chunkflow.llm.common import Scratch
from chunkflow.llm.components import components
from chunkflow.llm.op5_bpe import decode, digests, encode
from chunkflow.llm.queries import ORACLES, QUERIES
from chunkflow.llm.wordhash import Words, blocks, pack, unpack

SF = "/root/testdata/sf0.01"
SPACE = re.compile("[\x20\x09-\x0d]+")
EDGE = [(1, None), (2, ""), (3, " \n\t"), (4, "one two"), (None, "one two"), (5, "y " * 60_000), (6, "same row"), (6, "same row"), (7, "é\x0b中 文")]


def words(t):
    return [w for w in SPACE.split(t or "") if w]


def values(frame):
    cols = sorted(frame.columns)
    return cols, sorted((tuple(None if pd.isna(x) else x for x in row) for row in frame[cols].astype(object).values.tolist()), key=str)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_its_oracle(spark, name):
    con = duckdb.connect()
    for t in ("documents", "labels", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    assert values(QUERIES[name](spark, SF).toPandas()) == values(con.sql(ORACLES[name]).df())


# --- bpe


def reference():
    import base64

    from chunkflow import _tokenizer_assets as P
    import tiktoken

    path = P.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    return codec(path, P.PATTERN), tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_the_reference_library():
    ours, theirs = reference()
    r = random.Random(1)
    alphabet = [chr(c) for c in range(9, 127)] + list("éß中日\U0001f600аאا  \x1c\x85")
    texts = ["", " ", "a" * 3000, "ab" * 4000, "<|endoftext|>", "  \n\n x"] + ["".join(r.choices(alphabet, k=r.randint(1, 60))) for _ in range(1500)] + ["".join(r.choices("etaoin srh'", k=80)) for _ in range(500)]
    for t in texts:
        ids = np.frombuffer(ours.encode(t), "<u4").tolist()
        assert ids == theirs.encode_ordinary(t)
        assert ours.decode(ours.encode(t)) == t.encode()
    for cp in [*range(0, 0xD800, 7), *range(0xE000, 0x110000, 61)]:
        t = f"a{chr(cp)}1 {chr(cp)}"
        assert np.frombuffer(ours.encode(t), "<u4").tolist() == theirs.encode_ordinary(t)


def test_bpe_cache_bound_and_edges(documents, monkeypatch):
    from chunkflow.llm import bpe

    ours, theirs = reference()
    monkeypatch.setattr(bpe, "PIECES_AT_ONCE", 10)
    monkeypatch.setattr(bpe, "CACHE_PIECES", 5)
    text = " ".join(f"word{i}" for i in range(50))
    assert np.frombuffer(ours.encode(text), "<u4").tolist() == theirs.encode_ordinary(text)
    out = {(r.doc_id, r.n_tokens, r.decoded_sha256) for r in digests(documents(EDGE)).collect()}
    assert out == {(i, len(theirs.encode_ordinary(t or "")), hashlib.sha256((t or "").encode()).hexdigest()) for i, t in EDGE}
    assert sorted(r.text for r in decode(encode(documents(EDGE))).collect()) == sorted(t or "" for _, t in EDGE)
    assert digests(documents([])).count() == 0


# --- words and runs


def test_word_and_window_hashes():
    texts = ["", "a b", "  a\tb ", "A b", "ab", "x y z a b", "é a b"]
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.r_[0, np.cumsum([len(t.encode()) for t in texts])]
    w = Words(raw, offsets)
    assert w.count.tolist() == [len(words(t)) for t in texts]
    named = defaultdict(set)
    flat = [x for t in texts for x in words(t)]
    for x, h in zip(flat, w.hash.tolist()):
        named[x].add(h)
    assert all(len(v) == 1 for v in named.values()) and len({next(iter(v)) for v in named.values()}) == len(named)
    pairs = w.windows(2)
    got = [pairs[w.first[i]] for i in (1, 2)] + [pairs[w.first[5] + 3], pairs[w.first[6] + 1]]
    assert len(set(got)) == 1 and pairs[w.first[3]] not in got
    assert Words(raw, offsets, lower=True).hash[w.first[3]] == w.hash[w.first[1]]
    assert [r for r in blocks(offsets, 4)][-1][1] == len(texts)
    h, ids, places = np.array([5, 1, 9], "<u8"), np.array([3, -1, 3]), np.array([2, 0, 1])
    (back,), i, p = unpack([pack([h], ids, places)], ["<u8"])
    assert sorted(zip(back.tolist(), i.tolist(), p.tolist())) == sorted(zip(h.tolist(), ids.tolist(), places.tolist()))


def _thue_morse(n, a, b):
    out = a
    while len(out) < n:
        out += out.translate({ord(a): b, ord(b): a})
    return out


def test_words_that_collide_under_a_polynomial_stay_apart(documents):
    """Thue-Morse words collide modulo 2^64 for every base and byte table; here they must not."""
    x, y = _thue_morse(1024, "a", "b"), _thue_morse(1024, "b", "a")
    assert x != y and len(x) == len(y) == 1024
    for k in (3, 8, 9, 40, 64, 65, 1024):
        raw = np.frombuffer((x[:k] + y[:k] + x[:k]).encode(), np.uint8)
        w = Words(raw, np.array([0, k, 2 * k, 3 * k]), key=k)
        again = w.keyed(k + 1)
        assert w.hash[0] != w.hash[1] and w.hash[0] == w.hash[2] and again[0] not in (w.hash[0], again[1])
    head = " ".join(f"w{i}" for i in range(19))
    assert all(r.n_removed == 0 for r in sub.strip_repeats(documents([(1, f"{head} {x}"), (2, f"{head} {y}")])).collect())
    assert {r.n_removed for r in sub.strip_repeats(documents([(1, f"{head} {x}"), (2, f"{head} {x}")])).collect()} == {20}
    got = {r.doc_id: r.component_id for r in near.near_duplicates(documents([(1, x), (2, y), (3, x)]), size=4).collect()}
    assert got == {1: 1, 2: 2, 3: 1}


def test_cover_has_all_differences():
    assert {(a - b) % sub.PERIOD for a in sub.COVER for b in sub.COVER} == set(range(sub.PERIOD))
    assert sub.PERIOD - 1 + sub.ANCHOR <= sub.WINDOW


def brute_substring(rows):
    first, out = {}, {}
    order = sorted((float("inf") if i is None else i, words(t)) for i, t in rows)
    for i, ws in order:
        for k in range(len(ws) - 19):
            first.setdefault(tuple(ws[k : k + 20]), (i, k))
    for i, ws in order:
        gone = set()
        for k in range(len(ws) - 19):
            if first[tuple(ws[k : k + 20])] != (i, k):
                gone |= set(range(k, k + 20))
        out[i] = (len(ws), len(gone), " ".join(w for k, w in enumerate(ws) if k not in gone))
    return out


def test_substring_equals_brute_force(documents):
    r = random.Random(4)
    pool = [f"w{i}" for i in range(400)]
    passage = [r.choice(pool) for _ in range(70)]
    rows = []
    for i in range(60):
        ws = [r.choice(pool) for _ in range(r.randint(0, 120))]
        for _ in range(r.randint(0, 2)):
            a = r.randint(0, 45)
            at = r.randint(0, len(ws))
            ws[at:at] = passage[a : a + r.randint(18, 25)]
        rows.append((i, r.choice([" ", "\n", " \t"]).join(ws)))
    rows += [(60 + i, rows[5][1]) for i in range(5)] + [(100, "z " * 200), (101, None), (102, ""), (None, rows[7][1])]
    want = brute_substring(rows)
    cut = {(None if x.id == sub.NO_ID else x.id): x for x in sub.strip_repeats(documents(rows)).collect()}
    for i, _ in rows:
        n, gone, kept = want[float("inf") if i is None else i]
        assert (cut[i].n_removed, bytes(cut[i].kept).decode()) == (gone, kept) if gone else i not in cut or cut[i].n_removed == 0


def test_substring_tells_texts_of_one_id_apart(documents):
    """Rows without an id, or with a shared one, lose only words that another text really repeats."""
    p, clean, tail = (" ".join(f"{x}{i}" for i in range(25)) for x in "pct")
    rows = [(1, p), (None, f"{p} {tail}"), (None, clean), (None, clean), (7, f"{tail} head"), (7, f"{tail} other"), (9, f"own {tail}")]
    cut = defaultdict(list)
    for x in sub.strip_repeats(documents(rows)).where("n_removed > 0").collect():
        cut[x.id].append((x.n_removed, bytes(x.kept).decode()))
    assert cut.pop(int(sub.NO_ID)) == [(50, "")] and cut.pop(9) == [(25, "own")]
    assert cut.pop(7) in ([(25, "head")], [(25, "other")]) and not cut


def test_substring_repeated_rows_and_empty(documents, spark):
    twice = [(1, " ".join(f"a{i}" for i in range(30)))] * 2
    assert all(x.n_removed == 0 for x in sub.strip_repeats(documents(twice)).collect())
    assert sub.strip_repeats(documents([])).count() == 0
    assert sub.strip_repeats(documents(EDGE)).where("n_removed > 0").select("id").first().id == 5


def test_hash_ranges_follow_the_bytes(spark, documents, monkeypatch):
    """More ranges than shuffle partitions: the results stay the same."""
    width = common.shuffle_width(spark)
    assert common.hash_ranges(spark, None) == common.hash_ranges(spark, common.RANGE_BYTES * width) == width
    assert common.hash_ranges(spark, common.RANGE_BYTES * width + 1) == width + 1
    r = random.Random(8)
    passage = " ".join(f"p{i}" for i in range(60))
    rows = [(i, " ".join([f"w{r.randrange(900)}" for _ in range(40)] + [passage] * (i % 3 == 0))) for i in range(60)]
    rows += [(100 + i, rows[i][1]) for i in range(20)] + [(200 + i, f"{rows[i][1]} {passage} end{i}") for i in range(20)]
    df = documents(rows)

    def all_three():
        cut = sorted((x.id, x.n_removed, bytes(x.kept)) for x in sub.strip_repeats(df).where("n_removed > 0").collect())
        return cut, *(sorted(map(tuple, f.collect())) for f in (exact.exact_dedup(df), near.near_duplicates(df)))

    want = all_three()
    monkeypatch.setattr(common, "RANGE_BYTES", 50)
    assert common.hash_ranges(spark, 40_000) == 800
    got = all_three()
    assert got == want and len(want[0]) > 20 and any(x[2] > 1 for x in want[1])


# --- exact


def test_exact_groups_of_any_size_and_tree_depth(spark, documents):
    r = random.Random(2)
    rows = [(i, r.choice(["a  b", "a b", "a\tb", "c", "", None, f"u{i}"])) for i in range(400)] + EDGE
    df = documents(rows).repartition(13)
    groups = defaultdict(list)
    for i, t in rows:
        groups[SPACE.sub(" ", t or "")].append(i)
    for fan in (2, 16):
        got = exact.exact_dedup(df, fan=fan).collect()
        assert len(got) == len(rows)
        for x in got:
            ids = next(v for k, v in groups.items() if hashlib.sha256(k.encode()).hexdigest() == x.text_sha256)
            smallest = min((i for i in ids if i is not None), default=None)
            assert (x.keep_id, x.group_size, x.kept) == (smallest, len(ids), x.doc_id == smallest)
    assert exact.exact_dedup(documents([])).count() == 0


def test_exact_runs_one_python_function_a_stage(spark, documents, tmp_path):
    """The root of the merge tree makes the rows itself: a second worker a task took executors beyond their memory."""
    exact.digests(documents([(i, f"t{i % 7}") for i in range(40)])).repartition(20).write.parquet(str(tmp_path / "d"))
    groups = exact.merged_runs(spark.read.parquet(str(tmp_path / "d")), fan=4)
    assert sorted(r.group_size for r in groups.collect()) == [5, 5, 6, 6, 6, 6, 6]
    for stage in groups._jdf.queryExecution().sparkPlan().toString().split("FlatMapGroupsInArrow")[:-1]:
        assert "MapInArrow" not in stage


# --- near


def brute_near(rows, size, share=80):
    sets = {}
    for i, t in rows:
        ws = words("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets[i] = {tuple(ws[k : k + size]) for k in range(max(1, len(ws) - size + 1))} if ws else set()
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= share * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize("size", [4, 5])
def test_near_equals_brute_force(documents, size):
    r = random.Random(size)
    pool = [f"w{i}" for i in range(3000)]
    rows, k = [], 0
    for _ in range(12):
        base = [r.choice(pool) for _ in range(r.choice([3, 12, 60, 200]))]
        for _ in range(r.randint(1, 8)):
            ws = list(base)
            for _ in range(r.randint(0, max(1, len(ws) // 25))):
                ws[r.randrange(len(ws))] = r.choice(pool)
            if r.random() < 0.3:
                base = ws  # chains: the next copy is made from this one
            rows.append((k, " ".join(ws).upper() if r.random() < 0.2 else " ".join(ws)))
            k += 1
    rows += [(1000, None), (1001, ""), (1002, " \n"), (1003, "solo"), (1004, "solo")]
    want = brute_near(rows, size)
    got = {x.doc_id: (x.n_shingles, x.component_id) for x in near.near_duplicates(documents(rows), size=size).collect()}
    assert got == want


def test_near_edges(documents):
    out = near.near_duplicates(documents(EDGE)).collect()
    assert len(out) == len(EDGE) and near.near_duplicates(documents([])).count() == 0
    by = defaultdict(set)
    for x in out:
        by[x.doc_id].add(x.component_id)
    assert by[None] == {4} and by[6] == {6} and by[1] == {1}


def test_near_texts_without_an_own_id(documents):
    """Texts that share an id, or have none, are linked by what they hold: brute force over row numbers, named by the smallest id."""
    r = random.Random(7)
    pool = [f"w{i}" for i in range(3000)]
    rows = []
    for k in range(10):
        base = [r.choice(pool) for _ in range(80)]
        for i in ((k, None, 50), (None, None), (50, None, 50), (60 + k, 50))[k % 4]:
            ws = list(base)
            ws[r.randrange(80)] = r.choice(pool)
            rows.append((i, " ".join(ws)))
    parts = brute_near([(k, t) for k, (_, t) in enumerate(rows)], 4)
    named = {c: min((rows[k][0] for k in parts if parts[k][1] == c), key=lambda i: (i is None, i)) for _, c in parts.values()}
    want = Counter((rows[k][0], n, named[c], rows[k][0] == named[c]) for k, (n, c) in parts.items())
    got = Counter((x.doc_id, x.n_shingles, x.component_id, x.kept) for x in near.near_duplicates(documents(rows), size=4).collect())
    assert got == want


def test_sketch_estimates_similarity_and_fills_every_bin():
    r = np.random.default_rng(1)
    both = r.integers(0, 2**63, 400, dtype=np.uint64)
    a = np.unique(np.r_[both, r.integers(0, 2**63, 100, dtype=np.uint64)])
    b = np.unique(np.r_[both, r.integers(0, 2**63, 100, dtype=np.uint64)])
    one = np.array([7], np.uint64)
    s = near.sketches(np.concatenate([a, b, one, a]), np.cumsum([0, len(a), len(b), 1, len(a)]))
    assert (s != 0).all() and (s[0] == s[3]).all()
    assert abs((s[0] == s[1]).mean() - 400 / 600) < 0.15
    assert (near.band_keys(s)[0] == near.band_keys(s)[3]).all()


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(0, 40)] + [(100, i) for i in range(101, 140)] + [(7, 3), (200, 200)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "t")).collect()}
    assert got == {i: 0 for i in range(41)} | {i: 100 for i in range(100, 140)}
    assert components(spark.createDataFrame([], "a long, b long"), Scratch(spark, "t")).count() == 0


# --- rules


def brute_counts(t):
    t = t or ""
    ws = words(t)
    tri = list(zip(ws, ws[1:], ws[2:]))
    n, cover = Counter(tri), set()
    for i, x in enumerate(tri):
        if n[x] > 1:
            cover |= {i, i + 1, i + 2}
    lines = [x for x in t.split("\n") if words(x)]
    return len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(cover)


def test_counts_equal_brute_force(spark, documents):
    r = random.Random(9)
    rows = [(i, r.choice([" ", "\n"]).join(r.choice(["a", "b", "c#", "<d>", "é", "\n"]) for _ in range(r.randint(0, 60)))) for i in range(150)]
    rows += [x for x in EDGE if x[0] not in (None, 6)]
    got = {x.doc_id: (x.n_words, x.word_chars, x.n_symbols, x.n_dup_lines, x.n_repeat_words) for x in rules.measures(documents(rows)).collect()}
    assert got == {i: brute_counts(t) for i, t in rows}


def test_rules_are_learned_and_native(spark, documents):
    out = QUERIES["op9_quality_rules"](spark, SF)
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)
    got = out.join(spark.read.parquet(f"{SF}/labels.parquet"), "doc_id").where("not base_failed")
    assert got.where("kept = (quality = 1)").count() / got.count() > 0.95
    no_labels = spark.createDataFrame([], "doc_id long, quality int")
    assert rules.quality_rules(documents(EDGE), no_labels).where("kept").count() == 0
    assert rules.quality_rules(documents([]), no_labels).count() == 0


# --- mixing


def test_mix_meets_targets_and_repeats(spark, documents):
    r = random.Random(3)
    rows = [(i, "w " * r.randint(0, 40), "en", r.choice(["a"] * 6 + ["b", "c", None])) for i in range(600)]
    first = {x.doc_id: x for x in mixing.mix(documents(rows)).collect()}
    again = {x.doc_id: x for x in mixing.mix(documents(list(reversed(rows)))).collect()}
    assert first == again and len(first) == 600
    total = sum(x.size for x in first.values())
    by = defaultdict(lambda: [0, 0, 0])
    for i, _, _, s in rows:
        x = first[i]
        by[s][0] += x.taken
        by[s][1], by[s][2] = x.target, x.source_size
        assert x.taken <= 3 * x.size and (not x.size or x.taken % x.size == 0)
    assert sum(v[1] for v in by.values()) == pytest.approx(total)
    for taken, target, size in by.values():
        assert target <= 3 * size + 1e-6 and abs(taken - target) <= 50
    assert mixing.mix(documents([])).count() == 0 and mixing.mix(documents(EDGE)).count() == len(EDGE)
    assert {x.taken for x in mixing.mix(documents([(1, None), (2, "")])).collect()} == {0}


def test_near_moves_each_bucket_place_once(spark, documents, monkeypatch):
    """Buckets are counted where their places meet: one shuffle by key, and the bands of all rows are not kept to the end."""
    kept, keep, drop, gone = {}, Scratch.keep, Scratch.drop, []
    monkeypatch.setattr(Scratch, "keep", lambda self, df, name: kept.setdefault(name, df) and keep(self, df, name))
    monkeypatch.setattr(Scratch, "drop", lambda self, name: gone.append(name) or drop(self, name))
    words = [f"w{i}" for i in range(60)]
    got = near.near_duplicates(documents([(1, " ".join(words)), (2, " ".join(words[:-1])), (3, " ".join(words[::-1])), (4, " ".join(words))])).collect()
    assert sorted((r.doc_id, r.component_id) for r in got) == [(1, 1), (2, 1), (3, 3), (4, 1)]
    assert kept["met"]._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[-1].count("Exchange hashpartitioning(key") == 1
    assert "bands" not in kept["sketches"].columns and "banded" in gone


def test_op8_shared_counts_read_the_sets_once(spark):
    """The hash ranges come from sums that are at hand: no job runs over the sets before the one that counts."""
    sets = spark.createDataFrame([(1, b"".join(x.to_bytes(8, "little") for x in (1, 2, 3))), (2, b"".join(x.to_bytes(8, "little") for x in (2, 3, 4, 5))), (3, (9).to_bytes(8, "little"))], "id long, shingles binary")
    spark.sparkContext.setJobGroup("counts", "counts")
    counts = near.shared_counts(sets, 8)
    assert not list(spark.sparkContext.statusTracker().getJobIdsForGroup("counts"))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert {r.id: r.m for r in counts.collect()} == {1: 2, 2: 2}
