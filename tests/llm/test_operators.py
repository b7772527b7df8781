"""The text operators against brute force, and on edge cases: nulls, empty and long texts, repeats, empty tables, extra columns."""

import collections
import hashlib
import itertools
import math
import random
import zlib

import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from wideappeal.llm import decontaminate, hostarray, html, kdshard, langid, minhash, mixing, pitmanyor, quality, repeats, seating, urls
from wideappeal.llm.common import pack, unpack

DIR = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i % 977}" for i in range(60_000))
COPY = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty"
ROWS = [
    (1, COPY, "en", "a", 1), (2, COPY, "en", "a", 1), (3, COPY + " more", "en", None, 1), (4, None, None, "b", None), (5, "", "en", "b", 0),
    (6, " \t\n", None, None, 3), (7, LONG, "en", "b", 1), (8, "x", "fr", "c", 1), (8, "x", "fr", "c", 1), (9, "É à çé 漢字 😀", "fr", "c", 1), (10, "12 34 !!", "de", "a", 1),
    (None, COPY + "\nend", "en", "a", 1), (None, "nobody else has these words at all", "en", None, None), (None, "nobody else has these words at all", "en", None, None), (11, COPY, None, None, None), (11, "another text of the same document number", None, None, None),
]
#: Names that some operator uses inside, as extra columns.
CLASHES = ("kept size shard n_words base_failed row hits hit item_ids distances n i s d z copies key __key source_bad bad_source place value nth at_nth bin rank "
           "component_id n_shingles sketch bands host path lang_pred score guess chunk bucket __n __c __k __hit0 __d __g word_chars slot").split()


@pytest.fixture(scope="module")
def odd(spark):
    """Edge rows, with extra columns whose names clash with internal ones."""
    return spark.createDataFrame(ROWS, SCHEMA).withColumns({c: F.lit(f"mine {c}") for c in CLASHES})


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DIR}/documents.parquet")


@pytest.fixture(scope="module")
def plain():
    return pd.read_parquet(f"{DIR}/documents.parquet")


@given(st.lists(st.integers(0, (1 << 64) - 1), max_size=50), st.integers(1, 8))
@settings(max_examples=50, deadline=None)
def test_pack_round_trip(numbers, width):
    a = np.array([n & ((1 << 8 * width) - 1) for n in numbers], np.uint64)
    got, = unpack(pack((a, width)))
    assert (got == a).all()


# --- mixing
def brute_targets(sizes, weights=(5, 2, 1), cap=3.0):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    w = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    target, full = {}, set()
    left = float(sum(sizes.values()))
    while True:
        open_ = [s for s in order if s not in full]
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        over = [s for s in open_ if share[s] > cap * sizes[s]]
        if not over:
            return target | share
        for s in over:
            target[s] = cap * sizes[s]
            left -= target[s]
            full.add(s)


@pytest.mark.parametrize("sizes", [{"a": 10, "b": 1000, "c": 5, None: 70}, {"b": 100, "a": 100, "c": 100, "d": 100}, {"a": 1, "b": 1, "c": 998}, {"a": 0, "b": 7}])
def test_targets(spark, sizes):
    df = spark.createDataFrame(list(sizes.items()), "source string, size long")
    got = {r["source"]: r["target"] for r in mixing.source_targets(df).collect()}
    want = brute_targets(sizes)
    assert got.keys() == want.keys() and all(math.isclose(got[s], want[s], abs_tol=1e-6) for s in want)


def test_mix_meets_targets_and_repeats(spark, docs):
    got = mixing.mix_report(docs).toPandas()
    assert len(got) == docs.count() and (got["taken"] <= 3 * got["size"]).all() and (got["taken"] % got["size"].clip(lower=1) == 0).all()
    by = got.groupby("source").agg(t=("target", "first"), k=("taken", "sum"), most=("size", "max"))
    assert ((by["k"] - by["t"]).abs() <= by["most"] + 1).all()
    again = mixing.mix_report(docs.repartition(13)).toPandas()
    key = ["doc_id", "taken"]
    assert got[key].sort_values(key).values.tolist() == again[key].sort_values(key).values.tolist()


def test_mix_is_unbiased(spark):
    df = spark.createDataFrame([(i, " ".join(["w"] * (1 + i % 7)), "s" if i % 3 else "t") for i in range(60)], "doc_id long, text string, source string")
    seen = collections.Counter()
    for seed in range(12):
        for r in mixing.mix_report(df, seed=seed).select("source", "copies").collect():
            seen[r["source"]] += r["copies"]
    got = mixing.mix_report(df).groupBy("source").agg(F.first("target").alias("t"), F.first("source_size").alias("z"), F.count(F.lit(1)).alias("n")).collect()
    for r in got:
        assert abs(seen[r["source"]] / 12 - r["n"] * r["t"] / r["z"]) < 0.12 * r["n"]


def test_mix_edges(odd, none):
    got = {(r["doc_id"], r["taken"] >= 0) for r in mixing.mix_report(odd).collect()}
    assert len({i for i, _ in got}) == len({r[0] for r in ROWS}) and mixing.mix_report(odd).count() == len(ROWS)
    assert mixing.mix(odd).columns == odd.columns
    assert all(r[c] == f"mine {c}" for r in mixing.mix(odd).collect() for c in CLASHES)
    assert mixing.mix_report(none).count() == 0 and mixing.mix(none).count() == 0


# --- language
def test_language_of_held_out_rows(spark, docs):
    out = langid.held_out(F.col("doc_id"))
    got = langid.predict(docs.withColumn("h", out), langid.fit(docs, ~out)).filter("h").toPandas()
    assert (got["lang"] == got["lang_pred"]).mean() > 0.97 and got["score"].between(0, 1).all()
    assert all((zlib.crc32(str(i).encode()) % 3 == 1) == h for i, h in docs.select("doc_id", out).collect())


def test_language_edges(odd, none):
    model = langid.fit(odd, F.lit(True))
    got = {r["doc_id"]: r["lang_pred"] for r in langid.predict(odd, model).collect()}
    assert got[4] == got[5] == got[6] == got[10] == "und" and got[1] == "en"
    blank = langid.fit(none, F.lit(True))
    assert {r["lang_pred"] for r in langid.predict(odd, blank).collect()} == {"und"}
    assert langid.predict(none, model).count() == 0


def test_language_backs_off_to_shorter_grams():
    s = langid.Scorer({"langs": ["x", "y"], "words": ["known"], "word_lp": np.log(np.array([[0.9, 0.1]], np.float32)), "grams": ["^ab", "b"], "gram_lp": np.log(np.array([[0.1, 0.9], [0.8, 0.2]], np.float32))})
    assert s.predict("Known")[0] == "x" and s.predict("abq")[0] == "y" and s.predict("qbq")[0] == "x"
    assert s.predict("qqq") == ("x", 0.5)


# --- decontamination
def edit_distance(item, window):
    row = [0] * (len(window) + 1)
    for i, x in enumerate(item, 1):
        new = [i]
        for j, y in enumerate(window, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return min(row)


@given(st.lists(st.integers(1, 4), min_size=1, max_size=12), st.lists(st.integers(0, 4), max_size=25))
@settings(max_examples=300, deadline=None)
def test_bit_parallel_distance(item, window):
    assert decontaminate.Pattern(item).best(window) == edit_distance(item, window)


@given(st.data())
@settings(max_examples=100, deadline=None)
def test_pieces_lose_no_match(data):
    words = [f"v{i}" for i in range(9)]
    item = data.draw(st.lists(st.sampled_from(words), min_size=6, max_size=20))
    text = data.draw(st.lists(st.sampled_from(words), max_size=12)) + [w if data.draw(st.integers(0, 9)) else "zz" for w in item] + data.draw(st.lists(st.sampled_from(words), max_size=12))
    d = edit_distance(item, text)
    k = int(0.2 * len(item))
    assert decontaminate.Finder([(5, " ".join(item))]).find(" ".join(text)) == ({5: d} if d <= k else {})


def test_contamination_finds_edited_items(spark, docs):
    bench = spark.read.parquet(f"{DIR}/benchmark.parquet")
    item = bench.filter("item_id = 1").first()["text"]
    words = item.split()
    words[3], words[9] = "CHANGED", "also,"
    planted = spark.createDataFrame([(900, "before " + item.upper() + " after"), (901, " ".join(words)), (902, " ".join(words[: len(words) // 2])), (903, None), (904, "")], "doc_id long, text string")
    got = {r["doc_id"]: list(r["item_ids"]) for r in decontaminate.contamination(planted, bench).collect()}
    assert got[900] == [1] and got[901] == [1] and got[902] == got[903] == got[904] == []
    blocks = decontaminate.contamination(planted, bench, block_items=7)
    assert {r["doc_id"]: sorted(r["item_ids"]) for r in blocks.collect()} == got
    assert decontaminate.contamination(docs, bench.limit(0)).filter(F.size("item_ids") > 0).count() == 0


def test_contamination_edges(odd, none, spark):
    bench = spark.createDataFrame([(1, None), (2, ""), (3, "a b"), (4, COPY), (4, COPY)], "item_id long, text string")
    got = {r["doc_id"]: list(r["item_ids"]) for r in decontaminate.contamination(odd, bench).collect()}
    assert got[1] == got[3] == [4] and got[4] == [] and decontaminate.contamination(none, bench).count() == 0


# --- language model
def test_model_counts_and_base_score(docs, plain):
    got = pitmanyor.score_documents(docs).toPandas().set_index("doc_id")
    tokens = {i: (t or "").encode().lower().split() + [None] for i, t in zip(plain.doc_id, plain.text)}
    c = collections.Counter(w for i, ws in tokens.items() if zlib.crc32(str(i).encode()) % 7 != 2 for w in ws)
    n, v = sum(c.values()), len(c)
    for i, ws in tokens.items():
        r = got.loc[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(ws), sum(c[w] > 0 for w in ws), n)
        assert math.isclose(r["base_score"], sum(math.log10((c[w] + 1) / (n + v + 1)) for w in ws), rel_tol=1e-9)
    held = got[got["held_out"]]
    assert held["score"].sum() > held["base_score"].sum() and (got["score"] < 0).all()


def stirling(most, d):
    """Generalised Stirling numbers by their recursion."""
    s = np.zeros((most + 1, most + 2))
    s[0, 0] = 1
    for c in range(most):
        for t in range(c + 2):
            s[c + 1, t] = (s[c, t - 1] if t else 0) + (c - d * t) * s[c, t]
    return s


def test_gibbs_has_the_exact_posterior():
    """Mean tables of a restaurant's dishes against enumeration of all table counts."""
    d, theta, customers, p = 0.7, 1.3, [1, 3, 6, 2], [0.1, 0.05, 0.3, 0.2]
    s, weights = stirling(8, d), {}
    for ts in itertools.product(*[range(1, c + 1) for c in customers]):
        weights[ts] = math.prod(s[c, t] * x**t for c, t, x in zip(customers, ts, p)) * math.prod(theta + i * d for i in range(sum(ts)))
    want = sum(np.array(ts) * w for ts, w in weights.items()) / sum(weights.values())
    rooms = 3000
    c, ps, room = np.tile(customers, rooms), np.tile(p, rooms), np.repeat(np.arange(rooms), 4)
    rng, ratios, t, seen = np.random.default_rng(0), seating.Ratios(d), np.ones(4 * rooms, np.int64), 0
    for i in range(24):
        t = seating.gibbs(c, t, ps, room, rooms, theta, ratios, rng)
        seen = seen + t.reshape(rooms, 4).mean(0) * (i >= 8) / 16
    assert np.abs(seen - want).max() < 0.03 and (t >= 1).all() and (t <= c).all()


@pytest.mark.parametrize("d", [0.3, 0.5, 0.8])
def test_stirling_ratios(d):
    ratios, s = seating.Ratios(d), stirling(120, d)
    for c in (1, 2, 5, 60, 120):
        t = np.arange(1, c)
        assert np.allclose(ratios(np.full(len(t), c), t), s[c, 2 : c + 1] / s[c, 1:c])
    far = np.array([1, 5, 20, 60, 150, 250])
    assert np.abs(np.log(ratios(np.full(6, seating.EXACT + 1), far) / ratios(np.full(6, seating.EXACT), far))).max() < 0.15


class OneSeat:
    """A restaurant with every table kept, customer by customer: the plainest form of the model, as a yardstick."""

    def __init__(self, theta, d, parent):
        self.theta, self.d, self.parent, self.tables, self.n, self.t = theta, d, parent, collections.defaultdict(list), 0, 0

    def p(self, w):
        s = self.tables[w]
        return (sum(s) - self.d * len(s) + (self.theta + self.d * self.t) * self.parent.p(w)) / (self.theta + self.n)

    def add(self, w, rng):
        s = self.tables[w]
        odds = [x - self.d for x in s] + [(self.theta + self.d * self.t) * self.parent.p(w)]
        at = rng.choices(range(len(odds)), odds)[0]
        if at == len(s):
            s.append(0)
            self.t += 1
            self.parent.add(w, rng)
        s[at] += 1
        self.n += 1

    def remove(self, w, rng):
        s = self.tables[w]
        at = rng.choices(range(len(s)), s)[0]
        s[at] -= 1
        self.n -= 1
        if not s[at]:
            s.pop(at)
            self.t -= 1
            self.parent.remove(w, rng)


class Uniform:
    def __init__(self, n):
        self.n = n

    def p(self, w):
        return 1 / self.n

    def add(self, w, rng):
        pass

    remove = add


def test_scores_follow_a_plain_sampler(spark):
    """Scores of seen and unseen documents against customer-by-customer Gibbs with explicit tables."""
    r = np.random.default_rng(5)
    vocabulary, step = [f"w{i}" for i in range(30)], r.dirichlet(np.full(30, 0.15), 30)
    rows = []
    for i in range(120):
        at, words = int(r.integers(30)), []
        for _ in range(12):
            words.append(vocabulary[at])
            at = int(r.choice(30, p=step[at]))
        rows.append((i, " ".join(words)))
    got = {x["doc_id"]: x["score"] for x in pitmanyor.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    pairs = {i: [(a, b) for a, b in zip([None, *t.split()], [*t.split(), None])] for i, t in rows}
    train = [x for i, p in pairs.items() if zlib.crc32(str(i).encode()) % 7 != 2 for x in p]
    counts = collections.Counter(train)
    d = pitmanyor.discount(sum(c == 1 for c in counts.values()), sum(c == 2 for c in counts.values()), 0.3, 0.95)
    # the discount of the parent is estimated from its customers: take the engine's bounds' middle, it matters little here
    rng = random.Random(3)
    top = OneSeat(pitmanyor.THETA_BASE, 0.4, Uniform(len({w for _, w in train}) + 1))
    rooms = collections.defaultdict(lambda: OneSeat(pitmanyor.THETA, d, top))
    for u, w in train:
        rooms[u].add(w, rng)
    total, n = collections.Counter(), 0
    for sweep in range(14):
        for u, w in train:
            rooms[u].remove(w, rng)
            rooms[u].add(w, rng)
        if sweep >= 6:
            n += 1
            for x in {y for p in pairs.values() for y in p}:
                total[x] += rooms[x[0]].p(x[1])
    want = {i: sum(math.log10(total[x] / n) for x in p) for i, p in pairs.items()}
    apart = [(got[i] - want[i]) / len(pairs[i]) for i in want]
    assert abs(np.mean(apart)) < 0.01 and np.abs(apart).max() < 0.06


def test_split_contexts_score_alike(spark, docs, monkeypatch):
    """Contexts dealt over several buckets: the same model up to the noise of its seating."""
    whole = pitmanyor.score_documents(docs).toPandas().set_index("doc_id")
    plan = pitmanyor.plan_layout

    def many(blocks, buckets, k, r):
        got = plan(blocks, 40, k, r)
        assert len(got.split)
        return got

    monkeypatch.setattr(pitmanyor, "plan_layout", many)
    parts_ = pitmanyor.score_documents(docs).toPandas().set_index("doc_id").loc[whole.index]
    same = ["held_out", "n_tokens", "n_known", "train_tokens"]
    assert (whole[same] == parts_[same]).all().all() and np.allclose(whole["base_score"], parts_["base_score"])
    assert ((whole["score"] - parts_["score"]).abs() / whole["n_tokens"]).mean() < 0.02


def test_model_is_a_distribution():
    """Probabilities of all known words and the unknown one sum to 1, in the parent and after a context."""
    rng = np.random.default_rng(2)
    customers = rng.integers(1, 9, 40)
    tables = np.array([rng.integers(1, c + 1) for c in customers])
    g = {"V": 40, "theta0": 10.0, "d0": 0.6, "customers0": customers.sum(), "tables0": tables.sum()}
    p = pitmanyor.parent_probability(np.append(customers, 0), np.append(tables, 0), g)
    assert math.isclose(p.sum(), 1)
    c = rng.integers(0, 5, 41)
    t = np.minimum(c, rng.integers(1, 4, 41))
    assert math.isclose(seating.predictive(c, t, p, c.sum(), t.sum(), 2.0, 0.8).sum(), 1)


def test_seen_beats_rare_beats_unknown(spark):
    text = "a b a c a b b a d a b c " * 30
    train = [(i, text) for i in range(20) if zlib.crc32(str(i).encode()) % 7 != 2]
    held = [i for i in range(100, 9000) if zlib.crc32(str(i).encode()) % 7 == 2][:6]
    rows = train + [(h, f"a {w}") for h, w in zip(held, ["a", "b", "c", "d", "new", ""])]
    got = {r["doc_id"]: r["score"] for r in pitmanyor.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(got[h] < 0 for h in held)
    assert got[held[1]] > got[held[3]] > got[held[4]]  # a b, a d, a new


def test_model_edges(odd, none):
    got = {r["doc_id"]: r for r in pitmanyor.score_documents(odd).collect()}
    assert got[4]["n_tokens"] == got[5]["n_tokens"] == got[6]["n_tokens"] == 1 and got[7]["n_tokens"] == 60_001
    assert pitmanyor.score_documents(odd).count() == len(ROWS) and pitmanyor.score_documents(none).count() == 0
    only = next(i for i in range(99) if zlib.crc32(str(i).encode()) % 7 == 2)
    lone = pitmanyor.score_documents(none.sparkSession.createDataFrame([(only, "a b")], "doc_id long, text string")).first()
    assert lone["train_tokens"] == lone["n_known"] == 0 and lone["base_score"] == 0


def test_rarest_context_has_a_restaurant(spark):
    """A word seen once in training tells its successor: it outscores a word that is as frequent elsewhere."""
    train = [i for i in range(200) if zlib.crc32(str(i).encode()) % 7 != 2][:62]
    held = [i for i in range(1000, 1200) if zlib.crc32(str(i).encode()) % 7 == 2][:2]
    rows = list(zip(train, ["rare blue", "plain green", *[f"x{i} y{i} z{i}" for i in range(60)]])) + [(held[0], "rare blue"), (held[1], "rare green")]
    got = {r["doc_id"]: r["score"] for r in pitmanyor.score_documents(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[held[0]] > got[held[1]] + 0.3


def test_parent_gets_the_tables_of_all_buckets():
    told = lambda b, h, t: (0, 3, b, pack((np.array(h, np.uint64), 8), (np.array(t), 5), (np.array(t) * 2, 5)))
    one = pd.DataFrame([told(0, [5, 9], [1, 2]), told(1, [9], [4])], columns=["kind", "home", "bucket", "blob"])
    got = pitmanyor._parent({"V": 2, "theta0": 10.0, "d0": 0.5, "tables0": 2.0, "customers0": 1.0})(one)
    assert [unpack(b)[0].tolist() for b in got["blob"]] == [[1, 6], [6]] and [unpack(b)[2].tolist() for b in got["blob"]] == [[2, 12], [12]]
    assert got["customers"].tolist() == [7, 0] and got["n"].tolist() == [14, 0] and got["v"].sum() == 2


# --- near duplicates
def brute_groups(rows, size, least):
    def shingles(t):
        w = (t or "").encode().lower().split()
        k = min(size, len(w))
        return frozenset(zip(*[w[j:] for j in range(k)])) if w else frozenset()

    sets, parent = [(i, shingles(t)) for i, t in rows], {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for x, (i, a) in enumerate(sets):
        find(i)
        for j, b in sets[:x]:
            if a and b and 100 * len(a & b) >= least * len(a | b):
                lo, hi = sorted((find(i), find(j)))
                parent[hi] = lo
    return {i: find(i) for i, _ in sets}


@pytest.mark.parametrize("size", [2, 5])
def test_groups_equal_brute_force(docs, plain, size):
    want = brute_groups(list(zip(plain.doc_id, plain.text)), size, 80)
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(docs, size).collect()}
    assert got == want


def test_loose_group_of_copies(spark):
    """Many edited copies of one text, some beyond the threshold of most others: exactly the brute-force groups."""
    r = np.random.default_rng(4)
    base = [f"t{i}" for i in range(120)]
    rows = []
    for i in range(400):
        w = list(base)
        for at in r.choice(120, r.integers(0, 14), replace=False):
            w[at] = f"e{r.integers(0, 50)}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x["doc_id"]: x["component_id"] for x in minhash.near_duplicates(df, 2).collect()}
    assert got == brute_groups(rows, 2, 80)


def test_groups_edges(odd, none):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.near_duplicates(odd, 2).collect()}
    assert got[1][1] == got[2][1] == got[3][1] == 1 and got[4] == (0, 4) and got[6] == (0, 6) and got[8] == (1, 8)
    assert minhash.near_duplicates(odd, 2).count() == len(ROWS) and minhash.near_duplicates(none, 2).count() == 0
    left = minhash.drop_near_duplicates(odd, 2)
    rows = left.collect()
    assert sorted(r["doc_id"] or 0 for r in rows) == [0, 1, 4, 5, 6, 7, 8, 9, 10] and left.columns == odd.columns
    assert [r["text"][:6] for r in rows if r["doc_id"] is None] == ["nobody"]
    assert all(r[c] == f"mine {c}" for r in rows for c in CLASHES)
    flags = minhash.near_duplicates(odd, 2).filter("doc_id IS NULL").select("component_id", "kept").collect()
    assert sorted((r["component_id"] or 0, r["kept"]) for r in flags) == [(0, True), (0, True), (1, False)]


def test_odd_sketch_estimates():
    mh = minhash.MinHash(252)
    a = np.unique(np.random.default_rng(1).integers(0, 1 << 63, 2000, dtype=np.uint64))
    for share in (0.8, 0.9, 1.0):
        b = np.concatenate([a[: int(len(a) * 2 * share / (1 + share))], np.random.default_rng(2).integers(0, 1 << 63, len(a) - int(len(a) * 2 * share / (1 + share)), dtype=np.uint64)])
        x = np.frombuffer(minhash.odd_sketch(mh(a)), np.uint8) if isinstance(minhash.odd_sketch(mh(a)), bytes) else minhash.odd_sketch(mh(a))
        y = minhash.odd_sketch(mh(np.unique(b)))
        far = int(minhash._far(x, y))
        assert abs(minhash.likeness(far, 252) - share) < 0.1 and far <= minhash.most_bits(0.8, 252)


def test_components_of_a_chain_and_star(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 100 + i) for i in range(1, 50)] + [(7, 7)]
    got = {r["node"]: r["root"] for r in minhash.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(1, 61)} | {100 + i: 100 for i in range(1, 50)}


# --- html
@pytest.mark.parametrize("page, want", [
    (None, ""), ("", ""), ("plain text", "plain text"), ("<p>a<p>b<br>c", "a b c"), ("<article>x<b>y</b>z &lt;&eacute;&#65;</article>", "xyz <éA"),
    ("<nav>menu</nav><main><h1>T</h1><p>one</p><aside>no</aside></main><footer>f</footer>", "T one"),
    ("<header>h</header><article><p>a</p><div class='ad'>buy</div><section id=comments><p>c</p></section><p>b</p></article>", "a b"),
    ("<article><p>a<script>if (1<2) '</article>'</script>b<style>x</style></p></article>t", "ab"), ("<article>open ended", "open ended"),
    ("<div role='navigation'>m</div><div>body</div><form>f</form><!-- c --><div hidden>h</div>", "body"), ("<article>1 < 2 & 3</article>", "1 < 2 & 3"),
    ("<nav>never closed<article><p>text</p></article>", "text"), ("<article><p>cut off <a href='x", "cut off"), ("<article>a&nbsp;\n\t b</article>", "a b")])
def test_page_text(spark, page, want):
    text, rest = html.parse(page)
    assert (text if text is not None else " ".join(rest)) == want


def test_repeated_runs_of_a_host_go(spark):
    bar = " ".join(f"bar{i}" for i in range(14))
    rows = [(1, "http://h/1", f"<p>{bar}<p>first own words"), (2, "http://h/2", f"<div>{bar}</div>second own words"), (3, "http://g/1", f"<p>{bar}"), (4, None, None), (1, "http://h/1", f"<p>{bar}<p>first own words")]
    got = sorted((r["page_id"], r["text"], r["n_chars"]) for r in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect())
    assert got == [(1, "first own words", 15), (1, "first own words", 15), (2, "second own words", 16), (3, bar, len(bar)), (4, "", 0)]


@given(st.lists(st.tuples(st.integers(0, 3), st.lists(st.integers(0, 2), max_size=14)), max_size=6))
@settings(max_examples=200, deadline=None)
def test_page_array_equals_brute_force(streams):
    """Longest repeats on another page and pages that share a prefix, against looking at all pairs of positions."""
    pages = np.array([p for p, _ in streams], np.int64)
    array = hostarray.PageArray([np.array(t, np.int64) for _, t in streams], pages)
    long, sharing, at = array.longest(), array.sharing(3), 0
    for p, t in streams:
        for i in range(len(t)):
            best, seen = 0, {p}
            for q, u in streams:
                for j in range(len(u)):
                    n = 0
                    while i + n < len(t) and j + n < len(u) and t[i + n] == u[j + n]:
                        n += 1
                    best = max(best, n if q != p else 0)
                    if n >= 3:
                        seen.add(q)
            assert long[at + i] == best and sharing[at + i] == len(seen)
        at += len(t) + 1


def test_repeats_between_arrays_of_a_large_host(spark):
    """A host dealt page by page into many arrays loses the same runs, and others only those of its pages."""
    r = np.random.default_rng(3)
    bars = [" ".join(f"b{k}x{i}" for i in range(12 + k)) for k in range(4)]
    rows = [(i, "http://big/x", f"<p>{bars[i % 4]}<p>own{i} words{i}<p>{' '.join(f'z{x}' for x in r.integers(0, 9, 8))}") for i in range(24)]
    df = spark.createDataFrame(rows + [(99, "http://other/x", f"<p>{bars[0]}")], "page_id long, url string, html string")
    whole = {x["page_id"]: x["text"] for x in html.extract(df).collect()}
    dealt = {x["page_id"]: x["text"] for x in html.extract(df, part_bytes=600).collect()}
    assert whole == dealt and whole[99] == bars[0] and all(whole[i].startswith(f"own{i} words{i} z") for i in range(24))


def test_articles_lose_templates_only(spark):
    """Inside articles a run goes if most pages of the host have it; what two pages share stays, and so does a whole article."""
    call = " ".join(f"subscribe{i}" for i in range(11))
    quote = " ".join(f"quote{i}" for i in range(15))
    rows = [(i, "http://h/x", f"<article><p>story{i} alpha{i}</p>{f'<p>{quote}</p>' if i < 2 else ''}<p>{call}</p></article>") for i in range(9)]
    rows += [(50 + i, "http://mirror/x", f"<article>{quote}</article>") for i in range(9)]
    got = {x["page_id"]: x["text"] for x in html.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert all(got[i] == f"story{i} alpha{i}" + (f" {quote}" if i < 2 else "") for i in range(9)) and all(got[50 + i] == quote for i in range(9))


def test_extract_edges(spark):
    rows = [(None, None, None), (None, "http://h/1", "<p>one two three"), (5, "nonsense", ""), (5, "nonsense", "<p></p>"), (6, "http://h/2", "<article>" + LONG + "</article>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit("mine") for c in ("host", "part", "parts", "guarded", "body", "kind", "keys", "text", "n_chars", "large")})
    got = sorted(((r["page_id"] or 0), r["text"]) for r in html.extract(df).collect())
    assert got == [(0, ""), (0, "one two three"), (5, ""), (5, ""), (6, LONG)]


def test_extract_keeps_articles_whole(spark):
    pages = spark.read.parquet(f"{DIR}/pages.parquet")
    got = html.extract(pages).collect()
    assert len(got) == pages.count() and all(r["text"] and r["n_chars"] == len(r["text"]) for r in got)
    assert html.extract(pages.limit(0)).count() == 0


# --- sharding
@pytest.mark.parametrize("n", [1, 3, 16])
def test_shards_are_even_and_slots_gapless(docs, n):
    got = kdshard.kd_shards(docs, n).toPandas()
    assert len(got) == docs.count() and sorted(got["shard"].unique()) == list(range(n))
    for _, g in got.groupby("shard"):
        assert sorted(g["slot"]) == list(range(len(g)))
    size = got.groupby("shard")["size"].sum()
    assert (size - got["size"].sum() / n).abs().max() <= 2 * got["size"].max()
    assert (got["text_crc32"] == [zlib.crc32(t.encode()) for t in docs.toPandas().set_index("doc_id").loc[got["doc_id"], "text"]]).all()


def test_shards_with_one_value_everywhere(spark):
    df = spark.range(2000).selectExpr("id AS doc_id", "'same text' AS text", "'en' AS lang", "'s' AS source", "9L AS n_chars")
    same = df.withColumn("doc_id", F.col("doc_id") % 40)
    for d in (df, same):
        size = kdshard.kd_shards(d, 8).groupBy("shard").agg(F.sum("size").alias("b")).toPandas()["b"]
        assert len(size) == 8 and size.max() - size.min() <= 2 * 10 * (50 if d is same else 1)


def test_target_bytes(docs):
    got = kdshard.kd_shards(docs, None, target_bytes=60_000).groupBy("shard").agg(F.sum("size").alias("b")).toPandas()["b"]
    assert len(got) > 4 and got.mean() <= 60_000


def test_shard_edges(odd, none):
    got = kdshard.shard_rows(odd, 4)
    own = [c for c in odd.columns if c not in ("shard", "slot")]
    assert got.count() == len(ROWS) and got.columns == own + ["shard", "slot"]
    assert all(r[c] == f"mine {c}" for r in got.collect() for c in CLASHES if c in own)
    assert kdshard.kd_shards(none, 4).count() == 0 and kdshard.shard_rows(none, 4).count() == 0


# --- repeated strings
def brute_repeats(rows, length):
    data = [(i, (t or "").encode()) for i, t in rows]
    first = {}
    for i, b in data:
        for p in range(len(b) - length + 1):
            k = b[p : p + length]
            first[k] = min(first.get(k, i), i)
    out = []
    for i, b in data:
        c = bytearray(len(b))
        for p in range(len(b) - length + 1):
            if first[b[p : p + length]] < i:
                c[p : p + length] = b"\1" * length
        kept = bytes(x for x, y in zip(b, c) if not y)
        out.append((i, len(b), sum(c), sum(1 for j in range(len(c)) if c[j] and not (j and c[j - 1])), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_repeats_equal_brute_force(docs, plain):
    got = sorted(tuple(r) for r in repeats.remove_repeats(docs, 50).collect())
    assert got == brute_repeats(list(zip(plain.doc_id.tolist(), plain.text)), 50)


@pytest.mark.parametrize("length", [5, 31, 50])
def test_repeats_of_dull_texts(spark, length):
    """Runs of one byte, short periods, shifted passages, copies: every alignment occurs."""
    r = np.random.default_rng(length)
    shared = "".join(r.choice(list("abc"), 300))
    rows = [(9, "a" * 400), (2, "a" * 90), (5, "ab" * 120), (7, "xx" + "ab" * 100), (1, shared), (3, "zz" + shared[40:200] + "y" + shared[90:]), (4, shared), (6, None), (8, ""), (2, "a" * 90), (10, "é漢" * 60), (11, "q" + "é漢" * 50)]
    got = sorted(tuple(x) for x in repeats.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), length).collect())
    assert got == brute_repeats(rows, length)


def test_repeats_inside_one_document(spark):
    """A passage twice in one document, of which an earlier document has a part only."""
    r = np.random.default_rng(3)
    word = lambda n: "".join(r.choice(list("abcdefghijklmnop"), n))
    c = word(300)
    rows = [(i + 1, c[a : a + n] + word(40)) for i, (a, n) in enumerate([(0, 55), (100, 70), (180, 51), (240, 60)])]
    rows += [(20, word(30) + c + word(35) + c + word(20)), (21, c[:150] + word(9) + c[130:] + word(9) + c[:150])]
    got = sorted(tuple(x) for x in repeats.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), 50).collect())
    assert got == brute_repeats(rows, 50)


def test_repeats_edges(odd, none):
    got = {r["doc_id"]: r for r in repeats.remove_repeats(odd, 50, with_text=True).collect()}
    assert bytes(got[2]["kept"]) == b"" and got[2]["n_removed"] == len(COPY) and bytes(got[3]["kept"]) == b" more" and got[4]["n_bytes"] == 0
    assert repeats.remove_repeats(odd, 50).count() == len(ROWS) and repeats.remove_repeats(none, 50).count() == 0


# --- urls
@pytest.mark.parametrize("url, host, path", [
    (None, "", ""), ("no scheme", "", ""), ("http://A.Example.COM/x?y#z", "a.example.com", "/x"), ("x://h?q/p", "h", ""), ("a://b://c/d", "b:", "//c/d"), ("http://", "", ""), ("s://h/p/a\nb?c", "h", "/p/a\nb")])
def test_split_url(spark, url, host, path):
    h, p = urls.split_url(F.col("url"))
    assert tuple(spark.createDataFrame([(url,)], "url string").select(h, p).first()) == (host, path)


def test_rules_longest_wins(spark):
    rows = [("a.com", "/en/1", "com/en/", "block"), ("x.example.com", "/en/77", "example.com/en/7", "allow"), ("notexample.com", "/en/7", "com/en/", "block"), ("example.net", "/de/8/1", "example.net/de/8", "block"),
            ("example.net", "/de/9", "net/de/", "allow"), ("h.org", "/es/", "org/es/", "block"), ("h.org", "/e", None, None), ("com", "/en/", "com/en/", "block")]
    name, verdict = urls.rule_of(F.col("h"), F.col("p"))
    got = spark.createDataFrame(rows, "h string, p string, r string, v string").select("r", "v", name.alias("n"), verdict.alias("w")).collect()
    assert all(x["r"] == x["n"] and x["v"] == x["w"] for x in got)


def test_bad_hosts_are_blocked(spark):
    pages = [(i, f"http://bad.spam.xyz/fr/{i}") for i in range(60)] + [(100 + i, f"http://ok{i % 9}.fine.xyz/fr/{100 + i}") for i in range(300)] + [(900, "http://new.spam.xyz/fr/9000"), (901, None)]
    labels = [(i, 0, 0) for i in range(60)] + [(100 + i, 1, 0) for i in range(300)] + [(100, 1, 0)]
    got = {r["page_id"]: r["verdict"] for r in urls.judge(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")).collect()}
    assert got[0] == "block" and got[100] == "allow" and got[901] == "allow" and len(got) == len(pages)
    empty = urls.judge(spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert {r["verdict"] for r in empty.collect()} == {"block"} or {r["verdict"] for r in empty.collect()} == {"allow"}


# --- quality
def brute_quality(text):
    text = text or ""
    w = text.encode().split()
    windows = collections.Counter(zip(w, w[1:], w[2:]))
    hit = {i + o for i in range(len(w) - 2) if windows[tuple(w[i : i + 3])] > 1 for o in range(3)}
    lines = [x for x in text.split("\n") if x.encode().split()]
    return (len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(hit), len(w) < 50 or 100 * len(hit) > 50 * len(w))


def test_quality_measures(docs, plain):
    got = {r["doc_id"]: tuple(r)[1:] for r in quality.measure(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed").collect()}
    assert got == {i: brute_quality(t) for i, t in zip(plain.doc_id, plain.text)}


def test_quality_edges(odd, none):
    got = {r["doc_id"]: tuple(r)[1:] for r in quality.measure(odd).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed").collect()}
    assert got == {r[0]: brute_quality(r[1]) for r in ROWS}
    judged = quality.judge(odd, odd.columns)
    assert judged.count() == len(ROWS) and quality.judge(none, ["doc_id"]).count() == 0
    assert all(isinstance(r["kept"], bool) and r["key"] == "mine key" for r in judged.collect())
    left = quality.drop_rejected(odd)
    assert left.columns == odd.columns and all(r[c] == f"mine {c}" for r in left.collect() for c in CLASHES)


def test_bad_sources_take_their_documents_along(spark):
    good = " ".join(f"u{i}" for i in range(80))
    rows = [(i, "short", "junk") for i in range(300)] + [(300, good, "junk")] + [(400 + i, good, f"s{i % 5}") for i in range(200)] + [(900, good, None)]
    got = {r["doc_id"]: r["kept"] for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, source string"), ["doc_id"]).collect()}
    assert not got[300] and got[400] and got[900] and sum(got.values()) == 201


def test_verdicts_follow_the_rate_of_all(spark):
    """Sources twice as bad as the corpus go though most of their documents are fine; a slightly worse one stays."""
    good = " ".join(f"u{i}" for i in range(80))
    share = {"a": 10, "b": 10, "c": 12, "d": 10, "e": 11, "f": 9, "g": 10, "worse": 45}
    rows = [(1000 * k + i, "short" if i < 4 * x else good, s) for k, (s, x) in enumerate(share.items()) for i in range(400)]
    got = quality.judge(spark.createDataFrame(rows, "doc_id long, text string, source string"), ["doc_id", "source"])
    kept = {r["source"]: r["n"] for r in got.groupBy("source").agg(F.sum(F.col("kept").cast("int")).alias("n")).collect()}
    assert kept == {s: 0 if s == "worse" else 400 - 4 * x for s, x in share.items()}


def test_host_verdicts_follow_the_rate_of_all(spark):
    """A host whose pages are mostly bad is blocked, also on a subdomain without labels of its own; others are not."""
    pages, labels, i = [], [], 0
    for host, bad in [(f"h{k}.example.com", 2) for k in range(12)] + [(f"s{k}.farm.co.uk", 18) for k in range(6)]:
        for j in range(20):
            pages.append((i, f"http://{host}/fr/{i}"))
            labels.append((i, int(j >= bad), 0))
            i += 1
    pages.append((i, "http://new.farm.co.uk/fr/x"))
    p, lab = spark.createDataFrame(pages, "page_id long, url string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    for suffixes in (None, spark.createDataFrame([("co.uk",), ("x.y.z",), (None,)], "suffix string")):
        got = {r["host"]: r["verdict"] for r in urls.judge(p, lab, suffixes=suffixes).collect()}
        assert {h for h, v in got.items() if v == "block"} == {f"s{k}.farm.co.uk" for k in range(6)} | {"new.farm.co.uk"}
    domains = {r["host"]: (r["domain"], r["suffix"]) for r in urls.with_levels(spark.createDataFrame([("a.b.x.y.z",), ("q.co.uk:80",), ("d.com",)], "host string"), spark.createDataFrame([("co.uk",), ("x.y.z",)], "suffix string")).collect()}
    assert domains == {"a.b.x.y.z": ("b.x.y.z", "x.y.z"), "q.co.uk:80": ("q.co.uk", "co.uk"), "d.com": ("d.com", "com")}


def test_long_common_prefixes_are_different_values(spark):
    """Sources that share their first letters are still a dimension: shards follow them where nothing else differs."""
    df = spark.createDataFrame([(5, "same text", "en", f"https://common/{'ab'[i % 2]}", 1) for i in range(40)], SCHEMA)
    got = kdshard.shard_rows(df, 2).groupBy("shard").agg(F.collect_set("source").alias("s")).collect()
    assert sorted(len(r["s"]) for r in got) == [1, 1]


def test_a_block_of_members_is_no_limit(spark, monkeypatch):
    """Buckets and clumps dealt into very small blocks give the same groups."""
    monkeypatch.setattr(minhash, "BLOCK", 8)
    monkeypatch.setattr(minhash, "MEMBERS", 5)
    test_loose_group_of_copies(spark)


def test_items_in_several_blocks(spark, docs):
    bench = spark.read.parquet(f"{DIR}/benchmark.parquet")
    one = {r["doc_id"]: sorted(zip(r["item_ids"], r["distances"])) for r in decontaminate.contamination(docs, bench).collect()}
    many = {r["doc_id"]: sorted(zip(r["item_ids"], r["distances"])) for r in decontaminate.contamination(docs, bench, block_items=3, block_bytes=4000).collect()}
    assert one == many and any(one.values())


# --- suffix sorting
@given(st.lists(st.text(alphabet="ab\0", max_size=90).map(str.encode), max_size=12), st.binary(max_size=120))
@settings(max_examples=150, deadline=None)
def test_suffix_order_equals_sorting(strings, tail):
    from wideappeal.llm import diffcover

    strings = [s for s in [*strings, tail * 3] if s]
    if not strings:
        return
    text = np.frombuffer(b"".join(strings), np.uint8)
    block = diffcover.Block(text, np.array([len(s) for s in strings]))
    suffix = lambda i: bytes(text[i : block.end[i]])
    order = block.sort(np.arange(len(text))).tolist()
    assert [suffix(i) for i in order] == sorted(suffix(i) for i in range(len(text)))
    long = np.array([i for i in order if block.end[i] - i >= 13], np.int64)
    group = block.runs(long, 13)
    assert [suffix(i)[:13] for i in long] == sorted(suffix(i)[:13] for i in long)
    assert len(set(group.tolist())) == len({suffix(i)[:13] for i in long})


def test_cover_reaches_every_pair():
    from wideappeal.llm import diffcover

    assert diffcover.shifts().min() >= 0
    with pytest.raises(ValueError):
        diffcover.shifts((0, 1, 2))
    assert diffcover.suffix_array(b"banana").tolist() == [5, 3, 1, 0, 4, 2]


def test_workers_do_not_mix_up_models(spark):
    """Two sets of items, one after the other, in the same Python workers."""
    texts = spark.createDataFrame([(i, f"one{i % 2} two{i % 2} three{i % 2} four{i % 2} five{i % 2} six{i % 2}") for i in range(8)], "doc_id long, text string").coalesce(1)
    for turn in (0, 1, 0, 1):
        bench = spark.createDataFrame([(turn, f"one{turn} two{turn} three{turn} four{turn} five{turn} six{turn}")], "item_id long, text string")
        got = {r["doc_id"] for r in decontaminate.contamination(texts, bench).collect() if r["item_ids"]}
        assert got == {i for i in range(8) if i % 2 == turn}
        model = {"langs": ["x", "y"], "words": [f"one{turn}"], "word_lp": np.log(np.array([[0.9, 0.1]], np.float32)), "grams": [], "gram_lp": np.zeros((0, 2), np.float32)}
        one = texts.select("doc_id", F.lit(f"word one{turn}").alias("text"))
        model["words"] = ["one"]  # digits at the edge are stripped
        model["word_lp"] = np.log(np.array([[0.9, 0.1] if turn else [0.1, 0.9]], np.float32))
        assert {r["lang_pred"] for r in langid.predict(one, model).collect()} == {"x" if turn else "y"}
