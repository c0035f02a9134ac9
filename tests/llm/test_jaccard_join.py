import re
from collections import defaultdict

import numpy as np
import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F

from steadyframe.llm import bytewords as bw
from steadyframe.llm import jaccard_join as jj
from steadyframe.llm.components import connected

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(rows):
    sets = []
    for i, t in rows:
        w = re.findall("[^\x20\x09-\x0d]+", (t or "").translate(LOW))
        sets.append((i, {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()))
    up = list(range(len(sets)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    by = defaultdict(list)
    for n, (_, s) in enumerate(sets):
        for x in s:
            by[x].append(n)
    for n, (_, s) in enumerate(sets):
        for m in {m for x in s for m in by[x] if m < n}:
            both = len(s & sets[m][1])
            if 100 * both >= 75 * len(s | sets[m][1]):
                up[root(n)] = root(m)
    least = defaultdict(list)
    for n, (i, _) in enumerate(sets):
        least[root(n)].append(i)
    return sorted(((i, len(s), min(x for x in least[root(n)] if x is not None)) for n, (i, s) in enumerate(sets)), key=str)


def words(seed, n):
    r = np.random.default_rng(seed)
    return [f"w{x}" for x in r.integers(0, 5000, n)]


def corpus():
    rows, base = [], words(1, 60)
    for k in range(40):  # near copies in a chain and around a centre
        w = list(base)
        for j in range(k % 4):
            w[(7 * k + 13 * j) % 60] = f"x{k}_{j}"
        rows.append((1000 - k, " ".join(w)))
    passage = words(2, 30)
    for k in range(60):  # a shared passage alone links nothing
        rows.append((2000 + k, " ".join(words(100 + k, 50) + passage + words(300 + k, 50))))
    chain = words(3, 80)
    for k in range(12):
        rows.append((3000 + k, " ".join(chain[k : k + 60])))
    rows += [(1, None), (2, ""), (3, " \t\n"), (4, "One two"), (5, "one  TWO"), (6, "one two three"), (7, "a b c d e"), (8, "A b\nc d e"), (8, "a b c d e"), (9, " ".join(words(9, 40_000)))]
    rows += [(5000 + k, "same text for all of these rows here") for k in range(50)]
    return rows


@pytest.mark.parametrize("how", [{}, {"entries_per_block": 50, "wide": 2, "chunk": 4}, {"key_bits": 3, "max_frequent": 0, "wide": 3, "rounds": 0}])
def test_components_are_those_of_brute_force(spark, how):
    rows = corpus()
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit("clash")).repartition(4)
    got = jj.near_duplicate_groups(df, **how).select("doc_id", "n_shingles", "component_id")
    assert sorted((tuple(r) for r in got.collect()), key=str) == brute(rows)


def test_nothing(spark):
    assert jj.near_duplicate_groups(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def kept_rows(rows):
    """What stays, as a multiset: by the components of brute force, one row each; rows without words as they are."""
    no_words = [r for r in rows if not (r[1] or "").strip(" \t\n\x0b\x0c\r")]
    return sorted({c for _, n, c in brute(rows) if n}) + sorted(i for i, _ in no_words)


def test_one_of_each_group_stays(spark, how={"most_sent": 0}):
    rows = corpus()
    out = jj.drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string").withColumn("n", F.lit(0)), **how)
    assert out.columns == ["doc_id", "text", "n"] and sorted(r.doc_id for r in out.collect()) == sorted(kept_rows(rows))


def test_repeated_rows_and_ids_and_null_ids(spark):
    a, b = "one two three four five six seven eight nine", "one two three four five six seven eight nine ten"
    rows = [(1, a), (1, a), (3, a), (5, a), (5, "a text that is like no other one"), (5, b), (None, a), (None, "null ids and nothing else here"), (None, "null ids and nothing else here"), (7, ""), (7, ""), (8, None), (9, "null ids of no group at all")]
    out = jj.drop_near_copies(spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit(1)))
    got = sorted(((r.doc_id, r.text) for r in out.collect()), key=str)
    assert got == sorted([(1, a), (5, "a text that is like no other one"), (None, "null ids and nothing else here"), (7, ""), (7, ""), (8, None), (9, "null ids of no group at all")], key=str)


def parity_word(n, a="a", b="b"):
    out = a
    while len(out) < n:
        out += out.translate(str.maketrans(a + b, b + a))
    return out


@given(st.integers(1, 11), st.lists(st.sampled_from(["ab", "ba", "aa", "bb", "abba", "baab", "a"]), min_size=1, max_size=60))
def test_structured_words_have_hashes_of_their_own(k, parts):
    one = parity_word(1 << k)
    two = one.translate(str.maketrans("ab", "ba"))
    long = "".join(parts)
    words = list(dict.fromkeys([one, two, long, long[::-1], long + "a", "b" + long, one + two, two + one]))
    raw = np.frombuffer(" ".join(words).encode(), dtype=np.uint8)
    found = bw.words_of(raw, np.array([0, len(raw)]), bw.SPACED)
    assert len(found) == len(set(found.hash.tolist())) == len(words)
    n = np.arange(len(words))
    assert [[bool(x) for x in bw.same_words(found, np.full(len(n), i), found, n)] for i in range(len(n))] == [[i == j for j in range(len(n))] for i in range(len(n))]


def test_long_structured_words_link_nothing(spark):
    one, two = parity_word(1024), parity_word(1024, "b", "a")
    rows = [(1, f"{one} a b c d"), (2, f"{two} a b c d"), (3, f"{one.upper()} a b c d"), (4, "x" * 300_000 + " a b c d")]
    got = jj.near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "n_shingles", "component_id")
    assert sorted(tuple(r) for r in got.collect()) == brute(rows)


@given(st.integers(1, 400), st.integers(1, 400), st.integers(0, 400))
def test_bounds_never_exceed_what_linked_sets_share(n, m, both):
    both = min(both, n, m)
    if 100 * both < 75 * (n + m - both):
        return
    # The worst case: as many shared shingles as there is room for lie behind the kept entries of one side.
    kept = [x - -(-75 * x // 100) + 1 for x in (n, m)]
    at_least = min(both - min(both, n - kept[0]), both - min(both, m - kept[1]))
    o, most = jj.least_overlap(n, m, 75, 100), max(n, m)
    assert 1 <= o - (-(-75 * most // 100) - 1) <= at_least


@given(st.sets(st.integers(0, 2**64 - 1), min_size=1, max_size=80), st.sets(st.integers(0, 2**64 - 1), max_size=80))
def test_sketches_never_exceed_the_true_difference(a, b):
    x, y = (np.array(sorted(s), dtype=np.uint64) for s in (a, a ^ b or a))
    assert jj.least_difference(jj.parity_sketch(x), jj.parity_sketch(y)) <= len(set(x.tolist()) ^ set(y.tolist()))


def test_long_paths_are_one_component(spark):
    links = spark.createDataFrame([(k, k + 1) for k in range(40)] + [(100, 101)], "a long, b long")
    assert {r.node: r.label for r in connected(links).collect()} == {**{k: 0 for k in range(41)}, 100: 100, 101: 100}


def test_hot_classes_and_components_are_dealt_to_parts(spark, monkeypatch):
    from steadyframe.llm import shared

    monkeypatch.setattr(shared, "HOT_ROWS", 5)
    rows = corpus()
    got = jj.near_duplicate_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(4)).select("doc_id", "n_shingles", "component_id")
    assert sorted((tuple(r) for r in got.collect()), key=str) == brute(rows)
