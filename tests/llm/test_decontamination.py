import hashlib
import re

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from steadyframe.llm import decontamination as dc
from steadyframe.llm.fm_index import FmIndex

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def brute(docs, items, width=10):
    windows = {}
    for item, text in items:
        w = WORD.findall((text or "").translate(LOW))
        for i in range(max(1, len(w) - width + 1) if w else 0):
            windows.setdefault(tuple(w[i : i + width]), set()).add(str(item))
    out = {}
    for doc, text in docs:
        w = WORD.findall((text or "").translate(LOW))
        hit, found = set(), set()
        for size in {len(x) for x in windows}:
            for i in range(len(w) - size + 1):
                if (k := tuple(w[i : i + size])) in windows:
                    hit.update(range(i, i + size))
                    found |= windows[k]
        out[doc] = (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
    return out


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.integers(1, 3), min_size=1, max_size=12), min_size=1, max_size=6), st.lists(st.lists(st.integers(1, 3), min_size=1, max_size=4), min_size=1, max_size=5))
def test_index_finds_every_occurrence(runs, phrases):
    text = np.array([x for r in runs for x in [*r, 0]])
    index = FmIndex(text, 4, sample=3)
    table = np.zeros((len(phrases), 4), dtype=np.int64)
    for i, p in enumerate(phrases):
        table[i, : len(p)] = p
    which, at = index.locate(*index.search(table, np.array([len(p) for p in phrases])))
    want = sorted((i, k) for i, p in enumerate(phrases) for k in range(len(text)) if text[k : k + len(p)].tolist() == p)
    assert sorted(zip(which.tolist(), at.tolist(), strict=True)) == want


def test_against_brute_force_with_corner_cases(spark):
    long = " ".join(f"w{i}" for i in range(30))
    items = [(10, long), (9, "Short, phrase"), (8, None), (7, ""), (10, "second row of ten"), (6, "é1 é2"), (5, "w3 W4")]
    docs = [
        (1, f"before {long} after"), (2, "w0 w1 w2 w3 w4 w5 w6 w7 w8 w9 w10 x " * 2), (3, "a SHORT phrase; a short-phrase"), (4, None), (5, ""), (6, "...!"), (7, "É1 é1 é2 é2"), (8, "w9 " * 2000 + long),
        (9, "phrase short"), (11, "w3w4 w3 w4"),
    ]
    df = spark.createDataFrame(docs, "doc_id long, text string").withColumn("spans", F.lit("clash")).repartition(3)
    bench = spark.createDataFrame(items, "item_id long, text string")
    for how in ({}, {"shard_words": 5}, {"block_bytes": 40}):
        got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in dc.contamination(df, bench, **how).collect()}
        assert got == brute(docs, items)


def test_spans_cut_the_text(spark):
    bench = spark.createDataFrame([(1, "one two three")], "item_id long, text string")
    docs = spark.createDataFrame([(1, "ä One, two three! end one two three")], "doc_id long, text string")
    r = dc.contamination(docs, bench, keep=("doc_id", "text")).first()
    assert dc.cut_spans(r.text, [(s.start, s.end) for s in r.spans]) == "ä ! end "


def test_empty_tables_and_clean_rows(spark):
    none = spark.createDataFrame([], "item_id long, text string")
    docs = spark.createDataFrame([(1, "a b", "k")], "doc_id long, text string, contaminated string")
    assert dc.drop_contaminated(docs, none).collect() == docs.collect()
    assert dc.contamination(docs.limit(0), none).count() == 0


def test_long_structured_words_and_repeated_rows(spark):
    from test_jaccard_join import parity_word

    one, two = parity_word(1024), parity_word(1024, "b", "a")
    tail = " b c d e f g h i j"
    docs = [(1, one + tail), (2, two + tail), (3, "x " + two.upper() + tail), (2, two + tail)]
    items = [(1, one + tail), (2, "c " + "y" * 100_000)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = [(r.doc_id, r.n_hit, r.contaminated) for r in dc.contamination(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()]
    assert sorted(got) == [(1, 10, True), (2, 0, False), (2, 0, False), (3, 0, False)]


def test_words_of_one_hash_are_told_apart():
    """A doc word of a phrase word's hash but other bytes is no phrase word, and phrase words of one hash get another seed."""
    phrases = dc.Phrases.of([("1", "aa bb cc")], 10)
    raw = np.frombuffer(b"aa bb cc aa xx cc", dtype=np.uint8)
    words = dc.words_of(raw, np.array([0, len(raw)]), dc.ALNUM)
    words.hash[4] = words.hash[1]
    which, first, _ = dc.find_in_shard(dc.symbols_of(words, phrases), words.row, phrases)
    assert (which.tolist(), first.tolist()) == ([0], [0])
    phrases.seed, phrases.words.hash = 3, dc.rehashed(phrases.words, 3)
    order = np.argsort(phrases.words.hash)
    assert len(order) == 3 and len(set(phrases.words.hash.tolist())) == 3
