import zlib

import corpus_pipeline
import numpy as np
from test_decontamination import brute as contaminated
from test_exact_dedup import brute as copies
from test_jaccard_join import brute as groups

from steadyframe.llm.tokens import default_vocabulary


def test_stages_against_brute_force(spark, small):
    from tokenizers import Tokenizer

    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{small}/documents.parquet").collect()]
    rows = [(i, t) for i, t in rows if t and any(c.isalpha() for c in t)]
    kept = {i for i, _, _, keep, _ in copies(rows) if keep}
    rows = [(i, t) for i, t in rows if i in kept]
    kept = {c for _, _, c in groups(rows)}
    rows = [(i, t) for i, t in rows if i in kept]
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    bad = contaminated(rows, items)
    rows = [(i, t) for i, t in rows if not bad[i][4]]
    e = Tokenizer.from_file(default_vocabulary())
    want = {i: [*e.encode(t, add_special_tokens=False).ids, 1] for i, t in rows}
    got = corpus_pipeline.run(spark, small).collect()
    assert {r.doc_id for r in got} == set(want)
    assert sum(r.length for r in got) == sum(map(len, want.values()))
    for r in got:
        assert zlib.crc32(np.array(want[r.doc_id][r.start : r.start + r.length], dtype="<u4").tobytes()) == r.ids_crc32


def test_stages_with_odd_rows_and_names(spark, small):
    data = [(1, "the and of", None, None, None), (None, None, "en", "s", 1), (2, "", "en", "s", 0), (1, "the and of", None, None, None), (3, "1 2 3", "fr", None, 5)]
    docs = spark.createDataFrame(data, "doc_id long, text string, lang string, source string, n_chars long").selectExpr("*", "1 AS `kept`", "'x' AS `lang_pred`", "2 AS `odd name`")
    for empty in (False, True):
        now = docs.limit(0) if empty else docs
        for name, stage in corpus_pipeline.STAGES[:-1]:
            now = stage(spark, now, small)
            assert now.columns == docs.columns, name
        assert corpus_pipeline.STAGES[-1][1](spark, now, small).count() == (0 if empty else 1)
