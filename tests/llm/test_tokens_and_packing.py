import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from steadyframe.llm import packing, token_counts, token_output
from steadyframe.llm.shared import shared_root
from steadyframe.llm.tokens import Encoder, default_vocabulary

ROWS = [(1, "Hello world. " * 900), (2, ""), (3, None), (4, "naïve café\n\n  x"), (4, "naïve café\n\n  x"), (None, "no id"), (5, "数学 😀 <|endoftext|> z"), (6, "b" * 5000)]


@pytest.fixture(scope="module")
def encoder():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(default_vocabulary())


def test_ids_are_those_of_the_plain_library(encoder, spark, small):
    own, r = Encoder(default_vocabulary()), random.Random(1)
    texts = [x.text for x in spark.read.parquet(f"{small}/documents.parquet").select("text").collect()]
    texts += ["".join(r.choice("ab \n\t.,'1é¿ßñ_😀Ж") for _ in range(r.randrange(80))) for _ in range(400)]
    for t in texts:
        assert own.ids(t).tolist() == encoder.encode(t, add_special_tokens=False).ids


def pieces_by_brute_force(encoder, rows):
    want = {}
    for i, t in rows:
        ids = [*encoder.encode(t or "", add_special_tokens=False).ids, 1]
        want.setdefault((i, len(ids)), []).append(ids)
    return want


def test_packing_has_each_id_once_and_no_gaps(spark, encoder):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string").withColumn("grp", F.lit(1)).withColumn("length", F.lit("clash"))
    got = packing.pack_documents(docs, group_docs=3).collect()
    want = pieces_by_brute_force(encoder, ROWS)
    assert sum(r.length for r in got) == sum(len(x) for v in want.values() for x in v)
    for r in got:
        ids = want[(r.doc_id, r.doc_tokens)][0][r.start : r.start + r.length]
        assert len(ids) == r.length <= 2048 and zlib.crc32(np.array(ids, dtype="<u4").tobytes()) == r.ids_crc32
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for v in by.values():
        at = 0
        for o, n in sorted(v):
            assert o == at
            at += n
        assert at <= 2048


def test_packing_of_nothing(spark):
    assert packing.pack_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_packing_wastes_little(spark, small):
    got = packing.pack_documents(spark.read.parquet(f"{small}/documents.parquet")).agg(F.sum("length").alias("n"), F.countDistinct("sequence_id").alias("s")).first()
    assert got.s <= got.n / 2048 * 1.02 + 2


def test_token_files_and_scan(spark, encoder):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string").repartition(3).withColumn("file", F.lit("clash"))
    folder = f"{shared_root(spark)}/t"
    manifest = token_counts.write_token_files(docs, folder)
    sizes = spark.read.format("binaryFile").load(folder).select(F.element_at(F.split("path", "/"), -1).alias("name"), F.col("length").alias("bytes"))
    files = manifest.select("file").distinct().withColumn("name", F.element_at(F.split("file", "/"), -1)).join(sizes, "name").select("file", "bytes")
    want = sorted(((-1 if i is None else i), len(encoder.encode(t or "", add_special_tokens=False).ids)) for i, t in ROWS)
    for block in (64, 4096, 1 << 20):  # 64 bytes: most blocks of the long texts hold no separator
        got = manifest.join(token_counts.scan_token_files(spark, files, block_bytes=block), ["file", "ordinal"]).collect()
        assert all(r.ended for r in got)
        assert sorted(((-1 if r.doc_id is None else r.doc_id), r.n_tokens) for r in got) == want


def test_a_separator_that_a_text_has_is_an_error(spark):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string")
    with pytest.raises(Exception, match="separator"):
        token_counts.write_token_files(docs, f"{shared_root(spark)}/x", end_id=50256).count()


def test_scan_of_open_end_and_empty_file(spark, tmp_path):
    a = np.array([5, 6, 9, 9, 7], dtype="<u2")
    (tmp_path / "a.bin").write_bytes(a.tobytes())
    (tmp_path / "b.bin").write_bytes(b"")
    files = spark.createDataFrame([(str(tmp_path / "a.bin"), 10), (str(tmp_path / "b.bin"), 0)], "file string, bytes long")
    for block in (2, 4, 6, 1024):
        got = sorted((r.ordinal, r.start, r.n_tokens, r.ended) for r in token_counts.scan_token_files(spark, files, end_id=9, block_bytes=block).collect())
        assert got == [(0, 0, 2, True), (1, 3, 0, True), (2, 4, 1, False)]


def test_packed_files_round_trip(spark, encoder):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string").repartition(2).withColumn("sequence", F.lit(1)).withColumn("ids_file", F.lit("clash"))
    index = token_output.write_packed(docs, f"{shared_root(spark)}/p", run_tokens=3000)
    got = token_output.read_packed(index).collect()
    want = {}
    for i, t in ROWS:
        ids = [*encoder.encode(t or "", add_special_tokens=False).ids, 50256]
        want[(i, len(ids))] = ids
    assert sum(r.length for r in got) == sum(len(encoder.encode(t or "", add_special_tokens=False).ids) + 1 for _, t in ROWS)
    for r in got:
        ids = want[(r.doc_id, r.doc_tokens)][r.start : r.start + r.length]
        assert zlib.crc32(np.array(ids, dtype="<u4").tobytes()) == r.ids_crc32 and r.reset and r.segment
    # Cumulative lengths in the file are those of the index.
    from steadyframe.llm.binfiles import read_range

    rows = index.collect()
    for r in rows:
        n = np.frombuffer(read_range(r.cuts_file, r.cuts_at, 4), "<i4")[0]
        cuts = np.frombuffer(read_range(r.cuts_file, r.cuts_at + 4, 4 * int(n)), "<i4").tolist()
        assert r.offset in cuts and r.offset + r.length in cuts and cuts[0] == 0
    assert token_output.write_packed(docs.limit(0), f"{shared_root(spark)}/q").count() == 0


def test_ids_that_do_not_fit_are_errors(spark):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string")
    for write in (token_counts.write_token_files, token_output.write_packed):
        with pytest.raises(Exception, match="does not fit"):
            write(docs, f"{shared_root(spark)}/y", end_id=70_000).count()


def test_token_counts_of_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert token_counts.op3_token_counts(spark, str(tmp_path)).count() == 0
