"""Benchmark decontamination with one FM-index per shard of training text.

A shard is a run of whole documents in one task. Words that no phrase has can be in no occurrence; they, and
runs of words shorter than the shortest phrase, become separators, so the index covers what
phrases can match and no more. All phrases are searched backward at once by ranks in a wavelet matrix,
occurrences are located through sampled suffix positions, and overlapping ones merge to removal spans.

Phrases travel in blocks of bounded text (``block_bytes``): one block is broadcast; of more blocks each
is a file in the shared folder that tasks read one after another.
"""

from __future__ import annotations

import hashlib
import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .binfiles import Part, read_range
from .bytewords import ALNUM, Words, rehashed, same_words, text_slices, words_of
from .fm_index import FmIndex
from .shared import extended, shared_root, tidy, whole_rows, with_text


@dataclass
class Phrases:
    """Windows of benchmark items as rows of word symbols.

    Symbol k + 1 stands for ``words`` number k; their hashes ascend and differ (``seed`` is such that they do).
    """

    words: Words
    seed: int
    symbols: np.ndarray
    lengths: np.ndarray
    items: list[list[str]]

    @classmethod
    def of(cls, rows: list[tuple[str | None, str | None]], width: int) -> Phrases:
        """rows: item id as text and whole text; null texts give no window."""
        found: dict[tuple[bytes, ...], set[str]] = {}
        for item, text in rows:
            raw = (text or "").encode()
            w = words_of(np.frombuffer(raw, dtype=np.uint8), np.array([0, len(raw)]), ALNUM)
            low = raw.lower()  # of bytes: A-Z alone
            h = [low[a:z] for a, z in zip(w.start.tolist(), w.end.tolist(), strict=True)]
            for i in range(max(1, len(h) - width + 1) if h else 0):
                found.setdefault(tuple(h[i : i + width]), set()).add(item or "")
        distinct = sorted({w for p in found for w in p})
        raw = np.frombuffer(b" ".join(distinct), dtype=np.uint8)
        seed = 0
        while True:
            words = words_of(raw, np.array([0, len(raw)]), ALNUM, seed)
            if len(np.unique(words.hash)) == len(distinct):
                break
            seed += 1
        by = np.argsort(words.hash)
        number = {w: k + 1 for k, w in enumerate(distinct[i] for i in by.tolist())}
        raw = np.frombuffer(b" ".join(number), dtype=np.uint8)
        symbols = np.zeros((len(found), width), dtype=np.int64)
        for i, p in enumerate(found):
            symbols[i, : len(p)] = [number[w] for w in p]
        return cls(words_of(raw, np.array([0, len(raw)]), ALNUM, seed), seed, symbols, np.array([len(p) for p in found], dtype=np.int64), [sorted(x) for x in found.values()])


def phrase_blocks(benchmark: DataFrame, item_id: str, text: str, width: int, block_bytes: int) -> Iterator[Phrases]:
    """Blocks of phrases, each from at most about ``block_bytes`` of item text; the driver makes one at a time."""
    rows = benchmark.select(F.col(item_id).cast("string").alias("item"), F.col(text).cast("string").alias("text")).where("text IS NOT NULL")
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-int(total) // block_bytes))
    for k in range(n):
        block = rows if n == 1 else rows.where(F.pmod(F.xxhash64("text"), F.lit(n)) == k)
        yield Phrases.of([(r["item"], r["text"]) for r in block.toLocalIterator()], width)


def symbols_of(words: Words, phrases: Phrases) -> np.ndarray:
    """Symbol of each word, 0 for those that no phrase has. A word has a phrase word's symbol only if hash and bytes agree."""
    symbol = np.zeros(len(words), dtype=np.int32)
    vocabulary = phrases.words.hash
    if not len(vocabulary) or not len(words):
        return symbol
    hashes = words.hash if not phrases.seed else rehashed(words, phrases.seed)
    at = np.searchsorted(vocabulary, hashes)
    at[at == len(vocabulary)] = 0
    hit = np.flatnonzero(vocabulary[at] == hashes)
    hit = hit[same_words(words, hit, phrases.words, at[hit])]
    symbol[hit] = at[hit] + 1
    return symbol


def find_in_shard(symbol: np.ndarray, rows: np.ndarray, phrases: Phrases) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(phrase, first word, row) of every occurrence in a shard's words; rows says which text each word is of."""
    none = np.zeros(0, dtype=np.int64)
    if not len(phrases.lengths) or not len(symbol):
        return none, none, none
    least = int(phrases.lengths.min())
    known = symbol > 0
    head = known.copy()
    head[1:] &= ~known[:-1] | (rows[1:] != rows[:-1])
    run = np.cumsum(head) - 1
    size = np.bincount(run[known], minlength=run[-1] + 1 if len(run) else 0)
    keep = np.flatnonzero(known)
    keep = keep[size[run[keep]] >= least]
    if not len(keep):
        return none, none, none
    last = np.ones(len(keep), dtype=bool)
    last[:-1] = run[keep][1:] != run[keep][:-1]
    shift = np.cumsum(last) - last
    text = np.zeros(len(keep) + int(last.sum()), dtype=np.int64)
    origin = np.full(len(text), -1, dtype=np.int64)
    text[np.arange(len(keep)) + shift] = symbol[keep]
    origin[np.arange(len(keep)) + shift] = keep
    index = FmIndex(text, len(phrases.words) + 1)
    which, place = index.locate(*index.search(phrases.symbols, phrases.lengths))
    first = origin[place]
    return which, first, rows[first]


SPAN = "n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean, items array<string>, spans array<struct<start:long,end:long>>"


def _matcher(blocks: list, shard_words: int, field: str | None = None):
    only = len(blocks) == 1

    def load(b) -> Phrases:
        return b.value if hasattr(b, "value") else pickle.loads(read_range(*b))

    def shard(kept: pa.RecordBatch | pa.Table, parts: list) -> pa.RecordBatch:
        n = kept.num_rows
        start, end, row = (np.concatenate([p[k] for p in parts]) for k in range(3))
        cover = np.zeros(len(start) + 1, dtype=np.int32)
        hits: dict[int, set[str]] = {}
        for b in blocks:
            phrases = load(b)
            which, first, of = find_in_shard(np.concatenate([p[3] if only else symbols_of(p[3], phrases) for p in parts]), row, phrases)
            np.add.at(cover, first, 1)
            np.add.at(cover, first + phrases.lengths[which], -1)
            if len(which):
                for r, p in np.unique(np.stack([of, which], axis=1), axis=0).tolist():
                    hits.setdefault(r, set()).update(phrases.items[p])
        hit = np.cumsum(cover)[:-1] > 0
        n_words = np.bincount(row, minlength=n)
        n_hit = np.bincount(row[hit], minlength=n)
        head, tail = hit.copy(), hit.copy()
        head[1:] &= ~hit[:-1] | (row[1:] != row[:-1])
        tail[:-1] &= ~hit[1:] | (row[1:] != row[:-1])
        spans: list[list] = [[] for _ in range(n)]
        for r, a, z in zip(row[head].tolist(), start[head].tolist(), end[tail].tolist(), strict=True):
            spans[r].append({"start": a, "end": z})
        items = [sorted(hits.get(r, ())) for r in range(n)]
        cols = [
            pa.array(n_words, pa.int64()), pa.array(n_hit, pa.int64()), pa.array([len(x) for x in items], pa.int64()),
            pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in items]), pa.array(n_hit > 0), pa.array(items, pa.list_(pa.string())),
            pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))),
        ]
        keep = kept.combine_chunks()
        return pa.RecordBatch.from_arrays([c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in keep.columns] + cols, names=[*keep.schema.names, *(x.split()[0] for x in SPAN.replace("start:long,end", "").split(", "))])

    def match(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables, parts, n, words = [], [], 0, 0
        known = load(blocks[0]) if only else None
        for b in batches:
            b = with_text(b, field)
            for lo, hi, raw, offsets in text_slices(b, "__sf_text"):
                w = words_of(raw, offsets, ALNUM)
                base = offsets[w.row]
                # Of one block of phrases symbols are all that is held; more blocks need the words themselves.
                parts.append(((w.start - base).astype(np.int32), (w.end - base).astype(np.int32), (w.row + n).astype(np.int32), symbols_of(w, known) if only else w))
                tables.append(pa.Table.from_batches([b.slice(lo, hi - lo)]).drop_columns(["__sf_text"]))
                n, words = n + hi - lo, words + len(w)
                if words >= shard_words:
                    yield shard(pa.concat_tables(tables), parts)
                    tables, parts, n, words = [], [], 0, 0
        if tables:
            yield shard(pa.concat_tables(tables), parts)

    return match


def contamination(
    docs: DataFrame, benchmark: DataFrame, text: str = "text", keep: tuple[str, ...] = ("doc_id",), item_id: str = "item_id", item_text: str = "text",
    width: int = 10, shard_words: int = 1 << 19, block_bytes: int = 32 << 20,
) -> DataFrame:
    """Columns ``keep`` and, per row: n_words, n_hit, n_items, items_sha256, contaminated, items, spans.

    spans are merged byte ranges of the UTF-8 text to remove. Items of fewer words than ``width`` are one window; items
    and texts without words (null and empty ones) match nothing. A null item id counts as the empty text;
    rows of one item id are one item. Repeated document rows each give their row. Empty tables give no rows, or rows without hits. No row is shuffled.
    """
    sent = _sent(docs.sparkSession, benchmark, item_id, item_text, width, block_bytes)
    rows = docs.select(*keep, F.col(text).cast("string").alias("__sf_text"))
    return rows.mapInArrow(tidy(_matcher(sent, shard_words)), extended(rows, 1, SPAN))


def _sent(spark: SparkSession, benchmark: DataFrame | None, item_id: str, item_text: str, width: int, block_bytes: int) -> list:
    """What tasks find the blocks of phrases by: one block as a broadcast, more as files."""
    folder, sent, held = shared_root(spark), [], None
    for k, b in enumerate(phrase_blocks(benchmark, item_id, item_text, width, block_bytes) if benchmark is not None else ()):
        data, held = pickle.dumps(b), b if k == 0 else None
        part = Part(folder, k, "phrases")
        part.write(data)
        part.close()
        sent.append((part.uri, 0, len(data)))
    return sent if held is None else [spark.sparkContext.broadcast(held)]


def drop_contaminated(
    docs: DataFrame, benchmark: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = 10, shard_words: int = 1 << 19, block_bytes: int = 32 << 20,
) -> DataFrame:
    """``docs`` without the rows that hold any window of the benchmark; all columns are kept."""
    rows, sent = whole_rows(docs), _sent(docs.sparkSession, benchmark, item_id, item_text, width, block_bytes)
    found = rows.mapInArrow(tidy(_matcher(sent, shard_words, text)), extended(rows, 0, SPAN))
    return found.where("NOT contaminated").select("__sf_doc.*")


def cut_spans(text: str, spans: list[tuple[int, int]]) -> str:
    """The text without its removal spans."""
    raw, at, out = text.encode(), 0, []
    for a, z in spans:
        out.append(raw[at:a])
        at = z
    return b"".join([*out, raw[at:]]).decode()


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = contamination(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


OP1_SQL = r"""
WITH w AS (
  SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words
  FROM documents
), b AS (
  SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS words
  FROM benchmark WHERE text IS NOT NULL
), p AS (
  SELECT DISTINCT item, least(len(words), 10) AS size, array_to_string(words[i : i + least(len(words), 10) - 1], ' ') AS phrase
  FROM (SELECT item, words, unnest(range(1, greatest(len(words) - 9, 1) + 1)) AS i FROM b WHERE len(words) > 0)
), g AS (
  SELECT doc_id, i, size, array_to_string(words[i : i + size - 1], ' ') AS phrase
  FROM (SELECT doc_id, words, size, unnest(range(1, len(words) - size + 2)) AS i FROM w, (SELECT DISTINCT size FROM p) WHERE len(words) >= size)
), h AS (SELECT doc_id, i, g.size, item FROM g JOIN p ON g.phrase = p.phrase AND g.size = p.size
), n AS (SELECT doc_id, count(DISTINCT k) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + size)) AS k FROM h) GROUP BY doc_id
), t AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM h) GROUP BY doc_id)
SELECT w.doc_id, CAST(coalesce(len(words), 0) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN t USING (doc_id)
"""
