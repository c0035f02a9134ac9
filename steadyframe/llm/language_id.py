"""Language identification: word-first backoff.

Known words are scored by their log frequency in each language. A word that is not
in the model backs off to its longest known character n-grams: n from long to short, each n-gram at each
place in turn, and a fixed floor where not even single characters are known.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import extended, tidy, whole_rows, with_text

#: A word: a run of letters.
WORD = re.compile(r"[^\W\d_]+")
UNDETERMINED = "und"


def words_in(text: str):
    """The words of a text; those of a very long one are not held at once."""
    text = text.lower()
    return WORD.findall(text) if len(text) < 1 << 20 else (m.group() for m in WORD.finditer(text))


@dataclass
class Model:
    """Per-language log probabilities of words and of n-grams, each table of bounded size."""

    languages: list[str]
    words: list[str]
    word_table: np.ndarray
    grams: list[str]
    gram_table: np.ndarray
    floor: np.ndarray
    longest: int

    def gram_score(self, word: str, index: dict[str, int]) -> np.ndarray:
        """Mean score of the longest known n-gram that begins at each place of the padded word."""
        padded = f" {word} "
        total, n = np.zeros(len(self.languages)), 0
        for i in range(len(padded) - 1):
            for size in range(min(self.longest, len(padded) - i), 0, -1):
                found = index.get(padded[i : i + size])
                if found is not None:
                    total += self.gram_table[found]
                    break
            else:
                total += self.floor
            n += 1
        return total / n

    def scorer(self, keep: int = 1 << 16):
        """A function from text to (language, confidence); scores of up to ``keep`` unseen words are kept for reuse, as rows behind those of the known words."""
        known = len(self.words)
        index = {w: i for i, w in enumerate(self.words)}
        grams = {g: i for i, g in enumerate(self.grams)}
        table = np.concatenate([self.word_table.reshape(known, len(self.languages)), np.zeros((keep, len(self.languages)), dtype=np.float32)])
        unseen: list[str] = []

        def row_of(word: str) -> int:
            index[word] = i = known + len(unseen)
            unseen.append(word)
            table[i] = self.gram_score(word, grams)
            return i

        def summed(words: list[str], times: list[int]) -> np.ndarray:
            if len(unseen) + len(words) > keep:  # not among them, as their rows are read together
                for w in unseen:
                    del index[w]
                unseen.clear()
            return np.array(times, dtype=float) @ table[[i if (i := index.get(w)) is not None else row_of(w) for w in words]]

        def score(text: str | None) -> tuple[str, float]:
            counts = Counter(words_in(text)) if text else None
            if not counts or not self.languages or not any(c.isalpha() for w in counts for c in w):
                return UNDETERMINED, 0.0
            words, times = list(counts), list(counts.values())
            weight = sum(times)
            total = sum(summed(words[i : i + keep], times[i : i + keep]) for i in range(0, len(words), keep))
            # At most as sure as 20 independent words make it: words of a text are not independent.
            scaled = total * (min(weight, 20) / weight)
            p = np.exp(scaled - scaled.max())
            best = int(np.argmax(total))
            return self.languages[best], float(p[best] / p.sum())

        return score


def has_letter(text: str | None) -> bool:
    return bool(text) and any(c.isalpha() for c in text)


def _counter(longest: int):
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words: dict[str, Counter] = {}
        for b in batches:
            for lang, text in zip(b.column(0), b.column(1), strict=True):
                words.setdefault(lang.as_py(), Counter()).update(words_in(text.as_py()))
            if sum(map(len, words.values())) > 200_000:
                yield from _rows(words, longest)
                words = {}
        yield from _rows(words, longest)

    return count


def _rows(words: dict[str, Counter], longest: int) -> Iterator[pa.RecordBatch]:
    for lang, found in words.items():
        grams: Counter = Counter()
        for w, k in found.items():
            padded = f" {w} "
            for size in range(1, longest + 1):
                for i in range(len(padded) - size + 1):
                    grams[padded[i : i + size]] += k
        for is_word, c in ((True, found), (False, grams)):
            yield pa.RecordBatch.from_arrays(
                [pa.array([lang] * len(c), pa.string()), pa.array([is_word] * len(c)), pa.array(list(c), pa.string()), pa.array(list(c.values()), pa.int64())],
                names=["lang", "is_word", "item", "n"],
            )


def _cut(items: dict[int, int], part: int) -> tuple[int, float]:
    """The count above which ``part`` items have room, and the share of the items of that very count that have room as well."""
    for n in sorted(items, reverse=True):
        if items[n] > part:
            return n, part / items[n]
        part -= items[n]
    return 0, 0.0


def _level(sizes: list[int], room: int) -> float:
    """The most of each that fits into ``room`` when smaller ones leave what they do not need."""
    sizes = sorted(sizes)
    for i, n in enumerate(sizes):
        most = room / (len(sizes) - i)
        if n > most:
            return most
        room -= n
    return float(sizes[-1]) if sizes else 0.0


def fit(
    docs: DataFrame, text: str = "text", lang: str = "lang", sample_rows: int = 40_000, seed: int = 8, max_words: int = 200_000, max_grams: int = 200_000,
    longest: int = 4, alpha: float = 0.5, doc_id: str = "doc_id",
) -> Model:
    """Learns from rows with text and language; texts without letters teach nothing.

    ``sample_rows`` is the expected bound of the labelled rows that are read for counting. They are chosen by a hash of
    id (where there is one) and text; languages have equal parts, and one with fewer rows than its part is read whole.
    ``max_words`` and ``max_grams`` bound the model. Each language has an equal part of them for its own most frequent
    ones (equal counts by a hash), what is left goes to the most frequent over all languages, and all single characters stay. The
    model is small enough to go to every task.
    """
    ids = [F.col(doc_id).cast("string")] if doc_id in docs.columns else []
    rows = docs.select(F.col(lang).cast("string").alias("lang"), F.col(text).cast("string").alias("text"), F.xxhash64(*ids, F.col(text), F.lit(seed)).alias("h")).where("lang IS NOT NULL AND text IS NOT NULL")
    found = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if sum(found.values()) > sample_rows:
        most = _level(list(found.values()), sample_rows)
        cuts = F.create_map(*[F.lit(v) for x, n in found.items() for v in (x, int((1 << 20) * min(1.0, most / n)))])
        rows = rows.where(F.pmod("h", F.lit(1 << 20)) < F.element_at(cuts, F.col("lang")))
    rows = rows.select("lang", "text")
    counts = rows.mapInArrow(tidy(_counter(longest)), "lang string, is_word boolean, item string, n long").groupBy("lang", "is_word", "item").agg(F.sum("n").alias("n"))
    by_item = counts.groupBy("is_word", "item").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("by_lang"), F.sum("n").alias("total")).persist()
    try:
        single = ~F.col("is_word") & (F.length("item") == 1)
        shape = by_item.select("is_word", single.alias("single"), F.explode("by_lang").alias("lang", "n")).groupBy("is_word", "single", "lang", "n").agg(F.count("*").alias("items")).collect()
        languages = sorted({r["lang"] for r in shape})
        size: Counter = Counter()
        for r in shape:
            size[r["is_word"], r["lang"]] += r["n"] * r["items"]
        singles = by_item.where(single).count()
        tables = []
        for is_word, most in ((True, max_words), (False, max(max_grams, singles))):
            n_of = [F.coalesce(F.element_at("by_lang", F.lit(x)), F.lit(0)).alias(f"n{i}") for i, x in enumerate(languages)]
            own, part = F.lit(False), (most - (0 if is_word else singles)) // max(1, len(languages))
            for x in languages:
                least, share = _cut({r["n"]: r["items"] for r in shape if (r["is_word"], r["single"], r["lang"]) == (is_word, False, x)}, part)
                n = F.coalesce(F.element_at("by_lang", F.lit(x)), F.lit(0))
                own = own | (n > least) | ((n == least) & (F.pmod(F.xxhash64("item", F.lit(seed)), F.lit(1 << 20)) < int(share * (1 << 20))))
            top = by_item.where(F.col("is_word") == is_word).orderBy(F.desc(single), F.desc(own), F.desc("total"), "item").limit(most).select("item", *n_of).toArrow()
            sizes = np.array([max(1, size[is_word, x]) for x in languages], dtype=float)
            # An equal share for the unseen in all languages: little data must not make unseen items likely.
            unseen = alpha / sizes.max() if languages else alpha
            whole = math.log(1 + unseen * max(1, top.num_rows))
            table = np.stack([top.column(f"n{i}").to_numpy() for i in range(len(languages))], axis=1) if languages else np.zeros((0, 0))
            tables += [top.column("item").to_pylist(), (np.log(table / sizes + unseen) - whole).astype(np.float32)]
            floor = np.full(len(languages), math.log(unseen) - whole)
    finally:
        by_item.unpersist()
    return Model(languages, *tables, floor, longest)


def _predictor(model, field: str | None = None):
    def predict(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = model.value.scorer()
        for b in batches:
            b = with_text(b, field)
            # One text at a time: a batch of texts is not held twice.
            found = [score(t.as_py()) for t in b.column(b.num_columns - 1)]
            extra = [pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.float64())]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *extra], names=[*b.schema.names[:-1], "lang_pred", "score"])

    return predict


def predict(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Columns ``keep`` with lang_pred and score of each row's whole text.

    Null and empty texts, and those without a letter, are ``und`` with score 0. Rows are independent: repeated ones give
    repeated results, an empty table none. Only the columns ``keep`` and the text are read.
    """
    sent = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(*keep, F.col(text).cast("string").alias("__sf_text"))
    return rows.mapInArrow(tidy(_predictor(sent)), extended(rows, 1, "lang_pred string, score double"))


def drop_undetermined(docs: DataFrame, model: Model, text: str = "text", lang: str | None = None) -> DataFrame:
    """``docs`` without rows of no determinable language (null, or no letter); all columns are kept.

    Where the column ``lang`` is named, its nulls become the predicted language. A model that has learned no language rejects by
    letters alone. Repeated rows stay each; an empty table stays empty.
    """
    if not model.languages:
        return docs.where(F.coalesce(F.col(f"`{text}`").cast("string").rlike(r"\p{L}"), F.lit(False)))
    rows, sent = whole_rows(docs), docs.sparkSession.sparkContext.broadcast(model)
    found = rows.mapInArrow(tidy(_predictor(sent, text)), extended(rows, 0, "lang_pred string, score double")).where(F.col("lang_pred") != UNDETERMINED)
    told = lambda c: F.coalesce(F.col(f"__sf_doc.`{c}`"), F.col("lang_pred")) if c == lang else F.col(f"__sf_doc.`{c}`")
    return found.select(*[told(c).alias(c) for c in docs.columns])


def held_out(doc_id: str = "doc_id"):
    """Rows that the model must not learn from."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string")), F.lit(4)) == 2, F.lit(False))


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang").withColumn("held_out", held_out())
    model = fit(docs.where("NOT held_out"))
    return predict(docs, model, keep=("doc_id", "held_out")).select("doc_id", "held_out", "lang_pred", "score")


