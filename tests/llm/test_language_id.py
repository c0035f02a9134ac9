import math
import zlib

from pyspark.sql import functions as F

from steadyframe.llm import language_id as li


def test_held_out_accuracy_and_no_leak(spark, small):
    got = li.op8_language_id(spark, small).join(spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "lang"), "doc_id").collect()
    assert len(got) == spark.read.parquet(f"{small}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in got)
    out = [r.lang == r.lang_pred for r in got if r.held_out]
    assert sum(out) / len(out) > 0.95


def rows(spark):
    data = [(1, "the cat and the dog", "en"), (2, "der Hund und die Katze", "de"), (3, None, "en"), (4, "", "de"), (5, "123 !", "en"), (6, "the end", None), (6, "the end", None)]
    return spark.createDataFrame(data, "doc_id long, text string, lang string").withColumn("score", F.lit("clash"))


def test_words_first_then_shorter_grams(spark):
    model = li.fit(rows(spark))
    score = model.scorer()
    assert score("the dog")[0] == "en" and score("und der")[0] == "de" and score("Hunde")[0] == "de"
    assert score(None) == score("") == score("12 ²") == ("und", 0.0)
    assert score("qqqq")[0] in ("en", "de")


def test_rejected_rows_go_and_columns_stay(spark):
    df = rows(spark)
    out = li.drop_undetermined(df, li.fit(df))
    assert out.columns == df.columns and sorted(r.doc_id for r in out.collect()) == [1, 2, 6, 6]


def test_nothing_to_learn_from(spark):
    df = rows(spark).limit(0)
    model = li.fit(df)
    assert li.predict(df, model).count() == 0
    assert li.predict(rows(spark), model).where("lang_pred <> 'und'").count() == 0


def test_each_language_has_its_part_of_the_model(spark):
    many = [(i, " ".join(f"{a}{b}{c}" for a in "bcdfgh" for b in "aeiou" for c in "klmnrs"), "aa") for i in range(20)]
    rare = [(100, "žluťoučký kůň úpěl ďábelské ódy", "bb"), (101, "水火木金土", "cc")]
    model = li.fit(spark.createDataFrame(many + rare, "doc_id long, text string, lang string"), max_words=30, max_grams=90)
    assert {"kůň", "ódy", "水火木金土"} <= set(model.words) and len(model.words) == 30
    assert set("žťůěďó水火木金土") <= set(model.grams) and len(model.grams) == 90
    score = model.scorer()
    assert [score(x)[0] for x in ("kůň", "土金", "bak fes")] == ["bb", "cc", "aa"]
    few = li.fit(spark.createDataFrame(many + rare, "doc_id long, text string, lang string"), max_words=3, max_grams=1)
    assert set("žťůěďó水火木金土bcdfgh") <= set(few.grams) and all(len(g) == 1 for g in few.grams)


def test_sample_is_bounded_with_equal_texts_and_has_every_language(spark):
    data = [(i, "same text", "aa") for i in range(2000)] + [(i, f"other{i}", "aa") for i in range(2000, 4000)] + [(i, "rare words", "bb") for i in range(4000, 4003)]
    df = spark.createDataFrame(data, "doc_id long, text string, lang string")
    for seed in range(3):
        model = li.fit(df, sample_rows=200, seed=seed)
        assert model.languages == ["aa", "bb"] and {"same", "rare"} <= set(model.words)
        same, other = (model.word_table[model.words.index(w), 0] for w in ("same", "other"))
        assert abs(same - other) < 0.6
    assert li._level([3, 4000], 200) == 197 and li._level([5, 5], 200) == 5


def plain_scores(model, text):
    """Word-first backoff one word after another, without tables of counts or caches."""
    total = [0.0] * len(model.languages)
    words = li.WORD.findall(text.lower())
    for w in words:
        if w in model.words:
            own = model.word_table[model.words.index(w)].tolist()
        else:
            padded, parts = f" {w} ", []
            for i in range(len(padded) - 1):
                known = [padded[i : i + n] for n in range(model.longest, 0, -1) if i + n <= len(padded) and padded[i : i + n] in model.grams]
                parts.append(model.gram_table[model.grams.index(known[0])].tolist() if known else model.floor.tolist())
            own = [sum(x) / len(parts) for x in zip(*parts, strict=True)]
        total = [a + b for a, b in zip(total, own, strict=True)]
    return total, len(words)


def test_scores_against_plain_python(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text", "lang")
    model = li.fit(docs.where(~li.held_out()), max_words=300, max_grams=900)
    rows = docs.where(li.held_out()).collect()
    texts = [r.text[:600] for r in rows if r.text][:30] + ["qqq zzz", "Ñandú über", "the 1 2 3"]
    score = model.scorer(keep=2)
    for t in texts:
        total, n = plain_scores(model, t)
        best = max(range(len(total)), key=total.__getitem__)
        scaled = [x * min(n, 20) / n for x in total]
        p = math.exp(scaled[best] - max(scaled)) / sum(math.exp(x - max(scaled)) for x in scaled)
        lang, sure = score(t)
        assert lang == model.languages[best] and math.isclose(sure, p, rel_tol=1e-4)


def test_whole_long_texts_and_nulls_of_lang(spark):
    model = li.fit(rows(spark))
    long = "the cat " * 3 + "und die Katze " * 100_000
    docs = spark.createDataFrame([(1, long, None, "x"), (2, "the dog", "fr", "x"), (3, None, None, "x")], "doc_id long, text string, lang string, lang_pred string")
    out = {r.doc_id: r.lang for r in li.drop_undetermined(docs, model, lang="lang").collect()}
    assert out == {1: "de", 2: "fr"}


def test_scores_do_not_depend_on_how_many_unseen_words_are_kept():
    import random

    import numpy as np

    from steadyframe.llm.language_id import Model

    draw = random.Random(3)
    grams = ["a", "b", "c", "ab", "bc", "ca", " a", "b "]
    table = np.array([[-1.0 - k, -3.0 + k / 3] for k in range(len(grams))], dtype=np.float32)
    model = Model(["x", "y"], ["abc", "cab"], np.array([[-1, -2], [-3, -1]], dtype=np.float32), grams, table, np.array([-9.0, -9.0]), 4)
    texts = [" ".join("".join(draw.choice("abc") for _ in range(draw.randint(1, 5))) for _ in range(draw.randint(1, 40))) for _ in range(60)] + ["", None, "12 34"]
    many, few = model.scorer(), model.scorer(keep=3)
    for t in texts + texts:
        (a, p), (b, q) = many(t), few(t)
        assert a == b and abs(p - q) < 1e-6
