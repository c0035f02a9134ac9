import numpy as np
from pyspark.sql import functions as F

from steadyframe.llm import quality


def test_held_out_labels(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    out = F.pmod(F.xxhash64("doc_id", F.lit(9)), F.lit(3)) == 0
    weights = quality.fit(docs, labels.where(~out))
    got = quality.hierarchical_quality(docs, weights).join(labels.where(out).withColumnRenamed("quality", "q").withColumnRenamed("toxic", "t"), "doc_id").toPandas()
    assert ((got["quality"] >= 0.5) == (got["q"] == 1)).mean() > 0.95
    assert ((got["toxic"] >= 0.5) == (got["t"] == 1)).mean() > 0.96
    assert (got[got["q"] == 0]["quality"] < 0.5).mean() > 0.9 and (got[got["t"] == 1]["toxic"] >= 0.5).mean() > 0.75
    clean = got[(got["q"] == 1) & (got["t"] == 0)]
    assert clean["kept"].mean() > 0.97


def test_sparse_sites_shrink(spark):
    weights = np.zeros((quality.FEATURES + 1, 2))
    weights[-1] = (1.0, -1.0)
    rows = [(i, "some words here", "big" if i < 200 else f"s{i}", None) for i in range(220)] + [(None, None, None, None), (7, "", "big", "x"), (7, "", "big", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string").withColumn("good", F.lit("clash"))
    got = quality.hierarchical_quality(docs, weights).collect()
    assert len(got) == len(rows) and all(0 < r.quality < 1 and 0 < r.toxic < 1 for r in got)
    assert quality.hierarchical_quality(docs.limit(0), weights).count() == 0


def test_nothing_labelled(spark):
    docs = spark.createDataFrame([(1, "a", "s", "en")], "doc_id long, text string, source string, lang string")
    weights = quality.fit(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    assert weights.shape == (quality.FEATURES + 1, 2) and not weights.any()


def by_hand(rows, v, host_of, path_of):
    """Shrunk rates of hosts and paths, from the rows' own chances, in plain Python."""

    def weight(sites, prior):
        n, k = sum(len(x) for x in sites.values()), len(sites)
        if k < 2:
            return 10.0
        between = sum(len(x) * (sum(x) / len(x) - prior(s)) ** 2 for s, x in sites.items())
        within = sum(len(x) * prior(s) * (1 - prior(s)) for s, x in sites.items()) / n
        size = (n - sum(len(x) ** 2 for x in sites.values()) / n) / (k - 1)
        return min(max(within / max((between / (k - 1) - within) / max(size, 1.0), 1e-6), 2.0), 1e4)

    hosts, paths = {}, {}
    for r in rows:
        hosts.setdefault(host_of(r), []).append(v(r))
        paths.setdefault((host_of(r), path_of(r)), []).append(v(r))
    mean = sum(map(sum, hosts.values())) / len(rows)
    k = weight(hosts, lambda _: mean)
    host = {h: (sum(x) + k * mean) / (len(x) + k) for h, x in hosts.items()}
    k = weight(paths, lambda s: host[s[0]])
    return mean, host, {s: (sum(x) + k * host[s[0]]) / (len(x) + k) for s, x in paths.items()}


def test_posteriors_against_plain_python(spark, monkeypatch):
    from steadyframe.llm import shared

    rng = np.random.default_rng(4)
    weights = np.zeros((quality.FEATURES + 1, 2))
    weights[: quality.WORDS, 0] = rng.normal(size=quality.WORDS)
    weights[: quality.WORDS, 1] = rng.normal(size=quality.WORDS) - 0.5
    data = [(i, " ".join(f"w{x}" for x in rng.integers(0, 40, 4)), f"h{min(i % 7, 3)}", f"l{i % 3}") for i in range(300)] + [(9, None, None, "l1"), (9, "x " * 150_000, "h0", None)]
    docs = spark.createDataFrame(data, "doc_id long, text string, source string, lang string")
    logit = lambda p: np.log(p / (1 - p))
    for least in (10_000, 20):  # with and without hot sites
        monkeypatch.setattr(shared, "HOT_ROWS", least)
        rows = quality.hierarchical_quality(docs, weights).collect()
        assert sorted(r.doc_id for r in rows) == sorted(d[0] for d in data)
        mean, host, path = by_hand(rows, lambda r: r.p_doc, lambda r: r.host, lambda r: r.path)
        for r in rows:
            assert np.isclose(r.p_host, host[r.host]) and np.isclose(r.p_path, path[r.host, r.path])
            assert np.isclose(logit(r.quality), logit(r.p_doc) + logit(r.p_path) - logit(mean))


def test_evidence_against_plain_python():
    """Scores from distinct words and shapes, one row at a time."""
    texts = ["one two two", "", "A LOUD! TEXT!!!", "x | y\nz 9"]
    raw = np.frombuffer("".join(texts).encode(), dtype=np.uint8)
    offsets = np.cumsum([0, *(len(t.encode()) for t in texts)])
    ids, counts = quality.features(raw, offsets)
    weights = np.random.default_rng(1).normal(size=(quality.FEATURES + 1, 2))
    got, at = quality.scores(ids, counts, weights), 0
    for i, n in enumerate(counts.tolist()):
        z = sum(weights[j] for j in ids[at : at + n].tolist()) + weights[-1]
        assert np.allclose(got[i], 1 / (1 + np.exp(-z))) and len(set(ids[at : at + n].tolist())) == n
        own = quality.features(np.frombuffer(texts[i].encode(), dtype=np.uint8), np.array([0, len(texts[i].encode())]))[0]
        assert own.tolist() == ids[at : at + n].tolist()
        at += n
